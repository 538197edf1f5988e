"""The brute-force SQL twin of a query, for DuckDB: all pairs, then anti-joins on distinct vectors."""

from __future__ import annotations

from .query import RelaxQuery, text


def pairs_sql(q: RelaxQuery) -> str:
    subs = []
    for r in q.relations:
        derived = "".join(f", {text(e, 'duck')} as {n}" for n, e in r.derive)
        base = f"(select *{derived} from {r.table})"
        where = [r.where] if r.where else []
        cols = [f"{c} as {n}" for c, n in q.payload(r)]
        for s in q.sels:
            if s.rel == r.alias:
                where.append(f"({s.operand('duck')}) is not null" if s.name in q.loose else f"({s.holds('duck')})")
                cols += [f"{s.amount('duck')} as rx_{s.name}"] if s.name in q.loose else []
        for j in q.joins:
            cols += [f"{text(j.left_expr, 'duck')} as {j.cols[0]}"] if j.left == r.alias else []
            cols += [f"{text(j.right_expr, 'duck')} as {j.cols[1]}"] if j.right == r.alias else []
        subs.append(f"(select {', '.join(cols)} from {base}" + (f" where {' and '.join(where)}" if where else "") + f") {r.alias}")
    on = " and ".join(j.holds("duck") for j in q.hard_joins) or "true"
    amounts = "".join(f", {j.amount('duck')} as rx_{j.name}" for j in q.loose_joins)
    return f"select *{amounts} from {', '.join(subs)} where {on}"


def skyline_ctes(q: RelaxQuery) -> str:
    """p: pairs, sky: their non-dominated vectors. The first anti-join, against few strong vectors, only saves time."""
    d = q.dims
    total = " + ".join(d)
    beats = " and ".join(f"b.{c} <= a.{c}" for c in d) + " and (" + " or ".join(f"b.{c} < a.{c}" for c in d) + ")"
    seeds = " union ".join([f"(select * from v order by {total} limit 200)"] + [f"(select * from v order by {c}, {total} limit 20)" for c in d])
    return f"""with p as materialized ({pairs_sql(q)}), v as materialized (select distinct {", ".join(d)} from p), w as materialized ({seeds}),
s as materialized (select * from v a where not exists (select 1 from w b where {beats})),
sky as materialized (select * from s a where not exists (select 1 from s b where {beats}))"""


def skyline_sql(q: RelaxQuery) -> str:
    if not q.dims:
        return f"select {', '.join(q.shown())} from ({pairs_sql(q)})"
    return f"{skyline_ctes(q)} select {', '.join([*q.shown(), *q.dims])} from p join sky using ({', '.join(q.dims)})"


def count_sql(q: RelaxQuery) -> str:
    return f"{skyline_ctes(q)} select (select count(*) from p) as n_pairs, count(*) as n_answers, (select count(*) from sky) as n_vectors from p join sky using ({', '.join(q.dims)})"


def ranked_sql(q: RelaxQuery, weights: dict[str, float], k: int, on_skyline: bool = True) -> str:
    score = " + ".join(f"cast({weights.get(c[3:], 0.0)!r} as double) * {c}" for c in q.dims)
    head = skyline_ctes(q) if on_skyline else f"with p as ({pairs_sql(q)})"
    source = f"p join sky using ({', '.join(q.dims)})" if on_skyline else "p"
    order = ", ".join(["score", *q.dims, *q.shown()])
    return f"{head} select {', '.join([*q.shown(), *q.dims])}, round({score}, 6) as score from {source} order by {order} limit {k}"


def agreement_sql(found: str, truth: str) -> str:
    return f"""with f as materialized (select * from ({found})), t as materialized (select * from ({truth}))
select (select count(*) from f) as n_found, (select count(*) from t) as n_truth, (select count(*) from (select * from f intersect all select * from t)) as n_common"""
