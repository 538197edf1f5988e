"""Strategies for hard joins: where the skyline meets the join.

Each returns the full answer: every joined tuple whose vector nothing dominates. They differ in what is stored, what is pruned
before the join and how much of the input is read; all of them handle any number of relations unless said otherwise.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from relaxq.session import ship
from relaxq.storage import cut

from ..operators.grouped import HOT_ROWS, heavy_keys, prune_side
from ..operators.skyline import MERGE_ROWS, Window, _ddl, _table, attach, counted, local_skyline, merge, skyline
from ..query import RelaxQuery

#: Rows up to which a side of keys and amounts may be broadcast.
BROADCAST_ROWS = 1_000_000
#: Rows of both sides that a block of nested loops holds, about.
LOOP_ROWS = 64
WHOLE = {"tinyint", "smallint", "int", "bigint"}
HINTS = {"auto": None, "nl": "shuffle_replicate_nl", "hash": "shuffle_hash", "merge": "merge", "broadcast": "broadcast"}


def slim_sides(q: RelaxQuery) -> dict[str, DataFrame]:
    return {r.alias: q.side(r.alias, payload=False) for r in q.relations}


def answers(q: RelaxQuery, vectors: DataFrame) -> DataFrame:
    """The tuples behind skyline vectors. Sides are first reduced to rows whose own amounts occur in some vector."""
    if not q.dims:
        return q.finish(q.pairs())
    few, n = counted(vectors)
    small = n <= MERGE_ROWS
    mark = F.broadcast if small else (lambda df: df)
    sides = {}
    for r in q.relations:
        own = q.dims_of(r.alias)
        side = q.side(r.alias)
        sides[r.alias] = side.join(mark(few.select(*own).distinct()), own, "left_semi") if own else side
    return q.finish(q.pairs(sides).join(mark(few), q.dims, "left_semi"))


def checked_hint(join: str, sides: dict[str, DataFrame], first: str, bound: int = BROADCAST_ROWS) -> str | None:
    """The hint of a join form. Sides beside the first are broadcast only if each counts at most `bound` rows; else the planner chooses."""
    if join == "broadcast" and any(df.count() > bound for a, df in sides.items() if a != first):
        return None
    return HINTS[join]


def _dealable(q: RelaxQuery, sides: dict[str, DataFrame]) -> bool:
    """Two relations, joined by equalities alone, of whole numbers or texts: equal operands are equal texts."""
    if len(q.relations) != 2 or not q.hard_joins or q.loose_joins or any(j.op != "=" for j in q.hard_joins):
        return False
    kinds = [{"string" if t == "string" else "whole" if t in WHOLE else t for c, t in sides[a].dtypes if c in keys_of(q, a)} for a in sides]
    return kinds[0] == kinds[1] and kinds[0] <= {"string", "whole"} and len(kinds[0]) == 1


def nested_loop_pairs(q: RelaxQuery, sides: dict[str, DataFrame], each: int = LOOP_ROWS) -> DataFrame:
    """Nested loops of two relations inside blocks: rows are dealt by the hash of their keys into blocks of about `each` rows, and in a block
    every row is compared with every row of the other side, so comparisons grow with the rows and not with their product."""
    a, b = _two(q)
    blocks = max(1, sum(sides[x].count() for x in (a, b)) // each)
    dealt = {x: sides[x].withColumn(f"_block_{n}", F.pmod(F.xxhash64(*(F.col(c).cast("string") for c in keys_of(q, x))), F.lit(blocks))) for n, x in enumerate((a, b))}
    same = " and ".join(f"{x} <= {y} and {x} >= {y}" for x, y in (j.cols for j in q.hard_joins))  # no equality that the planner could hash
    return dealt[a].join(dealt[b], F.expr(f"_block_0 = _block_1 and {same}")).drop("_block_0", "_block_1")


def stored_pairs(q: RelaxQuery, join: str = "auto", payload: bool = True) -> DataFrame:
    sides = {r.alias: q.side(r.alias, payload) for r in q.relations}
    if join == "nl" and _dealable(q, sides):
        return cut(nested_loop_pairs(q, sides))
    return cut(q.pairs(sides, checked_hint(join, sides, q.relations[0].alias)))


def join_first(q: RelaxQuery, join: str = "auto", method: str = "auto") -> DataFrame:
    """Join everything, store it, then look for the skyline: the competitor that the others improve on."""
    pairs = stored_pairs(q, join)
    return q.finish(attach(pairs, skyline(pairs, q.dims, method), q.dims))


def join_first_vectors(q: RelaxQuery, join: str = "auto") -> DataFrame:
    return skyline(stored_pairs(q, join, payload=False), q.dims)


def fused_vectors(q: RelaxQuery, join: str = "auto", sides: dict[str, DataFrame] | None = None) -> DataFrame:
    sides = sides or slim_sides(q)
    return merge(local_skyline(q.pairs(sides, checked_hint(join, sides, q.relations[0].alias)), q.dims), q.dims)


def fused(q: RelaxQuery, join: str = "auto") -> DataFrame:
    """Joined tuples stream straight into running skylines; nothing joined is stored."""
    return answers(q, bucketed_vectors(q) if join == "cogroup" else fused_vectors(q, join))


def _two(q: RelaxQuery) -> tuple[str, str]:
    if len(q.relations) != 2 or not q.hard_joins or any(j.op != "=" for j in q.hard_joins):
        raise ValueError("this strategy is for two relations with hard equality joins")
    return q.relations[0].alias, q.relations[1].alias


def keys_of(q: RelaxQuery, alias: str) -> list[str]:
    return [j.cols[0] if j.left == alias else j.cols[1] for j in q.hard_joins if alias in (j.left, j.right)]


def bucketed_vectors(q: RelaxQuery, hot: int = HOT_ROWS) -> DataFrame:
    """Both sides hashed into key buckets; each pair of buckets is joined and reduced in one vectorised call.

    Buckets are as many as the counted rows need. A key of more than `hot` rows on a side is dealt into parts there and copied to each part
    on the other, so no bucket holds more of it; a key that is hot on both sides is dealt on both.
    """
    a, b = _two(q)
    ship(q.relations[0].df.sparkSession)
    dims = q.dims
    sent, rows = {}, 0
    for alias in (a, b):
        own = q.dims_of(alias)
        key = F.xxhash64(*(F.col(c).cast("string") for c in keys_of(q, alias)))
        sent[alias] = cut(q.side(alias, payload=False).select(key.alias("key"), *own).distinct())
        rows += sent[alias].count()
    parts = {alias: heavy_keys(sent[alias], ["key"], hot) for alias in (a, b)}
    buckets = max(8, -(-rows // hot))
    part = {a: "_x", b: "_y"}
    for alias, other in ((a, b), (b, a)):
        df = sent[alias]
        mine, theirs = F.lit(0), F.array(F.lit(0))
        if parts[alias] is not None:
            df = df.join(F.broadcast(parts[alias]), "key", "left").withColumnRenamed("_parts", "_mine")
            mine = F.pmod(F.xxhash64(*q.dims_of(alias), "key"), F.coalesce("_mine", F.lit(1))).cast("int")
        if parts[other] is not None:
            df = df.join(F.broadcast(parts[other]), "key", "left").withColumnRenamed("_parts", "_theirs")
            theirs = F.sequence(F.lit(0), F.coalesce("_theirs", F.lit(1)) - 1)
        df = df.select("key", *q.dims_of(alias), mine.alias(part[alias]), F.explode(theirs).alias(part[other]))
        sent[alias] = df.withColumn("bucket", F.pmod(F.xxhash64("key", "_x", "_y"), F.lit(buckets)).cast("int"))

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        window = Window(len(dims))
        x, y = left.to_pandas(), right.to_pandas()
        at = 0
        heaviest = int(y.groupby(["key", "_x", "_y"]).size().max()) if len(y) else 1
        step = max(1, 4_000_000 // heaviest)  # rows that can't meet more than four million partners
        while at < len(x):
            both = x.iloc[at : at + step].merge(y, on=["key", "_x", "_y"])
            if len(both):
                window.update(both[dims].to_numpy(dtype=np.float64))
            at += step
        return pa.Table.from_batches([_table(window.rows, dims)])

    met = sent[a].groupBy("bucket").cogroup(sent[b].groupBy("bucket")).applyInArrow(run, _ddl(dims))
    return merge(met, dims)


def keywise_sides(q: RelaxQuery, sides: tuple[str, ...] = ("S",), salt: int | None = None, local: str = "always", sample: float = 0.05) -> dict[str, DataFrame]:
    """Rows that agree in all operands of their relation's joins have the same partners, whatever the number of relations
    and the comparison, so each relation may be pruned on its own. R is the first relation, S any other."""
    if q.loose_joins or not q.hard_joins:
        raise ValueError("key-wise pruning is for hard joins")
    both = slim_sides(q)
    for n, r in enumerate(q.relations):
        keys, own = keys_of(q, r.alias), q.dims_of(r.alias)
        if ("S" if n else "R") in sides and keys and own:
            side = both[r.alias].distinct()
            if local == "auto" and survivor_share(side, keys, own, sample) > 0.6:
                continue
            both[r.alias] = prune_side(side, keys, own, salt)
    return both


def keywise_vectors(q: RelaxQuery, sides: tuple[str, ...] = ("S",), salt: int | None = None, local: str = "always") -> DataFrame:
    return fused_vectors(q, sides=keywise_sides(q, sides, salt, local))


def survivor_share(side: DataFrame, keys: list[str], dims: list[str], sample: float = 0.05) -> float:
    """Share of rows that key-wise pruning would leave, on a sample of keys (whole keys, so the share isn't biased)."""
    some = side.where(F.pmod(F.xxhash64(*keys), F.lit(1000)) < int(1000 * sample))
    n = some.count()
    return prune_side(some, keys, dims).count() / n if n else 1.0


def keywise(q: RelaxQuery, sides: tuple[str, ...] = ("S",), salt: int | None = None, local: str = "always") -> DataFrame:
    """Prune each key's rows by their own amounts before they are joined."""
    return answers(q, keywise_vectors(q, sides, salt, local))


@dataclass
class Rounds:
    """What sorted access did: per round the quantile, list accesses, rows that probed the other side, and kept vectors; and why it stopped."""

    log: list[dict] = field(default_factory=list)
    stopped: str = ""
    count: bool = True  # accesses and probes cost a job a round


def _thresholds(q: RelaxQuery, sides: dict[str, DataFrame], quantiles: list[float]) -> tuple[dict[str, list[float]], dict[str, int]]:
    """Per list its values at the quantiles and its greatest, and the rows of each side: one job for all lists."""
    rows = None
    for r in q.relations:
        own = q.dims_of(r.alias)
        if own:
            got = sides[r.alias].agg(F.count("*").alias(f"n_{r.alias}"), *(F.percentile_approx(d, quantiles, 10_000).alias(d) for d in own), *(F.max(d).alias(f"max_{d}") for d in own))
            rows = got if rows is None else rows.crossJoin(got)  # of one row each
    got = rows.first()
    levels = {d: [*(got[d] or []), got[f"max_{d}"]] if got[f"max_{d}"] is not None else [0.0] * (len(quantiles) + 1) for r in q.relations for d in q.dims_of(r.alias)}
    return levels, {r.alias: got[f"n_{r.alias}"] for r in q.relations if q.dims_of(r.alias)}


def _reached(dims: list[str], tau: dict[str, float]) -> Column:
    out = F.lit(False)
    for d in dims:
        out = out | (F.col(d) <= F.lit(float(tau[d])))
    return out


def sorted_rounds_vectors(q: RelaxQuery, start: float = 0.005, growth: float = 4.0, give_up: float = 0.3, stats: Rounds | None = None, enough: Callable[[np.ndarray, np.ndarray], bool] | None = None) -> DataFrame:
    """Read every condition's ascending list down to a threshold, join what was read, stop when a seen tuple beats all unread.

    Thresholds are quantiles, so a round is one job and rounds grow with the logarithm of the input; equal amounts are always read together.
    What a round reads is broadcast to the other sides, as far as its counted rows allow, so these are filtered where they lie. On
    relations written by `sources.tables.write_sorted` the thresholds reach the scan and skip row groups.
    A vector at or below all thresholds is strictly below any tuple whose rows are all unread, and no unread tuple can beat a seen one,
    which is at or below some threshold. Past `give_up`, the rest is read at once. `enough` may stop earlier, given the kept vectors and the thresholds.
    """
    stats = stats if stats is not None else Rounds(count=False)
    if q.loose_joins or not q.hard_joins:
        raise ValueError("sorted access is for hard joins")
    unsorted = [c.name for c in q.sels if c.name in q.loose and not c.sortable]
    if unsorted:
        raise ValueError(f"no lists sorted by {unsorted}")
    dims = q.dims
    sides = slim_sides(q)
    quantiles = [start]
    while quantiles[-1] * growth <= give_up:
        quantiles.append(quantiles[-1] * growth)
    levels, n_rows = _thresholds(q, sides, quantiles)
    kept: DataFrame | None = None
    before: dict[str, float] | None = None
    for k in range(len(quantiles) + 1):
        last = k == len(quantiles)
        tau = {d: levels[d][k] for d in dims}
        found, entry = None, {"round": k + 1, "quantile": 1.0 if last else quantiles[k]}
        for r in q.relations:
            own = q.dims_of(r.alias)
            if own:
                fresh = _reached(own, tau)
                if before:
                    fresh = fresh & ~_reached(own, before)
                read = sides[r.alias].where(fresh)
                if stats.count:
                    new = [(F.col(d) <= tau[d]) & (F.col(d) > before[d] if before else F.lit(True)) for d in own]
                    made = read.agg(F.count("*"), *(F.count_if(c) for c in new)).first()
                    entry["probes"] = entry.get("probes", 0) + made[0]
                    entry["accesses"] = entry.get("accesses", 0) + sum(made[1:])
                if not last and entry["quantile"] * len(own) * n_rows[r.alias] <= BROADCAST_ROWS:
                    read = F.broadcast(read)
                met = q.pairs(sides | {r.alias: read}).select(*dims)
                found = met if found is None else found.unionByName(met)
        local = local_skyline(found, dims)
        kept, n_kept = counted(merge(local if kept is None else local.unionByName(kept), dims))
        stats.log.append(entry | {"kept": n_kept})
        few = getattr(kept, "_vectors", None)
        limits = np.array([float(tau[d]) for d in dims])
        if last:
            done = True
        elif few is not None:
            done = bool((few <= limits).all(axis=1).any()) or (enough is not None and enough(few, limits))
        else:
            done = not kept.where(reduce(lambda x, y: x & y, (F.col(d) <= F.lit(float(tau[d])) for d in dims))).isEmpty()
        if done:
            stats.stopped = "drained" if last else "witness"
            return kept
        before = tau
    raise AssertionError


def sorted_rounds(q: RelaxQuery, **options) -> DataFrame:
    return answers(q, sorted_rounds_vectors(q, **options))


def witness_pairs(q: RelaxQuery, seeds: int = 500) -> DataFrame:
    """One shot: any real vector w splits the input; only tuples with some row at or below w on some list can matter."""
    sides, dims = slim_sides(q), q.dims
    first = next(r.alias for r in q.relations if q.dims_of(r.alias))
    own = q.dims_of(first)
    scale = sides[first].agg(*(F.max(d).alias(d) for d in own)).first()
    rank = sum((F.col(d) / F.lit(float(scale[d] or 0.0) or 1.0) for d in own[1:]), F.col(own[0]) / F.lit(float(scale[own[0]] or 0.0) or 1.0))
    few = sides[first].orderBy(rank).limit(seeds)
    tops = q.pairs(sides | {first: few})
    w = tops.orderBy(sum((F.col(d) for d in dims[1:]), F.col(dims[0]))).select(*dims).first()
    if w is None:
        return q.pairs(sides).select(*dims)
    tau = {d: w[d] for d in dims}
    found = None
    for r in q.relations:
        mine = q.dims_of(r.alias)
        if mine:
            met = q.pairs(sides | {r.alias: sides[r.alias].where(_reached(mine, tau))}).select(*dims)
            found = met if found is None else found.unionByName(met)
    return found


def witness_vectors(q: RelaxQuery) -> DataFrame:
    return merge(local_skyline(witness_pairs(q), q.dims), q.dims)


def witness(q: RelaxQuery) -> DataFrame:
    return answers(q, witness_vectors(q))


def trace(r_rows: list[tuple], s_rows: list[tuple], r_lists: list, s_lists: list, joined) -> tuple[list[tuple[str, int]], set[tuple[int, int]]]:
    """Record-by-record sorted access on in-memory rows: the accesses made and the candidates seen.

    `r_lists` and `s_lists` map rows to amounts; `joined(r, s)` is the join. After every access, a candidate stops
    the scan if it is strictly below the next unread amount of every list but the current one; a success is never taken back.
    """
    lists = [("R", f, sorted(range(len(r_rows)), key=lambda i, f=f: f(r_rows[i]))) for f in r_lists] + [("S", f, sorted(range(len(s_rows)), key=lambda i, f=f: f(s_rows[i]))) for f in s_lists]
    rows = {"R": r_rows, "S": s_rows}
    place = [0] * len(lists)
    made: list[tuple[str, int]] = []
    seen: set[tuple[int, int]] = set()

    def vector(p: tuple[int, int]) -> list[float]:
        return [f(rows[side][p[0] if side == "R" else p[1]]) for side, f, _ in lists]

    def frontier(k: int) -> float:
        side, f, order = lists[k]
        return f(rows[side][order[place[k]]]) if place[k] < len(order) else float("inf")

    while any(place[k] < len(lists[k][2]) for k in range(len(lists))):
        for k, (side, _, order) in enumerate(lists):
            if place[k] >= len(order):
                continue
            at = order[place[k]]
            made.append((side, at))
            seen |= {(at, j) for j in range(len(s_rows)) if joined(r_rows[at], s_rows[j])} if side == "R" else {(i, at) for i in range(len(r_rows)) if joined(r_rows[i], s_rows[at])}
            place[k] += 1
            others = [m for m in range(len(lists)) if m != k] or [k]
            if any(all(vector(p)[m] < frontier(m) for m in others) for p in seen):
                return made, seen
    return made, seen
