"""All strategies agree with brute force on small random relations with many ties, and with DuckDB on the tables."""

import random

import duckdb
import pytest

from relaxq import catalog, twin
from relaxq import workloads as w
from relaxq.parse import from_sql, relax_sql
from relaxq.plans import block_descent, planner, strategies, topk
from relaxq.query import JoinOn, Relation, RelaxQuery, Sel


def brute(r, s, dims_r, dims_s, loose):
    pairs = []
    for i, (k, *a) in enumerate(r):
        for j, (m, *b) in enumerate(s):
            if loose or k == m:
                v = [a[x] for x in dims_r] + [b[x] for x in dims_s] + ([abs(k - m)] if loose else [])
                pairs.append((i, j, *map(float, v)))
    vs = {p[2:] for p in pairs}
    best = {a for a in vs if not any(all(x <= y for x, y in zip(b, a)) and a != b for b in vs)}
    return sorted(p for p in pairs if p[2:] in best)


def random_query(spark, seed, n_r=2, n_s=2, loose=False):
    rnd = random.Random(seed)
    r = [(rnd.randint(0, 9), *(rnd.randint(0, 4) for _ in range(n_r))) for _ in range(30)]
    s = [(rnd.randint(0, 9), *(rnd.randint(0, 4) for _ in range(n_s))) for _ in range(40)]
    rdf = spark.createDataFrame([(i, *x) for i, x in enumerate(r)], ", ".join(["rid int", "k int", *(f"a{i} int" for i in range(n_r))]))
    sdf = spark.createDataFrame([(i, *x) for i, x in enumerate(s)], ", ".join(["sid int", "m int", *(f"b{i} int" for i in range(n_s))]))
    sels = [Sel(f"a{i}", "r", f"a{i}", "<=", 0) for i in range(n_r)] + [Sel(f"b{i}", "s", f"b{i}", "=", 0) for i in range(n_s)]
    q = RelaxQuery((Relation("r", None, ("rid",), df=rdf), Relation("s", None, ("sid",), df=sdf)), tuple(sels), (JoinOn("j", "r", "k", "s", "m"),))
    return (q.node("RSJ") if loose else q), brute(r, s, range(n_r), range(n_s), loose)


HARD = {
    "first": strategies.join_first,
    "fused": strategies.fused,
    "cogroup": lambda q: strategies.fused(q, "cogroup"),
    "keywise": lambda q: strategies.keywise(q, ("R", "S")),
    "salted": lambda q: strategies.keywise(q, ("R", "S"), salt=3),
    "rounds": lambda q: strategies.sorted_rounds(q, start=0.05, growth=2.0),
    "witness": strategies.witness,
}


@pytest.mark.parametrize("name", HARD)
def test_hard_joins(spark, name):
    for seed, (n_r, n_s) in enumerate([(2, 2), (1, 1), (3, 1)]):
        q, want = random_query(spark, seed, n_r, n_s)
        assert sorted(map(tuple, HARD[name](q).collect())) == want


@pytest.mark.parametrize("name", ["block", "band", "plain"])
def test_loose_join(spark, name):
    q, want = random_query(spark, 7, 1, 1, loose=True)
    how = {"block": block_descent.run, "band": block_descent.band, "plain": lambda q: block_descent.run(q, prevalue=False, box_witness=False)}[name]
    assert sorted(map(tuple, how(q).collect())) == want


@pytest.mark.parametrize("bits", [1, 3, 5])
def test_descent_depth(spark, bits):
    q, want = random_query(spark, 11, 1, 1, loose=True)
    stats = block_descent.Descent()
    vectors = block_descent.vectors(q, bits=bits, prevalue=False, box_witness=bits != 3, stats=stats, leaf_pairs=-1)
    assert sorted(map(tuple, block_descent.loose_answers(q, vectors).collect())) == want
    assert [x["level"] for x in stats.log] == list(range(1, bits + 1))


def test_depth_grows_with_rows(spark):
    q, _ = random_query(spark, 11, 1, 1, loose=True)
    few, many = spark.range(1000), spark.range(4096 << 9)
    assert block_descent.depth(q, {"r": few, "s": few}) == 2
    assert block_descent.depth(q, {"r": few, "s": many}) == 5  # two attributes share nine doublings


@pytest.mark.parametrize("node", ["J", "RJ", "RSJ"])
def test_loose_join_of_fractions(spark, node):
    rnd = random.Random(3)
    r = [(i, rnd.choice([0.1, 0.2, 0.3]) * rnd.randint(1, 9), rnd.randint(0, 2)) for i in range(25)] + [(25, None, 0), (26, float("nan"), 0)]
    s = [(i, rnd.uniform(1, 3), rnd.randint(0, 2)) for i in range(25)] + [(25, float("nan"), 0), (26, 2.0, 0), (27, 2.0, 0)]
    q = RelaxQuery(
        (Relation("r", None, ("rid",), df=spark.createDataFrame(r, "rid int, k double, a0 int")), Relation("s", None, ("sid",), df=spark.createDataFrame(s, "sid int, m double, b0 int"))),
        (Sel("a0", "r", "a0", "<=", 0), Sel("b0", "s", "b0", "=", 0)),
        (JoinOn("j", "r", "k", "s", "m"),),
    ).node(node)
    rows = [(i, j, a, b, abs(x - y)) for i, x, a in r for j, y, b in s if x is not None and x == x and y == y and ("R" in node or a == 0) and ("S" in node or b == 0)]
    loose = [c for c, on in ((2, "R" in node), (3, "S" in node), (4, True)) if on]
    vs = {tuple(float(p[c]) for c in loose) for p in rows}
    best = {a for a in vs if not any(all(x <= y for x, y in zip(b, a)) and a != b for b in vs)}
    want = sorted((p[0], p[1], *(float(p[c]) for c in loose)) for p in rows if tuple(float(p[c]) for c in loose) in best)
    out = block_descent.run(q)
    assert sorted(map(tuple, out.collect())) == want
    assert "Cartesian" not in out._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("leaf_pairs", [-1, 10**6])
def test_best_first_is_prefix(spark, leaf_pairs):
    q, want = random_query(spark, 9, 1, 1, loose=True)
    weights = {"a0": 1.0, "b0": 0.5, "j": 0.25}
    got = [tuple(r) for r in block_descent.best_first(q, weights, 4, chunk=1, leaf_pairs=leaf_pairs).select("rid", "sid", *q.dims).collect()]
    assert got == sorted(want, key=lambda p: (p[2] + 0.5 * p[3] + 0.25 * p[4], *p[2:], *p[:2]))[:4]


def test_plans(spark, data):
    q = w.w1().bind(spark, data)
    plan = q.pairs(strategies.slim_sides(q))._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan
    assert "o_custkey" not in plan and "l_suppkey" not in plan  # payload isn't read before it is needed
    hard = w.w1().relax("ext").bind(spark, data).pairs()._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters" in hard and "LessThanOrEqual(o_totalprice,2000.0)" in hard


@pytest.mark.parametrize("name", ["sky_fused", "sky_correlated_sorted_rounds", "topk_orders_keywise", "multi_join3", "multi_join3_keywise", "measure_side_local_recall", "nonnum_priority", "lattice_profile", "events_window_skyline", "as_of_event", "sql_text", "measure_pruning"])
def test_against_duckdb(spark, data, name):
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events".split():
        con.execute(f"create view {t} as select * from '{data}/{t}.parquet'")
    df = catalog.QUERIES[name](spark, data)
    cols = sorted(df.columns)
    cur = con.execute(catalog.SQL[name])
    names = [d[0] for d in cur.description]
    show = lambda v: repr(round(v, 6)) if isinstance(v, float) else str(v)
    want = sorted([show(r[names.index(c)]) for c in cols] for r in cur.fetchall())
    assert sorted([show(r[c]) for c in cols] for r in df.collect()) == want and sorted(names) == cols


def test_stream_equals_batch(spark, data):
    batch = {tuple(r) for r in catalog.QUERIES["events_window_skyline"](spark, data).collect()}
    got = {tuple(r) for r in catalog.QUERIES["events_stream_skyline"](spark, data).collect()}
    assert got == batch  # windows that are open at the end included


def test_sql_text(spark):
    a = spark.createDataFrame([(1, 5, "x"), (2, 7, "y")], "i int, p int, c string")
    b = spark.createDataFrame([(1, 3), (2, 9)], "i int, q int")
    q = from_sql(spark, "select t.i, u.q from t, u where t.i = u.i and p <= 4 and 8 <= u.q and t.c like '%' and t.p between 0 and 100", {"t": a, "u": b})
    assert [(s.name, s.op, s.value) for s in q.sels] == [("s1", "<=", 4.0), ("s2", ">=", 8.0), ("s3", "between", 0.0)]
    assert sorted(map(tuple, planner.relax(q).select("i", "q").collect())) == [(1, 3), (2, 9)]
    with pytest.raises(ValueError):
        relax_sql(spark, "select 1 from t group by i", {"t": a})
    assert "sky" in twin.skyline_ctes(w.w1())


def test_fold_batches_and_files(spark, tmp_path):
    import numpy as np

    from relaxq.operators.skyline import sort_filter
    from relaxq.sources import tables
    from relaxq.streaming.skyline_stream import fold_batches

    rng = np.random.default_rng(2)
    parts = [rng.integers(0, 30, (60, 3)).astype(float) for _ in range(3)]
    cols = ["rx_a", "rx_b", "rx_c"]
    for k, v in enumerate(parts):
        spark.createDataFrame([tuple(map(float, r)) for r in v], cols).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    source = spark.readStream.schema("rx_a double, rx_b double, rx_c double").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    q = fold_batches(source, cols, str(tmp_path / "state"))()
    q.processAllAvailable()
    q.stop()
    last = sorted((tmp_path / "state").glob("state-*"), key=lambda p: int(p.name.split("-")[1]))[-1]
    assert {tuple(r) for r in spark.read.parquet(str(last)).collect()} == {tuple(r) for r in sort_filter(np.concatenate(parts))}
    df = spark.createDataFrame([(3, "c"), (1, "a"), (2, "b")], "i int, t string")
    tables.write_sorted(df, str(tmp_path / "s"), ["i"], 2)
    assert tables.read_any(spark, str(tmp_path / "s")).count() == 3
    df.write.mode("overwrite").json(str(tmp_path / "j"))
    assert tables.read_any(spark, str(tmp_path / "j"), "json", "i int, t string").where("i = 2").first()["t"] == "b"
    with pytest.raises(ValueError):
        tables.read_any(spark, "x", "csv")


def test_seeded_data_and_measures(spark):
    from relaxq import measures
    from relaxq.sources.synthetic import generated

    r, s = generated(spark, "correlated", 200, 3, seed=5)
    again, _ = generated(spark, "correlated", 200, 3, seed=5)
    assert r.exceptAll(again).count() == 0 and 0 <= r.agg({"a": "min"}).first()[0] and s.count() > 200
    q = RelaxQuery((Relation("r", None, ("a",), df=r), Relation("s", None, ("line",), df=s)), tuple(Sel(x, "r" if x in "ab" else "s", x, "=", 0.0) for x in "abde"), (JoinOn("k", "r", "key", "s", "key"),))
    row = measures.answer_counts(q).first()
    assert row["n_pairs"] == s.count() and row["n_answers"] >= row["n_vectors"] > 0
    log = measures.sorted_access_log(q)
    assert log and log[-1]["stopped"] in ("witness", "drained")
    assert len(w.query_grid(w.w1())) == 16
