"""Queries that must cover the whole of their tables, held against brute force on small ones."""

import duckdb
import pytest

from relaxq import catalog, twin
from relaxq import workloads as w
from relaxq.baselines import cross_skyline
from relaxq.plans import block_descent, planner
from relaxq.query import JoinOn, Relation, RelaxQuery, Sel


def brute_rows(folder, sql, tables):
    con = duckdb.connect()
    for t in tables:
        con.execute(f"create view {t} as select * from '{folder}/{t}.parquet/*.parquet'")
    cur = con.execute(sql)
    return [d[0] for d in cur.description], cur.fetchall()


def same(df, names, want):
    show = lambda v: repr(round(v, 6)) if isinstance(v, float) else str(v)
    cols = sorted(df.columns)
    assert cols == sorted(names)
    assert sorted([show(r[c]) for c in cols] for r in df.collect()) == sorted([show(r[names.index(c)]) for c in cols] for r in want)


@pytest.fixture(scope="module")
def late_lines(spark, data, tmp_path_factory):
    """The 260 lines of the greatest order keys, as a table of its own."""
    folder = str(tmp_path_factory.mktemp("late"))
    spark.read.parquet(f"{data}/lineitem.parquet").orderBy("l_orderkey", "l_linenumber", ascending=False).limit(260).write.parquet(f"{folder}/lineitem.parquet")
    assert spark.read.parquet(f"{folder}/lineitem.parquet").agg({"l_orderkey": "min"}).first()[0] > 1000
    return folder


BLOCK = {f"sky_block_{q}_{n.lower()}": (q, n) for q, n in [("q1", "SJ"), ("q1", "RSJ"), ("q2", "RJ"), ("q2", "RSJ"), ("q3", "J"), ("q3", "RSJ")]} | {"sky_band_rj": ("q3", "RJ"), "sky_band_rsj": ("q3", "RSJ"), "sky_cross": ("q2", "J")}


@pytest.mark.parametrize("name", BLOCK)
def test_loose_joins_of_all_lines(spark, late_lines, name):
    q, node = BLOCK[name]
    sql = w.w7_sql(twin.skyline_sql(w.w7(q, w.W7_MARKS).node(node)))
    names, want = brute_rows(late_lines, sql, ["lineitem"])
    assert want
    same(catalog.QUERIES[name](spark, late_lines), names, want)


def test_ranked_loose_join_of_all_lines(spark, late_lines):
    sql = w.w7_sql(twin.ranked_sql(w.w7("q3", w.W7_MARKS).node("RSJ"), {"r": 0.15, "s": 0.15, "ship": 0.15}, 10))
    names, want = brute_rows(late_lines, sql, ["lineitem"])
    same(catalog.QUERIES["topk_block_q3"](spark, late_lines), names, want)


STREAMS = ["stream_static_join", "stream_interval_join", "events_stream_skyline"]


@pytest.mark.parametrize("name", STREAMS)
def test_streams_are_drained_whatever_they_take(spark, data, name, monkeypatch):
    from pyspark.sql.streaming.query import StreamingQuery

    wait = StreamingQuery.awaitTermination
    monkeypatch.setattr(StreamingQuery, "awaitTermination", lambda q, timeout=None: wait(q, timeout and 0.001))  # any limit is over at once
    con = duckdb.connect()
    for t in ("events", "customer"):
        con.execute(f"create view {t} as select * from '{data}/{t}.parquet'")
    cur = con.execute(catalog.SQL[name])
    out = catalog.QUERIES[name](spark, data)
    same(out, [d[0] for d in cur.description], cur.fetchall())
    assert "parquet" in out._jdf.queryExecution().executedPlan().toString().lower()  # not rows of the driver


def test_open_windows_of_several_batches(spark, tmp_path):
    from pyspark.sql import functions as F

    from relaxq.streaming import skyline_stream as stream

    for part in ([("2024-01-01 01:00:00", 5.0), ("2024-01-02 01:00:00", 4.0)], [("2024-01-02 02:00:00", 3.0)], [("2024-01-03 01:00:00", 9.0)]):
        spark.createDataFrame(part, "ts string, rx double").select(F.col("ts").cast("timestamp"), "rx").coalesce(1).write.mode("append").parquet(str(tmp_path))
    source = spark.readStream.schema("ts timestamp, rx double").option("maxFilesPerTrigger", 1).parquet(str(tmp_path)).withWatermark("ts", "1 hour")
    per = source.groupBy(F.window("ts", "1 day").alias("w")).agg(F.min("rx").alias("rx")).select("w.start", "rx")
    assert [(r["start"].day, r["rx"]) for r in stream.drain_latest(per, ["start"]).orderBy("start").collect()] == [(1, 5.0), (2, 3.0), (3, 9.0)]


def loose(spark, r, s, kind, **join):
    rdf = spark.createDataFrame([(i, *x) for i, x in enumerate(r)], f"rid int, k {kind}, a int")
    sdf = spark.createDataFrame([(i, *x) for i, x in enumerate(s)], f"sid int, m {kind}, b int")
    return RelaxQuery((Relation("r", None, ("rid",), df=rdf), Relation("s", None, ("sid",), df=sdf)), (Sel("a", "r", "a", "<=", 0), Sel("b", "s", "b", "=", 0)), (JoinOn("j", "r", "k", "s", "m", **join),)).node("RSJ")


@pytest.mark.parametrize("distance", ["abs({l} - {r}) / 10", "least(abs({l} - {r}), 100 - abs({l} - {r}))"])
def test_loose_join_with_a_distance(spark, distance):
    # Only the circular or scaled distance of far operands makes the pair of a = 1 an answer.
    q = loose(spark, [(0, 1), (40, 0), (50, 2)], [(99, 1), (45, 3), (70, 0)], "int", distance=distance)
    want = sorted(map(tuple, cross_skyline(q).collect()))
    for got in (block_descent.run(q, leaf_pairs=-1), block_descent.run(q, bits=3, leaf_pairs=-1), planner.relax(q)):
        assert sorted(map(tuple, got.collect())) == want
    weights = {"a": 1.0, "b": 1.0, "j": 0.1}
    best = block_descent.best_first(q, weights, 2, chunk=1, leaf_pairs=-1).select("rid", "sid", *q.dims).collect()
    assert [tuple(x) for x in best] == sorted(want, key=lambda p: (p[2] + p[3] + 0.1 * p[4], *p[2:], *p[:2]))[:2]
    with pytest.raises(ValueError):
        block_descent.band(q)


def test_loose_join_of_texts(spark):
    q = loose(spark, [("ab", 1), ("abc", 0)], [("ab", 0), ("xyz", 1)], "string", distance="levenshtein({l}, {r})")
    assert sorted(map(tuple, block_descent.run(q, leaf_pairs=-1).collect())) == sorted(map(tuple, cross_skyline(q).collect())) == [(0, 0, 1.0, 0.0, 0.0), (1, 0, 0.0, 0.0, 1.0)]


def test_loose_strict_join_with_a_step(spark):
    q = loose(spark, [(5, 0), (1, 1)], [(5, 0)], "int", op="<", step=10.0)
    assert sorted(map(tuple, block_descent.run(q, leaf_pairs=-1).collect())) == sorted(map(tuple, cross_skyline(q).collect())) == [(0, 0, 0.0, 0.0, 10.0), (1, 0, 1.0, 0.0, 0.0)]


@pytest.mark.parametrize("name", ["sky_join_first_nl", "sky_size_15_of_15"])
def test_orders_of_any_key(spark, data, tmp_path, name):
    for t, key in (("orders", "o_orderkey"), ("lineitem", "l_orderkey")):
        rows = spark.read.parquet(f"{data}/{t}.parquet").where(f"{key} >= 1400")
        rows.withColumn(key, rows[key] + 100_000).write.parquet(f"{tmp_path}/{t}.parquet")
    names, want = brute_rows(tmp_path, catalog.SQL[name], ["orders", "lineitem"])
    assert want
    same(catalog.QUERIES[name](spark, str(tmp_path)), names, want)
    assert len(want) == len(brute_rows(tmp_path, catalog.SQL["sky_fused"], ["orders", "lineitem"])[1])
