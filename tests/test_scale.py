"""Hot groups, bounded kernels, ranked scans, streams of several batches: each against a plain version."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from relaxq import measures, storage
from relaxq import workloads as w
from relaxq.operators import grouped
from relaxq.operators import skyline as sk
from relaxq.plans import block_descent, lattice, planner, strategies, topk
from relaxq.query import JoinOn, Relation, RelaxQuery, Sel
from relaxq.streaming import skyline_stream as stream


def best(rows):
    return {a for a in rows if not any(all(x <= y for x, y in zip(b, a)) and b != a for b in rows)}


def by_key(rows):
    out = set()
    for k in {r[0] for r in rows}:
        out |= {(k, *v) for v in best({r[1:] for r in rows if r[0] == k})}
    return out


@pytest.mark.parametrize("dims", [1, 2, 3])
@pytest.mark.parametrize("options", [{}, {"hot": 10}, {"salt": 4}, {"salt": 1}])
def test_one_key_with_most_rows(spark, dims, options):
    rnd = random.Random(dims)
    rows = list({(None if rnd.random() < 0.05 else 7 if rnd.random() < 0.9 else rnd.randint(0, 30), *(float(rnd.randint(0, 9)) for _ in range(dims))) for _ in range(600)})
    cols = [f"rx_{i}" for i in range(dims)]
    df = spark.createDataFrame(rows, f"k int, {', '.join(f'{c} double' for c in cols)}").repartition(3)
    got = [tuple(r) for r in grouped.prune_side(df, ["k"], cols, **options).collect()]
    assert len(got) == len(set(got)) and set(got) == by_key(rows)


def test_groups_across_batches(spark):
    rng = np.random.default_rng(1)
    v = rng.integers(0, 50, (30_000, 3)).astype(float)
    key = np.where(rng.random(30_000) < 0.9, 0, rng.integers(1, 2000, 30_000))
    rows = {(int(k), *map(float, x)) for k, x in zip(key, v, strict=True)}
    df = spark.createDataFrame(list(rows), "k int, rx_a double, rx_b double, rx_c double")
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "500")
    try:
        got = {tuple(r) for r in grouped.prune_side(df, ["k"], ["rx_a", "rx_b", "rx_c"]).collect()}
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
    hot = {tuple(map(float, x)) for x in sk.sort_filter(np.array([r[1:] for r in rows if r[0] == 0]))}
    assert {r[1:] for r in got if r[0] == 0} == hot
    assert {r for r in got if r[0] in range(1, 60)} == by_key({r for r in rows if r[0] in range(1, 60)})


def test_hot_buckets(spark):
    rnd = random.Random(5)
    r = [(7 if rnd.random() < 0.9 else rnd.randint(0, 5), rnd.randint(0, 30), rnd.randint(0, 30)) for _ in range(150)]
    s = [(7 if rnd.random() < 0.9 else rnd.randint(0, 5), rnd.randint(0, 30)) for _ in range(150)]
    q = RelaxQuery(
        (Relation("r", None, ("k",), df=spark.createDataFrame(r, "k int, a int, b int")), Relation("s", None, ("m",), df=spark.createDataFrame(s, "m int, c int"))),
        tuple(Sel(x, "r" if x in "ab" else "s", x, "<=", 0) for x in "abc"),
        (JoinOn("j", "r", "k", "s", "m"),),
    )
    want = best({(float(a), float(b), float(c)) for k, a, b in r for m, c in s if k == m})
    for hot in (10, 10**6):
        assert {tuple(x) for x in strategies.bucketed_vectors(q, hot=hot).collect()} == want


def test_blocks_of_equal_sums(spark):
    rows = [(float(i), float(200 - i), 1.0) for i in range(200)] + [(float(i), float(201 - i), 2.0) for i in range(200)]
    cols = ["rx_a", "rx_b", "rx_c"]
    df = spark.createDataFrame(rows, cols).repartition(4)
    assert {tuple(r) for r in sk.merge(df, cols, limit=40, at_once=5).collect()} == best(set(rows))


@pytest.mark.parametrize("strategy", ["join_first", "fused", "keywise", "keywise_both", "sorted_rounds", "witness"])
def test_ranked_inside_strategies(spark, data, strategy, monkeypatch):
    q = w.w1().bind(spark, data)
    every = strategies.fused_vectors(q).select(*q.dims).toArrow()
    v = np.column_stack([every[d].to_numpy() for d in q.dims])
    for weights in (w.WEIGHTS, {"day": 1.0}, {}):
        x = np.array([weights.get(d.removeprefix("rx_"), 0.0) for d in q.dims])
        want = sorted(map(tuple, v), key=lambda r: (sum(a * b for a, b in zip(x, r)), *r))[:12]
        monkeypatch.setattr(topk, "SCANNED", 4096 if weights else 48)
        got = [tuple(r) for r in topk.ranked_vectors(q, weights, 12, strategy).select(*q.dims).collect()]
        assert got == want


def test_a_scan_that_finds_too_few_goes_on(spark, data):
    q, stats = w.w2("correlated").bind(spark, data), topk.Scan()
    got = topk._scanned(q.pairs(strategies.slim_sides(q)), q, {"a": 1.0}, 60, stats, scanned=60)
    assert [x["scanned"] for x in stats.log][:2] == [240, 3840] and len(stats.log) == 3
    assert got.count() == min(60, strategies.fused_vectors(q).count())
    with pytest.raises(ValueError):
        topk.ranked_vectors(q, {"a": -1.0}, 3)


def test_sorted_access_needs_lists(spark, data):
    q = w.w1().bind(spark, data)
    dear = RelaxQuery(q.relations, (*q.sels[:-1], Sel("qty", "l", "l_quantity", ">=", 50, sortable=False)), q.joins)
    with pytest.raises(ValueError):
        strategies.sorted_rounds(dear)
    assert strategies.fused(dear).count() == planner.relax(q).count()


def test_known_vectors_prune_and_lose_nothing(spark, data):
    q = w.w10(-1500, 9500).node("RJ").bind(spark, data)
    want = sorted(map(tuple, planner.relax(q).collect()))
    above = np.array([[x[d] for d in q.dims] for x in planner.relax(w.w10(-1500, 9500).node("RJ").bind(spark, data)).collect()])
    found, codes, coded = block_descent.search(q, known_vectors=above)
    assert sorted(map(tuple, block_descent.loose_answers(q, found, (codes, coded)).collect())) == want
    out = lattice.walk(w.w10(-1500, 9500).bind(spark, data), k=3, weights={"cbal": 1.0})
    assert out.visited[0] == "R" and out.result.count() <= 3


def test_streams_of_several_batches(spark, tmp_path):
    rnd = random.Random(3)
    parts = [[(k * 40_000 + rnd.randint(0, 30_000), rnd.choice("ab"), float(rnd.randint(0, 30)), float(rnd.randint(0, 30))) for _ in range(80)] for k in range(4)]
    for rows in parts:
        df = spark.createDataFrame(rows, "sec long, key string, rx_a double, rx_b double")
        df.select(F.timestamp_seconds("sec").alias("ts"), "key", "rx_a", "rx_b").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    source = spark.readStream.schema("ts timestamp, key string, rx_a double, rx_b double").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    rows = [r for p in parts for r in p]
    running = stream.drain_latest(stream.running_skyline(source, "key", ["rx_a", "rx_b"]), ["key"])
    assert sorted(map(tuple, running.collect())) == sorted(by_key({(k, a, b) for _, k, a, b in rows}))
    windows = stream.drain_latest(stream.running_windows(source, "ts", "6 hours", "10 days", ["rx_a", "rx_b"]), ["start", "end"])
    got = sorted((int(r["start"].timestamp()) // 21_600, r["rx_a"], r["rx_b"]) for r in windows.collect())
    assert got == sorted(by_key({(s // 21_600, a, b) for s, _, a, b in rows}))


def test_scratch_goes(spark, data):
    with storage.scratch(spark) as path:
        kept = storage.cut(spark.range(5))
        assert kept.count() == 5 and kept._cut_path.startswith(path)
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    assert not at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(at)


def test_costs_of_a_run(spark, data):
    q = w.w1().bind(spark, data)
    cost = measures.stage_costs(spark, lambda: strategies.fused(q))
    assert cost["stages"] > 0 and cost["shuffled"] > 0
    assert measures.comparisons(q).count() == 2
