"""Sessions that hold all rows, nested loops inside blocks, counts beyond a bigint."""

import datetime
import random

import pytest
from pyspark.sql import functions as F

from relaxq.baselines import cross_skyline
from relaxq.plans import block_descent, lattice, strategies
from relaxq.query import JoinOn, Relation, RelaxQuery, Sel
from relaxq.streaming import skyline_stream as stream


def best(rows):
    return {a for a in rows if not any(all(x <= y for x, y in zip(b, a)) and b != a for b in rows)}


@pytest.mark.parametrize("kind", ["timestamp", "timestamp_ntz"])
def test_sessions_are_groups_without_one_list_of_their_rows(spark, kind):
    rnd = random.Random(3)
    zero, gap = datetime.datetime(2023, 12, 31, 23, 50), datetime.timedelta(minutes=20)
    at, rows = zero, []
    for _ in range(600):
        at += datetime.timedelta(minutes=rnd.choice([0, 0, 1, 7, 19, 20, 21, 45]))  # 20 opens a session
        rows.append((at, float(rnd.randint(0, 9)), float(rnd.randint(0, 9))))
    rows.append((None, 0.0, 0.0))
    df = spark.createDataFrame(rows, "ts timestamp_ntz, a double, b double").repartition(3).withColumn("ts", F.col("ts").cast(kind))
    sessions, last = [], None
    for r in sorted(r for r in rows if r[0]):
        if last is None or r[0] - last >= gap:
            sessions.append([])
        sessions[-1].append(r)
        last = r[0]
    want = {(s[0][0], s[-1][0] + gap, *v) for s in sessions for v in best({r[1:] for r in s})}
    out = stream.session_skyline(df, "ts", "20 minutes", ["a", "b"])
    assert dict(out.dtypes)["start"] == dict(out.dtypes)["end"] == kind
    got = [tuple(r) for r in out.withColumns({c: F.col(c).cast("timestamp_ntz") for c in ("start", "end")}).collect()]
    assert len(got) == len(set(got)) and set(got) == want
    assert "collect_set" not in out._jdf.queryExecution().toString()
    assert stream.session_skyline(df.where("false"), "ts", "20 minutes", ["a", "b"]).count() == 0


@pytest.mark.parametrize("kinds", [("bigint", "int"), ("string", "string"), ("double", "double")])
def test_nested_loops_compare_inside_blocks(spark, kinds):
    rnd = random.Random(4)
    a, b = ([(i, rnd.randint(0, 60) if rnd.random() < 0.9 else None) for i in range(400)] for _ in range(2))
    left = spark.createDataFrame(a, "i int, k int").withColumn("k", F.col("k").cast(kinds[0]))
    right = spark.createDataFrame(b, "j int, k int").withColumn("k", F.col("k").cast(kinds[1]))
    q = RelaxQuery((Relation("x", None, ("i",), df=left), Relation("y", None, ("j",), df=right)), (Sel("p", "x", "i", "<=", 0),), (JoinOn("on", "x", "k", "y", "k"),))
    got = sorted((r["i"], r["j"]) for r in strategies.stored_pairs(q, "nl").collect())
    assert got == sorted((i, j) for i, k in a for j, m in b if k is not None and k == m)
    sides = {r.alias: q.side(r.alias) for r in q.relations}
    if kinds[0] != "double":
        plan = strategies.nested_loop_pairs(q, sides, 16)._jdf.queryExecution().toString()
        assert "CartesianProduct" not in plan and "NestedLoopJoin" not in plan
        assert sorted((r["i"], r["j"]) for r in strategies.nested_loop_pairs(q, sides, 16).collect()) == got


def test_profile_of_more_tuples_than_a_bigint_counts(spark):
    n = 300_000  # 8.1e21 tuples
    rels = tuple(Relation(a, None, ("id",), df=spark.range(n)) for a in "abcd")
    sels = (Sel("s", "a", "id", "<=", 99_999),)
    joins = tuple(JoinOn(f"{x}{y}", x, "id", y, "id") for x, y in ("ab", "bc", "cd"))
    got = lattice.profile(RelaxQuery(rels, sels, joins))
    assert dict(got.dtypes)["pairs"] == "decimal(38,0)"
    assert {r["mask"]: int(r["pairs"]) for r in got.collect()} == {0: 100_000, 4: 200_000, 1: 100_000 * n**3 - 100_000, 5: 200_000 * n**3 - 200_000}


@pytest.mark.parametrize("loose", [("p", "e", "ck"), ("p", "e", "ok", "in2"), ("p", "e", "in2", "ck")])
def test_hard_joins_are_made_before_the_descent(spark, monkeypatch, loose):
    rnd = random.Random(5)
    c, o, m = ([(i, rnd.randint(0, 30), rnd.randint(0, 9)) for i in range(n)] for n in (20, 60, 90))
    rels = tuple(Relation(a, None, ("k",), df=spark.createDataFrame(x, "k int, f int, v int")) for a, x in (("c", c), ("o", o), ("l", m)))
    sels = (Sel("b", "c", "v", "<=", 6), Sel("p", "o", "v", "<=", -1), Sel("e", "l", "v", ">=", 11))
    joins = (JoinOn("ck", "c", "f", "o", "f"), JoinOn("ok", "o", "k", "l", "f"), JoinOn("in2", "o", "v", "l", "v", ">="))
    q = RelaxQuery(rels, sels, joins).relax(*loose)
    asked, search = [], block_descent.search
    monkeypatch.setattr(block_descent, "search", lambda x, **more: asked.append(len(x.relations)) or search(x, **more))
    got = sorted(map(tuple, block_descent.run(q).collect()))
    assert asked == [2] and got == sorted(map(tuple, cross_skyline(q).collect())) and got
