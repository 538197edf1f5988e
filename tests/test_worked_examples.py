"""The worked examples: amounts, every lattice node, the record-by-record trace, the side-local pitfall, bounds."""

import pytest
from pyspark.sql import functions as F

from relaxq import baselines, catalog
from relaxq.functions.metric import amount
from relaxq.operators import boxes
from relaxq.plans import lattice, planner, strategies
from relaxq.query import JoinOn, Relation, RelaxQuery, Sel

WANT = {
    "R": [(3, 3, 25.0)],
    "S": [(2, 1, 2.0)],
    "J": [(1, 2, 565.0)],
    "RS": [(2, 1, 0.0, 2.0), (3, 3, 25.0, 0.0)],
    "RJ": [(1, 2, 0.0, 565.0), (3, 3, 25.0, 0.0)],
    "SJ": [(1, 2, 0.0, 565.0), (2, 1, 2.0, 0.0)],
    "RSJ": [(1, 2, 0.0, 0.0, 565.0), (2, 1, 0.0, 2.0, 0.0), (3, 3, 25.0, 0.0, 0.0)],
}


@pytest.mark.parametrize("node", WANT)
def test_nodes(spark, node):
    assert sorted(map(tuple, planner.relax(catalog.running_example(spark, node)).collect())) == WANT[node]


def test_walk_and_pitfall(spark):
    q = catalog.running_example(spark, "RS")
    assert planner.is_empty(q)
    assert lattice.diagnose(q).case == "1"
    out = lattice.walk(q)
    assert out.node == "J" and out.visited == ["J"] and [tuple(r) for r in out.result.collect()] == WANT["J"]
    assert baselines.side_local(q).count() == 0
    assert lattice.highest_nodes(q) == ["R", "S", "J"]


def test_record_by_record_trace():
    r, s = catalog._R4, catalog._S4
    gap = lambda i, v: lambda row: abs(row[i] - v)
    made, seen = strategies.trace(r, s, [gap(0, 10), gap(1, 30)], [gap(1, 70), gap(2, 90)], lambda x, y: x[2] == y[0])
    assert made == [("R", 0), ("R", 1), ("S", 3), ("S", 3), ("R", 1)]
    assert {(0, 3), (1, 3)} <= seen


def test_interval_gap(spark):
    cases = [((0, 10), (4, 5), 0), ((0, 1), (3, 4), 2), ((float("-inf"), 95), (120, 130), 25), ((0, 2), (2, 5), 0)]
    for a, b, want in cases:
        got = spark.range(1).select(boxes.interval_gap(*(F.lit(float(x)) for x in (*a, *b)))).first()[0]
        assert got == want
    lo, hi = boxes.sel_bounds((float("-inf"), 95.0), F.lit(120.0), F.lit(130.0))
    assert tuple(spark.range(1).select(lo, hi).first()) == (25.0, 35.0)


@pytest.mark.parametrize("op", ["=", "<", "<=", ">", ">="])
def test_bounds_hold_amounts(spark, op):
    j = JoinOn("k", "a", "x", "b", "y", op)
    rows = [(float(x), float(y)) for x in range(-3, 4) for y in range(-1, 6)]
    df = spark.createDataFrame(rows, "jl_k double, jr_k double").withColumn("v", amount(j))
    box = df.agg(*(f(c).alias(f"{n}_{c}") for c in ("jl_k", "jr_k") for n, f in (("lo", F.min), ("hi", F.max))), F.min("v").alias("least"), F.max("v").alias("most"))
    lo, hi = boxes.join_bounds(op, *(F.col(f"{e}_{c}") for c in ("jl_k", "jr_k") for e in ("lo", "hi")))
    r = box.select("least", "most", lo.alias("lo"), hi.alias("hi")).first()
    assert r["lo"] <= r["least"] and r["most"] <= r["hi"]


def test_strict_boundary_and_nulls(spark):
    df = spark.createDataFrame([(1, 5.0), (2, 4.0), (3, None), (4, float("nan"))], "id int, x double")
    one = spark.createDataFrame([(1,)], "k int")

    def ask(sel):
        r = Relation("t", None, ("id",), df=df.withColumn("k", F.lit(1)))
        return RelaxQuery((r, Relation("u", None, ("k",), df=one)), (sel,), (JoinOn("j", "t", "k", "u", "k"),))

    assert [r["id"] for r in planner.relax(ask(Sel("s", "t", "x", "<", 4.0))).collect()] == [2]
    got = planner.relax(ask(Sel("s", "t", "x", "<", 4.0, step=1.0))).collect()
    assert [(r["id"], r["rx_s"]) for r in got] == [(2, 1.0)]
    assert planner.is_empty(ask(Sel("s", "t", "x", "<", 4.0)))


def test_bad_queries():
    with pytest.raises(ValueError):
        Sel("s", "t", "x", "~", 1)
    with pytest.raises(ValueError):
        RelaxQuery((Relation("t"),), (Sel("s", "u", "x"),))
