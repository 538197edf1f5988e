"""Tuples meet vectors where they lie."""

from relaxq.plans import block_descent
from relaxq.query import JoinOn, Relation, RelaxQuery, Sel


def test_tuples_are_not_shuffled_to_meet_many_vectors(spark, monkeypatch):
    monkeypatch.setattr(block_descent, "MERGE_ROWS", 5)
    a = spark.createDataFrame([(i, i % 3, float(i)) for i in range(60)], "k int, n int, v double")
    q = RelaxQuery(
        (Relation("c", None, ("k",), df=a), Relation("s", None, ("k",), df=a)),
        (Sel("x", "c", "v", "<=", -10), Sel("y", "s", "v", ">=", 100)),
        (JoinOn("rich", "c", "v", "s", "v", ">="), JoinOn("same", "c", "n", "s", "n")),
    ).relax("x", "y", "rich")
    old = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        found, codes, coded = block_descent.search(q)
        assert found.count() > 5
        out = block_descent.loose_answers(q, found, (codes, coded))
        plan = out._jdf.queryExecution().executedPlan().toString()
        last = next(line for line in plan.splitlines() if "LeftSemi" in line)
        assert "BroadcastHashJoin" in last
        got = sorted((r["rx_x"], r["rx_y"], r["rx_rich"]) for r in out.collect())
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", old)
    every = [(i + 10.0, 100.0 - j, max(0.0, float(j - i))) for i in range(60) for j in range(60) if i % 3 == j % 3]
    want = sorted(v for v in every if not any(o != v and all(p <= r for p, r in zip(o, v)) for o in every))
    assert got == want and len(got) > 100
