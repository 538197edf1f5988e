"""Dominance and skyline kernels against a plain double loop."""

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from relaxq.functions.metric import dominates
from relaxq.operators import skyline as sk
from relaxq.plans.topk import first_of_skyline


def brute(v):
    rows = {tuple(r) for r in v}
    return {a for a in rows if not any(all(x <= y for x, y in zip(b, a)) and b != a for b in rows)}


vectors = st.integers(1, 4).flatmap(lambda d: st.lists(st.tuples(*[st.integers(0, 5).map(float)] * d), min_size=1, max_size=60))


@settings(max_examples=80, deadline=None)
@given(vectors)
def test_window_and_sort_filter_equal_brute_force(rows):
    v = np.array(rows)
    want = brute(rows)
    assert {tuple(r) for r in sk.sort_filter(v)} == want
    w = sk.Window(v.shape[1])
    for at in range(0, len(v), 7):
        w.update(v[at : at + 7])
    assert {tuple(r) for r in w.rows} == want


@settings(max_examples=60, deadline=None)
@given(vectors, st.integers(1, 5), st.data())
def test_ranked_kernel_is_prefix_of_skyline(rows, k, draw):
    v = np.array(rows)
    w = np.array([draw.draw(st.sampled_from([0.0, 0.5, 1.0])) for _ in range(v.shape[1])])
    got = [tuple(r) for r in first_of_skyline(v, w, k)]
    want = sorted(brute(rows), key=lambda r: (float(np.array(r) @ w), sum(r), *r))[:k]
    assert [float(np.array(g) @ w) for g in got] == [float(np.array(x) @ w) for x in want]
    assert set(got) <= brute(rows)


def test_buffer_of_k_would_lose_answers():
    one = np.ones(2)
    assert first_of_skyline(np.array([(1, 0), (0, 5), (2, 0)], float), one, 2).tolist() == [[1, 0], [0, 5]]
    assert first_of_skyline(np.array([(3, 1), (1, 3), (6, 0), (1, 1)], float), one, 2).tolist() == [[1, 1], [6, 0]]


def test_every_method_in_spark(spark):
    rng = np.random.default_rng(3)
    for d in (1, 2, 3, 4):
        rows = [tuple(map(float, r)) for r in rng.integers(0, 12, (400, d))]
        cols = [f"rx_{i}" for i in range(d)]
        df = spark.createDataFrame(rows, cols).repartition(5)
        want = brute(rows)
        for method in sk.METHODS:
            assert {tuple(r) for r in sk.skyline(df, cols, method).collect()} == want, (method, d)


def test_grid_merge(spark):
    rng = np.random.default_rng(5)
    rows = [tuple(map(float, r)) for r in rng.integers(0, 40, (500, 3))]
    cols = ["rx_a", "rx_b", "rx_c"]
    df = spark.createDataFrame(rows, cols).repartition(4)
    got = {tuple(r) for r in sk.merge(sk.local_skyline(df, cols), cols, limit=20, at_once=5).collect()}
    assert got == brute(rows)
    assert {tuple(r) for r in sk.merge(sk.local_skyline(df, cols), cols, at_once=5).collect()} == brute(rows)


def test_empty_and_dominates_column(spark):
    cols = ["rx_a", "rx_b", "rx_c"]
    empty = spark.createDataFrame([], "rx_a double, rx_b double, rx_c double")
    assert sk.skyline(empty, cols).count() == 0 and sk.skyline(empty, cols[:2]).count() == 0 and sk.skyline(empty, cols[:1]).count() == 0
    df = spark.createDataFrame([(1.0, 2.0, 1.0, 2.0), (1.0, 1.0, 1.0, 2.0), (0.0, 3.0, 1.0, 2.0)], "a double, b double, c double, d double")
    got = [r[0] for r in df.select(dominates([F.col("a"), F.col("b")], [F.col("c"), F.col("d")])).collect()]
    assert got == [False, True, False]
