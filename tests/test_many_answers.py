"""Skylines of very many answers: sets of bits instead of pairs, slices of the merge, tuples of small sides dealt to several tasks."""

import numpy as np
import pytest

from relaxq import experiments, measures
from relaxq import workloads as w
from relaxq.baselines import cross_skyline
from relaxq.operators import skyline as sk
from relaxq.plans import block_descent
from relaxq.query import JoinOn, Relation, RelaxQuery, Sel


def plain(rows, others):
    out = np.zeros(len(rows), dtype=bool)
    for at in range(0, len(rows), 256):
        r = rows[at : at + 256, None, :]
        out[at : at + 256] = ((others[None] <= r).all(axis=2) & (others[None] < r).any(axis=2)).any(axis=1)
    return out


def opposed(n, dims, seed=1):
    """Vectors near a line on which every other attribute falls as the rest rise."""
    rng = np.random.default_rng(seed)
    h = rng.integers(0, 997, n)
    return np.column_stack([(9 * (996 - h if k % 2 else h) + rng.integers(0, 997, n)) / 9970 for k in range(dims)])


@pytest.mark.parametrize(("dims", "values"), [(1, 9), (2, 5), (3, 300), (4, 8), (6, 3), (6, 4000)])
def test_sets_of_bits_equal_comparisons(dims, values):
    rng = np.random.default_rng(dims * values)
    a, b = (rng.integers(0, values, (3000, dims)).astype(float) for _ in range(2))
    b[::7] += values / 2
    b[::11, 0], b[::13, -1], a[::17, 0] = np.inf, -np.inf, -np.inf
    want = plain(a, b)
    assert (sk._dominated_by_bits(a, b) == want).all() and (sk.dominated_by(a, b) == want).all()
    b[::5, 0] = np.nan  # can't be measured: beats nothing
    assert (sk.dominated_by(a, b) == plain(a, b)).all()


def test_many_answers_are_not_compared_pair_by_pair(monkeypatch):
    asked, bits = [], sk._dominated_by_bits
    monkeypatch.setattr(sk, "_dominated_by_bits", lambda r, o, *more: asked.append(len(r) * len(o)) or bits(r, o, *more))
    x = np.random.default_rng(2).random((40_000, 2)).round(6)
    plane = np.unique(np.column_stack([x, 2 - x.sum(axis=1).round(6)]).round(6), axis=0)
    assert len(sk.sort_filter(plane)) == len(plane) and sum(asked) > 0.8 * len(plane) ** 2 / 2
    v = opposed(20_000, 6)
    want = {tuple(r) for r in v[~plain(v, v)]}
    window = sk.Window(6)
    for at in range(0, len(v), 3000):
        window.update(v[at : at + 3000])
        window.update(v[at : at + 100])  # once more: equal vectors are one
    assert len(window.rows) == len(want) and {tuple(r) for r in window.rows} == {tuple(r) for r in sk.sort_filter(v)} == want


def test_a_window_goes_on_from_given_rows():
    window = sk.Window(2)
    window.rows = np.array([[1.0, 3.0], [3.0, 1.0]])
    window.front = sk.witnesses(window.rows)
    window.update(np.array([[0.5, 2.0], [4.0, 4.0]]))
    assert {tuple(r) for r in window.rows} == {(0.5, 2.0), (3.0, 1.0)} and window.tally[0] > 4


def test_merge_reduces_slices_before_they_test_each_other(spark, monkeypatch):
    cols = [f"rx_{k}" for k in "abcd"]
    v = opposed(6000, 4)
    stored, cut = [], sk.cut
    monkeypatch.setattr(sk, "cut", lambda df: stored.append(cut(df)) or stored[-1])
    df = spark.createDataFrame(v.tolist(), cols).repartition(6)
    got = {tuple(r) for r in sk.merge(df, cols, limit=1000, at_once=50).collect()}
    want = {tuple(r) for r in v[~plain(v, v)]}
    assert got == want
    blocks = next(x for x in stored if "place" in x.columns)
    assert len(want) <= blocks.count() < 3 * len(want) < 6000


def test_tuples_of_small_sides_are_dealt_to_tasks(spark, monkeypatch):
    rng = np.random.default_rng(6)
    sides = [spark.createDataFrame([(i, int(rng.integers(0, 3)), float(rng.integers(-50, 50))) for i in range(n)], "id int, nation int, bal double").coalesce(1) for n in (300, 90)]
    rels = tuple(Relation(a, None, ("id",), df=x) for a, x in zip("cs", sides, strict=True))
    sels = (Sel("cbal", "c", "bal", "<=", -60), Sel("sbal", "s", "bal", ">=", 60))
    q = RelaxQuery(rels, sels, (JoinOn("rich", "c", "bal", "s", "bal", ">="), JoinOn("nation", "c", "nation", "s", "nation"))).relax("cbal", "sbal", "rich")
    asked, search = [], block_descent._undominated
    monkeypatch.setattr(block_descent, "_undominated", lambda df, cols, against: asked.append(df.rdd.getNumPartitions()) or search(df, cols, against))
    got = sorted(map(tuple, block_descent.run(q).collect()))
    assert asked[-1] > 1 and got == sorted(map(tuple, cross_skyline(q).collect())) and len(got) > 1000


@pytest.mark.parametrize("dims", [1, 3, 6])
def test_a_sieve_strikes_what_its_vectors_dominate(dims):
    few, rows = opposed(900, dims), opposed(5000, dims, seed=2)
    rows[:50] = few[:50]
    assert (sk.Sieve(few, 8).beaten(rows) == plain(rows, few)).all()
    assert not sk.Sieve(few[:0]).beaten(rows).any() and sk.Sieve(few[:1]).beaten(rows[:0]).size == 0
    best = {tuple(x) for x in few[~plain(few, few)]}
    assert {tuple(x) for x in sk.known_best(few)} == best
    tallied = sk.Tallied(dims, 1500)
    for at in range(0, len(rows), 700):
        tallied.add(rows[at : at + 700])
        tallied.add(rows[at : at + 100])
    tallied.gather()
    again = np.concatenate([rows, *(rows[at : at + 100] for at in range(0, len(rows), 700))])
    want = {tuple(x): int((again == x).all(axis=1).sum()) for x in rows[~plain(rows, rows)]}
    assert {tuple(x): n for x, n in zip(tallied.v, tallied.n)} == want


@pytest.mark.parametrize("tuples", [150, 10**9])
def test_settings_are_counted_in_one_join(spark, monkeypatch, tuples):
    rnd = np.random.default_rng(8)
    nan, rows = float("nan"), {}
    for a, n in (("x", 400), ("y", 1600)):
        v = opposed(n, 3, seed=n).round(2)
        rows[a] = [(int(rnd.integers(0, 300)), *(None if u < 0.05 else nan if u < 0.1 else float(z) for z, u in zip(r, rnd.random(3)))) for r in v]
    dfs = {a: spark.createDataFrame(r, f"k_{a} int, {a}1 double, {a}2 double, {a}3 double").repartition(3) for a, r in rows.items()}
    rels = tuple(Relation(a, None, (f"k_{a}",), df=df) for a, df in dfs.items())
    sels = {c: Sel(c, c[0], c, "=", 0.0) for c in ("y2", "x1", "y1", "x2", "x3", "y3")}
    join = (JoinOn("on", "x", "k_x", "y", "k_y"),)
    settings = {n: RelaxQuery(rels, tuple(sels[c] for c in names.split()), join) for n, names in {2: "x1 y1", 3: "y2 x2 x1", 6: "y2 x1 y1 x2 x3 y3"}.items()}
    want = {n: tuple(measures.answer_counts(q).first()) for n, q in settings.items()}
    asked, sieve = [], measures.Sieve
    monkeypatch.setattr(measures, "Sieve", lambda v: asked.append(len(v)) or sieve(v))
    monkeypatch.setattr(measures, "answer_counts", None)
    out = measures.counts_together(settings, tuples)
    assert {r["setting"]: tuple(r)[:3] for r in out.collect()} == want and len(asked) == (3 if tuples == 150 else 0)
    none = {n: RelaxQuery((rels[0], Relation("y", None, ("k_y",), df=dfs["y"])), q.sels, (JoinOn("on", "x", "k_x + 1000", "y", "k_y"),)) for n, q in settings.items()}
    assert [tuple(r) for r in measures.counts_together({2: none[2]}).collect()] == [(0, 0, 0, 2)]


def test_the_curves_of_counts_make_one_join(spark, data, monkeypatch):
    joined, pairs = [], RelaxQuery.pairs
    monkeypatch.setattr(RelaxQuery, "pairs", lambda q, *more: joined.append(q) or pairs(q, *more))
    got = {r["setting"]: tuple(r)[:3] for r in experiments.QUERIES["measure_counts_anticorrelated_by_conditions"](spark, data).collect()}
    assert len(joined) == 1
    assert got == {n: tuple(measures.answer_counts(w.w2("anticorrelated", w.SPREAD[n]).bind(spark, data)).first()) for n in range(2, 7)}
