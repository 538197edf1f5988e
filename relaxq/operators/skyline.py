"""Skyline kernels over vectors (columns of doubles; smaller is better; ties stay).

All follow one law: the skyline of a union is the skyline of the parts' skylines. So each task reduces its own
vectors first, and what is left is merged without gathering all of it in one task.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from relaxq.session import ship
from relaxq.storage import cut

BLOCK = 512
#: Survivors up to which the final test holds all of them beside each block of them (8 bytes a dimension).
MERGE_ROWS = 100_000
#: Survivors that one process finishes at once.
AT_ONCE = 20_000
METHODS = ("auto", "sfs", "bnl", "least", "staircase", "anti")
#: Pairs of vectors from which sets of bits stand in for comparing them one by one.
BIT_PAIRS = 1 << 22
#: Vectors that one table of bits holds (256 thresholds a dimension: 2 MB each).
BIT_ROWS = 1 << 16
#: Vectors gathered before a large running skyline takes them in.
PENDING = 4096


def dominated_by(rows: np.ndarray, others: np.ndarray, cells: int = 8_000_000, tally: list[int] | None = None) -> np.ndarray:
    """Which rows some other row dominates: not above it anywhere and below it somewhere. `tally[0]` grows by the comparisons made."""
    out = np.zeros(len(rows), dtype=bool)
    if not len(others) or not len(rows):
        return out
    at, step = 0, 128  # a few first: most of what will fall, falls to them
    measured = None  # no NaN anywhere
    while at < len(others):
        live = np.flatnonzero(~out)
        if not len(live):
            break
        if at and len(live) * (len(others) - at) >= BIT_PAIRS and len(live) >= 256:
            measured = not (np.isnan(rows).any() or np.isnan(others).any()) if measured is None else measured
            if measured:
                o = others[at : at + min(BIT_ROWS, 8 * at)]
                if tally is not None:
                    tally[0] += len(live) * len(o)
                out[live] = _dominated_by_bits(rows[live], o)
                at += len(o)
                continue
        o, r = others[at : at + step], rows[live]
        if tally is not None:
            tally[0] += len(r) * len(o)
        le = np.ones((len(r), len(o)), dtype=bool)
        lt = np.zeros((len(r), len(o)), dtype=bool)
        for k in range(rows.shape[1]):
            le &= o[:, k][None, :] <= r[:, k][:, None]
            lt |= o[:, k][None, :] < r[:, k][:, None]
        out[live] = (le & lt).any(axis=1)
        at += step
        step = max(1, min(4 * step, cells // len(rows)))
    return out


def _dominated_by_bits(rows: np.ndarray, others: np.ndarray, words_at_once: int = 1 << 17) -> np.ndarray:
    """The same for many of both, without NaN. A table has a row of bits for each of up to 256 thresholds of a dimension: which of the
    others lie at or below it. A row's candidates are the intersection of its thresholds' bits, and only these are compared."""
    n, dims = others.shape
    words = -(-n // 64)
    some = min(256, max(16, n // 16))
    tables, places = [], []
    for k in range(dims):
        x = np.sort(others[:, k])
        cuts = np.unique(x[np.linspace(0, n - 1, some).astype(int)])  # the greatest among them
        cell = np.full(words * 64, len(cuts) + 1, dtype=np.uint16)
        cell[:n] = np.searchsorted(cuts, others[:, k])
        held = cell[None, :] <= np.arange(len(cuts) + 1, dtype=np.uint16)[:, None]
        tables.append(np.packbits(held, axis=1, bitorder="little").view("<u8"))
        places.append(np.searchsorted(cuts, rows[:, k]))
    out = np.zeros(len(rows), dtype=bool)
    step = max(1, words_at_once // words)
    order = np.argsort(rows[:, 0], kind="stable")
    for at in range(0, len(rows), step):
        part = order[at : at + step]
        met = tables[0][places[0][part]]
        for k in range(1, dims):
            met &= tables[k][places[k][part]]
        some_word = met != 0
        first = some_word.argmax(axis=1)
        left = np.flatnonzero(some_word[np.arange(len(part)), first])
        out[part[left]] = _beaten(rows[part[left]], others, np.arange(len(left)), first[left], met[left, first[left]])
        left = left[~out[part[left]]]
        some_word[left, first[left]] = False
        r, w = np.nonzero(some_word[left])
        out[part[left]] |= _beaten(rows[part[left]], others, r, w, met[left[r], w])
    return out


def _beaten(rows: np.ndarray, others: np.ndarray, r: np.ndarray, w: np.ndarray, bits: np.ndarray) -> np.ndarray:
    """Which rows one of their candidates dominates: the set bits of word w of row r."""
    pair, bit = np.nonzero(np.unpackbits(np.ascontiguousarray(bits).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little"))
    mine, theirs = r[pair], w[pair] * 64 + bit
    le, lt = np.ones(len(pair), dtype=bool), np.zeros(len(pair), dtype=bool)
    for k in range(rows.shape[1]):
        a, b = others[theirs, k], rows[mine, k]
        le &= a <= b
        lt |= a < b
    out = np.zeros(len(rows), dtype=bool)
    out[mine[le & lt]] = True
    return out


def distinct_rows(v: np.ndarray) -> np.ndarray:
    """In the order of the columns; the sort is by columns, not by rows as bytes."""
    if len(v) < 2:
        return v
    v = v[np.lexsort(tuple(v[:, k] for k in range(v.shape[1] - 1, -1, -1)))]
    return v[np.concatenate([[True], (v[1:] != v[:-1]).any(axis=1)])]


def sorted_order(v: np.ndarray) -> np.ndarray:
    """By sum, then by columns: a dominator never comes after what it dominates, rounding of sums included."""
    return np.lexsort(tuple(v[:, k] for k in range(v.shape[1] - 1, -1, -1)) + (v.sum(axis=1),))


class Window:
    """The running skyline: insert what isn't dominated, evict what the new rows dominate. `tally` counts comparisons of vectors."""

    def __init__(self, dims: int) -> None:
        self.kept = np.empty((0, dims))
        self.pending: list[np.ndarray] = []
        self.waiting = 0
        self.front = np.empty((0, dims))
        self.tally = [0]

    def update(self, batch: np.ndarray) -> None:
        batch = batch[~dominated_by(batch, self.front, tally=self.tally)]
        self.pending.append(batch)
        self.waiting += len(batch)
        if self.waiting >= max(PENDING, len(self.kept) // 2):
            self._take_in()

    def _take_in(self) -> None:
        if not self.waiting:
            return
        new, self.pending, self.waiting = np.concatenate(self.pending), [], 0
        new = sort_filter(new[~dominated_by(new, self.kept, tally=self.tally)], self.tally)
        if len(new):
            kept = np.concatenate([self.kept[~dominated_by(self.kept, new, tally=self.tally)], new])
            self.kept = distinct_rows(kept)
            self.kept = self.kept[sorted_order(self.kept)]
            self.front = witnesses(self.kept)

    @property
    def rows(self) -> np.ndarray:
        self._take_in()
        return self.kept

    @rows.setter
    def rows(self, rows: np.ndarray) -> None:
        self.kept, self.pending, self.waiting = rows, [], 0


def witnesses(v: np.ndarray, most: int = 192) -> np.ndarray:
    """A few strong and diverse vectors: least sums, least in each dimension, and a spread over the order of the first."""
    if len(v) <= most:
        return v
    total = np.argsort(v.sum(axis=1), kind="stable")[: most // 3]
    least = [i for k in range(v.shape[1]) for i in np.argsort(v[:, k], kind="stable")[:8]]
    spread = np.argsort(v[:, 0], kind="stable")[np.linspace(0, len(v) - 1, most // 2).astype(int)]
    return v[np.unique(np.concatenate([total, least, spread]))]


def sort_filter(v: np.ndarray, tally: list[int] | None = None) -> np.ndarray:
    """Sort first: then nothing kept is ever evicted. Parts grow with what is kept, which is then read once a part."""
    v = distinct_rows(v)
    v = v[sorted_order(v)]
    return v[_kept_of_sorted(v, tally)]


def _kept_of_sorted(v: np.ndarray, tally: list[int] | None = None) -> np.ndarray:
    """Places of the skyline among distinct vectors in `sorted_order`."""
    have, places, at = np.empty((0, v.shape[1])), [], 0
    while at < len(v):
        place = np.arange(at, min(len(v), at + max(BLOCK, min(len(have), BIT_ROWS // 2))))
        at += len(place)
        place = place[~dominated_by(v[place], have, tally=tally)]
        place = place[~dominated_by(v[place], v[place], tally=tally)]
        places.append(place)
        have = np.concatenate([have, v[place]])
    return np.concatenate(places) if places else np.empty(0, dtype=int)


class Tallied:
    """Distinct vectors with how often each came. Once `most` wait, and as many as are kept, they are reduced to their skyline."""

    def __init__(self, dims: int, most: int = MERGE_ROWS) -> None:
        self.v, self.n, self.most = np.empty((0, dims)), np.empty(0, dtype=np.int64), most
        self.pending: list[np.ndarray] = []
        self.waiting = 0

    def add(self, v: np.ndarray) -> None:
        self.pending.append(v)
        self.waiting += len(v)
        if self.waiting >= max(self.most, len(self.v)):
            self.gather()

    def gather(self) -> None:
        v = np.concatenate([self.v, *self.pending])
        n = np.concatenate([self.n, np.ones(len(v) - len(self.n), dtype=np.int64)])
        self.pending, self.waiting = [], 0
        if not len(v):
            return
        order = np.lexsort(tuple(v[:, k] for k in range(v.shape[1] - 1, -1, -1)))
        v, n = v[order], n[order]
        starts = np.flatnonzero(np.concatenate([[True], (v[1:] != v[:-1]).any(axis=1)]))
        v, n = v[starts], np.add.reduceat(n, starts)
        order = sorted_order(v)
        order = order[_kept_of_sorted(v[order])]
        self.v, self.n = v[order], n[order]


class Sieve:
    """Tells which vectors some of a few known ones dominate. These lie in slices across the direction in which they differ most; a vector
    meets its own slice first and others only if their least values lie low enough."""

    def __init__(self, v: np.ndarray, slices: int = 32) -> None:
        c = np.atleast_2d(np.cov(v.T)) if len(v) > 1 else np.zeros((v.shape[1], v.shape[1]))
        self.along = principal(c)
        place = v @ self.along
        self.cuts = np.unique(np.quantile(place, np.arange(1, slices) / slices)) if len(v) else np.empty(0)
        at = np.searchsorted(self.cuts, place)
        self.slices = [x[sorted_order(x)] for x in (v[at == k] for k in range(len(self.cuts) + 1))]
        self.low = np.array([x.min(axis=0, initial=np.inf) for x in self.slices])

    def beaten(self, rows: np.ndarray) -> np.ndarray:
        at = np.searchsorted(self.cuts, rows @ self.along)
        order = np.argsort(at, kind="stable")
        ends = np.searchsorted(at[order], np.arange(len(self.slices) + 1))
        out = np.zeros(len(rows), dtype=bool)
        for k in range(len(self.slices)):
            live = order[ends[k] : ends[k + 1]]
            for other in sorted(range(len(self.slices)), key=lambda x, k=k: abs(x - k)):
                if not len(live):
                    break
                may = live[(self.low[other] <= rows[live]).all(axis=1)]
                out[may] = dominated_by(rows[may], self.slices[other])
                live = live[~out[live]]
        return out


def known_best(v: np.ndarray, most: int = 50_000) -> np.ndarray:
    """The skyline of vectors at hand, thinned to `most`: what a sieve is made of."""
    first = sort_filter(v[: len(v) // 10])
    best = sort_filter(np.concatenate([first, v[~Sieve(first).beaten(v)]]))
    return best[:: max(1, -(-len(best) // most))]


def _matrix(batch: pa.RecordBatch, dims: list[str]) -> np.ndarray:
    return np.column_stack([batch.column(d).to_numpy(zero_copy_only=False) for d in dims]).astype(np.float64, copy=False) if batch.num_rows else np.empty((0, len(dims)))


def _ddl(dims: list[str]) -> str:
    return ", ".join(f"{d} double" for d in dims)


def _table(v: np.ndarray, dims: list[str]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(v[:, k], pa.float64()) for k in range(len(dims))], names=dims)


def local_skyline(df: DataFrame, dims: list[str], method: str = "bnl") -> DataFrame:
    """The skyline of each partition's vectors, as the rows stream by; memory is one batch and the skyline so far."""
    ship(df.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        window, kept, size = Window(len(dims)), [], 0
        for batch in batches:
            v = _matrix(batch, dims)
            if method == "sfs":
                kept.append(v)
                size += len(v)
                if size > 1_000_000:
                    kept, size = [sort_filter(np.concatenate(kept))], 0
            else:
                window.update(v)
        rows = sort_filter(np.concatenate(kept)) if kept else window.rows
        yield _table(rows, dims)

    return df.select(*dims).mapInArrow(run, _ddl(dims))


def merge(df: DataFrame, dims: list[str], limit: int = MERGE_ROWS, at_once: int = AT_ONCE) -> DataFrame:
    """The skyline of distinct vectors that are already local skylines.

    Survivors are written once. Up to `at_once` of them are finished where they were counted. Up to `limit`, every task tests
    its share against all of them. Beyond that they are dealt into blocks and pairs of blocks are tested: no task holds more than two.
    """
    left = cut(df.distinct())
    first = left.select(*dims).limit(at_once + 1).toArrow()
    if first.num_rows <= at_once:
        return known(left, sort_filter(_columns(first, dims)) if first.num_rows else np.empty((0, len(dims))), dims)
    n = left.count()
    if n <= limit:
        return _tested(left, dims, _columns(left.select(*dims).toArrow(), dims))
    rows = max(1, limit // 2)
    return _grid(left, dims, -(-n // rows), rows)


def _columns(t: pa.Table, dims: list[str]) -> np.ndarray:
    return np.column_stack([t[d].to_numpy() for d in dims])


def known(like: DataFrame, v: np.ndarray, dims: list[str]) -> DataFrame:
    """A few vectors as a DataFrame that remembers how many they are, so nobody counts them again."""
    out = like.sparkSession.createDataFrame(pa.table({d: pa.array(v[:, k], pa.float64()) for k, d in enumerate(dims)}))
    out._known_rows, out._vectors = len(v), v
    return out


def counted(vectors: DataFrame) -> tuple[DataFrame, int]:
    """Vectors and their number; written first unless they are known."""
    n = getattr(vectors, "_known_rows", None)
    if n is not None:
        return vectors, n
    few = cut(vectors)
    return few, few.count()


def _tested(df: DataFrame, dims: list[str], against: np.ndarray) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, BLOCK):
                part = batch.slice(at, BLOCK)
                yield part.filter(pa.array(~dominated_by(_matrix(part, dims), against)))

    return df.select(*dims).mapInArrow(run, _ddl(dims))


def principal(c: np.ndarray) -> np.ndarray:
    """The first principal direction of vectors of this covariance, each dimension on a scale of its own."""
    c = np.where(np.isfinite(c), c, 0.0)
    wide = np.sqrt(np.where(np.diag(c) > 0, np.diag(c), 1.0))
    return np.linalg.eigh(c / wide[:, None] / wide[None, :])[1][:, -1] / wide


def _contrast(df: DataFrame, dims: list[str]) -> Column:
    """Where vectors differ most: their place along the first principal direction. Slices across it hold vectors that compete with each other."""
    pairs = [(i, j) for i in range(len(dims)) for j in range(i, len(dims))]
    row = df.agg(*(F.covar_pop(dims[i], dims[j]) for i, j in pairs)).first()
    c = np.zeros((len(dims), len(dims)))
    for (i, j), x in zip(pairs, row, strict=True):
        c[i, j] = c[j, i] = x if x is not None and np.isfinite(x) else 0.0
    along = principal(c)
    return reduce(lambda a, b: a + b, (F.col(d) * float(x) for d, x in zip(dims, along, strict=True)))


def _grid(df: DataFrame, dims: list[str], blocks: int, rows: int) -> DataFrame:
    """Blocks of about `rows` vectors across the direction in which they differ most: each is reduced by itself first, and what is left of it
    is tested by other blocks.

    Of these, a block whose least values don't lie at or below the other's greatest can't dominate any of it; such pairs are left out. A pair
    is one task's work and a vector stays if none of its block's pairs struck it. Many vectors of one place are dealt into several blocks.
    """
    total = _contrast(df, dims)
    cuts = df.agg(F.percentile_approx(total, [k / blocks for k in range(1, blocks)], 100_000)).first()[0] if blocks > 1 else []
    place = F.size(F.filter(F.array(*(F.lit(float(c)) for c in sorted(set(cuts)))), lambda c: c < total)) if cuts else F.lit(0)
    placed = df.select(*dims, place.cast("int").alias("place"))
    sizes = placed.groupBy("place").agg(F.ceil(F.count("*") / rows).cast("int").alias("parts"))  # a row for each block
    dealt = placed.join(F.broadcast(sizes), "place").select(*dims, "place", F.pmod(F.xxhash64(*dims), "parts").cast("int").alias("part"))

    def reduced(t: pa.Table) -> pa.Table:
        v = sort_filter(_columns(t, dims))
        own = {x: pa.array(np.full(len(v), t[x][0].as_py()), pa.int32()) for x in ("place", "part")}
        return pa.table({d: pa.array(v[:, k], pa.float64()) for k, d in enumerate(dims)} | own)

    ids = cut(dealt.groupBy("place", "part").applyInArrow(reduced, f"{_ddl(dims)}, place int, part int"))
    spans = ids.groupBy("place", "part").agg(*(F.min(d).alias(f"lo_{d}") for d in dims), *(F.max(d).alias(f"hi_{d}") for d in dims))
    a, b = spans.alias("a"), spans.alias("b")
    may = reduce(lambda x, y: x & y, (F.col(f"b.lo_{d}") <= F.col(f"a.hi_{d}") for d in dims)) & ((F.col("a.place") != F.col("b.place")) | (F.col("a.part") != F.col("b.part")))
    tests = cut(a.join(F.broadcast(b), may).select(F.struct("a.place", "a.part").alias("i"), F.struct("b.place", "b.part").alias("j")))  # pairs of blocks, not of vectors
    me = F.struct("place", "part")
    named = [F.col(c).alias(f"_{c}") for c in (*dims, "i", "j")]  # both come from the same rows
    mine = ids.join(F.broadcast(tests), me == F.col("i")).select(*dims, "i", "j")
    theirs = ids.join(F.broadcast(tests), me == F.col("j")).select(*named)

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        v, o = _columns(left, dims), _columns(right, [f"_{d}" for d in dims])
        v = v[dominated_by(v, o)]
        return pa.table({d: pa.array(v[:, k], pa.float64()) for k, d in enumerate(dims)})

    struck = mine.groupBy("i", "j").cogroup(theirs.groupBy("_i", "_j")).applyInArrow(run, _ddl(dims))
    return ids.select(*dims).join(struck.distinct(), dims, "left_anti")


def least(df: DataFrame, dims: list[str]) -> DataFrame:
    """One dimension: the minimum."""
    return df.agg(F.min(dims[0]).alias(dims[0])).where(F.col(dims[0]).isNotNull())


def staircase(df: DataFrame, dims: list[str], ranges: int = 32) -> DataFrame:
    """Two dimensions, in SQL: the least y of each x stays iff it is below all of smaller x.

    Running minima go by ranges of x (cut at approximate quantiles) and the ranges' own minima carry over, so no task gets all.
    """
    x, y = dims
    low = df.groupBy(x).agg(F.min(y).alias(y))
    cuts = low.agg(F.percentile_approx(x, [k / ranges for k in range(1, ranges)], 1000)).first()[0] or []
    part = F.size(F.filter(F.array(*(F.lit(c) for c in sorted(set(cuts)))), lambda c: c < F.col(x))) if cuts else F.lit(0)
    at = low.withColumn("_part", part)
    before = at.groupBy("_part").agg(F.min(y).alias("_low")).select(F.col("_part").alias("_p"), F.min("_low").over(W.orderBy("_part").rowsBetween(W.unboundedPreceding, -1)).alias("_before"))
    run = at.withColumn("_run", F.min(y).over(W.partitionBy("_part").orderBy(x).rowsBetween(W.unboundedPreceding, -1)))
    inf = F.lit(float("inf"))
    return run.join(F.broadcast(before), F.col("_part") == F.col("_p")).where(F.col(y) < F.least(F.coalesce("_run", inf), F.coalesce("_before", inf))).select(x, y)


def anti_join(df: DataFrame, dims: list[str], strong: int = 200, limit: int = MERGE_ROWS) -> DataFrame:
    """Plain SQL: nothing dominates it. A first anti-join against few strong vectors makes the second one bearable.

    That one broadcasts what is left, so it is counted; beyond `limit` vectors the window kernel and its merge finish.
    """
    v = df.select(*dims).distinct()
    total = sum((F.col(d) for d in dims[1:]), F.col(dims[0]))
    seeds = v.orderBy(total).limit(strong)
    for d in dims:
        seeds = seeds.unionByName(v.orderBy(d, total).limit(20))
    left = cut(_anti(v, F.broadcast(seeds), dims))
    return _anti(left, F.broadcast(left), dims) if left.count() <= limit else merge(local_skyline(left, dims), dims)


def _anti(a: DataFrame, b: DataFrame, dims: list[str]) -> DataFrame:
    b = b.select(*(F.col(d).alias(f"_{d}") for d in dims))
    le = lt = None
    for d in dims:
        x, z = F.col(f"_{d}") <= F.col(d), F.col(f"_{d}") < F.col(d)
        le, lt = (x, z) if le is None else (le & x, lt | z)
    return a.join(b, le & lt, "left_anti")


def skyline(df: DataFrame, dims: list[str], method: str = "auto", distinct: bool = False) -> DataFrame:
    """The distinct non-dominated vectors of df[dims]."""
    if method not in METHODS:
        raise ValueError(f"no such kernel: {method}")
    if not dims:
        return df.limit(1).select(F.lit(0.0).alias("rx_"))
    if method == "auto":
        method = {1: "least", 2: "staircase"}.get(len(dims), "bnl")
    if method == "least" and len(dims) == 1:
        return least(df, dims)
    if method == "staircase" and len(dims) == 2:
        return staircase(df, dims)
    if method == "anti":
        return anti_join(df, dims)
    v = df.select(*dims)
    return merge(local_skyline(v.distinct() if distinct else v, dims, "sfs" if method == "sfs" else "bnl"), dims)


def attach(pairs: DataFrame, vectors: DataFrame, dims: list[str], bound: int = MERGE_ROWS) -> DataFrame:
    """All tuples whose vector is among the skyline's: ties and equal vectors come back in full.

    `vectors` is counted; up to the bound it is broadcast, beyond it the planner decides.
    """
    if not dims:
        return pairs
    few, n = counted(vectors)
    return pairs.join(F.broadcast(few) if n <= bound else few, dims, "left_semi")
