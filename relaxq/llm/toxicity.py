"""Toxicity by a classifier chain.

The categories have an order. Each has a linear (logistic) model over word features and, from the second on, over the
probabilities of the categories before it. Those inputs come from models that haven't seen the row: in training they are out-of-fold predictions.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from relaxq.session import ship

from .common import maybe_broadcast, table, tidy

#: Labelled rows that a chain is fitted on, about: those of least hash.
SAMPLE = 10_000
FEATURES = 3_000
FOLDS = 5
MIN_ROWS = 3
PRECISION = 0.98
RIDGE = 0.02
_WORD = regex.compile(r"\p{L}+")
_WORDS_CACHED = 100_000


class Hashes:
    """Feature hashes of words: the word itself and, for longer ones, its first five and six letters."""

    def __init__(self) -> None:
        self.known: dict[str, tuple[int, ...]] = {}

    def of(self, word: str) -> tuple[int, ...]:
        out = self.known.get(word)
        if out is None:
            if len(self.known) >= _WORDS_CACHED:
                self.known.clear()
            parts = [word] + [f"^{word[:n]}" for n in (5, 6) if len(word) > n]
            out = self.known[word] = tuple(xxhash.xxh32_intdigest(p) for p in parts)
        return out

    def of_text(self, text: str | None) -> set[int]:
        found: set[int] = set()
        for w in set(_WORD.findall((text or "").lower())):
            found.update(self.of(w))
        return found


@dataclass
class Chain:
    """A fitted chain; `threshold` holds for the last category."""

    names: list[str]
    place: dict[int, int]
    weights: list[np.ndarray]  # of words, then of earlier categories, then the constant
    threshold: float

    def probabilities(self, present: list[int]) -> list[float]:
        out: list[float] = []
        for w in self.weights:
            k = len(self.place)
            z = w[present].sum() + sum(a * p for a, p in zip(w[k:-1], out, strict=True)) + w[-1]
            out.append(float(1 / (1 + np.exp(-np.clip(z, -30, 30)))))
        return out


def _fit(x: list[np.ndarray], n: int, extra: np.ndarray, y: np.ndarray, steps: int = 80) -> np.ndarray:
    """Ridge logistic regression over sparse 0/1 rows and dense extra columns, by accelerated gradient steps."""
    idx = np.concatenate(x) if x else np.empty(0, dtype=np.int64)
    sizes = np.array([len(r) for r in x], dtype=np.int64)
    row = np.repeat(np.arange(len(x)), sizes)
    d = extra.shape[1]
    w = np.zeros(n + d + 1)
    if not len(y) or y.min() == y.max():
        w[-1] = 0 if not len(y) else (6.0 if y[0] else -6.0)
        return w
    share = y.mean()
    w[-1] = np.log(share / (1 - share))
    seen = np.bincount(idx, minlength=n) / len(y)
    # One step size a coordinate: the curvature of its own column, shared among the features of a row.
    rate = 1 / (0.25 * np.concatenate([np.maximum(seen, 1 / len(y)), np.maximum((extra**2).mean(axis=0), 1e-3), [1.0]]) * 6 + RIDGE * np.concatenate([np.maximum(seen, 1 / len(y)), np.full(d + 1, 1e-3)]))
    penal = RIDGE * np.concatenate([np.full(n, 1 / len(y)), np.full(d, 1e-3), [0.0]])
    velocity = np.zeros_like(w)
    for _ in range(steps):
        ahead = w + 0.8 * velocity
        z = np.bincount(row, weights=ahead[idx], minlength=len(x)) + extra @ ahead[n : n + d] + ahead[-1]
        r = 1 / (1 + np.exp(-np.clip(z, -30, 30))) - y
        grad = np.concatenate([np.bincount(idx, weights=r[row], minlength=n) / len(y), extra.T @ r / len(y), [r.mean()]]) + penal * ahead
        velocity = 0.8 * velocity - 0.5 * rate * grad
        w = w + velocity
    return w


def _scores(x: list[np.ndarray], n: int, extra: np.ndarray, w: np.ndarray) -> np.ndarray:
    z = np.array([w[r].sum() for r in x]) + extra @ w[n : n + extra.shape[1]] + w[-1]
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def _select(rows: list[np.ndarray], y: np.ndarray, most: int) -> list[int]:
    """Features by their likelihood-ratio statistic against any category; ties by hash. Rare ones never count."""
    names, inverse = np.unique(np.concatenate(rows) if rows else np.empty(0, dtype=np.uint32), return_inverse=True)
    row = np.repeat(np.arange(len(rows)), np.array([len(r) for r in rows], dtype=np.int64))
    total = np.bincount(inverse, minlength=len(names)).astype(float)
    best = np.zeros(len(names))
    for label in y.T:
        n1, n0 = label.sum(), len(label) - label.sum()
        a = np.bincount(inverse, weights=label[row], minlength=len(names))
        b = total - a
        g = np.zeros(len(names))
        for seen, size in ((a, n1), (b, n0)):
            for cell, expected in ((seen, size * total / max(1, len(label))), (size - seen, size * (1 - total / max(1, len(label))))):
                g += np.where(cell > 0, cell * np.log(np.maximum(cell, 1e-9) / np.maximum(expected, 1e-9)), 0)
        best = np.maximum(best, 2 * g)
    fit = np.flatnonzero((total >= MIN_ROWS) & (best > 8))
    return names[fit[np.lexsort((names[fit], -best[fit]))[:most]]].tolist()


def fit_chain(rows: list[np.ndarray], labels: np.ndarray, folds: np.ndarray, names: list[str], features: int = FEATURES, precision: float = PRECISION) -> Chain:
    """Fit on sparse hash rows. The threshold is the least one whose out-of-fold precision on the last category suffices."""
    chosen = _select(rows, labels, features)
    place = {int(h): i for i, h in enumerate(chosen)}
    x = [np.array(sorted(place[h] for h in r.tolist() if h in place), dtype=np.int64) for r in rows]
    n, extra, weights, oof = len(place), np.zeros((len(x), 0)), [], np.zeros(len(x))
    for k in range(len(names)):
        y = labels[:, k].astype(float)
        oof = np.zeros(len(x))
        for f in range(FOLDS):
            out = np.flatnonzero(folds == f)
            rest = np.flatnonzero(folds != f)
            w = _fit([x[i] for i in rest], n, extra[rest], y[rest])
            oof[out] = _scores([x[i] for i in out], n, extra[out], w)
        weights.append(_fit(x, n, extra, y))
        extra = np.column_stack([extra, oof])
    y = labels[:, -1] if len(x) else np.zeros(0)
    order = np.argsort(-oof, kind="stable")
    right = np.cumsum(y[order]) / np.arange(1, len(x) + 1) if len(x) else np.zeros(0)
    enough = np.flatnonzero((right >= precision) & (oof[order] >= 0.2))
    threshold = float(oof[order][enough[-1]]) if len(enough) else 0.9
    return Chain(names, place, weights, min(0.9, max(0.2, threshold)))


def train(docs: DataFrame, labels: DataFrame, categories: dict[str, Column], sample: int = SAMPLE) -> Chain:
    """Fit a chain on at most about `sample` labelled rows, taken by the hash of their id.

    `categories` maps names, in chain order, to 0/1 columns over `labels` (doc_id and label columns). Rows with a null id or label
    are left out; of labels that repeat an id the greatest counts; null texts are empty; repeated documents count as often, and alike texts stay in one fold;
    without labelled rows the chain rejects nothing; other columns are ignored. What reaches the driver is the feature hashes of the sampled rows, so its size is bounded by
    `sample`; statistics that are applied to all rows come from there alone.
    """
    ship(docs.sparkSession)
    known = labels.where(F.col("doc_id").isNotNull()).select("doc_id", *(c.cast("int").alias(n) for n, c in categories.items())).dropna().groupBy("doc_id").agg(*(F.max(n).alias(n) for n in categories))
    have = known.count()
    if have > sample:
        known = known.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) < int(sample / have * (1 << 20)))
    names = list(categories)
    joined = docs.select("doc_id", F.col("text").cast("string").alias("text")).join(maybe_broadcast(known, min(have, sample)), "doc_id")
    schema = pa.schema([("doc_id", pa.int64()), ("features", pa.binary()), *((f"y{i}", pa.int32()) for i in range(len(names)))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = Hashes()
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                cells = [np.array(sorted(hashes.of_text(t)), dtype=np.uint32).tobytes() for t in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(cells, pa.binary()), *(part.column(2 + i) for i in range(len(names)))], schema=schema)

    ddl = ", ".join(["doc_id bigint", "features binary", *(f"y{i} int" for i in range(len(names)))])
    got = joined.select(F.col("doc_id").cast("bigint"), "text", *names).mapInArrow(tidy(run), ddl).toArrow()
    got = got.sort_by([("doc_id", "ascending"), ("features", "ascending")])
    ids = np.array(got["doc_id"].to_pylist(), dtype=np.int64)
    rows = [np.frombuffer(b, dtype=np.uint32) for b in got["features"].to_pylist()]
    y = np.column_stack([got[f"y{i}"].to_numpy() for i in range(len(names))]) if names else np.zeros((len(ids), 0))
    # Texts that are alike must not be on both sides of a fold.
    folds = np.array([xxhash.xxh32_intdigest(r.tobytes()) % FOLDS for r in rows], dtype=np.int64)
    return fit_chain(rows, y, folds, names)


def predict(docs: DataFrame, chain: Chain, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, p_<category>..., rejected) for every row over its whole text, in one pass without a shuffle.

    Null texts are empty: they get the constants of the models. Repeated rows stay, an empty table gives no rows,
    other columns are ignored.
    """
    ship(docs.sparkSession)
    names = [f"p_{n}" for n in chain.names]
    schema = pa.schema([(id_col, pa.int64()), *((n, pa.float64()) for n in names), ("rejected", pa.bool_())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes, place = Hashes(), chain.place
        cells: dict[str, tuple[int, ...]] = {}
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                probs = []
                for text in part.column(1).to_pylist():
                    present: set[int] = set()
                    for w in set(_WORD.findall((text or "").lower())):
                        cols = cells.get(w)
                        if cols is None:
                            if len(cells) >= _WORDS_CACHED:
                                cells.clear()
                            cols = cells[w] = tuple(place[h] for h in hashes.of(w) if h in place)
                        if cols:
                            present.update(cols)
                    probs.append(chain.probabilities(sorted(present)))
                yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array([p[i] for p in probs], pa.float64()) for i in range(len(names))), pa.array([p[-1] >= chain.threshold for p in probs], pa.bool_())], schema=schema)

    ddl = ", ".join([f"{id_col} bigint", *(f"{n} double" for n in names), "rejected boolean"])
    return docs.select(F.col(id_col).cast("bigint").alias(id_col), F.col(text_col).cast("string").alias("text")).mapInArrow(tidy(run), ddl)


def given_categories() -> dict[str, Column]:
    """The two judgements that the given labels hold, least specific first."""
    return {"low_quality": F.lit(1) - F.col("quality"), "toxic": F.col("toxic")}


def keep_clean(docs: DataFrame, chain: Chain) -> DataFrame:
    """`docs` without rejected rows; columns and types unchanged. The filter runs where the rows are read, without a join.

    Null and empty texts get the constants of the models, so they stay unless these alone reject; very long texts are read whole; repeated rows
    share their fate; an empty table stays empty; other columns pass through, whatever their names, and `text` may be of any type that casts to string.
    """
    ship(docs.sparkSession)
    schema = docs.schema
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes, place = Hashes(), chain.place
        for batch in batches:
            for start in range(0, batch.num_rows, 256):
                part = batch.slice(start, 256)
                keep = []
                for text in part.column(at).cast(pa.string()).to_pylist():
                    present = sorted(place[h] for h in hashes.of_text(text) if h in place)
                    keep.append(chain.probabilities(present)[-1] < chain.threshold)
                yield part.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(tidy(run), schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return predict(docs, train(docs, table(spark, sf_dir, "labels"), given_categories()))
