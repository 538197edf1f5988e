"""Language identification with hyperdimensional profiles.

Every letter has a random bipolar vector, derived from its code point. A trigram is the product of its letters'
vectors, each permuted (rotated) by its place; a text is the sum of its trigrams. Language prototypes are sums over the training texts, and
a text takes the language whose prototype has the highest cosine.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relaxq.session import ship

from .common import table

DIM = 1024
SEED = 20_240_601
GRAM = 3
UNKNOWN = "und"
#: Trigram vectors that a worker keeps; beyond, it starts afresh (64 MB of signed bytes at most).
CACHE = 65_536
BATCH = 128

_space = 32


def _letter_table() -> np.ndarray:
    """Code point -> lower-case letter, or a space for all that isn't a letter; built on first use."""
    t = np.full(0x110000, _space, dtype=np.uint32)
    for c in range(0x110000):
        ch = chr(c)
        if ch.isalpha():
            low = ch.lower()
            t[c] = ord(low) if len(low) == 1 else c
    return t


_TABLE: np.ndarray | None = None


def letters(text: str) -> np.ndarray:
    """Lower-case letters with single spaces between words and at both ends; empty without letters."""
    global _TABLE
    if _TABLE is None:
        _TABLE = _letter_table()
    x = _TABLE[np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype="<u4")]
    x = np.concatenate([[_space], x, [_space]]).astype(np.uint64)
    x = x[np.concatenate([[True], (x[1:] != _space) | (x[:-1] != _space)])]
    return x if len(x) > 2 else x[:0]


def trigrams(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Distinct packed trigrams (21 bits a letter) and their counts."""
    x = letters(text)
    if len(x) < GRAM:
        return np.empty(0, dtype=np.uint64), np.empty(0, dtype=np.int64)
    return np.unique((x[:-2] << np.uint64(42)) | (x[1:-1] << np.uint64(21)) | x[2:], return_counts=True)


class Codebook:
    """Vectors of letters and trigrams. They depend on the seed and the code points alone, so workers agree."""

    def __init__(self, dim: int = DIM, seed: int = SEED) -> None:
        self.dim, self.seed = dim, seed
        self.letter: dict[int, np.ndarray] = {}
        self.place: dict[int, int] = {}
        self.rows = np.empty((1024, dim), dtype=np.int8)

    def of_letter(self, c: int) -> np.ndarray:
        if c not in self.letter:
            self.letter[c] = np.random.default_rng([self.seed, c]).integers(0, 2, self.dim, dtype=np.int8) * 2 - 1
        return self.letter[c]

    def bind(self, g: int) -> np.ndarray:
        a, b, c = g >> 42, (g >> 21) & 0x1FFFFF, g & 0x1FFFFF
        return np.roll(self.of_letter(a), 2) * np.roll(self.of_letter(b), 1) * self.of_letter(c)

    def vectors(self, grams: np.ndarray) -> np.ndarray:
        """One row a trigram, as float32 for the matrix product."""
        if len(self.place) + len(grams) > CACHE:
            self.place.clear()
        at = np.empty(len(grams), dtype=np.int64)
        for i, g in enumerate(grams.tolist()):
            k = self.place.get(g)
            if k is None:
                k = self.place[g] = len(self.place)
                if k >= len(self.rows):
                    self.rows = np.concatenate([self.rows, np.empty_like(self.rows)])
                self.rows[k] = self.bind(g)
            at[i] = k
        return self.rows[at].astype(np.float32)


def bundle(book: Codebook, texts: list[str], group: list[int] | None = None, groups: int = 0) -> np.ndarray:
    """Sums of trigram vectors by text, or by group of texts. Long vocabularies go in blocks of 8,192 trigrams."""
    found = [trigrams(t) for t in texts]
    where = range(len(texts)) if group is None else group
    n = len(texts) if group is None else groups
    out = np.zeros((n, book.dim), dtype=np.float64)
    if not any(len(g) for g, _ in found):
        return out
    union, inverse = np.unique(np.concatenate([g for g, _ in found]), return_inverse=True)
    counts = np.zeros((n, len(union)), dtype=np.float32)
    at = 0
    for row, (g, c) in zip(where, found, strict=True):
        counts[row, inverse[at : at + len(g)]] += c
        at += len(g)
    for k in range(0, len(union), 8192):
        out += counts[:, k : k + 8192] @ book.vectors(union[k : k + 8192])
    return out


def _slices(batches: Iterator[pa.RecordBatch], rows: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def train(labelled: DataFrame, text_col: str = "text", lang_col: str = "lang", dim: int = DIM, seed: int = SEED) -> dict[str, np.ndarray]:
    """Language prototypes from all labelled rows (null text or label: skipped).

    Each task sums its rows by language; what is shuffled and collected is one vector a language and task, then one a language.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        book, sums = Codebook(dim, seed), {}
        for part in _slices(batches, BATCH):
            langs = part.column(1).to_pylist()
            names = sorted(set(langs))
            vectors = bundle(book, part.column(0).to_pylist(), [names.index(x) for x in langs], len(names))
            for name, v in zip(names, vectors, strict=True):
                sums[name] = sums.get(name, 0) + v
        keys = sorted(sums)
        place = list(range(dim))
        for k in keys:
            yield pa.RecordBatch.from_arrays([pa.array([k] * dim, pa.string()), pa.array(place, pa.int32()), pa.array(sums[k].astype(np.int64), pa.int64())], names=["lang", "place", "value"])

    ship(labelled.sparkSession)
    used = labelled.where(F.col(text_col).isNotNull() & F.col(lang_col).isNotNull()).select(F.col(text_col).cast("string").alias("text"), F.col(lang_col).cast("string").alias("lang"))
    parts = used.mapInArrow(run, "lang string, place int, value bigint")
    out: dict[str, np.ndarray] = {}
    for r in parts.groupBy("lang", "place").agg(F.sum("value").alias("v")).collect():
        out.setdefault(r["lang"], np.zeros(dim))[r["place"]] = r["v"]
    return {k: out[k] for k in sorted(out) if out[k].any()}


def predict(docs: DataFrame, prototypes: dict[str, np.ndarray], *carry: str, id_col: str = "doc_id", text_col: str = "text", seed: int = SEED) -> DataFrame:
    """(doc_id, carried boolean columns, lang_pred, score) for each row; score is the winning cosine, 0 at least.

    "und" with score 0 for null texts, texts without letters, and if no language was learned; ties go to the name
    that sorts first; repeated rows stay; an empty table gives no rows; other columns are ignored.
    """
    ship(docs.sparkSession)
    names = list(prototypes)
    dim = len(prototypes[names[0]]) if names else DIM
    unit = np.stack([v / np.linalg.norm(v) for v in prototypes.values()]) if names else np.zeros((0, dim))
    schema = pa.schema([(id_col, pa.int64()), *((c, pa.bool_()) for c in carry), ("lang_pred", pa.string()), ("score", pa.float64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        book = Codebook(dim, seed)
        for part in _slices(batches, BATCH):
            v = bundle(book, [t or "" for t in part.column(1).to_pylist()])
            size = np.linalg.norm(v, axis=1)
            cosine = (v @ unit.T) / np.where(size > 0, size, 1)[:, None]
            best = cosine.argmax(axis=1) if names else np.zeros(len(v), dtype=int)
            known = (size > 0) & bool(names)
            langs = [names[b] if k else UNKNOWN for b, k in zip(best, known, strict=True)]
            score = [float(min(1.0, max(0.0, cosine[i, best[i]]))) if known[i] else 0.0 for i in range(len(v))]
            yield pa.RecordBatch.from_arrays([part.column(0), *(part.column(2 + i) for i in range(len(carry))), pa.array(langs, pa.string()), pa.array(score, pa.float64())], schema=schema)

    ddl = ", ".join([f"{id_col} bigint", *(f"{c} boolean" for c in carry), "lang_pred string", "score double"])
    return docs.select(F.col(id_col).cast("bigint").alias(id_col), F.col(text_col).cast("string").alias("text"), *carry).mapInArrow(run, ddl)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))
    prototypes = train(docs.where(~held_out).select("text", "lang"))
    return predict(docs.select("doc_id", "text", held_out.alias("held_out")), prototypes, "held_out")
