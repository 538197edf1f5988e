"""Packing into length buckets chosen by dynamic programming over the global length histogram.

Every bucket pads its texts to its upper boundary; the boundaries minimise the total padding. Inside a bucket, batches
are consecutive texts by id whose padded size fits the token budget.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import cut, maybe_broadcast, table

BUCKETS = 12
TOKEN_BUDGET = 65_536
#: Rows that one numbering task holds, about.
ROWS_PER_RANGE = 500_000


def byte_tokens(text: Column) -> Column:
    """Tokens of a byte-level model: the UTF-8 bytes of the text and one end mark; a null text is empty."""
    return (F.octet_length(F.coalesce(text, F.lit(""))) + 1).cast("bigint")


def optimal_boundaries(lengths: list[int], counts: list[int], buckets: int) -> list[int]:
    """Upper boundaries (ascending, at most `buckets`) that minimise sum(count * (boundary - length)); exact.

    `lengths` are distinct and ascending. The cost of a bucket over lengths i..j satisfies the quadrangle inequality,
    so best cuts move one way and each layer is filled by halving, in n log n steps of vector work.
    """
    n = len(lengths)
    if not n:
        return []
    if buckets >= n:
        return list(lengths)
    x = np.asarray(lengths, dtype=np.float64)
    c = np.concatenate([[0.0], np.cumsum(np.asarray(counts, dtype=np.float64))])
    best, cuts = x * c[1:], []  # one bucket over 0..j: padded size; padding differs by a constant
    for _ in range(buckets - 1):
        new, cut_at = np.full(n, np.inf), np.zeros(n, dtype=np.int64)
        todo = [(0, n - 1, 0, n - 1)]
        while todo:
            lo, hi, a, b = todo.pop()
            if lo > hi:
                continue
            j = (lo + hi) // 2
            i = np.arange(a, min(b, j) + 1)  # the last bucket takes i..j, the ones before take 0..i-1
            cost = np.where(i > 0, best[i - 1], 0.0) + x[j] * (c[j + 1] - c[i])
            k = int(cost.argmin())
            new[j], cut_at[j] = cost[k], i[k]
            todo += [(lo, j - 1, a, int(i[k])), (j + 1, hi, int(i[k]), b)]
        cuts.append(cut_at)
        best = new
    out, j = [], n - 1
    for cut_at in reversed(cuts):
        out.append(int(lengths[j]))
        j = int(cut_at[j]) - 1
        if j < 0:
            break
    else:
        out.append(int(lengths[j]))
    return sorted(set(out))


def histogram(lengths: DataFrame) -> tuple[list[int], list[int]]:
    """Distinct lengths and their counts, as two columns on the driver: 16 bytes for each distinct length, so at most 16 bytes for each
    token of the longest text, however many rows there are."""
    got = lengths.groupBy("n_tokens").count().toArrow().sort_by("n_tokens")
    return got["n_tokens"].to_pylist(), got["count"].to_pylist()


def _bucket(bounds: list[int]) -> Column:
    """The first boundary that holds the length."""
    out = F.lit(len(bounds) - 1)
    for k in range(len(bounds) - 2, -1, -1):
        out = F.when(F.col("n_tokens") <= bounds[k], k).otherwise(out)
    return out.cast("int")


def pack(docs: DataFrame, id_col: str = "doc_id", length: Column | None = None, buckets: int = BUCKETS, token_budget: int = TOKEN_BUDGET, rows_per_range: int = ROWS_PER_RANGE) -> DataFrame:
    """Per row: doc_id, n_tokens, bucket, bucket_tokens (padded length), batch, place.

    `length` gives each row's tokens (default: `byte_tokens` of text); null lengths count as one token. Batches hold floor(budget /
    bucket_tokens) rows, one where a single text exceeds the budget; nothing is cut or dropped. Rows are numbered per bucket by id and
    length, null ids first, ids of any orderable type; rows equal in both are alike and go in the order they are read in. Rows are stored by ranges of
    that order, so a bucket or an id with most of the rows isn't one task's. An empty table gives an empty result; other columns are ignored.
    """
    length = byte_tokens(F.col("text")) if length is None else length
    slim = cut(docs.select(F.col(id_col).alias("doc_id"), F.coalesce(length, F.lit(1)).cast("bigint").alias("n_tokens")).withColumn("read", F.monotonically_increasing_id()))
    xs, counts = histogram(slim)
    bounds = optimal_boundaries(xs, counts, buckets)
    ranges = max(1, -(-sum(counts) // rows_per_range), min(64, sum(counts) // 2000))
    order = [F.col("doc_id").asc_nulls_first(), F.col("n_tokens"), F.col("read")]
    ranged = slim.withColumn("bucket", _bucket(bounds) if bounds else F.lit(0)).repartitionByRange(ranges, *order)
    at = cut(ranged.withColumn("part", F.spark_partition_id()))  # stored, so a range is the same wherever it is read
    sums = at.groupBy("bucket", "part").count()  # one row a bucket and range
    before = sums.select(F.col("bucket").alias("b"), F.col("part").alias("p"), F.coalesce(F.sum("count").over(W.partitionBy("bucket").orderBy("part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    numbered = at.withColumn("row", F.row_number().over(W.partitionBy("bucket", "part").orderBy(*order)))
    numbered = numbered.join(maybe_broadcast(before, ranges * max(1, len(bounds))), (F.col("bucket") == F.col("b")) & (F.col("part") == F.col("p")))
    top = F.element_at(F.array(*(F.lit(b).cast("bigint") for b in bounds or [1])), F.col("bucket") + 1)
    size = F.greatest(F.lit(1), F.floor(F.lit(token_budget) / top))
    row = F.col("before") + F.col("row") - 1
    return numbered.select(F.col("doc_id").alias(id_col), "n_tokens", "bucket", top.alias("bucket_tokens"), F.floor(row / size).cast("bigint").alias("batch"), (row % size).cast("bigint").alias("place"))


def padding(packed: DataFrame) -> DataFrame:
    """Measure: rows, batches, tokens, padded tokens and the share of padding by bucket."""
    out = packed.groupBy("bucket", "bucket_tokens").agg(F.count("*").alias("n_rows"), (F.max("batch") + 1).alias("n_batches"), F.sum("n_tokens").alias("tokens"))
    out = out.withColumn("padded_tokens", F.col("n_rows") * F.col("bucket_tokens"))
    return out.withColumn("padding_share", 1 - F.col("tokens") / F.col("padded_tokens"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))

