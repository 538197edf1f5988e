"""Skylines by group: pruning of rows by key, grouped skylines, and a SQL table function."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.functions import AnalyzeArgument, AnalyzeResult, udtf
from pyspark.sql.types import DoubleType, StructType

from relaxq.session import ship
from relaxq.storage import cut

from .skyline import Window, dominated_by, sort_filter


#: Rows of one key that a task takes; a key with more is dealt to several.
HOT_ROWS = 200_000
#: Estimated bytes of a side from which the rows of its keys are counted.
COUNT_BYTES = 64 << 20


def heavy_keys(side: DataFrame, keys: list[str], bound: int) -> DataFrame | None:
    """(keys, _parts): keys of more than `bound` rows, at most one in `bound` rows, and how many tasks should share each; None if there are none."""
    heavy = cut(side.groupBy(*keys).count().where(F.col("count") > bound).select(*keys, F.ceil(F.col("count") / bound).cast("int").alias("_parts")))
    return heavy if not heavy.isEmpty() else None


def prune_side(side: DataFrame, keys: list[str], dims: list[str], salt: int | None = None, hot: int = HOT_ROWS) -> DataFrame:
    """Rows that no row of the same key dominates on the side's own amounts.

    One dimension is an aggregate that is joined back, two are a SQL window; more stream through a kernel, sorted by key. Keys of more
    than `hot` rows are first pruned in parts: the union's skyline is the skylines' skyline. They are counted where the side is large
    enough to have any; `salt` deals every key into that many parts instead (1: none).
    """
    if not dims or not keys:
        return side
    if salt is None:
        heavy = heavy_keys(side, keys, hot) if _estimated_bytes(side) > COUNT_BYTES or hot < HOT_ROWS else None
        if heavy is not None:
            renamed = heavy.withColumnsRenamed({k: f"_k_{i}" for i, k in enumerate(keys)})
            same = reduce(lambda x, y: x & y, (F.col(k).eqNullSafe(F.col(f"_k_{i}")) for i, k in enumerate(keys)))
            part = side.join(F.broadcast(renamed), same, "left").withColumn("_salt", F.pmod(F.xxhash64(*side.columns), F.coalesce("_parts", F.lit(1)))).select(*side.columns, "_salt")
            side = prune_side(part, [*keys, "_salt"], dims, 1).drop("_salt")
    elif salt > 1:
        part = side.withColumn("_salt", F.pmod(F.xxhash64(*side.columns), F.lit(salt)))
        side = prune_side(part, [*keys, "_salt"], dims, 1).drop("_salt")
    if len(dims) == 1:
        low = side.groupBy(*(F.col(k).alias(f"_k_{i}") for i, k in enumerate(keys))).agg(F.min(dims[0]).alias("_low"))
        same = reduce(lambda x, y: x & y, (F.col(k).eqNullSafe(F.col(f"_k_{i}")) for i, k in enumerate(keys)))
        return side.join(low, same & (F.col(dims[0]) == F.col("_low")), "left_semi")
    if len(dims) == 2:
        x, y = dims
        before = W.partitionBy(*keys).orderBy(x, y).rowsBetween(W.unboundedPreceding, -1)
        out = side.withColumn("_b", F.min(F.struct(F.col(y).alias("y"), F.col(x).alias("x"))).over(before))
        beaten = (F.col("_b.y") < F.col(y)) | ((F.col("_b.y") == F.col(y)) & (F.col("_b.x") < F.col(x)))
        return out.where(F.col("_b").isNull() | ~beaten).drop("_b")
    return _prune_many(side, keys, dims)


def _estimated_bytes(df: DataFrame) -> int:
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


#: Groups up to which rows are compared with their neighbours all at once.
_SMALL_GROUP = 16


def undominated_in_groups(group: np.ndarray, v: np.ndarray) -> np.ndarray:
    """Which rows no row of the same group dominates; rows of a group stand together."""
    edges = np.flatnonzero(np.diff(group)) + 1
    starts, ends = np.concatenate([[0], edges]), np.concatenate([edges, [len(group)]])
    beaten = np.zeros(len(group), dtype=bool)
    sizes = ends - starts
    for shift in range(1, min(_SMALL_GROUP, int(sizes.max()))):
        together = group[shift:] == group[:-shift]
        a, b = v[:-shift], v[shift:]
        le, ge = (a <= b).all(axis=1), (a >= b).all(axis=1)
        beaten[shift:] |= together & le & ~ge
        beaten[:-shift] |= together & ge & ~le
    for i in np.flatnonzero(sizes > _SMALL_GROUP):
        rows = slice(starts[i], ends[i])
        beaten[rows] = dominated_by(v[rows], sort_filter(v[rows]))
    return ~beaten


def _prune_many(side: DataFrame, keys: list[str], dims: list[str]) -> DataFrame:
    """Rows come sorted by key; what is held is a batch and the undominated rows so far of the key it ends in."""
    ship(side.sparkSession)
    names = side.columns
    marks = ["_h1", "_h2"]  # two hashes stand for the key

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.Table | None = None
        for batch in batches:
            if not batch.num_rows:
                continue
            t = pa.Table.from_batches([batch])
            t = pa.concat_tables([held, t]) if held is not None else t
            h = np.column_stack([t[m].to_numpy() for m in marks])
            group = np.concatenate([[0], np.cumsum((h[1:] != h[:-1]).any(axis=1))])
            keep = undominated_in_groups(group, np.column_stack([t[d].to_numpy() for d in dims]))
            last = group == group[-1]
            held = t.filter(pa.array(keep & last))
            yield from t.filter(pa.array(keep & ~last)).select(names).combine_chunks().to_batches()
        if held is not None:
            yield from held.select(names).combine_chunks().to_batches()

    text = [F.col(k).cast("string") for k in keys]
    marked = side.withColumns({"_h1": F.xxhash64(*text), "_h2": F.xxhash64(F.lit(1), *text)})
    return marked.repartition("_h1", "_h2").sortWithinPartitions(*marks).mapInArrow(run, side.schema)


def grouped_skyline(df: DataFrame, keys: list[str], dims: list[str], salt: int | None = None) -> DataFrame:
    """(keys, dims): the distinct skyline vectors of each group. Hot groups are counted and dealt as in `prune_side`."""
    return prune_side(df.select(*keys, *dims).dropna(subset=dims).distinct(), keys, dims, salt)


class SkylineTable:
    """relax_skyline(TABLE(t) PARTITION BY ...): non-dominated rows of all-double tables, partition by partition."""

    def __init__(self) -> None:
        self.window: Window | None = None
        self.rows: list[tuple[float, ...]] = []

    @staticmethod
    def analyze(t: AnalyzeArgument) -> AnalyzeResult:
        out = StructType()
        for f in t.dataType.fields:
            out = out.add(f.name, DoubleType())
        return AnalyzeResult(out)

    def _flush(self) -> None:
        if self.rows:
            v = np.array(self.rows, dtype=float)
            self.window = self.window or Window(v.shape[1])
            self.window.update(v)
            self.rows = []

    def eval(self, t) -> None:
        self.rows.append(tuple(t))
        if len(self.rows) >= 4096:
            self._flush()

    def terminate(self):
        self._flush()
        if self.window is not None:
            for r in self.window.rows:
                yield tuple(map(float, r))


def register_table_function(spark: SparkSession, name: str = "relax_skyline") -> None:
    ship(spark)
    spark.udtf.register(name, udtf(SkylineTable))


