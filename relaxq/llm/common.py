"""Helpers shared by the corpus operators."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from relaxq.session import ship, trim
from relaxq.storage import cut, drop_cut

#: ASCII-only lower-casing: bytes of other characters are left alone (UTF-8 never reuses ASCII bytes).
ASCII_LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))

#: Rows up to which a table of small fixed-width rows may be broadcast (about 16 MB of ids).
BROADCAST_ROWS = 1_000_000

#: Rows that a Python kernel holds as objects at a time.
SLICE_ROWS = 256

#: Rows of whole texts that travel to Python at a time, unless the session says otherwise: JVM and worker both hold the batch.
BATCH_ROWS = 1_000
_BATCH_CONF, _SPARKS_OWN = "spark.sql.execution.arrow.maxRecordsPerBatch", "10000"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def maybe_broadcast(df: DataFrame, rows: int, bound: int = BROADCAST_ROWS) -> DataFrame:
    """Broadcast only where the counted rows stay within the bound; otherwise both sides are shuffled, however small Spark takes them to be."""
    return F.broadcast(df) if rows <= bound else shuffled(df)


def shuffled(df: DataFrame) -> DataFrame:
    """A side of a join that isn't to be broadcast: Spark sizes what explodes like its input, and a stored table by its compressed files."""
    return df.hint("merge")


def small_batches(spark: SparkSession) -> None:
    """Bound the batches of texts by BATCH_ROWS where the session has Spark's own bound."""
    if spark.conf.get(_BATCH_CONF, _SPARKS_OWN) == _SPARKS_OWN:
        spark.conf.set(_BATCH_CONF, str(BATCH_ROWS))


def tidy(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """A kernel whose worker gives memory back after each task: idle workers stay beside the JVM's later work, which needs the room."""

    def tidied(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(batches)
        trim()

    return tidied


def unused(names: list[str], wanted: str) -> str:
    """A column name like the one wanted that no column has, whatever its case."""
    taken = {n.lower() for n in names}
    while wanted.lower() in taken:
        wanted = f"_{wanted}"
    return wanted


def ascii_lower(c: Column) -> Column:
    """Lower-case A-Z only. Plain `lower` is the fast path where the text is pure ASCII."""
    upper = "".join(map(chr, range(65, 91)))
    return F.when(F.octet_length(c) == F.char_length(c), F.lower(c)).otherwise(F.translate(c, upper, upper.lower()))


def text_kernel(df: DataFrame, id_col: str, text_col: str, kernel: Callable[[list[str]], list[dict]], schema: str, fields: list[str], id_type: str = "bigint") -> DataFrame:
    """Apply `kernel` to slices of texts (null: empty) and return `id_col` with the kernel's columns.

    One pass without a shuffle; only the id and the text leave the scan, and a slice of SLICE_ROWS rows is the most
    that is held as Python objects.
    """
    ship(df.sparkSession)
    full = f"{id_col} {id_type}, {schema}"
    target = to_arrow_schema(StructType.fromDDL(full))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, SLICE_ROWS):
                part = batch.slice(at, SLICE_ROWS)
                rows = kernel([t or "" for t in part.column(1).to_pylist()])
                cols = {f: [r[f] for r in rows] for f in fields}
                yield pa.RecordBatch.from_arrays([part.column(0).cast(target[0].type), *(pa.array(cols[f.name], f.type) for f in list(target)[1:])], schema=target)

    return df.select(F.col(id_col).cast(id_type).alias(id_col), F.col(text_col).cast("string").alias(text_col)).mapInArrow(tidy(run), full)
