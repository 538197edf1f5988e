"""Reading and writing relations."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_any(spark: SparkSession, path: str, fmt: str = "parquet", schema: StructType | str | None = None, **options) -> DataFrame:
    """Parquet, ORC, CSV or JSON files, or a catalog table (`fmt="table"`). Text formats need a schema: none is inferred."""
    if fmt == "table":
        return spark.table(path)
    if fmt in ("csv", "json") and schema is None:
        raise ValueError(f"{fmt} needs a schema")
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def write_sorted(df: DataFrame, path: str, by: list[str], partitions: int | None = None, fmt: str = "parquet") -> None:
    """Range-partitioned and sorted files: row-group minima and maxima then let threshold filters skip."""
    ranged = df.repartitionByRange(partitions, *by) if partitions else df.repartitionByRange(*by)
    ranged.sortWithinPartitions(*by).write.format(fmt).mode("overwrite").save(path)


def save_bucketed(df: DataFrame, name: str, key: str, buckets: int, sort: list[str] | None = None) -> None:
    """A bucketed table: joins on the key then need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key, *(sort or [])).saveAsTable(name)


def inline(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)
