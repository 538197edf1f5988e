"""As-of and band joins by cells: equality joins on a coarse cell of the ordered key."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def as_of(left: DataFrame, right: DataFrame, on: list[str], left_ts: str, right_ts: str, right_id: str, within_seconds: int) -> DataFrame:
    """Each left row with the last right row at or before it, at most `within_seconds` earlier; null where there is none.

    Right rows are filed under their cell and the next, so a left row finds all its candidates in its own cell;
    the latest is an aggregate, which combines before it shuffles.
    """
    micros = lambda c: F.unix_micros(c.cast("timestamp"))
    cell = lambda c: F.floor(micros(c) / (within_seconds * 1_000_000))
    names = left.columns
    r = right.select(*(F.col(c).alias(f"_r_{c}") for c in dict.fromkeys([*on, right_ts, right_id])))
    r = r.withColumn("_cell", F.explode(F.array(cell(F.col(f"_r_{right_ts}")), cell(F.col(f"_r_{right_ts}")) + 1)))
    lft = left.withColumn("_cell", cell(F.col(left_ts)))
    match = lft["_cell"] == r["_cell"]
    for c in on:
        match = match & (lft[c] == r[f"_r_{c}"])
    gap = micros(lft[left_ts]) - micros(r[f"_r_{right_ts}"])
    met = lft.join(r, match & (gap >= 0) & (gap <= within_seconds * 1_000_000), "left")
    best = F.max(F.struct(F.col(f"_r_{right_ts}").alias("ts"), F.col(f"_r_{right_id}").alias("id")))
    return met.groupBy(*names).agg(best.alias("_b")).select(*names, F.col("_b.ts").alias("match_ts"), F.col("_b.id").alias("match_id"))
