"""Connected components of an edge table by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, drop_cut


def _state(edges: DataFrame) -> tuple:
    """A fingerprint of the edge set: count and order-free sums, three numbers on the driver."""
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.sum("v")).first())


def _with_least(links: DataFrame) -> DataFrame:
    """Each link (u, v) with the least of u and its neighbours.

    The minimum is combined on the map side; the join back may be skewed on a hub, which adaptive execution splits.
    """
    least = links.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
    return links.join(least, "u")


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, component) for every node that has an edge; component is the least node id reachable.

    `edges` has long columns u and v in any order, repeats allowed; self-links are ignored. Rounds grow with the
    logarithm of the longest chain, and every round is written to the shared folder, so no lineage builds up and
    nothing but three numbers reaches the driver. An empty table gives an empty result.
    """
    now = cut(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    seen = _state(now)
    for _ in range(max_rounds):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = _with_least(both).where("v > u and v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        small = _with_least(large)  # here u > v always
        small = small.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(small.select("u", F.col("m").alias("v"))).distinct()
        new = cut(small)
        drop_cut(now)
        now, was = new, seen
        seen = _state(now)
        if seen == was:
            break
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = now.select(F.col("v").alias("node")).distinct()
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(roots.select("node", F.col("node").alias("component")))
