"""Boxes (blocks of rows with the least and greatest value of each attribute) and bounds between them."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

INF = float("inf")


def interval_gap(a_lo: Column, a_hi: Column, b_lo: Column, b_hi: Column) -> Column:
    """Least distance of two intervals; 0 if they meet, containment included."""
    return F.greatest(F.lit(0.0), a_lo - b_hi, b_lo - a_hi)


def sel_bounds(interval: tuple[float, float], lo: Column, hi: Column) -> tuple[Column, Column]:
    """Least and greatest amount of a selection over a box side."""
    a, b = (F.lit(float(x)) for x in interval)
    return interval_gap(a, b, lo, hi), F.greatest(F.lit(0.0), hi - b, a - lo)


def join_bounds(op: str, l_lo: Column, l_hi: Column, r_lo: Column, r_hi: Column) -> tuple[Column, Column]:
    """Least and greatest amount of a join condition over a pair of boxes; directional for inequalities."""
    zero = F.lit(0.0)
    if op == "=":
        return interval_gap(l_lo, l_hi, r_lo, r_hi), F.greatest(l_hi - r_lo, r_hi - l_lo)
    if op[0] == "<":
        return F.greatest(zero, l_lo - r_hi), F.greatest(zero, l_hi - r_lo)
    return F.greatest(zero, r_lo - l_hi), F.greatest(zero, r_hi - l_lo)


def box_dominates(hi: list[Column], lo: list[Column]) -> Column:
    """A non-empty box pair with greatest amounts hi beats all of one with least amounts lo."""
    return reduce(lambda x, y: x & y, (a <= b for a, b in zip(hi, lo, strict=True))) & reduce(lambda x, y: x | y, (a < b for a, b in zip(hi, lo, strict=True)))


def with_codes(df: DataFrame, attrs: list[str], bits: int, name: str) -> DataFrame:
    """Cell codes on a grid of 2**bits quantile bins an attribute, one column a level: name_0 (one cell) to name_<bits>."""
    if not attrs:
        return df.withColumns({f"{name}_{k}": F.lit(0).cast("bigint") for k in range(bits + 1)})
    n = 1 << bits
    wanted = [k / n for k in range(1, n)]
    cuts = df.agg(*(F.percentile_approx(F.col(a).cast("double"), wanted, 2000).alias(a) for a in attrs)).first()
    out = df
    for a in attrs:
        out = out.withColumn(f"_b_{a}", _bin(a, sorted(set(cuts[a] or []))))
    codes = {f"{name}_{k}": reduce(lambda x, y: x + y, (F.shiftleft(F.shiftright(F.col(f"_b_{a}"), bits - k), i * bits) for i, a in enumerate(attrs))) for k in range(bits + 1)}
    return out.withColumns(codes).drop(*(f"_b_{a}" for a in attrs))


def _bin(attr: str, cuts: list[float]) -> Column:
    if not cuts:
        return F.lit(0).cast("bigint")
    x = F.col(attr).cast("double")
    if len(cuts) > 15:  # a sum of this many comparisons would outgrow compiled code
        return F.size(F.filter(F.array(*(F.lit(float(c)) for c in cuts)), lambda c: c < x)).cast("bigint")
    return reduce(lambda s, c: s + (x > F.lit(float(c))).cast("bigint"), cuts, F.lit(0).cast("bigint"))


def box_table(df: DataFrame, attrs: list[str], code: str, parent: str | None = None) -> DataFrame:
    keys = [code] + ([parent] if parent else [])
    return df.groupBy(*keys).agg(*(F.min(F.col(a).cast("double")).alias(f"lo_{a}") for a in attrs), *(F.max(F.col(a).cast("double")).alias(f"hi_{a}") for a in attrs), F.count("*").alias(f"n_{code}"))
