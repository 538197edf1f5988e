"""Amounts, dominance and scores as columns."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..query import JoinOn, Sel


def amount(cond: Sel | JoinOn) -> Column:
    return F.expr(cond.amount())


def satisfied(cond: Sel | JoinOn) -> Column:
    return F.expr(cond.holds())


def dominates(a: list[Column], b: list[Column]) -> Column:
    """a is nowhere above b and somewhere below it."""
    le = reduce(lambda x, y: x & y, (p <= q for p, q in zip(a, b, strict=True)))
    return le & reduce(lambda x, y: x | y, (p < q for p, q in zip(a, b, strict=True)))


def score(dims: list[str], weights: dict[str, float]) -> Column:
    """Weighted sum over the vector in its own order, so that it is the same number everywhere."""
    terms = [F.lit(float(weights.get(d.removeprefix("rx_"), 0.0))) * F.col(d) for d in dims]
    return reduce(lambda x, y: x + y, terms) if terms else F.lit(0.0)
