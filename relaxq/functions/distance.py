"""Distances for conditions without a numeric difference, as SQL text for `Sel.distance`: (Spark, DuckDB) where they differ.

Each is 0 iff the condition holds and positive otherwise.
"""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from relaxq.session import ship


def _quoted(s: str) -> str:
    return "'" + s.replace("'", "''") + "'"


def ordinal(expr: str, order: list[str], value: str) -> str:
    """Steps between ranks of an ordered category; unknown categories are null, hence left out."""
    ranks = " ".join(f"when {_quoted(v)} then {i}" for i, v in enumerate(order))
    return f"abs((case {expr} {ranks} end) - {order.index(value)})"


def category(expr: str, table: dict[str, float], default: float) -> str:
    """Distances to the wanted category from a table, the default for others."""
    return f"case {expr} " + " ".join(f"when {_quoted(k)} then {float(d)!r}" for k, d in table.items()) + f" else {float(default)!r} end"


def boolean(predicate: str) -> str:
    """0 or 1 for predicates without any finer distance (<>, like, is null, in)."""
    return f"case when {predicate} then 0 else 1 end"


def edit(expr: str, value: str) -> str:
    return f"levenshtein({expr}, {_quoted(value)})"


def days(expr: str, day: str) -> tuple[str, str]:
    return f"abs(datediff({expr}, date'{day}'))", f"abs(date_diff('day', date '{day}', cast({expr} as date)))"


def json_number(expr: str, key: str, value: float) -> tuple[str, str]:
    return f"abs(cast(get_json_object({expr}, '$.{key}') as double) - {float(value)!r}D)", f"abs(cast(json_extract_string({expr}, '$.{key}') as double) - cast({float(value)!r} as double))"


def euclidean(expr: str, vector: list[float]) -> tuple[str, str]:
    """Rounded to six places, as engines sum in different orders."""
    v = ", ".join(f"cast({float(x)!r} as double)" for x in vector)
    spark = f"round(sqrt(aggregate(zip_with({expr}, array({v}), (x, y) -> (x - y) * (x - y)), cast(0 as double), (s, z) -> s + z)), 6)"
    duck = f"round(sqrt(list_sum(list_transform(list_zip({expr}, [{v}]), lambda z: (cast(z[1] as double) - z[2]) * (cast(z[1] as double) - z[2])))), 6)"
    return spark, duck


def token_set(expr: str, words: list[str]) -> tuple[str, str]:
    """1 - shared words over all words."""
    w = ", ".join(_quoted(x) for x in sorted(set(words)))
    spark = f"1 - size(array_intersect(split({expr}, ' '), array({w}))) / cast(size(array_union(split({expr}, ' '), array({w}))) as double)"
    duck = f"1 - len(list_intersect(string_split({expr}, ' '), [{w}])) / cast(len(list_distinct(list_concat(string_split({expr}, ' '), [{w}]))) as double)"
    return spark, duck


def register_black_box(spark: SparkSession, name: str, fn: Callable[..., float]) -> None:
    """Make a Python distance callable from condition texts; Arrow batches, not rows, cross to Python."""
    ship(spark)

    @F.pandas_udf("double")
    def run(*cols: pd.Series) -> pd.Series:
        return pd.Series([fn(*row) for row in zip(*cols, strict=True)], dtype="float64")

    spark.udf.register(name, run)
