"""Selection attributes with a chosen correlation, across a foreign-key join.

The hashed forms are the same in every engine and exact for the given tables; `generated` makes tables of any size from a seed.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

KINDS = ("independent", "correlated", "anticorrelated")
MOD = 997


def _h(x: str, p: int, q: int) -> str:
    return f"(({x}) * {p} + {q}) % {MOD}"


def _big(x: str) -> str:
    return f"cast({x} as bigint)"


def hashed(kind: str) -> tuple[dict[str, str], dict[str, str]]:
    """Expressions a, b, c over orders and d, e, f over lineitem, in [0, 1)."""
    o, c, l, p, s = (_big(x) for x in ("o_orderkey", "o_custkey", "l_orderkey", "l_partkey", "l_suppkey"))
    if kind == "independent":
        qty = _big("l_quantity")
        return (
            {"a": f"({_h(o, 7919, 13)}) / 997.0D", "b": f"({_h(f'{o} * {o} + {c}', 613, 101)}) / 997.0D", "c": f"({_h(f'{c} * 131 + {o}', 769, 59)}) / 997.0D"},
            {"d": f"({_h(f'{p} * l_linenumber', 577, 5)}) / 997.0D", "e": f"({_h(f'{s} * 131 + {qty} * 17 + {p}', 401, 3)}) / 997.0D", "f": f"({_h(f'{p} * 17 + {s} * {s}', 683, 211)}) / 997.0D"},
        )
    up_o, down_o, up_l, down_l = _bases(kind, _h(o, 7919, 13), _h(l, 7919, 13))
    return (
        {"a": _near(up_o, _h(c, 31, 7)), "b": _near(down_o, _h(c, 57, 11)), "c": _near(up_o, _h(f"{c} * 3 + {o}", 73, 19))},
        {"d": _near(up_l, _h(p, 577, 5)), "e": _near(down_l, _h(f"{s} * 131 + {p}", 401, 3)), "f": _near(up_l, _h(f"{s} * 7 + {p}", 283, 17))},
    )


def hashed_parts(kind: str) -> tuple[dict[str, str], dict[str, str]]:
    """Expressions a, b over part and d, e over lineitem by its part, in [0, 1)."""
    k, p, s, o = (_big(x) for x in ("p_partkey", "l_partkey", "l_suppkey", "l_orderkey"))
    if kind == "independent":
        return (
            {"a": f"({_h(k, 7919, 13)}) / 997.0D", "b": f"({_h(f'{k} * {k} + p_size', 613, 101)}) / 997.0D"},
            {"d": f"({_h(f'{o} * l_linenumber', 577, 5)}) / 997.0D", "e": f"({_h(f'{s} * 131 + {o}', 401, 3)}) / 997.0D"},
        )
    up_k, down_k, up_p, down_p = _bases(kind, _h(k, 7919, 13), _h(p, 7919, 13))
    return {"a": _near(up_k, _h("p_size", 31, 7)), "b": _near(down_k, _h("p_size", 57, 11))}, {"d": _near(up_p, _h(o, 577, 5)), "e": _near(down_p, _h(f"{s} * 131 + {o}", 401, 3))}


def _bases(kind: str, r: str, s: str) -> tuple[str, str, str, str]:
    """What attributes of either side are near to: their key's hash, or for every other attribute its complement."""
    against = kind == "anticorrelated"
    return f"({r})", f"(996 - ({r}))" if against else f"({r})", f"({s})", f"(996 - ({s}))" if against else f"({s})"


def _near(base: str, noise: str) -> str:
    return f"(9 * {base} + ({noise})) / 9970.0D"


def both_dialects(exprs: dict[str, str]) -> tuple[tuple[str, tuple[str, str]], ...]:
    import re

    return tuple((n, (e, re.sub(r"([0-9.]+)D\b", r"cast(\1 as double)", e))) for n, e in exprs.items())


def generated(spark: SparkSession, kind: str, rows: int, fan_out: int, seed: int = 1, partitions: int | None = None) -> tuple[DataFrame, DataFrame]:
    """R(key, a, b) and S(key, d, e): each key of R has 0 to 2 * fan_out rows in S, uniformly; same seed, same data."""
    base = spark.range(rows, numPartitions=partitions).select(F.col("id").alias("key"))

    def unit(i: int, *more: str):
        return (F.xxhash64(F.lit(seed + i), *more).bitwiseAND(F.lit((1 << 53) - 1)) / float(1 << 53)).cast("double")

    shared = unit(0, "key")
    near = lambda i, c, *m: (0.9 * c + 0.1 * unit(i, *m)) if kind != "independent" else unit(i, *m)
    far = 1 - shared if kind == "anticorrelated" else shared
    n = F.pmod(F.xxhash64(F.lit(seed + 9), "key"), F.lit(2 * fan_out + 1)).cast("int")
    r = base.select("key", near(1, shared, "key").alias("a"), near(2, far, "key").alias("b"))
    s = base.select("key", F.explode(F.when(n > 0, F.sequence(F.lit(1), n))).alias("line"))
    return r, s.select("key", "line", near(3, shared, "key", "line").alias("d"), near(4, far, "key", "line").alias("e"))
