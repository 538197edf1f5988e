"""The experiments' sweeps: every strategy on every data set over sizes, join cardinalities and numbers of conditions.

One query is one curve; its rows carry the setting they belong to.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import measures, twin
from . import workloads as w
from .plans import block_descent, strategies, topk
from .query import RelaxQuery

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}

STRATEGIES: dict[str, Callable[[RelaxQuery], DataFrame]] = {
    "join_first": strategies.join_first,
    "fused": strategies.fused,
    "keywise": strategies.keywise,
    "sorted_rounds": strategies.sorted_rounds,
}
SPREADS = ("independent", "correlated", "anticorrelated")
W1_WEIGHTS, W2_WEIGHTS = w.WEIGHTS, {"a": 0.2, "b": 0.4, "d": 0.3, "e": 0.1}


def _curve(name: str, settings: dict[int, RelaxQuery], how: Callable[[RelaxQuery], DataFrame], sql: Callable[[RelaxQuery], str], only: list[str] | None = None) -> None:
    """`only`: the columns that settings of different conditions share."""
    show = only or ["*"]

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return reduce(DataFrame.unionByName, (how(q.bind(spark, sf_dir)).select(*show, F.lit(n).alias("setting")) for n, q in settings.items()))

    QUERIES[name] = run
    SQL[name] = " union all ".join(f"select {', '.join(show)}, {n} as setting from ({sql(q)})" for n, q in settings.items())


def _share(n: int) -> str | None:
    return f"o_orderkey % 15 < {n}" if n < 15 else None


for _data in ("natural", *SPREADS):
    _weights = W1_WEIGHTS if _data == "natural" else W2_WEIGHTS
    _sizes = {n: w.dataset(_data, _share(n)) for n in w.SIZES}
    for _name, _how in STRATEGIES.items():
        _curve(f"size_{_data}_{_name}", _sizes, _how, twin.skyline_sql)
        _curve(
            f"topk_size_{_data}_{_name}",
            _sizes if _data == "natural" else {n: _sizes[n] for n in (w.SIZES[0], w.SIZES[-1])},
            lambda q, s=_name, x=_weights: topk.ranked_skyline(q, x, 10, s),
            lambda q, x=_weights: twin.ranked_sql(q, x, 10),
        )
for _kind in SPREADS:
    for _name, _how in STRATEGIES.items():
        _curve(f"cardinality_{_kind}_{_name}", {m: w.w3_spread(_kind, m) for m in (1, 3, 5)}, _how, twin.skyline_sql)
        _curve(f"conditions_{_kind}_{_name}", {n: w.w2(_kind, w.SPREAD[n]) for n in (2, 4, 5)}, _how, twin.skyline_sql, w.w1().shown())
    # Six conditions once each: the answers are many, and the same for every strategy.
    _curve(f"conditions_{_kind}_six", {6: w.w2(_kind, w.SPREAD[6])}, STRATEGIES["keywise"], twin.skyline_sql)
    _settings = {n: w.w2(_kind, w.SPREAD[n]) for n in range(2, 7)}
    _curve(f"measure_counts_{_kind}_by_conditions", _settings, measures.answer_counts, twin.count_sql)
    QUERIES[f"measure_counts_{_kind}_by_conditions"] = lambda spark, d, s=_settings: measures.counts_together({n: q.bind(spark, d) for n, q in s.items()})
for _name, _how in STRATEGIES.items():
    _curve(f"conditions_natural_{_name}", {n: w.w4(n) for n in range(2, 7)}, _how, twin.skyline_sql, w.w1().shown())

#: Shares of the lines, in fifteenths: 4,000 to 20,000 rows where the table has 60,000.
LINES = (1, 2, 3, 5)


def _block_curve(name: str, q: str, node: str, how: Callable[[RelaxQuery], DataFrame], sql: Callable[[RelaxQuery], str] | None) -> None:
    def some(n: int) -> str:
        return f"l_orderkey % 15 < {n}"

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        parts = [how(w.w7(q, w.w7_top(spark, sf_dir, some(n)), some(n)).node(node).bind(spark, sf_dir)).withColumn("setting", F.lit(n)) for n in LINES]
        return reduce(DataFrame.unionByName, parts)

    QUERIES[name] = run
    if sql:
        SQL[name] = " union all ".join(f"select *, {n} as setting from ({w.w7_sql(sql(w.w7(q, w.W7_MARKS, some(n)).node(node)), some(n))})" for n in LINES)


_EVEN = {"r": 0.15, "s": 0.15, "ship": 0.15}
for _q in ("q1", "q2", "q3"):
    for _node in ("J", "RJ", "SJ"):
        _slow = (_q, _node) == ("q2", "SJ")  # six minutes of SQL: 44 million pairs, few of them alike
        _block_curve(f"block_size_{_q}_{_node.lower()}", _q, _node, block_descent.run, None if _slow else twin.skyline_sql)
    _block_curve(f"topk_block_size_{_q}", _q, "RJ", lambda q: topk.ranked_skyline(q, _EVEN, 10), lambda q: twin.ranked_sql(q, _EVEN, 10))


def _grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sixteen queries of the setting, two constants a condition, with their answers counted."""
    counts = [measures.answer_counts(q.bind(spark, sf_dir), "fused").withColumn("setting", F.lit(i)) for i, q in enumerate(w.query_grid(w.w1()))]
    return reduce(DataFrame.unionByName, counts)


QUERIES["measure_query_grid"] = _grid
SQL["measure_query_grid"] = " union all ".join(f"select *, {i} as setting from ({twin.count_sql(q)})" for i, q in enumerate(w.query_grid(w.w1())))
