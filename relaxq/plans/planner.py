"""Choice of strategy, and the one call that answers a query."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..query import RelaxQuery
from . import block_descent, strategies

HARD = {
    "join_first": lambda q: strategies.join_first_vectors(q),
    "fused": lambda q: strategies.fused_vectors(q),
    "cogroup": lambda q: strategies.bucketed_vectors(q),
    "keywise": lambda q: strategies.keywise_vectors(q),
    "keywise_both": lambda q: strategies.keywise_vectors(q, ("R", "S")),
    "sorted_rounds": lambda q: strategies.sorted_rounds_vectors(q),
    "witness": lambda q: strategies.witness_vectors(q),
}


def choose(q: RelaxQuery) -> str:
    """Loose joins need block bounds; small per-side dimensions prune well by key in SQL windows; else fuse."""
    if q.loose_joins:
        return "block_descent"
    if not q.dims:
        return "exact"
    equi = len(q.relations) == 2 and q.hard_joins and all(j.op == "=" for j in q.hard_joins)
    most = max(len(q.dims_of(r.alias)) for r in q.relations)
    return "keywise" if equi and most == 1 and len(q.dims) == 2 else "fused"


def vectors_by(q: RelaxQuery, strategy: str = "auto") -> DataFrame:
    name = choose(q) if strategy == "auto" else strategy
    return block_descent.vectors(q) if name == "block_descent" else HARD[name](q)


def relax(q: RelaxQuery, strategy: str = "auto") -> DataFrame:
    """The relaxation skyline of a query: its exact answer if that isn't empty and comparisons aren't strict."""
    name = choose(q) if strategy == "auto" else strategy
    if name == "exact" or not q.dims:
        return q.finish(q.pairs())
    if name == "block_descent":
        return block_descent.run(q)
    if name == "band":
        return block_descent.band(q)
    if name == "join_first":
        return strategies.join_first(q)
    return strategies.answers(q, HARD[name](q))


def exact(q: RelaxQuery) -> DataFrame:
    """The query as written."""
    none = q.relax()
    return none.pairs().select(*none.shown())


def is_empty(q: RelaxQuery) -> bool:
    return exact(q).isEmpty()


def explain(q: RelaxQuery, strategy: str = "auto") -> str:
    """The physical plan of the tuples that a strategy would reduce."""
    return q.pairs(strategies.slim_sides(q))._jdf.queryExecution().toString()
