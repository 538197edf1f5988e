"""What the strategies are held against."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame

from .functions.metric import score
from .operators.skyline import anti_join, attach, skyline
from .plans import strategies
from .plans.planner import is_empty
from .plans.topk import ranked
from .query import RelaxQuery


def side_local(q: RelaxQuery) -> DataFrame:
    """Wrong on purpose: the skyline of each side, then the join. Loses answers whose parts are beaten by rows that join nothing."""
    sides = {}
    for r in q.relations:
        own, side = q.dims_of(r.alias), q.side(r.alias)
        sides[r.alias] = attach(side, skyline(side, own), own) if own else side
    return q.finish(q.pairs(sides))


def cross_skyline(q: RelaxQuery) -> DataFrame:
    """Ground truth for loose joins, declared brute force: all pairs, plain SQL dominance."""
    pairs = q.pairs()
    return q.finish(attach(pairs, anti_join(pairs, q.dims), q.dims))


def plain_topk(q: RelaxQuery, weights: dict[str, float], k: int) -> DataFrame:
    """The k lowest scores among all joined tuples, dominated ones included."""
    return ranked(q.pairs(), q, weights, k)


@dataclass
class Widened:
    """The query after so many steps; `found` is false where the last step allowed still gave nothing."""

    query: RelaxQuery
    steps: int
    found: bool


def trial_and_error(q: RelaxQuery, step: float = 0.05, most: int = 60) -> Widened:
    """The user's habit: widen every constant by a share until something comes back."""
    now, n = q, 0
    while not (found := not is_empty(now)) and n < most:
        n += 1
        sels = []
        for s in q.sels:
            by = max(abs(s.value), 1.0) * step * n
            if s.op in ("=", "between"):
                sels.append(replace(s, op="between", value=s.value - by, high=(s.high if s.high is not None else s.value) + by))
            else:
                sels.append(replace(s, value=s.value + by if s.op[0] == "<" else s.value - by))
        now = replace(q, sels=tuple(sels))
    return Widened(now, n, found)


__all__ = ["Widened", "cross_skyline", "plain_topk", "score", "side_local", "strategies", "trial_and_error"]
