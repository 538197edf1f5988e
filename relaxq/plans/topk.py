"""Ranked answers: the k lowest weighted scores on the skyline."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.metric import score
from ..operators.skyline import dominated_by, known, local_skyline, merge
from ..query import RelaxQuery
from . import block_descent, strategies
from .planner import choose, vectors_by


def ranked(df: DataFrame, q: RelaxQuery, weights: dict[str, float], k: int) -> DataFrame:
    """The k first by score, then by the unweighted vector and what is shown: defined under ties and zero weights."""
    s = score(q.dims, weights)
    return df.select(*q.shown(), *q.dims, F.round(s, 6).alias("score")).orderBy(s, *q.dims, *q.shown()).limit(k)


#: Joined tuples of least score that are scanned at first; a scan that accepts too few is repeated with sixteen times as many, then without a bound.
SCANNED = 4096
SCANS = 2


@dataclass
class Scan:
    """What a ranked strategy did: per scan the vectors it looked at and how many it accepted."""

    log: list[dict] = field(default_factory=list)


def _scanned(pairs: DataFrame, q: RelaxQuery, weights: dict[str, float], k: int, stats: Scan | None = None, scanned: int = SCANNED) -> DataFrame:
    """The k first skyline vectors of joined tuples, in order of score.

    No vector is dominated by one of greater score, nor by one of equal score that comes later in its columns' order. So the tuples
    of least score, kept in a bounded heap a task, are the head of that order, and the k-th vector accepted there ends the search:
    neither Python nor a shuffle sees the rest. Too few accepted means many dominated or equal ones; then more are taken.
    """
    order = [score(q.dims, weights), *q.dims]
    w = np.array([float(weights.get(d.removeprefix("rx_"), 0.0)) for d in q.dims])
    for turn in range(SCANS):
        take = max(scanned, 4 * k) * 16**turn
        head = pairs.select(*q.dims).orderBy(*order).limit(take).toArrow()
        v = np.column_stack([head[d].to_numpy() for d in q.dims]) if head.num_rows else np.empty((0, len(q.dims)))
        best = first_of_skyline(v, w, k)
        if stats is not None:
            stats.log.append({"scanned": len(v), "accepted": len(best)})
        if len(best) >= k or len(v) < take:
            return known(pairs, best, q.dims)
    full = merge(local_skyline(pairs, q.dims), q.dims).orderBy(*order).limit(k)
    if stats is not None:
        stats.log.append({"scanned": pairs.count(), "accepted": k})
    return full


def ranked_vectors(q: RelaxQuery, weights: dict[str, float], k: int, strategy: str = "auto", stats: Scan | None = None) -> DataFrame:
    """The k skyline vectors of least score, found inside the strategy rather than after it.

    Join-first scans what it stored, fused the tuples as they are joined, key-wise those of pruned sides, the witness form those it can't
    rule out. Sorted access reads its lists until k seen vectors score no more than the thresholds do: all unread tuples score more.
    """
    name = choose(q) if strategy == "auto" else strategy
    if any(weights.get(d.removeprefix("rx_"), 0.0) < 0 for d in q.dims):
        raise ValueError("weights are not negative")
    if name == "sorted_rounds":
        w = np.array([float(weights.get(d.removeprefix("rx_"), 0.0)) for d in q.dims])

        def enough(kept: np.ndarray, limits: np.ndarray) -> bool:
            return w.max() > 0 and int((kept @ w < limits @ w * (1 - 1e-12)).sum()) >= k

        return strategies.sorted_rounds_vectors(q, enough=enough).orderBy(score(q.dims, weights), *q.dims).limit(k)
    sides = strategies.slim_sides(q) if name not in ("keywise", "keywise_both") else strategies.keywise_sides(q, ("S",) if name == "keywise" else ("R", "S"))
    if name == "join_first":
        pairs = strategies.stored_pairs(q, payload=False)
    elif name == "witness":
        pairs = strategies.witness_pairs(q)
    elif name in ("fused", "cogroup", "keywise", "keywise_both"):
        pairs = q.pairs(sides)
    else:
        return vectors_by(q, name).orderBy(score(q.dims, weights), *q.dims).limit(k)
    return _scanned(pairs, q, weights, k, stats)


def ranked_skyline(q: RelaxQuery, weights: dict[str, float], k: int, strategy: str = "auto", chunk: int = 256, known_vectors: np.ndarray | None = None) -> DataFrame:
    """The k best answers. `known_vectors`: vectors of real tuples, which prune block descents from the start."""
    if not q.dims:
        return ranked(q.pairs(), q, weights, k)
    if q.loose_joins and strategy in ("auto", "best_first"):
        return block_descent.best_first(q, weights, k, chunk, known_vectors=known_vectors)
    if q.loose_joins:
        found, codes, coded = block_descent.search(q, known_vectors=known_vectors)
        return ranked(block_descent.loose_answers(q, found.orderBy(score(q.dims, weights), *q.dims).limit(k), (codes, coded)), q, weights, k)
    return ranked(strategies.answers(q, ranked_vectors(q, weights, k, strategy)), q, weights, k)  # k vectors give k tuples at least


def first_of_skyline(vectors: np.ndarray, weights: np.ndarray, k: int) -> np.ndarray:
    """Exact top-k on the skyline of in-memory vectors: scan by (score, vector), keep what nothing kept dominates, stop at k kept.

    A dominator never scores more than what it dominates, so it has been met before; a buffer of only k would not be enough
    if rows could evict each other out of score order.
    """
    v = np.unique(vectors, axis=0)
    total = np.zeros(len(v))
    for x, w in zip(v.T, weights, strict=True):
        total = total + w * x  # summed as `score` does
    v = v[np.lexsort((*(v[:, i] for i in range(v.shape[1] - 1, -1, -1)), total))]
    kept = []
    while len(v) and len(kept) < k:
        kept.append(v[0])
        v = v[1:][~dominated_by(v[1:], v[:1])]
    return np.array(kept).reshape(len(kept), vectors.shape[1])
