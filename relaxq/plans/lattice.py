"""Which conditions to loosen: the lattice of relaxable sets, causes of emptiness, and the walk they guide."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce
from itertools import combinations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..query import RelaxQuery
from .planner import is_empty, relax
from .topk import ranked, ranked_skyline


def nodes(items: list[str]) -> list[frozenset[str]]:
    """All sets, small ones first."""
    return [frozenset(c) for n in range(len(items) + 1) for c in combinations(items, n)]


def descendants(node: frozenset[str], items: list[str]) -> list[frozenset[str]]:
    return [x for x in nodes(items) if node < x]


def groups(q: RelaxQuery) -> dict[str, list[str]]:
    first = q.relations[0].alias
    return {"R": [s.name for s in q.sels if s.rel == first], "S": [s.name for s in q.sels if s.rel != first], "J": [j.name for j in q.joins]}


@dataclass
class Cause:
    """case 0: answers exist; 1: only the join is empty; 2R, 2S: that side's selections; 3: both. `empty`: relations emptied."""

    case: str
    empty: tuple[str, ...] = ()


def diagnose(q: RelaxQuery) -> Cause:
    """One probe for each relation's selections and one for the whole, each ending at its first row."""
    hard = q.relax()
    empty = tuple(r.alias for r in q.relations if hard.side(r.alias, payload=False).isEmpty())
    if not empty:
        return Cause("1" if is_empty(q) else "0")
    first = q.relations[0].alias
    if len(q.relations) == 2 and len(empty) == 2:
        return Cause("3", empty)
    return Cause("2R" if empty == (first,) else "2S" if first not in empty else "3", empty)


@dataclass
class Walk:
    node: str
    result: DataFrame
    visited: list[str] = field(default_factory=list)
    cause: Cause | None = None


def walk(q: RelaxQuery, mode: str = "pruned", k: int | None = None, weights: dict[str, float] | None = None) -> Walk:
    """Visit the nodes that the cause leaves in question, smallest first; "literal" also tries J alone where it can't succeed.

    Where only the join is empty and has several conditions, sets of these are tried before all of them. With k and weights, answers are
    the k best; a node with fewer than k doesn't end the walk, and its vectors, which are vectors of every node below, prune there.
    """
    cause = diagnose(q)
    own = {a: [s.name for s in q.sels if s.rel == a] for a in (r.alias for r in q.relations)}
    joins = [j.name for j in q.joins]
    if cause.case == "0":
        plan: list[tuple[str, list[str]]] = [("", [])]
        if k:  # fewer than k exact answers: the walk goes on where there is no cause to go by
            plan += [("".join(x for x in "RSJ" if x in node), [n for x in node for n in groups(q)[x]]) for node in nodes(["R", "S", "J"])[1:]]
    elif cause.case == "1":
        some = [c for c in nodes(joins)[1:] if len(c) < len(joins)]
        plan = [("J:" + "+".join(n for n in joins if n in c), [n for n in joins if n in c]) for c in some] + [("J", joins)]
    else:
        broken = [n for a in cause.empty for n in own[a]]
        label = {"2R": "R", "2S": "S"}.get(cause.case, "RS")
        plan = [(label, broken)]
        if mode == "literal" and cause.case == "3":
            plan.append(("J", joins))
        plan.append((label + "J", broken + joins))
    seen: list[str] = []
    above: list[tuple[list[str], np.ndarray]] = []
    for label, names in plan:
        seen.append(label)
        node = q.relax(*names)
        if not k:
            out = relax(node)
            enough = not out.isEmpty()
        else:
            known = _vectors_below(above, node)
            out = ranked_skyline(node, weights or {}, k, known_vectors=known) if names else ranked(node.pairs(), node, {}, k)
            found = out.select(*node.dims).toArrow() if node.dims else None  # k rows at most
            enough = (found.num_rows if found is not None else out.count()) >= k
            if found is not None and found.num_rows:
                above.append((node.dims, np.column_stack([found[d].to_numpy() for d in node.dims])))
        if enough or label == plan[-1][0]:
            return Walk(label, out, seen, cause)
    raise AssertionError


def _vectors_below(above: list[tuple[list[str], np.ndarray]], node: RelaxQuery) -> np.ndarray | None:
    """Vectors of nodes above in a node's dimensions: what was hard there holds, so its amount is zero."""
    parts = []
    for dims, v in above:
        if set(dims) <= set(node.dims):
            parts.append(np.column_stack([v[:, dims.index(d)] if d in dims else np.zeros(len(v)) for d in node.dims]))
    return np.concatenate(parts) if parts else None


def profile(q: RelaxQuery) -> DataFrame:
    """(mask, pairs): for every set of groups that a tuple leaves unsatisfied, how many tuples do; R 4, S 2, J 1.

    Equality joins of any number of relations. Rows are counted by join operands and side mask, and only the counts are joined and
    added up again after every relation: tuples are never made. Numbers of all combinations can outgrow a bigint: they are
    added as decimals then, and `pairs` is decimal(38,0).
    """
    if any(j.op != "=" for j in q.joins):
        raise ValueError("the profile is for equality joins")

    def counted(n: int, alias: str) -> DataFrame:
        mine = [s for s in q.sels if s.rel == alias]
        side = q.relax(*(s.name for s in mine), *(j.name for j in q.joins)).side(alias, payload=False)
        hold = F.lit(True)
        for s in mine:
            hold = hold & (F.col(f"rx_{s.name}") == 0)
        ends = [c for j in q.joins for c, a in zip(j.cols, (j.left, j.right), strict=True) if a == alias]
        return side.select(*ends, F.when(hold, 0).otherwise(2 if n else 4).alias(f"m{n}")).groupBy(*ends, f"m{n}").agg(F.count("*").cast(kind).alias(f"n{n}"))

    most = reduce(lambda a, b: a * b, (r.load().count() for r in q.relations))
    kind = "bigint" if most < 2**63 else "decimal(38,0)"
    met = total = None
    done: list[str] = []
    for n, r in enumerate(q.relations):
        side = counted(n, r.alias)
        of_side = side.groupBy(f"m{n}").agg(F.sum(f"n{n}").cast(kind).alias(f"n{n}"))  # two rows
        done.append(r.alias)
        if met is None:
            met, total = side.withColumnsRenamed({"m0": "mask", "n0": "pairs"}), of_side.withColumnsRenamed({"m0": "mask", "n0": "pairs"})
            continue
        edges = [j for j in q.joins if r.alias in (j.left, j.right) and {j.left, j.right} <= set(done)]
        on = [F.col(j.cols[0]) == F.col(j.cols[1]) for j in edges]
        open_ends = [c for j in q.joins for c, a in zip(j.cols, (j.left, j.right), strict=True) if a in done and not {j.left, j.right} <= set(done)]
        mask, product = F.col("mask").bitwiseOR(F.col(f"m{n}")).alias("mask"), (F.col("pairs") * F.col(f"n{n}")).cast(kind).alias("pairs")
        joined = met.join(side, reduce(lambda a, b: a & b, on)) if on else met.crossJoin(side)  # counts of an unlinked relation
        met = joined.select(*open_ends, mask, product).groupBy(*open_ends, "mask").agg(F.sum("pairs").cast(kind).alias("pairs"))
        total = total.crossJoin(of_side).select(mask, product).groupBy("mask").agg(F.sum("pairs").cast(kind).alias("pairs"))
    rest = total.withColumnRenamed("pairs", "all").join(met, "mask", "left").select((F.col("mask") + 1).alias("mask"), (F.col("all") - F.coalesce("pairs", F.lit(0))).alias("pairs")).where("pairs > 0")
    return met.unionByName(rest).select(F.col("mask").cast("int"), F.col("pairs").cast(kind))


def label(mask: int) -> str:
    return "".join(n for n, bit in (("R", 4), ("S", 2), ("J", 1)) if mask & bit)


def highest_nodes(q: RelaxQuery, k: int = 1) -> list[str]:
    """The smallest relaxable sets of groups that give at least k answers; sets that the profile shows to be empty aren't evaluated."""
    masks = [r["mask"] for r in profile(q).collect()]  # eight at most
    good: list[frozenset[str]] = []
    for node in nodes(["R", "S", "J"]):
        if any(g <= node for g in good):
            continue
        bits = sum({"R": 4, "S": 2, "J": 1}[x] for x in node)
        if not any(m & ~bits == 0 for m in masks):
            continue
        found = relax(q.node("".join(node))) if node else q.relax().pairs()
        if k == 1 or found.limit(k).count() >= k:
            good.append(node)
    return ["".join(x for x in "RSJ" if x in g) for g in good]


__all__ = ["Cause", "Walk", "descendants", "diagnose", "groups", "highest_nodes", "label", "nodes", "profile", "ranked", "walk"]
