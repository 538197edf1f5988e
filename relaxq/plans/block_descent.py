"""Strategies for loose joins: bounds between blocks of rows, and bands that widen.

Rows of equal join operands are first pruned against each other: their join amounts to anything are equal, so
their own amounts decide. Blocks form a grid hierarchy; pairs of blocks whose least amounts are dominated by some real vector, or by
the greatest amounts of another pair, are dropped level by level; what survives is joined.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field, replace
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from relaxq.session import ship
from relaxq.storage import cut

from ..functions.metric import score
from ..operators import boxes as bx
from ..operators.grouped import prune_side
from ..operators.skyline import MERGE_ROWS, counted, dominated_by, local_skyline, merge, sort_filter
from ..query import JoinOn, RelaxQuery, Relation, Sel
from .strategies import answers

#: Most levels of the grid: cells an attribute double with each.
MOST_BITS = 8
#: Rows of a side that the finest cells should hold on average.
BLOCK_ROWS = 4096
#: Tuples that surviving combinations may still hold when the descent ends before its finest level.
LEAF_PAIRS = 1_000_000
SEEDS = 64
#: Rows up to which a side goes down as single rows.
OBJECTS = 64
#: Combinations of boxes that one process tests at once.
FRONTIER_AT_ONCE = 200_000
#: Counted vectors that tuples are held against where they lie (some 130 bytes each in every executor); beyond, all tuples of surviving blocks are shuffled.
ANSWER_ROWS = 500_000


@dataclass
class Descent:
    log: list[dict] = field(default_factory=list)


def operands(q: RelaxQuery, alias: str) -> list[str]:
    return list(dict.fromkeys(c for j in q.joins for c, a in zip(j.cols, (j.left, j.right), strict=True) if a == alias))


def grid_attrs(q: RelaxQuery, alias: str) -> list[str]:
    """What the blocks of a side bound: its amounts, and its operands but for those that only distances of loose joins read."""
    bounded = {c for j in q.joins for c in j.cols if not (j.name in q.loose and j.distance and not j.bounds)}
    return [*q.dims_of(alias), *(c for c in operands(q, alias) if c in bounded)]


def reduced_sides(q: RelaxQuery, prevalue: bool = True) -> dict[str, DataFrame]:
    out = {}
    for r in q.relations:
        side = q.side(r.alias, payload=False).distinct()
        out[r.alias] = cut(prune_side(side, operands(q, r.alias), q.dims_of(r.alias)) if prevalue and operands(q, r.alias) else side)
    return out


def seed_vectors(q: RelaxQuery, sides: dict[str, DataFrame], seeds: int = SEEDS) -> np.ndarray:
    """Skyline of a few promising rows of each side combined: bounded by seeds ** relations tuples, whatever the input."""
    few = {}
    for r in q.relations:
        side, own = sides[r.alias], q.dims_of(r.alias)
        each = max(4, int(seeds ** (2 / max(2, len(q.relations)))))
        picks = [side.orderBy(d, *[x for x in own if x != d], *operands(q, r.alias)).limit(each) for d in own]
        if own:
            total = reduce(lambda a, b: a + b, (F.col(d) for d in own))
            picks.append(side.orderBy(total, *operands(q, r.alias)).limit(each))
        picks.append(side.orderBy(F.xxhash64(*operands(q, r.alias))).limit(each))
        few[r.alias] = reduce(DataFrame.unionByName, picks).distinct()
    rows = local_skyline(q.pairs(few).coalesce(4), q.dims).toArrow()
    v = np.column_stack([rows[d].to_numpy() for d in q.dims]) if rows.num_rows else np.empty((0, len(q.dims)))
    return sort_filter(v) if len(v) else v


def _seeded(seeds: np.ndarray, more: np.ndarray | None) -> np.ndarray:
    return sort_filter(np.concatenate([seeds, more])) if more is not None and len(more) else seeds


def _bounds(q: RelaxQuery) -> tuple[dict[str, Column], dict[str, Column], list[Column]]:
    """Least and greatest amounts of a combination of boxes, and whether hard joins may hold in it."""
    lo = {f"rx_{s.name}": F.col(f"lo_rx_{s.name}") for s in q.sels if s.name in q.loose}
    hi = {f"rx_{s.name}": F.col(f"hi_rx_{s.name}") for s in q.sels if s.name in q.loose}
    possible = []
    for j in q.joins:
        ends = {f"{side}_{e}": f"{e}_{c}" for side, c in zip("lr", j.cols, strict=True) for e in ("lo", "hi")}
        if j.name in q.loose and j.distance and j.bounds:
            least, most = (F.expr(f"cast(({b.format(**ends)}) as double)") for b in j.bounds)
        elif j.name in q.loose and j.distance:  # intervals of operands say nothing about it
            least, most = F.lit(0.0), F.lit(math.inf)
        else:
            least, most = bx.join_bounds(j.op, *(F.col(f"{e}_{c}") for c in j.cols for e in ("lo", "hi")))
            most = most + F.lit(float(j.step)) if j.step and j.op in "<>" else most
        if j.name in q.loose:
            lo[f"rx_{j.name}"], hi[f"rx_{j.name}"] = least, most
        else:
            possible.append(least <= 0)
    return lo, hi, possible


def _undominated(df: DataFrame, cols: list[str], against: np.ndarray) -> DataFrame:
    ship(df.sparkSession)

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 4096):
                part = batch.slice(at, 4096)
                v = np.column_stack([part.column(part.schema.get_field_index(c)).to_numpy(zero_copy_only=False) for c in cols])
                yield part.filter(pa.array(~dominated_by(v, against)))

    return df.mapInArrow(run, df.schema)


def _with_tops(seeds: np.ndarray, high: np.ndarray) -> np.ndarray:
    """Real vectors and greatest amounts of non-empty box combinations: some tuple lies at or below each."""
    both = np.concatenate([seeds, sort_filter(high)[:2000]]) if len(high) else seeds
    return sort_filter(both) if len(both) else both


def _with_objects(side: DataFrame, bits: int) -> DataFrame:
    """Codes of a side of few rows: from the first level on every row is a box of its own, so rows meet boxes of the other sides."""
    numbered = side.withColumn("_row", F.row_number().over(W.orderBy(*side.columns)).cast("bigint"))  # OBJECTS rows at most
    return numbered.withColumns({f"c_{k}": F.col("_row") if k else F.lit(0).cast("bigint") for k in range(bits + 1)}).drop("_row")


def _edge_possible(q: RelaxQuery, done: list[str], alias: str) -> Column | None:
    """Whether the hard joins between a relation and those before it may hold in a combination of boxes."""
    edges = [j for j in q.hard_joins if {j.left, j.right} <= {alias, *done} and alias in (j.left, j.right)]
    least = [bx.join_bounds(j.op, *(F.col(f"{e}_{c}") for c in j.cols for e in ("lo", "hi")))[0] <= 0 for j in edges]
    return reduce(lambda a, b: a & b, least) if least else None


def depth(q: RelaxQuery, sides: dict[str, DataFrame]) -> int:
    """Levels at which the cells of each side hold BLOCK_ROWS rows or fewer on average: two for small inputs."""
    need = 2
    for r in q.relations:
        attrs = len(grid_attrs(q, r.alias))
        if attrs:
            cells = max(1.0, sides[r.alias].count() / BLOCK_ROWS)
            need = max(need, min(math.ceil(math.log2(cells) / attrs), 62 // attrs))
    return min(need, MOST_BITS)


def frontier(q: RelaxQuery, sides: dict[str, DataFrame], seeds: np.ndarray, bits: int | None = None, box_witness: bool = True, stats: Descent | None = None, leaf_pairs: int = LEAF_PAIRS) -> tuple[DataFrame, dict[str, DataFrame]]:
    """Surviving combinations of blocks (c_<alias> codes with low_ amounts), and the sides with their codes.

    The descent ends at `bits` levels (as many as the input needs, unless given) or once the tuples in surviving
    combinations number at most `leaf_pairs`, whichever comes first.
    """
    coded, dims = {}, q.dims
    bits = bits or depth(q, sides)
    for r in q.relations:
        attrs = grid_attrs(q, r.alias)
        few = sides[r.alias].limit(OBJECTS + 1).count() <= OBJECTS
        coded[r.alias] = cut(_with_objects(sides[r.alias], bits) if few else bx.with_codes(sides[r.alias], attrs, bits, "c"))
    held = [f"n_{r.alias}" for r in q.relations]
    now: DataFrame | None = None
    for level in range(1, bits + 1):
        nxt, done = now, []
        for r in q.relations:
            attrs = grid_attrs(q, r.alias)
            table = bx.box_table(coded[r.alias], attrs, f"c_{level}", f"c_{level - 1}").withColumnsRenamed({f"c_{level}": f"c_{r.alias}", f"c_{level - 1}": f"p_{r.alias}", f"n_c_{level}": f"n_{r.alias}"})
            if now is None:
                nxt = table if nxt is None else nxt.crossJoin(table)  # two cells an attribute: few boxes, however large the input
            else:
                nxt = nxt.join(table, f"p_{r.alias}")
            # Edge by edge: what can't be joined isn't combined with the relations still to come.
            edge = _edge_possible(q, done, r.alias)
            nxt = nxt if edge is None else nxt.where(edge)
            done.append(r.alias)
        lo, hi, possible = _bounds(q)
        both = nxt.select(*(f"c_{r.alias}" for r in q.relations), *(f"n_{r.alias}" for r in q.relations), *(c.alias(f"low_{d}") for d, c in lo.items()), *(c.alias(f"high_{d}") for d, c in hi.items()), reduce(lambda a, b: a & b, possible, F.lit(True)).alias("possible")).where("possible").drop("possible")
        few = both.limit(FRONTIER_AT_ONCE + 1).toArrow()
        if few.num_rows <= FRONTIER_AT_ONCE:
            low, high = (np.column_stack([few[f"{e}_{d}"].to_numpy() for d in dims]) if few.num_rows else np.empty((0, len(dims))) for e in ("low", "high"))
            against = _with_tops(seeds, high) if box_witness and not possible else seeds
            left = few.filter(pa.array(~dominated_by(low, against)))
            n_pushed, n_kept, kept = few.num_rows, left.num_rows, both.sparkSession.createDataFrame(left)
            work = float(np.prod([left[n].to_numpy().astype(np.float64) for n in held], axis=0).sum())
        else:
            pushed, against = cut(both), seeds
            if box_witness and not possible:
                tops = local_skyline(pushed.select(*(F.col(f"high_{d}").alias(d) for d in dims)), dims)
                best = tops.orderBy(reduce(lambda a, b: a + b, (F.col(d) for d in dims))).limit(2000).toArrow()
                against = _with_tops(seeds, np.column_stack([best[d].to_numpy() for d in dims]))
            kept = cut(_undominated(pushed, [f"low_{d}" for d in dims], against))
            n_pushed = pushed.count()
            n_kept, work = kept.agg(F.count("*"), F.coalesce(F.sum(reduce(lambda a, b: a * b, (F.col(n).cast("double") for n in held))), F.lit(0.0))).first()
        if stats is not None:
            stats.log.append({"level": level, "pushed": n_pushed, "kept": n_kept, "witnesses": len(against)})
        if level == bits or work <= leaf_pairs:
            break
        now = kept.select(*(F.col(f"c_{r.alias}").alias(f"p_{r.alias}") for r in q.relations))
    levels = {f"c_{k}" for k in range(bits + 1)} - {f"c_{level}"}
    return kept, {a: side.drop(*levels).withColumnRenamed(f"c_{level}", f"c_{a}") for a, side in coded.items()}


def _leaf(q: RelaxQuery, pairs_of_blocks: DataFrame, coded: dict[str, DataFrame]) -> DataFrame:
    out = pairs_of_blocks
    for r in q.relations:
        out = out.join(coded[r.alias], f"c_{r.alias}")
    for j in q.hard_joins:
        out = out.where(F.expr(j.holds()))
    return out.withColumns({f"rx_{j.name}": F.expr(j.amount()) for j in q.loose_joins}).select(*q.dims)


def vectors(q: RelaxQuery, bits: int | None = None, prevalue: bool = True, box_witness: bool = True, stats: Descent | None = None, leaf_pairs: int = LEAF_PAIRS) -> DataFrame:
    return search(q, bits, prevalue, box_witness, stats, leaf_pairs)[0]


def search(q: RelaxQuery, bits: int | None = None, prevalue: bool = True, box_witness: bool = True, stats: Descent | None = None, leaf_pairs: int = LEAF_PAIRS, known_vectors: np.ndarray | None = None) -> tuple[DataFrame, DataFrame, dict[str, DataFrame]]:
    """Skyline vectors, the combinations of blocks that may hold them, and the reduced sides with their codes. `known_vectors`
    of real tuples, say of a node above in the lattice, prune from the start."""
    sides = reduced_sides(q, prevalue)
    seeds = _seeded(seed_vectors(q, sides), known_vectors)
    blocks, coded = frontier(q, sides, seeds, bits, box_witness, stats, leaf_pairs)
    codes = blocks.select(*(f"c_{r.alias}" for r in q.relations))
    tasks = codes.sparkSession.sparkContext.defaultParallelism  # few rows lie in one partition, but their tuples are many
    met = _leaf(q, codes, {a: side.repartition(tasks, *by) if (by := operands(q, a)) else side for a, side in coded.items()})
    return merge(local_skyline(_undominated(met, q.dims, seeds), q.dims), q.dims), codes, coded


def _parts(q: RelaxQuery) -> list[list[str]]:
    """Relations that hard joins connect, in the order of the query."""
    of = {r.alias: r.alias for r in q.relations}
    for j in q.hard_joins:
        old, new = of[j.right], of[j.left]
        of = {a: new if x == old else x for a, x in of.items()}
    return [[a for a in of if of[a] == x] for x in dict.fromkeys(of.values())]


def contracted(q: RelaxQuery, parts: list[list[str]], sides: dict[str, DataFrame], payload: bool = False) -> RelaxQuery:
    """The query with each part's relations joined into one: what is left to join is loose. Dimensions keep their names."""
    relations, sels, at = [], [], {a: f"part_{n}" for n, part in enumerate(parts) for a in part}
    for n, part in enumerate(parts):
        inner = [j for j in q.joins if {j.left, j.right} <= set(part)]
        own = [s for s in q.sels if s.rel in part]
        names = {c.name for c in (*own, *inner)}
        members = tuple(r for r in q.relations if r.alias in part)
        joined = RelaxQuery(members, tuple(own), tuple(inner), frozenset(q.loose & names)).pairs({a: sides[a] for a in part})
        relations.append(Relation(f"part_{n}", None, tuple(c for r in members for _, c in q.payload(r)) if payload else (), df=joined))
        sels += [Sel(c.name, f"part_{n}", f"rx_{c.name}", distance=f"rx_{c.name}") for c in (*own, *inner) if c.name in q.loose]
    joins = tuple(replace(j, left=at[j.left], left_expr=j.cols[0], right=at[j.right], right_expr=j.cols[1]) for j in q.joins if at[j.left] != at[j.right])
    return RelaxQuery(tuple(relations), tuple(sels), joins, q.loose)


def _run_contracted(q: RelaxQuery, parts: list[list[str]], **options) -> DataFrame:
    """Relations under hard joins are pruned by key, joined and pruned by what is still to join before the descent, so it never combines
    blocks or rows that a hard join rules out. Answers are joined from rows whose own amounts occur in some vector."""
    found, codes, coded = search(contracted(q, parts, reduced_sides(q)), **options)
    few, n = counted(found)
    mark = F.broadcast if n <= MERGE_ROWS else (lambda df: df)
    sides = {}
    for r in q.relations:
        own, side = q.dims_of(r.alias), q.side(r.alias)
        sides[r.alias] = side.join(mark(few.select(*own).distinct()), own, "left_semi") if own else side
    if n <= MERGE_ROWS:
        few._known_rows = n
    return q.finish(loose_answers(contracted(q, parts, sides, payload=True), few, (codes, coded)))


def run(q: RelaxQuery, **options) -> DataFrame:
    if not q.loose_joins:
        raise ValueError("no join is loose: use a strategy for hard joins")
    parts = _parts(q)
    if 1 < len(parts) < len(q.relations):
        return _run_contracted(q, parts, **options)
    found, codes, coded = search(q, **options)
    return loose_answers(q, found, (codes, coded))


def _answers_in_blocks(q: RelaxQuery, found: DataFrame, codes: DataFrame, coded: dict[str, DataFrame]) -> DataFrame:
    """Tuples behind vectors of any loose joins: an answer lies in a surviving combination of blocks, so rows meet by block codes.

    Sides are first reduced to rows whose own amounts occur in some vector. Tuples can outnumber vectors many times, so they aren't shuffled to
    meet them as long as a copy of the vectors fits every executor.
    """
    few, n = counted(found)
    mark = F.broadcast if n <= ANSWER_ROWS else (lambda df: df)
    out = codes
    for r in q.relations:
        own = q.dims_of(r.alias)
        by = list(dict.fromkeys([*own, *operands(q, r.alias)]))
        code = coded[r.alias].select(*by, f"c_{r.alias}").distinct()
        code = code.join(mark(few.select(*own).distinct()), own, "left_semi") if own else code
        side = q.side(r.alias).join(code, by) if by else q.side(r.alias).crossJoin(code)  # without columns, code is one row
        out = out.join(side, f"c_{r.alias}")
    for j in q.hard_joins:
        out = out.where(F.expr(j.holds()))
    return q.finish(out.withColumns({f"rx_{j.name}": F.expr(j.amount()) for j in q.loose_joins}).join(mark(few), q.dims, "left_semi"))


def loose_answers(q: RelaxQuery, found: DataFrame, blocks: tuple[DataFrame, dict[str, DataFrame]] | None = None) -> DataFrame:
    """Tuples behind vectors of a query with one loose equality join: the partner's operand is then known (own
    operand plus or minus the amount), so an equality join finds it. On fractions, where sums are rounded, operands
    meet in cells far wider than the rounding and their neighbours, and amounts are compared after. Other forms meet in the descent's
    `blocks`; only a caller without these compares amounts of all tuples of the reduced sides.
    """
    j = q.loose_joins[0]
    if len(q.relations) != 2 or len(q.joins) != 1 or j.op != "=" or j.distance:
        return answers(q, found) if blocks is None else _answers_in_blocks(q, found, *blocks)
    left, right = q.side(j.left), q.side(j.right)
    a, b = (F.col(c) for c in j.cols)
    gap = F.col(f"rx_{j.name}")
    whole = {"tinyint", "smallint", "int", "bigint"}
    if dict(left.dtypes)[j.cols[0]] in whole and dict(right.dtypes)[j.cols[1]] in whole:
        gap, same = gap.cast("bigint"), F.lit(True)
        there, here = F.array(a + gap, a - gap), b.cast("bigint")
    else:
        a, b = a.cast("double"), b.cast("double")
        most = max(x or 0.0 for x in (left.agg(F.max(F.abs(a))).first()[0], right.agg(F.max(F.abs(b))).first()[0]))
        if not math.isfinite(most):
            return answers(q, found) if blocks is None else _answers_in_blocks(q, found, *blocks)
        width = F.lit(max(most, 1e-280) * 2.0**-40)
        there = F.array(*(F.floor(x / width) + k for x in (a + gap, a - gap) for k in (-1, 0, 1)))
        here, same = F.floor(b / width), F.abs(a - b) == gap
    few, n = counted(found)
    mark = F.broadcast if n <= MERGE_ROWS else (lambda df: df)
    own_l, own_r = q.dims_of(j.left), q.dims_of(j.right)
    near = left.join(mark(few), own_l) if own_l else left.crossJoin(mark(few))
    near = near.withColumn("_to", F.explode(F.array_distinct(there)))
    other = right.withColumnsRenamed({d: f"_{d}" for d in own_r}).withColumn("_at", here)
    on = (F.col("_to") == F.col("_at")) & same
    for d in own_r:
        on = on & (F.col(d) == F.col(f"_{d}"))
    return q.finish(near.join(other, on))


def band(q: RelaxQuery, start: float | None = None, stats: Descent | None = None) -> DataFrame:
    """One loose numeric equality join: join within a band that doubles until a seen vector beats all outside it.

    Outside, join amounts exceed the band and other amounts are at least their sides' minima. A band's tuples meet
    by cells of its width and their neighbours: an equality join.
    """
    if len(q.relations) != 2 or len(q.joins) != 1 or not q.loose_joins or q.joins[0].op != "=" or q.joins[0].distance:
        raise ValueError("a band needs one loose equality join of two relations, by the difference of its operands")
    j: JoinOn = q.joins[0]
    sides = reduced_sides(q)
    a, b = (F.col(c).cast("double") for c in j.cols)
    left, right = sides[j.left], sides[j.right]
    x, y = left.agg(F.min(a), F.max(a), *(F.min(d) for d in q.dims_of(j.left))).first(), right.agg(F.min(b), F.max(b), *(F.min(d) for d in q.dims_of(j.right))).first()
    if x[0] is None or y[0] is None:
        return q.finish(q.pairs().limit(0))
    span = max(x[1], y[1]) - min(x[0], y[0])
    floor = dict(zip(q.dims_of(j.left), x[2:], strict=True)) | dict(zip(q.dims_of(j.right), y[2:], strict=True))
    width = start or max(1.0, span / 1024)
    while True:
        cell = right.withColumn("_cell", F.explode(F.array(*(F.floor(b / width) + k for k in (-1, 0, 1)))))
        met = left.withColumn("_cell", F.floor(a / width)).join(cell, "_cell").withColumn(f"rx_{j.name}", F.expr(j.amount())).where(F.col(f"rx_{j.name}") <= width)
        kept, n_kept = counted(merge(local_skyline(met, q.dims), q.dims))
        best = F.col(f"rx_{j.name}") <= width
        for d, v in floor.items():
            best = best & (F.col(d) <= F.lit(float(v)))
        done = width >= span or not kept.where(best).isEmpty()
        if stats is not None:
            stats.log.append({"width": width, "kept": n_kept})
        if done:
            return loose_answers(q, kept)
        width *= 4


def best_first(q: RelaxQuery, weights: dict[str, float], k: int, chunk: int = 256, bits: int | None = None, stats: Descent | None = None, leaf_pairs: int = LEAF_PAIRS, known_vectors: np.ndarray | None = None) -> DataFrame:
    """The k best by weighted score on the skyline, opening block combinations in order of their least score.

    A seen, undominated vector scoring below every unopened combination can't be beaten any more. The scan ends at k of
    them; ties and dominated ones are settled when rounds are merged. Rounds open about `chunk` combinations, then
    twice as many each, between quantiles of the least scores: the queue is never sorted in one place.
    """
    sides = reduced_sides(q)
    blocks, coded = frontier(q, sides, _seeded(seed_vectors(q, sides), known_vectors), bits, stats=stats, leaf_pairs=leaf_pairs)
    total = reduce(lambda s, d: s + F.lit(float(weights.get(d[3:], 0.0))) * F.col(f"low_{d}"), q.dims, F.lit(0.0))
    codes = [f"c_{r.alias}" for r in q.relations]
    queue = cut(blocks.select(*codes, total.alias("low")))
    n = queue.count()
    shares = [s for s in (chunk * (2**i - 1) / n for i in range(1, 64)) if s < 1] if n else []
    limits = queue.agg(F.percentile_approx("low", shares, 10_000)).first()[0] if shares else []
    kept, before = None, None
    for limit in [*sorted(set(limits or [])), math.inf]:
        due = F.col("low") <= limit
        part = queue.where(due if before is None else due & (F.col("low") > before)).select(*codes)
        new = local_skyline(_leaf(q, part, coded), q.dims)
        kept, _ = counted(merge(new if kept is None else new.unionByName(kept), q.dims))
        before = limit
        unopened = queue.where(F.col("low") > limit).agg(F.min("low")).first()[0]
        if unopened is None or kept.where(score(q.dims, weights) < F.lit(float(unopened))).limit(k).count() >= k:
            break
    best = kept.orderBy(score(q.dims, weights), *q.dims).limit(k)
    out = loose_answers(q, best, (queue.select(*codes), coded)).withColumn("score", F.round(score(q.dims, weights), 6))
    return out.orderBy(score(q.dims, weights), *q.dims, *q.shown()).limit(k)
