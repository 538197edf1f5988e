"""Relaxation queries: relations, selection and join conditions, and which of them may be loosened.

Expressions are SQL text over a relation's own columns, or a pair of texts where Spark and another dialect differ, so
one query object also yields its brute-force SQL twin (`relaxq.twin`).
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

OPS = ("=", "<", "<=", ">", ">=", "between")


def text(expr: str | tuple[str, str], dialect: str = "spark") -> str:
    return expr if isinstance(expr, str) else expr[dialect != "spark"]


@dataclass(frozen=True)
class Relation:
    """A table by name or a DataFrame; `where` restricts it for good, `derive` adds columns, `keep` is what answers show."""

    alias: str
    table: str | None = None
    keep: tuple[str, ...] = ()
    where: str | None = None
    derive: tuple[tuple[str, str | tuple[str, str]], ...] = ()
    df: DataFrame | None = field(default=None, compare=False)

    def load(self) -> DataFrame:
        if self.df is None:
            raise ValueError(f"relation {self.alias} isn't bound to data")
        df = self.df.withColumns({n: F.expr(text(e)) for n, e in self.derive}) if self.derive else self.df
        return df.where(self.where) if self.where else df


@dataclass(frozen=True)
class Sel:
    """attribute op value. A strict comparison at its boundary has amount 0 and fails; `step` adds to its amounts instead.

    `distance` is SQL text of a non-negative amount that is 0 iff the condition holds, for attributes without a difference.
    One that can't be listed in its order beforehand (it is too dear to compute for every row) isn't `sortable`: no sorted access.
    """

    name: str
    rel: str
    expr: str | tuple[str, str]
    op: str = "="
    value: float = 0.0
    high: float | None = None
    step: float = 0.0
    distance: str | tuple[str, str] | None = None
    sortable: bool = True

    def __post_init__(self) -> None:
        if self.op not in OPS:
            raise ValueError(f"no such comparison: {self.op}")
        if self.op == "between" and (self.high is None or self.high < self.value):
            raise ValueError("between needs value <= high")

    def operand(self, dialect: str = "spark") -> str:
        return f"cast(({text(self.distance or self.expr, dialect)}) as double)"

    def holds(self, dialect: str = "spark") -> str:
        x = self.operand(dialect)
        if self.distance:
            return f"{x} = 0"
        if self.op == "between":
            return f"{x} >= {_num(self.value)} and {x} <= {_num(self.high)}"
        return f"{x} {self.op} {_num(self.value)}"

    def amount(self, dialect: str = "spark") -> str:
        x, v = self.operand(dialect), _num(self.value)
        zero = _num(0.0)
        if self.distance:
            return x
        base = {"=": f"abs({x} - {v})", "between": f"greatest({zero}, {v} - {x}, {x} - {_num(self.high or 0.0)})"}.get(self.op) or (f"greatest({zero}, {x} - {v})" if self.op[0] == "<" else f"greatest({zero}, {v} - {x})")
        return f"case when {self.holds(dialect)} then {zero} else {base} + {_num(self.step)} end" if self.step and self.op in "<>" else base

    @property
    def interval(self) -> tuple[float, float]:
        inf = float("inf")
        return {"=": (self.value, self.value), "between": (self.value, self.high or self.value)}.get(self.op) or ((-inf, self.value) if self.op[0] == "<" else (self.value, inf))


@dataclass(frozen=True)
class JoinOn:
    """left op right between two relations; `step` and `distance` as in Sel (distance sees `{l}` and `{r}`).

    `bounds` are the least and greatest amount of an own distance over boxes, as SQL text that sees `{l_lo} {l_hi} {r_lo} {r_hi}`;
    without them blocks are pruned by the other conditions only.
    """

    name: str
    left: str
    left_expr: str | tuple[str, str]
    right: str
    right_expr: str | tuple[str, str]
    op: str = "="
    step: float = 0.0
    distance: str | tuple[str, str] | None = None
    bounds: tuple[str, str] | None = None

    def __post_init__(self) -> None:
        if self.op not in OPS[:5]:
            raise ValueError(f"no such join comparison: {self.op}")

    @property
    def cols(self) -> tuple[str, str]:
        return f"jl_{self.name}", f"jr_{self.name}"

    def holds(self, dialect: str = "spark") -> str:
        a, b = self.cols
        return f"{a} {self.op} {b}"

    def amount(self, dialect: str = "spark") -> str:
        a, b = (f"cast({c} as double)" for c in self.cols)
        zero = _num(0.0)
        if self.distance:
            return f"cast(({text(self.distance, dialect).format(l=self.cols[0], r=self.cols[1])}) as double)"
        base = f"abs({a} - {b})" if self.op == "=" else f"greatest({zero}, {a} - {b})" if self.op[0] == "<" else f"greatest({zero}, {b} - {a})"
        return f"case when {self.holds(dialect)} then {zero} else {base} + {_num(self.step)} end" if self.step and self.op in "<>" else base


def _num(x: float) -> str:
    return f"cast({float(x)!r} as double)"


@dataclass(frozen=True)
class RelaxQuery:
    """A conjunctive query. `relaxable` names the conditions that may be loosened (None: all selections)."""

    relations: tuple[Relation, ...]
    sels: tuple[Sel, ...] = ()
    joins: tuple[JoinOn, ...] = ()
    relaxable: frozenset[str] | None = None

    def __post_init__(self) -> None:
        names = [c.name for c in (*self.sels, *self.joins)]
        aliases = {r.alias for r in self.relations}
        if len(set(names)) != len(names) or len(aliases) != len(self.relations):
            raise ValueError("names of conditions and relations must be unique")
        unknown = {s.rel for s in self.sels} | {a for j in self.joins for a in (j.left, j.right)}
        if not unknown <= aliases:
            raise ValueError(f"no such relation: {sorted(unknown - aliases)}")
        if self.relaxable is not None and not self.relaxable <= set(names):
            raise ValueError(f"no such condition: {sorted(self.relaxable - set(names))}")

    @property
    def loose(self) -> frozenset[str]:
        return frozenset(s.name for s in self.sels) if self.relaxable is None else self.relaxable

    @property
    def dims(self) -> list[str]:
        """The vector's columns: selections of each relation in turn, then joins."""
        order = [s.name for r in self.relations for s in self.sels if s.rel == r.alias] + [j.name for j in self.joins]
        return [f"rx_{n}" for n in order if n in self.loose]

    def dims_of(self, alias: str) -> list[str]:
        return [f"rx_{s.name}" for s in self.sels if s.rel == alias and s.name in self.loose]

    @property
    def loose_joins(self) -> list[JoinOn]:
        return [j for j in self.joins if j.name in self.loose]

    @property
    def hard_joins(self) -> list[JoinOn]:
        return [j for j in self.joins if j.name not in self.loose]

    def shown(self) -> list[str]:
        names = [c for r in self.relations for c in r.keep]
        return [c if names.count(c) == 1 else f"{r.alias}_{c}" for r in self.relations for c in r.keep]

    def payload(self, r: Relation) -> list[tuple[str, str]]:
        names = [c for x in self.relations for c in x.keep]
        return [(c, c if names.count(c) == 1 else f"{r.alias}_{c}") for c in r.keep]

    def relax(self, *names: str) -> RelaxQuery:
        return replace(self, relaxable=frozenset(names))

    def node(self, label: str) -> RelaxQuery:
        """A lattice node by its groups: R for selections of the first relation, S for the others', J for joins."""
        first = self.relations[0].alias
        names = [s.name for s in self.sels if ("R" if s.rel == first else "S") in label] + [j.name for j in self.joins if "J" in label]
        return self.relax(*names)

    def bind(self, spark: SparkSession, sf_dir: str) -> RelaxQuery:
        """Read every relation that has a table name but no data yet."""
        from .sources.tables import read

        return replace(self, relations=tuple(r if r.df is not None else replace(r, df=read(spark, sf_dir, r.table)) for r in self.relations))

    def side(self, alias: str, payload: bool = True, keep_unmeasured: bool = False) -> DataFrame:
        """One relation: what answers show, join operands, and amounts of its loose selections; hard ones filter.

        Rows with a null operand, or a NaN one of a loose condition, can't be measured, so they leave, as nulls do under hard conditions.
        `keep_unmeasured` keeps those of loose selections, with NaN for an amount.
        """
        r = next(x for x in self.relations if x.alias == alias)
        df = r.load()
        mine = [s for s in self.sels if s.rel == alias]
        ends = [(j, n) for j in self.joins for n, a in enumerate((j.left, j.right)) if a == alias]
        for s in mine:
            x = F.expr(s.operand())
            if s.name in self.loose and keep_unmeasured:
                continue
            df = df.where(F.expr(s.holds()) & ~F.isnan(x)) if s.name not in self.loose else df.where(x.isNotNull() & ~F.isnan(x))
        out = [F.col(c).alias(n) for c, n in self.payload(r)] if payload else []
        out += [F.expr(text((j.left_expr, j.right_expr)[n])).alias(j.cols[n]) for j, n in ends]
        for s in mine:
            if s.name in self.loose:
                x, amount = F.expr(s.operand()), F.expr(s.amount())
                out.append((F.when(x.isNotNull() & ~F.isnan(x), amount).otherwise(float("nan")) if keep_unmeasured else amount).alias(f"rx_{s.name}"))
        df = df.select(*out)
        for j, n in ends:
            df = df.where(F.col(j.cols[n]).isNotNull())
            if j.name in self.loose and dict(df.dtypes)[j.cols[n]] in ("float", "double"):
                df = df.where(~F.isnan(j.cols[n]))
        return df

    def pairs(self, sides: dict[str, DataFrame] | None = None, hint: str | None = None) -> DataFrame:
        """All joined tuples with their vectors; loose joins relate every tuple. Nothing is computed until it is used."""
        sides = sides or {r.alias: self.side(r.alias) for r in self.relations}
        done = [self.relations[0].alias]
        out = sides[done[0]]
        rest = [r.alias for r in self.relations[1:]]
        while rest:
            linked = [a for a in rest if any({j.left, j.right} <= {a, *done} and a in (j.left, j.right) for j in self.hard_joins)]
            a = (linked or rest)[0]
            on = [j for j in self.hard_joins if a in (j.left, j.right) and {j.left, j.right} <= {a, *done}]
            other = sides[a].hint(hint) if hint else sides[a]
            out = out.join(other, F.expr(" and ".join(j.holds() for j in on)), "inner") if on else out.crossJoin(other)
            done.append(a)
            rest.remove(a)
        return out.withColumns({f"rx_{j.name}": F.expr(j.amount()) for j in self.loose_joins}) if self.loose_joins else out

    def finish(self, df: DataFrame) -> DataFrame:
        return df.select(*self.shown(), *self.dims)
