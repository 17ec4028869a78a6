"""Query specifications: a projection over a join of atoms, with predicates and measures."""

from __future__ import annotations

import re
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

W = "__w"


@dataclass(frozen=True)
class Atom:
    """One use of a table: its variables as SQL expressions over the table's columns, and a local condition.

    `unique` says that the variables are a key of the table, so rows need no merging.
    """

    table: str
    alias: str
    vars: dict[str, str]
    where: str | None = None
    unique: bool = False

    def rows(self, df: DataFrame) -> DataFrame:
        """The table's rows as variables, with the weight that a signed update brings or 1.

        Nulls stay; NaN never equals or precedes anything, so callers filter it with the predicates.
        """
        kept = df.where(self.where) if self.where else df
        weight = F.col(W).cast("long") if W in df.columns else F.lit(1).cast("long")
        return kept.select(*[F.expr(e).alias(v) for v, e in self.vars.items()], weight.alias(W))

    def columns(self, df: DataFrame) -> DataFrame:
        return self.rows(df).drop(W)


@dataclass(frozen=True)
class Ineq:
    """left op right + offset, where the offset is a SQL expression such as 10 or INTERVAL 1 DAY.

    An offset is taken to the other side where needed, so it must be one that subtraction undoes: whole numbers,
    decimals and intervals of days or less.  Months and years are refused; sums of floating point may round.
    """

    left: str
    op: str
    right: str
    offset: str | None = None

    def __post_init__(self) -> None:
        if self.op not in ("<", "<=", ">", ">="):
            raise ValueError(f"no inequality: {self.op}")
        if self.offset and re.search(r"\b(MONTH|YEAR)S?\b", self.offset, re.IGNORECASE):
            raise ValueError(f"an offset of months cannot be taken to the other side: {self.offset}")

    @property
    def vars(self) -> frozenset[str]:
        return frozenset((self.left, self.right))

    def sql(self) -> str:
        return f"{self.left} {self.op} {self.right}" + (f" + {self.offset}" if self.offset else "")

    def column(self) -> Column:
        return F.expr(self.sql())


@dataclass(frozen=True)
class Theta:
    """Any condition over named variables, built as a column expression."""

    names: tuple[str, ...]
    build: Callable[..., Column]

    @property
    def vars(self) -> frozenset[str]:
        return frozenset(self.names)

    def sql(self) -> str:
        return f"theta({', '.join(self.names)})"

    def column(self) -> Column:
        return self.build(*map(F.col, self.names))


Predicate = Ineq | Theta


@dataclass(frozen=True)
class Measure:
    """A value of one atom that is summed (or minimised, maximised) over the derivations of an answer."""

    name: str
    atom: str
    expr: str
    how: str = "sum"

    def __post_init__(self) -> None:
        if self.how not in ("sum", "min", "max"):
            raise ValueError(f"no measure: {self.how}")

    @property
    def invertible(self) -> bool:
        """Whether deletions can be taken out again; minima and maxima only grow."""
        return self.how == "sum"


@dataclass(frozen=True)
class QuerySpec:
    name: str
    atoms: tuple[Atom, ...]
    out: tuple[str, ...]
    preds: tuple[Predicate, ...] = ()
    measures: tuple[Measure, ...] = ()
    tables: frozenset[str] = field(default=frozenset(), compare=False)

    def __post_init__(self) -> None:
        aliases = [a.alias for a in self.atoms]
        if len(set(aliases)) < len(aliases):
            raise ValueError("aliases repeat")
        known = self.variables
        for what, used in (("output", set(self.out)), ("predicate", {v for p in self.preds for v in p.vars})):
            if missing := used - known:
                raise ValueError(f"{what} variables without an atom: {sorted(missing)}")
        if missing := {m.atom for m in self.measures} - set(aliases):
            raise ValueError(f"measures without an atom: {sorted(missing)}")
        object.__setattr__(self, "tables", frozenset(a.table for a in self.atoms))

    @property
    def variables(self) -> set[str]:
        return {v for a in self.atoms for v in a.vars}

    @property
    def is_full(self) -> bool:
        return set(self.out) == self.variables

    def full(self) -> QuerySpec:
        """The query with nothing projected away."""
        return replace(self, out=tuple(v for v in dict.fromkeys(v for a in self.atoms for v in a.vars)))

    def with_out(self, out: Iterable[str]) -> QuerySpec:
        return replace(self, out=tuple(out))

    def bind(self, tables: dict[str, DataFrame]) -> dict[str, DataFrame]:
        """Each atom's rows; fails where a table or a column is missing."""
        if missing := self.tables - tables.keys():
            raise KeyError(f"tables without data: {sorted(missing)}")
        return {a.alias: a.rows(tables[a.table]) for a in self.atoms}

    def atom(self, alias: str) -> Atom:
        return next(a for a in self.atoms if a.alias == alias)
