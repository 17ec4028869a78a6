"""Signed relations: rows of variables with a non-zero whole-number weight in `__w`, one row per tuple.

Measures travel along as further columns: sums scale with the weights of what they are joined to; minima and
maxima do not.  Every operation is a composition of DataFrame operators.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from livejoin.plans.model import W, Measure

SUM, MIN, MAX = "__sum_", "__min_", "__max_"
PREFIX = {"sum": SUM, "min": MIN, "max": MAX}
TOTAL = "decimal(38,0)"  # the type of totals


def measure_columns(df: DataFrame) -> list[str]:
    return [c for c in df.columns if c.startswith((SUM, MIN, MAX))]


def variables(df: DataFrame) -> list[str]:
    return [c for c in df.columns if c != W and not c.startswith((SUM, MIN, MAX))]


def _merged(measures: Iterable[str]) -> list[Column]:
    how = {SUM: F.sum, MIN: F.min, MAX: F.max}
    return [how[c[: len(SUM)]](c).alias(c) for c in measures]


def project(r: DataFrame, keep: Iterable[str]) -> DataFrame:
    """Weights (and measures) summed over the kept variables; tuples whose weight and sums become 0 go.

    Keeping nothing gives one row, or none where the total is 0; its weight is a decimal, as the total of long weights
    need not be a long.
    """
    keep, measures = list(keep), measure_columns(r)
    weight = F.sum(W) if keep else F.sum(F.col(W).cast(TOTAL))
    grouped = r.groupBy(*keep).agg(weight.alias(W), *_merged(measures))
    return grouped.where(counts(measures)).select(*keep, W, *measures)


def counts(measures: Iterable[str]) -> Column:
    """Whether a row says anything: in a change the weights may cancel while the sums do not."""
    said = F.col(W) != 0
    for c in measures:
        if c.startswith(SUM):
            said = said | (F.col(c) != 0)
    return said


def canonical(df: DataFrame, vars: Iterable[str], unique: bool = False) -> DataFrame:
    """The signed relation of a table or of an update: equal rows become one with their summed weight."""
    vars = list(vars)
    rows = df if W in df.columns else df.withColumn(W, F.lit(1).cast("long"))
    return rows.select(*vars, W, *measure_columns(rows)).where(counts(measure_columns(rows))) if unique else project(rows, vars)


def with_measures(rows: DataFrame, measures: Iterable[tuple[Measure, Column]]) -> DataFrame:
    """Adds each measure's column; a sum starts as value times weight."""
    for m, value in measures:
        rows = rows.withColumn(PREFIX[m.how] + m.name, value * F.col(W) if m.how == "sum" else value)
    return rows


def plus(r: DataFrame, s: DataFrame) -> DataFrame:
    """Weights added tuple by tuple."""
    return total([r, s])


def total(relations: list[DataFrame]) -> DataFrame:
    """Any number of relations added at once."""
    rows = relations[0]
    for r in relations[1:]:
        rows = rows.unionByName(r, allowMissingColumns=False)
    return project(rows, variables(rows)) if len(relations) > 1 else rows


def negate(r: DataFrame) -> DataFrame:
    changed = {c: -F.col(c) for c in [W, *measure_columns(r)] if c == W or c.startswith(SUM)}
    return r.withColumns(changed)


def minus(r: DataFrame, s: DataFrame) -> DataFrame:
    return plus(r, negate(s))


def select(r: DataFrame, predicate: Column | str) -> DataFrame:
    return r.where(predicate)


def multiplied(left: list[str], right: list[str]) -> list[Column]:
    both = set(left) & set(right)
    if both:
        raise ValueError(f"measures on both sides: {sorted(both)}")
    scaled = [(F.col(c) * F.col("__v")).alias(c) if c.startswith(SUM) else F.col(c) for c in left]
    return scaled + [(F.col(c) * F.col(W)).alias(c) if c.startswith(SUM) else F.col(c) for c in right]


def join(r: DataFrame, t: DataFrame, condition: Column | None = None) -> DataFrame:
    """Natural join with multiplied weights, and a condition over the variables of both if one is given.

    Without shared variables every pair meets; ineq.expand lists such pairs by ranges where there is a condition.
    """
    shared = [v for v in variables(r) if v in set(variables(t))]
    own = [v for v in variables(t) if v not in shared]
    mine, theirs = measure_columns(r), measure_columns(t)
    other = t.withColumnRenamed(W, "__v")
    both = r.join(other, shared) if shared else r.crossJoin(other)
    both = both.where(condition) if condition is not None else both
    return both.select(*variables(r), *own, (F.col(W) * F.col("__v")).alias(W), *multiplied(mine, theirs))


def restrict(r: DataFrame, keys: DataFrame) -> DataFrame:
    """The tuples of r that agree with some tuple of `keys` on the shared variables."""
    shared = [v for v in variables(r) if v in set(variables(keys))]
    if not shared:
        return r.join(keys.select(F.lit(1).alias("__one")).limit(1), F.lit(True), "left_semi")
    return r.join(keys.select(*shared), shared, "left_semi")


def is_positive(r: DataFrame) -> bool:
    return r.where(F.col(W) <= 0).isEmpty()
