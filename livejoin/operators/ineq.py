"""Inequality joins without forming pairs: counted semijoins by sweeping, and listing by ranks.

Every set of inequalities between one column x of the guard side and one column z of the other side is an
interval of x for each z.  The sweep adds a tuple's weight where its interval opens and takes it away where it
closes; the running total at x is the weight of all tuples that qualify.  Ties follow from the order at equal
values: closes of strict upper bounds and opens of non-strict lower bounds come before the probe.  Values are
compared in the type that both columns widen to.

Listing turns the interval round: the same running count, of tuples instead of weights, gives each x the first
and the last rank of its z within the key, and ranks are joined in blocks.  With inequalities on several pairs of
columns, all but the last pair are split into dyadic ranges of ranks, within which the last is swept or listed.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from livejoin.operators.algebra import MAX, MIN, multiplied, counts, join, measure_columns, project, variables
from livejoin.operators.state import materialise, materialise_all
from livejoin.plans.model import Ineq, Predicate, W

BUCKETS = 64  # ranges that a sweep without keys is cut into
KEY_BUCKETS = 16  # ranges that each key's sweep is cut into, so that a hot key is spread
SPLIT_ROWS = 500_000  # points that one task may sort: with more, a sweep is cut into ranges
PAIRS = 4_000_000  # pairs of equal keys that are tested one by one: with more, they are listed by ranks
FAN = 256  # tuples of one key from which on the pairs of a join by keys are counted before it runs
BLOCK = 1024  # ranks that are joined at once, as one array: of its first and its last block a row takes only a slice
DEAL = 16_000_000  # pairs of ranks that one task lists


@dataclass(frozen=True)
class Bounds:
    """For the guard's column x and the other side's column z: x above `lows` and below `highs`, each a
    (SQL expression of z, strict) pair."""

    x: str
    z: str
    lows: tuple[tuple[str, bool], ...]
    highs: tuple[tuple[str, bool], ...]


def _solved(p: Ineq, x: str, z: str) -> tuple[bool, str, bool]:
    """(bounds x from above, expression of z, strict)."""
    strict = p.op in ("<", ">")
    if p.left == x:
        return p.op in ("<", "<="), z + (f" + {p.offset}" if p.offset else ""), strict
    return p.op in (">", ">="), z + (f" - {p.offset}" if p.offset else ""), strict


def column_pairs(preds: list[Predicate], mine: set[str], theirs: set[str]) -> dict[tuple[str, str], list[Ineq]]:
    """The inequalities between both sides by their pair of columns, ours first."""
    out: dict[tuple[str, str], list[Ineq]] = {}
    for p in preds:
        a, b = p.left, p.right
        out.setdefault((a, b) if a in mine and b in theirs else (b, a), []).append(p)
    return out


def _bounds(pair: tuple[str, str], preds: list[Ineq]) -> Bounds:
    x, z = pair
    solved = [_solved(p, x, z) for p in preds]
    return Bounds(x, z, tuple((e, s) for up, e, s in solved if not up), tuple((e, s) for up, e, s in solved if up))


def bounds_of(preds: list[Predicate], mine: set[str], theirs: set[str]) -> Bounds | None:
    """The predicates as bounds on one pair of columns; None where they name several pairs or are opaque."""
    if not preds or not all(isinstance(p, Ineq) for p in preds):
        return None
    pairs = column_pairs(list(preds), mine, theirs)
    return _bounds(*pairs.popitem()) if len(pairs) == 1 else None


def _tightest(bounds: tuple[tuple[str, bool], ...], highest: bool) -> tuple[Column, Column]:
    """(value, strict) of the binding one among several bounds; nulls where there is none."""
    if not bounds:
        return F.lit(None), F.lit(False)
    if len(bounds) == 1:
        return F.expr(bounds[0][0]), F.lit(bounds[0][1])
    value = (F.greatest if highest else F.least)(*[F.expr(e) for e, _ in bounds])
    strict = F.lit(False)
    for e, s in bounds:
        strict = strict | ((F.expr(e) == value) & F.lit(s))
    return value, strict


def _finite(df: DataFrame, column: str) -> DataFrame:
    kept = df.where(F.col(column).isNotNull())
    return kept.where(~F.isnan(column)) if dict(df.dtypes)[column] in ("double", "float") else kept


def common_kind(df: DataFrame, x: str, other: DataFrame, exprs: list[str]) -> str:
    """The type in which Spark compares column x of df with expressions over the other side."""
    mine, theirs = df.select(F.col(x).alias("x")).limit(0), other.select(*[F.expr(e).alias(f"e{k}") for k, e in enumerate(exprs)]).limit(0)
    kinds = [k for _, k in mine.dtypes + theirs.dtypes]
    nulls = [F.lit(None).cast(k) for k in dict.fromkeys(kinds)]
    return nulls and mine.select(F.coalesce(*nulls).alias("c")).dtypes[0][1]


def as_number(value: Column, kind: str) -> Column:
    """A value as a double, in the same order: for choosing ranges, never for comparing."""
    if kind == "date":
        return F.unix_date(value).cast("double")
    if kind == "string":
        return F.conv(F.rpad(F.hex(F.substring(F.encode(value, "UTF-8"), 1, 6)), 12, "0"), 16, 10).cast("double")
    return F.unix_micros(value.cast("timestamp")).cast("double") if kind.startswith("timestamp") else value.cast("double")


def _place(low: int, high: int) -> str:
    """SQL for how many of the sorted cuts low .. high - 1 are at or below a number, plus low, by halving."""
    if low == high:
        return str(low)
    middle = (low + high) // 2
    return f"IF(__number < get(__cuts, {middle}), {_place(low, middle)}, {_place(middle + 1, high)})"


def with_range(points: DataFrame, column: str, buckets: int) -> DataFrame:
    """Rows with `__bucket`, the number of the value range they fall in.  The cuts are one row of at most `buckets`
    values, found in the same plan and joined to all rows; null values are in range 0."""
    kind = dict(points.dtypes)[column]
    shares = ", ".join(f"{k / buckets}D" for k in range(1, buckets))
    cuts = points.select(as_number(F.col(column), kind).alias("__number")).agg(F.expr(f"percentile_approx(__number, array({shares}), 1000)").alias("__cuts"))
    placed = points.crossJoin(F.broadcast(cuts)).withColumn("__number", as_number(F.col(column), kind))
    bucket = F.expr(f"IF(__number IS NULL OR __cuts IS NULL, 0, {_place(0, buckets - 1)})")
    return placed.withColumn("__bucket", bucket).drop("__cuts", "__number")


def running_totals(points: DataFrame, keys: list[str], own: list[str], ordering: list[Column], buckets: int | None = None) -> DataFrame:
    """`points` with the columns `own` summed up to each row within its key, in the order of `__at` and then `ordering`.

    Where there are more than SPLIT_ROWS, they are cut into ranges of `__at` whose totals are carried over, so neither
    a hot key nor the lack of one gathers all rows in a task; `buckets` asks for a number of ranges, 1 for none.  The
    points are written first: they are counted, and read three times by the ranges.
    """
    points = materialise(points)
    order = [F.col("__at").asc_nulls_first(), *ordering]
    if buckets is None:
        buckets = 1 if points.count() <= SPLIT_ROWS else KEY_BUCKETS if keys else BUCKETS
    if buckets <= 1:
        running = Window.partitionBy(*keys).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
        return points.withColumns({c: F.sum(c).over(running) for c in own})
    points = with_range(points, "__at", buckets)
    each = points.groupBy(*keys, "__bucket").agg(*[F.sum(c).alias(f"{c}__all") for c in own])
    before = Window.partitionBy(*keys).orderBy("__bucket").rowsBetween(Window.unboundedPreceding, -1)
    each = each.select(*keys, "__bucket", *[F.coalesce(F.sum(f"{c}__all").over(before), F.lit(0)).alias(f"{c}__before") for c in own])
    within = Window.partitionBy(*keys, "__bucket").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    summed = points.withColumns({c: F.sum(c).over(within) for c in own})
    joined = summed.join(each if keys else F.broadcast(each), [*keys, "__bucket"])
    return joined.withColumns({c: F.col(c) + F.col(f"{c}__before") for c in own}).drop("__bucket", *[f"{c}__before" for c in own])


def sweep_semijoin(guard: DataFrame, other: DataFrame, keys: list[str], bounds: Bounds, buckets: int | None = None) -> DataFrame:
    """Each guard tuple with its weight times the summed weight of the other side's tuples within its bounds.

    `other` has the keys, z, `__w` and measures that are sums.  Only the distinct (keys, x) of the guard and
    two events per tuple of the other side are sorted, never pairs.
    """
    measures = measure_columns(other)
    if any(c.startswith((MIN, MAX)) for c in measures):
        raise ValueError("minima and maxima are not carried over inequality edges")
    own = [W, *measures]
    guard, other = _finite(guard, bounds.x), _finite(other, bounds.z)
    kind = common_kind(guard, bounds.x, other, [e for e, _ in bounds.lows + bounds.highs])
    guard = guard.withColumn("__at", F.col(bounds.x).cast(kind))
    probe = guard.select(*keys, "__at").distinct()
    low, low_strict = _tightest(bounds.lows, True)
    high, high_strict = _tightest(bounds.highs, False)
    events = other.select(*keys, low.cast(kind).alias("__low"), low_strict.alias("__ls"), high.cast(kind).alias("__high"), high_strict.alias("__hs"), *own)
    valid = F.col("__low").isNull() | F.col("__high").isNull() | (F.col("__low") < F.col("__high")) | ((F.col("__low") == F.col("__high")) & ~F.col("__ls") & ~F.col("__hs"))
    events = events.where(valid)
    # order at equal values: 0 opens that include the value and closes that exclude it, 1 probes, 2 the others
    opened = F.struct(F.col("__low").cast(kind).alias("__at"), F.when(F.col("__low").isNull() | ~F.col("__ls"), 0).otherwise(2).alias("__turn"), F.lit(1).alias("__sign"))
    closed = F.struct(F.col("__high").cast(kind).alias("__at"), F.when(F.col("__hs"), 0).otherwise(2).alias("__turn"), F.lit(-1).alias("__sign"))
    both = F.array(opened, closed) if bounds.highs else F.array(opened)
    turns = events.withColumn("__event", F.explode(both)).select(*keys, "__event.__at", "__event.__turn", *[(F.col(c) * F.col("__event.__sign")).alias(c) for c in own])
    merged = turns.groupBy(*keys, "__at", "__turn").agg(*[F.sum(c).alias(c) for c in own])
    zeros = [F.lit(0).cast(dict(merged.dtypes)[c]).alias(c) for c in own]
    points = merged.unionByName(probe.select(*keys, "__at", F.lit(1).alias("__turn"), *zeros))
    totals = running_totals(points, keys, own, [F.col("__turn")], buckets)
    found = totals.where((F.col("__turn") == 1) & counts(measures)).select(*keys, "__at", *own)
    return join(guard, found).drop("__at")


def dyadic(left: DataFrame, right: DataFrame, keys: list[str], p: Ineq, depth: int, buckets: int | None = None) -> tuple[DataFrame, DataFrame, list[str]]:
    """Both sides dealt into dyadic ranges of the ranks of one inequality's values within each key: a left and a
    right tuple share one cell if they satisfy it and none otherwise.  M tuples become at most M log M.

    The ranks of two values differ first at some bit; the common part above it and that bit name the cell.
    Gives both sides and the names of the two columns that they share from now on.
    """
    mine, theirs = set(variables(left)), set(variables(right))
    one = bounds_of([p], mine, theirs)
    upper = bool(one.highs)
    expr, strict = (one.highs or one.lows)[0]
    left, right = _finite(left, one.x), _finite(right, one.z)
    kind = common_kind(left, one.x, right, [expr])
    left, right = left.withColumn("__at", F.col(one.x).cast(kind)), right.withColumn("__at", F.expr(expr).cast(kind))
    side = F.lit(0 if strict == upper else 2)
    values = left.select(*keys, "__at", F.lit(1).alias("__side")).unionByName(right.select(*keys, "__at", side.alias("__side"))).distinct()
    ranked = materialise(running_totals(values.withColumn("__rank", F.lit(1).cast("long")), keys, ["__rank"], [F.col("__side")], buckets))
    most = F.broadcast(ranked.agg(F.coalesce(F.max("__rank"), F.lit(1)).alias("__most")))
    level, part = f"__level{depth}", f"__part{depth}"

    def dealt(rows: DataFrame, which: Column, bit: int) -> DataFrame:
        own = rows.join(ranked.where(which).select(*keys, "__at", "__rank"), [*keys, "__at"]).drop("__at").crossJoin(most)
        bits = F.sequence(F.lit(0), F.length(F.bin("__most")) - 1)
        spread = own.select("*", F.explode(bits).alias(level)).where(F.expr(f"(shiftright(__rank, {level}) & 1) = {bit}"))
        return spread.withColumn(part, F.expr(f"shiftright(__rank, {level} + 1)")).drop("__rank", "__most")

    low, high = (0, 1) if upper else (1, 0)
    return dealt(left, F.col("__side") == 1, low), dealt(right, F.col("__side") != 1, high), [level, part]


def _ordered(preds: list[Ineq], mine: set[str], theirs: set[str]) -> tuple[list[Ineq], list[Ineq]]:
    """(inequalities to split by, those of the pair of columns that is left for the end, the one with most)."""
    pairs = sorted(column_pairs(preds, mine, theirs).values(), key=len)
    return [p for group in pairs[:-1] for p in group], pairs[-1]


def counted_semijoin(guard: DataFrame, other: DataFrame, preds: list[Predicate], buckets: int | None = None) -> DataFrame:
    """The guard's tuples, each with its weight times the weight of the other side's tuples that fit it.

    Any number of inequalities is swept, on any number of pairs of columns; conditions that are opaque are joined.
    """
    mine, theirs = set(variables(guard)), set(variables(other))
    names = variables(guard)
    keys = [v for v in variables(other) if v in mine]
    inside = [p for p in preds if p.vars <= theirs]
    for p in inside:
        other = other.where(p.column())
    crossing = [p for p in preds if p not in inside]
    if not crossing:
        return join(guard, project(other, keys))
    needed = [*keys, *dict.fromkeys(v for p in crossing for v in sorted(p.vars) if v not in mine)]
    other = project(other, needed)
    if not all(isinstance(p, Ineq) for p in crossing):
        return project(theta_join(guard, other, crossing), names)
    first, last = _ordered(crossing, mine, theirs)
    for depth, p in enumerate(first):
        guard, other, cell = dyadic(guard, other, keys, p, depth, buckets)
        keys = [*keys, *cell]
    swept = sweep_semijoin(guard, other, keys, bounds_of(last, mine, theirs), buckets)
    return project(swept, names) if first else swept


def reachable(guard: DataFrame, change: DataFrame, preds: list[Predicate]) -> DataFrame:
    """The guard's tuples that some tuple of a change may fit, by the outermost of its bounds: one row, joined to all."""
    mine, theirs = set(variables(guard)), set(variables(change))
    crossing = [p for p in preds if isinstance(p, Ineq) and not p.vars <= theirs and not p.vars <= mine]
    if not crossing:
        return guard
    edges, tests = [], []
    for k, p in enumerate(crossing):
        one = bounds_of([p], mine, theirs)
        expr = F.expr((one.lows or one.highs)[0][0])
        edges.append((F.min if one.lows else F.max)(expr).alias(f"__edge{k}"))
        tests.append(F.col(one.x) >= F.col(f"__edge{k}") if one.lows else F.col(one.x) <= F.col(f"__edge{k}"))
    kept = guard.crossJoin(F.broadcast(change.agg(*edges)))
    for test in tests:
        kept = kept.where(test)
    return kept.select(*guard.columns)


def theta_join(left: DataFrame, right: DataFrame, preds: list[Predicate]) -> DataFrame:
    """A join on opaque conditions: keyed with a residual where variables are shared; otherwise every pair is
    tested, in blocks of rows, as no index can say which fit."""
    condition = None
    for p in preds:
        condition = p.column() if condition is None else condition & p.column()
    return join(left, right, condition)


def _most(child: DataFrame, keys: list[str]) -> int:
    """The tuples of the key that has most."""
    counted = child.groupBy(*keys).agg(F.count(F.lit(1)).alias("n")) if keys else child.agg(F.count(F.lit(1)).alias("n"))
    return counted.agg(F.coalesce(F.max("n"), F.lit(0))).first()[0]


def pairs_of(left: DataFrame, child: DataFrame, keys: list[str]) -> int:
    """How many pairs of equal keys there are, from the keys' counts."""
    a, b = (df.groupBy(*keys).agg(F.count(F.lit(1)).cast("double").alias(n)) for df, n in ((left, "__a"), (child, "__b")))
    both = a.join(b, keys) if keys else a.crossJoin(b)
    return int(both.agg(F.coalesce(F.sum(F.col("__a") * F.col("__b")), F.lit(0.0))).first()[0])


def spread_join(left: DataFrame, child: DataFrame, keys: list[str], pairs: int = PAIRS, each: int = 1) -> DataFrame:
    """The natural join, in tasks of some `pairs` pairs each.  Small tables with few keys would otherwise be joined by as
    few tasks, however many rows come out.  The larger side of a key with more pairs is dealt to several parts, and the
    other side's rows of that key go to each of them.  A child row may stand for `each` tuples, as a block does."""
    if not keys or each == 1 and _most(child, keys) < FAN:
        return join(left, child)
    a, b = (df.groupBy(*keys).agg(F.count(F.lit(1)).cast("double").alias(n)) for df, n in ((left, "__a"), (child, "__b")))
    loads = materialise(a.join(b, keys).select(*keys, (F.col("__a") >= F.col("__b")).alias("__split"), (F.col("__a") * F.col("__b") * each).alias("__pairs")))
    total = loads.agg(F.coalesce(F.sum("__pairs"), F.lit(0.0))).first()[0]
    if total <= pairs:
        return join(left, child)
    hot = F.broadcast(loads.where(F.col("__pairs") > pairs).select(*keys, "__split", F.ceil(F.col("__pairs") / pairs).cast("int").alias("__parts")))

    def dealt(df: DataFrame, split: bool) -> DataFrame:
        own = F.array(F.pmod(F.xxhash64(*variables(df)), F.col("__parts")).cast("int"))
        each = F.sequence(F.lit(0), F.col("__parts") - 1)
        parts = F.when(F.col("__parts").isNull(), F.array(F.lit(0))).when(F.col("__split") == split, own).otherwise(each)
        rows = df.join(hot, keys, "left").select(*df.columns, F.explode(parts).alias("__part"))
        return rows.repartition(int(total // pairs) + 1, *keys, "__part")

    return join(dealt(left, True), dealt(child, False)).drop("__part")


def expand(left: DataFrame, child: DataFrame, preds: list[Predicate], block: int = BLOCK, source: DataFrame | None = None, pairs: int = PAIRS, *, shown: bool = False, few: bool = False) -> DataFrame:
    """The pairs of a left row and a child tuple that agree on shared variables and fit the predicates.

    Inequalities are listed by ranks, which looks at no pair that does not fit.  Where no key has more than FAN tuples,
    or where the keys' counts tell that there are at most `pairs` pairs at all, these are tested one by one.  Opaque
    conditions are tested on the way.  `source` is a smaller relation with the left rows' keys and compared values, such
    as the node that they were listed from; `few` says that they can be counted all the same.  With `shown`, nobody compares the rows any more, and decimals may come
    as doubles: they are then turned into these once for a tuple, not for every pair that has it.
    """
    mine, theirs = set(variables(left)), set(variables(child))
    for p in preds:
        if p.vars <= theirs:
            child = child.where(p.column())
        elif p.vars <= mine:
            left = left.where(p.column())
    crossing = [p for p in preds if not p.vars <= theirs and not p.vars <= mine]
    if not crossing:
        return spread_join(left, child, [v for v in variables(child) if v in mine])
    ordered = [p for p in crossing if isinstance(p, Ineq)]
    if not ordered:
        return theta_join(left, child, crossing)
    keys = [v for v in variables(child) if v in mine]
    if pairs and (_most(child, keys) <= min(4 * block, FAN) or source is None and pairs_of(left, child, keys) <= pairs):
        return theta_join(left, child, crossing)
    order = [*variables(left), *[v for v in variables(child) if v not in mine], W, *measure_columns(left), *measure_columns(child)]
    first, last = _ordered(ordered, mine, theirs)
    for depth, p in enumerate(first):
        left, child, cell = dyadic(left, child, keys, p, depth)
        keys, source = [*keys, *cell], None
    rows = _ranked_join(left, child, keys, bounds_of(last, mine, theirs), block, source, shown and len(ordered) == len(crossing), few)
    for p in crossing:
        if not isinstance(p, Ineq):
            rows = rows.where(p.column())
    return rows.select(*order)


def _doubles(df: DataFrame, keys: list[str]) -> DataFrame:
    """Rows with the decimals among their variables, other than keys, as doubles."""
    kinds, free = dict(df.dtypes), [v for v in variables(df) if v not in keys]
    return df.withColumns({v: F.col(v).cast("double") for v in free if kinds[v].startswith("decimal")})


def _ranked_join(left: DataFrame, child: DataFrame, keys: list[str], bounds: Bounds, block: int, source: DataFrame | None = None, shown: bool = False, few: bool = False) -> DataFrame:
    """A child's tuples are numbered by z within their key and gathered in blocks, each an array; a left row learns the
    first and the last number that it meets, takes the blocks between, and of the outer two a slice.

    Blocks are shuffled and joined, never pairs, which are unrolled where they leave.  Left rows that are not
    a listing (no `source`), or a short one, are written down, counted by block and dealt to tasks of DEAL pairs.
    """
    left, child = _finite(left, bounds.x), _finite(child, bounds.z)
    # the bounds on x in terms of z, turned round
    lows, highs = [(_turned(e, bounds), s) for e, s in bounds.highs], [(_turned(e, bounds), s) for e, s in bounds.lows]
    kind = common_kind(child, bounds.z, left, [e for e, _ in [*lows, *highs]])
    names = child.columns
    low, low_strict = _tightest(tuple(lows), True)
    high, high_strict = _tightest(tuple(highs), False)
    probes = (left if source is None else _finite(source, bounds.x)).select(*keys, bounds.x).distinct()
    point = lambda at, turn, end: F.struct(at.cast(kind).alias("__at"), turn.alias("__turn"), F.lit(end).alias("__end"))
    points = ([point(low, F.when(low_strict, 2).otherwise(0), 0)] if lows else []) + ([point(high, F.when(high_strict, 0).otherwise(2), 1)] if highs else [])
    points = probes.withColumn("__point", F.explode(F.array(*points))).select(*keys, F.col(bounds.x).alias("__x"), "__point.*", F.lit(0).cast("long").alias("__rank"))
    rows = child.select(*keys, F.col(bounds.z).cast(kind).alias("__at"), F.lit(1).alias("__turn"), F.struct(*[c for c in names if c not in keys]).alias("__row"), F.lit(1).cast("long").alias("__rank"))
    rows = rows.unionByName(points, allowMissingColumns=True)
    ranked = running_totals(rows, keys, ["__rank"], [F.col("__turn"), F.col("__row")])
    numbered = ranked.where("__turn = 1 AND __row IS NOT NULL").select(*keys, "__row", (F.col("__rank") - 1).alias("__number"))
    numbered = numbered.select(*[F.col(c) if c in keys else F.col(f"__row.{c}").alias(c) for c in names], "__number", F.floor(F.col("__number") / block).alias("__block"))
    ends = ranked.where("__row IS NULL").groupBy(*keys, "__x").agg(F.max(F.when(F.col("__end") == 0, F.col("__rank"))).alias("__from"), F.max(F.when(F.col("__end") == 1, F.col("__rank"))).alias("__to"))
    if not lows:
        ends = ends.withColumn("__from", F.lit(0).cast("long"))
    if not highs:
        size = child.groupBy(*keys).agg(F.count(F.lit(1)).alias("__all")) if keys else child.agg(F.count(F.lit(1)).alias("__all"))
        ends = (ends.join(size, keys) if keys else ends.crossJoin(F.broadcast(size))).drop("__to").withColumnRenamed("__all", "__to")
    ends = ends.where("__from < __to").withColumnRenamed("__x", bounds.x)
    met = left.join(ends, [*keys, bounds.x])
    if shown:
        met, numbered = _doubles(met, keys), _doubles(numbered, keys)
    own, mine, theirs = [v for v in variables(child) if v not in keys], measure_columns(left), measure_columns(child)
    row = F.struct(*own, F.col(W).alias("__v"), *theirs)
    gathered = F.sort_array(F.collect_list(F.struct("__number", row.alias("__row"))))["__row"]
    blocks = numbered.groupBy(*keys, "__block").agg(gathered.alias("__rows")).withColumn(W, F.lit(1).cast("long"))
    on = [*keys, "__block"]
    first, last = F.floor(F.col("__from") / block), F.floor((F.col("__to") - 1) / block)

    def unrolled(pairs: DataFrame, rows: Column) -> DataFrame:
        listed = pairs.select(*variables(left), W, *mine, F.inline(rows))
        return listed.select(*variables(left), *own, (F.col(W) * F.col("__v")).alias(W), *multiplied(mine, theirs))

    def sliced(pairs: DataFrame) -> DataFrame:
        start, end = (F.col(e) - F.col("__block") * block for e in ("__from", "__to"))
        pairs = pairs.withColumns({"__first": F.greatest(start, F.lit(0)), "__last": F.least(end, F.lit(block))})
        taken = F.expr("slice(__rows, CAST(__first AS INT) + 1, CAST(__last - __first AS INT))")
        return unrolled(pairs, F.when((F.col("__first") == 0) & (F.col("__last") == block), F.col("__rows")).otherwise(taken))

    if source is not None and not few:
        return sliced(join(met.withColumn("__block", F.explode(F.sequence(first, last))), blocks))
    # whole blocks are unrolled as they lie, which is cheaper for every pair; both sides are read several times for that
    written = materialise_all({"met": met, "blocks": blocks})
    met, blocks = written["met"], written["blocks"]
    inner, outer = F.ceil(F.col("__from") / block), F.floor(F.col("__to") / block) - 1
    whole = met.where(inner <= outer).withColumn("__block", F.explode(F.sequence(inner, outer)))
    ragged = F.array(F.when(F.col("__from") % block != 0, first), F.when(F.col("__to") % block != 0, last))
    cut = met.withColumn("__block", F.explode(F.array_distinct(F.array_compact(ragged))))
    listed = unrolled(spread_join(whole, blocks, on, DEAL, block), F.col("__rows"))
    return listed.unionByName(sliced(spread_join(cut, blocks, on, DEAL, block)))


def _turned(expr: str, bounds: Bounds) -> str:
    """x against `z + offset` as z against `x - offset`."""
    rest = expr[len(bounds.z) :]
    return bounds.x + (rest.replace(" + ", " - ", 1) if rest.startswith(" + ") else rest.replace(" - ", " + ", 1))


__all__ = ["Bounds", "bounds_of", "common_kind", "counted_semijoin", "dyadic", "expand", "reachable", "running_totals", "spread_join", "sweep_semijoin", "theta_join"]
