"""What the method is compared with."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass
from itertools import combinations
from math import prod

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from livejoin.operators.algebra import W, counts, join, measure_columns, negate, plus, project, restrict, total, variables
from livejoin.operators.ineq import PAIRS, expand
from livejoin.operators.reduct import base_relation
from livejoin.operators.rep import COMPACT
from livejoin.operators.state import Buckets, materialise, materialise_all
from livejoin.plans.model import Atom, QuerySpec
from livejoin.sources.tables import KEYS

SENT = 1_000_000  # rows of a table that are sent to all workers
GROUPED = 2_000_000  # pairs in one task that groups them, in memory
MOST_TASKS = 100_000  # what the driver can keep track of
PART = 500_000  # rows of a kept join in one of the parts that it is dealt to
MOST_PARTS = 100_000  # as many buckets as Spark takes


def relations_of(spec: QuerySpec, tables: dict[str, DataFrame]) -> dict[str, DataFrame]:
    return {a.alias: base_relation(spec, a.alias, tables[a.table]) for a in spec.atoms}


def _order(spec: QuerySpec, first: str | None = None) -> list[str]:
    """The atoms in an order in which each shares variables or a predicate with those before, if any does."""
    left = [a.alias for a in spec.atoms]
    out = [first or left[0]]
    left.remove(out[0])
    while left:
        seen = {v for a in out for v in spec.atom(a).vars}
        near = [a for a in left if seen & spec.atom(a).vars.keys()] or [a for a in left if any(p.vars & seen and p.vars & spec.atom(a).vars.keys() for p in spec.preds)] or left
        out.append(near[0])
        left.remove(near[0])
    return out


def chain(spec: QuerySpec, relations: dict[str, DataFrame], first: str | None = None, aliases: set[str] | None = None, dealing: Dealing | None = None) -> DataFrame:
    """The full join of the relations, one after the other, with predicates as soon as they can be tested.  With `dealing`
    its rows lie in parts, as the tuples of the relation that is dealt do."""
    if dealing:
        return dealing.joined([relations[a] for a in _order(spec, dealing.alias) if aliases is None or a in aliases])
    order = [a for a in _order(spec, first) if aliases is None or a in aliases]
    rows, waiting = relations[order[0]], list(spec.preds)
    seen = set(spec.atom(order[0]).vars)

    def ready() -> list:
        nonlocal waiting
        now = [p for p in waiting if p.vars <= seen]
        waiting = [p for p in waiting if p not in now]
        return now

    for p in ready():
        rows = rows.where(p.column())
    for alias in order[1:]:
        seen |= set(spec.atom(alias).vars)
        rows = expand(rows, relations[alias], ready())
    return rows


def kept_of(rows: DataFrame, names: Iterable[str]) -> DataFrame:
    """A join of relations, projected.  Their tuples are distinct, so where all variables are kept no two rows are to be
    summed up."""
    names = list(names)
    if set(names) != set(variables(rows)):
        return project(rows, names)
    return rows.select(*names, W, *measure_columns(rows)).where(counts(measure_columns(rows)))


def recompute(spec: QuerySpec, tables: dict[str, DataFrame]) -> DataFrame:
    """The query from scratch: join everything, then project."""
    return kept_of(chain(spec, relations_of(spec, tables)), spec.out)


def answers_of(relations: list[DataFrame]) -> float:
    """How many rows the full join of the relations has, from the counts of what they share."""
    left, rows = [[v for v in variables(r) if any(v in variables(o) for o in relations if o is not r)] for r in relations], None
    for k, r in enumerate(relations):
        own = r.groupBy(*left[k]).agg(F.count(F.lit(1)).cast("double").alias(W))
        rows = own if rows is None else join(rows, own)
        later = {v for names in left[k + 1 :] for v in names}
        rows = rows.groupBy(*[v for v in variables(rows) if v in later]).agg(F.sum(W).alias(W))
    return rows.first()[W] or 0.0


@dataclass(frozen=True)
class Dealing:
    """A join that is kept in parts: the tuples of one relation are dealt by a hash of them, the other relations are sent
    to all workers, and so a join's row is made, kept and summed up where its tuple of that relation lies.  Neither the
    join nor its changes are shuffled."""

    alias: str
    columns: tuple[str, ...]
    parts: int

    @classmethod
    def of(cls, spec: QuerySpec, relations: dict[str, DataFrame]) -> Dealing | None:
        """None for joins that are not much larger than the relations, or that have two large ones."""
        if spec.preds or len(spec.atoms) < 2:
            return None
        sizes = {a: r.count() for a, r in relations.items()}
        alias = max(sizes, key=sizes.get)
        columns = tuple(sorted(spec.atom(alias).vars))
        if not set(columns) <= set(spec.out) or any(n > SENT for a, n in sizes.items() if a != alias):
            return None
        rows = answers_of([relations[a] for a in _order(spec, alias)])
        return cls(alias, columns, min(int(rows // PART) + 1, MOST_PARTS)) if rows > PAIRS else None

    def joined(self, relations: list[DataFrame]) -> DataFrame:
        """The join of relations of which the first has the dealt tuples.  In a part, those that meet the same rows lie
        together, so that what is written repeats itself and takes little space."""
        first = variables(relations[0])
        shared = [v for v in first if any(v in variables(r) for r in relations[1:])]
        rows = relations[0].repartition(self.parts, *self.columns).sortWithinPartitions(*shared, *[v for v in first if v not in shared])
        rows = rows.where(F.monotonically_increasing_id() >= 0)  # always true; else the optimizer takes the sort out
        for r in relations[1:]:
            rows = join(rows, F.broadcast(r) if r.count() <= SENT else r)
        return rows


class Kept:
    """A join, and beside it the changes that updates made, written down one by one and summed up when they are read."""

    def __init__(self, rows: DataFrame, dealing: Dealing | None = None) -> None:
        self.dealing, self.layers, self.spark = dealing, [], rows.sparkSession
        self.buckets = Buckets(self.spark, dealing.columns, dealing.parts) if dealing else None
        self.add(rows)

    def add(self, rows: DataFrame) -> None:
        if self.buckets:
            self.buckets.add(rows)
        else:
            self.layers.append(materialise(rows))

    def __len__(self) -> int:
        return self.buckets.layers if self.buckets else len(self.layers)

    def rows(self, first: int = 0) -> DataFrame:
        """The sum of what was added, from the first or a later part on."""
        return self.buckets.read(first) if self.buckets else total(self.layers[first:])

    def compact(self) -> Kept:
        return Kept(self.rows(), self.dealing) if len(self) > 1 else self


class FirstOrder:
    """Keeps the answer; an update is turned into a change by one delta query for each changed relation, with
    the relations before it new and those after it old."""

    def __init__(self, spark: SparkSession, spec: QuerySpec, tables: dict[str, DataFrame]) -> None:
        self.spec, self.relations, self.layers = spec, materialise_all(relations_of(spec, tables)), 0
        self.dealing = Dealing.of(spec, self.relations)
        self.answer = Kept(self._joined(self.relations), self.dealing)

    def _joined(self, relations: dict[str, DataFrame], first: str | None = None) -> DataFrame:
        return kept_of(chain(self.spec, relations, first, dealing=self.dealing), self.spec.out)

    def update(self, update: dict[str, DataFrame]) -> DataFrame:
        before, current = len(self.answer), dict(self.relations)
        for atom in self.spec.atoms:
            if atom.table not in update:
                continue
            part = materialise(base_relation(self.spec, atom.alias, update[atom.table]))
            self.answer.add(self._joined({**current, atom.alias: part}, atom.alias))
            current[atom.alias] = plus(current[atom.alias], part)
        self.relations = current
        if len(self.answer) == before:
            return self.result().limit(0)
        change = self.answer.rows(before)
        self.layers += 1
        if self.layers >= COMPACT:
            self.answer, self.relations, self.layers = self.answer.compact(), materialise_all(self.relations), 0
        return change

    def result(self) -> DataFrame:
        return self.answer.rows()

    def footprint(self) -> int:
        return self.result().count() + sum(r.count() for r in self.relations.values())


class HigherOrder:
    """Keeps the answer and the joins of the atoms left when some are taken out, so that a delta query joins
    an update with ready-made views only.  views: 'all' connected subsets, or 'left-deep' beginnings.

    Views are written when they are made; an update's changes are written beside them and summed up on reading, and
    the views are written whole again after every COMPACT updates, as the engine does with its relations.
    """

    def __init__(self, spark: SparkSession, spec: QuerySpec, tables: dict[str, DataFrame], views: str = "all") -> None:
        self.spec, aliases = spec, [a.alias for a in spec.atoms]
        base = relations_of(spec, tables)
        order = _order(spec)
        subsets = [frozenset(order[:k]) for k in range(1, len(order) + 1)] + [frozenset([a]) for a in aliases] if views == "left-deep" else [frozenset(c) for n in range(1, len(aliases) + 1) for c in combinations(aliases, n) if self._linked(c)]
        self.dealing, self.layers, whole = Dealing.of(spec, base), 0, frozenset(aliases)
        self.dealt: dict[frozenset[str], Kept] = {}  # the views that are large joins
        for s in dict.fromkeys(subsets) if self.dealing else ():
            if self.dealing.alias in s and len(s) > 1 and self._linked(tuple(s)) and (s == whole or answers_of([base[a] for a in order if a in s]) > PAIRS):
                self.dealt[s] = Kept(kept_of(chain(spec, base, aliases=set(s), dealing=self.dealing), self._kept(s)), self.dealing)
        self.small = materialise_all({s: kept_of(chain(spec, base, min(s, key=order.index), set(s)), self._kept(s)) for s in dict.fromkeys(subsets) if s not in self.dealt})

    @property
    def views(self) -> dict[frozenset[str], DataFrame]:
        return {**{s: kept.rows() for s, kept in self.dealt.items()}, **self.small}

    def _linked(self, aliases: tuple[str, ...]) -> bool:
        group = [{aliases[0]}, set(aliases[1:])]
        while True:
            seen = {v for a in group[0] for v in self.spec.atom(a).vars}
            near = {a for a in group[1] if seen & self.spec.atom(a).vars.keys() or any(p.vars & seen and p.vars & self.spec.atom(a).vars.keys() for p in self.spec.preds)}
            if not near:
                return not group[1]
            group = [group[0] | near, group[1] - near]

    def _kept(self, aliases: frozenset[str]) -> list[str]:
        """A view keeps what is output, or needed by atoms or predicates beyond it."""
        inside = {v for a in aliases for v in self.spec.atom(a).vars}
        beyond = {v for a in self.spec.atoms if a.alias not in aliases for v in a.vars} | {v for p in self.spec.preds if not p.vars <= inside for v in p.vars}
        return sorted(inside & (set(self.spec.out) | beyond)) if len(aliases) < len(self.spec.atoms) else list(self.spec.out)

    def _parts(self, aliases: frozenset[str]) -> list[frozenset[str]]:
        """Kept views that make up a set of atoms, the largest first."""
        parts, left = [], set(aliases)
        for view in sorted([*self.dealt, *self.small], key=len, reverse=True):
            if view <= left:
                parts.append(view)
                left -= view
        return parts

    def update(self, update: dict[str, DataFrame]) -> None:
        for atom in self.spec.atoms:
            if atom.table not in update:
                continue
            part = materialise(base_relation(self.spec, atom.alias, update[atom.table]))
            views = self.views  # as they were before this atom's change
            changes = {}
            for view in views:
                if atom.alias not in view:
                    continue
                parts = self._parts(view - {atom.alias})
                if view in self.dealt:
                    self.dealt[view].add(kept_of(self._met(atom, part, parts, views), self._kept(view)))
                    continue
                rows, seen, inside = part, set(atom.vars), {v for a in view for v in self.spec.atom(a).vars}
                waiting = [p for p in self.spec.preds if p.vars <= inside]
                done = [p for p in waiting if p.vars <= seen]
                for p in done:
                    rows = rows.where(p.column())
                while parts:
                    other = max(parts, key=lambda s: len(seen & set(variables(views[s]))))
                    parts.remove(other)
                    inner = {v for a in other for v in self.spec.atom(a).vars}
                    seen |= inner
                    now = [p for p in waiting if p not in done and p.vars <= seen and not p.vars <= inner]
                    done += now + [p for p in waiting if p.vars <= inner]
                    rows = expand(rows, views[other], now)
                changes[view] = kept_of(rows, self._kept(view))
            for view, change in materialise_all(changes).items():
                self.small[view] = plus(self.small[view], change)
        self.layers += 1
        if self.layers >= COMPACT:
            self.dealt, self.small, self.layers = {s: kept.compact() for s, kept in self.dealt.items()}, materialise_all(self.small), 0

    def _met(self, atom: Atom, part: DataFrame, parts: list[frozenset[str]], views: dict[frozenset[str], DataFrame]) -> DataFrame:
        """An update of an atom, joined with the views that make up the rest of a dealt view."""
        left = {frozenset([atom.alias]): part, **{s: views[s] for s in parts}}
        first = next(s for s in left if self.dealing.alias in s)
        rows = [left.pop(first)]
        while left:
            seen = {v for r in rows for v in variables(r)}
            rows.append(left.pop(max(left, key=lambda s: len(seen & set(variables(left[s]))))))
        return self.dealing.joined(rows)

    def result(self) -> DataFrame:
        return self.views[frozenset(a.alias for a in self.spec.atoms)]

    def footprint(self) -> int:
        """Rows in all views together."""
        return sum(v.count() for v in self.views.values())


class ArrayAnswer:
    """The answer written out; listing it is a scan."""

    def __init__(self, spark: SparkSession, spec: QuerySpec, tables: dict[str, DataFrame]) -> None:
        self.rows = materialise(recompute(spec, tables))

    def result(self) -> DataFrame:
        return self.rows


def pipeline(spec: QuerySpec, tables: dict[str, DataFrame], hint: str = "shuffle_hash") -> DataFrame:
    """A plain join pipeline without reduction; hint: shuffle_hash or merge."""
    relations = {k: v.hint(hint) for k, v in relations_of(spec, tables).items()}
    return project(chain(spec, relations), spec.out)


def dealt(spec: QuerySpec, tables: dict[str, DataFrame], pairs: int = GROUPED) -> dict[str, DataFrame]:
    """The tables, where no variable joins any two: every row meets all rows of the others, and no key spreads this over
    tasks.  The largest table is dealt by its key to tasks of some `pairs` pairs, in which groups that name the key then
    stay, and the others are sent to all workers if they are not too large."""
    names = [v for a in spec.atoms for v in a.vars]
    if len(spec.atoms) < 2 or len(set(names)) < len(names) or len(spec.tables) < len(spec.atoms):
        return tables
    sizes = {t: df.count() for t, df in tables.items()}
    largest, met = max(sizes, key=sizes.get), prod(sizes.values())
    if met <= pairs or largest not in KEYS:
        return tables
    return {t: df.repartition(min(met // pairs + 1, MOST_TASKS), KEYS[t]) if t == largest else F.broadcast(df) if sizes[t] <= SENT else df for t, df in tables.items()}


def sql_count(spark: SparkSession, sql_of, tables: dict[str, DataFrame]) -> DataFrame:
    """The query as one plain SQL statement of the same session; `sql_of` makes it from a table's name to its view's."""
    view = lambda name: f"livejoin_{name}"
    for name, df in tables.items():
        df.createOrReplaceTempView(view(name))
    return spark.sql(sql_of(view))


def dead_probes(spec: QuerySpec, tables: dict[str, DataFrame]) -> DataFrame:
    """(step, rows): rows of each step of the plain pipeline that never reach the answer."""
    relations, order, out = relations_of(spec, tables), _order(spec), None
    answer = chain(spec, relations)
    for k in range(1, len(order)):
        rows = chain(spec, relations, order[0], set(order[:k]))
        keys = variables(rows)
        row = rows.join(answer.select(*keys).distinct(), keys, "left_anti").agg(F.count(F.lit(1)).alias("rows")).select(F.lit(k).alias("step"), "rows")
        out = row if out is None else out.unionByName(row)
    return out


def two_pass(spec: QuerySpec, tables: dict[str, DataFrame]) -> DataFrame:
    """The static ancestor: semijoins up, semijoins down, then the joins, over the atoms of an equi-join."""
    if spec.preds:
        raise ValueError("two_pass takes equi-joins")
    relations, order = relations_of(spec, tables), _order(spec)
    parent = {a: next((b for b in reversed(order[:k]) if spec.atom(a).vars.keys() & spec.atom(b).vars.keys()), None) for k, a in enumerate(order)}
    for a in reversed(order):
        if parent[a]:
            relations[parent[a]] = restrict(relations[parent[a]], relations[a])
    for a in order:
        if parent[a]:
            relations[a] = restrict(relations[a], relations[parent[a]])
    return project(chain(spec, relations), spec.out)


class EventPush:
    """An engine of the relational stream kind: it keeps each input; on arrival the new tuples are joined with
    the other inputs, and what results is sent out.  Nothing is shared and no answer is kept."""

    def __init__(self, spark: SparkSession, spec: QuerySpec, tables: dict[str, DataFrame]) -> None:
        self.spec, self.inputs = spec, materialise_all(relations_of(spec, tables))

    def push(self, update: dict[str, DataFrame]) -> DataFrame:
        out = None
        for atom in self.spec.atoms:
            if atom.table in update:
                part = materialise(base_relation(self.spec, atom.alias, update[atom.table]))
                term = project(chain(self.spec, {**self.inputs, atom.alias: part}, atom.alias), self.spec.out)
                out = term if out is None else plus(out, term)
                self.inputs[atom.alias] = plus(self.inputs[atom.alias], part)
        return out


def automaton(events: DataFrame, small: float, large: float, window: str) -> DataFrame:
    """Pattern matching by runs of an automaton per user: two small purchases and then a large one, each step
    within `window`, as (u, id1, ts1, id2, ts2, id3, ts3).  A run is a partial match; runs of one user are kept
    in time order and dropped once the window has passed, in a task for each user."""
    seconds = events.sparkSession.sql(f"SELECT CAST(TIMESTAMP '2000-01-01' + INTERVAL {window} AS LONG) - CAST(TIMESTAMP '2000-01-01' AS LONG) AS s").first().s

    def runs(rows):
        import pandas as pd

        limit, out = pd.Timedelta(seconds=seconds), []
        one: list = []
        two: list = []
        rows = rows.sort_values("ts", kind="stable")
        for stamp, group in rows.groupby("ts", sort=True):
            one = [r for r in one if stamp - r[1] < limit]
            two = [r for r in two if stamp - r[3] < limit]
            fresh_one, fresh_two = [], []
            for i, u, v in zip(group["event_id"], group["user_id"], group["value"], strict=True):
                if v > large:
                    out += [(u, *r, i, stamp) for r in two]
                if v < small:
                    fresh_two += [(*r, i, stamp) for r in one]
                    fresh_one.append((i, stamp))
            one, two = one + fresh_one, two + fresh_two
        return pd.DataFrame(out, columns=["u", "id1", "ts1", "id2", "ts2", "id3", "ts3"])

    needed = events.where((F.col("value") < small) | (F.col("value") > large)).select("event_id", "user_id", "ts", "value")
    return needed.groupBy("user_id").applyInPandas(runs, "u long, id1 long, ts1 timestamp_ntz, id2 long, ts2 timestamp_ntz, id3 long, ts3 timestamp_ntz")


def array_pages(rows: DataFrame, order: list[str], size: int) -> DataFrame:
    """A materialised answer cut into pages by range, for readers that list it piece by piece."""
    ranked = rows.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("__part", F.spark_partition_id())
    within = Window.partitionBy("__part").orderBy(*order)
    return ranked.withColumn("page", F.floor((F.row_number().over(within) - 1) / size)).withColumn("page", F.concat_ws("-", "__part", "page")).drop("__part")


__all__ = ["ArrayAnswer", "EventPush", "FirstOrder", "HigherOrder", "automaton", "chain", "dead_probes", "dealt", "join", "negate", "pipeline", "recompute", "two_pass"]
