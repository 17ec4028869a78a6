"""Live representations: what is kept of a database so that a query's answer stays at hand."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from livejoin.operators import listing, maintain
from livejoin.operators.algebra import PREFIX, W, measure_columns, negate, plus, project, variables
from livejoin.operators.reduct import build
from livejoin.operators.state import Manifest, StateLog, materialise, materialise_all
from livejoin.plans.hypergraph import Plan, Unsupported, build_plan, classify, free_connex_superset, is_acyclic, is_free_connex
from livejoin.plans.model import QuerySpec
from livejoin.plans.plantree import Node


COMPACT = 8  # updates after which the relations are written whole


def _spec_text(spec: QuerySpec) -> str:
    return hashlib.sha256(repr((spec.name, [(a.table, a.alias, sorted(a.vars.items()), a.where) for a in spec.atoms], spec.out, [p.sql() for p in spec.preds], spec.measures)).encode()).hexdigest()


def present(answer: DataFrame, out: tuple[str, ...]) -> DataFrame:
    """An answer for readers: the output variables, `cnt`, and the measures by their names; decimals as doubles."""
    kinds = dict(answer.dtypes)

    def shown(name: str, alias: str) -> Column:
        return (F.col(name).cast("double") if kinds[name].startswith("decimal") else F.col(name)).alias(alias)

    measures = [(c, next(c[len(p) :] for p in PREFIX.values() if c.startswith(p))) for c in measure_columns(answer)]
    return answer.select(*[shown(v, v) for v in out], F.col(W).cast("long").alias("cnt"), *[shown(c, name) for c, name in measures])


class LiveRep:
    """Reducts of all nodes of a plan tree, linear in the database, with listing, changes and membership.

    `relations` has the current relation of each node, `before` and `changes` those of the last update.  With
    a store, every node is a log of segments in it; without, relations are plans over the inputs, and
    `cut` decides whether an update's changes are written off their lineage.
    """

    def __init__(self, spark: SparkSession, plan: Plan, relations: dict[int, DataFrame], store: StateLog | None = None, manifest: Manifest | None = None, buckets: int | None = None) -> None:
        self.spark, self.plan, self.relations, self.buckets = spark, plan, relations, buckets
        self.store, self.manifest = store, manifest or Manifest()
        self.triggers = maintain.Triggers(plan)
        self.before: dict[int, DataFrame] | None = None
        self.changes: dict[int, DataFrame | None] = {}
        self.layers = 0  # updates since the relations were last written whole
        self.sent: tuple[int, DataFrame] | None = None  # the last change handed out, where there is no store

    @property
    def spec(self) -> QuerySpec:
        return self.plan.spec

    @property
    def root(self) -> Node:
        return self.plan.root

    @classmethod
    def create(cls, spark: SparkSession, spec: QuerySpec, tables: dict[str, DataFrame], store: str | None = None, hot: frozenset[str] = frozenset(), buckets: int | None = None) -> LiveRep:
        """Built from the tables; the query must be free-connex acyclic (see Projected and Recomputed)."""
        spec.bind(tables)
        plan = build_plan(spec, hot)
        rep = cls(spark, plan, build(plan, tables, buckets, materialise_all), StateLog(spark, store) if store else None, None, buckets)
        if store:
            rep._write({n.id: rep.relations[n.id] for n in plan.root.walk()}, -1)
        return rep

    @classmethod
    def empty(cls, spark: SparkSession, spec: QuerySpec, tables: dict[str, DataFrame], **options) -> LiveRep:
        """Of an empty database; updating it with a whole database builds the same as `create`."""
        return cls.create(spark, spec, {k: v.limit(0) for k, v in tables.items()}, **options)

    @classmethod
    def restore(cls, spark: SparkSession, spec: QuerySpec, tables: dict[str, DataFrame], store: str, version: int | None = None, buckets: int | None = None) -> LiveRep:
        """As a store has it, at its latest or at an earlier version; `tables` give the schemas only."""
        plan, log = build_plan(spec), StateLog(spark, store)
        manifest = log.latest() if version is None else log.at(version)
        if manifest.spec != _spec_text(spec):
            raise ValueError("the store belongs to another query")
        shapes = build(plan, {k: v.limit(0) for k, v in tables.items()}, buckets)
        return cls(spark, plan, {n.id: log.read(n.id, manifest, shapes[n.id].schema) for n in plan.root.walk()}, log, manifest, buckets)

    def _cluster(self, node: Node) -> tuple[list[str], list[str]]:
        """The lookup key that a node shares with its parent, and the inequality columns it is sorted by."""
        for p in self.root.walk():
            for c, edge in zip(p.children, p.edges, strict=True):
                if c.id == node.id:
                    return sorted(p.label & c.label), sorted(v for q in edge for v in q.vars if v in c.label)
        return [], sorted(node.label)[:1]

    def _write(self, rows: dict[int, DataFrame], batch: int) -> None:
        version = self.manifest.version + 1
        segments = {k: list(v) for k, v in self.manifest.segments.items()}
        shapes = {n.id: self.relations[n.id].schema for n in self.root.walk()}
        for n in self.root.walk():
            if rows.get(n.id) is not None:
                self.store.put(n.id, version, rows[n.id], *self._cluster(n))
                segments.setdefault(str(n.id), []).append(version)
        self.manifest = Manifest(version, batch, segments, _spec_text(self.spec))
        self.store.commit(self.manifest)
        self.relations = {n.id: self.store.read(n.id, self.manifest, shapes[n.id]) for n in self.root.walk()}

    def update(self, update: dict[str, DataFrame], batch: int | None = None, check: bool = False, cut: bool = True, emit: bool = False) -> LiveRep:
        """Absorbs a signed update, given by table (`__w` is its weight; 1 where it is missing).

        A batch number not above the last one is a replay and changes nothing.  With `emit` the answer's change is
        written down before the batch counts as absorbed, so `emitted` gives it after a replay too.  With minima or
        maxima the update may only add.  After every COMPACT updates the relations are written whole.
        """
        if batch is not None and batch <= self.manifest.batch:
            return self
        number = self.manifest.batch + 1 if batch is None else batch
        leaves = maintain.leaf_changes(self.plan, update)
        if check:
            for n in self.root.walk():
                if n.atom in leaves:
                    maintain.check_positive(self.relations[n.id], leaves[n.atom])
        if maintain.has_extremes(self.relations) and maintain.takes_away(leaves):
            raise Unsupported("minima and maxima cannot be taken back; rebuild from the tables")
        before = dict(self.relations)
        new, changes = maintain.climb(self.triggers.of(update), before, leaves, self.buckets, materialise_all if cut else lambda rows: rows)
        if emit:
            change = listing.delta(self.root, before, new, changes)
            if self.store:
                self.store.put_change(number, change)
            else:
                self.sent = (number, materialise(change))
        self.before, self.changes = before, changes
        if self.store:
            self._write(self.changes, number)
        else:
            self.relations = new
            self.manifest.batch = number
        self.layers += 1
        if cut and self.layers >= COMPACT:
            self.compact()
        return self

    def emitted(self, batch: int) -> DataFrame:
        """The answer's change that a batch absorbed with `emit` made, as it was then."""
        if self.store:
            found = self.store.change(batch, self.result().limit(0).schema)
        else:
            found = self.sent[1] if self.sent and self.sent[0] == batch else None
        if found is None:
            raise KeyError(f"no change of batch {batch} is kept")
        return found

    def result(self, limit: int | None = None, shown: bool = False) -> DataFrame:
        """The answer; nothing but what is in it is visited.  With `shown` it is for `present`, and decimals may already
        be doubles."""
        rows = listing.result(self.root, self.relations, shown=shown)
        return rows.limit(limit) if limit is not None else rows

    def iterate(self, slices: int = 32) -> Iterator:
        return listing.iterate(self.root, self.relations, slices)

    def count(self) -> DataFrame:
        return listing.count(self.root, self.relations)

    def delta(self) -> DataFrame:
        """What the last update changed in the answer."""
        if self.before is None:
            return self.result().limit(0)
        return listing.delta(self.root, self.before, self.relations, self.changes)

    def contains(self, tuples: DataFrame) -> DataFrame:
        return listing.contains(self.root, self.relations, tuples)

    def compact(self) -> LiveRep:
        """Every node's segments as one; earlier versions stay readable."""
        self.layers = 0
        whole = {n.id: self.relations[n.id] for n in self.root.walk()}
        if self.store is None:
            self.relations = materialise_all(whole)
            return self
        self.manifest = Manifest(self.manifest.version, self.manifest.batch, {}, self.manifest.spec)
        self._write(whole, self.manifest.batch)
        return self

    def sizes(self) -> DataFrame:
        """(node, label, tuples, weight) of each node's relation."""
        out = None
        for n in self.root.walk():
            label = n.atom or "{" + ",".join(sorted(n.label)) + "}"
            row = self.relations[n.id].agg(F.count(F.lit(1)).alias("tuples"), F.coalesce(F.sum(W), F.lit(0)).cast("long").alias("weight")).select(F.lit(n.id).alias("node"), F.lit(label).alias("label"), "tuples", "weight")
            out = row if out is None else out.unionByName(row)
        return out

    def explain(self) -> str:
        r = classify(self.spec)
        return f"{self.spec.name}: {r.engine}, {'q-hierarchical' if r.q_hierarchical else 'free-connex'}; update {r.update_bound}, delay {r.delay_bound}\n{r.lower_bound}\n{self.root.shown()}\n{self.triggers.explain()}"


class Projected:
    """Acyclic queries that are not free-connex, by a wider query whose changes are projected.

    `push` gives the projected change of each update and keeps nothing; `pull` keeps the projected answer.
    """

    def __init__(self, spark: SparkSession, spec: QuerySpec, tables: dict[str, DataFrame], pull: bool = True, **options) -> None:
        self.spec, self.wide = spec, free_connex_superset(spec)
        self.rep = LiveRep.create(spark, self.wide, tables, **options)
        self.answer = project(self.rep.result(), spec.out) if pull else None
        self.layers = 0

    def update(self, update: dict[str, DataFrame], **options) -> DataFrame:
        last = self.rep.manifest.batch
        self.rep.update(update, **options)
        change = self.delta()
        if self.answer is not None and self.rep.manifest.batch > last:
            change = materialise(change)
            self.answer = plus(self.answer, change)
            self.layers += 1
            if self.layers >= COMPACT:
                self.answer, self.layers = materialise(self.answer), 0
        return change

    def emitted(self, batch: int) -> DataFrame:
        return project(self.rep.emitted(batch), self.spec.out)

    def delta(self) -> DataFrame:
        return project(self.rep.delta(), self.spec.out)

    def result(self) -> DataFrame:
        return self.answer if self.answer is not None else project(self.rep.result(), self.spec.out)


class Recomputed:
    """Cyclic queries: outside the method; the tables are kept and the query is evaluated anew."""

    def __init__(self, spark: SparkSession, spec: QuerySpec, tables: dict[str, DataFrame]) -> None:
        self.spec, self.tables = spec, dict(tables)

    def update(self, update: dict[str, DataFrame]) -> None:
        for name, rows in update.items():
            base = self.tables[name]
            base = base if W in base.columns else base.withColumn(W, F.lit(1).cast("long"))
            rows = rows if W in rows.columns else rows.withColumn(W, F.lit(1).cast("long"))
            self.tables[name] = base.unionByName(rows)

    def result(self) -> DataFrame:
        from livejoin.operators.baselines import recompute

        return recompute(self.spec, self.tables)


def live(spark: SparkSession, spec: QuerySpec, tables: dict[str, DataFrame], on_cyclic: str = "error", **options):
    """The representation that fits the query's class."""
    if not is_acyclic(spec):
        if on_cyclic == "recompute":
            return Recomputed(spark, spec, tables)
        raise Unsupported(f"{spec.name} is cyclic")
    kind = LiveRep.create if is_free_connex(spec) else Projected
    return kind(spark, spec, tables, **options)


__all__ = ["LiveRep", "Projected", "Recomputed", "live", "negate", "present", "variables"]
