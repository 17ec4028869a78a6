"""Reducts: the counted semijoin reduction that every node of a plan tree keeps."""

from __future__ import annotations

from pyspark.sql import DataFrame

from livejoin.operators.algebra import canonical, project, with_measures
from livejoin.operators.ineq import counted_semijoin
from livejoin.plans.hypergraph import Plan
from livejoin.plans.model import Atom, QuerySpec
from livejoin.plans.plantree import Node, levels
from pyspark.sql import functions as F


def needed(spec: QuerySpec, atom: Atom) -> list[str]:
    """An atom's variables that another atom or a predicate uses."""
    others = {v for a in spec.atoms if a.alias != atom.alias for v in a.vars}
    return [v for v in atom.vars if v in others or any(v in p.vars for p in spec.preds)]


def base_relation(spec: QuerySpec, alias: str, table: DataFrame) -> DataFrame:
    """An atom's signed relation with its measures: local condition, pruned columns, merged equal rows.

    Nulls in a variable that another atom or a predicate uses cannot match and are left out; others count as
    one value.
    """
    atom = spec.atom(alias)
    kept = table.where(atom.where) if atom.where else table
    own = [m for m in spec.measures if m.atom == alias]
    values = [(m, F.expr(m.expr)) for m in own]
    weight = F.col("__w").cast("long") if "__w" in table.columns else F.lit(1).cast("long")
    rows = kept.select(*[F.expr(e).alias(v) for v, e in atom.vars.items()], weight.alias("__w"), *[v.alias(f"__value_{m.name}") for m, v in values])
    rows = with_measures(rows, [(m, F.col(f"__value_{m.name}")) for m in own]).drop(*[f"__value_{m.name}" for m in own])
    for v in needed(spec, atom):
        rows = rows.where(F.col(v).isNotNull())
    return canonical(rows, atom.vars, atom.unique)


def node_relation(node: Node, children: list[DataFrame], buckets: int | None = None) -> DataFrame:
    """An inner node's relation from its children's: projected, or reduced by the other child and projected."""
    guard = children[0]
    for p in node.edges[0]:
        guard = guard.where(p.column())
    if len(children) == 1:
        return guard if node.label == node.children[0].label else project(guard, sorted(node.label))
    shared_or_needed = node.label
    if node.label != node.children[0].label:
        guard = project(guard, sorted(shared_or_needed))
    return counted_semijoin(guard, children[1], list(node.edges[1]), buckets)


def build(plan: Plan, tables: dict[str, DataFrame], buckets: int | None = None, keep=lambda rows: rows) -> dict[int, DataFrame]:
    """Every node's relation, by node id.  `keep` may write the relations of a level down, so that those above and
    listings read them instead of working them out again."""
    out: dict[int, DataFrame] = {}
    for level in levels(plan.root):
        out |= keep({n.id: base_relation(plan.spec, n.atom, tables[plan.spec.atom(n.atom).table]) if n.atom else node_relation(n, [out[c.id] for c in n.children], buckets) for n in level})
    return out
