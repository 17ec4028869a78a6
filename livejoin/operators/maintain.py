"""Maintenance of reducts under signed updates, bottom-up."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livejoin.operators.algebra import MAX, MIN, W, measure_columns, plus, restrict, variables
from livejoin.operators.ineq import reachable
from livejoin.operators.reduct import base_relation, node_relation
from livejoin.plans.hypergraph import Plan
from livejoin.plans.plantree import Node, levels


class NegativeWeight(ValueError):
    """An update takes away tuples that are not there."""


def leaf_changes(plan: Plan, update: dict[str, DataFrame]) -> dict[str, DataFrame]:
    """An update by table as one by atom; a table that several atoms use changes each of them."""
    return {a.alias: base_relation(plan.spec, a.alias, update[a.table]) for a in plan.spec.atoms if a.table in update}


def check_positive(relation: DataFrame, change: DataFrame) -> None:
    """Fails if the change would leave a negative weight; looks at the touched tuples only."""
    touched = restrict(relation, change.select(*variables(change)))
    if not plus(touched, change).where(F.col(W) < 0).isEmpty():
        raise NegativeWeight("the update removes tuples that are not in the relation")


def apply_base(relation: DataFrame, change: DataFrame, on_negative: str = "error") -> tuple[DataFrame, DataFrame | None]:
    """(relation + change, what was set aside).  With 'quarantine' the tuples whose weight would turn negative
    keep their old weight and their changes are set aside; with 'error' they fail the update."""
    if on_negative == "error":
        check_positive(relation, change)
        return plus(relation, change), None
    names = variables(change)
    bad = plus(restrict(relation, change.select(*names)), change).where(F.col(W) < 0).select(*names)
    return plus(relation, change.join(bad, names, "left_anti")), change.join(bad, names, "left_semi")


def node_change(node: Node, changes: dict[int, DataFrame | None], old: dict[int, DataFrame], new: dict[int, DataFrame], buckets: int | None = None) -> DataFrame | None:
    """A node's change: the guard's change against the other child as it was, and the other's change against
    the guard as it now is; of either only tuples with a touched key are summed up, or without keys those within the
    outermost bounds of the change."""
    guard = node.children[0]
    first = changes.get(guard.id)
    if len(node.children) == 1:
        return None if first is None else node_relation(node, [first], buckets)
    other = node.children[1]
    second = changes.get(other.id)
    terms, keys = [], sorted(guard.label & other.label)
    if first is not None:
        beside = restrict(old[other.id], first.select(*keys).distinct()) if keys else old[other.id]
        terms.append(node_relation(node, [first, beside], buckets))
    if second is not None:
        touched = restrict(new[guard.id], second.select(*keys).distinct()) if keys else reachable(new[guard.id], second, list(node.edges[1]))
        terms.append(node_relation(node, [touched, second], buckets))
    if not terms:
        return None
    return terms[0] if len(terms) == 1 else plus(terms[0], terms[1])


@dataclass(frozen=True)
class Trigger:
    """What an update of some base tables touches: the nodes to work out, level by level from the leaves up."""

    tables: frozenset[str]
    steps: tuple[tuple[Node, ...], ...]


class Triggers:
    """The update plan of a query: for each base table the path of nodes that its changes climb.

    Worked out once for each table; an update of several tables takes their paths together, each node once.
    """

    def __init__(self, plan: Plan) -> None:
        self.plan = plan
        self.on_update = {t: self._path(frozenset([t])) for t in sorted(plan.spec.tables)}
        self._joint: dict[frozenset[str], Trigger] = {v.tables: v for v in self.on_update.values()}

    def _path(self, tables: frozenset[str]) -> Trigger:
        atoms = {a.alias for a in self.plan.spec.atoms if a.table in tables}
        steps = [tuple(n for n in level if any(m.atom in atoms for m in n.walk() if m.atom)) for level in levels(self.plan.root)]
        return Trigger(tables, tuple(s for s in steps if s))

    def of(self, tables: Iterable[str]) -> Trigger:
        key = frozenset(tables) & self.plan.spec.tables
        if key not in self._joint:
            self._joint[key] = self._path(key)
        return self._joint[key]

    def explain(self) -> str:
        name = lambda n: n.atom or "{" + ",".join(sorted(n.label)) + "}"
        return "\n".join(f"on {t}: " + " -> ".join(" | ".join(map(name, s)) for s in trigger.steps) for t, trigger in self.on_update.items())


def climb(trigger: Trigger, old: dict[int, DataFrame], leaves: dict[str, DataFrame], buckets: int | None = None, keep=lambda rows: rows) -> tuple[dict[int, DataFrame], dict[int, DataFrame | None]]:
    """(new relations, changes) after the trigger's steps; other nodes are as they were.  `keep` cuts the changes of a
    step off from their lineage."""
    new, changes = dict(old), {}
    for step in trigger.steps:
        found = keep({n.id: leaves.get(n.atom) if n.atom else node_change(n, changes, old, new, buckets) for n in step})
        changes |= found
        new |= {k: plus(old[k], v) for k, v in found.items() if v is not None}
    return new, changes


def takes_away(leaves: dict[str, DataFrame]) -> bool:
    return any(not df.where(F.col(W) < 0).isEmpty() for df in leaves.values())


def has_extremes(relations: dict[int, DataFrame]) -> bool:
    return any(c.startswith((MIN, MAX)) for r in relations.values() for c in measure_columns(r))
