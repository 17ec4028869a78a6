"""Plan trees: which relation is reduced by which, and the region from which answers are listed."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

from livejoin.plans.model import Predicate, QuerySpec


@dataclass(frozen=True)
class Node:
    """A leaf has an atom's alias; an inner node has one or two children, the guard first.

    edges[i] are the predicates on the edge to child i; `region` marks the nodes that answers are listed from.
    """

    id: int
    label: frozenset[str]
    atom: str | None = None
    children: tuple[Node, ...] = ()
    edges: tuple[tuple[Predicate, ...], ...] = ()
    region: bool = False

    def walk(self) -> Iterator[Node]:
        """Bottom-up."""
        for c in self.children:
            yield from c.walk()
        yield self

    @property
    def frontier(self) -> bool:
        return self.region and not any(c.region for c in self.children)

    def shown(self, depth: int = 0) -> str:
        name = f"{self.atom}" if self.atom else "{" + ",".join(sorted(self.label)) + "}"
        lines = ["  " * depth + name + ("*" if self.region else "")]
        for child, preds in zip(self.children, self.edges, strict=True):
            text = child.shown(depth + 1)
            lines.append(text + (f"  [{' and '.join(p.sql() for p in preds)}]" if preds and "\n" not in text else ""))
        return "\n".join(lines)


def levels(root: Node) -> list[list[Node]]:
    """The nodes by height, leaves first: those of one level do not need each other."""
    height: dict[int, int] = {}
    out: list[list[Node]] = []
    for n in root.walk():
        height[n.id] = 1 + max((height[c.id] for c in n.children), default=-1)
        while len(out) <= height[n.id]:
            out.append([])
        out[height[n.id]].append(n)
    return out


def region_variables(root: Node) -> set[str]:
    return {v for n in root.walk() if n.region for v in n.label}


def is_simple(root: Node) -> bool:
    """Whether every child covers its parent's label."""
    return all(n.label <= c.label for n in root.walk() for c in n.children)


def validate(root: Node, spec: QuerySpec | None = None) -> list[str]:
    """What is wrong with a tree and its region; empty if nothing is."""
    wrong, nodes = [], list(root.walk())
    parent = {c.id: n for n in nodes for c in n.children}
    by_id = {n.id: n for n in nodes}
    if len(by_id) < len(nodes):
        wrong.append("node ids repeat")
    for n in nodes:
        if len(n.children) > 2:
            wrong.append(f"node {n.id} has more than two children")
        if len(n.edges) != len(n.children):
            wrong.append(f"node {n.id} has edges without children")
        if bool(n.atom) == bool(n.children):
            wrong.append(f"node {n.id} must be an atom or have children")
        if n.children and not any(n.label <= c.label for c in n.children):
            wrong.append(f"node {n.id} has no guard")
        elif n.children and not n.label <= n.children[0].label:
            wrong.append(f"node {n.id} does not have its guard first")
        for c, preds in zip(n.children, n.edges, strict=False):
            for p in preds:
                if not p.vars <= n.label | c.label:
                    wrong.append(f"predicate {p.sql()} lies beyond its edge at node {n.id}")
    for v in {v for n in nodes for v in n.label}:
        having = [n for n in nodes if v in n.label]
        tops = [n for n in having if n.id not in parent or v not in parent[n.id].label]
        if len(tops) > 1:
            wrong.append(f"variable {v} is on nodes that are not connected")
    if not root.region:
        wrong.append("the region lacks the root")
    for n in nodes:
        if n.region and n.id in parent and not parent[n.id].region:
            wrong.append(f"region node {n.id} hangs loose")
        flags = {c.region for c in n.children}
        if len(flags) > 1:
            wrong.append(f"the region splits the children of node {n.id}")
    if spec is not None:
        leaves = [n for n in nodes if n.atom]
        if sorted(n.atom for n in leaves) != sorted(a.alias for a in spec.atoms):
            wrong.append("leaves and atoms differ")
        elif any(n.label != frozenset(spec.atom(n.atom).vars) for n in leaves):
            wrong.append("a leaf's label is not its atom's variables")
        placed = [p for n in nodes for e in n.edges for p in e]
        if sorted(p.sql() for p in placed) != sorted(p.sql() for p in spec.preds):
            wrong.append("predicates are lost or repeated")
        if region_variables(root) != set(spec.out):
            wrong.append("the region's variables are not the output")
    return wrong


def query_of(root: Node, spec: QuerySpec) -> tuple[frozenset[str], frozenset[str], frozenset[str]]:
    """(atoms, predicates, output) of the query that a tree and its region stand for."""
    nodes = list(root.walk())
    atoms = frozenset(n.atom for n in nodes if n.atom)
    return atoms, frozenset(p.sql() for n in nodes for e in n.edges for p in e), frozenset(region_variables(root))
