"""Listing answers from reducts: all of them, those that an update changed, or the membership of given tuples."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livejoin.operators.algebra import TOTAL, W, counts, join, measure_columns, negate, plus, project, variables
from livejoin.operators.ineq import counted_semijoin, expand
from livejoin.operators.state import materialise
from livejoin.plans.plantree import Node


LOOKUP = 1_000_000  # tuples of a relation that are sent to all workers when tuples are looked up


def support(r: DataFrame) -> DataFrame:
    """A relation's tuples, each once, with weight 1: inner nodes of the region decide only what is visited."""
    return r.select(*variables(r), F.lit(1).cast("long").alias(W))


def straight(node: Node, relations: dict[int, DataFrame]) -> DataFrame | None:
    """What is listed below a node where nothing branches: the frontier's relation, under the conditions on the way.  It
    has the variables of all nodes between, which need not be visited."""
    tests = []
    while not node.frontier and len(node.children) == 1:
        tests += node.edges[0]
        node = node.children[0]
    if not node.frontier:
        return None
    rows = relations[node.id]
    for p in tests:
        rows = rows.where(p.column())
    return rows


def descend(rows: DataFrame, node: Node, relations: dict[int, DataFrame], preds=(), above: DataFrame | None = None, shown: bool = False, few: bool = False) -> DataFrame:
    """Rows extended by everything below a region node that fits them; weights are those of the frontier.

    `above` is the relation of the node's parent, where the rows were listed from it.  With `shown`, nothing is listed
    after it, and decimals may come as doubles.  `few` says that the rows are linear in the relations.
    """
    own = relations[node.id]
    ends = straight(node, relations)
    if ends is not None:
        return expand(rows, ends, list(preds), source=above, shown=shown, few=few)
    rows = expand(rows, support(own), list(preds), source=above, few=few)
    return _children(rows, node, relations, own, shown, few and not preds)


def _children(rows: DataFrame, node: Node, relations: dict[int, DataFrame], first: DataFrame | None, shown: bool, few: bool) -> DataFrame:
    """Rows extended by everything below the children; `first` is the parent's relation for the first of them."""
    below = _by_size(node)
    for k, (child, edge) in enumerate(below):
        rows = descend(rows, child, relations, edge, relations[node.id] if k else first, shown and k == len(below) - 1, few)
        few = few and not edge and straight(child, relations) is not None and not k
    return rows


def _by_size(node: Node) -> list:
    """The children's order is free, since they share only what the node has; the narrower comes first."""
    return sorted(zip(node.children, node.edges, strict=True), key=lambda c: (len(c[0].label), c[0].id))


def result(root: Node, relations: dict[int, DataFrame], start: DataFrame | None = None, shown: bool = False) -> DataFrame:
    """The answer as a signed relation over the region's variables; no join meets a row without a partner.

    `start` may restrict the root's tuples, for the first answers of a part of them.  With `shown`, the last step may
    give decimals as doubles.
    """
    own = relations[root.id] if start is None else start
    if root.frontier:
        return own
    rows = support(own)
    return _children(rows, root, {**relations, root.id: own}, None, shown, True)  # at first the rows are the root's own


def iterate(root: Node, relations: dict[int, DataFrame], slices: int = 32) -> Iterator:
    """Answers one by one.  The root's tuples are taken in hashed slices, so the first answers come after
    listing a small part and a reader may stop at any time."""
    own = relations[root.id]
    names = variables(own)
    for k in range(slices if names else 1):
        part = own.where(F.pmod(F.xxhash64(*names), F.lit(slices)) == k) if names else own
        yield from result(root, relations, part).toLocalIterator(prefetchPartitions=True)


def count(root: Node, relations: dict[int, DataFrame]) -> DataFrame:
    """The summed weight of the answer, without listing it: that of the root's tuples.  It is a long, or a decimal
    where it is beyond a long."""
    total = materialise(relations[root.id].agg(F.coalesce(F.sum(F.col(W).cast(TOTAL)), F.lit(0)).cast(TOTAL).alias("total")))
    return total.select(F.col("total").cast("long")) if -(2**63) <= total.first().total < 2**63 else total


def _joined_up(root: Node, top: Node, relations: dict[int, DataFrame]) -> DataFrame:
    """The tuples of a region node that some answer has: those that find partners on the path up to the root."""
    path, n = [], root
    while n.id != top.id:
        child, edge = next((c, e) for c, e in zip(n.children, n.edges, strict=True) if any(m.id == top.id for m in c.walk()))
        path.append((child, edge))
        n = child
    rows = support(relations[root.id])
    for child, edge in path:
        rows = support(counted_semijoin(support(relations[child.id]), rows, list(edge)))
    return rows


def contains(root: Node, relations: dict[int, DataFrame], tuples: DataFrame) -> DataFrame:
    """The given tuples with `found` and their `weight` in the answer (0 where they are not in it).

    The tuples may name the variables of any connected part of the region.  `weight` is null where the part leaves
    out some of the frontier: `found` then says whether some answer agrees with the tuple.
    """
    names, nodes = set(tuples.columns), [n for n in root.walk() if n.region]
    inside = [n for n in nodes if n.label <= names]
    parent = {c.id: n for n in nodes for c in n.children}
    covered, top = [], None
    for candidate in reversed(inside):  # from the root downwards: the part below one node that has all the names
        below = {candidate.id}
        for n in reversed(inside):
            if n.id in parent and parent[n.id].id in below:
                below.add(n.id)
        part = [n for n in inside if n.id in below]
        if {v for n in part for v in n.label} == names:
            covered, top = part, candidate
            break
    if top is None:
        raise ValueError("the tuples' variables are not those of a connected part of the region")
    out = tuples.withColumns({"found": F.lit(True), "weight": F.lit(1).cast("long")})
    whole = all(n in covered for n in nodes)
    sources = {n.id: relations[n.id] if n is not top or top.id == root.id else _joined_up(root, top, relations) for n in covered}
    for k, n in enumerate(covered):
        own = sources[n.id].select(*variables(sources[n.id]), F.col(W).alias(f"__w{k}"))
        own = F.broadcast(own) if own.count() <= LOOKUP else own
        on = sorted(n.label)
        out = out.join(own, on, "left") if on else out.join(own, F.lit(True), "left")
        seen = F.col(f"__w{k}").isNotNull()
        out = out.withColumns({"found": F.col("found") & seen, "weight": F.col("weight") * (F.coalesce(f"__w{k}", F.lit(0)) if n.frontier else F.when(seen, 1).otherwise(0))}).drop(f"__w{k}")
    for n in covered:
        for c, edge in zip(n.children, n.edges, strict=True):
            for p in edge if c in covered else ():
                out = out.withColumns({"weight": F.when(p.column(), F.col("weight")).otherwise(0), "found": F.col("found") & F.coalesce(p.column(), F.lit(False))})
    return out.select(*tuples.columns, "found", F.col("weight") if whole else F.lit(None).cast("long").alias("weight"))


def _end(node: Node) -> int | None:
    """The frontier node below, where nothing branches on the way."""
    while not node.frontier and len(node.children) == 1:
        node = node.children[0]
    return node.id if node.frontier else None


def _marked(rows: DataFrame, other: DataFrame, mark: str) -> DataFrame:
    """Rows with a variable that tells whether `other` has their tuple; nulls are equal here."""
    names = variables(rows)
    known = other.select(*[F.col(v).alias(f"__k_{v}") for v in names], F.lit(True).alias(mark))
    same = F.lit(True)
    for v in names:
        same = same & F.col(v).eqNullSafe(F.col(f"__k_{v}"))
    return rows.join(known, same, "left").select(*rows.columns, F.coalesce(mark, F.lit(False)).alias(mark))


def _together(parts: list[DataFrame]) -> DataFrame:
    total = parts[0]
    for p in parts[1:]:
        total = total.unionByName(p)
    return total


def delta(root: Node, old: dict[int, DataFrame], new: dict[int, DataFrame], changes: dict[int, DataFrame | None]) -> DataFrame:
    """What the answer gained (positive weights) and lost, by the product rule over the region.

    A changed tuple of one child meets the old listing of the other, expanded from that tuple only; the other
    child's change meets the new listing of the first.  Changes that cancel further up are therefore still seen
    below.  Rows are summed up only where both terms may have them: where the one child's changed tuple is still there
    and the other child's was there before.
    """

    def changed(node: Node) -> DataFrame | None:
        if node.frontier:
            return changes.get(node.id)
        if len(node.children) == 1:
            part = changed(node.children[0])
            for p in node.edges[0] if part is not None else ():
                part = part.where(p.column())
            return part
        parts = []
        (a, b), (to_a, to_b) = node.children, node.edges
        first, second = changed(a), changed(b)
        mark_a, mark_b = (f"__again{node.id}_{c.id}" for c in (a, b))
        ends = [_end(a), _end(b)]
        alone = first is None or second is None or None in ends  # no marks: there is one part, or both are summed up
        if not alone:
            first, second = _marked(first, new[ends[0]], mark_a), _marked(second, old[ends[1]], mark_b)
        for mine, part, other, relations, change in ((a, first, b, old, second), (b, second, a, new, first)):
            if part is not None:
                if not alone:
                    end, mark = (ends[1], mark_b) if other is b else (ends[0], mark_a)
                    relations = {**relations, end: _marked(relations[end], change, mark)}
                own, beside = (to_a, to_b) if mine is a else (to_b, to_a)
                for p in own:
                    if p.vars <= set(variables(part)):
                        part = part.where(p.column())
                late = [p for p in own if not p.vars <= set(variables(part))]
                parts.append(descend(part, other, relations, [*beside, *late]))
        if not parts:
            return None
        names = sorted(set(variables(parts[0])) - {mark_a, mark_b})
        order = [*names, W, *measure_columns(parts[0])]
        if len(parts) == 1:
            return parts[0].select(*order).where(counts(measure_columns(parts[0])))
        if alone:
            return project(_together([p.select(*order) for p in parts]), names)
        twice = F.col(mark_a) & F.col(mark_b)
        once = [p.where(~twice).select(*order).where(counts(measure_columns(p))) for p in parts]
        return _together([*once, project(_together([p.where(twice).select(*order) for p in parts]), names)])

    found = changed(root)
    return found if found is not None else result(root, new).limit(0)


def dead_rows(root: Node, relations: dict[int, DataFrame]) -> DataFrame:
    """(node, rows) for each listing step: rows that find no partner there; all are 0 on a correct reduct."""
    out = None

    def visit(rows: DataFrame, node: Node):
        nonlocal out
        for child, edge in _by_size(node):
            wider = expand(rows, support(relations[child.id]), list(edge))
            keys = variables(rows)
            lost = rows.join(wider.select(*keys).distinct(), keys, "left_anti") if keys else rows.join(wider, F.lit(True), "left_anti")
            row = lost.agg(F.count(F.lit(1)).alias("rows")).select(F.lit(child.id).alias("node"), "rows")
            out = row if out is None else out.unionByName(row)
            if not child.frontier:
                visit(support(relations[child.id]), child)

    if not root.frontier:
        visit(support(relations[root.id]), root)
    return out if out is not None else relations[root.id].limit(0).select(F.lit(0).alias("node"), F.lit(0).cast("long").alias("rows"))


__all__ = ["contains", "count", "dead_rows", "delta", "descend", "iterate", "join", "negate", "plus", "result", "support"]
