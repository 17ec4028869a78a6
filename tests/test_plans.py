"""Classes, trees and regions, without Spark."""

import itertools
from dataclasses import replace

import pytest

from livejoin.plans.hypergraph import Unsupported, build_plan, classify, free_connex_superset, is_acyclic, is_free_connex, is_q_hierarchical
from livejoin.plans.model import Atom, Ineq, QuerySpec
from livejoin.plans.plantree import Node, is_simple, query_of, region_variables, validate
from livejoin.workloads import specs
from livejoin.workloads.registry import ALL, CLASSES


def query(text: str, out: str, *preds) -> QuerySpec:
    atoms = []
    for part in text.split():
        name, vars = part.split(":")
        atoms.append(Atom(name, name, {v: v for v in vars}))
    return QuerySpec(text, tuple(atoms), tuple(out), preds)


@pytest.mark.parametrize("name", sorted(ALL))
def test_class(name):
    r = classify(ALL[name])
    assert (r.acyclic, r.free_connex, r.q_hierarchical, r.inequalities_per_edge) == tuple(CLASSES[name])
    assert not r.q_hierarchical or r.simple


@pytest.mark.parametrize("name", sorted(n for n, c in CLASSES.items() if c[1]))
def test_plan_stands_for_its_query(name):
    spec = ALL[name]
    root = build_plan(spec).root
    assert validate(root, spec) == []
    atoms, preds, out = query_of(root, spec)
    assert (atoms, preds, out) == ({a.alias for a in spec.atoms}, {p.sql() for p in spec.preds}, set(spec.out))


def test_known_classes():
    assert not is_acyclic(query("r:xy s:yz t:xz", "xyz"))
    path = query("r:xy s:yz", "xz")
    assert is_acyclic(path) and not is_free_connex(path)
    assert set(free_connex_superset(path).out) == set("xyz")
    assert is_q_hierarchical(query("r:xy s:yz", "xyz")) and is_q_hierarchical(query("r:xy s:yz", "y"))
    assert not is_q_hierarchical(query("r:x s:xy t:y", "xy"))
    with pytest.raises(Unsupported):
        build_plan(path)


def test_two_predicates_make_two_edges():
    spec = query("r:xy s:yzw t:uv", "yzwu", Ineq("x", "<", "z"), Ineq("w", "<", "u"))
    root = build_plan(spec).root
    assert validate(root, spec) == [] and region_variables(root) == set("yzwu")
    assert sorted(len(e) for n in root.walk() for e in n.edges if e) == [1, 1]


def test_validator_rejects_mutations():
    leaf = lambda k, label, atom, region=True: Node(k, frozenset(label), atom, region=region)
    r, t = leaf(0, "xy", "r", False), leaf(1, "xu", "t")
    inner = Node(2, frozenset("xy"), None, (r,), ((),), True)
    root = Node(3, frozenset("x"), None, (inner, t), ((), ()), True)
    assert validate(root) == [] and is_simple(root)
    assert {n.label for n in root.walk() if n.frontier} == {frozenset("xy"), frozenset("xu")}
    assert any("guard" in w for w in validate(replace(root, label=frozenset("xz"))))
    assert any("splits" in w for w in validate(replace(root, children=(inner, replace(t, region=False)))))
    assert any("root" in w for w in validate(replace(root, region=False)))
    assert any("beyond" in w for w in validate(replace(root, edges=((), (Ineq("y", "<", "q"),)))))
    assert any("not connected" in w for w in validate(Node(5, frozenset(), None, (inner, replace(t, id=6)), ((), ()), True)))
    assert not is_simple(Node(4, frozenset("xy"), None, (inner, t), ((), ()), True))


def test_superset_is_smallest():
    for spec in (specs.equi()["w_h16"], specs.equi()["w_mm"]):
        wide = free_connex_superset(spec)
        more = len(wide.out) - len(spec.out)
        hidden = spec.variables - set(spec.out)
        assert not any(is_free_connex(spec.with_out((*spec.out, *c))) for n in range(1, more) for c in itertools.combinations(hidden, n))
