"""The engine against brute force on small invented relations, and against SQL on the workloads."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from livejoin.operators import algebra, ineq, listing, maintain
from livejoin.operators.algebra import W
from livejoin.operators.baselines import EventPush, FirstOrder, HigherOrder, recompute, two_pass
from livejoin.operators.rep import LiveRep, Projected, live
from livejoin.operators.state import scratch
from livejoin.plans.hypergraph import Unsupported, is_acyclic
from livejoin.plans.model import Atom, Ineq, QuerySpec


def relation(spark, names, rows):
    return spark.createDataFrame(rows, ", ".join(f"{n} int" for n in names) + f", {W} long")


def content(df):
    names = sorted(c for c in df.columns if c != W)
    return {tuple(r[n] for n in names): r[W] for r in df.collect()}


def brute(spec, data):
    """The answer from all combinations of tuples."""
    names, out = sorted(spec.out), {}
    for picked in itertools.product(*[data[a.table] for a in spec.atoms]):
        env, weight, good = {}, 1, True
        for a, row in zip(spec.atoms, picked, strict=True):
            weight *= row[-1]
            for v, value in zip(a.vars, row, strict=False):
                good &= value is not None and env.setdefault(v, value) == value
        if good and all({"<": lambda x, y: x < y, "<=": lambda x, y: x <= y, ">": lambda x, y: x > y, ">=": lambda x, y: x >= y}[p.op](env[p.left], env[p.right] + int(p.offset or 0)) for p in spec.preds):
            key = tuple(env[n] for n in names)
            out[key] = out.get(key, 0) + weight
    return {k: v for k, v in out.items() if v}


def spec_of(text, out, *preds):
    atoms = []
    for k, part in enumerate(text.split()):
        table, vars = part.split(":")
        atoms.append(Atom(table, f"{table}{k}", {v: c for v, c in zip(vars, "pqs", strict=False)}))
    return QuerySpec(text, tuple(atoms), tuple(out), preds)


CASES = [
    ("r:xy s:yz", "xyz", ()), ("r:xy s:yz", "y", ()), ("r:xy s:yz t:zu", "xyzu", ()), ("r:xy s:yz t:yu", "xy", ()), ("r:xy r:yz", "xyz", ()), ("r:xy s:yz", "", ()),
    ("r:xy s:zu", "xyzu", (Ineq("x", "<", "z"),)), ("r:xy s:yz", "xyz", (Ineq("x", ">=", "z"),)), ("r:xy s:zu t:vw", "xyzuvw", (Ineq("x", "<", "z"), Ineq("z", "<=", "v"))),
    ("r:xy s:yz", "yz", (Ineq("x", "<", "z", "2"),)), ("r:xy s:yz", "xyz", (Ineq("x", "<", "z"), Ineq("z", "<", "x", "3"))), ("r:xy s:zu", "xyzu", (Ineq("x", "<", "z"), Ineq("y", ">=", "u"))),
]


def random_data(r, tables, size=7):
    return {t: [(*k, r.randint(1, 3)) for k in {(r.randint(0, 4), r.randint(0, 4)) for _ in range(size)}] for t in tables}


def random_update(r, data):
    out = {}
    for t, rows in data.items():
        gone = [(*x[:-1], -r.randint(1, x[-1])) for x in rows if r.random() < 0.3]
        new = [(r.randint(0, 4), r.randint(0, 4), r.randint(1, 2)) for _ in range(2)]
        out[t] = gone + new
    return out


def added(data, update):
    out = {}
    for t, rows in data.items():
        total = {}
        for *k, w in rows + update[t]:
            total[tuple(k)] = total.get(tuple(k), 0) + w
        out[t] = [(*k, w) for k, w in total.items() if w]
    return out


def frames(spark, data):
    return {t: relation(spark, "pq", rows) for t, rows in data.items()}


@pytest.mark.parametrize("case", CASES, ids=lambda c: f"{c[0]}->{c[1]}|{','.join(p.sql() for p in c[2])}")
def test_against_brute_force(spark, case):
    """Result, node sizes, update, change, uniqueness and dead rows on random signed streams."""
    spec = spec_of(case[0], case[1], *case[2])
    r = random.Random(str(case))
    data = random_data(r, sorted({a.table for a in spec.atoms}))
    update = random_update(r, data)
    rep = live(spark, spec, frames(spark, data))
    before, after = brute(spec, data), brute(spec, added(data, update))
    assert content(rep.result()) == before
    if isinstance(rep, LiveRep):
        assert all(x.rows == 0 for x in listing.dead_rows(rep.root, rep.relations).collect())
        assert rep.count().first().total == sum(before.values())
    rep.update(frames(spark, update))
    assert content(rep.result()) == after
    change = {k: after.get(k, 0) - before.get(k, 0) for k in before.keys() | after.keys()}
    assert content(rep.delta()) == {k: v for k, v in change.items() if v}
    for engine in (FirstOrder(spark, spec, frames(spark, data)), HigherOrder(spark, spec, frames(spark, data))):
        engine.update(frames(spark, update))
        assert content(engine.result()) == after
    assert content(EventPush(spark, spec, frames(spark, data)).push(frames(spark, update))) == {k: v for k, v in change.items() if v}
    if not spec.preds:
        assert content(two_pass(spec, frames(spark, data))) == before


def test_worked_update(spark):
    """Touched keys stay touched when their change cancels further up."""
    spec = spec_of("r:xy s:yz", "xyz")
    r = relation(spark, "pq", [(1, 0, 1), (2, 0, 1), (3, 1, 2)])
    s = relation(spark, "pq", [(0, 7, 1), (0, 8, 1), (2, 9, 4)])
    rep = LiveRep.create(spark, spec, {"r": r, "s": s})
    assert rep.count().first().total == 4
    rep.update({"s": relation(spark, "pq", [(1, 5, 1), (0, 8, -1)])})
    assert content(rep.delta()) == {(3, 1, 5): 2, (1, 0, 8): -1, (2, 0, 8): -1}
    rep.update({"s": relation(spark, "pq", [(0, 7, -1), (0, 6, 1)])})
    assert content(rep.delta()) == {(1, 0, 7): -1, (2, 0, 7): -1, (1, 0, 6): 1, (2, 0, 6): 1}


def test_inverse_and_order(spark):
    spec = spec_of("r:xy s:yz", "xyz", Ineq("x", "<", "z"))
    data = random_data(random.Random(5), "rs")
    u = frames(spark, {"r": [(9, 9, 1)], "s": [(9, 12, 2)]})
    rep = LiveRep.create(spark, spec, frames(spark, data))
    state = {k: content(v) for k, v in rep.relations.items()}
    rep.update(u).update({k: algebra.negate(v) for k, v in u.items()})
    assert {k: content(v) for k, v in rep.relations.items()} == state
    one = LiveRep.create(spark, spec, frames(spark, data)).update({"r": u["r"]}).update({"s": u["s"]})
    two = LiveRep.create(spark, spec, frames(spark, data)).update({"s": u["s"]}).update({"r": u["r"]})
    assert content(one.result()) == content(two.result())
    assert content(LiveRep.empty(spark, spec, frames(spark, data)).update(frames(spark, data)).result()) == content(rep.result())


def test_store_replay_and_restore(spark):
    spec = spec_of("r:xy s:yz", "xyz")
    data = random_data(random.Random(8), "rs")
    update = random_update(random.Random(9), data)
    store = scratch(spark)
    rep = LiveRep.create(spark, spec, frames(spark, data), store=store)
    rep.update(frames(spark, update), batch=3).update(frames(spark, update), batch=3)
    want = brute(spec, added(data, update))
    assert content(rep.result()) == want
    assert content(LiveRep.restore(spark, spec, frames(spark, data), store).result()) == want
    assert content(LiveRep.restore(spark, spec, frames(spark, data), store, version=0).result()) == brute(spec, data)
    assert content(rep.compact().result()) == want and content(LiveRep.restore(spark, spec, frames(spark, data), store).result()) == want
    with pytest.raises(ValueError):
        LiveRep.restore(spark, spec_of("r:xy s:yz", "xy", Ineq("x", "<", "z")), frames(spark, data), store)


def test_membership(spark):
    spec = spec_of("r:xy s:yz", "xyz", Ineq("x", "<", "z"))
    data = random_data(random.Random(2), "rs", 12)
    rep = LiveRep.create(spark, spec, frames(spark, data))
    want = brute(spec, data)
    probe = spark.createDataFrame(list(itertools.product(range(5), range(5), range(5))), "x int, y int, z int")
    got = {(r.x, r.y, r.z): (r.found, r.weight) for r in rep.contains(probe).collect()}
    assert got == {k: (k in want, want.get(k, 0)) for k in got}
    assert [tuple(r)[:3] for r in itertools.islice(rep.iterate(), 2)] and len(list(rep.iterate())) == len(want)


def test_algebra_edges(spark):
    r = relation(spark, "xy", [(1, 1, 2), (1, 2, -2), (2, 1, 3)])
    assert content(algebra.project(r, ["x"])) == {(2,): 3} and content(algebra.project(r, [])) == {(): 3}
    assert content(algebra.project(r.limit(0), [])) == {} and content(algebra.minus(r, r)) == {}
    assert content(algebra.plus(r, r)) == {(1, 1): 4, (1, 2): -4, (2, 1): 6}
    s = relation(spark, "yz", [(1, 5, 2)])
    assert content(algebra.join(r, s)) == {(1, 1, 5): 4, (2, 1, 5): 6} and content(algebra.restrict(r, s)) == {(1, 1): 2, (2, 1): 3}
    assert not algebra.is_positive(r)
    with pytest.raises(maintain.NegativeWeight):
        maintain.check_positive(relation(spark, "xy", [(1, 1, 1)]), relation(spark, "xy", [(1, 1, -2)]))
    kept, aside = maintain.apply_base(relation(spark, "xy", [(1, 1, 1)]), relation(spark, "xy", [(1, 1, -2), (4, 4, 1)]), "quarantine")
    assert content(kept) == {(1, 1): 1, (4, 4): 1} and content(aside) == {(1, 1): -2}


@pytest.mark.parametrize("op", ["<", "<=", ">", ">="])
@pytest.mark.parametrize("keyed", [True, False])
def test_sweep_with_ties_and_nulls(spark, op, keyed):
    r = random.Random(op + str(keyed))
    g = [(r.randint(0, 2), r.choice([None, 0, 1, 2, 3]), k, 1) for k in range(12)]
    m = [(r.randint(0, 2), r.choice([None, 0, 1, 2, 3]), 2) for _ in range(12)]
    guard = spark.createDataFrame(g, f"k int, x int, id int, {W} long")
    other = algebra.project(spark.createDataFrame(m, f"k int, z int, {W} long"), ["k", "z"] if keyed else ["z"])
    test = {"<": lambda a, b: a < b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b}[op]
    want = {x[2]: n for x in g if (n := sum(y[2] for y in m if x[1] is not None and y[1] is not None and test(x[1], y[1]) and (not keyed or x[0] == y[0])))}
    for buckets in (0, 3):
        got = {x.id: x[W] for x in ineq.counted_semijoin(guard, other, [Ineq("x", op, "z")], buckets).collect()}
        assert got == want
    pairs = ineq.expand(guard, other, [Ineq("x", op, "z")], 3, pairs=0).groupBy("id").agg(F.sum(W).alias(W))
    assert {x.id: x[W] for x in pairs.collect()} == want


def test_cyclic_and_projected(spark):
    triangle = spec_of("r:xy s:yz t:xz", "xyz")
    data = random_data(random.Random(3), "rst")
    assert not is_acyclic(triangle)
    with pytest.raises(Unsupported):
        live(spark, triangle, frames(spark, data))
    rep = live(spark, triangle, frames(spark, data), on_cyclic="recompute")
    update = random_update(random.Random(4), data)
    rep.update(frames(spark, update))
    assert content(rep.result()) == brute(triangle, added(data, update))
    path = spec_of("r:xy s:yz", "xz")
    wide = live(spark, path, frames(spark, {k: data[k] for k in "rs"}))
    assert isinstance(wide, Projected) and content(wide.result()) == brute(path, data) == content(recompute(path, frames(spark, data)))


def test_empty_and_null(spark):
    spec = spec_of("r:xy s:yz", "xyz", Ineq("x", "<", "z"))
    empty = frames(spark, {"r": [(1, 1, 1)], "s": [(1, 1, 1)]})
    rep = LiveRep.create(spark, spec, {k: v.limit(0) for k, v in empty.items()})
    assert rep.result().isEmpty() and rep.delta().isEmpty() and rep.count().first().total == 0
    nulls = frames(spark, {"r": [(None, 1, 1), (1, None, 1), (1, 1, 1)], "s": [(1, None, 1), (None, 2, 1), (1, 2, 1)]})
    assert content(LiveRep.create(spark, spec, nulls).result()) == {(1, 1, 2): 1}


def test_triggers_name_the_paths(spark):
    spec = spec_of("r:xy s:yz t:zu", "xyzu")
    data = random_data(random.Random(2), "rst")
    rep = LiveRep.create(spark, spec, frames(spark, data))
    assert set(rep.triggers.on_update) == {"r", "s", "t"}
    for table, trigger in rep.triggers.on_update.items():
        leaves = [n for step in trigger.steps for n in step if n.atom]
        assert [spec.atom(n.atom).table for n in leaves] == [table] and trigger.steps[-1][-1].id == rep.root.id
    both = rep.triggers.of({"r": None, "t": None})
    assert both is rep.triggers.of({"t": None, "r": None}) and len({n.id for s in both.steps for n in s}) == sum(map(len, both.steps))
    for table in "rst":
        update = {table: random_update(random.Random(table), data)[table]}
        rep.update(frames(spark, update))
        data = added(data, {**{k: [] for k in data}, **update})
        touched = {n.id for s in rep.triggers.on_update[table].steps for n in s}
        assert {k for k, v in rep.changes.items() if v is not None} == touched
    assert content(rep.result()) == brute(spec, data)
    assert "ruled out" in rep.explain() and "on r:" in rep.explain()


def test_membership_of_any_connected_part(spark):
    """Parts of the region without its root: a tuple is found when some answer agrees with it."""
    for text, out, preds in (("r:xy s:yz t:zu", "xyzu", ()), ("r:xy s:zu t:vw", "xyzuvw", (Ineq("x", "<", "z"), Ineq("z", "<=", "v")))):
        spec = spec_of(text, out, *preds)
        data = random_data(random.Random(text), "rst")
        rep = LiveRep.create(spark, spec, frames(spark, data))
        names = sorted(spec.out)
        answers = [dict(zip(names, k, strict=True)) for k in brute(spec, data)]
        for n in rep.root.walk():
            if n.region and n.label:
                vars = sorted(n.label)
                have = {tuple(a[v] for v in vars) for a in answers}
                probe = list(itertools.product(range(5), repeat=len(vars))) if len(vars) < 3 else list(have)
                asked = spark.createDataFrame(probe, ", ".join(f"{v} int" for v in vars))
                assert {tuple(r[v] for v in vars) for r in rep.contains(asked).where("found").collect()} == have & set(probe), vars


def test_compaction_keeps_the_answer(spark):
    spec = spec_of("r:xy s:yz", "xyz")
    rep, data = LiveRep.create(spark, spec, frames(spark, {"r": [(0, 0, 1)], "s": [(0, 0, 1)]})), {"r": [(0, 0, 1)], "s": [(0, 0, 1)]}
    for k in range(1, 11):
        update = {"r": [(k, k % 3, 1)], "s": [(k % 3, k, 1)]}
        rep.update(frames(spark, update))
        data = added(data, update)
    assert rep.layers == 2 and content(rep.result()) == brute(spec, data)


@pytest.mark.parametrize("few, many", [("r", "s"), ("s", "r")])
def test_joins_that_fan_out_are_spread(spark, monkeypatch, few, many):
    monkeypatch.setattr(ineq, "FAN", 2)
    rows = {few: spark.range(7).select((F.col("id") % 2).alias("k"), F.col("id").alias(f"{few}v")), many: spark.range(90).select((F.col("id") % 3).alias("k"), F.col("id").alias(f"{many}v"))}
    r, s = (algebra.canonical(rows[n], rows[n].columns) for n in ("r", "s"))
    got = ineq.spread_join(r, s, ["k"], 20)
    assert got.rdd.getNumPartitions() == 30 * 7 // 20 + 1
    assert content(got) == content(algebra.join(r, s)) and got.count() == 30 * 7
