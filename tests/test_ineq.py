"""Inequality edges against brute force: column types that differ, and several pairs of columns on one edge."""

import itertools
import operator
import random
from datetime import date, datetime
from decimal import Decimal

import pytest

from pyspark.sql import functions as F

from livejoin.operators import ineq, listing
from livejoin.operators.algebra import W
from livejoin.operators.rep import LiveRep
from livejoin.plans.model import Atom, Ineq, QuerySpec, Theta

OPS = {"<": operator.lt, "<=": operator.le, ">": operator.gt, ">=": operator.ge}
D = Decimal
PAIRS = {
    "int-double": ("int", [-2, 1, 2, 3], "double", [2.5, 1.04, 3.0, -2.0, -1.5, float("nan")]),
    "double-int": ("double", [2.5, 1.04, 3.0, -2.5], "int", [-2, 1, 2, 3]),
    "decimals": ("decimal(10,1)", [D("1.0"), D("1.1"), D("-1.2"), D("2.0")], "decimal(10,3)", [D("1.049"), D("1.100"), D("-1.249"), D("1.999")]),
    "long-decimal": ("long", [1, 2, 10**15], "decimal(18,2)", [D("1.01"), D("0.99"), D("1000000000000000.50")]),
    "date-timestamp": ("date", [date(2020, 1, 1), date(2020, 1, 2), date(1969, 12, 31)], "timestamp", [datetime(2020, 1, 1, 12), datetime(2020, 1, 2), datetime(1969, 12, 31, 1)]),
    "float-double": ("float", [0.5, 0.25, 1.0], "double", [0.5, 0.1, 2.0]),
    "string": ("string", ["a", "ab", "b", ""], "string", ["a", "abc", "é", "B"]),
}


def as_time(v):
    return datetime(v.year, v.month, v.day) if isinstance(v, date) and not isinstance(v, datetime) else v


def by_bytes(v):
    return v.encode() if isinstance(v, str) else as_time(v)


@pytest.mark.parametrize(("pair", "keyed"), [(p, k % 2 == 0) for k, p in enumerate(PAIRS)] + [("int-double", False), ("decimals", False)])
def test_types_that_differ(spark, monkeypatch, pair, keyed):
    kind, xs, other, zs = PAIRS[pair]
    r = random.Random(pair)
    monkeypatch.setattr(ineq.expand, "__defaults__", (ineq.BLOCK, None, 0))  # small tables too are listed by ranks
    monkeypatch.setattr(ineq, "SPLIT_ROWS", 3 if keyed else 500)
    left = [(k % 2, x, 1 + k % 3) for k, x in enumerate(xs)]
    right = [(k % 2, z, 1) for z in zs for k in (0, 1)]
    gone = [(*left[0][:2], -left[0][2])]
    late = [(1, zs[0], 2)]
    op = r.choice(list(OPS))
    spec = QuerySpec("mixed", (Atom("r", "r", {"k": "k", "x": "v"}), Atom("s", "s", {"k" if keyed else "j": "k", "z": "v"})), ("k", "x", "z") if keyed else ("k", "x", "j", "z"), (Ineq("x", op, "z"),))
    frame = lambda rows, t: spark.createDataFrame(rows, f"k int, v {t}, {W} long")

    def brute(a, b):
        out = {}
        for (k, x, v), (j, z, w) in itertools.product(a, b):
            if (k == j or not keyed) and z == z and OPS[op](by_bytes(x), by_bytes(z)):
                key = (k, by_bytes(x), by_bytes(z)) if keyed else (k, by_bytes(x), j, by_bytes(z))
                out[key] = out.get(key, 0) + v * w
        return {k: v for k, v in out.items() if v}

    def content(df):
        return {tuple(by_bytes(row[v]) for v in spec.out): row[W] for row in df.collect()}

    rep = LiveRep.create(spark, spec, {"r": frame(left, kind), "s": frame(right, other)})
    old, new = brute(left, right), brute(left + gone, right + late)
    assert content(rep.result()) == old and rep.count().first().total == sum(old.values())
    assert all(x.rows == 0 for x in listing.dead_rows(rep.root, rep.relations).collect())
    probe = rep.result().select(*spec.out)
    assert rep.contains(probe).where("NOT found").isEmpty()
    rep.update({"r": frame(gone, kind), "s": frame(late, other)})
    assert content(rep.result()) == new and rep.count().first().total == sum(new.values())
    change = {k: new.get(k, 0) - old.get(k, 0) for k in old.keys() | new.keys()}
    assert content(rep.delta()) == {k: v for k, v in change.items() if v}


CASES = [
    [("a1", "<", "b1", None), ("a2", ">=", "b2", None), ("a3", "<", "b3", None)],
    [("a1", "<", "b1", "1"), ("b1", "<=", "a1", "2"), ("a2", ">", "b2", None), ("b3", ">=", "a3", None)],
    [("b1", "<", "a1", None), ("a2", "<=", "b2", None), ("b2", "<", "a2", "3")],
    [("a1", "<", "b2", None), ("a1", ">=", "b1", None), ("a2", "<", "b1", None)],
]


@pytest.mark.parametrize(("case", "keyed"), [(0, True), (1, False), (2, True), (3, False)])
def test_several_pairs_of_columns(spark, case, keyed):
    """Weights and listing of one edge; bounds on both sides of two pairs included."""
    preds = [Ineq(*p) for p in CASES[case]]
    r = random.Random(case)
    rows = lambda n: [(r.randrange(2), *[r.randrange(6) for _ in range(3)], r.randint(1, 3)) for _ in range(n)]
    left, right = rows(30), rows(30)
    left, right = [list({x[:-1]: x for x in side}.values()) for side in (left, right)]
    guard = spark.createDataFrame(left, f"k int, a1 int, a2 int, a3 int, {W} long")
    other = spark.createDataFrame(right, f"{'k' if keyed else 'j'} int, b1 int, b2 int, b3 int, {W} long")
    want, weights = {}, {}
    for a, b in itertools.product(left, right):
        env = dict(zip(("k", "a1", "a2", "a3", "j", "b1", "b2", "b3"), (*a[:4], *b[:4]), strict=True))
        if (not keyed or a[0] == b[0]) and all(OPS[p.op](env[p.left], env[p.right] + int(p.offset or 0)) for p in preds):
            want[a[:4] + (b[1:4] if keyed else b[:4])] = a[4] * b[4]
            weights[a[:4]] = weights.get(a[:4], 0) + a[4] * b[4]
    got = {tuple(x)[:4]: x[W] for x in ineq.counted_semijoin(guard, other, preds).collect()}
    assert got == weights
    names = ["k", "a1", "a2", "a3"] + (["b1", "b2", "b3"] if keyed else ["j", "b1", "b2", "b3"])
    for block, pairs in ((1, 0), (64, 0), (64, ineq.PAIRS)):
        listed = ineq.expand(guard, other, preds, block, pairs=pairs).collect()
        assert len(listed) == len(want) and {tuple(x[n] for n in names): x[W] for x in listed} == want
    kept = {tuple(x)[:4] for x in ineq.reachable(guard, other, preds).collect()}
    assert kept >= weights.keys()


def test_listing_looks_at_few_rows_more_than_it_gives(spark):
    """A key whose pairs are many and whose answers are few: the join's rows stay near the answer."""
    n = 3000
    left = spark.range(n).selectExpr("CAST(0 AS INT) AS k", "CAST(id AS INT) AS x", f"CAST(1 AS BIGINT) AS {W}")
    right = left.withColumnRenamed("x", "z")
    rows = ineq.expand(left, right, [Ineq("x", "<", "z"), Ineq("z", "<", "x", "4")], block=8)
    assert rows.count() == 3 * n - 6
    plan = rows._jdf.queryExecution()
    joined = []

    def walk(node):
        if "Join" in node.nodeName() and node.metrics().contains("numOutputRows"):
            joined.append(node.metrics().apply("numOutputRows").value())
        for k in range(node.children().size()):
            walk(node.children().apply(k))

    rows.collect()
    counted = ineq.expand(left, right, [Ineq("x", "<", "z"), Ineq("z", "<", "x", "4")], block=8)
    counted.collect()
    adaptive = plan.executedPlan()
    walk(adaptive.finalPhysicalPlan() if "Adaptive" in adaptive.nodeName() else adaptive)
    assert all(m <= 10 * n for m in joined)


def _joined(rows):
    """The rows that each join of an executed plan made."""
    out = []

    def walk(node):
        if "Join" in node.nodeName() and node.metrics().contains("numOutputRows"):
            out.append(node.metrics().apply("numOutputRows").value())
        inner = [node.children().apply(k) for k in range(node.children().size())] + ([node.plan()] if "QueryStage" in node.nodeName() else [])
        for child in inner:
            walk(child)

    walk(rows._jdf.queryExecution().executedPlan().finalPhysicalPlan())
    return out


def test_joins_make_blocks_and_not_pairs(spark):
    """Half of all pairs fit, some by ties: they are unrolled from blocks, and no join makes a tenth of them."""
    n = 1200
    left = spark.range(n).selectExpr("CAST(id AS INT) AS a", "CAST(id % 600 AS DECIMAL(18,2)) AS x", f"CAST(1 + id % 2 AS BIGINT) AS {W}")
    right = spark.range(n).selectExpr("CAST(id AS INT) AS b", "CAST(id % 600 AS DECIMAL(18,2)) AS z", f"CAST(1 AS BIGINT) AS {W}")
    rows = ineq.expand(left, right, [Ineq("x", "<", "z")], 100, pairs=0, shown=True)
    assert dict(rows.dtypes)["x"] == dict(rows.dtypes)["z"] == "double"
    got = rows.groupBy("x", "z").agg(F.count(F.lit(1)).alias("n"), F.size(F.collect_set(F.struct("a", "b"))).alias("d"), F.sum(W).alias("w"))
    found = {(r.x, r.z): (r.n, r.d, r.w) for r in got.collect()}
    assert len(found) == 600 * 599 // 2 and all(r[:2] == (4, 4) for r in found.values()) and all(x < z for x, z in found)
    assert all(r[2] == 4 * (1 + x % 2) for (x, _), r in found.items())
    joined = _joined(got)
    assert joined and max(joined) * 10 < 4 * len(found)


def test_whole_blocks_are_unrolled_as_they_lie(spark):
    """Bounds on either side, keys, and ends that fall between blocks or on them: only the ragged ends are sliced."""
    left = spark.range(40).selectExpr("CAST(id AS INT) AS a", "CAST(id % 2 AS INT) AS k", "CAST(id % 20 AS INT) AS x", f"CAST(1 + id % 3 AS BIGINT) AS {W}")
    right = spark.range(60).selectExpr("CAST(id AS INT) AS b", "CAST(id % 2 AS INT) AS k", "CAST(id % 25 AS INT) AS z", f"CAST(1 AS BIGINT) AS {W}")
    mine, theirs = left.collect(), right.collect()
    for preds in ([Ineq("x", ">=", "z")], [Ineq("x", "<", "z"), Ineq("z", "<=", "x", "9")]):
        rows = ineq.expand(left, right, preds, 4, pairs=0)
        fits = lambda r, s: r.x >= s.z if preds[0].op == ">=" else r.x < s.z <= r.x + 9
        assert sorted((r.a, r.b, r[W]) for r in rows.collect()) == sorted((r.a, s.b, r[W]) for r in mine for s in theirs if r.k == s.k and fits(r, s))
        text = rows._jdf.queryExecution().optimizedPlan().toString()
        assert "Generate inline(__rows#" in text and "slice(__rows#" in text


def test_opaque_conditions_and_offsets(spark):
    left = spark.createDataFrame([(1, 1), (5, 2)], f"x int, {W} long")
    right = spark.createDataFrame([(2, 3), (9, 1)], f"z int, {W} long")
    near = Theta(("x", "z"), lambda x, z: F.abs(x - z) <= 3)
    assert {(r.x, r.z): r[W] for r in ineq.expand(left, right, [near]).collect()} == {(1, 2): 3, (5, 2): 6}
    assert {r.x: r[W] for r in ineq.counted_semijoin(left, right, [near]).collect()} == {1: 3, 5: 6}
    assert {(r.x, r.z): r[W] for r in ineq.expand(left, right, [near, Ineq("x", "<", "z")]).collect()} == {(1, 2): 3}
    with pytest.raises(ValueError):
        Ineq("x", "<", "z", "INTERVAL 1 MONTH")
