"""Push and pull modes, the update source, and the keyed fast path, on small streams."""

import pytest

from livejoin.operators.algebra import W, plus
from livejoin.operators.rep import LiveRep
from livejoin.operators.state import scratch
from livejoin.plans.model import Atom, QuerySpec
from livejoin.sources.updates import UpdateSource
from livejoin.streaming import keyed, modes

SPEC = QuerySpec("rs", (Atom("r", "r", {"key": "key", "a": "value"}), Atom("s", "s", {"key": "key", "b": "value"})), ("key", "a", "b"))


@pytest.fixture()
def updates(spark):
    spark.dataSource.register(UpdateSource)
    return spark.readStream.format("livejoin-updates").option("total", 200).option("perBatch", 80).load()


def route(batch):
    return {name: batch.where(f"rel = '{name}'").select("key", "value", W) for name in ("r", "s")}


def empty(spark):
    return {name: spark.createDataFrame([], "key long, value long") for name in ("r", "s")}


def total(df):
    return {(r.key, r.a, r.b): r[W] for r in df.collect()}


def test_push_equals_pull(spark, updates):
    rep, changes = LiveRep.create(spark, SPEC, empty(spark), store=scratch(spark)), []
    query = modes.push(rep, updates, lambda df, n: changes.append(df.collect()), route, scratch(spark))
    query.awaitTermination(120)
    summed = {}
    for part in changes:
        for r in part:
            key = (r.key, r.a, r.b)
            summed[key] = summed.get(key, 0) + r[W]
    pulled = LiveRep.create(spark, SPEC, empty(spark), store=scratch(spark))
    modes.pull(pulled, updates, route, scratch(spark)).awaitTermination(120)
    assert {k: v for k, v in summed.items() if v} == total(pulled.result()) == total(rep.result())


@pytest.mark.parametrize("stored", [True, False])
def test_a_crash_between_commit_and_sink_loses_nothing(spark, stored):
    store = scratch(spark) if stored else None
    rep = LiveRep.create(spark, SPEC, empty(spark), store=store)
    batches = [[(0, "r", 1, 1, 5), (1, "s", 1, 1, 7)], [(2, "s", 1, 1, 8), (3, "r", -1, 1, 5), (4, "r", 1, 1, 6)]]
    frame = lambda rows: spark.createDataFrame(rows, "seq long, rel string, op int, key long, value long")
    out: dict = {}

    def sink(change, number):
        out[number] = total(change)

    def broken(change, number):
        raise OSError("the sink is gone")

    modes.push_batch(rep, sink, route)(frame(batches[0]), 0)
    with pytest.raises(OSError):
        modes.push_batch(rep, broken, route)(frame(batches[1]), 1)
    if stored:
        rep = LiveRep.restore(spark, SPEC, empty(spark), store)
    modes.push_batch(rep, sink, route)(frame(batches[1]), 1)
    assert out == {0: {(1, 5, 7): 1}, 1: {(1, 5, 7): -1, (1, 6, 7): 1, (1, 6, 8): 1}}
    assert total(rep.result()) == {(1, 6, 7): 1, (1, 6, 8): 1}


def test_keyed_state_in_batches(spark):
    state = keyed.BinaryJoin()

    class Memory(dict):
        def iterator(self):
            return iter(self.items())

        containsKey = dict.__contains__
        getValue = dict.__getitem__
        updateValue = dict.__setitem__
        removeKey = dict.__delitem__

    import pandas as pd

    state.sides = {"r": Memory(), "s": Memory()}
    out = {}
    for rows in ([("r", 1, 5), ("s", 1, 7)], [("s", 1, 8), ("r", -1, 5)], [("r", 1, 6)]):
        for frame in state.handleInputRows((1,), iter([pd.DataFrame(rows, columns=["rel", "op", "value"])]), None):
            for r in frame.itertuples():
                out[r.r_value, r.s_value] = out.get((r.r_value, r.s_value), 0) + r.w
    assert {k: v for k, v in out.items() if v} == {(6, 7): 1, (6, 8): 1}


def test_by_tuple_and_sign_runs(spark):
    wide = modes.sequenced(QuerySpec("p", (Atom("r", "r", {"k": "k"}), Atom("s", "s", {"k": "k"})), ("k",)), {"r": "seq", "s": "seq"})
    tables = {"r": spark.createDataFrame([(1, 3), (1, 9)], "k long, seq long"), "s": spark.createDataFrame([(1, 5)], "k long, seq long")}
    rep = LiveRep.create(spark, wide, {k: v.limit(0) for k, v in tables.items()}).update(tables)
    got = modes.by_tuple(rep.delta(), QuerySpec("p", wide.atoms, ("k",)))
    assert sorted((r.k, r.seq, r[W]) for r in got.collect()) == [(1, 5, 1), (1, 9, 1)]
    batch = spark.createDataFrame([(1, 1), (2, 1), (3, -1), (4, 1)], "seq long, op int")
    assert [p.count() for p in modes.sign_runs(batch)] == [2, 1, 1]
    assert plus(tables["r"].selectExpr("k", "1L AS __w"), tables["r"].selectExpr("k", "-1L AS __w")).isEmpty()
