"""The measures that do not come as queries."""

from livejoin.operators import metrics
from livejoin.operators.algebra import W
from livejoin.operators.rep import LiveRep
from livejoin.plans.model import Atom, QuerySpec
from livejoin.sources.updates import micro_batches

SPEC = QuerySpec("rs", (Atom("r", "r", {"x": "p", "y": "q"}), Atom("s", "s", {"y": "p", "z": "q"})), ("x", "y", "z"))


def test_capped_runs_stop_where_the_cap_is_passed():
    kept = []
    run = metrics.capped([lambda k=k: kept.extend(range(k)) for k in (3, 4, 5)], lambda: len(kept), 6)
    assert (run.rows, run.status, len(kept)) == (7, "capped", 7) and run.shown.endswith("*") and run.seconds >= 0
    assert metrics.capped([lambda: None], lambda: 2, 6).status == "done"
    assert metrics.relative(1, 4) == 25 and metrics.factor(1, 4) == 4 and metrics.throughput(metrics.Run(2.0, 0), 10) == 5


def test_streams_bytes_and_latencies(spark):
    rows = [(k, k % 4) for k in range(40)]
    tables = {"r": spark.createDataFrame(rows, "p int, q int"), "s": spark.createDataFrame([(k % 4, k) for k in range(8)], "p int, q int")}
    batches = micro_batches(tables, 3)
    rep = LiveRep.empty(spark, SPEC, tables)
    for b in batches:
        rep.update(b)
    assert sum(b["r"].count() for b in batches) == 40 and rep.count().first().total == 80
    assert {tuple(r) for r in rep.result().collect()} == {tuple(r) for r in LiveRep.create(spark, SPEC, tables).result().collect()}
    assert metrics.stored_bytes(rep.compact().relations.values()) > 0
    probe = rep.result().drop(W)
    assert metrics.membership_seconds(rep, probe) > 0 and all(r.seconds > 0 for r in metrics.listing_against_array(rep, probe))
    assert metrics.first_row_seconds(rep) > 0
