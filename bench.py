"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]: one JSON line with seconds by query, and the method's
share of its competitors' time and memory, a line for each benchmark query.

For the comparisons a stream inserts all rows of the tables in micro-batches, interleaved, into an engine and a
competitor that are empty at first.  Equi-joins run in pull mode against the higher-order view engine, inequalities in
push mode against the event engine.  `time_pct`, `rows_pct` and `bytes_pct` are the engine's in percent of the
competitor's; competitors that pass the row cap are starred with the time until they did.  Comparisons that do not fit
into $BENCH_BUDGET_S seconds are named in `left_out`.
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import DataFrame, SparkSession

from livejoin.operators import metrics
from livejoin.operators.baselines import EventPush, HigherOrder, recompute
from livejoin.operators.rep import LiveRep
from livejoin.plans.hypergraph import free_connex_superset
from livejoin.sources.updates import micro_batches
from livejoin.workloads import registry, specs

QUERIES = ["w_h1", "w_h3", "w_h4", "w_h6", "w_h12", "w_h13", "w_d7", "w_d19", "w_fq1", "w_fq2", "w_fq3", "w_fq4", "w_fq3_update", "w_fq3_delta", "w_fqx_count", "w_i3_count", "w_i4_count", "w_i6", "w_i1_update", "w_fraud_step", "w_fraud_step_delta", "w_mm"]
PULLED = ["w_fq3", "w_h13", "w_h3", "w_fq4", "w_h6", "w_h1", "w_h12", "w_fq1", "w_h4", "w_h18", "w_d7", "w_d19", "w_d22", "w_h16", "w_fq2", "w_d3", "w_fq5", "w_h9"]
PUSHED = ["w_i1", "w_i4", "w_i3", "w_i6", "w_i5", "w_i8", "w_i7", "w_i2"]
PARTS = 2  # micro-batches of a stream
SLICE = 400  # order keys of the inequality streams: answers of some millions
MAX_ROWS = int(os.environ.get("BENCH_MAX_ROWS", "5000000"))
BUDGET = float(os.environ.get("BENCH_BUDGET_S", "240"))


def shares(engine: metrics.Run, other: metrics.Run, **more) -> dict:
    return {"engine": engine.shown, "competitor": other.shown, "time_pct": round(metrics.relative(engine.seconds, other.seconds), 1), **more}


def pulled(spark: SparkSession, tables: dict[str, DataFrame], spec) -> dict:
    """Both absorb the stream and answer when it is over; the engine keeps no answer, listing it is timed apart."""
    spec = free_connex_superset(spec)
    empty = {k: v.limit(0) for k, v in tables.items()}
    batches = micro_batches(tables, PARTS)
    rep, views = LiveRep.empty(spark, spec, tables), HigherOrder(spark, spec, empty)
    mine = metrics.capped([lambda b=b: rep.update(b) for b in batches], lambda: 0, MAX_ROWS)
    other = metrics.capped([lambda b=b: views.update(b) for b in batches], views.footprint, MAX_ROWS)
    kept = {n.id: rep.relations[n.id] for n in rep.root.walk()}
    rows = sum(r.count() for r in kept.values())
    n = sum(b.count() for u in batches for b in u.values())
    once = metrics.timed(lambda: recompute(spec, tables).count())
    listing, array = metrics.listing_against_array(rep, views.result())
    return shares(
        mine, other, stream=n, updates_per_s=round(metrics.throughput(mine, n)), rows_pct=round(metrics.relative(rows, other.rows), 1), bytes_pct=round(metrics.relative(metrics.stored_bytes(kept.values()), metrics.stored_bytes(views.views.values())), 1),
        listing=listing.shown, array=array.shown, recompute=once.shown,
    )


def pushed(spark: SparkSession, tables: dict[str, DataFrame], spec) -> dict:
    """Both hand out the answer's change after every micro-batch."""
    spec = free_connex_superset(spec)
    empty = {k: v.limit(0) for k, v in tables.items()}
    batches = micro_batches(tables, PARTS)
    rep, event = LiveRep.empty(spark, spec, tables), EventPush(spark, spec, empty)

    def emit(b: dict) -> None:
        rep.update(b)
        metrics.listed(rep.delta())

    mine = metrics.capped([lambda b=b: emit(b) for b in batches], lambda: 0, MAX_ROWS)
    other = metrics.capped([lambda b=b: metrics.listed(event.push(b)) for b in batches], lambda: 0, MAX_ROWS)
    n = sum(a.rows(b[a.table]).count() for b in batches for a in spec.atoms)
    total = rep.count().first().total
    return shares(mine, other, stream=n, output=total)


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", "8g").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    queries, seconds = registry.queries(), {}
    queries["w_h6"](spark, sf_dir).collect()
    for name in QUERIES:
        began = time.perf_counter()
        queries[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.perf_counter() - began, 3)
    compared, left_out, until = {}, [], time.perf_counter() + BUDGET
    slices = specs.inequality(SLICE)
    plan = [(n, pulled, registry.ALL[n]) for n in PULLED] + [(n, pushed, slices[n]) for n in PUSHED]
    plan = [x for pair in zip(plan[: len(PUSHED)], plan[len(PULLED) :], strict=True) for x in pair] + plan[len(PUSHED) : len(PULLED)]
    for name, how, spec in plan if os.environ.get("BENCH_COMPARE", "1") == "1" else []:
        if time.perf_counter() > until:
            left_out.append(name)
            continue
        compared[name] = how(spark, registry.tables_of(spark, sf_dir, spec), spec)
    print(json.dumps({"metric": "total seconds of the headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(sf_dir), "compared": compared, "left_out": left_out}), flush=True)


if __name__ == "__main__":
    main()
