"""Push and pull: a live representation fed by a stream of micro-batches."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from livejoin.operators.algebra import W
from livejoin.operators.ineq import running_totals
from livejoin.operators.rep import LiveRep, Projected
from livejoin.operators.state import materialise
from livejoin.plans.model import Atom, QuerySpec

Sink = Callable[[DataFrame, int], None]


def with_weight(batch: DataFrame, op: str = "op") -> DataFrame:
    """A batch of operations (+1 or -1 in `op`; inserts where it is missing) as a signed update."""
    weight = F.col(op).cast("long") if op in batch.columns else F.lit(1).cast("long")
    return batch.withColumn(W, weight)


def push_batch(rep: LiveRep | Projected, sink: Sink, route: Callable[[DataFrame], dict[str, DataFrame]], op: str = "op") -> Callable[[DataFrame, int], None]:
    """A foreachBatch function: absorbs the batch and hands what it changed in the answer to the sink.

    The change is written down before the batch is committed.  When a batch comes again, because the stream failed
    after the commit and before the sink was done, the sink gets the same rows with the same number once more, so one
    that overwrites by number has every change exactly once.
    """

    def absorb(batch: DataFrame, number: int) -> None:
        rep.update(route(with_weight(batch, op)), batch=number, emit=True)
        sink(rep.emitted(number), number)

    return absorb


def push(rep: LiveRep | Projected, stream: DataFrame, sink: Sink, route: Callable[[DataFrame], dict[str, DataFrame]], checkpoint: str, available_now: bool = True, op: str = "op"):
    """Starts a query that emits the answer's changes batch by batch; replayed batches change nothing."""
    writer = stream.writeStream.foreachBatch(push_batch(rep, sink, route, op)).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def pull(rep: LiveRep | Projected, stream: DataFrame, route: Callable[[DataFrame], dict[str, DataFrame]], checkpoint: str, available_now: bool = True, op: str = "op"):
    """Starts a query that only maintains; `rep.result()`, `.count()` and `.contains()` answer at any time."""

    def absorb(batch: DataFrame, number: int) -> None:
        rep.update(route(with_weight(batch, op)), batch=number)

    writer = stream.writeStream.foreachBatch(absorb).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def sequenced(spec: QuerySpec, seq: dict[str, str]) -> QuerySpec:
    """The query with each atom's sequence number as a further output, `seq_<alias>`; seq: expression by table."""
    atoms = tuple(Atom(a.table, a.alias, {**a.vars, f"seq_{a.alias}": seq[a.table]}, a.where, a.unique) for a in spec.atoms)
    return replace(spec, atoms=atoms, out=(*spec.out, *[f"seq_{a.alias}" for a in spec.atoms]))


def by_tuple(change: DataFrame, spec: QuerySpec) -> DataFrame:
    """A batch's change of a sequenced query, each answer with the number of the update that completed it: the
    greatest among its contributors.  For batches that only insert."""
    numbers = [f"seq_{a.alias}" for a in spec.atoms]
    last = F.greatest(*numbers) if len(numbers) > 1 else F.col(numbers[0])
    return change.groupBy(*spec.out, last.alias("seq")).agg(F.sum(W).alias(W))


def sign_runs(batch: DataFrame, seq: str = "seq", op: str = "op") -> list[DataFrame]:
    """A batch cut at changes of sign, so each part only inserts or only deletes.

    The number of the run comes from a running count; parts are as many as the sign changes in the batch.
    """
    points = batch.withColumns({"__at": F.col(seq), "__ins": (F.col(op) > 0).cast("long"), "__all": F.lit(1).cast("long")})
    # within one run the inserts before a row, or the deletes before it, stay the same number
    ranked = materialise(running_totals(points, [], ["__ins", "__all"], [F.col(op)]))
    before = F.when(F.col(op) > 0, F.col("__all") - F.col("__ins")).otherwise(F.col("__ins"))
    ranked = ranked.withColumn("__run", before).drop("__at", "__ins", "__all")
    runs = ranked.groupBy("__run", op).agg(F.min(seq).alias("__first")).orderBy("__first", "__run").collect()  # as many as sign changes
    return [ranked.where((F.col("__run") == r["__run"]) & (F.col(op) == r[op])).drop("__run") for r in runs]


def replay(spark: SparkSession, rep: LiveRep, batches: list[dict[str, DataFrame]], sink: Sink | None = None) -> None:
    """Feeds updates without a streaming source, as tests and benches do."""
    for number, update in enumerate(batches, rep.manifest.batch + 1):
        rep.update(update, batch=number)
        if sink:
            sink(rep.delta(), number)
