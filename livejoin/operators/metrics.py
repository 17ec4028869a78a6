"""What the method and its baselines are measured by."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livejoin.operators import listing
from livejoin.operators.algebra import W
from livejoin.operators.rep import LiveRep


@dataclass(frozen=True)
class Run:
    """Outcome of a measured run; a capped one has the time until it was given up and a star."""

    seconds: float
    rows: int
    status: str = "done"

    @property
    def shown(self) -> str:
        return f"{self.seconds:.2f}s" + ("*" if self.status != "done" else "")


def timed(action: Callable[[], int]) -> Run:
    began = time.perf_counter()
    rows = action()
    return Run(time.perf_counter() - began, rows)


def capped(steps: Iterable[Callable[[], object]], size: Callable[[], int], max_rows: int) -> Run:
    """Runs the steps until they are done or what is kept passes the cap; then the time that it took to get there.
    Measuring the size is not part of the time."""
    seconds, rows = 0.0, 0
    for step in steps:
        began = time.perf_counter()
        step()
        seconds += time.perf_counter() - began
        rows = size()
        if rows > max_rows:
            return Run(seconds, rows, "capped")
    return Run(seconds, rows)


def stored_bytes(tables: Iterable[DataFrame]) -> int:
    """Bytes of the files that tables are read from, each once."""
    total, seen = 0, set()
    for df in tables:
        jvm = df.sparkSession._jvm
        conf = df.sparkSession._jsparkSession.sessionState().newHadoopConf()
        for name in df.inputFiles():
            if name not in seen:
                seen.add(name)
                path = jvm.org.apache.hadoop.fs.Path(name)
                total += path.getFileSystem(conf).getFileStatus(path).getLen()
    return total


def listed(rows: DataFrame) -> Run:
    """Time to list an answer to its end, without keeping it."""
    began = time.perf_counter()
    rows.write.format("noop").mode("overwrite").save()
    return Run(time.perf_counter() - began, 0)


def listing_against_array(rep: LiveRep, array: DataFrame) -> tuple[Run, Run]:
    """(listing from the representation, reading a written answer)."""
    return listed(rep.result()), listed(array)


def membership_seconds(rep: LiveRep, tuples: DataFrame) -> float:
    """Time to look a batch of tuples up."""
    return listed(rep.contains(tuples)).seconds


def throughput(run: Run, updates: int) -> float:
    """Updates a second."""
    return updates / run.seconds if run.seconds else float("inf")


def relative(mine: float, other: float) -> float:
    """In percent of a competitor."""
    return 100.0 * mine / other if other else float("inf")


def factor(mine: float, other: float) -> float:
    """How many times less."""
    return other / mine if mine else float("inf")


def footprint(rep: LiveRep) -> DataFrame:
    """(node, label, tuples, weight) of what is kept."""
    return rep.sizes()


def database_size(rep: LiveRep) -> DataFrame:
    """Tuples of all base relations, one row."""
    total = None
    for n in rep.root.walk():
        if n.atom:
            row = rep.relations[n.id].agg(F.count(F.lit(1)).alias("n"))
            total = row if total is None else total.unionByName(row)
    return total.agg(F.sum("n").cast("long").alias("database"))


def linear_size(rep: LiveRep) -> DataFrame:
    """(node, label, tuples, cover): every node next to the size of the smallest projected atom that covers it."""
    out = None
    for n in rep.root.walk():
        atoms = [m for m in n.walk() if m.atom and n.label <= m.label]
        cover = rep.relations[atoms[0].id].select(*sorted(n.label)).distinct() if n.label else rep.relations[atoms[0].id].limit(1)
        label = n.atom or "{" + ",".join(sorted(n.label)) + "}"
        own = rep.relations[n.id].agg(F.count(F.lit(1)).alias("tuples"))
        row = own.crossJoin(cover.agg(F.count(F.lit(1)).alias("cover"))).select(F.lit(n.id).alias("node"), F.lit(label).alias("label"), "tuples", "cover")
        out = row if out is None else out.unionByName(row)
    return out


def output_size(answer: DataFrame) -> DataFrame:
    """(support, weight) of an answer."""
    return answer.agg(F.count(F.lit(1)).alias("support"), F.coalesce(F.sum(W), F.lit(0)).cast("long").alias("weight"))


def delay_witness(rep: LiveRep) -> DataFrame:
    """(node, rows): rows of each listing step without a partner; 0 everywhere is what bounds the delay."""
    return listing.dead_rows(rep.root, rep.relations)


def update_work(rep: LiveRep) -> DataFrame:
    """(node, label, changed) of the last update."""
    out = None
    for n in rep.root.walk():
        change = rep.changes.get(n.id)
        label = n.atom or "{" + ",".join(sorted(n.label)) + "}"
        count = F.count(F.lit(1)).alias("changed")
        row = change.agg(count) if change is not None else rep.relations[n.id].limit(0).agg(count)
        row = row.select(F.lit(n.id).alias("node"), F.lit(label).alias("label"), "changed")
        out = row if out is None else out.unionByName(row)
    return out


def first_row_seconds(rep: LiveRep) -> float:
    """Time until the first answer comes."""
    began = time.perf_counter()
    next(iter(rep.iterate()), None)
    return time.perf_counter() - began
