"""State of a live representation as a log of signed segments.

`<store>/nodes/<node>/seg=<version>` holds what version added to a node; adding signed relations is appending,
so no row is ever changed.  `<store>/manifest/v=<version>` is written last and names the segments, which makes
an update visible at once or not at all; a batch that is replayed overwrites its own segments.
"""

from __future__ import annotations

import atexit
import json
import shutil
import tempfile
import uuid
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field

from pyspark import inheritable_thread_target
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from livejoin.operators.algebra import project, variables

WRITERS = 4  # jobs that one update or build runs at a time
_OWN: list[str] = []


def scratch(spark: SparkSession) -> str:
    """A new folder under spark.checkpoint.dir, or else under the session's checkpoint folder; where neither is
    set, in local mode (tests) only, under a temporary folder that goes with the process."""
    folder = spark.conf.get("spark.checkpoint.dir", "") or spark.sparkContext.getCheckpointDir() or ""
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        if not _OWN:
            _OWN.append(tempfile.mkdtemp(prefix="livejoin-"))
            atexit.register(shutil.rmtree, _OWN[0], True)
        folder = _OWN[0]
    return f"{folder.rstrip('/')}/livejoin/{uuid.uuid4().hex}"


def materialise(df: DataFrame) -> DataFrame:
    """Writes the rows to a scratch folder and reads them back, cut off from their lineage."""
    path = scratch(df.sparkSession)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


class Buckets:
    """Signed rows in buckets by a hash of some columns, as a table of layers: a change is appended as one more layer, and
    rows are summed up within their bucket when they are read.  What lies in such buckets already is neither shuffled nor
    sorted, and reading makes no union, whose parts Spark may lay one after the other instead of side by side."""

    def __init__(self, spark: SparkSession, columns: tuple[str, ...], buckets: int) -> None:
        self.spark, self.columns, self.buckets, self.layers = spark, columns, buckets, 0
        self.path = scratch(spark)
        self.name = f"livejoin_{self.path.rsplit('/', 1)[1]}"

    def add(self, rows: DataFrame) -> None:
        setting = "spark.sql.maxConcurrentOutputFileWriters"
        before = self.spark.conf.get(setting)
        self.spark.conf.set(setting, 1)  # a task has one bucket open, and sorts by bucket only if it meets another
        try:
            layer = rows.withColumn("__layer", F.lit(self.layers))
            layer.write.mode("append").partitionBy("__layer").bucketBy(self.buckets, *self.columns).format("parquet").options(path=self.path, compression="zstd").saveAsTable(self.name)
        finally:
            self.spark.conf.set(setting, before)
        self.layers += 1

    def read(self, first: int = 0) -> DataFrame:
        """The sum of the layers so far, from one of them on."""
        rows = self.spark.table(self.name).where(F.col("__layer").between(first, self.layers - 1)).drop("__layer")
        return project(rows, variables(rows)) if self.layers - first > 1 else rows


def materialise_all(rows: dict) -> dict:
    """Several tables written down at once: small jobs that do not need each other share the cluster.  Missing ones stay
    missing."""
    wanted = {k: v for k, v in rows.items() if v is not None}
    if len(wanted) < 2:
        return {k: materialise(v) if v is not None else None for k, v in rows.items()}
    with ThreadPoolExecutor(min(len(wanted), WRITERS)) as pool:
        session = next(iter(wanted.values())).sparkSession
        done = dict(zip(wanted, pool.map(inheritable_thread_target(session)(materialise), wanted.values()), strict=True))
    return {k: done.get(k) for k in rows}


@dataclass
class Manifest:
    version: int = -1
    batch: int = -1
    segments: dict[str, list[int]] = field(default_factory=dict)
    spec: str = ""


class StateLog:
    """Node relations by version under one folder, on any file system that Spark writes to."""

    def __init__(self, spark: SparkSession, path: str) -> None:
        self.spark, self.path = spark, path.rstrip("/")

    def latest(self) -> Manifest:
        try:
            rows = self.spark.read.schema("value string, v int").text(f"{self.path}/manifest").orderBy("v", ascending=False).limit(1).collect()
        except AnalysisException:
            return Manifest()
        return Manifest(**json.loads(rows[0].value)) if rows else Manifest()

    def at(self, version: int) -> Manifest:
        rows = self.spark.read.schema("value string, v int").text(f"{self.path}/manifest").where(f"v = {int(version)}").collect()
        if not rows:
            raise KeyError(f"no version {version}")
        return Manifest(**json.loads(rows[0].value))

    def put(self, node: int, version: int, rows: DataFrame, cluster: list[str], sort: list[str]) -> None:
        """Writes one segment, dealt by the lookup key and sorted within files, so reads by key or range skip."""
        dealt = rows.repartition(*cluster) if cluster else rows
        order = [*cluster, *[c for c in sort if c not in cluster]]
        dealt = dealt.sortWithinPartitions(*order) if order else dealt
        dealt.write.mode("overwrite").parquet(f"{self.path}/nodes/{node}/seg={version}")

    def read(self, node: int, manifest: Manifest, schema) -> DataFrame:
        """A node's relation: its segments added up; a single segment needs no adding."""
        versions = manifest.segments.get(str(node), [])
        if not versions:
            return self.spark.createDataFrame([], schema)
        df = self.spark.read.schema(schema).parquet(*[f"{self.path}/nodes/{node}/seg={v}" for v in versions])
        return df if len(versions) == 1 else project(df, variables(df))

    def put_change(self, batch: int, rows: DataFrame) -> None:
        """What a batch changed in the answer; written before the batch is committed, so that a replay finds it."""
        rows.write.mode("overwrite").parquet(f"{self.path}/changes/batch={batch}")

    def change(self, batch: int, schema) -> DataFrame | None:
        """The answer's change that a batch left here, if it did."""
        path = f"{self.path}/changes/batch={batch}"
        try:
            self.spark.read.parquet(path)
        except AnalysisException:
            return None
        return self.spark.read.schema(schema).parquet(path)

    def commit(self, manifest: Manifest) -> None:
        text = json.dumps({"version": manifest.version, "batch": manifest.batch, "segments": manifest.segments, "spec": manifest.spec})
        self.spark.createDataFrame([(text,)], "value string").coalesce(1).write.mode("overwrite").text(f"{self.path}/manifest/v={manifest.version}")
