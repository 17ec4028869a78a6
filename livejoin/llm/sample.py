"""Bounded samples of labelled documents for fitting on the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SAMPLE = 6000  # labelled documents that a model is fitted on, at most


def held_out(id_col: str, parts: int, rest: int):
    """Whether crc32 of the id as text leaves `rest` when divided by `parts`; such rows are never fitted on."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % parts == rest, F.lit(False))


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, parts: int, rest: int, size: int = SAMPLE, id_col: str = "doc_id", text_col: str = "text") -> list[tuple[str, int]]:
    """(text, label) of at most `size` documents with a label of 0 or 1, the smallest by a hash of their id.

    A document with several labels takes the largest.  Null texts count as empty.
    """
    usable = labels.select(F.col(id_col).alias("id"), F.col(label).cast("int").alias("y")).where("y IN (0, 1) AND id IS NOT NULL")
    chosen = usable.where(~held_out("id", parts, rest)).groupBy("id").agg(F.max("y").alias("y")).orderBy(F.xxhash64("id"), "id").limit(size)
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).join(F.broadcast(chosen), "id").dropDuplicates(["id"]).collect()
    return [(r.text or "", r.y) for r in sorted(rows, key=lambda r: r.id)]
