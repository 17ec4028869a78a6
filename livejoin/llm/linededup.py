"""Removal of lines that many sites share, by distinct-site sketches.

Lines that occur too rarely to matter are left out by a plain count first.  The sites of the others are summed
up in HyperLogLog sketches that merge in the aggregation.  Lines whose estimate is clearly over or under the
threshold are decided by it; those within `band` of it get an exact distinct count, so the outcome is that of
exact counting.  Texts are cleaned where they are read; they are not shuffled.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from livejoin.llm.store import materialise, returning
from livejoin.llm.text import row_slices, string_bytes

BROADCAST_LINES = 1_000_000  # hashes: 8 MB in each worker, and at most 24 MB as a hash relation
WHITE = " \t\n\x0b\f\r"
_SEED = 42  # Fixed value: the seed of Spark's xxhash64


def clean_line(line: Column) -> Column:
    """What is compared: the line without white space at its ends."""
    return F.btrim(line, F.lit(WHITE))


def _lines(docs: DataFrame, text_col: str, *kept: Column) -> DataFrame:
    """(kept columns, at, h) of the non-blank lines."""
    parts = docs.select(*kept, F.posexplode(F.split(F.col(text_col), "\n", -1)).alias("at", "line"))
    return parts.withColumn("line", clean_line("line")).where("line <> ''").withColumn("h", F.xxhash64("line")).drop("line")


def boilerplate_lines(docs: DataFrame, min_sites: int = 8, text_col: str = "text", site_col: str = "source", band: float = 0.25, log_k: int = 12, broadcast_lines: int = BROADCAST_LINES) -> DataFrame:
    """(h, n): hashes of the non-blank lines that stand in documents of at least `min_sites` distinct sites, and
    how often they do.

    A sketch of 2**12 registers errs by 1.6 % (one standard deviation); the band of a quarter is 15 of them.
    Null sites are not counted.  Only lines with `min_sites` occurrences on two sites or more are sketched.
    """
    lines = _lines(docs.where(F.col(site_col).isNotNull()), text_col, F.col(site_col).alias("site"), F.xxhash64(site_col).alias("s")).drop("at")
    often = F.col("n") >= min_sites
    if min_sites > 1:
        often = often & (F.col("low") < F.col("high"))
    counted = lines.groupBy("h").agg(F.count(F.lit(1)).alias("n"), F.min("s").alias("low"), F.max("s").alias("high"))
    counted = materialise(counted.where(often).select("h", "n"))
    # one narrow row for each occurrence, written once for sketches and exact counts
    places = materialise(lines.select("h", "site").join(_small(counted.select("h"), broadcast_lines), "h", "left_semi"))
    sketched = places.groupBy("h").agg(F.hll_sketch_agg("site", F.lit(log_k)).alias("sketch"))
    estimate = materialise(sketched.select("h", F.hll_sketch_estimate("sketch").alias("sites")).where(F.col("sites") >= min_sites * (1 - band)))
    sure = estimate.where(F.col("sites") > min_sites * (1 + band)).select("h")
    close = estimate.where(F.col("sites") <= min_sites * (1 + band)).select("h")
    exact = places.join(_small(close, broadcast_lines), "h", "left_semi").distinct().groupBy("h").count().where(F.col("count") >= min_sites).select("h")
    return materialise(counted.join(sure.union(exact), "h", "left_semi"))


def _small(hashes: DataFrame, limit: int) -> DataFrame:
    """A broadcast of a table of hashes that is small enough."""
    return F.broadcast(hashes) if hashes.count() <= limit else hashes


def _without(text: bytes, gone) -> bytes:
    return b"\n".join(line for k, line in enumerate(text.split(b"\n")) if k not in gone)


def _rebuilt(batch: pa.RecordBatch, at: int, texts: dict[int, bytes]) -> pa.Array:
    """The text column with some rows replaced."""
    if not texts:
        return batch.column(at)
    old = batch.column(at)
    return pa.array([texts[k] if k in texts else v for k, v in enumerate(old.cast(pa.binary()).to_pylist())], pa.binary()).cast(old.type)


def _in_place(shared, at: int, width: int):
    """Cleans the texts in column `at` of the lines whose hashes are shared, and adds both counts after `width` columns."""
    white = WHITE.encode()

    @returning
    def clean(batches):
        bad = shared.value
        for whole in batches:
            offs, _ = string_bytes(whole.column(at))
            for i, j in row_slices(offs):
                batch = whole.slice(i, j - i)
                texts = batch.column(at).cast(pa.binary()).to_pylist()
                split = [t.split(b"\n") if t is not None else [] for t in texts]
                first = np.cumsum([0, *map(len, split)])
                stripped = [line.strip(white) for own in split for line in own]
                hashes = np.array([xxhash.xxh64_intdigest(x, _SEED) for x in stripped], np.uint64)
                where = np.minimum(np.searchsorted(bad, hashes), max(len(bad) - 1, 0))
                hit = np.flatnonzero(bad[where] == hashes) if len(bad) else np.zeros(0, np.int64)
                hit = hit[[bool(stripped[k]) for k in hit]] if len(hit) else hit
                rows = np.searchsorted(first, hit, "right") - 1
                gone: dict[int, set[int]] = {}
                for k, r in zip(hit.tolist(), rows.tolist(), strict=True):
                    gone.setdefault(r, set()).add(k - int(first[r]))
                new = {r: b"\n".join(x for k, x in enumerate(split[r]) if k not in places) for r, places in gone.items()}
                counts = [pa.array(np.diff(first), pa.int64()), pa.array([len(gone.get(r, ())) for r in range(len(texts))], pa.int64())]
                columns = [_rebuilt(batch, at, new) if k == at else batch.column(k) for k in range(width)]
                yield pa.RecordBatch.from_arrays([*columns, *counts], [*whole.schema.names[:width], "n_lines", "n_removed"])

    return clean


def _by_places(at: int, removed: int, places: int):
    """Cleans the texts in column `at` of the lines whose numbers stand in the last column, and adds to column `removed`."""

    @returning
    def clean(batches):
        for batch in batches:
            gone = batch.column(places).to_pylist()
            own = [k for k, g in enumerate(gone) if g]
            texts = batch.column(at).cast(pa.binary())
            new = {k: _without(texts[k].as_py(), set(gone[k])) for k in own}
            counts = pa.array([n + len(g or ()) for n, g in zip(batch.column(removed).to_pylist(), gone, strict=True)], pa.int64())
            columns = [_rebuilt(batch, at, new) if k == at else counts if k == removed else batch.column(k) for k in range(places)]
            yield pa.RecordBatch.from_arrays(columns, batch.schema.names[:places])

    return clean


def _joined_away(docs: DataFrame, bad: DataFrame, text_col: str) -> DataFrame:
    """`docs` without the lines of `bad`, by joins: which lines go depends on a text alone, so places are listed
    for each text, not for each row or id."""
    names = docs.columns
    keyed = docs.toDF(*[f"c{k}" for k in range(len(names))])
    text, removed = f"c{names.index(text_col)}", len(names) - 1
    key = F.sha2(F.col(text).cast("binary"), 256)
    found = _lines(keyed, text, key.alias("__key")).join(bad.select("h"), "h", "left_semi").select("__key", "at").distinct()
    places = found.groupBy("__key").agg(F.collect_list("at").alias("__places"))
    both = keyed.withColumn("__key", key).join(places, "__key", "left").select(*keyed.columns, "__places")
    done = both.mapInArrow(_by_places(names.index(text_col), removed, len(names)), keyed.schema)
    return done.toDF(*names)


def remove_boilerplate(docs: DataFrame, min_sites: int = 8, text_col: str = "text", site_col: str = "source", broadcast_lines: int = BROADCAST_LINES, **options) -> DataFrame:
    """`docs` without the lines that stand on at least `min_sites` sites, with n_lines and n_removed added.

    Lines end at line feeds; they are compared without white space at their ends; blank lines stay.  Null
    texts stay null with no lines; a document whose lines all go has an empty text.  Every row is cleaned on its
    own: ids, null and repeated ones too, play no part.  Columns of `docs` named n_lines or n_removed are
    replaced; other columns stay as they are.  An empty table gives an empty one.

    The `broadcast_lines` most frequent hashes are sent to the workers, which clean texts in place; only where
    there are more are the rest, which are rarer, removed by joins.
    """
    own = [c for c in docs.columns if c.lower() not in ("n_lines", "n_removed")]
    docs = docs.select(*own)
    at = own.index(text_col)
    bad = boilerplate_lines(docs, min_sites, text_col, site_col, broadcast_lines=broadcast_lines, **options)
    many = bad.count() > broadcast_lines
    first = materialise(bad.orderBy(F.desc("n"), "h").limit(broadcast_lines)) if many else bad
    hashes = np.sort(first.select("h").toArrow().column(0).to_numpy().astype(np.int64).view(np.uint64))
    shared = docs.sparkSession.sparkContext.broadcast(hashes)
    schema = StructType([*docs.schema.fields, StructField("n_lines", LongType()), StructField("n_removed", LongType())])
    cleaned = docs.mapInArrow(_in_place(shared, at, len(own)), schema)
    return _joined_away(cleaned, bad.join(first, "h", "left_anti"), text_col) if many else cleaned
