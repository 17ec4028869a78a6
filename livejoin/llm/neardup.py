"""Near-duplicate groups by a multi-index Hamming join over minwise signatures.

A text's signature holds `chunks * rows` minwise symbols of b = 32 bits each; the distance of two
signatures is the number of slots in which they differ.  The slots are split into `chunks` chunks and
each chunk is indexed under all its one-slot erasures, so two signatures that differ in at most
2 * chunks - 1 slots share, by pigeonhole, a chunk with at most one error and hence a key: every pair
under that distance is a candidate.  At a similarity of exactly 0.8 a pair misses all keys with
probability 0.345 ** chunks (3e-6 for 12), and far less above it.  Candidates are confirmed on the full
shingle sets.

Copies (equal shingle sets) are folded into their smallest doc_id first.  Within a bucket pairs are not
expanded: each member is tested against that smallest id of its buckets with which it shares the most keys, and
components are formed.  What still shares a key with another component is written as its differences from a pivot,
the component of the bucket's smallest id: members are tested against the group's centre, and a prefix join over
the rarest differences, which leaves out no pair of the wanted similarity, lists what remains.  Skipping a pair
inside one component loses nothing, since the answer is the components.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livejoin.llm.graph import components
from livejoin.llm.store import materialise, returning, tidy
from livejoin.llm.text import WordHasher, distinct, mix, row_slices, space_table, string_bytes

BROADCAST_IDS = 1_000_000  # ids, 16 MB as a hash relation; beyond it the same join shuffles
_LOW = np.uint64((1 << 52) - 1)


def _shingle_sets(hasher: WordHasher, offs, raw, size: int):
    """Per text its sorted distinct shingle hashes: (values, bounds).  A text of fewer words than `size`
    is one shingle; one without words has none.  Values have 52 bits."""
    _, _, words, first = hasher(offs, raw)
    docs = len(offs) - 1
    counts = np.diff(first)
    made = np.where(counts >= size, counts - size + 1, np.minimum(counts, 1))
    bounds = np.concatenate([[0], np.cumsum(made)])
    doc = np.repeat(np.arange(docs), made)
    start = first[:-1][doc] + (np.arange(bounds[-1]) - bounds[doc])
    padded = np.concatenate([words, np.zeros(size, np.uint64)])
    value = np.zeros(len(doc), np.uint64)
    length = np.minimum(counts, size)[doc]
    for k in range(size):
        value = mix(value * np.uint64(31) + np.where(k < length, padded[start + k], np.uint64(k + 1)))
    value = distinct((doc.astype(np.uint64) << np.uint64(52)) | (value & _LOW))
    owner = (value >> np.uint64(52)).astype(np.int64)
    return value & _LOW, np.searchsorted(owner, np.arange(docs + 1))


def _sketcher(size: int, chunks: int, rows: int):
    slots = chunks * rows
    random = np.random.default_rng(7)
    scale = (random.integers(0, 2**31, slots).astype(np.uint32) << np.uint32(1)) | np.uint32(1)
    shift = random.integers(0, 2**32, slots, dtype=np.uint64).astype(np.uint32)
    salt = random.integers(0, 2**63, slots).astype(np.uint64)
    names = ["doc_id", "n_shingles", "h1", "h2", "keys"]

    @returning
    def sketch(batches):
        hasher = WordHasher(space_table())
        for batch in batches:
            offs, raw = string_bytes(batch.column(1))
            for i, j in row_slices(offs):
                values, bounds = _shingle_sets(hasher, offs[i : j + 1], raw, size)
                n = np.diff(bounds)
                some = np.flatnonzero(n)
                h1 = np.zeros(j - i, np.uint64)
                h2, keys = h1.copy(), np.zeros((0, slots), np.uint64)
                if len(some):
                    at = bounds[some]
                    full = mix(values + np.uint64(0x5851F42D4C957F2D))
                    h1[some] = np.add.reduceat(full, at)
                    h2[some] = np.add.reduceat(mix(full), at)
                    low = (full >> np.uint64(32)).astype(np.uint32)
                    sig = np.empty((len(some), slots), np.uint64)
                    for k in range(slots):
                        sig[:, k] = np.minimum.reduceat(low * scale[k] + shift[k], at)
                    part = mix(sig + salt).reshape(len(some), chunks, rows)
                    keys = mix(part.sum(axis=2, keepdims=True) - part + mix(salt).reshape(chunks, rows)).reshape(len(some), slots)
                sizes = np.concatenate([[0], np.cumsum(np.where(n > 0, slots, 0))]).astype(np.int32)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(i, j - i), pa.array(n.astype(np.int64)), pa.array(h1.view(np.int64)), pa.array(h2.view(np.int64)), pa.ListArray.from_arrays(pa.array(sizes), pa.array(keys.reshape(-1).view(np.int64)))],
                    names,
                )

    return sketch


def _set_maker(size: int):
    @returning
    def make(batches):
        hasher = WordHasher(space_table())
        for batch in batches:
            offs, raw = string_bytes(batch.column(1))
            for i, j in row_slices(offs):
                values, bounds = _shingle_sets(hasher, offs[i : j + 1], raw, size)
                sets = pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(values.view(np.int64)))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i), sets], ["id", "items"])

    return make


def _confirmer(percent: int):
    @returning
    def confirm(batches):
        for batch in batches:
            a, b, left, right = (batch.column(k) for k in range(4))
            keep = np.zeros(len(batch), bool)
            for k in range(len(batch)):
                x, y = left[k].values.to_numpy(), right[k].values.to_numpy()
                if len(x) > len(y):
                    x, y = y, x
                if 100 * len(x) >= percent * len(y):
                    common = int((y[np.minimum(np.searchsorted(y, x), len(y) - 1)] == x).sum())
                    keep[k] = 100 * common >= percent * (len(x) + len(y) - common)
            chosen = pa.array(keep)
            yield pa.RecordBatch.from_arrays([a.filter(chosen), b.filter(chosen)], ["a", "b"])

    return confirm


def _confirm(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Those pairs (a, b) whose sets are similar enough."""
    left, right = sets.select(F.col("id").alias("a"), F.col("items").alias("x")), sets.select(F.col("id").alias("b"), F.col("items").alias("y"))
    both = pairs.join(left, "a").join(right, "b").select("a", "b", "x", "y")
    return both.mapInArrow(_confirmer(percent), "a long, b long")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 5, percent: int = 80, chunks: int = 12, rows: int = 6) -> DataFrame:
    """One row for each row of `docs`: doc_id, n_shingles, component_id, kept.

    Words are separated by white space, A-Z lower-cased; shingles have `size` words and form a set.  Two
    texts are linked when 100 * intersection >= percent * union; component_id is the smallest id that
    links reach.  Null or wordless texts have n_shingles 0 and are linked with nothing; repeated rows and
    ties share a component; ids must be whole numbers, and rows whose id is null come back with their
    counts and neither link nor component.  Other columns of `docs` are ignored.
    """
    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    sketches = materialise(source.mapInArrow(_sketcher(size, chunks, rows), "doc_id long, n_shingles long, h1 long, h2 long, keys array<long>"))
    usable = sketches.where("n_shingles > 0 AND doc_id IS NOT NULL")
    groups = usable.groupBy("h1", "h2").agg(F.min("doc_id").alias("rep"), F.max("n_shingles").alias("size"))
    first = usable.select("doc_id", "keys").join(groups.select(F.col("rep").alias("doc_id"), "size"), "doc_id").dropDuplicates(["doc_id"])
    keyed = first.select(F.explode("keys").alias("key"), F.col("doc_id").alias("id"), "size")
    shared = keyed.groupBy("key").agg(F.min("id").alias("lead"), F.max("id").alias("most")).where("lead < most").select("key", "lead")
    found = materialise(keyed.join(shared, "key"))
    tidy(docs.sparkSession)
    labels = _classes(found, source, size, percent)
    members = sketches.join(groups.select("h1", "h2", "rep"), ["h1", "h2"], "left").select("doc_id", "n_shingles", F.when(F.col("n_shingles") > 0, F.col("rep")).alias("rep"))
    labelled = members.join(labels.select(F.col("id").alias("rep"), "label"), "rep", "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("label", "rep", "doc_id"))
    return labelled.select("doc_id", "n_shingles", component.alias("component_id"), (F.col("doc_id") == component).alias("kept"))


def _differences(group: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(pivot, id, diff, weight): diff is the symmetric difference of a text's set and its pivot's.

    Two texts x, y of one pivot are similar enough exactly when
    2 * (100 + percent) * |diff x & diff y| >= weight x + weight y, whatever the pivot is.
    """
    base = sets.select(F.col("id").alias("pivot"), F.col("items").alias("base"))
    both = group.join(sets, "id").join(base, "pivot")
    diff = F.concat(F.array_except("items", "base"), F.array_except("base", "items"))
    made = both.select("pivot", "id", F.size("items").alias("size"), diff.alias("diff"))
    weight = F.size("diff").cast("long") * (100 + percent) - F.col("size") * (100 - percent)
    return made.select("pivot", "id", "diff", weight.alias("weight"))


def _centres(apart: DataFrame) -> DataFrame:
    """(pivot, centre, lightest, least): the member with the smallest sum of differences from all members, and
    the member of the least weight."""
    items = apart.select("pivot", "id", F.explode("diff").alias("item"))
    common = items.groupBy("pivot", "item").agg(F.count(F.lit(1)).alias("n"))
    overlaps = items.join(common, ["pivot", "item"]).groupBy("pivot", "id").agg(F.sum("n").alias("overlap"))
    counts = apart.groupBy("pivot").agg(F.count(F.lit(1)).alias("members"), F.min(F.struct("weight", "id")).alias("low"))
    known = apart.select("pivot", "id", F.size("diff").alias("n")).join(overlaps, ["pivot", "id"], "left").join(counts, "pivot")
    total = F.col("members") * F.col("n") - 2 * F.coalesce("overlap", F.lit(0))
    return known.groupBy("pivot").agg(F.min(F.struct(total.alias("total"), "id"))["id"].alias("centre"), F.first("low.id").alias("lightest"), F.first("low.weight").alias("least"))


def _rest(apart: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) of different labels within a pivot that may be similar enough; none that is is left out.

    A pair needs a number of common items, so one lies among the rarest items of both; there the items that are
    left bound what they have in common.  A pair with several pivots is looked for under the smallest.
    """
    unit = 2 * (100 + percent)
    least = apart.groupBy("pivot", "label").agg(F.min("weight").alias("weight"))
    first = least.groupBy("pivot").agg(F.min(F.struct("weight", "label")).alias("first"))
    second = least.join(first, "pivot").where("label <> first.label").groupBy("pivot").agg(F.first("first").alias("first"), F.min("weight").alias("second"))
    other = F.when(F.col("label") == F.col("first.label"), F.col("second")).otherwise(F.col("first.weight"))
    pivots = apart.groupBy("id").agg(F.collect_set("pivot").alias("pivots"))
    known = apart.join(second, "pivot").withColumn("need", F.greatest(F.lit(1), F.ceil((F.col("weight") + other) / unit).cast("int"))).drop("first", "second")
    items = known.where("size(diff) >= need").select("pivot", "id", "label", "weight", "need", F.explode("diff").alias("item"))
    shared = items.groupBy("pivot", "item").agg(F.count(F.lit(1)).alias("n"), F.min("label").alias("x"), F.max("label").alias("y")).where("x < y").select("pivot", "item", "n")
    ordered = items.join(shared, ["pivot", "item"]).groupBy("pivot", "id", "label", "weight", "need").agg(F.sort_array(F.collect_list(F.struct("n", "item"))).alias("items"))
    held = ordered.where("size(items) >= need").join(pivots, "id")
    cut = held.select("pivot", "id", "label", "weight", "pivots", F.size("items").alias("n"), F.posexplode(F.expr("slice(items, 1, size(items) - need + 1).item")).alias("at", "item"))
    left = materialise(cut.select("pivot", "item", "id", "label", "weight", "pivots", (F.col("n") - F.col("at")).alias("room")))
    right = left.select("pivot", "item", *[F.col(c).alias(f"{c}_b") for c in ("id", "label", "weight", "pivots", "room")])
    pairs = left.join(right, ["pivot", "item"]).where("label < label_b").where(f"{unit} * least(room, room_b) >= weight + weight_b")
    pairs = pairs.where("pivot = array_min(array_intersect(pivots, pivots_b))")
    return pairs.select(F.greatest("id", "id_b").alias("a"), F.least("id", "id_b").alias("b")).distinct()


def _classes(found: DataFrame, source: DataFrame, size: int, percent: int) -> DataFrame:
    """(id, label) of the representatives that some link touches, from found(key, id, size, lead)."""
    ids = materialise(found.select("id").distinct())
    small = ids.count() <= BROADCAST_IDS
    wanted = F.broadcast(ids) if small else ids
    sets = materialise(source.join(wanted.withColumnRenamed("id", "doc_id"), "doc_id").dropDuplicates(["doc_id"]).mapInArrow(_set_maker(size), "id long, items array<long>"))
    stars = found.where("id <> lead").groupBy("id", "lead").agg(F.count(F.lit(1)).alias("common"))
    links, tried, labels = None, None, None

    def test(pairs: DataFrame) -> None:
        nonlocal links, tried, labels
        pairs = materialise(pairs)
        new = materialise(_confirm(pairs, sets, percent))
        tried = pairs if tried is None else tried.unionByName(pairs)
        if links is None or not new.isEmpty():
            links = new if links is None else links.unionByName(new)
            labels = components(links)
        tidy(source.sparkSession)

    def labelled(rows: DataFrame, column: str, name: str) -> DataFrame:
        known = labels.select(F.col("id").alias(column), F.col("label").alias("__label"))
        return rows.join(known, column, "left").withColumn(name, F.coalesce("__label", column)).drop("__label")

    def mixed(rows: DataFrame) -> DataFrame:
        several = rows.groupBy("key").agg(F.min("label").alias("x"), F.max("label").alias("y")).where("x < y").select("key")
        return rows.join(several, "key")

    best = F.max_by("lead", F.struct("common", -F.col("lead"))).alias("b")
    test(stars.groupBy("id").agg(best).select(F.col("id").alias("a"), "b"))
    left = materialise(mixed(materialise(labelled(found, "id", "label"))))
    open_ids = materialise(left.select("id").distinct())
    chosen = F.broadcast(open_ids) if small else open_ids
    words = sets.join(chosen, "id").select("id", F.explode("items").alias("item"))
    alone = words.groupBy("item").agg(F.count(F.lit(1)).alias("n"), F.min("id").alias("id")).where("n = 1").groupBy("id").agg(F.count(F.lit(1)).alias("own"))
    bound = materialise(left.join(alone, "id", "left").where(f"100 * (size - coalesce(own, 0)) >= {percent} * size").select("key", "id", "label", "lead"))
    group = materialise(labelled(mixed(bound).select("id", "lead").distinct(), "lead", "pivot").select("pivot", "id").distinct())
    apart = materialise(_differences(group, sets, percent))
    tidy(source.sparkSession)
    central = labelled(apart.drop("diff"), "id", "label").join(_centres(apart), "pivot")
    central = labelled(central, "centre", "centre_label")
    sure = central.where("weight + least <= 0 AND id <> lightest").select("id", F.col("lightest").alias("other"))
    near = central.where("label <> centre_label").select("id", F.col("centre").alias("other"))
    test(sure.unionByName(near).select(F.greatest("id", "other").alias("a"), F.least("id", "other").alias("b")).distinct().join(tried, ["a", "b"], "left_anti"))
    test(_rest(materialise(labelled(apart, "id", "label")), percent).join(tried, ["a", "b"], "left_anti"))
    return labels
