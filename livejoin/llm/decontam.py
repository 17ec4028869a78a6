"""Benchmark decontamination: word windows of the test items, broadcast as a hash set, against all texts."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livejoin.llm.store import materialise, returning
from livejoin.llm.text import WordHasher, alnum_table, column_of, mix, row_slices, string_bytes, whole_rows

BLOCK_BYTES = 32 << 20  # item text that one broadcast holds; more items are taken in further blocks
_BITS = 20


def _roll(words: np.ndarray, size: int) -> np.ndarray:
    """A hash for each run of `size` consecutive words."""
    n = len(words) - size + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    factor, total = 1, np.zeros(n, np.uint64)
    for k in range(size):
        total += words[k : k + n] * np.uint64(factor)
        factor = factor * 0xD6E8FEB86659FD93 % 2**64
    return mix(total)


def _index(items: list[tuple[str | None, bytes]], width: int) -> dict:
    """Windows of the items by length: sorted hashes, and for each the place of its words in one text of all items, and
    the item's number.  A window takes 20 bytes, so a block's index is a few times as large as its text."""
    hasher, parts, base, found = WordHasher(alnum_table()), [], 0, {}
    for number, (_, text) in enumerate(items):
        raw = np.frombuffer(text, np.uint8)
        starts, ends, words, _ = hasher(np.array([0, len(raw)]), raw)
        size = min(width, len(words))
        if not size:
            continue
        clean = hasher.table[raw].tobytes()
        parts.append(b" ".join(clean[a:b] for a, b in zip(starts, ends, strict=True)))
        heads = base + np.concatenate([[0], np.cumsum(ends - starts + 1)])
        hashes = _roll(words, size)
        n = len(hashes)
        found.setdefault(size, []).append((hashes, heads[:n], heads[size : size + n] - 1, np.full(n, number)))
        base += len(parts[-1]) + 1
    out = {}
    for size, rows in found.items():
        keys, head, tail, number = (np.concatenate(x) for x in zip(*rows, strict=True))
        order = np.argsort(keys, kind="stable")
        bitmap = np.zeros(1 << _BITS, bool)
        bitmap[(keys >> np.uint64(64 - _BITS)).astype(np.int64)] = True
        out[size] = (bitmap, keys[order], head[order].astype(np.int32), tail[order].astype(np.int32), number[order].astype(np.int32))
    return {"text": b" ".join(parts), "names": [name for name, _ in items], "sizes": out}


def _scanner(shared, place: int | None):
    """Per text: doc_id, n_words, the hit spans (bytes and words) and the items found."""

    @returning
    def scan(batches):
        index, hasher = shared.value, WordHasher(alnum_table())
        whole, names = index["text"], index["names"]
        for batch in batches:
            offs, raw = string_bytes(column_of(batch, place))
            for i, j in row_slices(offs):
                starts, ends, words, first = hasher(offs[i : j + 1], raw)
                clean = None
                covered: dict[int, list[tuple[int, int]]] = {}
                items: dict[int, set[str]] = {}
                for size, (bitmap, keys, heads, tails, numbers) in index["sizes"].items():
                    rolled = _roll(words, size)
                    at = np.flatnonzero(bitmap[(rolled >> np.uint64(64 - _BITS)).astype(np.int64)])
                    where = np.minimum(np.searchsorted(keys, rolled[at]), len(keys) - 1)
                    same = keys[where] == rolled[at]
                    at, where = at[same], where[same]
                    doc = np.searchsorted(first, at, "right") - 1
                    inside = at + size <= first[doc + 1]
                    for p, w, d in zip(at[inside], where[inside], doc[inside], strict=True):
                        if clean is None:
                            clean = hasher.table[raw[offs[i] : offs[j]]].tobytes()
                        text = b" ".join(clean[a:b] for a, b in zip(starts[p : p + size], ends[p : p + size], strict=True))
                        last = int(np.searchsorted(keys, keys[w], "right"))
                        if own := [k for k in range(int(w), last) if whole[heads[k] : tails[k]] == text]:
                            covered.setdefault(int(d), []).append((int(p), int(p) + size))
                            items.setdefault(int(d), set()).update(x for k in own if (x := names[numbers[k]]) is not None)
                spans = []
                for d in range(j - i):
                    merged: list[list[int]] = []
                    for a, b in sorted(covered.get(d, ())):
                        if merged and a <= merged[-1][1]:
                            merged[-1][1] = max(merged[-1][1], b)
                        else:
                            merged.append([a, b])
                    base = int(offs[i + d] - offs[i])
                    spans.append([{"word": a - int(first[d]), "words": b - a, "start": int(starts[a]) - base, "end": int(ends[b - 1]) - base} for a, b in merged])
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(i, j - i), pa.array(np.diff(first)), pa.array(spans, _SPANS), pa.array([sorted(items.get(d, ())) for d in range(j - i)], pa.list_(pa.string()))],
                    ["doc_id", "n_words", "spans", "items"],
                )

    return scan


_SPANS = pa.list_(pa.struct([(k, pa.int64()) for k in ("word", "words", "start", "end")]))
_SCHEMA = "n_words long, spans array<struct<word:long,words:long,start:long,end:long>>, items array<string>"


def _blocks(benchmark: DataFrame, block_bytes: int) -> list[DataFrame]:
    """The items in blocks whose text is small enough to broadcast."""
    total = benchmark.agg(F.sum(F.octet_length("text") + 64)).first()[0] or 0
    n = int(total) * 2 // block_bytes + 1
    return [benchmark if n == 1 else benchmark.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == k) for k in range(n)]


def _merge(parts):
    """The spans of all blocks, in order, those that touch made one."""

    def step(done, s):
        last = F.element_at(done, -1)
        end = F.greatest(last["word"] + last["words"], s["word"] + s["words"])
        grown = F.struct(last["word"].alias("word"), (end - last["word"]).alias("words"), last["start"].alias("start"), F.greatest(last["end"], s["end"]).alias("end"))
        touch = (F.size(done) > 0) & (s["word"] <= last["word"] + last["words"])
        return F.when(touch, F.array_append(F.slice(done, 1, F.greatest(F.size(done) - 1, F.lit(0))), grown)).otherwise(F.array_append(done, s))

    spans = F.array_sort(F.flatten(parts))
    return F.aggregate(spans, F.slice(spans, 1, 0), step)


def contamination(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 10, block_bytes: int = BLOCK_BYTES, place: int | None = None) -> DataFrame:
    """One row for each row of `docs`: doc_id, n_words, spans and items.

    With `place` the id is a struct and the text its field of that number.

    Words are runs of letters and digits of ASCII (A-Z lower-cased) and of all other non-ASCII characters.
    A window is `width` consecutive words of an item; an item of fewer words, but not none, is one window.
    spans are the merged places in the text that windows cover, in words and in bytes of UTF-8; items are
    the ids, as text, whose windows occur.  Null, empty and wordless texts or items hit nothing; repeated items all
    report; items of null id cover text but are not in items; an empty benchmark leaves every text clean; other columns are ignored.

    The items' windows are broadcast in blocks of bounded size; with several blocks each reads the texts
    once and the spans of a text are merged afterwards.
    """
    source = docs.select(F.col(id_col).alias("doc_id"), *([F.col(text_col).alias("text")] if place is None else []))
    wanted = benchmark.select(F.col("item_id").cast("string").alias("item_id"), F.col("text").alias("text"))
    blocks, context = _blocks(wanted, block_bytes), docs.sparkSession.sparkContext
    found = None
    if len(blocks) > 1:
        text = F.col("text") if place is None else F.col(f"doc_id.c{place}")
        source = materialise(source.select(F.struct("doc_id", F.monotonically_increasing_id().alias("row")).alias("doc_id"), text.alias("text")))
    for block in blocks:
        rows = [(r.item_id, (r.text or "").encode()) for r in block.toLocalIterator()]
        kind = source.schema["doc_id"].dataType.simpleString()
        part = source.mapInArrow(_scanner(context.broadcast(_index(rows, width)), place if len(blocks) == 1 else None), f"doc_id {kind}, {_SCHEMA}")
        found = part if found is None else found.union(part)
    if len(blocks) == 1:
        return found
    merged = found.groupBy("doc_id").agg(F.max("n_words").alias("n_words"), F.collect_list("spans").alias("parts"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"))
    return merged.select(F.col("doc_id.doc_id").alias("doc_id"), "n_words", _merge(F.col("parts")).alias("spans"), "items")


def digest(found: DataFrame) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated."""
    hit = F.aggregate("spans", F.lit(0).cast("long"), lambda total, s: total + s["words"])
    names = F.array_join(F.array_sort("items"), ",")
    return found.select("doc_id", "n_words", hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.sha2(names, 256).alias("items_sha256"), (hit > 0).alias("contaminated"))


def _scanned(docs: DataFrame, benchmark: DataFrame, text_col: str, **options) -> DataFrame:
    """The columns doc_id (a struct of all of a row's columns, by number) and spans: rows keep their texts by them, so
    neither ids nor joins are needed."""
    return contamination(whole_rows(docs), benchmark, place=docs.columns.index(text_col), **options)


def remove_spans(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", **options) -> DataFrame:
    """`docs` with every hit span cut out of its text.  Rows are cut on their own: ids play no part."""
    found = _scanned(docs, benchmark, text_col, **options)
    text = F.col(f"doc_id.c{docs.columns.index(text_col)}")
    bytes_ = F.encode(text, "UTF-8")
    start = F.concat(F.array(F.lit(0).cast("long")), F.transform("spans", lambda s: s["end"]))
    end = F.concat(F.transform("spans", lambda s: s["start"]), F.array(F.octet_length(text).cast("long")))
    pieces = F.zip_with(start, end, lambda a, b: F.decode(F.substring(bytes_, (a + 1).cast("int"), (b - a).cast("int")), "UTF-8"))
    cut = F.when(F.size("spans") == 0, text).otherwise(F.array_join(pieces, ""))
    return found.select(*[cut.alias(f"c{k}") if c == text_col else F.col(f"doc_id.c{k}") for k, c in enumerate(docs.columns)]).toDF(*docs.columns)


def clean_documents(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", **options) -> DataFrame:
    """`docs` without the rows whose text holds a window of any item."""
    found = _scanned(docs, benchmark, text_col, **options).where(F.size("spans") == 0)
    return found.select("doc_id.*").toDF(*docs.columns)


def drop_contaminated(docs: DataFrame, found: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """`docs` without the ids that `found` has a span for; rows that share an id go together."""
    name = "__hit"
    while name.lower() in {c.lower() for c in docs.columns}:
        name += "_"
    bad = found.where(F.size("spans") > 0).select(F.col("doc_id").alias(name))
    return docs.join(bad, docs[id_col] == bad[name], "left_anti")
