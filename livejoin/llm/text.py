"""Vectorised word splitting and hashing over the raw bytes of an Arrow string column."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

SLICE_BYTES = 1 << 20  # bytes of text that one vectorised step works on; one longer text is a step of its own
SLICE_ROWS = 4000
_BASE = 0x9E3779B97F4A7C15 | 1


def lower_ascii() -> np.ndarray:
    table = np.arange(256, dtype=np.uint8)
    table[65:91] += 32
    return table


def space_table() -> np.ndarray:
    """Lower-cases A-Z; 0 marks the separators: space and tab to carriage return.  Byte 0 itself, a
    word byte, maps to 255, which UTF-8 never uses."""
    table = lower_ascii()
    table[0] = 255
    table[[32, *range(9, 14)]] = 0
    return table


def alnum_table() -> np.ndarray:
    """Lower-cases A-Z; keeps digits, letters and every byte of a non-ASCII character; 0 elsewhere."""
    table = lower_ascii()
    keep = np.zeros(256, bool)
    keep[48:58] = keep[97:123] = keep[65:91] = keep[128:] = True
    table[~keep] = 0
    return table


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def string_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(offsets, bytes) of a string or binary column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type):
        kind, width = pa.large_binary(), np.int64
    else:
        kind, width = pa.binary(), np.int32
    column = column.cast(kind)
    if column.null_count:
        column = column.fill_null(b"")
    n = len(column)
    if n == 0:
        return np.zeros(1, np.int64), np.zeros(0, np.uint8)
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, width)[column.offset : column.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return offs, raw


def column_of(batch: pa.RecordBatch, place: int | None) -> pa.Array:
    """A batch's second column, or field `place` of the first, which then holds whole rows."""
    return batch.column(1) if place is None else batch.column(0).field(place)


def whole_rows(docs):
    """`docs` as one column doc_id, a struct of all of a row's columns by number."""
    from pyspark.sql import functions as F

    return docs.select(F.struct(*[F.col(f"`{c}`").alias(f"c{k}") for k, c in enumerate(docs.columns)]).alias("doc_id"))


def row_slices(offs: np.ndarray, limit: int = SLICE_BYTES, rows: int = SLICE_ROWS):
    """Row ranges (i, j) of at most `limit` bytes and `rows` rows, or of one longer row."""
    i, n = 0, len(offs) - 1
    while i < n:
        j = int(np.searchsorted(offs, offs[i] + limit, "right")) - 1
        j = min(max(j, i + 1), i + rows, n)
        yield i, j
        i = j


def distinct(x: np.ndarray) -> np.ndarray:
    """The different values of x in ascending order."""
    x = np.sort(x)
    return x[np.concatenate([[True], x[1:] != x[:-1]])] if len(x) else x


class WordHasher:
    """Splits a run of texts into words and gives each a 64-bit hash that depends on its bytes only."""

    def __init__(self, table: np.ndarray) -> None:
        self.table = table
        random = np.random.default_rng(20240611)
        self.code = random.integers(0, 2**63, 256, dtype=np.int64).astype(np.uint64) * np.uint64(2) + np.uint64(1)
        self._grow(SLICE_BYTES + 1)

    def _grow(self, n: int) -> None:
        for name, base in (("up", _BASE), ("down", pow(_BASE, -1, 2**64))):
            powers = np.full(n, base, np.uint64)
            powers[0] = 1
            setattr(self, name, np.multiply.accumulate(powers))

    def __call__(self, offs: np.ndarray, raw: np.ndarray):
        """(starts, ends, hashes, first) of the words of the texts raw[offs[i]:offs[i+1]]; starts and ends
        count from offs[0], and the words of text i are those from first[i] to first[i + 1]."""
        b = self.table[raw[offs[0] : offs[-1]]]
        n = len(b)
        if n >= len(self.up):
            self._grow(n + 1)
        edge = np.zeros(n + 1, bool)
        at = offs - offs[0]
        edge[at] = True
        on = b != 0
        head, tail = on.copy(), on.copy()
        head[1:] &= ~on[:-1] | edge[1:n]
        tail[:-1] &= ~on[1:] | edge[1:n]
        starts, ends = np.flatnonzero(head), np.flatnonzero(tail) + 1
        sums = np.zeros(n + 1, np.uint64)
        np.cumsum(self.code[b] * self.up[:n], out=sums[1:])
        hashes = mix((sums[ends] - sums[starts]) * self.down[starts])
        self._last = sums, starts, ends
        return starts, ends, hashes, np.searchsorted(starts, at)

    def prefixes(self, size: int) -> np.ndarray:
        """Hashes of the first `size` bytes of the words of the last call; 0 for words that are no longer."""
        sums, starts, ends = self._last
        cut = np.minimum(starts + size, ends)
        h = mix((sums[cut] - sums[starts]) * self.down[starts] + np.uint64(size))
        return np.where(ends - starts > size, h, np.uint64(0))

    def suffixes(self, size: int) -> np.ndarray:
        """Hashes of the last `size` bytes of the words of the last call; 0 for words that are no longer."""
        sums, starts, ends = self._last
        cut = np.maximum(ends - size, starts)
        h = mix((sums[ends] - sums[cut]) * self.down[cut] + np.uint64(1000 + size))
        return np.where(ends - starts > size, h, np.uint64(0))

    def lengths(self) -> np.ndarray:
        """Bytes of the words of the last call."""
        _, starts, ends = self._last
        return ends - starts
