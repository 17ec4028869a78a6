"""Packing of tokenised documents into sequences by first-fit decreasing over a tournament tree.

Documents are cut into full pieces and a rest.  Rests are dealt at random into groups of bounded size; in
each group they are taken by falling length and put into the first sequence with room, which a tournament
tree over the sequences' free room finds in logarithmic time.
"""

from __future__ import annotations

import base64
import zlib
from itertools import chain

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livejoin.llm.store import materialise, returning
from livejoin.llm.text import mix, row_slices, string_bytes

LENGTH = 2048
END_ID = 1
STEP_BYTES = 1 << 18
GROUP = 8192  # rests in a group, on average
_LETTER, _NUMBER, _SPACE, _OTHER = 1, 2, 3, 0
_PLAIN = 0x530  # Latin, Greek and Cyrillic: characters whose kinds every Unicode version agrees on
_CACHE_BITS = 21


def _kinds() -> np.ndarray:
    import regex

    kinds = np.zeros(_PLAIN, np.uint8)
    for kind, pattern in ((_LETTER, r"\p{L}"), (_NUMBER, r"\p{N}"), (_SPACE, r"\p{White_Space}")):
        for m in regex.finditer(pattern, "".join(map(chr, range(_PLAIN)))):
            kinds[m.start()] = kind
    return kinds


def word_starts(cp: np.ndarray, bounds: np.ndarray, kinds: np.ndarray) -> np.ndarray:
    """Where the byte-pair tokenizer's words start in a run of texts (code points cp, text i from bounds[i]).

    A word is a run of letters, of digits or of marks, with a single space before it if there is one; English
    endings after an apostrophe stand alone; the last character of white space before a word that is not a
    space stands alone.
    """
    n = len(cp)
    kind = kinds[cp]
    edge = np.zeros(n + 1, bool)
    edge[bounds] = True
    starts = np.ones(n, bool)
    starts[1:] = (kind[1:] != kind[:-1]) | edge[1:n]
    run_ends = np.ones(n, bool)
    run_ends[:-1] = starts[1:]
    after = np.zeros(n, bool)
    after[1:] = starts[1:] & (kind[1:] != _SPACE) & (kind[:-1] == _SPACE) & ~edge[1:n]
    at = np.flatnonzero(after)
    alone = starts & run_ends & (cp == 39)
    starts[at - 1] = True
    starts[at] = cp[at - 1] != 32
    quotes = np.flatnonzero(alone & starts)
    if len(quotes):
        ends = bounds[np.searchsorted(bounds, quotes, "right")]
        padded = np.concatenate([cp, np.zeros(3, cp.dtype)])
        one = np.where(quotes + 1 < ends, padded[quotes + 1], 0)
        two = np.where(quotes + 2 < ends, padded[quotes + 2], 0)
        short = np.isin(one, [ord(c) for c in "stmd"])
        long = np.zeros(len(quotes), bool)
        for a, b in ("re", "ve", "ll"):
            long |= (one == ord(a)) & (two == ord(b))
        for chosen, size in ((short, 2), (long & ~short, 3)):
            starts[quotes[chosen] + 1] = False
            cut = quotes[chosen] + size
            starts[cut[cut < ends[chosen]]] = True
    return np.flatnonzero(starts)


class FastTokens:
    """Token ids of texts, the same as the tokenizer file gives, with words looked up in a cache.

    Texts with characters beyond _PLAIN or with a special token's string go through the tokenizers library.
    """

    def __init__(self, path: str) -> None:
        from tokenizers import Tokenizer

        self.slow = Tokenizer.from_file(path)
        self.special = [t.content for t in self.slow.get_added_tokens_decoder().values()]
        self.single = self._byte_pairs(path)
        self.kinds = _kinds()
        self.code = mix(np.arange(1, _PLAIN + 1, dtype=np.uint64))
        self.slots = np.zeros(1 << _CACHE_BITS, np.uint64)
        self.places = np.zeros(1 << _CACHE_BITS, np.int64)
        self.known: dict[int, int] = {}
        self.flat = np.zeros(1 << 16, np.uint32)
        self.start, self.size, self.used = np.zeros(1 << 14, np.int64), np.zeros(1 << 14, np.int64), 0
        self.down = np.zeros(0, np.uint64)

    def _byte_pairs(self, path: str):
        """The ids of one word's bytes: tiktoken over the same vocabulary where its file lies beside, else the
        tokenizers library itself."""
        beside = path.removesuffix(".json") + ".tiktoken"
        try:
            import tiktoken

            with open(beside, "rb") as lines:
                ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        except (ImportError, OSError):
            return lambda word: self.slow.encode(word.decode(), add_special_tokens=False).ids
        return tiktoken.Encoding("words", pat_str=r"[\s\S]+", mergeable_ranks=ranks, special_tokens={})._core_bpe.encode_single_piece

    def _powers(self, n: int) -> None:
        if n > len(self.down):
            size, base = max(n, 1 << 20), 0x9E3779B97F4A7C15
            for name, factor in (("up", base), ("down", pow(base, -1, 2**64))):
                powers = np.full(size, factor, np.uint64)
                powers[0] = 1
                setattr(self, name, np.multiply.accumulate(powers))

    def _add(self, keys: list[int], words: list[bytes]) -> None:
        """Encodes new words and gives each its place."""
        lists = [self.single(w) for w in words]
        n, sizes = len(self.known), np.fromiter(map(len, lists), np.int64, len(lists))
        flat = np.fromiter(chain.from_iterable(lists), np.uint32, int(sizes.sum()))
        while n + len(words) > len(self.start):
            self.start, self.size = (np.concatenate([x, np.zeros_like(x)]) for x in (self.start, self.size))
        while self.used + len(flat) > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        self.flat[self.used : self.used + len(flat)] = flat
        self.start[n : n + len(words)] = self.used + np.cumsum(sizes) - sizes
        self.size[n : n + len(words)] = sizes
        self.used += len(flat)
        self.known.update(zip(keys, range(n, n + len(words)), strict=True))

    def _plain(self, cp: np.ndarray, bounds: np.ndarray, text: str) -> tuple[np.ndarray, np.ndarray]:
        """(ids, bounds) of plain texts, given as code points and as one string."""
        starts = word_starts(cp, bounds, self.kinds)
        ends = np.concatenate([starts[1:], [len(cp)]])
        self._powers(len(cp) + 1)
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(self.code[cp] * self.up[: len(cp)])])
        h = mix((sums[ends] - sums[starts]) * self.down[starts])
        slot = (h >> np.uint64(64 - _CACHE_BITS)).astype(np.int64)
        place = np.where(self.slots[slot] == h, self.places[slot], -1)
        missing = np.flatnonzero(place < 0)
        if len(missing):
            if len(self.known) > 1_500_000:  # a cache of bounded size
                self.known.clear()
                self.slots[:], self.used = 0, 0
                return self._plain(cp, bounds, text)
            order = missing[np.argsort(h[missing], kind="stable")]
            head = np.concatenate([[True], h[order[1:]] != h[order[:-1]]])
            one_each = order[head]
            keys = h[one_each].tolist()
            new = [k for k, key in enumerate(keys) if key not in self.known]
            if new:
                words = one_each[new]
                cuts = zip(starts[words].tolist(), ends[words].tolist(), strict=True)
                self._add([keys[k] for k in new], [text[a:b].encode() for a, b in cuts])
            found = np.fromiter(map(self.known.__getitem__, keys), np.int64, len(keys))
            place[order] = found[np.cumsum(head) - 1]
            self.slots[slot[order]], self.places[slot[order]] = h[order], place[order]
        sizes = self.size[place]
        total = np.concatenate([[0], np.cumsum(sizes)])
        ids = self.flat[np.repeat(self.start[place] - total[:-1], sizes) + np.arange(total[-1])]
        return ids, total[np.searchsorted(starts, bounds)]

    def __call__(self, texts: list[str]) -> list[np.ndarray]:
        whole = "".join(texts)
        cp = np.frombuffer(whole.encode("utf-32-le", "surrogatepass"), np.uint32)
        bounds = np.concatenate([[0], np.cumsum(np.fromiter(map(len, texts), np.int64, len(texts)))])
        if not len(cp):
            return [np.zeros(0, np.uint32)] * len(texts)
        odd = np.flatnonzero(cp >= _PLAIN)
        rare = set((np.searchsorted(bounds, odd, "right") - 1).tolist())
        if any(s in whole for s in self.special):
            rare |= {k for k, text in enumerate(texts) if any(s in text for s in self.special)}
        if rare:
            plain = [k for k in range(len(texts)) if k not in rare]
            out: list = [None] * len(texts)
            for k, ids in zip(plain, self([texts[k] for k in plain]) if plain else [], strict=True):
                out[k] = ids
            for k in rare:
                out[k] = np.array(self.slow.encode(texts[k], add_special_tokens=False).ids, np.uint32)
            return out
        ids, at = self._plain(cp, bounds, whole)
        return [ids[a:b] for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]


_NAMES = ["doc_id", "start", "length", "ids_crc32", "doc_tokens"]


def _cutter(path: str, length: int, with_ids: bool):
    @returning
    def cut(batches):
        tokens = FastTokens(path)
        for batch in batches:
            offs, raw = string_bytes(batch.column(1))
            for i, j in row_slices(offs, STEP_BYTES):
                texts = [raw[a:b].tobytes().decode() for a, b in zip(offs[i:j], offs[i + 1 : j + 1], strict=True)]
                rows, pieces = [], []
                for k, ids in enumerate(tokens(texts)):
                    ids = np.append(ids.astype("<u4"), np.array([END_ID], "<u4"))
                    for start in range(0, len(ids), length):
                        piece = ids[start : start + length]
                        rows.append((i + k, start, len(piece), zlib.crc32(piece.tobytes()), len(ids)))
                        pieces.append(piece)
                at, *rest = (np.array(c, np.int64) for c in zip(*rows, strict=True))
                columns = [batch.column(0).take(pa.array(at)), *map(pa.array, rest)]
                yield pa.RecordBatch.from_arrays(columns + [pa.array([p.astype(np.int64) for p in pieces], pa.list_(pa.int64()))] * with_ids, _NAMES + ["ids"] * with_ids)

    return cut


def token_pieces(docs: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, with_ids: bool = False) -> DataFrame:
    """Pieces of at most `length` tokens of each text's ids and the end id: doc_id, start, length, ids_crc32,
    doc_tokens, and with `with_ids` the ids.  Null texts count as empty: they have the end id only."""
    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return source.mapInArrow(_cutter(tokenizer, length, with_ids), "doc_id long, start long, length long, ids_crc32 long, doc_tokens long" + ", ids array<long>" * with_ids)


def first_fit_decreasing(sizes: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """(bin, offset) of each item: by falling size (ties: by place), into the first bin with room."""
    order = np.argsort(-sizes, kind="stable")
    leaves = 1 << max(0, (len(sizes) - 1).bit_length())
    room = [capacity] * (2 * leaves)  # node k has the larger room of nodes 2k and 2k + 1; leaf b is leaves + b
    bins, offsets = np.zeros(len(sizes), np.int64), np.zeros(len(sizes), np.int64)
    for i in order.tolist():
        size, k = int(sizes[i]), 1
        while k < leaves:
            k *= 2
            if room[k] < size:
                k += 1
        bins[i], offsets[i] = k - leaves, capacity - room[k]
        room[k] -= size
        while k > 1:
            k //= 2
            room[k] = max(room[2 * k], room[2 * k + 1])
    return bins, offsets


def _packer(length: int):
    def pack(group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values(["length", "row"], ascending=[False, True], kind="stable")
        bins, offsets = first_fit_decreasing(group["length"].to_numpy(), length)
        group["sequence_id"] = group["grp"].to_numpy() * (1 << 24) + bins
        group["offset"] = offsets
        return group.drop(columns=["grp", "row"])

    return pack


def pack_documents(docs: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, group: int = GROUP, with_ids: bool = False) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset (and ids).

    Every document is cut into full pieces and a rest; each piece lies in one sequence of at most `length`
    tokens, without gaps from 0.  Repeated rows and null ids are each packed; equal lengths are taken in the
    order of the rows; other columns are ignored; an empty table gives no rows.
    """
    pieces = token_pieces(docs, tokenizer, id_col, text_col, length, with_ids).withColumn("row", F.monotonically_increasing_id())
    pieces = materialise(pieces)
    groups = max(1, -(-pieces.count() // group))
    dealt = pieces.withColumn("grp", F.pmod(F.xxhash64("row"), F.lit(groups)))
    fields = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long" + ", ids array<long>" * with_ids + ", sequence_id long, offset long"
    return dealt.groupBy("grp").applyInPandas(_packer(length), fields)


def padding(packed: DataFrame, length: int = LENGTH) -> DataFrame:
    """One row: sequences, tokens, and the share of padding when each sequence is padded to `length`, or to the
    next power of two."""
    used = packed.groupBy("sequence_id").agg(F.sum("length").alias("used"))
    short = F.pow(F.lit(2.0), F.ceil(F.log2("used")))
    return used.agg(
        F.count(F.lit(1)).alias("sequences"), F.sum("used").alias("tokens"),
        (1 - F.sum("used") / (F.count(F.lit(1)) * length)).alias("padding"), (1 - F.sum("used") / F.sum(F.least(short, F.lit(float(length))))).alias("padding_power_of_two"),
    )
