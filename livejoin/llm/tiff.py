"""TIFF files as media columns: one row per page, decoded from strips or tiles."""

from __future__ import annotations

import hashlib
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Tags and codes of the file format.
WIDTH, HEIGHT, BITS, COMPRESSION, PHOTOMETRIC, FILL_ORDER = 256, 257, 258, 259, 262, 266
STRIP_OFFSETS, SAMPLES, ROWS_PER_STRIP, STRIP_COUNTS, PLANAR = 273, 277, 278, 279, 284
PREDICTOR, TILE_WIDTH, TILE_HEIGHT, TILE_OFFSETS, TILE_COUNTS = 317, 322, 323, 324, 325
NONE, LZW, DEFLATE, DEFLATE_OLD, PACKBITS = 1, 5, 8, 32946, 32773
_SIZES = {1: 1, 2: 1, 3: 2, 4: 4, 5: 8, 6: 1, 7: 1, 8: 2, 9: 4, 10: 8, 11: 4, 12: 8}
_CODES = {1: "B", 3: "H", 4: "I", 6: "b", 8: "h", 9: "i"}


class TiffError(ValueError):
    """A file that breaks the format, or uses a part of it that is not supported."""


def packbits_decode(data: bytes, size: int) -> bytes:
    out, i = bytearray(), 0
    while i < len(data) and len(out) < size:
        n = data[i]
        if n < 128:
            out += data[i + 1 : i + 2 + n]
            i += n + 2
        elif n > 128:
            out += data[i + 1 : i + 2] * (257 - n)
            i += 2
        else:
            i += 1
    return bytes(out)


def packbits_encode(data: bytes) -> bytes:
    out, i, n = bytearray(), 0, len(data)
    while i < n:
        run = 1
        while i + run < n and run < 128 and data[i + run] == data[i]:
            run += 1
        if run >= 3:
            out += bytes([257 - run, data[i]])
            i += run
            continue
        j = i + run
        while j < n and j - i < 128 and not (j + 2 < n and data[j] == data[j + 1] == data[j + 2]):
            j += 1
        j = min(j, i + 128)
        out += bytes([j - i - 1]) + data[i:j]
        i = j
    return bytes(out)


def lzw_decode(data: bytes, size: int) -> bytes:
    """Codes of 9 to 12 bits, most significant bit first; a wider code starts one code early."""
    fresh = [bytes([k]) for k in range(256)] + [b"", b""]
    table, out, last = list(fresh), bytearray(), None
    have, acc, width = 0, 0, 9
    for byte in data:
        acc, have = (acc << 8 | byte) & 0xFFFFFFFF, have + 8
        if have < width:
            continue
        have -= width
        code = acc >> have & ((1 << width) - 1)
        if code == 256:
            table, width, last = list(fresh), 9, None
            continue
        if code == 257 or len(out) >= size:
            break
        if last is None:
            if code > 255:
                raise TiffError("LZW stream starts with an unknown code")
            piece = table[code]
        else:
            if code > len(table):
                raise TiffError("LZW code beyond the table")
            piece = table[code] if code < len(table) else last + last[:1]
            table.append(last + piece[:1])
        out += piece
        last = piece
        if len(table) + 1 >= 1 << width and width < 12:
            width += 1
    return bytes(out)


def lzw_encode(data: bytes) -> bytes:
    acc, have, out = 0, 0, bytearray()

    def put(code: int, width: int) -> None:
        nonlocal acc, have
        acc, have = acc << width | code, have + width
        while have >= 8:
            have -= 8
            out.append(acc >> have & 255)
        acc &= (1 << have) - 1

    fresh = {bytes([k]): k for k in range(256)}
    table, width, size, word = dict(fresh), 9, 258, b""
    put(256, 9)
    for k in range(len(data)):
        longer = word + data[k : k + 1]
        if longer in table:
            word = longer
            continue
        put(table[word], width)
        table[longer] = size
        size += 1
        word = data[k : k + 1]
        if size >= 1 << width and width < 12:
            width += 1
        if size >= 4094:
            put(table[word], width)
            put(256, width)
            table, width, size, word = dict(fresh), 9, 258, b""
    if word:
        put(table[word], width)
        size += 1
        if size >= 1 << width and width < 12:
            width += 1
    put(257, width)
    if have:
        out.append(acc << (8 - have) & 255)
    return bytes(out)


def _unpack(code: int, data: bytes, size: int) -> bytes:
    if code == NONE:
        return data
    if code in (DEFLATE, DEFLATE_OLD):
        try:
            return zlib.decompress(data)
        except zlib.error as e:
            raise TiffError(str(e)) from e
    if code == LZW:
        return lzw_decode(data, size)
    if code == PACKBITS:
        return packbits_decode(data, size)
    raise TiffError(f"compression {code}")


def _pack(code: int, data: bytes, level: int) -> bytes:
    if code == DEFLATE:
        return zlib.compress(data, level)
    return {NONE: lambda x: x, LZW: lzw_encode, PACKBITS: packbits_encode}[code](data)


def _directory(data: bytes, at: int, order: str) -> tuple[dict[int, tuple], int]:
    if at + 2 > len(data):
        raise TiffError("directory beyond the end")
    (n,) = struct.unpack_from(order + "H", data, at)
    if at + 6 + 12 * n > len(data):
        raise TiffError("directory beyond the end")
    tags = {}
    for k in range(n):
        tag, kind, count = struct.unpack_from(order + "HHI", data, at + 2 + 12 * k)
        size = _SIZES.get(kind, 0) * count
        if kind not in _CODES:
            continue
        place = at + 10 + 12 * k if size <= 4 else struct.unpack_from(order + "I", data, at + 10 + 12 * k)[0]
        if place + size > len(data):
            raise TiffError("value beyond the end")
        tags[tag] = struct.unpack_from(f"{order}{count}{_CODES[kind]}", data, place)
    return tags, struct.unpack_from(order + "I", data, at + 2 + 12 * n)[0]


def walk(data: bytes):
    """(number, page or the fault that kept it from being decoded) of each directory of the chain."""
    if len(data) < 8 or data[:2] not in (b"II", b"MM"):
        raise TiffError("no TIFF header")
    order = "<" if data[:2] == b"II" else ">"
    magic, at = struct.unpack_from(order + "HI", data, 2)
    if magic != 42:
        raise TiffError("no TIFF header")
    seen = set()
    while at:
        if at in seen:
            raise TiffError("directories form a ring")
        seen.add(at)
        tags, at = _directory(data, at, order)
        try:
            yield len(seen) - 1, _page(data, tags, order)
        except (TiffError, struct.error, ValueError) as e:
            yield len(seen) - 1, TiffError(str(e))


def pages(data: bytes):
    """(width, height, samples, compression, predictor, pixels, bits) of each page, in the order of the chain of
    directories; pixels is an array of height x width x samples, of 8 bits or, where bits is 16, of 16."""
    for _, page in walk(data):
        if isinstance(page, TiffError):
            raise page
        yield page


def _values(block: bytes, rows: int, wide: int, samples: int, bits: int, order: str, predictor: int) -> np.ndarray:
    """The samples of an unpacked strip or tile; rows begin at whole bytes."""
    line = (wide * samples * bits + 7) // 8
    if len(block) < rows * line:
        raise TiffError("a strip or tile is too short")
    if bits == 16:
        values = np.frombuffer(block, order + "u2", rows * wide * samples).astype(np.uint16)
    else:
        values = np.frombuffer(block, np.uint8, rows * line).reshape(rows, line)
        if bits < 8:
            parts = np.unpackbits(values, axis=1).reshape(rows, -1, bits)
            values = (parts << np.arange(bits - 1, -1, -1, dtype=np.uint8)).sum(axis=2, dtype=np.uint8)[:, : wide * samples]
    values = values.reshape(rows, wide, samples)
    return np.cumsum(values, axis=1, dtype=values.dtype) if predictor == 2 else values


def _page(data: bytes, tags: dict[int, tuple], order: str):
    try:
        width, height = tags[WIDTH][0], tags[HEIGHT][0]
        samples, code, predictor = tags.get(SAMPLES, (1,))[0], tags.get(COMPRESSION, (1,))[0], tags.get(PREDICTOR, (1,))[0]
        depths, planes = set(tags.get(BITS, (1,))), samples if tags.get(PLANAR, (1,))[0] == 2 else 1
        bits = depths.pop()
        if depths or bits not in (1, 2, 4, 8, 16) or predictor not in (1, 2) or predictor == 2 and bits < 8 or tags.get(FILL_ORDER, (1,))[0] != 1:
            raise TiffError("only samples of one depth of 1, 2, 4, 8 or 16 bits, horizontal differences of whole bytes, and bits from the top")
        tiled = TILE_OFFSETS in tags
        wide = tags[TILE_WIDTH][0] if tiled else width
        high = tags[TILE_HEIGHT][0] if tiled else min(tags.get(ROWS_PER_STRIP, (height,))[0], height)
        offsets, counts = tags[TILE_OFFSETS if tiled else STRIP_OFFSETS], tags[TILE_COUNTS if tiled else STRIP_COUNTS]
    except KeyError as e:
        raise TiffError(f"tag {e} is missing") from e
    across, down = -(-width // max(wide, 1)), -(-height // max(high, 1))
    if len(offsets) != len(counts) or len(offsets) < across * down * planes:
        raise TiffError("too few strips or tiles")
    out = np.zeros((height, width, samples), np.uint16 if bits == 16 else np.uint8)
    each = samples // planes
    for k in range(across * down * planes):
        plane, place = divmod(k, across * down)
        top, leftmost = place // across * high, place % across * wide
        rows = high if tiled else min(high, height - top)
        block = _unpack(code, data[offsets[k] : offsets[k] + counts[k]], rows * ((wide * each * bits + 7) // 8))
        part = _values(block, rows, wide, each, bits, order, predictor)[: height - top, : width - leftmost]
        out[top : top + part.shape[0], leftmost : leftmost + part.shape[1], plane * each : plane * each + each] = part
    return width, height, samples, code, predictor, out, bits


def _bytes(block: np.ndarray, bits: int, order: str) -> bytes:
    if bits == 16:
        return block.astype(order + "u2").tobytes()
    if bits == 8:
        return np.ascontiguousarray(block, np.uint8).tobytes()
    parts = (block.reshape(len(block), -1, 1).astype(np.uint8) >> np.arange(bits - 1, -1, -1, dtype=np.uint8)) & 1
    return np.packbits(parts.reshape(len(block), -1), axis=1).tobytes()


def encode(images: list[np.ndarray], code: int = DEFLATE, predictor: int = 1, rows_per_strip: int = 64, tile: int | None = None, order: str = "<", level: int = 1, bits: int = 8, planar: bool = False) -> bytes:
    """A TIFF of images (height x width x samples), in strips or in square tiles, with samples of `bits` together or,
    if `planar`, one plane after the other."""
    out = bytearray((b"II" if order == "<" else b"MM") + struct.pack(order + "HI", 42, 0))
    link = 4
    for image in images:
        height, width, samples = image.shape
        step_y, step_x = (tile, tile) if tile else (rows_per_strip, width)
        offsets, counts = [], []
        for layer in [image[:, :, k : k + 1] for k in range(samples)] if planar else [image]:
            for top in range(0, height, step_y):
                for leftmost in range(0, width, step_x):
                    block = layer[top : top + step_y, leftmost : leftmost + step_x]
                    if tile:
                        block = np.pad(block, ((0, tile - block.shape[0]), (0, tile - block.shape[1]), (0, 0)))
                    if predictor == 2:
                        block = np.diff(block, axis=1, prepend=np.zeros_like(block[:, :1]))
                    packed = _pack(code, _bytes(block, bits, order), level)
                    offsets.append(len(out))
                    counts.append(len(packed))
                    out += packed
        entries = [(WIDTH, 4, [width]), (HEIGHT, 4, [height]), (BITS, 3, [bits] * samples), (COMPRESSION, 3, [code]), (PHOTOMETRIC, 3, [1 if samples < 3 else 2]), (SAMPLES, 3, [samples]), (PREDICTOR, 3, [predictor]), *([(PLANAR, 3, [2])] if planar else [])]
        entries += [(TILE_WIDTH, 4, [tile]), (TILE_HEIGHT, 4, [tile]), (TILE_OFFSETS, 4, offsets), (TILE_COUNTS, 4, counts)] if tile else [(ROWS_PER_STRIP, 4, [rows_per_strip]), (STRIP_OFFSETS, 4, offsets), (STRIP_COUNTS, 4, counts)]
        body = bytearray()
        out += b"\0" * (len(out) % 2)
        here = len(out)
        after = here + 2 + 12 * len(entries) + 4
        struct.pack_into(order + "I", out, link, here)
        out += struct.pack(order + "H", len(entries))
        for tag, kind, values in sorted(entries):
            packed = struct.pack(f"{order}{len(values)}{_CODES[kind]}", *values)
            out += struct.pack(order + "HHI", tag, kind, len(values))
            if len(packed) <= 4:
                out += packed.ljust(4, b"\0")
            else:
                out += struct.pack(order + "I", after + len(body))
                body += packed
        link = len(out)
        out += b"\0\0\0\0" + body
    return bytes(out)


def _rows_of(batches):
    fields = list(_PAGE)

    def row(batch, k: int, *values) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([batch.column(0).slice(k, 1), *(pa.array([v], f.type) for v, f in zip(values, fields[1:], strict=True))], [f.name for f in fields])

    for batch in batches:
        for k in range(len(batch)):
            data = batch.column(1)[k].as_py()
            try:
                if data is None:
                    raise TiffError("null")
                for n, page in walk(data):
                    if isinstance(page, TiffError):
                        yield row(batch, k, n, *[None] * 7, str(page))
                    else:
                        width, height, samples, code, predictor, pixels, bits = page
                        yield row(batch, k, n, width, height, samples, code, predictor, bits, pixels.astype(pixels.dtype.newbyteorder("<")).tobytes(), None)
            except (TiffError, struct.error) as e:
                yield row(batch, k, -1, *[None] * 7, str(e))


_PAGE = pa.schema([("id", pa.int64()), *((n, pa.int64()) for n in ("page", "width", "height", "samples", "compression", "predictor", "bits")), ("pixels", pa.binary()), ("error", pa.string())])


def decode_pages(media: DataFrame, id_col: str, data_col: str) -> DataFrame:
    """One row per page of each file: id, page, width, height, samples, compression, predictor, bits, pixels, error.

    pixels has a byte for each sample, or two with the low one first where bits is 16.  A page that cannot be decoded
    gives its number and the reason in error, and the chain goes on; a null file, or one whose chain is broken, gives a
    row with page -1 after the pages before the fault.  Repeated rows are each decoded; other columns are ignored.
    Fill orders from the bottom, floating point and compressions other than none, PackBits, LZW and deflate are faults.
    """
    return media.select(F.col(id_col).cast("long").alias("id"), F.col(data_col)).mapInArrow(
        _rows_of, "id long, page long, width long, height long, samples long, compression long, predictor long, bits long, pixels binary, error string"
    )


PAGE_WIDTH, PAGE_ROWS = 192, 256


def text_media(text: bytes) -> bytes:
    """The text's bytes, padded with spaces to a positive multiple of 192, as a TIFF of gray pages."""
    size = max(1, -(-len(text) // PAGE_WIDTH)) * PAGE_WIDTH
    rows = np.frombuffer(text.ljust(size), np.uint8).reshape(-1, PAGE_WIDTH, 1)
    images = [rows[k : k + PAGE_ROWS] for k in range(0, len(rows), PAGE_ROWS)]
    return encode(images, predictor=2)


def _media_rows(batches):
    for batch in batches:
        for start in range(0, len(batch), 64):
            part = batch.slice(start, 64)
            texts = [(x.as_py() or "").encode() for x in part.column(1)]
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(t) for t in texts], pa.int64()), pa.array([text_media(t) for t in texts], pa.binary())], ["doc_id", "n_bytes", "media"])


def store_texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each row of `docs`: doc_id, n_bytes and media, the text stored as a TIFF; null counts as empty."""
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(_media_rows, "doc_id long, n_bytes long, media binary")


def _features(batches):
    for batch in batches:
        out = []
        for data in batch.column(2):
            media = data.as_py()
            read, digest, size, tail, counts, shape = 0, hashlib.sha256(), 0, b"", np.zeros(256, np.int64), []
            for width, height, _, code, predictor, pixels, _ in pages(media):
                raw = pixels.tobytes()
                digest.update(raw)
                size, tail, read = size + len(raw), (tail + raw)[-16:], read + 1
                counts += np.bincount(pixels.reshape(-1), minlength=256)
                shape = [width, height, code, predictor]
            p = counts[counts > 0] / max(size, 1)
            mean = float((counts * np.arange(256)).sum()) / max(size, 1)
            feature = f"pages={read};last={'x'.join(map(str, shape[:2]))};codec={shape[2]}/{shape[3]};mean={mean:.3f};entropy={-(p * np.log2(p)).sum() + 0.0:.4f}"
            out.append((size, digest.hexdigest(), zlib.crc32(tail), len(media), hashlib.sha256(media).hexdigest(), feature))
        columns = list(zip(*out, strict=True)) or [()] * 6
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], _FEATURES)


_FEATURES = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]


def digest(media: DataFrame) -> DataFrame:
    """Reads the pages of stored texts back: payload size and digests, the stored form's, and a feature."""
    return media.select("doc_id", "n_bytes", "media").mapInArrow(_features, "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")
