"""TIFF media columns: write and read multi-page grey images of 8-bit samples.

The reader takes either byte order, walks the image directories (a loop is a fault), decodes
strips or tiles that are stored plain, as PackBits, LZW or deflate, undoes the horizontal
predictor and gives one row per page. A faulty page becomes a row with ``error`` and no samples.

Defined results: null bytes give one row with an error; an empty payload is not a TIFF; a page
without rows has no samples; repeated rows read alike; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import math
import struct
import zlib
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from ..common import bounded_batches, materialise
from .arrowio import append_columns

#: Fixed: compression numbers and tags of the format.
PLAIN, LZW, DEFLATE, DEFLATE_OLD, PACKBITS = 1, 5, 8, 32946, 32773
TAGS = {"width": 256, "height": 257, "bits": 258, "compression": 259, "photometric": 262, "strip_offsets": 273, "samples": 277, "rows_per_strip": 278, "strip_sizes": 279, "planar": 284, "predictor": 317, "tile_width": 322, "tile_height": 323, "tile_offsets": 324, "tile_sizes": 325}
SIZES = {1: 1, 2: 1, 3: 2, 4: 4, 6: 1, 7: 1, 8: 2, 9: 4}
FORMATS = {1: "B", 3: "H", 4: "I", 6: "b", 8: "h", 9: "i"}

WIDTH, PAGE_ROWS, STRIP_ROWS, PAD = 576, 1024, 128, 255


def pack_bits(raw: bytes) -> bytes:
    out, i, n = bytearray(), 0, len(raw)
    while i < n:
        j = i + 1
        while j < n and j - i < 128 and raw[j] == raw[i]:
            j += 1
        if j - i > 1:
            out += bytes((257 - (j - i), raw[i]))
        else:
            while j < n and j - i < 128 and (j + 1 >= n or raw[j] != raw[j + 1]):
                j += 1
            out += bytes((j - i - 1,)) + raw[i:j]
        i = j
    return bytes(out)


def unpack_bits(raw: bytes) -> bytes:
    out, i, n = [], 0, len(raw)
    while i < n:
        k = raw[i]
        if k < 128:
            if i + 2 + k > n:
                raise ValueError("PackBits run beyond its data")
            out.append(raw[i + 1 : i + 2 + k])
            i += 2 + k
        elif k > 128:
            out.append(raw[i + 1 : i + 2] * (257 - k))
            i += 2
        else:
            i += 1
    return b"".join(out)


def lzw_encode(raw: bytes) -> bytes:
    """Codes of 9 to 12 bits, high bits first; the width grows one code early, as the format wants."""
    table, bits, n_bits, acc, out = {}, 9, 0, 0, bytearray()

    def put(code: int):
        nonlocal acc, n_bits
        acc, n_bits = acc << bits | code, n_bits + bits
        while n_bits >= 8:
            n_bits -= 8
            out.append(acc >> n_bits & 255)
        acc &= (1 << n_bits) - 1

    put(256)
    size, prefix = 258, b""
    for k in range(len(raw)):
        longer = prefix + raw[k : k + 1]
        if len(longer) == 1 or longer in table:
            prefix = longer
            continue
        put(table[prefix] if len(prefix) > 1 else prefix[0])
        table[longer] = size
        size += 1
        if size > (1 << bits) - 1 and bits < 12:
            bits += 1
        if size == 4094:
            put(256)
            table, bits, size = {}, 9, 258
        prefix = longer[-1:]
    if prefix:
        put(table[prefix] if len(prefix) > 1 else prefix[0])
        size += 1
        if size > (1 << bits) - 1 and bits < 12:
            bits += 1
    put(257)
    if n_bits:
        out.append(acc << (8 - n_bits) & 255)
    return bytes(out)


def lzw_decode(raw: bytes) -> bytes:
    single = [bytes((i,)) for i in range(256)]
    table, bits, acc, n_bits, last, out = [], 9, 0, 0, None, []
    for byte in raw:
        acc, n_bits = acc << 8 | byte, n_bits + 8
        if n_bits < bits:
            continue
        n_bits -= bits
        code = acc >> n_bits
        acc &= (1 << n_bits) - 1
        if code == 257:
            break
        if code == 256:
            table, bits, last = [*single, b"", b""], 9, None
            continue
        if not table:
            table = [*single, b"", b""]
        if code < len(table):
            word = table[code]
            if last is not None:
                table.append(last + word[:1])
        elif code == len(table) and last is not None:
            word = last + last[:1]
            table.append(word)
        else:
            raise ValueError("LZW code beyond its table")
        out.append(word)
        last = word
        if len(table) + 1 > (1 << bits) - 1 and bits < 12:
            bits += 1
    return b"".join(out)


def difference(samples: np.ndarray) -> np.ndarray:
    """Horizontal predictor over the columns of (rows, columns, samples)."""
    out = samples.copy()
    out[:, 1:] -= samples[:, :-1]
    return out


def undo_difference(samples: np.ndarray) -> np.ndarray:
    return np.cumsum(samples, axis=1, dtype=samples.dtype)


def compress(raw: bytes, kind: int) -> bytes:
    if kind == PLAIN:
        return raw
    if kind == PACKBITS:
        return pack_bits(raw)
    if kind == LZW:
        return lzw_encode(raw)
    return zlib.compress(raw, 6)


def decompress(raw: bytes, kind: int, size: int) -> bytes:
    if kind == PLAIN:
        out = raw
    elif kind == PACKBITS:
        out = unpack_bits(raw)
    elif kind == LZW:
        out = lzw_decode(raw)
    elif kind in (DEFLATE, DEFLATE_OLD):
        try:
            out = zlib.decompressobj().decompress(raw, size)
        except zlib.error as e:
            raise ValueError(f"deflate: {e}") from e
    else:
        raise ValueError(f"compression {kind} is not known")
    if len(out) < size:
        raise ValueError("a strip or tile is too short")
    return out[:size]


def encode(pages: list[np.ndarray], *, compression: int = DEFLATE, predictor: int = 1, rows_per_strip: int = STRIP_ROWS, tile: tuple[int, int] | None = None, order: str = "<") -> bytes:
    """A TIFF of grey 8- or 16-bit pages, each (rows, columns)."""
    body = bytearray((b"II" if order == "<" else b"MM") + struct.pack(order + "HI", 42, 0))
    link = 4
    for page in pages:
        h, w = page.shape
        deep = page.dtype.newbyteorder(order) if page.dtype.itemsize > 1 else page.dtype
        cells = []
        if tile:
            tw, th = tile
            for y in range(0, h, th):
                for x in range(0, w, tw):
                    cell = np.zeros((th, tw), page.dtype)
                    part = page[y : y + th, x : x + tw]
                    cell[: part.shape[0], : part.shape[1]] = part
                    cells.append(cell)
        else:
            cells = [page[y : y + rows_per_strip] for y in range(0, h, rows_per_strip)]
        offsets, sizes = [], []
        for cell in cells:
            data = difference(cell[:, :, None])[:, :, 0] if predictor == 2 else cell
            data = compress(data.astype(deep).tobytes(), compression)
            offsets.append(len(body))
            sizes.append(len(data))
            body += data + b"\0" * (len(data) % 2)
        tags = [(256, 4, [w]), (257, 4, [h]), (258, 3, [8 * page.dtype.itemsize]), (259, 3, [compression]), (262, 3, [1]), (277, 3, [1]), (284, 3, [1]), (317, 3, [predictor])]
        if tile:
            tags += [(322, 4, [tile[0]]), (323, 4, [tile[1]]), (324, 4, offsets), (325, 4, sizes)]
        else:
            tags += [(273, 4, offsets), (278, 4, [rows_per_strip]), (279, 4, sizes)]
        entries = []
        for tag, kind, values in sorted(tags):
            raw = struct.pack(f"{order}{len(values)}{FORMATS[kind]}", *values)
            if len(raw) > 4:
                at = len(body)
                body += raw + b"\0" * (len(raw) % 2)
                raw = struct.pack(order + "I", at)
            entries.append(struct.pack(order + "HHI", tag, kind, len(values)) + raw.ljust(4, b"\0"))
        body[link : link + 4] = struct.pack(order + "I", len(body))
        body += struct.pack(order + "H", len(entries)) + b"".join(entries)
        link = len(body)
        body += b"\0\0\0\0"
    return bytes(body)


@dataclass
class Page:
    number: int
    width: int = 0
    height: int = 0
    samples: np.ndarray | None = None
    error: str | None = None


def directories(raw: bytes) -> Iterator[tuple[str, dict[int, list[int]]]]:
    """(byte order, tag values) of each image directory."""
    order = {b"II": "<", b"MM": ">"}.get(raw[:2])
    if order is None or len(raw) < 8 or struct.unpack_from(order + "H", raw, 2)[0] != 42:
        raise ValueError("not a TIFF")
    at, seen = struct.unpack_from(order + "I", raw, 4)[0], set()
    while at:
        if at in seen or at + 2 > len(raw):
            raise ValueError("image directories loop or leave the file")
        seen.add(at)
        n = struct.unpack_from(order + "H", raw, at)[0]
        if at + 6 + 12 * n > len(raw):
            raise ValueError("image directory leaves the file")
        found = {}
        for k in range(n):
            tag, kind, count = struct.unpack_from(order + "HHI", raw, at + 2 + 12 * k)
            if kind not in FORMATS:
                continue
            size = SIZES[kind] * count
            where = at + 10 + 12 * k if size <= 4 else struct.unpack_from(order + "I", raw, at + 10 + 12 * k)[0]
            if where + size > len(raw):
                raise ValueError("tag values leave the file")
            found[tag] = list(struct.unpack_from(f"{order}{count}{FORMATS[kind]}", raw, where))
        yield order, found
        at = struct.unpack_from(order + "I", raw, at + 2 + 12 * n)[0]


def decode_page(raw: bytes, order: str, tags: dict[int, list[int]]) -> np.ndarray:
    """Samples of one page: (rows, columns), or (rows, columns, samples) if there are more than one."""
    get = lambda name, default: tags.get(TAGS[name], [default])[0]
    w, h, per, kind, predictor = get("width", 0), get("height", 0), get("samples", 1), get("compression", PLAIN), get("predictor", 1)
    bits = tags.get(TAGS["bits"], [1])
    if set(bits) - {8, 16} or len(set(bits)) > 1 or get("planar", 1) != 1 or predictor not in (1, 2):
        raise ValueError("only chunky samples of 8 or 16 bits are read")
    dtype = np.dtype(np.uint8) if bits[0] == 8 else np.dtype(np.uint16)
    out = np.zeros((h, w, per), dtype)
    if TAGS["tile_offsets"] in tags:
        tw, th = get("tile_width", 0), get("tile_height", 0)
        if tw <= 0 or th <= 0:
            raise ValueError("tiles without a size")
        boxes = [(y, x, th, tw) for y in range(0, h, th) for x in range(0, w, tw)]
        offsets, sizes = tags[TAGS["tile_offsets"]], tags.get(TAGS["tile_sizes"], [])
    else:
        rows = min(get("rows_per_strip", h), h) or 1
        boxes = [(y, 0, min(rows, h - y), w) for y in range(0, h, rows)]
        offsets, sizes = tags.get(TAGS["strip_offsets"], []), tags.get(TAGS["strip_sizes"], [])
    if len(offsets) < len(boxes) or len(sizes) < len(boxes):
        raise ValueError("strips or tiles are missing")
    for (y, x, bh, bw), at, size in zip(boxes, offsets, sizes):
        if at + size > len(raw):
            raise ValueError("a strip or tile leaves the file")
        data = decompress(raw[at : at + size], kind, bh * bw * per * dtype.itemsize)
        cell = np.frombuffer(data, dtype.newbyteorder(order)).astype(dtype).reshape(bh, bw, per)
        if predictor == 2:
            cell = undo_difference(cell)
        part = out[y : y + bh, x : x + bw]
        part[:] = cell[: part.shape[0], : part.shape[1]]
    return out[:, :, 0] if per == 1 else out


def decode(raw: bytes | None) -> Iterator[Page]:
    """One page after another; a fault ends its page, a faulty directory chain ends the file."""
    n = 0
    try:
        for n, (order, tags) in enumerate(directories(raw or b"")):
            size = [tags.get(TAGS[k], [0])[0] for k in ("width", "height")]
            try:
                yield Page(n, *size, decode_page(raw, order, tags))
            except (ValueError, struct.error) as e:
                yield Page(n, *size, None, str(e))
    except (ValueError, struct.error) as e:
        yield Page(n, 0, 0, None, str(e))


def payload_of(text: str | None) -> bytes:
    raw = (text or "").encode()
    size = max(WIDTH, math.ceil(len(raw) / WIDTH) * WIDTH)
    return raw + bytes((PAD,)) * (size - len(raw))


def store_text(text: str | None, **how) -> bytes:
    """A text's padded bytes as pages of WIDTH columns and at most PAGE_ROWS rows."""
    rows = np.frombuffer(payload_of(text), np.uint8).reshape(-1, WIDTH)
    return encode([rows[y : y + PAGE_ROWS] for y in range(0, len(rows), PAGE_ROWS)], **how)


def feature_of(samples: np.ndarray) -> str:
    """Average hash of an 8 x 8 grid of block means, mean and deviation of all samples."""
    flat = samples.reshape(-1).astype(np.float64)
    edges = np.linspace(0, len(flat), 65).astype(int)
    sums = np.concatenate([[0], np.cumsum(flat)])
    means = (sums[edges[1:]] - sums[edges[:-1]]) / np.maximum(np.diff(edges), 1)
    bits = np.packbits(means > np.median(means)).tobytes().hex()
    return f"{bits}:{flat.mean():.3f}:{flat.std():.3f}"


def read_text(media: bytes | None) -> tuple[bytes, str]:
    """Payload and feature read back from a stored text; raises on a faulty page."""
    pages = []
    for p in decode(media):
        if p.error:
            raise ValueError(f"page {p.number}: {p.error}")
        pages.append(p.samples)
    samples = np.concatenate(pages)
    return samples.tobytes(), feature_of(samples)


PAGES = "number int, width int, height int, error string, pixels binary"


def read_pages(df: DataFrame, media: str = "media") -> DataFrame:
    """One row per page of every TIFF in column ``media``, with the other columns of df (clashing ones give way)."""
    bounded_batches(df.sparkSession, 64)
    own = ["page_number", "page_width", "page_height", "page_error", "page_pixels"]
    keep = [c for c in df.columns if c not in (media, *own)]
    schema = T.StructType([df.schema[c] for c in keep] + [T.StructField(n, t) for n, t in zip(own, (T.IntegerType(), T.IntegerType(), T.IntegerType(), T.StringType(), T.BinaryType()))])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = (pa.int32(), pa.int32(), pa.int32(), pa.string(), pa.binary())
        for b in batches:
            at = b.schema.get_field_index(media)
            for i in range(b.num_rows):
                pages = [(p.number, p.width, p.height, p.error, None if p.samples is None else p.samples.tobytes()) for p in decode(b.column(at)[i].as_py())]
                same = [b.column(b.schema.get_field_index(c)).take(pa.array([i] * len(pages), pa.int32())) for c in keep]
                yield pa.RecordBatch.from_arrays(same + [pa.array([p[k] for p in pages], t) for k, t in enumerate(kinds)], names=keep + own)

    return df.mapInArrow(run, schema)


#: Layouts that the mixed form deals out, by the payload's checksum modulo their number.
LAYOUTS = [{"compression": PACKBITS}, {"compression": LZW}, {"tile": (64, 64)}, {"predictor": 2, "order": ">"}, {}, {}, {}, {}]


def mixed_layout(payload: bytes) -> dict:
    """Strips or tiles, compression, predictor and byte order by the payload alone, so that equal texts are stored alike."""
    return LAYOUTS[zlib.crc32(payload) % len(LAYOUTS)]


def write_media(docs: DataFrame, *, mixed: bool = False, **how) -> DataFrame:
    """docs with ``media``, the TIFF of each text, and ``n_bytes``; ``mixed`` deals out ``LAYOUTS``."""
    if mixed:
        store = lambda t: store_text(t, **mixed_layout(payload_of(t)))
    else:
        store = lambda t: store_text(t, **how)
    added = T.StructType([T.StructField("n_bytes", T.LongType()), T.StructField("media", T.BinaryType())])
    return append_columns(docs, ["text"], lambda: lambda ts: [[len((t or "").encode()) for t in ts], [store(t) for t in ts]], added)


FEATURES = T.StructType([T.StructField("payload_bytes", T.LongType()), T.StructField("payload_sha256", T.StringType()), T.StructField("tail_crc32", T.LongType()), T.StructField("media_bytes", T.LongType()), T.StructField("media_sha256", T.StringType()), T.StructField("feature", T.StringType())])


def media_row(media: bytes) -> tuple:
    payload, feature = read_text(media)
    return len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(media), hashlib.sha256(media).hexdigest(), feature


def op9_tiff(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    stored = materialise(write_media(docs, mixed=True).select("doc_id", "n_bytes", "media"), "tiff-media")
    return append_columns(stored, ["media"], lambda: lambda ms: [list(c) for c in zip(*map(media_row, ms))] if ms else [[] for _ in FEATURES], FEATURES).drop("media")
