"""WARC in zstandard archives: one frame a record, a shared dictionary in a leading skippable frame.

Writing: pages are joined to the smallest id that has their payload, by payload digest; a task
appends response or revisit records to an archive of its own in the shared folder and starts a
new one at ``ARCHIVE_BYTES``. What a task wrote is named by the manifest row it returns, under a
name no other attempt uses, so a repeated task leaves nothing in doubt.

Reading: one task opens an archive, takes the dictionary from its skippable frame, decodes frame
by frame and checks the version line, the header's end, the content length and, for responses,
the payload's digest. A fault raises, or with ``strict=False`` becomes the record's ``error``.

Defined results: a null html is an empty payload; every page of the smallest id of a payload is a
response (also if its row is repeated), and so is every page of a payload whose ids are all null;
an empty table makes no archive and an empty result.
"""

from __future__ import annotations

import base64
import hashlib
import struct
import uuid
from collections.abc import Iterable, Iterator

import pyarrow as pa
import zstandard
from pyarrow import fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..common import bounded_batches, materialise, scratch_path

#: Fixed: magic number of the skippable frame that holds an archive's dictionary, and of any frame.
DICT_FRAME, FRAME = 0x184D2A5D, 0xFD2FB528
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
DATE = "1970-01-01T00:00:00Z"
ARCHIVE_BYTES = 32 << 20
DICT_BYTES, LEVEL = 65_536, 3
#: The dictionary is trained on so many pages at most, the first by a hash of their id, and so many characters of each. It only decides how small archives are.
DICT_PAGES, DICT_CHARS = 300, 20_000


def base32_sha1(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record_id(page_id: int | None) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}')}>"


def build_record(page_id, url, payload: bytes, refers_to) -> bytes:
    """A response record, or a revisit record without the payload where ``refers_to`` is given."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    revisit = refers_to is not None
    block = http if revisit else http + payload
    head = [
        "WARC/1.1", f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: {record_id(page_id)}", f"WARC-Date: {DATE}",
        f"WARC-Target-URI: {_line(url)}", f"WARC-Payload-Digest: sha1:{base32_sha1(payload)}", "Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}",
    ]
    if page_id is not None:
        head.append(f"X-Page-Id: {page_id}")
    if revisit:
        head += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: {record_id(refers_to)}", f"X-Refers-To-Page: {refers_to}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def _line(value) -> str:
    return "" if value is None else str(value).replace("\r", "%0D").replace("\n", "%0A")


def parse_record(raw: bytes) -> dict:
    """Fields of one record; raises ValueError on a malformed one."""
    end = raw.find(b"\r\n\r\n")
    if not raw.startswith((b"WARC/1.0\r\n", b"WARC/1.1\r\n")) or end < 0:
        raise ValueError("no WARC header")
    head = {}
    for line in raw[:end].split(b"\r\n")[1:]:
        name, colon, value = line.partition(b":")
        if not colon:
            raise ValueError("header line without a colon")
        head[name.strip().lower().decode()] = value.strip().decode()
    if not head.get("content-length", "").isdigit():
        raise ValueError("no content length")
    block = raw[end + 4 : end + 4 + int(head["content-length"])]
    if len(block) != int(head["content-length"]) or raw[end + 4 + len(block) :] != b"\r\n\r\n":
        raise ValueError("content length does not fit")
    http_end = block.find(b"\r\n\r\n")
    if not block.startswith(b"HTTP/") or http_end < 0:
        raise ValueError("no HTTP header")
    said = dict(x.partition(b":")[::2] for x in block[:http_end].lower().split(b"\r\n")[1:]).get(b"content-length", b"").strip()
    payload, kind = block[http_end + 4 :], head.get("warc-type")
    digest = head.get("warc-payload-digest", "").removeprefix("sha1:")
    if kind == "response" and (str(len(payload)).encode() != said or base32_sha1(payload) != digest):
        raise ValueError("payload does not fit its length or digest")
    number = lambda k: int(head[k]) if k in head else None
    return {"page_id": number("x-page-id"), "url": head.get("warc-target-uri"), "payload_bytes": int(said), "payload_digest": digest, "record_type": kind, "refers_to": number("x-refers-to-page"), "payload": payload}


def dictionary_frame(dictionary: bytes) -> bytes:
    return struct.pack("<II", DICT_FRAME, len(dictionary)) + dictionary


def read_frames(stream) -> Iterator[bytes]:
    """The records of an archive; memory is bounded by one record and one block."""
    head = stream.read(8)
    if not head:
        return
    if len(head) < 8:
        raise ValueError("archive ends in its first frame")
    magic, size = struct.unpack("<II", head)
    dictionary, left = None, head
    if magic == DICT_FRAME:
        raw = stream.read(size)
        if len(raw) != size:
            raise ValueError("archive ends in its dictionary")
        if raw[:4] == struct.pack("<I", FRAME):  # the dictionary may itself be a frame
            raw = zstandard.ZstdDecompressor().decompressobj().decompress(raw)
        if raw:
            kind = zstandard.DICT_TYPE_AUTO if raw[:4] == b"\x37\xa4\x30\xec" else zstandard.DICT_TYPE_RAWCONTENT
            dictionary = zstandard.ZstdCompressionDict(raw, dict_type=kind)
        left = b""
    unpack = zstandard.ZstdDecompressor(dict_data=dictionary) if dictionary else zstandard.ZstdDecompressor()
    frame, out = None, []
    while True:
        if not left:
            left = stream.read(1 << 20)
            if not left:
                break
        if frame is None:
            frame, out = unpack.decompressobj(), []
        out.append(frame.decompress(left))
        if frame.eof:
            left, frame = frame.unused_data, None
            yield b"".join(out)
        else:
            left = b""
    if frame is not None:
        raise ValueError("archive ends inside a frame")


def train_dictionary(samples: list[bytes]) -> bytes:
    """A trained dictionary; empty where the samples are too few."""
    try:
        return zstandard.train_dictionary(DICT_BYTES, samples).as_bytes()
    except zstandard.ZstdError:
        return b""


def open_fs(path: str):
    return pafs.FileSystem.from_uri(path if "://" in path or path.startswith("/") else path.replace("file:/", "file:///", 1))


def write_archives(records: DataFrame, folder: str, dictionary: bytes, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """Write rows (page_id, url, html, refers_to); gives the manifest (path, n_records, n_bytes), already stored."""
    bounded_batches(records.sparkSession)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, root = open_fs(folder)
        kind = zstandard.ZstdCompressionDict(dictionary) if dictionary else None
        pack = zstandard.ZstdCompressor(level=LEVEL, dict_data=kind) if kind else zstandard.ZstdCompressor(level=LEVEL)
        out, path, n, size, made = None, "", 0, 0, []
        for b in batches:
            for page_id, url, html, ref in zip(*(b.column(i).to_pylist() for i in range(4))):
                if out is None:
                    path, n = f"{root}/{uuid.uuid4().hex}.warc.zst", 0
                    store.create_dir(root, recursive=True)
                    out = store.open_output_stream(path)
                    size = out.write(dictionary_frame(dictionary))
                size += out.write(pack.compress(build_record(page_id, url, (html or "").encode(), ref)))
                n += 1
                if size >= archive_bytes:
                    out.close()
                    made.append((path, n, size))
                    out = None
        if out is not None:
            out.close()
            made.append((path, n, size))
        yield pa.RecordBatch.from_arrays([pa.array([m[k] for m in made], t) for k, t in enumerate((pa.string(), pa.int64(), pa.int64()))], names=["path", "n_records", "n_bytes"])

    return materialise(records.select("page_id", "url", "html", "refers_to").mapInArrow(run, "path string, n_records long, n_bytes long"), "warc-manifest")


READ = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, error string"


def read_archives(manifest: DataFrame, folder: str, *, strict: bool = True, payload: bool = False) -> DataFrame:
    """The records of the manifest's archives; with ``payload`` their bytes too."""
    bounded_batches(manifest.sparkSession)
    schema = READ + ", payload binary" * payload
    names = [x.split()[0] for x in schema.split(", ")]
    kinds = {"long": pa.int64(), "string": pa.string(), "binary": pa.binary()}
    types = [kinds[x.split()[1]] for x in schema.split(", ")]

    def batch(rows: list[dict]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([r.get(n) for r in rows], t) for n, t in zip(names, types)], names=names)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, _ = open_fs(folder)
        for b in batches:
            for path in b.column(0).to_pylist():
                rows: list[dict] = []
                with store.open_input_stream(path) as f:
                    try:
                        for raw in read_frames(f):
                            try:
                                rows.append(parse_record(raw))
                            except ValueError as e:
                                if strict:
                                    raise
                                rows.append({"error": str(e)})
                            if len(rows) >= 500:
                                yield batch(rows)
                                rows = []
                    except (ValueError, zstandard.ZstdError) as e:
                        if strict:
                            raise ValueError(f"{path}: {e}") from e
                        rows.append({"error": str(e)})
                yield batch(rows)

    n = max(1, manifest.count())
    return manifest.select("path").repartition(n).mapInArrow(run, schema)


def with_revisits(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """pages with ``refers_to``: the smallest page_id of the same payload, null for a response."""
    html = F.coalesce("html", F.lit(""))
    keyed = pages.select("page_id", "url", "html", F.sha1(html.cast("binary")).alias("__digest"))
    first = keyed.groupBy("__digest").agg(F.min("page_id").alias("__first"))
    ref = F.when((F.octet_length(html) >= min_bytes) & F.col("__first").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("__first")), F.col("__first"))
    return keyed.join(first, "__digest").select("page_id", "url", "html", ref.alias("refers_to"))


def op8_warc(spark, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html")
    picked = pages.select("page_id").distinct().orderBy(F.xxhash64("page_id"), "page_id").limit(DICT_PAGES)
    start = F.substring("html", 1, DICT_CHARS)
    found = pages.select("page_id", "url", start.alias("html")).join(F.broadcast(picked), "page_id").orderBy("page_id", "html").limit(DICT_PAGES)
    samples = [build_record(r[0], r[1], (r[2] or "").encode(), None) for r in found.collect()]
    folder = scratch_path(spark, "warc")
    manifest = write_archives(with_revisits(pages), folder, train_dictionary(samples))
    return read_archives(manifest, folder).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
