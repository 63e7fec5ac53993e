"""Spreadsheet files (.xlsx) and delimited text as cells in the shape the attributes read.

A workbook is a zip of XML parts; each file is one record of Spark's ``binaryFile`` source and is read in
one Arrow pass. Merged ranges give their anchor a span, and the cells that they cover follow empty.

Defined results: a file that is no readable workbook gives one row with ``error`` set; empty sheets give no
row; gaps between cells of a row are empty cells. The old binary format (.xls) is not read.
"""

from __future__ import annotations

import io
import re
import zipfile
from collections.abc import Iterable, Iterator
from xml.etree import ElementTree

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

OUT = "path string, sheet_no int, row_no int, col_no int, text string, colspan int, rowspan int, is_anchor boolean, bold boolean, italic boolean, error string"
NAMES = [x.split()[0] for x in OUT.split(", ")]
#: Archives whose parts unpack to more are not read into memory.
MOST_BYTES = 512 << 20


def _parse(z: zipfile.ZipFile, name: str):
    """A part's tree with namespaces taken off; None where there is no such part."""
    if name not in z.namelist():
        return None
    raw = z.read(name)
    if b"<!DOCTYPE" in raw[:4096]:
        raise ValueError("document type in a part")
    root = ElementTree.fromstring(raw)
    for el in root.iter():
        el.tag = el.tag.rpartition("}")[2]
    return root


def place(ref: str) -> tuple[int, int]:
    """(row, column) from zero of a reference such as ``B7``."""
    letters, digits = re.fullmatch(r"\$?([A-Za-z]+)\$?(\d+)", ref).groups()
    col = 0
    for c in letters.upper():
        col = col * 26 + ord(c) - 64
    return int(digits) - 1, col - 1


def _joined(el) -> str:
    return "".join(t.text or "" for t in el.iter("t"))


def _styles(z) -> list[tuple[bool, bool]]:
    """(bold, italic) of each cell format."""
    root = _parse(z, "xl/styles.xml")
    if root is None:
        return []
    on = lambda f, tag: (x := f.find(tag)) is not None and x.get("val", "1") not in ("0", "false")
    fonts = [(on(f, "b"), on(f, "i")) for f in root.iterfind("fonts/font")]
    return [fonts[k] if (k := int(x.get("fontId", 0))) < len(fonts) else (False, False) for x in root.iterfind("cellXfs/xf")]


def read_workbook(path: str, content: bytes) -> list[tuple]:
    out: list[tuple] = []
    try:
        with zipfile.ZipFile(io.BytesIO(content)) as z:
            if sum(i.file_size for i in z.infolist()) > MOST_BYTES:
                raise ValueError("workbook unpacks to too many bytes")
            shared = _parse(z, "xl/sharedStrings.xml")
            texts = [] if shared is None else [_joined(si) for si in shared.iterfind("si")]
            styles = _styles(z)
            sheets = sorted((int(m[1]), n) for n in z.namelist() if (m := re.fullmatch(r"xl/worksheets/sheet(\d+)\.xml", n)))
            for number, (_, name) in enumerate(sheets):
                root = _parse(z, name)
                spans, covered = {}, set()
                for m in root.iterfind("mergeCells/mergeCell"):
                    a, _, b = m.get("ref", "").partition(":")
                    (r0, c0), (r1, c1) = place(a), place(b or a)
                    spans[r0, c0] = (c1 - c0 + 1, r1 - r0 + 1)
                    covered |= {(r, c) for r in range(r0, r1 + 1) for c in range(c0, c1 + 1)} - {(r0, c0)}
                cells = {}
                for at, row in enumerate(root.iterfind("sheetData/row")):
                    r = int(row.get("r", at + 1)) - 1
                    for k, c in enumerate(row.iterfind("c")):
                        pos = place(c.get("r")) if c.get("r") else (r, k)
                        v, kind = c.findtext("v") or "", c.get("t")
                        text = texts[int(v)] if kind == "s" and v else _joined(c.find("is")) if kind == "inlineStr" and c.find("is") is not None else v
                        s = int(c.get("s", 0))
                        cells[pos] = (text, *(styles[s] if s < len(styles) else (False, False)))
                if not cells:
                    continue
                width = 1 + max(c for _, c in cells)
                for r in sorted({r for r, _ in cells}):
                    for c in range(width):
                        text, bold, italic = cells.get((r, c), ("", False, False))
                        across, down = spans.get((r, c), (1, 1))
                        out.append((path, number, r, c, text, across, down, (r, c) not in covered, bold, italic, None))
    except Exception as e:  # a damaged file must not end the job: it becomes a row that says so
        return [(path, None, None, None, None, None, None, None, None, None, f"{type(e).__name__}: {e}"[:200])]
    return out


def read_workbooks(spark: SparkSession, folder: str) -> DataFrame:
    """Cells of every ``.xlsx`` file below a folder."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for path, content in zip(b.column(0).to_pylist(), b.column(1)):
                rows = read_workbook(path, content.as_py() or b"")
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), TYPES)], names=NAMES)

    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.xlsx").option("recursiveFileLookup", "true").load(folder)
    return files.select("path", "content").mapInArrow(run, OUT)


TYPES = [{"string": pa.string(), "int": pa.int32(), "boolean": pa.bool_()}[x.split()[1]] for x in OUT.split(", ")]


def read_delimited(lines: DataFrame, delimiter: str = " | ") -> DataFrame:
    """Cells of frame (doc_id, text): lines that hold the delimiter, cut at it. Native expressions only."""
    cut = F.split("line", re.escape(delimiter))
    rows = lines.where(F.contains("text", F.lit(delimiter))).select("doc_id", F.posexplode(F.split("text", "\n")).alias("row_no", "line")).where(F.contains("line", F.lit(delimiter)))
    return rows.select("doc_id", "row_no", F.posexplode(cut).alias("col_no", "text"))
