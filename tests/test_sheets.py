import zipfile

from rowsense.sources import sheets

STYLES = "<styleSheet xmlns='m'><fonts><font/><font><b/></font></fonts><cellXfs><xf fontId='0'/><xf fontId='1'/></cellXfs></styleSheet>"
STRINGS = "<sst xmlns='m'><si><t>Title</t></si><si><r><t>a</t></r><r><t>b</t></r></si></sst>"
SHEET = "<worksheet xmlns='m'><sheetData><row r='1'><c r='A1' t='s' s='1'><v>0</v></c></row><row r='3'><c r='A3' t='s'><v>1</v></c><c r='C3'><v>4.5</v></c></row></sheetData><mergeCells><mergeCell ref='A1:C1'/></mergeCells></worksheet>"


def book(path, sheet=SHEET):
    with zipfile.ZipFile(path, "w") as z:
        z.writestr("xl/styles.xml", STYLES)
        z.writestr("xl/sharedStrings.xml", STRINGS)
        z.writestr("xl/worksheets/sheet1.xml", sheet)


def test_workbooks(spark, tmp_path):
    book(tmp_path / "a.xlsx")
    book(tmp_path / "none.xlsx", "<worksheet xmlns='m'><sheetData/></worksheet>")
    (tmp_path / "bad.xlsx").write_bytes(b"no zip")
    got = sheets.read_workbooks(spark, str(tmp_path)).collect()
    bad = [r for r in got if r["error"]]
    assert len(bad) == 1 and bad[0]["path"].endswith("bad.xlsx")
    cells = sorted((r["row_no"], r["col_no"], r["text"], r["colspan"], r["is_anchor"], r["bold"]) for r in got if not r["error"])
    assert cells == [(0, 0, "Title", 3, True, True), (0, 1, "", 1, False, False), (0, 2, "", 1, False, False), (2, 0, "ab", 1, True, False), (2, 1, "", 1, True, False), (2, 2, "4.5", 1, True, False)]


def test_references():
    assert [sheets.place(r) for r in ("A1", "Z9", "AA10", "$B$2")] == [(0, 0), (8, 25), (9, 26), (1, 1)]


def test_delimited(spark):
    df = spark.createDataFrame([(1, "x\na | b\n | c"), (2, None), (3, "")], "doc_id int, text string")
    assert sorted(map(tuple, sheets.read_delimited(df).collect())) == [(1, 1, 0, "a"), (1, 1, 1, "b"), (1, 2, 0, ""), (1, 2, 1, "c")]
