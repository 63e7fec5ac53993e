import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from rowsense.functions import cells as C
from rowsense.model import LABELS
from rowsense.operators import crf, label
from rowsense.operators import labels as L
from rowsense.sources import html
from rowsense.sources import rendered as R

EXAMPLE = "TNNHGDDDDAGDDDBABN"


def bins(spark, pairs):
    return [r[0] for r in spark.createDataFrame(pairs, "c int, r int").coalesce(1).select(C.log_bin(F.col("c"), F.col("r"))).collect()]


def test_log_bin_worked_values(spark):
    cases = {(0, 1): "0,0", (1, 1): "0-,0", (1, 2): "1,1", (1, 3): "1,1", (2, 3): "1-,1", (2, 4): "2,2", (3, 4): "1-,2", (4, 8): "3,3", (5, 8): "2-,3", (3, 11): "2,3", (7, 10): "2-,3", (8, 11): "2-,3", (0, 0): "0,-1"}
    assert bins(spark, list(cases)) == list(cases.values())


def test_log_bin_properties(spark):
    pairs = [(c, r) for r in range(1, 64) for c in range(r + 1)]
    got = dict(zip(pairs, bins(spark, pairs)))
    assert len(set(got.values())) == 6 * 7  # (B + 1)(B + 2) bins for widths up to 2^(B+1) - 1, B = 5
    for (c, r), b in got.items():
        if 0 < c < r and 2 * c != r:
            assert ("-" in b.split(",")[0]) != ("-" in got[(r - c, r)].split(",")[0])
        if c in (0, r):
            assert all(got[(x, r)] != b for x in range(1, r))


def test_encodings_worked_example(spark):
    r = spark.range(1).select(F.round(C.linear(F.lit(3), F.lit(11)), 2), C.threshold(F.lit(3), F.lit(11)), C.direct(F.lit(3), F.lit(11)), C.log_bin(F.lit(3), F.lit(11))).first()
    assert tuple(r) == (0.27, True, "3 of 11", "2,3")


def _random(n, k=3, seed=0, whole=False):
    rng = np.random.default_rng(seed)
    draw = (lambda *s: rng.integers(-9, 10, s)) if whole else (lambda *s: rng.normal(size=s))
    return draw(1, n, k), draw(k, k), draw(k), draw(k)


def _score(e, t, s, z, y):
    return s[y[0]] + z[y[-1]] + sum(e[0, i, y[i]] for i in range(len(y))) + sum(t[a, b] for a, b in zip(y, y[1:]))


@pytest.mark.parametrize("n", [1, 2, 4])
def test_crf_against_enumeration(n):
    e, t, s, z = _random(n)
    paths = list(itertools.product(range(3), repeat=n))
    scores = np.array([_score(e, t, s, z, y) for y in paths])
    logz, marg, _ = crf.forward_backward(e, t, s, z)
    assert logz[0] == pytest.approx(np.log(np.exp(scores).sum()))
    p = np.exp(scores - logz[0])
    for i in range(n):
        for c in range(3):
            assert marg[0, i, c] == pytest.approx(sum(q for q, y in zip(p, paths) if y[i] == c))
    assert tuple(crf.viterbi(e, t, s, z)[0][0]) == paths[int(scores.argmax())]


@pytest.mark.parametrize("block", [1, 2, 5, 100])
def test_block_decoder_agrees(block):
    e, t, s, z = _random(23, seed=4, whole=True)
    best = crf.viterbi(e, t, s, z)
    path = crf.block_viterbi(e[0], t, s, z, block)
    assert _score(e, t, s, z, path) == best[1][0]


def test_native_decoder_agrees(spark):
    rows, want = [], []
    for k in range(6):
        e = np.random.default_rng(k).integers(0, 50, (1, 3 + k, 7))
        rows.append((k, e[0].tolist()))
        t = np.arange(49).reshape(7, 7) % 11
        want.append("".join(LABELS[y] for y in crf.viterbi(e, t, np.arange(7), np.arange(7)[::-1])[0][0]))
    df = spark.createDataFrame(rows, "k int, e array<array<bigint>>")
    got = df.select("k", crf.native_path(F.col("e"), t.tolist(), list(range(7)), list(range(6, -1, -1)), LABELS).alias("p")).orderBy("k").collect()
    assert [r["p"] for r in got] == want


def _toy(spark):
    rng = np.random.default_rng(2)
    rows = [(d, d, i, "HD"[int(i > 0)], [(f"x{int(i > 0)}", 1.0), (f"n{rng.integers(3)}", 0.5)]) for d in range(12) for i in range(1 + d % 4)]
    return spark.createDataFrame(rows, "doc_id long, table_id long, row_no int, label string, feats array<struct<name:string,value:double>>")


def test_crf_gradient(spark):
    feats = _toy(spark)
    vocab = crf.vocabulary(feats)
    seqs = crf.sequences(feats, vocab, ["D", "H"]).coalesce(1).persist()
    k, p = 2, (len(vocab) + 1) * 2 + 4 + 4

    def fun(x):
        r = seqs.mapInArrow(crf._partials(len(vocab), k, spark.sparkContext.broadcast(x[None]), [-1]), "a int, loss double, grad binary").first()
        return r[1], np.frombuffer(r[2])

    x = np.random.default_rng(0).normal(size=p)
    _, g = fun(x)
    for i in range(0, p, 3):
        d = np.zeros(p)
        d[i] = 1e-5
        assert g[i] == pytest.approx((fun(x + d)[0] - fun(x - d)[0]) / 2e-5, abs=1e-4)


def test_crf_fits_and_does_not_depend_on_partitions(spark):
    feats = _toy(spark)
    vocab = crf.vocabulary(feats)
    out = []
    for n in (1, 4):
        seqs = crf.sequences(feats.repartition(n), vocab, ["D", "H"]).repartition(n)
        m = crf.fit(seqs, vocab, ["D", "H"])[0]
        out.append(sorted((r["table_id"], "".join(r["labels"])) for r in crf.decode(seqs, {-1: m}).collect()))
    assert out[0] == out[1] and all(p == "H" + "D" * (len(p) - 1) for _, p in out[0])


def test_automaton():
    one = lambda s: [{x: 0.0} for x in s]
    for s in [EXAMPLE, "HD", "THD", "HDA", "THDA", "HGDGD", "HBDBD", "TBHD", "THDN", "HDN", "TBHDBNBN"]:
        assert L.automaton_path(one(s)) == (s, True)
    for s in ("DDD", "HH"):
        assert not L.automaton_path(one(s))[1]


def test_automaton_against_enumeration():
    rng = np.random.default_rng(9)
    legal = lambda y: L.automaton_path([{x: 0.0} for x in y])[1]
    for _ in range(5):
        rows = [dict(zip(LABELS, rng.normal(size=7))) for _ in range(4)]
        best = max((y for y in itertools.product(LABELS, repeat=4) if legal(y)), key=lambda y: sum(r[x] for r, x in zip(rows, y)))
        assert L.automaton_path(rows)[0] == "".join(best)


def test_patterns(spark):
    df = spark.createDataFrame([("HHDDD",), ("HGDDGD",), ("TBHDBNBN",), (EXAMPLE,)], "labels string")
    p = L.collapse(F.col("labels"))
    assert [r[0] for r in df.coalesce(1).select(L.star(p)).collect()][:3] == ["HD", "H(GD)*", "TBHD(BN)*"]
    assert all(r[0] for r in df.select(L.collapse(p) == p).collect())


def test_pattern_automaton():
    """Every listed pattern is accepted in any number of rows a run and blocks, others are not."""
    moves, emits, accept = L.pattern_automaton()
    ok = lambda y: L.automaton_path([{x: 0.0} for x in y], moves, emits, accept)
    for y in ("HD", "HHDDD", "THDA", "HGDGDDGD", "HBDBD", "TBHDBNBN", "THDNN"):
        assert ok(y) == (y, True)
    for y in ("DH", "HG", "TBHDB", "HDGD", "HA"):
        assert not ok(y)[1]


def test_merged_cells(spark):
    """An empty anchor leaves its cells empty; row spans reach down; other rows stay as they are."""
    rows = [(0, 0, "Name", 1, 1, True), (0, 1, "", 2, 1, True), (0, 2, "", 2, 1, False), (1, 0, "x", 1, 2, True), (1, 1, "y", 1, 1, True), (2, 0, "", 1, 2, False), (2, 1, "z", 1, 1, True)]
    df = spark.createDataFrame([(1, r, c, "H" if r < 1 else "D", t, cs, rs, a) for r, c, t, cs, rs, a in rows], "table_id long, row_no int, col_no int, label string, text string, colspan int, rowspan int, is_anchor boolean")
    got = {(r["row_no"], r["col_no"]): r["filled"] for r in L.merged_fill(df).collect()}
    assert got == {(0, 0): "Name", (0, 1): "", (0, 2): "", (1, 0): "x", (1, 1): "y", (2, 0): "x", (2, 1): "z"}
    flat = spark.createDataFrame([(1, 0, c, "H", t, s) for c, (t, s) in enumerate([("A", 2), ("", 2), ("", 2), ("", 2), ("B", 1)])], "table_id long, row_no int, col_no int, label string, text string, colspan int")
    assert [r["filled"] for r in L.merged_fill(flat).orderBy("col_no").collect()] == ["A", "A", "", "", "B"]


def test_blocks_of_rows_change_nothing(spark, monkeypatch):
    """Counts and similarity do not depend on where a table is cut."""
    cells = R.sheet_cells(spark, "/root/testdata/sf0.001")
    got = []
    for block in (C.BLOCK, 2, 1):
        monkeypatch.setattr(C, "BLOCK", block)
        got.append(sorted(map(str, C.counts(cells, C.LengthStats(8, 4), tags=True).collect())))
    assert got[0] == got[1] == got[2] and len(got[0]) > 1000


def test_label_unlabelled_html(spark):
    """Tables of a page nobody labelled get labels, also by the decoder for tall tables; marginals agree with it."""
    d = "/root/testdata/sf0.001"
    model = label.train(R.sheet_cells(spark, d))
    page = "<table><tr><th>Line<th>Part<th>Quantity</tr>" + "".join(f"<tr><td align=right>{i}<td>bolt<td align=right>{i * 7}</tr>" for i in range(1, 6)) + "</table>"
    cells = html.as_cells(html.read_tables(spark.createDataFrame([(3, page)], "page_id long, html string")))
    assert label.label(cells, model).first()["labels"] == list("HDDDDD")
    tall = label.label_tall(cells, model, 2).orderBy("row_no").collect()
    assert "".join(r["assigned"] for r in tall) == "HDDDDD"
    seqs = crf.sequences(label.row_features(cells, model.stats, "logbin", False), model.field.vocab, LABELS)
    for r in crf.marginals(seqs, {-1: model.field}).collect():
        assert sum(r["p"]) == pytest.approx(1) and LABELS[int(np.argmax(r["p"]))] == "HDDDDD"[r["row_no"]]


def read(page, css="embedded", sheets=None):
    return [dict(zip(html.NAMES, r)) for r in html.read_page(1, page, css, sheets or {})]


def test_html_spans_and_nesting():
    got = read("<table><tr><td rowspan=2>a<td colspan='2'>b<tr><td>c<td><table><tr><td>in</td></tr></table>d</table>")
    assert [(c["table_no"], c["row_no"], c["col_no"], c["text"]) for c in got] == [(0, 0, 0, "a"), (0, 0, 1, "b"), (0, 0, 2, ""), (0, 1, 0, ""), (0, 1, 1, "c"), (0, 1, 2, "d"), (1, 0, 0, "in")]
    assert [c["parent"] for c in got][-1] == 0


def test_html_cascade_levels():
    page = "<head><style>td.x{font-weight:bold} #i td{font-style:italic}</style><link rel=stylesheet href=/a.css></head><table id=i><tr><td class=x>1<td style='font-weight:bold'>2<td class=y>3</table>"
    bold = lambda css: [c["bold"] for c in read(page, css, {"/a.css": ".y{font-weight:bold !important}"})]
    assert bold("none") == [False] * 3 and bold("inline") == [False, True, False]
    assert bold("embedded") == [True, True, False] and bold("external") == [True] * 3
    assert all(c["italic"] for c in read(page))


def test_html_bad_input():
    for page in (None, "", "<table>", "<td>x</td>", "<table><tr><td colspan=0 rowspan=9999>x", "<table><tr></tr></table>", "<script>var t='<table>'</script>"):
        assert all(c["error"] is None for c in read(page))


def test_census_denormalised(spark):
    d = "/root/testdata/sf0.001"
    out = L.denormalise(R.census_cells(spark, d)).where("col_no = 0").select("text", "category").collect()
    want = {r[0]: r[1] for r in R.run(spark, d, "select n_name, r_name from nation join region on r_regionkey = n_regionkey").collect()}
    assert {r[0]: r[1] for r in out} == want


def test_folds_by_document(spark):
    f = L.assign_folds(spark.range(95).select(F.col("id").alias("doc_id"))).groupBy("fold").count().collect()
    assert len(f) == 10 and max(r[1] for r in f) - min(r[1] for r in f) <= 1


def test_plan_has_no_python_and_one_shuffle_to_mask(spark):
    df = R.sheet_cells(spark, "/root/testdata/sf0.001")
    plan = C.counts(df, C.LengthStats(8, 4))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "ArrowEval" not in plan
    decoded = crf.decode(crf.sequences(_toy(spark), {"x0": 0}, ["D", "H"]), {})
    assert decoded.columns == ["doc_id", "table_id", "fold", "labels", "mean_logprob"]


def test_stream_equals_batch(spark):
    from rowsense.streaming import events as S

    d = "/root/testdata/sf0.001"
    got = S.queries()["op_stream_tumbling"](spark, d).collect()
    want = spark.read.parquet(f"{d}/events.parquet").groupBy(F.date_trunc("hour", "ts").cast("timestamp").alias("at"), "event_type").count().collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, want))


def test_stateful_pieces_over_batches(spark, tmp_path):
    from rowsense.streaming import events as S

    e = spark.read.parquet("/root/testdata/sf0.001/events.parquet")
    days = [("< 10", 0), (">= 10", 1)]
    for cond, k in days:
        e.where(f"day(ts) {cond}").coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
    old = e.where("user_id is not null").orderBy("ts").limit(1)
    old.coalesce(1).write.parquet(f"{tmp_path}/in/2")
    pieces = []
    for k in range(3):  # one query over a growing folder: the state goes on from batch to batch
        import shutil

        for f in (tmp_path / "in" / str(k)).glob("*.parquet"):
            (tmp_path / "live").mkdir(exist_ok=True)
            shutil.copy(f, tmp_path / "live" / f"{k}-{f.name}")
        q = S.run_pieces(S.read_events(spark, f"{tmp_path}/live"))
        got = []
        q.writeStream.outputMode("append").trigger(availableNow=True).option("checkpointLocation", f"{tmp_path}/state").foreachBatch(lambda b, n: got.extend(b.collect())).start().awaitTermination()
        pieces += got
    by = {}
    for r in sorted(pieces, key=lambda r: r["seq"]):
        by[r["user_id"]] = by.get(r["user_id"], "") + r["piece"]
    from rowsense.plans import structure

    assert by == {r["user_id"]: r["pattern"] for r in structure.events_runs(spark, "/root/testdata/sf0.001").collect()}
    assert sum(r["late"] for r in pieces) == 1


def test_folds_follow_the_key_order(spark):
    df = spark.range(1000).select((F.col("id") * 7 % 1000).alias("doc_id"))
    assert all(r["fold"] == r["doc_id"] % 10 for r in L.assign_folds(df).collect())


@pytest.mark.parametrize("block", [1, 3, 50])
def test_distributed_blocks_agree(spark, block):
    rng, k = np.random.default_rng(5), 4
    tables = {t: rng.integers(0, 4, (n, k)) for t, n in enumerate([1, 2, 7, 31])}  # few values, so that ties occur
    trans, start, end = rng.integers(0, 4, (k, k)), rng.integers(0, 3, k), rng.integers(0, 3, k)
    rows = spark.createDataFrame([(t, i, x.tolist()) for t, e in tables.items() for i, x in enumerate(e)], "table_id long, row_no int, e array<bigint>").repartition(3)
    got = {(r.table_id, r.row_no): r.assigned for r in crf.decode_blocks(rows, trans, start, end, list("wxyz"), block).collect()}
    want = {(t, i): "wxyz"[j] for t, e in tables.items() for i, j in enumerate(crf.viterbi(e[None], trans, start, end)[0][0])}
    assert got == want
    assert crf.decode_blocks(rows.limit(0), trans, start, end, list("wxyz"), block).count() == 0


def test_open_path_gives_the_batch_path():
    from rowsense.streaming.paths import OpenPath

    rng = np.random.default_rng(6)
    for _ in range(60):
        k, n = int(rng.integers(1, 5)), int(rng.integers(1, 30))
        e, trans, start, end = rng.integers(0, 5, (n, k)), rng.integers(0, 5, (k, k)), rng.integers(0, 5, k), rng.integers(0, 5, k)
        path, given = OpenPath(trans, start, end), []
        for i, x in enumerate(e):
            path = OpenPath(trans, start, end, path.scores.tolist(), [int(v) for b in path.back for v in b])  # as state holds it
            path.add(x)
            if rng.random() < 0.4:
                given += path.settle()
            assert given + path.tail() == crf.viterbi(e[None, : i + 1], trans, start, end)[0][0].tolist()


def test_stream_paths_over_batches(spark, tmp_path):
    from rowsense.streaming import paths
    from rowsense.streaming.events import run_once

    rng = np.random.default_rng(7)
    rows = [(t, i, rng.integers(0, 9, 3).tolist()) for t in range(4) for i in range(25)] + [(None, 0, [1, 1, 1]), (0, None, [1, 1, 1]), (1, 40, None)]
    schema = "table_id long, row_no long, e array<bigint>"
    for b in range(5):
        part = [r for r in rows if r[1] is None or r[1] // 5 == b]
        spark.createDataFrame(part, schema).coalesce(1).write.parquet(str(tmp_path / f"{b}"))
    args = paths.TURN_LABELS, paths.TURN_TRANS, paths.TURN_START, paths.TURN_END
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(str(tmp_path))
    pieces = run_once(paths.best_paths(stream, *args)).cache()
    assert pieces.count() > 4 and pieces.agg(F.sum("late")).first()[0] == 0
    got = {r.table_id: r.labels for r in paths.joined_paths(pieces).collect()}
    for t in range(4):
        e = np.array([r[2] for r in rows if r[0] == t and r[1] is not None and r[2]])
        assert got[t] == "".join("SUA"[j] for j in crf.viterbi(e[None], *map(np.array, args[1:]))[0][0])
