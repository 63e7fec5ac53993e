"""Experiment workloads: methods side by side, encodings, transfer, style levels, streams."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..common import materialise, small
from ..common import table as T
from ..functions import cells as C
from ..model import LABELS
from ..operators import crf, header, label
from ..operators import labels as L
from ..sources import html
from ..sources import rendered as R

#: One document in so many is annotated; methods are fitted to these and applied to every document.
EVERY = 60
#: The same for HTML tables, which are fewer and shorter.
HTML_EVERY = 6


def in_sample(every: int = EVERY):
    """The annotated documents: a sample by hash, so that it spreads over the folds."""
    return F.pmod(F.xxhash64("doc_id", F.lit(42)), F.lit(every)) == 0


def annotated(spark, d) -> DataFrame:
    """Cells of the relational tables."""
    cells = R.sheet_cells(spark, d)
    good = cells.groupBy("table_id").agg(F.bool_or(F.col("label") == "D").alias("d")).where("d").select("table_id")
    return materialise(cells.join(good, "table_id", "left_semi"), "annotated")


def counted(cells: DataFrame, similarity: bool = True) -> DataFrame:
    return materialise(C.counts(cells, C.length_stats(cells, None), similarity), "counted")


def crf_predictions(rows: DataFrame, scheme: str, k: int = 10, max_iter: int = 15, every: int = EVERY) -> DataFrame:
    """Labels of every row: folds by document; a document's model has seen the annotated documents of other folds only."""
    feats = materialise(C.features(rows, scheme), "features")
    parts = L.assign_folds(feats, k)
    train = feats.where(in_sample(every))
    vocab = crf.vocabulary(train, 2)
    folds = list(range(k))
    models = crf.fit(materialise(crf.sequences(train, vocab, LABELS, parts), "sequences"), vocab, LABELS, folds=folds, max_iter=max_iter)
    seqs = crf.sequences(feats, vocab, LABELS, parts)
    return truths(crf.decode(seqs, dict(zip(folds, models))), feats)


def truths(decoded: DataFrame, feats: DataFrame) -> DataFrame:
    """(table_id, row_no, fold, assigned, truth) of decoded tables."""
    both = decoded.select("table_id", "fold", F.posexplode("labels").alias("row_no", "assigned"))
    return both.join(feats.select("table_id", "row_no", F.col("label").alias("truth")), ["table_id", "row_no"])


def bayes_predictions(rows: DataFrame, k: int = 10, alpha: float = 1.0) -> DataFrame:
    """Bayes scores over log bins and the automaton; a fold's counts are all annotated counts less its own."""
    feats = C.features(rows, "logbin").join(small(L.assign_folds(rows, k), "fold-of"), "doc_id")
    flat = materialise(feats.select("fold", "doc_id", "table_id", "row_no", "label", F.explode("feats.name").alias("feature")).withColumn("attr", F.substring_index("feature", "=", 1)), "bayes")
    seen = flat.where(in_sample())
    spark = rows.sparkSession
    base = spark.createDataFrame([(f, y) for f in range(k) for y in LABELS], "fold int, y string")
    by = seen.groupBy("fold", "feature", "attr", F.col("label").alias("y")).agg(F.count("*").alias("n"))
    alln = by.groupBy("feature", "attr", "y").agg(F.sum("n").alias("all"))
    sizes = alln.groupBy("attr").agg(F.count_distinct("feature").alias("v"))
    held = seen.select("fold", "table_id", "row_no", F.col("label").alias("y")).distinct().groupBy("fold", "y").agg(F.count("*").alias("r"))
    allr = held.groupBy("y").agg(F.sum("r").alias("all_r"))
    lab = base.join(allr, "y", "left").join(held, ["fold", "y"], "left").select("fold", "y", (F.coalesce("all_r", F.lit(0)) - F.coalesce("r", F.lit(0))).alias("r"))
    names = alln.select("feature", "attr").distinct().join(sizes, "attr")
    grid = F.broadcast(lab).crossJoin(names).join(alln.drop("attr"), ["feature", "y"], "left").join(by.drop("attr"), ["fold", "feature", "y"], "left")  # folds x labels x vocabulary
    ll = grid.select("fold", "feature", "y", F.log((F.coalesce("all", F.lit(0)) - F.coalesce("n", F.lit(0)) + alpha) / (F.col("r") + alpha * F.col("v"))).alias("ll"))
    scores = flat.join(small(ll, "bayes-table"), ["fold", "feature"]).groupBy("fold", "table_id", "row_no", F.col("y")).agg(F.sum("ll").alias("s"))
    scored = scores.join(F.broadcast(lab), ["fold", "y"]).select("table_id", "row_no", F.col("y").alias("label"), (F.col("s") + F.log(F.col("r") + alpha)).alias("score"))
    path = L.automaton_decode(scored).select("table_id", F.posexplode(F.split("labels", "")).alias("row_no", "assigned"))
    return path.join(flat.select("table_id", "row_no", F.col("label").alias("truth")).distinct(), ["table_id", "row_no"])


def header_predictions(cells: DataFrame, k: int = 10, first: bool = False) -> DataFrame:
    rows = materialise(header.row_features(cells), "header-rows")
    folds = L.assign_folds(rows, k)
    rows = materialise(rows.join(small(folds, "fold-of"), "doc_id"), "header-folds")
    out = None
    for f in range(k):
        rules = header.fit(rows.where(in_sample() & (F.col("fold") != f)), "hd" if first else "all")
        part = (header.first_row if first else header.predict)(rows.where(F.col("fold") == f), rules)
        out = part if out is None else out.unionByName(part)
    return out.select("table_id", "row_no", "assigned", "truth")


def measured(pred: DataFrame, method: str) -> DataFrame:
    wrong = F.col("truth") != F.col("assigned")
    hd = wrong & (F.col("truth").isin("H", "D") | F.col("assigned").isin("H", "D"))
    t = pred.groupBy("table_id").agg(F.count("*").alias("rows"), F.sum((~wrong).cast("long")).alias("right"), F.bool_or(wrong).alias("bad"), F.bool_or(hd).alias("bad_hd"))
    share = lambda c: F.round(F.avg((~F.col(c)).cast("double")), 6)
    return t.agg(F.sum("rows").alias("rows"), F.round(F.sum("right") / F.sum("rows"), 6).alias("row_accuracy"), share("bad").alias("table_accuracy"), share("bad_hd").alias("table_accuracy_hd")).select(F.lit(method).alias("method"), "*")


def method_comparison(spark, d) -> DataFrame:
    """Row and full-table accuracy of the four methods, the first-row form and the all-data reference."""
    cells = annotated(spark, d)
    rows = counted(cells)
    data = cells.select("table_id", "row_no", F.lit("D").alias("assigned"), F.col("label").alias("truth")).distinct()
    runs = [
        ("CRF-LOGBIN", crf_predictions(rows, "logbin")), ("CRF-LINEAR", crf_predictions(rows, "linear")), ("BAYES-AUTO", bayes_predictions(counted(cells, False))),
        ("HDR-RULES", header_predictions(cells)), ("HDR-FIRST", header_predictions(cells, first=True)), ("ALL-DATA", data),
    ]
    out = None
    for name, pred in runs:
        m = measured(pred, name)
        out = m if out is None else out.unionByName(m)
    return out


def encoding_ablation(spark, d) -> DataFrame:
    """The same field with each of the four encodings: precision, recall and F1 of each class, change of F1 against the linear encoding, and accuracies."""
    rows = counted(annotated(spark, d))
    out = None
    for scheme in ("linear", "logbin", "threshold", "direct"):
        pred = materialise(crf_predictions(rows, scheme), f"predicted-{scheme}")
        m = L.prf(pred).crossJoin(F.broadcast(measured(pred, scheme)))  # classes x one row
        out = m if out is None else out.unionByName(m)
    out = materialise(out, "ablation")
    base = out.where("method = 'linear'").select("cls", F.col("f1").alias("f_linear"))
    return out.join(F.broadcast(base), "cls", "left").select("method", "cls", "truths", "given", "right", "p", "r", "f1", F.round(F.col("f1") - F.col("f_linear"), 6).alias("delta_f"), "row_accuracy", "table_accuracy", "table_accuracy_hd")


def fold_summary(spark, d) -> DataFrame:
    """Row accuracy and accuracy of whole tables of each fold, and their means over the folds (fold -1), for the logarithmic encoding."""
    cells = annotated(spark, d)
    pred = materialise(crf_predictions(counted(cells), "logbin"), "predicted-folds")
    return L.fold_means(pred)


def confusion_sheets(spark, d) -> DataFrame:
    """Confusion of the field's labels on sheets, counts and shares in % with sums."""
    return L.confusion_shares(crf_predictions(counted(annotated(spark, d)), "logbin"))


def transfer(spark, d) -> DataFrame:
    """Train on the sheets, apply unchanged to the census table."""
    cells, other = annotated(spark, d).where(in_sample()), R.census_cells(spark, d)
    stats = C.length_stats(cells, None)
    model = label.train(cells, max_iter=30)
    found = label.label(other, model).select("table_id", F.posexplode("labels").alias("row_no", "assigned"))
    truth = other.where("col_no = 0").select("table_id", "row_no", F.col("label").alias("truth"))
    return found.join(truth, ["table_id", "row_no"]).select("row_no", "truth", "assigned")


def transfer_measures(spark, d) -> DataFrame:
    """A field fitted to annotated sheets, applied unchanged to three other collections: rows, tables right in H and D, tables right in full."""
    model = label.train(annotated(spark, d).where(in_sample()))
    out = None
    for name, cells in (("census", R.census_cells(spark, d)), ("ledgers", R.ledger_cells(spark, d)), ("html", html_standard(spark, d))):
        cells = materialise(cells, f"transfer-{name}")
        found = label.label(cells.drop("label"), model).select("table_id", F.posexplode("labels").alias("row_no", "assigned"))
        truth = cells.where("col_no = 0").select("table_id", "row_no", F.col("label").alias("truth"))
        m = measured(found.join(truth, ["table_id", "row_no"]), name)
        out = m if out is None else out.unionByName(m)
    return out


def layout_cells(spark, d) -> dict[str, DataFrame]:
    """Grids that hold no relation: navigation lists of pages, and lines of documents cut at bars."""
    nav = F.regexp_extract("html", "(?s)<nav>(.*?)</nav>", 1)
    items = F.regexp_extract_all(nav, F.lit("<li><a[^>]*>([^<]*)</a></li>"), 1)
    lists = T(spark, d, "pages").select(F.col("page_id").alias("table_id"), F.posexplode(items).alias("row_no", "text")).withColumn("col_no", F.lit(0))
    barred = T(spark, d, "documents").where(F.contains("text", F.lit(" | "))).select(F.col("doc_id").alias("table_id"), F.split("text", "\n").alias("lines"))
    lines = barred.select("table_id", F.posexplode(F.filter("lines", lambda x: F.contains(x, F.lit(" | ")))).alias("row_no", "line"))
    return {"page_lists": lists, "text_grids": lines.select("table_id", "row_no", F.posexplode(F.split("line", r" \| ")).alias("col_no", "text"))}


def filter_quality(spark, d) -> DataFrame:
    """The relational filter on sheets and on grids that hold no relation: tables kept, and its precision and recall over all of them."""
    from . import structure as S

    sheets = materialise(R.sheet_cells(spark, d), "filter-sheets")
    labels = materialise(S.sheet_labels(spark, d).select("table_id", L.relational(F.col("labels")).alias("truth")), "filter-truth")
    train = sheets.where(in_sample()).join(labels.where("truth").select("table_id"), "table_id", "left_semi")
    model = label.train(train)
    scored = label.label(sheets.drop("label"), model).join(labels, "table_id")
    scored = materialise(scored.withColumn("__a", in_sample()), "filter-scored")
    cut = L.score_threshold(scored.where("__a"))
    kept = L.relational(F.array_join("labels", "")) & (F.col("mean_logprob") >= F.lit(cut))
    out = scored.where("not __a").select(F.lit("sheets").alias("collection"), "truth", kept.alias("kept"))
    for name, cells in layout_cells(spark, d).items():
        out = out.unionByName(label.label(cells, model).select(F.lit(name).alias("collection"), F.lit(False).alias("truth"), kept.alias("kept")))
    by = materialise(out.groupBy("collection", "truth", "kept").agg(F.count("*").alias("n")), "filter-counts")
    hit = F.sum(F.when(F.col("truth") & F.col("kept"), F.col("n")).otherwise(0)).cast("double")
    total = by.agg(F.round(F.try_divide(hit, F.sum(F.when(F.col("kept"), F.col("n")))), 6).alias("precision"), F.round(F.try_divide(hit, F.sum(F.when(F.col("truth"), F.col("n")))), 6).alias("recall"))
    return by.crossJoin(F.broadcast(total))


def on_pages(spark, d):
    """The orders whose tables pages carry, and their lines, so that no other table is rendered; lines are not dealt out for it where pages are up to a million."""
    pages = T(spark, d, "pages").select("page_id")
    few = F.broadcast(pages) if pages.count() <= 1_000_000 else pages
    return lambda rows: html.carried(rows, few if "l_linenumber" in rows.columns else pages, "o_orderkey")


def html_standard(spark, d, css: str = "external") -> DataFrame:
    """Cells of the HTML tables in the common form, with the labels of the sheets they were made from."""
    only = R.picked(spark, d, on_pages(spark, d))
    cells = html.as_cells(html_cells(spark, d, css, only), per_page=8)
    truth = R.sheet_rows(spark, d, only).select("table_id", "row_no", "doc_id", "label")  # every row has a cell
    return cells.drop("doc_id", "label").join(truth, ["table_id", "row_no"])


def label_html(spark, d) -> DataFrame:
    """Tables read from pages, labelled by a field that was fitted to annotated sheets: rows that are right, by class."""
    model = label.train(annotated(spark, d).where(in_sample()))
    cells = materialise(html_standard(spark, d), "html-cells")
    found = label.label(cells.drop("label"), model).select("table_id", F.posexplode("labels").alias("row_no", "assigned"))
    truth = cells.where("col_no = 0").select("table_id", "row_no", F.col("label").alias("truth"))
    return L.prf(found.join(truth, ["table_id", "row_no"]))


def crossval_html(spark, d) -> DataFrame:
    """Ten folds on the HTML tables alone: accuracies of each fold and their means (fold -1)."""
    cells = materialise(html_standard(spark, d), "html-cells")
    return L.fold_means(crf_predictions(counted(cells), "logbin", every=HTML_EVERY))


def style_accuracy(spark, d) -> DataFrame:
    """Row accuracy and whole-table accuracy with each level of style that the reader resolves."""
    out = None
    for css in ("none", "inline", "embedded", "external"):
        cells = materialise(html_standard(spark, d, css), f"html-{css}")
        m = measured(materialise(crf_predictions(counted(cells), "logbin", every=HTML_EVERY), f"predicted-{css}"), css)
        out = m if out is None else out.unionByName(m)
    return out


def label_tall(spark, d) -> DataFrame:
    """One table of all order lines under one header, labelled by the block decoder."""
    model = label.train(annotated(spark, d).where(in_sample()))
    cells = R.run(spark, d, R.SKEW_CELLS)
    return label.label_tall(cells, model).groupBy("assigned").agg(F.count("*").alias("n"))


def html_cells(spark, d, css: str = "external", only: R.Only | None = None) -> DataFrame:
    pages = T(spark, d, "pages").select("page_id", "html")
    return html.read_tables(html.rendered_pages(R.sheet_cells(spark, d, only or on_pages(spark, d)), pages), css, html.SHEETS)


def style_levels(spark, d) -> DataFrame:
    """Bold cells that the reader finds at each style level."""
    out = None
    for css in ("none", "inline", "embedded", "external"):
        m = html_cells(spark, d, css).agg(F.lit(css).alias("css"), F.sum(F.col("bold").cast("long")).alias("bold"), F.count("*").alias("cells"))
        out = m if out is None else out.unionByName(m)
    return out


def html_roundtrip(spark, d) -> DataFrame:
    return html_cells(spark, d).select((F.col("page_id") * 8 + F.col("table_no")).alias("table_id"), "row_no", "col_no", "text", "colspan", F.when(F.col("is_anchor"), F.col("bold")).alias("bold"))


def raw_page_tables(spark, d) -> DataFrame:
    return html.read_tables(T(spark, d, "pages").select("page_id", "html")).agg(F.count("*").alias("cells"))


def queries() -> dict:
    return {"method_comparison": method_comparison, "encoding_ablation": encoding_ablation, "transfer_census": transfer, "transfer_measures": transfer_measures, "filter_quality": filter_quality, "fold_summary": fold_summary, "confusion_sheets": confusion_sheets, "label_html": label_html, "crossval_html": crossval_html, "style_accuracy": style_accuracy, "label_tall": label_tall, "html_roundtrip": html_roundtrip, "html_style_levels": style_levels, "html_raw_pages": raw_page_tables}


def oracle_sql() -> dict:
    return {
        "html_roundtrip": f"select table_id, row_no, col_no, text, colspan, case when colspan = 1 or text <> '' then bold end as bold from ({R.SHEET_CELLS}) where table_id < 8 * (select count(*) from pages)",
        "html_raw_pages": "select 0 as cells",
    }
