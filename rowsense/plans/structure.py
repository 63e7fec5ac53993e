"""Queries over rendered grids and real sequences: attributes, encodings, labels, schemas, measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import cells as C
from ..model import BOOLEANS, DATE, LABELS, NUMBER
from ..operators import crf
from ..operators import labels as L
from ..sources import rendered as R

STATS = C.LengthStats(8.0, 4.0)  # fixed thresholds for the queries that an oracle repeats
KIND = f"case when trim(text) = '' then 'empty' when REGEX(trim(text), '{NUMBER}') then 'number' when REGEX(trim(text), '{DATE}') then 'date' else 'text' end".replace("REGEX", "regexp_matches")
CELLS = f"({R.SHEET_CELLS})"
#: Attributes that oracles repeat.
FLAGS = {"ISMERGED": "colspan > 1", "ISBOLD": "bold", "ISITALIC": "italic", "ISCOLORED": "bg <> 'none'", "ISEMPTY": "kind = 'empty'", "ISTEXT": "kind = 'text'", "ISNUMERIC": "kind = 'number'", "ISDATE": "kind = 'date'", "ISSHORTTEXT": "kind = 'text' and length(text) < 4", "ISLONGTEXT": "kind = 'text' and length(text) > 12", "ISTOTAL": "contains(lower(text), 'total')", "ISUNDERLINED": "underline"}
FORMAT = f"case kind when 'empty' then 'none' when 'text' then 'text' when 'date' then case when contains(text, '-') then 'iso' else 'slash' end else case when contains(text, '%') then 'percent' when contains(text, '$') then 'currency' when contains(text, '.') then 'fixed' || cast(length(regexp_extract(text, '[.]([0-9]+)', 1)) as varchar) when contains(text, ',') then 'grouped' else 'integer' end end"
KINDED = f"k as (select *, {KIND} as kind from {CELLS})"
_counts = lambda extra="": ", ".join(f"sum(case when {e} then 1 else 0 end) as {n}" for n, e in FLAGS.items())
ROWC = f"with {KINDED}, r as (select table_id, row_no, label, count(*) as r, {_counts()} from k group by 1, 2, 3), u as (" + " union all ".join(f"select table_id, row_no, label, r, '{n}' as attr, {n} as c from r" for n in FLAGS) + ")"
BIN = "case when c = 0 then '0' when c = r then '0-' when 2 * c <= r then cast(cast(floor(log2(c)) as int) + 1 as varchar) else cast(cast(floor(log2(r - c)) as int) + 1 as varchar) || '-' end || ',' || cast(cast(floor(log2(r)) as int) as varchar)"


def raw(spark, d, similarity=False) -> DataFrame:
    """(table_id, row_no, label, r, attr, c) of the Boolean attributes."""
    x = C.counts(R.sheet_cells(spark, d), STATS, similarity, values=False)
    names = list(FLAGS)
    return x.select("table_id", "row_no", "label", "r", F.explode("raw").alias("e")).select("table_id", "row_no", "label", "r", "e.attr", "e.c").where(F.col("attr").isin(*names) if not similarity else F.col("attr").contains(".") & ~F.col("attr").contains("="))


def profiles(spark, d) -> DataFrame:
    """(label, r, attr, c, n): ``raw`` with rows of equal label, width and counts taken together before their attributes are unnested."""
    x = C.counts(R.sheet_cells(spark, d), STATS, False, values=False).groupBy("label", "r", F.col("raw.c").alias("cs")).agg(F.count("*").alias("n"))
    x = x.select("label", "r", "n", F.posexplode("cs").alias("at", "c"))
    return x.select("label", "r", F.element_at(F.array(*map(F.lit, BOOLEANS)), F.col("at") + 1).alias("attr"), "c", "n").where(F.col("attr").isin(*FLAGS))


def text_lengths(spark, d) -> DataFrame:
    n = F.length("text")
    x = R.run(spark, d, "select text from benchmark union all select text from documents")
    return x.where(C.kind(F.col("text")) == "text").agg(F.count("*").alias("n"), F.round(F.avg(n), 6).alias("mean"), F.round(F.stddev_pop(n), 4).alias("sd"))


def turns(spark, d) -> DataFrame:
    return R.run(spark, d, R.TURNS)


def sheet_labels(spark, d) -> DataFrame:
    return L.sequences(R.sheet_rows(spark, d).select("doc_id", "table_id", "row_no", "label"), ["doc_id", "table_id"], "row_no")


SEQ = f"s as (select doc_id, table_id, string_agg(label, '' order by row_no) as labels from ({R.SHEET_ROWS}) group by 1, 2)"
RUNS = "select {by}, string_agg(label, '' order by {order}) as pattern from (select *, lag(label) over (partition by {by} order by {order}) as before from ({src})) where before is null or before <> label group by {by}"

# turns as rows with features

TURN_FEATS = ["len", "lines", "ask", "upper", "first"]
TURN_SQL = f"""t as (select conv_id, turn, label, case when length(text) < 40 then 'a' when length(text) < 120 then 'b' when length(text) < 300 then 'c' else 'd' end as len,
 case when contains(text, chr(10)) then '1' else '0' end as lines, case when ends_with(text, '?') then '1' else '0' end as ask,
 case when substr(text, 1, 1) >= 'A' and substr(text, 1, 1) <= 'Z' then '1' else '0' end as upper, case when turn = 0 then '1' else '0' end as first from ({R.TURNS}))"""


def turn_feats(spark, d) -> DataFrame:
    """(conv_id, turn, label, attr, feature)."""
    n, one = F.length("text"), F.substring("text", 1, 1)
    flag = lambda c: F.when(c, "1").otherwise("0")
    cols = {"len": F.when(n < 40, "a").when(n < 120, "b").when(n < 300, "c").otherwise("d"), "lines": flag(F.contains("text", F.lit("\n"))), "ask": flag(F.col("text").endswith("?")), "upper": flag((one >= "A") & (one <= "Z")), "first": flag(F.col("turn") == 0)}
    feats = F.array(*[F.struct(F.lit(k).alias("attr"), F.concat(F.lit(k + "="), v).alias("feature")) for k, v in cols.items()])
    return turns(spark, d).select("conv_id", "turn", "label", F.explode(feats).alias("e")).select("conv_id", "turn", "label", "e.*")


ROLES = ["A", "S", "U"]
NB_SQL = f"""with {TURN_SQL}, f as ({" union all ".join(f"select conv_id, turn, label, '{a}' as attr, '{a}=' || {a} as feature from t" for a in TURN_FEATS)}),
n as (select feature, label, count(*) as n from f group by 1, 2), z as (select attr, count(distinct feature) as v from f group by 1), p as (select label, count(*) as rows from t group by 1),
lab as (select unnest(['A', 'S', 'U']) as label), nm as (select distinct attr, feature from f),
ll as (select nm.feature, lab.label, cast(round(ln((coalesce(n.n, 0) + 1.0) / (coalesce(p.rows, 0) + z.v)) * 1e6) as bigint) as ll from nm cross join lab left join n on n.feature = nm.feature and n.label = lab.label join z on z.attr = nm.attr left join p on p.label = lab.label),
pr as (select lab.label, cast(round(ln((coalesce(rows, 0) + 1.0) / ((select sum(rows) from p) + 3.0)) * 1e6) as bigint) as lp from lab left join p on p.label = lab.label),
sc as (select f.conv_id, f.turn, ll.label, sum(ll) + max(lp) as score from f join ll on ll.feature = f.feature join pr on pr.label = ll.label group by 1, 2, 3)"""


def nb_argmax(spark, d) -> DataFrame:
    return L.argmax(L.bayes_scores(turn_feats(spark, d), ["conv_id", "turn"], ROLES), ["conv_id", "turn"], ROLES)


# a fixed integer model over five row counts

COUNTS = ["ISEMPTY", "ISNUMERIC", "ISBOLD", "ISTOTAL"]
EMIT = {
    "D": "10 * num + case when bold = 0 then 15 else 0 end", "H": "case when bold = r then 20 else 0 end + case when num = 0 then 15 else 0 end + case when empty = 0 then 10 else 0 end",
    "B": "case when empty = r then 60 else 0 end", "T": "case when empty = r - 1 and bold > 0 then 25 else 0 end", "G": "case when empty = r - 1 then 22 else 0 end",
    "N": "case when empty = r - 1 and bold = 0 then 24 else 0 end", "A": "60 * total + case when num > 0 and empty > 0 then 5 else 0 end",
}
TRANS = [[8, 0, 3, 0, 4, 3, 5], [8, 5, 3, 0, 4, 0, 0], [6, 6, 2, 0, 0, 5, 0], [0, 8, 6, 1, 0, 0, 0], [9, 0, 0, 0, 1, 0, 0], [0, 0, 4, 0, 0, 3, 0], [2, 0, 3, 0, 3, 2, 1]]
START = [0, 9, 1, 9, 0, 0, 0]
END = [6, 1, 3, 0, 0, 5, 6]


def demo_emissions(spark, d) -> DataFrame:
    x = C.counts(R.sheet_cells(spark, d), STATS, False)
    c = F.map_from_entries("raw")
    x = x.select("table_id", "row_no", "r", c["ISEMPTY"].alias("empty"), c["ISNUMERIC"].alias("num"), c["ISBOLD"].alias("bold"), c["ISTOTAL"].alias("total"))
    return x.select("table_id", "row_no", F.array(*[F.expr(EMIT[k]).cast("long") for k in LABELS]).alias("e"))


def demo_tables(spark, d) -> DataFrame:
    """(table_id, es): the emissions of each table's rows in order."""
    return demo_emissions(spark, d).groupBy("table_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("row_no", "e"))), lambda s: s["e"]).alias("es"))


def viterbi_demo(spark, d) -> DataFrame:
    return demo_tables(spark, d).select("table_id", crf.native_path(F.col("es"), TRANS, START, END, LABELS).alias("labels"))


def viterbi_blocks(spark, d) -> DataFrame:
    """The same paths from the block decoder, with blocks so small that most tables have several."""
    rows = crf.decode_blocks(demo_emissions(spark, d), TRANS, START, END, LABELS, block=8)
    return rows.groupBy("table_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("row_no", "assigned"))), lambda s: s["assigned"]), "").alias("labels"))


def path_sql(rows: str, labels: list[str], trans, start, end) -> str:
    """Best path by recursion; ``rows`` gives a relation e of table_id, row_no and one score e0, e1 .. for each label."""
    k = range(len(labels))
    pick = lambda j, extra, what: "case " + " ".join(f"when s{i} + {extra(i, j)} = greatest({', '.join(f's{q} + {extra(q, j)}' for q in k)}) then {what(i)}" for i in k) + " end"
    step = ", ".join(f"greatest({', '.join(f's{i} + {trans[i][j]}' for i in k)}) + e{j}, {pick(j, lambda i, j: trans[i][j], lambda i: f'p{i}')} || '{labels[j]}'" for j in k)
    return f"""with recursive {rows}, v(table_id, row_no, {", ".join(f"s{j}, p{j}" for j in k)}) as (
      select table_id, row_no, {", ".join(f"e{j} + {start[j]}, '{labels[j]}'" for j in k)} from e where row_no = 0
      union all select v.table_id, e.row_no, {step} from v join e on e.table_id = v.table_id and e.row_no = v.row_no + 1),
    n as (select table_id, max(row_no) as last from e group by 1)
    select v.table_id, {pick(0, lambda i, j: end[i], lambda i: f"p{i}")} as labels from v join n on n.table_id = v.table_id and n.last = v.row_no"""


def viterbi_sql() -> str:
    e = ", ".join(f"cast({EMIT[x]} as bigint) as e{j}" for j, x in enumerate(LABELS))
    counts = ", ".join(f"sum(case when {FLAGS[n]} then 1 else 0 end) as {a}" for n, a in zip(COUNTS, ("empty", "num", "bold", "total")))
    return path_sql(f"{KINDED}, c as (select table_id, row_no, count(*) as r, {counts} from k group by 1, 2), e as (select table_id, row_no, {e} from c)", LABELS, TRANS, START, END)


# learned models on the conversations: real labels


def turn_sequences(spark, d):
    f = turn_feats(spark, d).groupBy("conv_id", "turn", "label").agg(F.collect_list(F.struct(F.col("feature").alias("name"), F.lit(1.0).alias("value"))).alias("feats"))
    f = f.select(F.col("conv_id").alias("doc_id"), F.col("conv_id").alias("table_id"), F.col("turn").alias("row_no"), "label", "feats")
    vocab = crf.vocabulary(f)
    folds = L.assign_folds(f)
    return crf.sequences(f, vocab, ROLES, folds), vocab


def crossval_turns(spark, d) -> DataFrame:
    """Ten folds by conversation: every turn with its true and assigned label, and its fold."""
    seqs, vocab = turn_sequences(spark, d)
    folds = list(range(10))
    models = crf.fit(seqs, vocab, ROLES, folds=folds, max_iter=30)
    return predictions(seqs, crf.decode(seqs, dict(zip(folds, models))), ROLES)


def predictions(seqs: DataFrame, decoded: DataFrame, labels: list[str]) -> DataFrame:
    both = decoded.select("table_id", "fold", F.posexplode("labels").alias("row_no", "assigned"))
    truth = seqs.select("table_id", F.posexplode("y").alias("row_no", "y")).select("table_id", "row_no", F.element_at(F.array(*map(F.lit, labels)), F.col("y") + 1).alias("truth"))
    return both.join(truth, ["table_id", "row_no"])


def sheet_features(spark, d, scheme="logbin") -> DataFrame:
    cells = R.sheet_cells(spark, d)
    stats = C.length_stats(cells, None)
    return C.features(C.counts(cells, stats), scheme)


def crf_label_sheets(spark, d) -> DataFrame:
    """Train on the annotated tables (documents of fold 0 of 10), label the rest: truth and assigned labels of each row."""
    f = sheet_features(spark, d).withColumn("__a", F.col("doc_id") % 10 == 0)
    train = f.where("__a")
    vocab = crf.vocabulary(train, 2)
    model = crf.fit(crf.sequences(train, vocab, LABELS), vocab, LABELS, max_iter=25)[0]
    rest = crf.sequences(f.where("not __a"), vocab, LABELS)
    return predictions(rest, crf.decode(rest, {-1: model}), LABELS)


def first_row_predictions(spark, d) -> DataFrame:
    """The first row is the header, all else is data."""
    return R.sheet_rows(spark, d).select("table_id", "row_no", F.col("label").alias("truth"), F.when(F.col("row_no") == 0, "H").otherwise("D").alias("assigned"))


FIRST = f"p as (select table_id, row_no, label as truth, case when row_no = 0 then 'H' else 'D' end as assigned from ({R.SHEET_ROWS}))"


def events_runs(spark, d) -> DataFrame:
    x = R.run(spark, d, "select user_id, ts, event_id, substr(event_type, 1, 2) as label from events")
    w = F.lag("label").over(W.partitionBy("user_id").orderBy("ts", "event_id"))
    kept = x.withColumn("before", w).where("before is null or before <> label")
    return kept.groupBy("user_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("ts", "event_id", "label"))), lambda s: s["label"]), "").alias("pattern"))


def queries() -> dict:
    cells, rows = R.sheet_cells, R.sheet_rows
    sims = lambda s, d: raw(s, d, True).groupBy("label", "attr").agg(F.sum("c").alias("c"))
    return {
        "class_counts": lambda s, d: rows(s, d).groupBy("label").agg(F.count("*").alias("n")),
        "grid_rows_sheets": lambda s, d: cells(s, d).select("doc_id", "table_id", "row_no", "col_no", "text", "colspan", "bold", "align", "label"),
        "grid_census": lambda s, d: R.census_cells(s, d).select("row_no", "col_no", "text", "label"),
        "grid_crosstab": lambda s, d: R.run(s, d, "select p_brand, p_type, l_shipdate from lineitem join part on p_partkey = l_partkey").where(F.year("l_shipdate").between(1995, 2001)).groupBy("p_brand", "p_type", (1 + 4 * (F.year("l_shipdate") - 1995) + F.quarter("l_shipdate") - 1).alias("col_no")).agg(F.count("*").alias("n")),
        "cell_types": lambda s, d: cells(s, d).groupBy("label", C.kind(F.col("text")).alias("kind")).agg(F.count("*").alias("n")),
        "cell_attr_counts": lambda s, d: profiles(s, d).groupBy("label", "attr").agg(F.sum(F.col("c") * F.col("n")).alias("c")),
        "text_length_stats": text_lengths,
        "similarity_counts": sims,
        "logbin_sheets": lambda s, d: profiles(s, d).groupBy("attr", C.log_bin(F.col("c"), F.col("r")).alias("bin")).agg(F.sum("n").alias("n")),
        "logbin_wide": lambda s, d: R.run(s, d, "select vec_id, embedding from embeddings").select("vec_id", F.size(F.filter("embedding", lambda v: v < 0)).alias("c"), F.size("embedding").alias("r")).select("vec_id", "c", C.log_bin(F.col("c"), F.col("r")).alias("bin")),
        "enc_linear": lambda s, d: raw(s, d).groupBy("attr", F.round(C.linear(F.col("c"), F.col("r")), 6).alias("v")).agg(F.count("*").alias("n")),
        "enc_threshold": lambda s, d: raw(s, d).groupBy("attr", C.threshold(F.col("c"), F.col("r")).alias("v")).agg(F.count("*").alias("n")),
        "enc_direct": lambda s, d: raw(s, d).groupBy("attr", C.direct(F.col("c"), F.col("r")).alias("v")).agg(F.count("*").alias("n")),
        "encoding_sparsity": lambda s, d: profiles(s, d).agg(F.count_distinct("attr", "c", "r").alias("direct_names"), F.count_distinct("attr", C.log_bin(F.col("c"), F.col("r"))).alias("logbin_names"), F.count_distinct("attr", C.linear(F.col("c"), F.col("r"))).alias("linear_values")),
        "pattern_top_sheets": lambda s, d: L.top(sheet_labels(s, d).select(F.lit("sheet").alias("format"), L.collapse(F.col("labels")).alias("pattern")), "format", 10).select("pattern", "n", "rank"),
        "pattern_turns": lambda s, d: L.sequences(turns(s, d), ["conv_id"], "turn").groupBy(L.collapse(F.col("labels")).alias("pattern")).agg(F.count("*").alias("n")),
        "pattern_events": events_runs,
        "simple_share": lambda s, d: sheet_labels(s, d).agg(F.count("*").alias("tables"), F.sum(L.is_simple(F.col("labels")).cast("long")).alias("simple"), F.sum(L.relational(F.col("labels")).cast("long")).alias("relational")),
        "annotation_stats": lambda s, d: sheet_labels(s, d).where(L.relational(F.col("labels"))).agg(F.count_distinct("doc_id").alias("docs"), F.count("*").alias("tables"), F.sum((F.length(F.regexp_replace("labels", "[^H]", "")) > 1).cast("long")).alias("multi_header"), F.sum(F.col("labels").rlike("[^HD]").cast("long")).alias("other_classes")),
        "relational_rule": lambda s, d: sheet_labels(s, d).select("table_id", L.relational(F.col("labels")).alias("relational")),
        "nb_counts": lambda s, d: L.bayes_counts(turn_feats(s, d)),
        "nb_argmax": nb_argmax,
        "viterbi_demo": viterbi_demo,
        "viterbi_blocks": viterbi_blocks,
        "automaton_sheets": lambda s, d: L.automaton_decode(demo_scores(s, d)),
        "crossval_turns": crossval_turns,
        "crf_label_sheets": crf_label_sheets,
        "fold_assign": lambda s, d: L.assign_folds(R.run(s, d, "select c_custkey as doc_id from customer")),
        "denormalised": lambda s, d: L.denormalise(cells(s, d), "col_no = 1").select("table_id", "row_no", "text", "category"),
        "schema_columns": lambda s, d: L.build_schema(cells(s, d), C.kind(F.col("text"))).select("table_id", "col_no", "name", "type", "n_type", "n_all"),
        "schema_records": lambda s, d: cells(s, d).where("label = 'D' and col_no = 2").groupBy("table_id").agg(F.sum(F.expr("try_cast(text as bigint)")).alias("quantity")),
        "schema_tables": lambda s, d: L.schemas(cells(s, d), C.kind(F.col("text"))).select("doc_id", "table_id", F.array_join("title", "; ").alias("title"), F.array_join("notes", "; ").alias("notes"), F.array_join("aggregates", "; ").alias("aggregates"), F.array_join(F.transform("columns", lambda c: F.concat_ws(":", c["name"], c["type"])), ", ").alias("columns"), "n_data_rows"),
        "record_values": lambda s, d: L.records(cells(s, d)).select("table_id", "row_no", "category", F.posexplode("values").alias("col_no", "value")),
        "metrics_path_prf": lambda s, d: L.prf(path_predictions(s, d)),
        "metrics_path_confusion": lambda s, d: L.confusion_shares(path_predictions(s, d)),
        "metrics_path_folds": lambda s, d: L.fold_means(path_predictions(s, d).withColumn("fold", (F.col("table_id") % 10).cast("int"))),
        "automaton_patterns": lambda s, d: L.automaton_decode(demo_scores(s, d), **dict(zip(("moves", "emits", "accept"), L.pattern_automaton()))).groupBy("adheres").agg(F.count("*").alias("n")),
        "data_only": lambda s, d: L.keep(cells(s, d)).groupBy("table_id").agg(F.count_distinct("row_no").alias("n_rows"), F.count("*").alias("n_cells")),
        "merged_fill": lambda s, d: L.merged_fill(cells(s, d)).where("label = 'H'").select("table_id", "row_no", "col_no", "filled"),
        "metrics_rowacc": lambda s, d: L.row_accuracy(first_row_predictions(s, d)),
        "metrics_table": lambda s, d: L.table_accuracy(first_row_predictions(s, d)).unionByName(L.table_accuracy(first_row_predictions(s, d), ("H", "D"))),
        "metrics_prf": lambda s, d: L.prf(first_row_predictions(s, d)),
        "metrics_confusion": lambda s, d: L.confusion(first_row_predictions(s, d)),
        "metrics_topconf": lambda s, d: L.top_confusions(first_row_predictions(s, d), 5),
        "column_overlap": lambda s, d: cells(s, d).where("label = 'D' and col_no = 3").join(R.run(s, d, "select distinct p_brand as text from part"), "text").groupBy("text").agg(F.count_distinct("table_id").alias("tables")),
        "all_data": lambda s, d: rows(s, d).agg(F.count("*").alias("n"), F.sum((F.col("label") == "D").cast("long")).alias("right")),
        "page_domains": lambda s, d: R.run(s, d, "select url from pages").select(F.regexp_extract("url", "://([^/?#]+)", 1).alias("domain")).groupBy("domain").agg(F.count("*").alias("n")),
        "page_suffix_top": lambda s, d: R.run(s, d, "select url from pages").select(F.regexp_extract("url", r"://[^/?#]*\.([a-z]+)", 1).alias("suffix")).groupBy("suffix").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "suffix").limit(6),
        "text_grid_cells": lambda s, d: R.run(s, d, "select doc_id, text from documents").where(F.contains("text", F.lit(" | "))).select("doc_id", F.posexplode(F.split("text", "\n")).alias("row_no", "line")).where(F.contains("line", F.lit(" | "))).select("doc_id", F.col("row_no").cast("long").alias("row_no"), F.size(F.split("line", r" \| ")).cast("long").alias("n_cells")),
    }


def path_predictions(spark, d) -> DataFrame:
    """(table_id, row_no, truth, assigned): rows labelled by the integer field's best path."""
    path = viterbi_demo(spark, d).select("table_id", F.posexplode(F.split("labels", "")).alias("row_no", "assigned"))
    return path.join(R.sheet_rows(spark, d).select("table_id", "row_no", F.col("label").alias("truth")), ["table_id", "row_no"])


def demo_scores(spark, d) -> DataFrame:
    """Row scores of the fixed integer model, long form."""
    x = C.counts(R.sheet_cells(spark, d), STATS, False)
    c = F.map_from_entries("raw")
    x = x.select("table_id", "row_no", "r", c["ISEMPTY"].alias("empty"), c["ISNUMERIC"].alias("num"), c["ISBOLD"].alias("bold"), c["ISTOTAL"].alias("total"))
    return x.select("table_id", "row_no", F.explode(F.array(*[F.struct(F.lit(k).alias("label"), F.expr(EMIT[k]).cast("long").alias("score")) for k in LABELS])).alias("e")).select("table_id", "row_no", "e.*")


def oracle_sql() -> dict:
    near = ", ".join(f"({e}) as {n}" for n, e in FLAGS.items())
    sim = " union all ".join(
        f"select label, '{n}.{m}.{s}' as attr, sum(case when a.{n} and {'coalesce(b.' + n + ', false)' if m == 'same' else 'not coalesce(b.' + n + ', false)'} then 1 else 0 end) as c from f a left join f b on b.table_id = a.table_id and b.col_no = a.col_no and b.row_no = a.row_no {'-' if s == 'prev' else '+'} 1 group by 1"
        .replace("select label", "select a.label") for n in FLAGS for s in ("prev", "next") for m in ("same", "diff"))
    sim += "".join(f" union all select a.label, '{n}.same.{s}' as attr, sum(case when a.{n} = b.{n} then 1 else 0 end) as c from f a left join f b on b.table_id = a.table_id and b.col_no = a.col_no and b.row_no = a.row_no {'-' if s == 'prev' else '+'} 1 group by 1" for n in ("align", "font", "format") for s in ("prev", "next"))
    prf = "select cls, sum(t) as truths, sum(a) as given, sum(ok) as \"right\" from (select truth as cls, 1 as t, 0 as a, case when truth = assigned then 1 else 0 end as ok from p union all select assigned, 0, 1, 0 from p) group by 1"
    path = viterbi_sql()
    path_p = f"vp as ({path}), p as (select r.table_id, r.row_no, r.label as truth, substr(vp.labels, r.row_no + 1, 1) as assigned from vp join ({R.SHEET_ROWS}) r on r.table_id = vp.table_id)"
    category = f"select *, last_value(case when label = 'G' and col_no = 0 then text end ignore nulls) over (partition by table_id order by row_no, col_no rows unbounded preceding) as category from {CELLS}"
    line = lambda y: f"coalesce((select string_agg(t, '; ' order by row_no) from ln where ln.table_id = x.table_id and label = '{y}'), '')"
    folds = "t as (select table_id % 10 as fold, table_id, count(*) as r, count(*) filter (truth = assigned) as ok, bool_or(truth <> assigned) as bad, bool_or(truth <> assigned and (truth in ('H', 'D') or assigned in ('H', 'D'))) as hd from p group by 1, 2), b as (select cast(fold as int) as fold, sum(r) as rows, count(*) as tables, sum(ok)::double / sum(r) as ra, avg(case when bad then 0.0 else 1.0 end) as ta, avg(case when hd then 0.0 else 1.0 end) as th from t group by 1), u as (select * from b union all select -1, sum(rows), sum(tables), avg(ra), avg(ta), avg(th) from b)"
    return {
        "schema_tables": f"""with {KINDED}, ln as (select table_id, row_no, label, coalesce(string_agg(text, ' | ' order by col_no) filter (text <> ''), '') as t from k where label in ('T', 'N', 'A') group by 1, 2, 3),
            h as (select table_id, col_no, string_agg(text, ' / ' order by row_no) filter (label = 'H' and text <> '') as name from k where label in ('H', 'D') group by 1, 2),
            c as (select table_id, col_no, arg_max(kind, (n, case kind when 'date' then 1 when 'number' then 2 else 3 end)) as type from (select table_id, col_no, kind, count(*) as n from k where label = 'D' and kind <> 'empty' group by 1, 2, 3) group by 1, 2),
            g as (select table_id, bool_or(label = 'G') as grouped, count(distinct row_no) filter (label = 'D') as n from k group by 1),
            x as (select h.table_id, string_agg(coalesce(h.name, 'col_' || cast(h.col_no as varchar)) || ':' || coalesce(c.type, 'empty'), ', ' order by h.col_no) as cols from h left join c on c.table_id = h.table_id and c.col_no = h.col_no group by 1)
            select o.o_custkey as doc_id, x.table_id, {line('T')} as title, {line('N')} as notes, {line('A')} as aggregates, case when g.grouped then 'category:text, ' else '' end || x.cols as columns, g.n as n_data_rows
            from x join g on g.table_id = x.table_id join orders o on o.o_orderkey = x.table_id where g.n > 0""",
        "record_values": f"select table_id, row_no, category, col_no, text as value from ({category}) where label = 'D'",
        "metrics_path_prf": f"with {path_p}, s as ({prf}), m as (select *, \"right\"::double / nullif(given, 0) as p1, \"right\"::double / nullif(truths, 0) as r1 from s) select cls, truths, given, \"right\", round(p1, 6) as p, round(r1, 6) as r, round(2 * p1 * r1 / nullif(p1 + r1, 0), 6) as f1 from m",
        "metrics_path_confusion": f"with {path_p} select truth, assigned, count(*) as n, round(count(*) * 100.0 / (select count(*) from p), 4) as percent from p group by cube (truth, assigned)",
        "metrics_path_folds": f"with {path_p}, {folds} select fold, cast(rows as bigint) as rows, cast(tables as bigint) as tables, round(ra, 6) as row_accuracy, round(ta, 6) as table_accuracy, round(th, 6) as table_accuracy_hd from u",
        "class_counts": f"select label, count(*) as n from ({R.SHEET_ROWS}) group by 1",
        "grid_rows_sheets": f"select doc_id, table_id, row_no, col_no, text, colspan, bold, align, label from {CELLS}",
        "grid_census": f"select row_no, col_no, text, label from ({R.CENSUS_CELLS})",
        "grid_crosstab": R.CROSSTAB_CELLS,
        "cell_types": f"with {KINDED} select label, kind, count(*) as n from k group by 1, 2",
        "cell_attr_counts": ROWC + " select label, attr, sum(c) as c from u group by 1, 2",
        "text_length_stats": f"select count(*) as n, round(avg(length(text)), 6) as mean, round(stddev_pop(length(text)), 4) as sd from (select text from benchmark union all select text from documents) where {KIND} = 'text'",
        "similarity_counts": f"with {KINDED}, f as (select table_id, row_no, col_no, label, align, font, {FORMAT} as format, {near} from k) {sim}",
        "logbin_sheets": ROWC + f" select attr, {BIN} as bin, count(*) as n from u group by 1, 2",
        "logbin_wide": f"select vec_id, cast(c as int) as c, {BIN} as bin from (select vec_id, len(list_filter(embedding, lambda v: v < 0)) as c, len(embedding) as r from embeddings)",
        "enc_linear": ROWC + " select attr, round(cast(c as double) / r, 6) as v, count(*) as n from u group by 1, 2",
        "enc_threshold": ROWC + " select attr, cast(c as double) / r < 0.5 as v, count(*) as n from u group by 1, 2",
        "enc_direct": ROWC + " select attr, cast(c as varchar) || ' of ' || cast(r as varchar) as v, count(*) as n from u group by 1, 2",
        "encoding_sparsity": ROWC + f" select count(distinct (attr, c, r)) as direct_names, count(distinct (attr, {BIN})) as logbin_names, count(distinct (attr, cast(c as double) / r)) as linear_values from u",
        "pattern_top_sheets": f"with q as ({RUNS.format(by='table_id', order='row_no', src=R.SHEET_ROWS)}) select pattern, n, rank from (select pattern, count(*) as n, cast(row_number() over (order by count(*) desc, pattern) as int) as rank from q group by 1) where rank <= 10",
        "pattern_turns": f"with q as ({RUNS.format(by='conv_id', order='turn', src=R.TURNS)}) select pattern, count(*) as n from q group by 1",
        "pattern_events": RUNS.format(by="user_id", order="ts, event_id", src="select user_id, ts, event_id, substr(event_type, 1, 2) as label from events"),
        "simple_share": f"with {SEQ} select count(*) as tables, count(*) filter (regexp_matches(labels, '^HD+$')) as simple, count(*) filter (contains(labels, 'H') and contains(labels, 'D')) as relational from s",
        "annotation_stats": f"with {SEQ} select count(distinct doc_id) as docs, count(*) as tables, count(*) filter (length(regexp_replace(labels, '[^H]', '', 'g')) > 1) as multi_header, count(*) filter (regexp_matches(labels, '[^HD]')) as other_classes from s where contains(labels, 'H') and contains(labels, 'D')",
        "relational_rule": f"with {SEQ} select table_id, contains(labels, 'H') and contains(labels, 'D') as relational from s",
        "nb_counts": NB_SQL + " select feature, label, n from n",
        "nb_argmax": NB_SQL + " select conv_id, turn, arg_max(label, (score, case label when 'A' then 3 when 'S' then 2 else 1 end)) as assigned from sc group by 1, 2",
        "viterbi_demo": viterbi_sql(),
        "viterbi_blocks": viterbi_sql(),
        "fold_assign": "select c_custkey as doc_id, cast((row_number() over (order by c_custkey) - 1) % 10 as int) as fold from customer",
        "denormalised": f"select table_id, row_no, text, category from (select *, last_value(case when label = 'G' and col_no = 0 then text end ignore nulls) over (partition by table_id order by row_no, col_no rows unbounded preceding) as category from {CELLS}) where label = 'D' and col_no = 1",
        "schema_columns": f"with {KINDED}, n as (select table_id, col_no, coalesce(nullif(string_agg(text, ' / ' order by row_no) filter (text <> ''), ''), 'col_' || cast(col_no as varchar)) as name from k where label = 'H' group by 1, 2), t as (select table_id, col_no, kind, count(*) as n from k where label = 'D' and kind <> 'empty' group by 1, 2, 3), b as (select table_id, col_no, arg_max(kind, (n, case kind when 'text' then 3 when 'number' then 2 else 1 end)) as type, max(n) as n_type, sum(n) as n_all from t group by 1, 2) select n.table_id, n.col_no, name, type, n_type, n_all from n left join b on b.table_id = n.table_id and b.col_no = n.col_no",
        "schema_records": "select l_orderkey as table_id, sum(cast(l_quantity as bigint)) as quantity from lineitem join part on p_partkey = l_partkey join orders on o_orderkey = l_orderkey join customer on c_custkey = o_custkey group by 1",
        "data_only": "select l_orderkey as table_id, count(*) as n_rows, count(*) * max(case cast(floor(l_orderkey / 10) as bigint) % 4 when 0 then 3 when 1 then 5 when 2 then 7 else 10 end) as n_cells from lineitem join part on p_partkey = l_partkey join orders on o_orderkey = l_orderkey join customer on c_custkey = o_custkey group by 1",
        "merged_fill": f"select table_id, row_no, col_no, case when colspan = 1 then text when col_no < 2 then 'Item' else 'Detail' end as filled from {CELLS} where label = 'H'",
        "metrics_rowacc": f"with {FIRST} select count(*) as n, count(*) filter (truth = assigned) as \"right\" from p",
        "metrics_table": f"with {FIRST}, b as (select table_id, bool_or(truth <> assigned) as a, bool_or(truth <> assigned and (truth in ('H', 'D') or assigned in ('H', 'D'))) as hd from p group by 1) select count(*) as tables, count(*) filter (not a) as \"right\" from b union all select count(*), count(*) filter (not hd) from b",
        "metrics_prf": f"with {FIRST}, s as ({prf}), m as (select *, \"right\"::double / nullif(given, 0) as p1, \"right\"::double / nullif(truths, 0) as r1 from s) select cls, truths, given, \"right\", round(p1, 6) as p, round(r1, 6) as r, round(2 * p1 * r1 / nullif(p1 + r1, 0), 6) as f1 from m",
        "metrics_confusion": f"with {FIRST} select truth, assigned, count(*) as n from p group by cube (truth, assigned)",
        "metrics_topconf": f"with {FIRST} select truth, assigned, count(*) as n from p where truth <> assigned group by 1, 2 order by n desc, truth, assigned limit 5",
        "column_overlap": f"select c.text, count(distinct table_id) as tables from {CELLS} c where label = 'D' and col_no = 3 and text in (select p_brand from part) group by 1",
        "all_data": f"select count(*) as n, count(*) filter (label = 'D') as \"right\" from ({R.SHEET_ROWS})",
        "page_domains": "select regexp_extract(url, '://([^/?#]+)', 1) as domain, count(*) as n from pages group by 1",
        "page_suffix_top": r"select regexp_extract(url, '://[^/?#]*\.([a-z]+)', 1) as suffix, count(*) as n from pages group by 1 order by n desc, suffix limit 6",
        "text_grid_cells": "select doc_id, i - 1 as row_no, len(string_split(line, ' | ')) as n_cells from (select doc_id, unnest(string_split(text, chr(10))) as line, unnest(range(1, len(string_split(text, chr(10))) + 1)) as i from documents) where contains(line, ' | ')",
    }
