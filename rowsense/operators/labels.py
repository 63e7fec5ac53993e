"""Label-level methods: patterns, Bayes scores, the pattern automaton, measures, schemas."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..common import materialise, small
from ..model import LABELS

#: Fixed: common table patterns, a star marks a block that repeats.
PATTERNS = ["HD", "THD", "HDA", "THDA", "H(GD)*", "H(BD)*", "TBHD", "THDN", "HDN", "TBHD(BN)*"]
#: Moves of the general automaton. P is anything before the header (T, N, B); E is a blank between header and data.
MOVES = {"S": "PH", "P": "PH", "H": "HDGE", "G": "GD", "E": "EDG", "D": "DAGBN", "A": "AGBND", "B": "BDAGN", "N": "NB"}
EMITS = {"P": "TNB", "H": "H", "G": "G", "E": "B", "D": "D", "A": "A", "B": "B", "N": "N"}
ACCEPT = "DABN"


def sequences(rows: DataFrame, by: list[str], order: str, label: str = "label") -> DataFrame:
    """(by, labels): the labels of each table in order, as one text."""
    return rows.groupBy(*by).agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct(order, label))), lambda s: s[label]), "").alias("labels"))


def collapse(labels: Column) -> Column:
    """Runs of one label become one letter."""
    return F.regexp_replace(labels, r"(.)\1+", "$1")


def star(pattern: Column, generalise: bool = False) -> Column:
    """Blocks of two letters or more that repeat become (block)*; generalise also stars a single GD, BD or BN block."""
    out = F.regexp_replace(pattern, r"(\w{2,}?)\1+", "($1)*")
    return F.regexp_replace(out, r"(?<![(\w])?(GD|BD|BN)(?![)*])", "($1)*") if generalise else out


def top(patterns: DataFrame, by: str, k: int = 6) -> DataFrame:
    n = patterns.groupBy(by, "pattern").agg(F.count("*").alias("n"))
    return n.withColumn("rank", F.row_number().over(W.partitionBy(by).orderBy(F.desc("n"), "pattern"))).where(F.col("rank") <= k)


def is_simple(labels: Column) -> Column:
    return labels.rlike("^HD+$")


def relational(labels: Column) -> Column:
    """The truth rule: a header and a data row."""
    return F.contains(labels, F.lit("H")) & F.contains(labels, F.lit("D"))


def bayes_counts(feats: DataFrame) -> DataFrame:
    """(feature, label, n) of exploded features; fit of the naive Bayes scores is this one aggregation."""
    return feats.groupBy("feature", "label").agg(F.count("*").alias("n"))


def bayes_scores(feats: DataFrame, key: list[str], labels: list[str], alpha: float = 1.0) -> DataFrame:
    """(key, label, score): summed fixed-point log-likelihoods of a row's features, add-alpha smoothed.

    ``feats`` has key columns, attr, feature and label (the truth, from which counts are taken). Each
    attribute is a multinomial over its values. The count tables are as small as the vocabulary and broadcast.
    """
    counts = bayes_counts(feats)
    spark = feats.sparkSession
    names = feats.select("attr", "feature").distinct()
    sizes = names.groupBy("attr").agg(F.count("*").alias("values"))
    rows = feats.select(*key, "label").distinct().groupBy("label").agg(F.count("*").alias("rows"))
    every = spark.createDataFrame([(x,) for x in labels], "label string")
    table = names.crossJoin(F.broadcast(every)).join(counts, ["feature", "label"], "left").join(sizes, "attr").join(rows, "label", "left")
    unit = lambda p: F.round(F.log(p) * 1e6).cast("long")
    ll = table.select("feature", "label", unit((F.coalesce("n", F.lit(0)) + alpha) / (F.coalesce("rows", F.lit(0)) + alpha * F.col("values"))).alias("ll"))
    total = rows.agg(F.sum("rows").alias("total"))
    prior = every.join(rows, "label", "left").crossJoin(F.broadcast(total)).select("label", unit((F.coalesce("rows", F.lit(0)) + alpha) / (F.col("total") + alpha * len(labels))).alias("lp"))
    summed = feats.select(*key, "feature").join(small(ll, "bayes-table"), "feature").groupBy(*key, "label").agg(F.sum("ll").alias("s"))
    return summed.join(F.broadcast(prior), "label").select(*key, "label", (F.col("s") + F.col("lp")).alias("score"))


def argmax(scores: DataFrame, key: list[str], labels: list[str]) -> DataFrame:
    """Best label of each row; ties go to the earlier label."""
    at = F.array_position(F.array(*map(F.lit, labels)), F.col("label"))
    return scores.groupBy(*key).agg(F.max_by("label", F.struct("score", -at)).alias("assigned"))


def pattern_automaton(patterns: list[str] = PATTERNS) -> tuple[dict, dict, list]:
    """(moves, emits, accepting states) of the walks through any of the patterns; each letter stands for a run, a starred block comes once or more."""
    moves, emits, accept = {"S": []}, {}, []
    for k, pattern in enumerate(patterns):
        flat = pattern.replace("*", "").replace("(", "").replace(")", "")
        names = [f"{k}.{i}" for i in range(len(flat))]
        moves["S"].append(names[0])
        for i, (name, letter) in enumerate(zip(names, flat)):
            emits[name] = letter
            moves[name] = [name, *names[i + 1 : i + 2]]
        if "(" in pattern:
            first = pattern.index("(")
            moves[names[pattern.index(")") - 2]].append(names[first])
        accept.append(names[-1])
    return moves, emits, accept


def automaton_batch(e: np.ndarray, moves=MOVES, emits=EMITS, accept=ACCEPT, labels: list[str] = LABELS, start: str = "S") -> tuple[np.ndarray, np.ndarray]:
    """Label numbers of the best accepted walk through tables of equal length (tables, rows, labels), and whether there is one.

    Without a walk each row has its best label. Ties go to the state named first, and to the label named first.
    """
    b, n, _ = e.shape
    states = list(emits)
    best, lab = np.empty((b, n, len(states))), np.empty((b, n, len(states)), np.int64)
    for j, t in enumerate(states):
        ids = np.array([labels.index(x) for x in emits[t]])
        at = e[:, :, ids].argmax(2)
        lab[:, :, j], best[:, :, j] = ids[at], np.take_along_axis(e[:, :, ids], at[:, :, None], 2)[:, :, 0]
    reach = np.full((len(states), len(states)), -np.inf)
    for i, x in enumerate(states):
        for t in moves[x]:
            reach[i, states.index(t)] = 0
    cur = np.where(np.isin(states, list(moves[start]))[None], best[:, 0], -np.inf)
    back = np.zeros((b, n, len(states)), np.int64)
    for i in range(1, n):
        got = cur[:, :, None] + reach
        back[:, i] = got.argmax(1)
        cur = got.max(1) + best[:, i]
    end = np.where(np.isin(states, list(accept))[None], cur, -np.inf)
    at, found = end.argmax(1), end.max(1) > -np.inf
    path, every = e.argmax(2), np.arange(b)
    for i in range(n - 1, -1, -1):
        path[found, i] = lab[every, i, at][found]
        at = back[every, i, at]
    return path, found


def automaton_path(scores: list[dict[str, float]], moves=MOVES, emits=EMITS, accept=ACCEPT, labels: list[str] = LABELS, start: str = "S") -> tuple[str, bool]:
    """``automaton_batch`` for one table of rows that map labels to scores."""
    if not scores:
        return "", False
    path, found = automaton_batch(np.array([[[r.get(x, -np.inf) for x in labels] for r in scores]], float), moves, emits, accept, labels, start)
    return "".join(labels[i] for i in path[0]), bool(found[0])


def automaton_decode(scores: DataFrame, table: str = "table_id", order: str = "row_no", moves=MOVES, emits=EMITS, accept=ACCEPT, labels: list[str] = LABELS, start: str = "S") -> DataFrame:
    """(table, labels, adheres) of row scores (table, order, label, score), tables of equal length at once."""
    one = scores.groupBy(table, order).agg(F.array(*[F.max(F.when(F.col("label") == x, F.col("score").cast("double"))) for x in labels]).alias("e"))
    nested = one.groupBy(table).agg(F.array_sort(F.collect_list(F.struct(order, "e"))).alias("rows")).select(table, F.size("rows").alias("n"), F.flatten("rows.e").alias("e"))

    def run(batches):
        import pyarrow as pa

        for b in batches:
            n = b.column(1).to_numpy(zero_copy_only=False)
            flat = b.column(2).flatten().to_numpy(zero_copy_only=False).reshape(-1, len(labels))
            flat, offs = np.where(np.isnan(flat), -np.inf, flat), np.concatenate([[0], np.cumsum(n)])
            out, good = [None] * len(n), np.zeros(len(n), bool)
            for size in np.unique(n).tolist():
                at = np.flatnonzero(n == size)
                path, good[at] = automaton_batch(flat[offs[at][:, None] + np.arange(size)], moves, emits, accept, labels, start)
                for i, y in zip(at.tolist(), path.tolist()):
                    out[i] = "".join(labels[x] for x in y)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.string()), pa.array(good)], names=[table, "labels", "adheres"])

    return nested.mapInArrow(run, f"{table} long, labels string, adheres boolean")


def score_threshold(scored: DataFrame, least: float = 0.995) -> float:
    """Cut of the mean log-probability that keeps at least this share of the truly relational training tables (``truth``)."""
    found = scored.where("truth").agg(F.percentile_approx("mean_logprob", 1 - least, 10_000)).first()[0]
    return float("-inf") if found is None else float(found)


# measures over predictions (table_id, row_no, truth, assigned)


def row_accuracy(pred: DataFrame, by: list[str] | None = None) -> DataFrame:
    return pred.groupBy(*(by or [])).agg(F.count("*").alias("n"), F.sum((F.col("truth") == F.col("assigned")).cast("long")).alias("right"))


def table_accuracy(pred: DataFrame, classes: tuple[str, ...] | None = None) -> DataFrame:
    """Tables in which every row is right, or no row of the given classes is missed or wrongly given."""
    wrong = F.col("truth") != F.col("assigned")
    if classes:
        wrong = wrong & (F.col("truth").isin(*classes) | F.col("assigned").isin(*classes))
    return pred.groupBy("table_id").agg(F.bool_or(wrong).alias("bad")).agg(F.count("*").alias("tables"), F.sum((~F.col("bad")).cast("long")).alias("right"))


def prf(pred: DataFrame) -> DataFrame:
    """Counts, precision, recall and F1 of each class; null where undefined."""
    pairs = pred.select(F.explode(F.array(F.struct(F.col("truth").alias("cls"), F.lit(1).alias("t"), F.lit(0).alias("a"), (F.col("truth") == F.col("assigned")).cast("int").alias("ok")), F.struct(F.col("assigned").alias("cls"), F.lit(0).alias("t"), F.lit(1).alias("a"), F.lit(0).alias("ok")))).alias("e")).select("e.*")
    s = pairs.groupBy("cls").agg(F.sum("t").alias("truths"), F.sum("a").alias("given"), F.sum("ok").alias("right"))
    p, r = F.try_divide(F.col("right").cast("double"), F.col("given")), F.try_divide(F.col("right").cast("double"), F.col("truths"))
    return s.select("cls", "truths", "given", "right", F.round(p, 6).alias("p"), F.round(r, 6).alias("r"), F.round(F.try_divide(2 * p * r, p + r), 6).alias("f1"))


def confusion(pred: DataFrame) -> DataFrame:
    """(truth, assigned, n) with margins, in one pass; nulls mark the sums."""
    return pred.cube("truth", "assigned").agg(F.count("*").alias("n"))


def confusion_shares(pred: DataFrame) -> DataFrame:
    """The confusion matrix with margins (nulls mark sums) and its shares of all rows in %."""
    n = confusion(pred)
    total = n.where("truth is null and assigned is null").select(F.col("n").alias("__total"))
    return n.crossJoin(F.broadcast(total)).select("truth", "assigned", "n", F.round(F.col("n") * 100.0 / F.col("__total"), 4).alias("percent"))


def fold_means(pred: DataFrame) -> DataFrame:
    """Rows, tables, row and whole-table accuracy of each fold, and (fold -1) sums and plain means over the folds."""
    wrong = F.col("truth") != F.col("assigned")
    hd = wrong & (F.col("truth").isin("H", "D") | F.col("assigned").isin("H", "D"))
    t = pred.groupBy("fold", "table_id").agg(F.count("*").alias("rows"), F.sum((~wrong).cast("long")).alias("right"), F.bool_or(wrong).alias("bad"), F.bool_or(hd).alias("bad_hd"))
    share = lambda c: F.avg((~F.col(c)).cast("double"))
    by = t.groupBy("fold").agg(F.sum("rows").alias("rows"), F.count("*").alias("tables"), (F.sum("right") / F.sum("rows")).alias("row_accuracy"), share("bad").alias("table_accuracy"), share("bad_hd").alias("table_accuracy_hd"))
    names = ["row_accuracy", "table_accuracy", "table_accuracy_hd"]
    mean = by.agg(F.lit(-1).alias("fold"), F.sum("rows").alias("rows"), F.sum("tables").alias("tables"), *[F.avg(n).alias(n) for n in names])
    return by.unionByName(mean).select("fold", "rows", "tables", *[F.round(n, 6).alias(n) for n in names])


def top_confusions(pred: DataFrame, k: int = 10) -> DataFrame:
    return pred.where("truth <> assigned").groupBy("truth", "assigned").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "truth", "assigned").limit(k)


def delta_f(a: DataFrame, b: DataFrame) -> DataFrame:
    """Change in F1 from a to b by class."""
    return a.select("cls", F.col("f1").alias("f_a")).join(b.select("cls", F.col("f1").alias("f_b")), "cls", "full").select("cls", F.round(F.col("f_b") - F.col("f_a"), 6).alias("delta"))


# schemas


def denormalise(cells: DataFrame, wanted: str = "true") -> DataFrame:
    """Data cells (those that are ``wanted``) with the text of the latest group header above them; no other cell is sorted."""
    data, group = F.expr(f"label = 'D' and ({wanted})"), (F.col("label") == "G") & (F.col("col_no") == 0)
    head = F.when(group, F.col("text"))
    w = W.partitionBy("table_id").orderBy("row_no", "col_no").rowsBetween(W.unboundedPreceding, 0)
    return cells.where(data | group).withColumn("category", F.last(head, ignorenulls=True).over(w)).where(data)


def column_names(cells: DataFrame) -> DataFrame:
    """(table_id, col_no, name): header texts of a column from top to bottom, joined by ' / '."""
    parts = F.array_sort(F.collect_list(F.when(F.col("text") != "", F.struct("row_no", "text"))))
    name = F.array_join(F.transform(parts, lambda p: p["text"]), " / ")
    return cells.where("label = 'H'").groupBy("table_id", "col_no").agg(name.alias("name")).withColumn("name", F.when(F.col("name") == "", F.concat(F.lit("col_"), F.col("col_no").cast("string"))).otherwise(F.col("name")))


def column_types(cells: DataFrame, kind: Column) -> DataFrame:
    """(table_id, col_no, type, share): the most frequent non-empty kind of the data cells; ties to the wider one."""
    rank = F.array_position(F.array(*map(F.lit, ["date", "number", "text"])), F.col("kind"))
    n = cells.where("label = 'D'").withColumn("kind", kind).where("kind <> 'empty'").groupBy("table_id", "col_no", "kind").agg(F.count("*").alias("n"))
    return n.groupBy("table_id", "col_no").agg(F.max_by("kind", F.struct("n", rank)).alias("type"), F.max("n").alias("n_type"), F.sum("n").alias("n_all"))


def keep(cells: DataFrame, classes: tuple[str, ...] = ("D",)) -> DataFrame:
    """Cells of rows of these classes, so that simpler extractors can use the table."""
    return cells.where(F.col("label").isin(*classes))


def records(cells: DataFrame) -> DataFrame:
    """(doc_id, table_id, row_no, category, values): a record for each data row, its values by column, with the text of its group."""
    d = denormalise(cells)
    values = F.transform(F.array_sort(F.collect_list(F.struct("col_no", "text"))), lambda v: v["text"])
    return d.groupBy("doc_id", "table_id", "row_no").agg(F.max("category").alias("category"), values.alias("values"))


def schemas(cells: DataFrame, kind: Column) -> DataFrame:
    """(doc_id, table_id, title, columns, notes, aggregates, n_data_rows): the schema of every table with a data row.

    Columns come from all places that hold a header or data cell; one without a header text is named by its number,
    one without data has type ``empty``. ``category`` is the first column where the table has group headers. Titles,
    notes and aggregate rows are kept as texts, top to bottom.
    """
    kinded = cells.withColumn("__kind", kind)
    rank = F.array_position(F.array(*map(F.lit, ["date", "number", "text"])), F.col("__kind"))
    n = kinded.where("label in ('H', 'D')").groupBy("doc_id", "table_id", "col_no", "__kind").agg(
        F.sum((F.col("label") == "D").cast("long")).alias("n"), F.collect_list(F.when((F.col("label") == "H") & (F.col("text") != ""), F.struct("row_no", "text"))).alias("heads")
    )
    data = (F.col("__kind") != "empty") & (F.col("n") > 0)
    cols = n.groupBy("doc_id", "table_id", "col_no").agg(
        F.coalesce(F.max_by("__kind", F.when(data, F.struct("n", rank))), F.lit("empty")).alias("type"), F.max(F.when(data, F.col("n"))).alias("n_type"), F.sum(F.when(data, F.col("n"))).alias("n_all"),
        F.array_join(F.transform(F.array_sort(F.flatten(F.collect_list("heads"))), lambda h: h["text"]), " / ").alias("name"),
    )
    name = F.when(F.col("name") == "", F.concat(F.lit("col_"), F.col("col_no").cast("string"))).otherwise(F.col("name"))
    column = F.struct(F.col("col_no").alias("pos"), name.alias("name"), "type", F.round(F.try_divide(F.col("n_type").cast("double"), F.col("n_all")), 6).alias("type_share"))
    own = cols.groupBy("doc_id", "table_id").agg(F.array_sort(F.collect_list(column)).alias("columns"))
    line = cells.where("label in ('T', 'N', 'A', 'G', 'D')").groupBy("doc_id", "table_id", "row_no", "label").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.when((F.col("label") != "D") & (F.col("text") != ""), F.struct("col_no", "text")))), lambda c: c["text"]), " | ").alias("text"))
    texts = lambda y: F.transform(F.array_sort(F.collect_list(F.when(F.col("label") == y, F.struct("row_no", "text")))), lambda r: r["text"])
    rest = line.groupBy("doc_id", "table_id").agg(texts("T").alias("title"), texts("N").alias("notes"), texts("A").alias("aggregates"), F.bool_or(F.col("label") == "G").alias("grouped"), F.sum((F.col("label") == "D").cast("long")).alias("n_data_rows")).where("n_data_rows > 0")
    category = F.array(F.struct(F.lit(-1).alias("pos"), F.lit("category").alias("name"), F.lit("text").alias("type"), F.lit(1.0).alias("type_share")))
    return own.join(rest, ["doc_id", "table_id"]).select("doc_id", "table_id", "title", F.when(F.col("grouped"), F.concat(category, "columns")).otherwise(F.col("columns")).alias("columns"), "notes", "aggregates", "n_data_rows")


def build_schema(cells: DataFrame, kind: Column) -> DataFrame:
    return column_names(cells).join(column_types(cells, kind), ["table_id", "col_no"], "left")


def merged_fill(cells: DataFrame) -> DataFrame:
    """Cells of header and data rows with the text of the merged cell that covers them, across columns and rows.

    A merged cell is known by its anchor: ``is_anchor`` where the reader gives it, else its spans laid out from the
    first cell that no earlier one covers. An empty anchor leaves its cells empty.
    """
    base = cells.select("*", (F.col("rowspan") if "rowspan" in cells.columns else F.lit(1)).alias("__rows"))
    wide = base.where((F.col("colspan") > 1) | (F.col("__rows") > 1))
    if "is_anchor" in cells.columns:
        anchors = wide.where("is_anchor")
    else:
        # covered cells repeat their anchor's spans: within a run of equal spans an anchor stands at every colspan-th place
        w = W.partitionBy("table_id", "row_no").orderBy("col_no")
        fresh = F.coalesce((F.lag("colspan").over(w) != F.col("colspan")) | (F.lag("col_no").over(w) != F.col("col_no") - 1), F.lit(True))
        run = F.sum(fresh.cast("int")).over(w)
        numbered = wide.withColumn("__run", run)
        place = F.row_number().over(W.partitionBy("table_id", "row_no", "__run").orderBy("col_no")) - 1
        anchors = numbered.withColumn("__place", place).where(F.col("__place") % F.col("colspan") == 0)
    over = F.explode(F.flatten(F.transform(F.sequence(F.lit(0), F.col("__rows") - 1), lambda i: F.transform(F.sequence(F.lit(0), F.col("colspan") - 1), lambda j: F.struct((F.col("row_no") + i).cast("int").alias("row_no"), (F.col("col_no") + j).cast("int").alias("col_no"), F.col("text").alias("__text")))))).alias("e")
    covered = anchors.select("table_id", over).select("table_id", "e.*").groupBy("table_id", "row_no", "col_no").agg(F.max("__text").alias("__text"))
    filled = F.when(F.col("label").isin("H", "D"), F.coalesce("__text", "text")).otherwise(F.col("text"))
    return cells.join(covered, ["table_id", "row_no", "col_no"], "left").withColumn("filled", filled).drop("__text")


def assign_folds(docs: DataFrame, k: int = 10, key: str = "doc_id") -> DataFrame:
    """Folds of equal size by document, in the order of the key. Ranks are counted inside ranges of keys, so no task sees all documents."""
    spark = docs.sparkSession
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1)
    one = docs.select(key).distinct().repartitionByRange(parts, key).withColumn("__part", F.spark_partition_id())
    one = materialise(one, "folds")
    sizes = one.groupBy("__part").agg(F.count("*").alias("__n"))  # a row for each range
    before = sizes.select("__part", F.coalesce(F.sum("__n").over(W.orderBy("__part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("__before"))
    rank = F.row_number().over(W.partitionBy("__part").orderBy(key)) - 1
    return one.join(F.broadcast(before), "__part").select(key, ((F.col("__before") + rank) % k).cast("int").alias("fold"))
