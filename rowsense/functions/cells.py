"""Cell attributes as bit masks, similarity with neighbouring rows, counts and their encodings.

An attribute is one bit of a cell's mask, computed on flat cells inside generated code. Similarity
compares a cell's mask with those of the cells above and below it by one window, and counting is
one aggregation of bits by row. Tables are cut into blocks of rows for both, so one exchange serves
them and no task holds a whole table; a block's neighbouring rows travel with it.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..model import BOOLEANS, DATE, DISCRETE, NUMBER, TAGS, TOTAL_WORDS

#: What a reader may leave out, with the value that then holds.
DEFAULTS = {
    "colspan": "1", "rowspan": "1", "bold": "false", "italic": "false", "underline": "false", "align": "'left'", "fg": "'none'", "bg": "'none'",
    "font": "'none'", "is_th": "false", "in_thead": "false", "label": "cast(null as string)", "doc_id": "cast(0 as bigint)",
}
#: Rows of a block.
BLOCK = 4096


@dataclass(frozen=True)
class LengthStats:
    """Thresholds for short and long text: one standard deviation about the mean."""

    mean: float
    sd: float


def standard(cells: DataFrame) -> DataFrame:
    """Cells of any reader with every column that attributes need; ``format`` comes from the text where the reader has none."""
    have = set(cells.columns)
    df = cells.select("*", *[F.expr(v).alias(k) for k, v in DEFAULTS.items() if k not in have])
    return df if "format" in have else df.withColumn("format", number_format(F.col("text")))


def number_format(text: Column) -> Column:
    """Class of a displayed value: none, percent, currency, iso or slash dates, integer, grouped, fixed with its decimals, text."""
    t = F.trim(F.regexp_replace(text, "\u00a0", " "))
    decimals = F.length(F.regexp_extract(t, "[.]([0-9]+)", 1)).cast("string")
    number = F.when(F.contains(t, F.lit("%")), "percent").when(F.contains(t, F.lit("$")), "currency").when(F.contains(t, F.lit(".")), F.concat(F.lit("fixed"), decimals)).when(F.contains(t, F.lit(",")), "grouped").otherwise("integer")
    return F.when(F.coalesce(t == "", F.lit(True)), "none").when(t.rlike(NUMBER), number).when(t.rlike(DATE), F.when(F.contains(t, F.lit("-")), "iso").otherwise("slash")).otherwise("text")


def kind(text: Column) -> Column:
    """empty, number, date or text."""
    t = F.trim(F.replace(text, F.lit("\u00a0"), F.lit(" ")))
    return F.when(t == "", "empty").when(t.rlike(NUMBER), "number").when(t.rlike(DATE), "date").otherwise("text")


def length_stats(cells: DataFrame, fraction: float | None = 0.01, seed: int = 42) -> LengthStats:
    """Mean and deviation of the length of text cells; a sample, or all where fraction is None."""
    df = cells if fraction is None else cells.sample(fraction=fraction, seed=seed)
    n = F.length("text")
    r = df.where(kind(F.col("text")) == "text").agg(F.avg(n), F.stddev_pop(n)).first()
    return LengthStats(float(r[0] or 0.0), float(r[1] or 0.0))


def flags(stats: LengthStats, total_words: list[str] = TOTAL_WORDS) -> dict[str, Column]:
    """The Boolean attributes of a standard cell with its ``kind``."""
    c, k, n = F.col, F.col("kind"), F.length("text")
    low = F.lower("text")  # a plain word needs no regular expression
    word = reduce(or_, [F.contains(low, F.lit(x)) if x.isalnum() else low.rlike(x) for x in total_words])
    return {
        "ISMERGED": (c("colspan") > 1) | (c("rowspan") > 1), "ISBOLD": c("bold"), "ISITALIC": c("italic"), "ISCOLORED": (c("bg") != "none") | (c("fg") != "none"), "ISEMPTY": k == "empty", "ISTEXT": k == "text", "ISNUMERIC": k == "number", "ISDATE": k == "date",
        "ISSHORTTEXT": (k == "text") & (n < F.lit(max(stats.mean - stats.sd, 0.0))), "ISLONGTEXT": (k == "text") & (n > F.lit(stats.mean + stats.sd)), "ISTOTAL": word, "ISUNDERLINED": c("underline"), "ISTH": c("is_th"), "ISTHEAD": c("in_thead"),
    }


def masked(cells: DataFrame, stats: LengthStats, names: list[str], total_words: list[str] = TOTAL_WORDS) -> DataFrame:
    """Standard cells as keys, mask (a bit for each name) and discrete attributes."""
    df = standard(cells).withColumn("kind", kind(F.col("text")))
    found, mask = flags(stats, total_words), F.lit(0)
    for i, name in enumerate(names):
        mask = mask + F.when(F.coalesce(found[name], F.lit(False)), 1 << i).otherwise(0)
    return df.select("doc_id", "table_id", "row_no", "col_no", "label", *DISCRETE, mask.alias("mask"))


def counts(cells: DataFrame, stats: LengthStats, similarity: bool = True, *, tags: bool = False, total_words: list[str] = TOTAL_WORDS, sides: tuple[str, ...] = ("prev", "next"), values: bool = True) -> DataFrame:
    """(doc_id, table_id, row_no, label, r, raw): raw is an array of (attr, c) for every attribute, r is the row's width.

    ``tags`` adds the attributes of header tags; ``sides`` are the neighbours that similarity looks at; ``values`` adds an
    attribute for each value of a discrete one. A cell's neighbour is the cell of its column in the row next to it; without
    one nothing is common. Without similarity a row is counted where its cells are, in no exchange of cells.
    """
    names = BOOLEANS + (TAGS if tags else [])
    sides = sides if similarity else ()
    df = masked(cells, stats, names, total_words)
    own, at = F.floor(F.col("row_no") / BLOCK).cast("int"), F.col("row_no") % BLOCK
    if sides:
        blocks = F.array_compact(F.array(own, F.when((at == 0) & (F.col("row_no") > 0), own - 1), F.when(at == BLOCK - 1, own + 1)))
        df = df.withColumn("block", F.explode(blocks))
        df = df.repartition("table_id", "block")
    w = W.partitionBy("table_id", "block", "col_no").orderBy("row_no")
    for side, f, step in (("prev", F.lag, -1), ("next", F.lead, 1)):
        if side in sides:
            beside = f("row_no").over(w) == F.col("row_no") + step
            df = df.select("*", F.when(beside, f("mask").over(w)).otherwise(0).alias(f"mask_{side}"), *[F.when(beside, f(n).over(w)).alias(f"{n}_{side}") for n in DISCRETE])
    df = df.where(F.col("block") == own) if sides else df
    bit = lambda m, i: F.sum(F.shiftright(m, i).bitwiseAND(F.lit(1)))
    sums = []
    for i, name in enumerate(names):
        sums.append((name, bit(F.col("mask"), i)))
        for side in sides:
            near = F.col(f"mask_{side}")
            sums.append((f"{name}.same.{side}", bit(F.col("mask").bitwiseAND(near), i)))
            sums.append((f"{name}.diff.{side}", bit(F.col("mask").bitwiseAND(F.bitwise_not(near)), i)))
    for name in DISCRETE:
        for side in sides:
            sums.append((f"{name}.same.{side}", F.sum(F.coalesce(F.col(name) == F.col(f"{name}_{side}"), F.lit(False)).cast("int"))))
    keys = ["doc_id", "table_id", *(["block"] if sides else []), "row_no", "label"]
    listed = DISCRETE if values else []
    got = df.groupBy(*keys).agg(F.count("*").cast("int").alias("r"), *[x.cast("int").alias(f"s{i}") for i, (_, x) in enumerate(sums)], *[F.collect_list(n).alias(f"all_{n}") for n in listed])
    raw = F.array(*[F.struct(F.lit(n).alias("attr"), F.col(f"s{i}").alias("c")) for i, (n, _) in enumerate(sums)])
    for name in listed:  # one indicator for each value that the row holds
        raw = F.concat(raw, F.transform(F.array_sort(F.array_distinct(f"all_{name}")), _holding(name)))
    return got.select("doc_id", "table_id", "row_no", "label", "r", raw.alias("raw"))


def _holding(name: str):
    return lambda v: F.struct(F.concat(F.lit(f"{name}="), v).alias("attr"), F.size(F.filter(f"all_{name}", lambda x: x == v)).alias("c"))


def bit_length(x: Column) -> Column:
    """floor(log2 x) + 1 for x > 0, exactly."""
    return F.length(F.bin(x))


def log_bin(c: Column, r: Column) -> Column:
    """Bin text ``a,b``; a ends in '-' where it counts the cells that lack the attribute. Width 0 is '0,-1'."""
    a = F.when(c == 0, "0").when(c == r, "0-").when(c * 2 <= r, bit_length(c).cast("string")).otherwise(F.concat(bit_length(r - c).cast("string"), F.lit("-")))
    return F.when(r == 0, "0,-1").otherwise(F.concat(a, F.lit(","), (bit_length(r) - 1).cast("string")))


def linear(c: Column, r: Column) -> Column:
    return F.when(r == 0, 0.0).otherwise(c / r)


def threshold(c: Column, r: Column, cut: float = 0.5) -> Column:
    """Whether less than ``cut`` of the cells have the attribute."""
    return linear(c, r) < cut


def direct(c: Column, r: Column) -> Column:
    return F.concat_ws(" of ", c.cast("string"), r.cast("string"))


def features(counted: DataFrame, scheme: str = "logbin") -> DataFrame:
    """(…, feats): array of (name, value); Boolean encodings have value 1 for the bin a row is in."""
    r = F.col("r")
    one = {
        "logbin": lambda x: F.struct(F.concat(x["attr"], F.lit("="), log_bin(x["c"], r)).alias("name"), F.lit(1.0).alias("value")),
        "direct": lambda x: F.struct(F.concat(x["attr"], F.lit("="), direct(x["c"], r)).alias("name"), F.lit(1.0).alias("value")),
        "threshold": lambda x: F.struct(x["attr"].alias("name"), F.when(threshold(x["c"], r), 1.0).otherwise(0.0).alias("value")),
        "linear": lambda x: F.struct(x["attr"].alias("name"), linear(x["c"], r).cast("double").alias("value")),
    }[scheme]
    feats = F.filter(F.transform("raw", one), lambda f: f["value"] != 0.0)
    return counted.select("doc_id", "table_id", "row_no", "label", feats.alias("feats"))
