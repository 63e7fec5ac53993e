"""Quality rules: a decision list learned from labelled text statistics, over fixed base rules.

Statistics come from one Arrow pass over whole texts. The list is learned by sequential
covering on a bounded sample of labelled rows (``SAMPLE`` rows of each class at most) and is
emitted as one ordered Spark conditional expression.

Defined results: a null or empty text has zero words, fails the base rules and is not kept;
repeated rows and ties are judged each alone; null ids are judged like any other; an empty
table gives an empty result; where no labels are there, the list is empty and keeps all.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.rule_learner import RuleList, learn
from .arrowio import append_columns, labelled_ids, set_apart

#: Labelled rows of each class that the learner may use at most.
SAMPLE = 8000
#: A learned rule must hold this share of bad rows in the pruning third; clean documents come first.
MIN_PRECISION = 0.97
MIN_WORDS = 50
SYMBOLS = "#*$%&|<>"
SPACE = " \t\n\x0b\x0c\r"

BASE = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
MORE = ["n_chars_all", "n_upper", "n_marks", "n_same_next", "n_distinct"]
STATS = T.StructType([T.StructField(f"{n}", T.LongType()) for n in BASE + MORE])
RATIOS = ["words", "symbol_share", "dup_line_rate", "repeat_share", "upper_share", "mark_share", "same_next_share", "distinct_share", "mean_word"]


def repeated_words(ids: np.ndarray) -> int:
    """Words inside three-word windows that the text holds twice or more, first included."""
    n = len(ids) - 2
    if n < 2:
        return 0
    base = int(ids.max()) + 1
    if base < 2_000_000:
        key = (ids[:-2] * base + ids[1:-1]) * base + ids[2:]
    else:
        pair = np.unique(ids[:-2] * base + ids[1:-1], return_inverse=True)[1]
        key = pair * base + ids[2:]
    order = np.argsort(key, kind="stable")
    same = key[order][1:] == key[order][:-1]
    hit = np.zeros(n, bool)
    hit[order[1:][same]] = True
    hit[order[:-1][same]] = True
    cover = np.zeros(len(ids), bool)
    for k in range(3):
        cover[k : k + n] |= hit
    return int(cover.sum())


def text_stats(text: str | None) -> tuple[int, ...]:
    if not text:
        return (0,) * (len(BASE) + len(MORE))
    raw = text.encode()
    words = raw.split()
    seen: dict[bytes, int] = {}
    ids = np.array([seen.setdefault(w, len(seen)) for w in words], dtype=np.int64)
    lines, dup = set(), 0
    for line in raw.split(b"\n"):
        if line and not line.isspace():
            if line in lines:
                dup += 1
            else:
                lines.add(line)
    n_space = sum(map(text.count, SPACE))
    return (
        len(words), len(text) - n_space, sum(map(text.count, SYMBOLS)), dup, repeated_words(ids),
        len(text), sum(map(str.isupper, text)) if not text.islower() else 0, text.count("!"), int((ids[1:] == ids[:-1]).sum()), len(seen),
    )


def with_stats(docs: DataFrame) -> DataFrame:
    """docs with the statistics appended, as ``__s_*`` columns that clash with nothing."""
    added = T.StructType([T.StructField(f"__s_{n}", T.LongType()) for n in BASE + MORE])

    def make():
        return lambda texts: [list(c) for c in zip(*map(text_stats, texts))] if texts else [[] for _ in added]

    return append_columns(docs, ["text"], make, added)


def ratios(prefix: str = "__s_") -> dict[str, Column]:
    """The statistics that rules may test, as columns."""
    c = {n: F.col(prefix + n).cast("double") for n in BASE + MORE}
    per = lambda a, b: a / F.greatest(b, F.lit(1.0))
    w, ch = c["n_words"], c["word_chars"]
    return {
        "words": w, "symbol_share": per(c["n_symbols"], w), "dup_line_rate": per(c["n_dup_lines"], w), "repeat_share": per(c["n_repeat_words"], w), "upper_share": per(c["n_upper"], ch),
        "mark_share": per(c["n_marks"], w), "same_next_share": per(c["n_same_next"], w), "distinct_share": per(c["n_distinct"], w), "mean_word": per(ch, w),
    }


def fit(docs: DataFrame, labels: DataFrame, *, sample: int = SAMPLE, min_precision: float = MIN_PRECISION) -> RuleList:
    """Learn the list from rows that pass the base rules; at most 2 x ``sample`` rows of numbers come to the driver."""
    ids = labelled_ids(labels, "quality", sample)
    rows = with_stats(docs.select("doc_id", "text").join(F.broadcast(ids), "doc_id")).where(~base_failed()).select("__y", *[v.alias(k) for k, v in ratios().items()]).collect()
    y = np.array(["bad" if r[0] == 0 else "good" for r in rows], dtype=object)
    x = np.array([list(r[1:]) for r in rows], float).reshape(len(rows), len(RATIOS))
    order = np.lexsort(x.T)  # rows arrive in any order
    return learn(x[order], y[order], RATIOS, default="good", order=["bad"], min_precision=min_precision)


def base_failed(prefix: str = "__s_") -> Column:
    n, rep = F.col(prefix + "n_words"), F.col(prefix + "n_repeat_words")
    return (n < MIN_WORDS) | (rep * 100 > n * 50)


def judge(docs: DataFrame, rules: RuleList) -> DataFrame:
    """docs with ``__s_*`` statistics, ``__base_failed`` and ``__kept``."""
    df = with_stats(docs).withColumn("__base_failed", base_failed())
    return df.withColumn("__kept", F.when(F.col("__base_failed"), False).otherwise(rules.column(ratios()) == "good"))


def op4_quality_rules(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    rules = fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    df = judge(docs.select("doc_id", "text"), rules)
    return df.select("doc_id", *[F.col(f"__s_{n}").alias(n) for n in BASE], F.col("__base_failed").alias("base_failed"), F.col("__kept").alias("kept"))


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: documents that the base rules or the learned list reject go.

    Null and empty texts go; without labels only the base rules decide; null ids, repeated rows and an empty table
    are as in ``judge``; all columns of docs come through, whatever their names.
    """
    rules = fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    plain, back = set_apart(docs, ["text"])
    return back(judge(plain, rules).where("__kept"))
