"""Header baselines: row features of header detection, rules row by row, and the first-row form."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.cells import kind
from .rule_learner import RuleList, learn

FEATURES = ["n_cols", "share_text", "share_number", "share_date", "share_empty", "share_lower", "below_text", "below_number", "below_empty", "differs", "length_ratio", "length_sd_below", "is_first"]


def row_features(cells: DataFrame) -> DataFrame:
    """(doc_id, table_id, row_no, label, features): shares in the row, and the same over the rows below it."""
    k, n = kind(F.col("text")), F.length("text").cast("double")
    share = lambda x: F.avg((k == x).cast("double"))
    r = cells.groupBy("doc_id", "table_id", "row_no", "label").agg(
        F.count("*").cast("double").alias("n_cols"), share("text").alias("share_text"), share("number").alias("share_number"), share("date").alias("share_date"), share("empty").alias("share_empty"),
        F.avg(F.col("text").rlike("^[a-z]").cast("double")).alias("share_lower"), F.avg(n).alias("mean_len"),
    )
    below = W.partitionBy("table_id").orderBy("row_no").rowsBetween(1, W.unboundedFollowing)
    avg = lambda c: F.coalesce(F.avg(c).over(below), F.lit(-1.0))
    return r.select(
        "doc_id", "table_id", "row_no", "label", "n_cols", "share_text", "share_number", "share_date", "share_empty", "share_lower",
        avg("share_text").alias("below_text"), avg("share_number").alias("below_number"), avg("share_empty").alias("below_empty"), (F.col("share_number") - avg("share_number")).alias("differs"),
        (F.col("mean_len") / F.greatest(avg("mean_len"), F.lit(0.1))).alias("length_ratio"), F.coalesce(F.stddev_pop("mean_len").over(below), F.lit(0.0)).alias("length_sd_below"), (F.col("row_no") == 0).cast("double").alias("is_first"),
    )


def fit(rows: DataFrame, labels: str = "all", bins: int = 256) -> RuleList:
    """Rules from annotated rows; with ``labels='hd'`` only headers are told apart.

    Features are rounded up to their quantiles, at most ``bins`` values each, and equal rows are one row with a
    weight, so the driver gets distinct shapes of rows, not rows.
    """
    y = F.col("label") if labels == "all" else F.when(F.col("label") == "H", "H").otherwise("D")
    grid = [k / bins for k in range(1, bins + 1)]
    found = rows.agg(*[F.percentile_approx(n, grid, 10_000).alias(n) for n in FEATURES]).first()
    if found is None or found[0] is None:
        return learn(np.zeros((0, len(FEATURES))), np.array([], dtype=object), FEATURES, default="D")
    cut = lambda n: F.element_at(F.filter(F.array(*[F.lit(float(v)) for v in sorted(set(found[n]))]), lambda v: v >= F.least(F.col(n), F.lit(float(found[n][-1])))), 1)
    got = rows.select(y.alias("y"), *[cut(n).alias(n) for n in FEATURES]).groupBy("y", *FEATURES).agg(F.count("*").alias("w")).collect()
    names = np.array([r[0] for r in got], dtype=object)
    x = np.array([list(r[1:-1]) for r in got], float).reshape(len(got), len(FEATURES))
    order = np.lexsort((names.astype(str), *x.T))
    return learn(x[order], names[order], FEATURES, weight=np.array([r[-1] for r in got], float)[order], default="D")


def predict(rows: DataFrame, rules: RuleList) -> DataFrame:
    return rows.select("doc_id", "table_id", "row_no", F.col("label").alias("truth"), rules.column().alias("assigned"))


def first_row(rows: DataFrame, rules: RuleList) -> DataFrame:
    """Only a table's first row may be a header; everything else is data."""
    head: Column = (F.col("row_no") == 0) & (rules.column() == "H")
    return rows.select("doc_id", "table_id", "row_no", F.col("label").alias("truth"), F.when(head, "H").otherwise("D").alias("assigned"))
