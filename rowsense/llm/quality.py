"""Compression classifier: two zstandard dictionaries, one of good and one of bad text.

A text is compressed once with each. The difference of the compressed sizes over the text's
length, the compressed share itself and the length go through a logistic curve, which makes
a calibrated score of how likely label 1 is.

Dictionaries and curve come from a bounded sample of labelled rows (``PER_CLASS`` of each
class, texts of ``TEXT_BYTES`` at most): half of it makes the dictionaries, the other half the
curve, weighted back to the classes' shares among all labelled rows. Scoring reads whole texts.

Defined results: null counts as empty text; empty texts get a score as any other; where one
class has no labelled row, every text scores the share of label 1 (1.0 without any labels).
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .arrowio import append_columns, held_out, labelled_ids, set_apart

PER_CLASS = 3000
TEXT_BYTES = 32_000
DICT_BYTES = 112_640
LEVEL = 3
CUT = 0.3


@dataclass
class CompressionModel:
    good: bytes
    bad: bytes
    weights: list[float]
    centre: list[float]
    scale: list[float]
    prior: float
    trained: bool

    def scorer(self):
        """A function of a list of texts; gives scores and the sizes behind them."""
        if not self.trained:
            return lambda texts: [[self.prior] * len(texts), [len((t or "").encode()) for t in texts], [0] * len(texts), [0] * len(texts)]
        packs = [compressor(d) for d in (self.good, self.bad)]
        w, mu, sd = (np.array(v) for v in (self.weights, self.centre, self.scale))

        def score(texts):
            sizes = np.array([sizes_of(t, packs) for t in texts], float).reshape(-1, 3)
            z = np.clip((features(sizes) - mu) / sd, -8, 8)
            z = np.hstack([z, z[:, :2] ** 2, z[:, :1] * z[:, 1:2], np.ones((len(z), 1))]) @ w
            return [(1 / (1 + np.exp(-np.clip(z, -30, 30)))).tolist(), *sizes.astype(np.int64).T.tolist()]

        return score


def compressor(dictionary: bytes) -> zstandard.ZstdCompressor:
    kind = zstandard.DICT_TYPE_AUTO if dictionary[:4] == b"\x37\xa4\x30\xec" else zstandard.DICT_TYPE_RAWCONTENT
    d = zstandard.ZstdCompressionDict(dictionary or b" " * 8, dict_type=kind)
    d.precompute_compress(level=LEVEL)
    return zstandard.ZstdCompressor(dict_data=d, level=LEVEL, write_content_size=False, write_checksum=False, write_dict_id=False)


def sizes_of(text: str | None, packs) -> tuple[int, int, int]:
    raw = (text or "").encode()
    return len(raw), len(packs[0].compress(raw)), len(packs[1].compress(raw))


def features(sizes: np.ndarray) -> np.ndarray:
    """Normalised difference, compressed share and log length of (bytes, good size, bad size)."""
    n = np.maximum(sizes[:, 0], 1)
    d = (sizes[:, 2] - sizes[:, 1]) / n
    low = np.minimum(sizes[:, 1], sizes[:, 2]) / n
    return np.column_stack([d, np.minimum(low, 2), np.log(n), (sizes[:, 2] - sizes[:, 1]) / (sizes[:, 2] + sizes[:, 1])])


def dictionary_of(texts: list[bytes]) -> bytes:
    """A trained dictionary, or the joined texts where they are too few to train one."""
    try:
        return zstandard.train_dictionary(DICT_BYTES, texts).as_bytes()
    except zstandard.ZstdError:
        return b"\n".join(texts)[-DICT_BYTES:]


def logistic(x: np.ndarray, y: np.ndarray, w: np.ndarray, l2: float = 1e-2, steps: int = 60) -> np.ndarray:
    """Weighted logistic regression by damped Newton steps."""
    b = np.zeros(x.shape[1])
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ b, -30, 30)))
        g = x.T @ (w * (p - y)) + l2 * b
        h = (x * (w * p * (1 - p) + 1e-9)[:, None]).T @ x + l2 * np.eye(len(b))
        step = np.linalg.solve(h, g)
        b -= step * min(1.0, 5.0 / (np.abs(step).max() + 1e-12))
        if np.abs(step).max() < 1e-8:
            break
    return b


def fit(docs: DataFrame, labels: DataFrame, *, per_class: int = PER_CLASS, text_bytes: int = TEXT_BYTES) -> CompressionModel:
    usable = labels.where(F.col("doc_id").isNotNull() & F.col("quality").isin(0, 1) & ~held_out(F.col("doc_id")))
    shares = {int(r[0]): int(r[1]) for r in usable.groupBy("quality").count().collect()}
    total = sum(shares.values())
    ids = labelled_ids(labels, "quality", per_class)
    found = (
        docs.select("doc_id", "text").where(F.octet_length(F.coalesce("text", F.lit(""))) <= text_bytes)
        .join(F.broadcast(ids), "doc_id").groupBy("doc_id").agg(F.min("text").alias("text"), F.min("__y").alias("y")).collect()
    )
    rows = sorted((r["doc_id"], (r["text"] or "").encode(), r["y"]) for r in found)
    half = {c: [t for _, t, y in rows if y == c] for c in (0, 1)}
    prior = shares.get(1, 0) / total if total else 1.0
    if min(len(v) for v in half.values()) < 4:
        return CompressionModel(b"", b"", [], [], [], prior, False)
    good, bad = (dictionary_of([t for t in half[c][::2] if t]) for c in (1, 0))
    packs = [compressor(good), compressor(bad)]
    rest = [(t, c) for c in (0, 1) for t in half[c][1::2]]
    f = features(np.array([(len(t), len(packs[0].compress(t)), len(packs[1].compress(t))) for t, _ in rest], float))
    y = np.array([c for _, c in rest], float)
    mu, sd = f.mean(0), f.std(0) + 1e-9
    z = np.clip((f - mu) / sd, -8, 8)
    z = np.hstack([z, z[:, :2] ** 2, z[:, :1] * z[:, 1:2], np.ones((len(z), 1))])
    share = {c: shares.get(c, 1) / total for c in (0, 1)}
    w = np.where(y == 1, share[1] / max(y.mean(), 1e-9), share[0] / max(1 - y.mean(), 1e-9))
    return CompressionModel(good, bad, logistic(z, y, w).tolist(), mu.tolist(), sd.tolist(), prior, True)


ADDED = T.StructType([T.StructField("__score", T.DoubleType()), *[T.StructField(f"__{n}", T.LongType()) for n in ("n_bytes", "good_bytes", "bad_bytes")]])


def score(docs: DataFrame, model: CompressionModel) -> DataFrame:
    """docs with ``__score`` and the sizes behind it."""
    return append_columns(docs, ["text"], model.scorer, ADDED)


def op1_quality_classifier(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    model = fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    s = F.col("__score")
    return score(docs.select("doc_id", "text"), model).select(
        "doc_id", held_out(F.col("doc_id")).alias("held_out"), s.alias("score"), F.when(s >= CUT, 1).otherwise(0).alias("predicted"),
        F.col("__n_bytes").alias("n_bytes"), F.col("__good_bytes").alias("good_bytes"), F.col("__bad_bytes").alias("bad_bytes"),
    )


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: documents that score below the cut go.

    The model is fitted to the labelled documents as they were before any stage; what the stages
    before this one rejected holds most of the bad ones. Null and empty texts get a score as any other; without
    labels everything stays; an empty table stays empty; all columns of docs come through, whatever their names.
    """
    model = fit(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
    plain, back = set_apart(docs, ["text"])
    return back(score(plain, model).where(F.col("__score") >= CUT))
