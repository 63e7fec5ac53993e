"""Temperature mixing of sources to target weights, realised as budgeted block permutations.

Weights: a source's token share to the power ``alpha``, normalised. Alpha 1 keeps the shares,
alpha 0 makes all sources equal. The largest alpha in [0, 1] that meets the target is found by
bisection: a least entropy of the weights, or a greatest number of epochs that any source is
repeated; without a target alpha is as given.

Budget: by default the least that shows every document once, so no document is lost; with a
budget given, a source's quota is its weight's part of it, be that less than an epoch or more.

Realisation: rows that agree in id, source and text are one unit. Each source is cut into blocks by a hash of the document, about ``BLOCK`` documents
each. Every epoch orders the blocks and the documents inside a block anew by a seeded hash and
takes documents until the quota's last token; so a source that holds most rows is still many
small windows, and only block totals are summed across.

Defined results: a null source is a source of its own; null and empty texts weigh one token, so
that every document has a place; rows with equal ids are told apart by source and text; input columns
that share a name with an added one are replaced in ``mix``, kept in ``stage``; an empty table
gives an empty result.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..common import materialise
from .arrowio import set_apart

BLOCK = 512
REPEAT_LIMIT = 2.0
SEED = 20
PLACES = ["__epoch", "__block", "__place"]


def n_tokens(text: str = "text") -> Column:
    """Words of a text, one at least."""
    return F.greatest(F.regexp_count(F.coalesce(F.col(text), F.lit("")), F.lit(r"[^\x20\x09-\x0D]+")), F.lit(1)).cast("long")


def weights(tokens: dict, alpha: float) -> dict:
    total = sum(tokens.values())
    raw = {s: (t / total) ** alpha for s, t in tokens.items()}
    norm = sum(raw.values())
    return {s: r / norm for s, r in raw.items()}


def entropy(w: dict) -> float:
    return -sum(p * math.log(p) for p in w.values() if p > 0)


def repeats(tokens: dict, w: dict, budget: float | None) -> dict:
    """Epochs of each source; without a budget the least repeated one has exactly one epoch."""
    b = budget if budget is not None else max(t / w[s] for s, t in tokens.items())
    return {s: b * w[s] / t for s, t in tokens.items()}


def find_alpha(tokens: dict, *, min_entropy: float | None = None, max_repeats: float | None = None, budget: float | None = None, steps: int = 60) -> float:
    """Bisect alpha. Entropy falls and repeats fall as alpha grows from 0 to 1.

    With ``min_entropy`` the largest alpha that keeps so much entropy (0 if none does); with
    ``max_repeats`` the smallest alpha whose sources are repeated no more (1 if none is so small).
    """
    if (min_entropy is None) == (max_repeats is None):
        raise ValueError("give one of min_entropy and max_repeats")
    low, high = 0.0, 1.0
    if min_entropy is not None:
        good = lambda a: entropy(weights(tokens, a)) >= min_entropy - 1e-12
        if good(high):
            return high
    else:
        good = lambda a: max(repeats(tokens, weights(tokens, a), budget).values()) > max_repeats + 1e-12
        if not good(low):
            return low
        if good(high):
            return high
    for _ in range(steps):
        mid = (low + high) / 2
        low, high = (mid, high) if good(mid) else (low, mid)
    return low if min_entropy is not None else high


def _lookup(by_source: dict) -> Column:
    """A number of each source as an expression; sources are few, whatever the number of documents."""
    return F.create_map(*[F.lit(x) for pair in sorted(by_source.items()) for x in pair])[F.col("__src")]


def mix(docs: DataFrame, *, alpha: float | None = None, min_entropy: float | None = None, max_repeats: float | None = REPEAT_LIMIT, budget: float | None = None, seed: int = SEED, block: int = BLOCK) -> DataFrame:
    """docs, a row for each time a document is shown, with ``__epoch``, ``__block`` and ``__place`` (its rank in the block)."""
    if min_entropy is not None or alpha is not None:
        max_repeats = None
    docs = docs.drop(*PLACES, "__uid")
    src = F.when(F.col("source").isNull(), "n").otherwise(F.concat(F.lit("s"), F.col("source").cast("string")))
    uid = F.xxhash64("doc_id", "source", F.coalesce("text", F.lit("")))
    keyed = docs.withColumn("__uid", uid)
    # rows that agree in id, source and text are one unit and are shown together
    units = materialise(keyed.groupBy("__uid").agg(F.min(src).alias("__src"), F.sum(n_tokens()).alias("__tok"), F.count("*").alias("__rows")), "mixing-units")
    stats = units.groupBy("__src").agg(F.sum("__tok"), F.sum("__rows")).collect()  # a row for each source
    tokens = {r[0]: int(r[1]) for r in stats}
    if not tokens:
        return docs.select("*", *[F.lit(0).alias(n) for n in PLACES])
    if alpha is None:
        alpha = find_alpha(tokens, min_entropy=min_entropy, max_repeats=max_repeats, budget=budget)
    epochs = repeats(tokens, weights(tokens, alpha), budget)
    quota = _lookup({s: float(epochs[s] * t) for s, t in tokens.items()})
    last = _lookup({s: max(1, math.ceil(e - 1e-9)) for s, e in epochs.items()}) - 1
    n_blocks = _lookup({r[0]: max(1, math.ceil(r[2] / block)) for r in stats})
    total = _lookup({s: float(t) for s, t in tokens.items()})

    rows = units.select("__uid", "__src", "__tok", F.pmod(F.xxhash64("__uid", F.lit(seed)), n_blocks).cast("int").alias("__block"), F.explode(F.sequence(F.lit(0), last)).alias("__epoch"))
    key = ["__src", "__epoch", "__block"]
    blocks = rows.groupBy(*key).agg(F.sum("__tok").alias("__all"))
    ahead = W.partitionBy("__src", "__epoch").orderBy(F.xxhash64("__block", "__epoch", F.lit(seed + 2)), "__block").rowsBetween(W.unboundedPreceding, -1)
    before = blocks.select(*key, F.coalesce(F.sum("__all").over(ahead), F.lit(0)).alias("__before"))
    # whole blocks before the quota's end are shown, whole blocks behind it are not: only the block at the end is cut inside
    upto = W.partitionBy(*key).orderBy(F.xxhash64("__uid", "__epoch", F.lit(seed + 1)), "__uid")
    placed = rows.select("*", F.row_number().over(upto).alias("__place"), F.sum("__tok").over(upto.rowsBetween(W.unboundedPreceding, 0)).alias("__cum"))
    reach = F.col("__epoch") * total + F.col("__before") + F.col("__cum") - F.col("__tok")
    shown = placed.join(before, key).where(reach < quota - 0.5).select("__uid", *PLACES)
    # shown grows with the corpus: never broadcast it, however small it may look
    return keyed.join(shown.hint("merge"), "__uid").select(*[F.col(f"`{c}`") for c in docs.columns], *PLACES)


def op2_temperature_mixing(spark, sf_dir: str) -> DataFrame:
    """A row for each time a document is shown: its epoch, block and place, and the words it adds."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "source", "text")
    return mix(docs).select("doc_id", "source", *[F.col(n).cast("long").alias(n[2:]) for n in PLACES])


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: every document once, those of smaller sources up to REPEAT_LIMIT times.

    A null source is a source; empty texts weigh one token; rows that agree in id, source and text are shown together;
    an empty table stays empty; all columns of docs come through, whatever their names.
    """
    plain, back = set_apart(docs, ["doc_id", "source", "text"])
    return back(mix(plain))
