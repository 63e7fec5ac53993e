"""URL filter: a rule list first, gradient-boosted trees on lexical features for the rest.

Labelled URLs train the trees: any frame with ``url`` and ``label`` (1: block). Where no labels are
at hand, ``word_labels`` gives them by a list of words for unwanted content among the words of the
host; the trees never see words, only lengths, depth, digit ratio, entropy, counts and the
statistics of the suffix, so what they learn reaches hosts whose words are on no list.

Every feature is cut at quantiles into ``BINS`` bins, once. Rows that agree in bins and label are
one row with a weight. Each tree level is one aggregation of gradients by (leaf, feature, bin)
over them; the running margin is a stored column, so a job never evaluates earlier trees. The
driver sees leaves x features x bins rows whatever the input; scores are nested conditionals,
which stay inside generated code. Nothing here runs Python on the executors.

Defined results: a null URL, or one without ``://``, has an empty host and path and meets no
rule; without labelled rows of both classes the trees allow everything; repeated URLs are judged
alike; input columns that share a name with an added one are replaced, others come through as
they are; an empty table gives an empty result.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..common import materialise, small

#: Fixed rules of the contract, as verdict and host suffix with path prefix.
RULES = [("block", "net/"), ("allow", "example.net/en/"), ("block", "example.com/de/"), ("allow", "org/fr/")]
BINS, TREES, DEPTH, RATE, L2 = 16, 12, 3, 0.4, 1.0
#: Words that mark a host as unwanted, in any of its labels, split at dashes and digits.
UNWANTED = ["adult", "ads", "bet", "bets", "betting", "casino", "cheap", "escort", "gambling", "loan", "loans", "lottery", "pharmacy", "pills", "poker", "porn", "sex", "spam", "viagra", "xxx"]
#: Rows of the prior in a suffix's statistic.
SMOOTH = 10
NUMERIC = ["length", "host_length", "depth", "host_labels", "digit_ratio", "entropy", "host_entropy", "parameters", "dashes", "suffix_rate"]


def parts(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path of a URL; both empty where there is no ``://``."""
    u = F.coalesce(url, F.lit(""))
    at = F.instr(u, "://")
    rest = F.when(at > 0, F.substring(u, at + 3, F.length(u))).otherwise("")
    host = F.regexp_extract(rest, r"^([^/?#]*)", 1)
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    return F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), path


def rule_of(host: Column, path: Column, rules=RULES) -> Column:
    """The longest rule that fits, else null. A rule fits its host, all subdomains, and paths that start with its own."""
    expr = None
    for _, rule in sorted(rules, key=lambda r: -len(r[1])):
        h, _, p = rule.partition("/")
        fits = ((host == h) | host.endswith("." + h)) & path.startswith("/" + p)
        expr = F.when(fits, rule) if expr is None else expr.when(fits, rule)
    return F.lit(None).cast("string") if expr is None else expr


def entropy(text: Column) -> Column:
    """Shannon entropy of the characters, in bits."""
    chars = F.array_sort(F.split(text, ""))
    n = F.greatest(F.length(text), F.lit(1)).cast("double")
    runs = F.transform(F.array_distinct(chars), lambda c: F.length(text) - F.length(F.replace(text, c, F.lit(""))))
    terms = F.aggregate(runs, F.lit(0.0), lambda acc, k: acc + F.when(k > 0, (k / n) * F.log2(k / n)).otherwise(0.0))
    return F.when(F.length(text) > 0, -terms).otherwise(0.0)


def suffix(host: Column) -> Column:
    return F.regexp_extract(host, r"([^.]*)$", 1)


def features(df: DataFrame) -> DataFrame:
    """df (with __host, __path and url) with the lexical features but the suffix statistic, as ``__f_*``."""
    u, h, p = F.coalesce("url", F.lit("")), F.col("__host"), F.col("__path")
    query = F.regexp_extract(u, r"\?([^#]*)", 1)
    made = {
        "length": F.length(u), "host_length": F.length(h), "depth": F.size(F.filter(F.split(p, "/"), lambda s: s != "")), "host_labels": F.size(F.filter(F.split(h, r"\."), lambda s: s != "")),
        "digit_ratio": F.length(F.regexp_replace(u, "[^0-9]", "")) / F.greatest(F.length(u), F.lit(1)), "entropy": entropy(u), "host_entropy": entropy(h),
        "parameters": F.size(F.filter(F.split(query, "&"), lambda s: s != "")), "dashes": F.length(h) - F.length(F.replace(h, F.lit("-"), F.lit(""))),
    }
    return df.select("*", *[c.cast("double").alias(f"__f_{n}") for n, c in made.items()], suffix(h).alias("__suffix"))


@dataclass
class Trees:
    cuts: dict[str, list[float]]
    prior: float
    base: float
    rates: DataFrame | None = None  # (__suffix, __f_suffix_rate)
    trees: list[dict] = field(default_factory=list)  # a tree: {path of a node: (feature, cut) or value}

    def with_rate(self, df: DataFrame) -> DataFrame:
        """df (with ``__suffix``) with the statistic of its suffix; unknown suffixes have the prior."""
        prior = F.lit(float(self.prior))
        if self.rates is None:
            return df.withColumn("__f_suffix_rate", prior)
        return df.join(self.rates, "__suffix", "left").withColumn("__f_suffix_rate", F.coalesce("__f_suffix_rate", prior))

    def margin(self) -> Column:
        out = F.lit(float(self.base))
        for t in self.trees:
            out = out + _value(t, (), lambda name, cut: F.col(f"__f_{name}") <= F.lit(cut))
        return out


def _value(tree: dict, at: tuple, goes_left) -> Column:
    node = tree[at]
    if isinstance(node, float):
        return F.lit(node)
    return F.when(goes_left(*node), _value(tree, (*at, 0), goes_left)).otherwise(_value(tree, (*at, 1), goes_left))


def _leaf(tree: dict, at: tuple, number: dict, goes_left) -> Column:
    node = tree.get(at)
    if node is None or isinstance(node, float):
        return F.lit(number.get(at, -1))
    return F.when(goes_left(*node), _leaf(tree, (*at, 0), number, goes_left)).otherwise(_leaf(tree, (*at, 1), number, goes_left))


def _gain(g: float, h: float) -> float:
    return g * g / (h + L2)


def fit(labelled: DataFrame, *, trees: int = TREES, depth: int = DEPTH, bins: int = BINS) -> Trees:
    """Boosted trees for logistic loss on frame (url, label); label 1 means block, nulls are no examples."""
    host, path = parts(F.col("url"))
    seen = labelled.where(F.col("url").isNotNull() & F.col("label").isin(0, 1)).select("url", F.col("label").cast("double").alias("__y"), host.alias("__host"), path.alias("__path"))
    lexical = [f"__f_{n}" for n in NUMERIC[:-1]]
    # equal feature rows are one row with a weight: URLs repeat, and so do their shapes
    shaped = materialise(features(seen).groupBy("__suffix", "__y", *lexical).agg(F.count("*").alias("__w")), "url-shapes")
    total, pos = (float(v or 0) for v in shaped.agg(F.sum("__w"), F.sum(F.col("__w") * F.col("__y"))).first())
    model = Trees({}, pos / total if total else 0.0, -30.0)
    if not total or pos in (0.0, total):
        model.base = 30.0 if total and pos else -30.0
        return model
    model.base = math.log(pos / (total - pos))
    rate = (F.sum(F.col("__w") * F.col("__y")) + SMOOTH * model.prior) / (F.sum("__w") + SMOOTH)
    model.rates = small(shaped.groupBy("__suffix").agg(rate.alias("__f_suffix_rate")), "url-suffixes")
    rated = model.with_rate(shaped)
    grid = [k / bins for k in range(1, bins)]
    found = rated.agg(*[F.percentile_approx(f"__f_{n}", grid, 10_000).alias(n) for n in NUMERIC]).first()
    model.cuts = {n: sorted(set(found[n]))[:bins] for n in NUMERIC}
    binned = [_bin(n, model.cuts[n]).cast("int").alias(f"__b_{n}") for n in NUMERIC]
    keys = [f"__b_{n}" for n in NUMERIC]
    data = materialise(rated.select(*binned, "__y", "__w").groupBy(*keys, "__y").agg(F.sum("__w").alias("__w")).withColumn("__m", F.lit(model.base)), "url-binned")
    goes_left = lambda name, cut: F.col(f"__b_{name}") <= model.cuts[name].index(cut)
    cells = F.array(*[F.struct(F.lit(k).alias("f"), F.col(n).alias("b")) for k, n in enumerate(keys)])
    prob = 1 / (1 + F.exp(-F.col("__m")))
    for _ in range(trees):
        tree: dict = {}
        open_leaves = [()]
        scored = data.select(*keys, (F.col("__w") * (prob - F.col("__y"))).alias("__g"), (F.col("__w") * prob * (1 - prob)).alias("__h"))
        for _ in range(depth):
            number = {at: i for i, at in enumerate(open_leaves)}
            leafed = scored.withColumn("__leaf", _leaf(tree, (), number, goes_left)).where("__leaf >= 0")
            hist = leafed.select("__leaf", "__g", "__h", F.explode(cells).alias("e")).groupBy("__leaf", "e.f", "e.b").agg(F.sum("__g").alias("g"), F.sum("__h").alias("h")).collect()
            nexts = []
            for at, i in number.items():
                split, left, right = _best_split([r for r in hist if r["__leaf"] == i], model.cuts)
                if split is None:
                    tree[at] = left
                    continue
                tree[at] = split
                tree[(*at, 0)], tree[(*at, 1)] = left, right
                nexts += [(*at, 0), (*at, 1)]
            open_leaves = nexts
            if not open_leaves:
                break
        model.trees.append(tree)
        data = materialise(data.withColumn("__m", F.col("__m") + _value(tree, (), goes_left)), "url-margins")
    return model


def _bin(name: str, cuts: list[float]) -> Column:
    expr = None
    for k, c in enumerate(cuts):
        cond = F.col(f"__f_{name}") <= F.lit(float(c))
        expr = F.when(cond, k) if expr is None else expr.when(cond, k)
    return F.lit(0) if expr is None else expr.otherwise(len(cuts))


def _best_split(hist: list, cuts: dict) -> tuple:
    """The split of most gain as (feature, cut) with its two leaf values; else None and the leaf's value."""
    g = math.fsum(r["g"] for r in hist if r["f"] == 0)
    h = math.fsum(r["h"] for r in hist if r["f"] == 0)
    best, pick = 1e-6, None
    for k, name in enumerate(NUMERIC):
        by = {r["b"]: (r["g"], r["h"]) for r in hist if r["f"] == k}
        gl = hl = 0.0
        for b, cut in enumerate(cuts[name]):
            dg, dh = by.get(b, (0.0, 0.0))
            gl, hl = gl + dg, hl + dh
            if hl < 1e-3 or h - hl < 1e-3:
                continue
            gain = _gain(gl, hl) + _gain(g - gl, h - hl) - _gain(g, h)
            if gain > best:
                best, pick = gain, ((name, float(cut)), -RATE * gl / (hl + L2), -RATE * (g - gl) / (h - hl + L2))
    return pick if pick else (None, -RATE * g / (h + L2), None)


ADDED = ["__host", "__path", "__rule", "__p_block", "__verdict"]


def judge(pages: DataFrame, model: Trees, rules=RULES) -> DataFrame:
    """pages with ``__host``, ``__path``, ``__rule``, ``__p_block`` and ``__verdict``."""
    own = {*ADDED, "__suffix", *[f"__f_{n}" for n in NUMERIC]}
    kept = [c for c in pages.columns if c.lower() not in own]
    host, path = parts(F.col("url"))
    df = model.with_rate(features(pages.select(*[F.col(f"`{c}`") for c in kept], host.alias("__host"), path.alias("__path"))))
    df = df.withColumn("__rule", rule_of(F.col("__host"), F.col("__path"), rules)).withColumn("__p_block", 1 / (1 + F.exp(-model.margin())))
    said = None
    for verdict, rule in rules:
        said = F.when(F.col("__rule") == rule, verdict) if said is None else said.when(F.col("__rule") == rule, verdict)
    own = F.when(F.col("__p_block") >= 0.5, "block").otherwise("allow")
    return df.withColumn("__verdict", own if said is None else said.otherwise(own)).select(*[F.col(f"`{c}`") for c in kept], *ADDED)


def word_labels(pages: DataFrame, words: list[str] = UNWANTED) -> DataFrame:
    """(url, label) of every URL with a host: 1 if a word of the host is on the list."""
    host, _ = parts(F.col("url"))
    return pages.select("url", F.arrays_overlap(F.split(host, r"[.\-_0-9]+"), F.array(*map(F.lit, words))).cast("int").alias("label")).where(F.contains("url", F.lit("://")))


def op6_url_filter(spark, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url")
    model = fit(word_labels(pages))
    return judge(pages, model).select("page_id", F.col("__host").alias("host"), F.col("__path").alias("path"), F.col("__rule").alias("rule"), F.col("__verdict").alias("verdict"), F.round("__p_block", 6).alias("p_block"))
