"""SimHash near-duplicates by pigeonhole blocks.

1. Fingerprints: XXH64 (seed 42) of every shingle, one majority vote per bit.
2. Equal fingerprints become one node, which knows its smallest document id.
3. The bits are split into blocks, and a choice of blocks is a join key. With one fingerprint and
   a small distance, every choice of B - distance of B blocks is taken, so no link is lost
   (``scheme``). For word similarity, ``PLANES`` fingerprints make 64 * PLANES bits and so many
   seeded choices are taken that a pair at the very bound shares a key with ``RECALL``
   (``wide_scheme``); nearer pairs share one more surely.
4. Rows with the same key form a bucket. A bucket of more than ``CHUNK`` nodes is dealt into chunks,
   anew for each key. First each chunk alone is searched: the Hamming distance decides, and only the
   links that join two parts not yet joined, nearest first, leave the task. Then, in buckets of several
   chunks, what the components of these links have not joined is compared: nodes outside the
   bucket's largest component with all others. So copies in one crowd cost rows in proportion to it.
5. Where similarity of the texts decides, nodes are left out of the search whose least shingles, in
   ``PLANES`` orders, no other node has as its own: a pair at the bound has one in common but for a
   chance of 0.2 to that power. Each link is checked with the sets of shingles.
6. Connected components of the links; a document takes its node's component.

Defined results: null and empty texts have no shingle, fingerprint zero, and link like any other;
null ids never name a component (an id-less component has a null id); repeated rows each get
their row; columns besides doc_id and text are never read; an empty table gives an empty result.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..common import materialise, small
from .arrowio import append_columns, free_name
from .components import components

SEED, WORDS, DISTANCE, CHUNK = 42, 4, 4, 2048
#: Near-duplicates by similarity: words of a shingle, least similarity of the sets of shingles, fingerprints of 64 bits.
NEAR_WORDS, SIMILAR, PLANES = 5, 0.8, 4
#: Share of pairs at the mean distance of the least similarity that have a key in common; deviations of the distance that are let through.
RECALL, SLACK = 0.99, 3.0
LOWER = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")
_BITS = ((np.arange(256)[:, None] >> np.arange(8)) & 1).astype(np.int64)


def shingle_hashes(text: str | None, words: int = WORDS, seed: int = SEED) -> np.ndarray:
    """XXH64 of every shingle, repeats included; a shorter text is one shingle."""
    ws = (text or "").encode().translate(LOWER).split()
    if not ws:
        return np.zeros(0, np.uint64)
    h = xxhash.xxh64_intdigest
    if len(ws) <= words:
        return np.array([h(b" ".join(ws), seed)], np.uint64)
    joined = b" ".join(ws)
    ends = np.cumsum(np.fromiter(map(len, ws), np.int64, len(ws)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    return np.array([h(joined[i:j], seed) for i, j in zip(starts[: len(ws) - words + 1].tolist(), ends[words - 1 :].tolist())], np.uint64)


def fingerprint(text: str | None) -> int:
    """Signed 64-bit form of the fingerprint; a bit is 1 if more than half of the hashes have it."""
    h = shingle_hashes(text)
    if not len(h):
        return 0
    octets = h.view(np.uint8).reshape(-1, 8)
    votes = np.concatenate([np.bincount(octets[:, k], minlength=256) @ _BITS for k in range(8)])
    return int(np.packbits(2 * votes > len(h), bitorder="little").view(np.int64)[0])


def with_fingerprint(docs: DataFrame, name: str = "__fp") -> DataFrame:
    return append_columns(docs, ["text"], lambda: lambda texts: [[fingerprint(t) for t in texts]], T.StructType([T.StructField(name, T.LongType())]))


def hex_of(fp: Column) -> Column:
    return F.lpad(F.lower(F.hex(fp)), 16, "0")


def scheme(nodes: int, distance: int = DISTANCE) -> list[int]:
    """Masks of the join keys: the fewest blocks whose keys have two bits more than nodes need."""
    for blocks in range(distance + 1, 17):
        edges = [round(i * 64 / blocks) for i in range(blocks + 1)]
        masks = [((1 << edges[i + 1]) - 1) ^ ((1 << edges[i]) - 1) for i in range(blocks)]
        keys = [sum(c) for c in itertools.combinations(masks, blocks - distance)]
        if min(k.bit_count() for k in keys) >= math.log2(max(nodes, 2)) + 2:
            return keys
    return keys


def _signed(mask: int) -> int:
    return mask - (1 << 64) if mask >> 63 else mask


def bit_agreement(similarity: float) -> float:
    """Share of fingerprint bits that two sets of so much similarity (Jaccard) have in common, on average."""
    return 1 - math.acos(2 * similarity / (1 + similarity)) / math.pi


def wide_distance(similarity: float, planes: int = PLANES) -> int:
    """Bits in which two sets of at least this similarity differ at most, but for chance beyond ``SLACK`` deviations."""
    n, q = 64 * planes, 1 - bit_agreement(similarity)
    return math.ceil(n * q + SLACK * math.sqrt(n * q * (1 - q)))


def wide_scheme(nodes: int, similarity: float, planes: int = PLANES, recall: float = RECALL) -> list[tuple[int, ...]]:
    """Masks of the join keys, one number for each fingerprint: seeded choices of two-bit blocks, with two bits more than nodes need."""
    blocks = max(4, math.ceil((math.log2(max(nodes, 2)) + 1) / 2))
    hit = bit_agreement(similarity) ** (2 * blocks)
    rng = np.random.default_rng(SEED)
    out = []
    for _ in range(math.ceil(math.log(1 - recall) / math.log(1 - hit))):
        mask = [0] * planes
        for b in rng.choice(32 * planes, blocks, replace=False).tolist():
            mask[b // 32] |= 3 << (2 * (b % 32))
        out.append(tuple(mask))
    return out


def sketch(text: str | None, words: int = NEAR_WORDS, planes: int = PLANES) -> tuple[int, ...]:
    """A number that equal sets of shingles share, the fingerprints of the set and its least hash in each plane, all as signed 64-bit numbers."""
    h = np.unique(shingle_hashes(text, words))
    if not len(h):
        return (0,) * (1 + 2 * planes)
    with np.errstate(over="ignore"):
        x = h[:, None] + np.arange(1, planes + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        x ^= x >> np.uint64(31)
    votes = np.unpackbits(x.view(np.uint8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    fps = np.packbits(2 * votes > len(h), bitorder="little").view(np.int64)
    return (int(np.int64(np.uint64(xxhash.xxh3_64_intdigest(h.tobytes())).view(np.int64))), *fps.tolist(), *x.min(0).view(np.int64).tolist())


def bucket_links(fps: np.ndarray, distance: int = DISTANCE) -> list[tuple[int, int]]:
    """Links of one bucket that span its parts, nearest first: at most one fewer than it has rows. ``fps`` has a row for each node."""
    f = fps.view(np.uint64).reshape(len(fps), -1)
    rest, out = np.arange(len(f)), []
    best, via = np.full(len(f), 1 << 30), np.zeros(len(f), np.int64)
    at = 0
    while True:
        rest = rest[rest != at]
        if not len(rest):
            return out
        d = np.bitwise_count(f[rest] ^ f[at]).sum(1, dtype=np.int64)
        nearer = rest[d < best[rest]]
        best[nearer], via[nearer] = d[d < best[rest]], at
        at = int(rest[best[rest].argmin()])
        if best[at] <= distance:
            out.append((int(via[at]), at))


def _link_tasks(planes: int, distance: int):
    """Rows (task numbers k and c, id, fingerprints) come sorted by task; the last task of a batch waits for the next batch."""

    def links(k, c, ids, f):
        cut = np.flatnonzero((k[1:] != k[:-1]) | (c[1:] != c[:-1])) + 1
        starts, ends = np.concatenate([[0], cut]), np.concatenate([cut, [len(k)]])
        size = ends - starts
        two = starts[size == 2]  # the common case, all at once
        near = np.bitwise_count((f[two] ^ f[two + 1]).view(np.uint64)).sum(1, dtype=np.int64) <= distance
        a, b = [ids[two][near]], [ids[two + 1][near]]
        for s, e in zip(starts[size > 2].tolist(), ends[size > 2].tolist()):
            found = bucket_links(f[s:e], distance)
            if found:
                i, j = np.array(found).T
                a.append(ids[s + i])
                b.append(ids[s + j])
        a, b = np.concatenate(a), np.concatenate(b)
        return pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], names=["a", "b"])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept = None
        for batch in batches:
            k, c, ids, *f = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(3 + planes))
            got = (k, c, ids, np.stack(f, 1))
            if kept is not None:
                got = tuple(np.concatenate(p) for p in zip(kept, got))
            if not len(got[0]):
                continue
            last = np.flatnonzero((got[0] != got[0][-1]) | (got[1] != got[1][-1]))
            at = int(last[-1]) + 1 if len(last) else 0
            kept = tuple(x[at:] for x in got)
            if at:
                yield links(*(x[:at] for x in got))
        if kept is not None:
            yield links(*kept)

    return run


def near_links(nodes: DataFrame, masks: list[tuple[int, ...]], distance: int, check=None) -> DataFrame:
    """(a, b): links between nodes (``__id``, ``__f0`` ..) that join all that should be joined; ``check`` may take links away.

    Both sides of the joins grow with the corpus, so none is broadcast, however small it may look.
    """
    spark, planes = nodes.sparkSession, len(masks[0])
    names = [f"__f{p}" for p in range(planes)]
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1)
    every = F.array(*[F.struct(F.lit(j).alias("j"), *[F.lit(_signed(m)).alias(n) for n, m in zip(names, mask)]) for j, mask in enumerate(masks)])
    key = F.xxhash64("m.j", *[F.col(n).bitwiseAND(F.col(f"m.{n}")) for n in names])
    keyed = nodes.select("__id", *names, F.explode(every).alias("m")).select(key.alias("__k"), "__id")
    crowds = materialise(keyed.groupBy("__k").agg(F.count("*").alias("__n")).where("__n > 1"), "simhash-crowds")

    def searched(rows: DataFrame) -> DataFrame:
        """Links of tasks (``__k``, ``__c``, ``__id``), each once."""
        dealt = rows.join(nodes.hint("merge"), "__id").select("__k", "__c", "__id", *names).repartition(parts, "__k", "__c").sortWithinPartitions("__k", "__c", "__id")
        found = dealt.mapInArrow(_link_tasks(planes, distance), "a long, b long").distinct()
        return materialise(check(found) if check else found, "simhash-links")

    chunk = F.pmod(F.xxhash64("__id", "__k"), F.ceil(F.col("__n") / CHUNK)).cast("int")
    links = searched(keyed.join(crowds.hint("merge"), "__k").select("__k", chunk.alias("__c"), "__id"))
    big = crowds.where(F.col("__n") > CHUNK)
    if not big.limit(1).count():
        return links
    roots = components(links).select(F.col("node").alias("__id"), F.col("root").alias("__root"))
    rows = materialise(keyed.join(big, "__k").join(roots, "__id", "left").select("__k", "__id", F.coalesce("__root", "__id").alias("__root")), "simhash-big")
    sizes = rows.groupBy("__k", "__root").agg(F.count("*").alias("__m")).groupBy("__k").agg(F.count("*").alias("__roots"), F.sum("__m").alias("__all"), F.max(F.struct("__m", "__root")).alias("__top"))
    open_ = materialise(sizes.where("__roots > 1").select("__k", F.col("__top.__root").alias("__main"), F.ceil(F.col("__top.__m") / CHUNK).cast("int").alias("__nb"), F.ceil((F.col("__all") - F.col("__top.__m")) / CHUNK).cast("int").alias("__ns")), "simhash-open")
    # nodes of the largest component meet every chunk of the others; the others meet every chunk of it and of themselves
    mixed = rows.join(open_, "__k")
    b, s = F.pmod(F.xxhash64("__id", "__k"), F.col("__nb")), F.pmod(F.xxhash64("__id", "__k"), F.col("__ns"))
    upto = lambda n: F.sequence(F.lit(0), F.col(n) - 1)
    main = F.transform(upto("__ns"), lambda j: b * F.col("__ns") + j)
    others = F.concat(F.transform(upto("__nb"), lambda i: i * F.col("__ns") + s), F.transform(upto("__ns"), lambda j: -1 - (F.least(j, s) * F.col("__ns") + F.greatest(j, s))))
    tasks = mixed.select("__k", "__id", F.explode(F.when(F.col("__root") == F.col("__main"), main).otherwise(others)).alias("__c"))
    return links.unionByName(searched(tasks)).distinct()


def labelled(nodes: DataFrame, links: DataFrame) -> DataFrame:
    """Nodes with ``__root`` of their component."""
    roots = components(links).select(F.col("node").alias("__id"), F.col("root").alias("__root"))
    return nodes.join(roots, "__id", "left").withColumn("__root", F.coalesce("__root", "__id"))


def classes(fps: DataFrame) -> DataFrame:
    """(__fp, component_id, __root) of every distinct fingerprint of (doc_id, __fp)."""
    nodes = materialise(fps.groupBy("__fp").agg(F.min("doc_id").alias("__doc")).select("__doc", F.col("__fp").alias("__id"), F.col("__fp").alias("__f0")), "simhash-nodes")
    rooted = labelled(nodes, near_links(nodes.select("__id", "__f0"), [(m,) for m in scheme(nodes.count())], DISTANCE))
    # stored, so that the join below may split a root that most nodes share
    low = materialise(rooted.groupBy("__root").agg(F.min("__doc").alias("component_id")), "simhash-roots")
    return materialise(rooted.join(low, "__root").select(F.col("__id").alias("__fp"), "component_id", "__root"), "simhash-classes")


def similar_links(links: DataFrame, texts: DataFrame, words: int, similarity: float) -> DataFrame:
    """Links (a, b) whose texts, of (__id, text), have sets of shingles so similar."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, left = None, np.zeros(0, np.uint64)
        for t in batches:
            keep = []
            for a, x, y in zip(*(t.column(i).to_pylist() for i in (0, 2, 3))):
                if a != last:
                    last, left = a, np.unique(shingle_hashes(x, words))
                right = np.unique(shingle_hashes(y, words))
                both = len(np.intersect1d(left, right, assume_unique=True))
                keep.append(both >= similarity * (len(left) + len(right) - both))
            yield pa.RecordBatch.from_arrays([t.column(0), t.column(1)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    side = lambda name: texts.select(F.col("__id").alias(name), F.col("text").alias(f"__{name}"))
    return links.join(side("a").hint("merge"), "a").join(side("b").hint("merge"), "b").select("a", "b", "__a", "__b").mapInArrow(run, "a long, b long")


def near_duplicates(docs: DataFrame, *, words: int = NEAR_WORDS, similarity: float = SIMILAR, planes: int = PLANES) -> DataFrame:
    """(doc_id, __row, __id, __root): each row of docs with its component of near-duplicates.

    Two texts are linked if their sets of shingles are so similar; ``__row`` is a hash of id and text,
    ``__id`` one of the set of shingles.
    """
    names, least = [f"__f{p}" for p in range(planes)], [f"__m{p}" for p in range(planes)]
    added = T.StructType([T.StructField(n, T.LongType()) for n in ["__id", *names, *least]])
    rows = docs.select("doc_id", "text", F.xxhash64("doc_id", "text").alias("__row"), F.xxhash64("text").alias("__text"))
    made = append_columns(rows, ["text"], lambda: lambda texts: [list(c) for c in zip(*(sketch(t, words, planes) for t in texts))] or [[] for _ in added], added)
    fps = materialise(made.drop("text"), "simhash-sketches")
    nodes = materialise(fps.groupBy("__id", *names).agg(*[F.min(n).alias(n) for n in ["__text", *least]]), "simhash-nodes")
    # the least shingle of a plane is common with a chance as great as the similarity: nodes that share none have no near text
    own = nodes.select("__id", F.explode(F.array(*[F.struct(F.lit(p).alias("p"), F.col(n).alias("v")) for p, n in enumerate(least)])).alias("e")).select("__id", "e.*")
    shared = own.groupBy("p", "v").agg(F.count("*").alias("n")).where("n > 1").select("p", "v")
    near = materialise(nodes.join(own.join(shared.hint("merge"), ["p", "v"]).select("__id").distinct().hint("merge"), "__id").select("__id", *names), "simhash-near")

    def check(links: DataFrame) -> DataFrame:
        links = materialise(links, "simhash-found")
        linked = links.select(F.explode(F.array("a", "b")).alias("__id")).distinct()
        wanted = small(nodes.join(linked.hint("merge"), "__id").select("__id", "__text"), "simhash-linked")
        texts = rows.select("text", "__text").join(wanted, "__text").groupBy("__id").agg(F.min("text").alias("text"))
        return similar_links(links, materialise(texts, "simhash-texts"), words, similarity)

    links = near_links(near, wide_scheme(near.count(), similarity, planes), wide_distance(similarity, planes), check)
    rooted = materialise(labelled(nodes.select("__id"), links), "simhash-rooted")
    return fps.join(rooted.hint("merge"), "__id").select("doc_id", "__row", "__id", "__root")


def op5_simhash_near_dedup(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    fps = materialise(with_fingerprint(docs).select("doc_id", "__fp"), "simhash-fps")
    return fps.join(classes(fps), "__fp").select("doc_id", hex_of(F.col("__fp")).alias("fingerprint"), "component_id")


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: of each component of near-duplicates (five words, similarity 0.8) one document stays, that with the smallest id.

    Where an id names several texts, the one of the smallest hash stays; components without any id
    keep one row; rows that repeat one another count once. Null and empty texts are one component.
    """
    found = materialise(near_duplicates(docs.select("doc_id", "text")), "simhash-rows")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("bare"), "doc_id", "__row")).alias("first")
    chosen = materialise(found.groupBy("__root").agg(first, F.count("*").alias("__n")).select(F.col("first.__row").alias("__row"), "__n"), "simhash-chosen")
    # what goes is far less than what stays, and a list of so many numbers is broadcast only up to a counted size
    gone = small(found.select("__row").join(chosen.hint("merge"), "__row", "left_anti").distinct(), "simhash-gone")
    row = free_name(docs, "__row")
    kept = docs.withColumn(row, F.xxhash64("doc_id", "text")).join(gone.withColumnRenamed("__row", row), row, "left_anti")
    repeated = found.join(chosen.where("__n > 1"), "__row").groupBy("__row").count().where("count > 1").limit(1).count()
    return (kept.dropDuplicates([row]) if repeated else kept).select(*[F.col(f"`{c}`") for c in docs.columns])
