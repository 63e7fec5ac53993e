"""Sharding by fixed virtual slots.

Records hash into ``SLOTS`` virtual slots; bytes and rows are summed for each slot; a versioned
map sends slots to shards. The first version places the heaviest slot on the lightest shard;
a later version moves as few slots as bring the shards near each other again, or fill a new one.
The map has SLOTS entries whatever the corpus, so the driver makes it and it is broadcast.

The law that holds is ``bytes``: the shards' bytes are near equal. A record's place in its shard
(``slot`` of the result) counts from 0 without a gap: the rows of the shard's virtual slots before
its own, and its rank inside its own. No window is larger than one virtual slot.

Defined results: a null text has size 16 and the crc of no bytes; null ids hash like a value;
repeated rows get places of their own; an empty table gives an empty result.
"""

from __future__ import annotations

import heapq
import json

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..common import materialise

SLOTS = 8192
SHARDS = 40
HEADER = 16


def virtual_slot(doc_id: Column, text_crc: Column, slots: int = SLOTS) -> Column:
    return F.pmod(F.xxhash64(doc_id, text_crc), slots).cast("int")


def first_map(weight: list[int], shards: int) -> list[int]:
    """Heaviest slot first onto the lightest shard; ties to the lower number."""
    heap = [(0, s) for s in range(shards)]
    out = [0] * len(weight)
    for slot in sorted(range(len(weight)), key=lambda i: (-weight[i], i)):
        load, s = heapq.heappop(heap)
        out[slot] = s
        heapq.heappush(heap, (load + weight[slot], s))
    return out


def rebalance(old: list[int], weight: list[int], shards: int, tolerance: float = 0.01) -> list[int]:
    """The next version of a map: slots leave shards above the mean for those furthest below it.

    A shard number that is new starts empty; slots of shards that are gone all move. Every other
    move takes, from the heaviest shard, the largest slot that fits into the lightest.
    """
    out = list(old)
    load = [0] * shards
    own: list[list[int]] = [[] for _ in range(shards)]
    loose = []
    for slot, s in enumerate(out):
        if s < shards:
            load[s] += weight[slot]
            own[s].append(slot)
        else:
            loose.append(slot)
    for slot in sorted(loose, key=lambda i: (-weight[i], i)):
        s = min(range(shards), key=lambda k: (load[k], k))
        out[slot] = s
        load[s] += weight[slot]
        own[s].append(slot)
    mean = sum(weight) / shards
    for _ in range(len(weight)):
        hi, lo = max(range(shards), key=lambda k: (load[k], -k)), min(range(shards), key=lambda k: (load[k], k))
        if load[hi] <= mean * (1 + tolerance) and load[lo] >= mean * (1 - tolerance):
            break
        room = (load[hi] - load[lo]) / 2
        fit = [i for i in own[hi] if 0 < weight[i] <= room]
        if not fit:
            break
        slot = max(fit, key=lambda i: (weight[i], -i))
        own[hi].remove(slot)
        own[lo].append(slot)
        load[hi] -= weight[slot]
        load[lo] += weight[slot]
        out[slot] = lo
    return out


def map_frame(spark: SparkSession, shard_of: list[int], rows_of: list[int], version: int = 1) -> DataFrame:
    """(version, vslot, shard, before): before are the rows of the shard's earlier virtual slots."""
    pairs = json.dumps([{"s": s, "n": n} for s, n in zip(shard_of, rows_of)])
    flat = spark.range(1).select(F.posexplode(F.from_json(F.lit(pairs), "array<struct<s:int,n:bigint>>")).alias("vslot", "e"))
    ahead = W.partitionBy("shard").orderBy("vslot").rowsBetween(W.unboundedPreceding, -1)
    return flat.select(F.lit(version).alias("version"), "vslot", F.col("e.s").alias("shard"), F.col("e.n").alias("n")).select(
        "version", "vslot", "shard", F.coalesce(F.sum("n").over(ahead), F.lit(0)).cast("long").alias("before")
    )


def sized(docs: DataFrame, slots: int = SLOTS) -> DataFrame:
    crc = F.crc32(F.coalesce("text", F.lit("")).cast("binary"))
    return docs.select("doc_id", (F.octet_length(F.coalesce("text", F.lit(""))) + HEADER).cast("long").alias("size"), crc.alias("text_crc32")).withColumn("__v", virtual_slot(F.col("doc_id"), F.col("text_crc32"), slots))


def slot_totals(rows: DataFrame, slots: int = SLOTS) -> tuple[list[int], list[int]]:
    """Bytes and rows of each virtual slot; at most ``slots`` rows come to the driver."""
    weight, count = [0] * slots, [0] * slots
    for v, b, n in rows.groupBy("__v").agg(F.sum("size"), F.count("*")).collect():
        weight[v], count[v] = int(b), int(n)
    return weight, count


def assign(docs: DataFrame, shards: int = SHARDS, slots: int = SLOTS, old_map: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """(records with shard and place, the stored map). With ``old_map`` its next version is made."""
    spark = docs.sparkSession
    rows = materialise(sized(docs, slots), "shard-sizes")
    weight, count = slot_totals(rows, slots)
    if old_map is None:
        shard_of, version = first_map(weight, shards), 1
    else:
        old = {r["vslot"]: (r["shard"], r["version"]) for r in old_map.select("vslot", "shard", "version").collect()}
        shard_of, version = rebalance([old[i][0] for i in range(slots)], weight, shards), max(v for _, v in old.values()) + 1
    stored = materialise(map_frame(spark, shard_of, count, version), f"shard-map-v{version}")
    rank = F.row_number().over(W.partitionBy("__v").orderBy(F.col("doc_id").asc_nulls_first(), "text_crc32", "size")) - 1
    placed = rows.select("*", rank.alias("__rank")).join(F.broadcast(stored), F.col("__v") == F.col("vslot"))
    return placed.select("doc_id", "size", "text_crc32", "shard", (F.col("before") + F.col("__rank")).cast("long").alias("slot"), F.col("__v").alias("virtual_slot"), "version"), stored


def op10_sharding(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    out, _ = assign(docs)
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "virtual_slot", F.col("version").alias("map_version"))
