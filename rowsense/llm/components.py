"""Connected components of a link table, by alternating star contractions over DataFrames.

Nothing is collected but one row of counts for each round; every round is written to the
shared folder, so a lost executor costs no earlier round. Rounds grow with the logarithm of a
component's size, not with its diameter.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..common import materialise, remove


def _mark(edges: DataFrame) -> tuple:
    r = edges.agg(F.count("*"), F.sum(F.hash("u", "v").cast("decimal(38,0)")), F.bit_xor(F.xxhash64("u", "v"))).first()
    return tuple(r)


def components(links: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """(node, root): root is the smallest node that can be reached; nodes without a link are not listed.

    Null ends and links of a node to itself are ignored; repeated links count once; an empty
    table gives an empty result.
    """
    u, v = F.col("u"), F.col("v")
    edges = materialise(
        links.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where(F.col(a).isNotNull() & F.col(b).isNotNull() & (u != v)).distinct(), "links"
    )
    state = _mark(edges)
    for _ in range(max_rounds):
        if not state[0]:
            break
        # every node tells its larger neighbours of its smallest one, then its smaller neighbours likewise
        both = edges.union(edges.select(v.alias("u"), u.alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.join(low, "u").where(v > u).select(v.alias("u"), F.col("m").alias("v")).where(u != v).distinct()
        large = materialise(large, "large-star")
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.explode(F.array(F.struct(u.alias("u"), F.col("m").alias("v")), F.struct(v.alias("u"), F.col("m").alias("v")))).alias("e")).select("e.*").where(u != v).distinct()
        new = materialise(small, "small-star")
        remove(large)
        remove(edges)
        edges, before, state = new, state, _mark(new)
        if state == before:
            break
    else:
        raise RuntimeError("components: no fixed point within max_rounds")
    roots = edges.select(v.alias("node"), v.alias("root")).distinct()
    return edges.select(u.alias("node"), v.alias("root")).unionByName(roots)
