"""Connected components of a link table by alternating stars; nothing is gathered on the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from basketgrove.llm.shared import discard, materialise


#: Edges whose nodes may be broadcast with their least neighbours, about 40 MB.
BROADCAST_EDGES = 500_000


def _state(edges: DataFrame) -> tuple[int, int]:
    r = edges.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v"))).first()
    return int(r[0]), int(r[1] or 0)


def components(links: DataFrame) -> DataFrame:
    """From links (u, v) the rows (node, component), component being the smallest node reachable and
    smaller than the node; nodes that are their own component have no row. Each round halves the depth of
    the trees at least, and a hot node is joined, never gathered: the least neighbours of few nodes come to
    the edges; those of many are written first, so that both sides of the join are plain shuffles and Spark
    can split the edges of a node that has very many."""
    edges = materialise(links.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).filter("u <> v").distinct())
    before = _state(edges)
    while True:
        made: list[DataFrame] = []

        def held(df: DataFrame) -> DataFrame:
            made.append(materialise(df))  # noqa: B023
            return made[-1]  # noqa: B023

        few = before[0] <= BROADCAST_EDGES
        # every larger neighbour of u, and then every node, moves to the smallest neighbour in sight
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.filter("v > u").join(F.broadcast(low) if few else held(low), "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        large = large if few else held(large)
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        ends = F.array(F.struct(F.col("u").alias("u"), F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))
        small = large.join(F.broadcast(low) if few else held(low), "u").select(F.explode(ends).alias("e")).select("e.u", "e.v").filter("u <> v").distinct()
        after = materialise(small)
        discard(edges, *made)
        edges, now = after, _state(after)
        if now == before:
            return edges.select(F.col("u").alias("node"), F.col("v").alias("component"))
        before = now
