"""Scan 2: the frequent items of each transaction as ascending ranks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Items whose ranks may sit in one row of maps, and in one broadcast.
MAP_ITEMS, BROADCAST_ITEMS = 256, 5_000_000
#: Maps in that row: lookups in a map are linear, so items are spread over maps by hash.
MAPS = 256


def _map_of(item: Column | str) -> Column:
    return F.pmod(F.hash(item), F.lit(MAPS))


def encode_paths(tx: DataFrame, flist: DataFrame, n_frequent: int, keep: tuple[str, ...] = ()) -> DataFrame:
    """(tid, path, weight, *keep). Infrequent items go before any shuffle. Few items: one row of maps joins
    every transaction in place. More: occurrences meet the broadcast list, and past BROADCAST_ITEMS they
    join it by a shuffle. Transactions without a frequent item keep an empty path."""
    weight = F.col("weight").cast("long") if "weight" in tx.columns else F.lit(1).cast("long")
    base = tx.select("tid", "items", weight.alias("weight"), *keep)
    if n_frequent <= MAP_ITEMS:
        maps = flist.groupBy(_map_of("item").alias("at")).agg(F.map_from_entries(F.collect_list(F.struct("item", "rank"))).alias("ranks"))
        held = maps.agg(F.map_from_entries(F.collect_list(F.struct("at", "ranks"))).alias("held"))
        ranks = held.select(F.transform(F.sequence(F.lit(0), F.lit(MAPS - 1)), lambda k: F.try_element_at("held", k)).alias("ranks"))
        path = F.sort_array(F.array_compact(F.transform("items", lambda i: F.try_element_at(F.get("ranks", _map_of(i)), i))))
        return base.crossJoin(F.broadcast(ranks)).select("tid", path.alias("path"), "weight", *keep)
    side = flist.select("item", "rank")
    side = F.broadcast(side) if n_frequent <= BROADCAST_ITEMS else side
    rows = base.select("tid", "weight", *keep, F.explode_outer("items").alias("item")).join(side, "item", "left")
    return rows.groupBy("tid").agg(F.array_sort(F.collect_list("rank")).alias("path"), F.first("weight").alias("weight"), *(F.first(c).alias(c) for c in keep)).select("tid", "path", "weight", *keep)


def compress(paths: DataFrame, *by: str) -> DataFrame:
    """Equal paths once, with the sum of their weights."""
    return paths.groupBy(*by, "path").agg(F.sum("weight").alias("weight"))
