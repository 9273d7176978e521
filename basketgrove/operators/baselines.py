"""What the single partitioned tree is compared with."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from basketgrove.functions.paths import pattern_text
from basketgrove.operators.mine import mine_patterns
from basketgrove.operators.transactions import to_long
from basketgrove.operators.tree import build_tree
from basketgrove.sources.staging import staged


def multi_tree(paths: DataFrame, slot: Column) -> DataFrame:
    """One private tree per slot: (slot, prefix, rank, depth, cnt)."""
    return build_tree(paths.withColumn("slot", slot), "slot")


def multi_tree_patterns(paths: DataFrame, flist: DataFrame, min_count: int, slot: Column, slots: int) -> DataFrame:
    """Mining over private trees: an item's conditional base joins those of all trees, and paths that trees
    share stay as many rows of it at every depth."""
    private = paths.withColumn("slot", slot.cast("long")).groupBy("slot", "path").agg(F.sum("weight").alias("weight"))
    return mine_patterns(private, flist, min_count, slots=slots, tree="slot")


def serial_patterns(paths: DataFrame, flist: DataFrame, min_count: int) -> DataFrame:
    """The serial method: one shard, one task. A baseline for small data only, by its nature."""
    return mine_patterns(paths.coalesce(1), flist, min_count, slots=0)


def lock_events(paths: DataFrame) -> DataFrame:
    """A cost model: node locks of a shared tree, queue operations of a producer, and locks of disjoint parts."""
    return paths.agg(F.sum(F.size("path").cast("long") * F.col("weight")).alias("shared_tree_locks"), F.sum("weight").alias("queue_operations"), F.lit(0).cast("long").alias("disjoint_locks"))


def pair_counts(tx: DataFrame, min_count: int) -> DataFrame:
    """Frequent pairs by a self-join within transactions: (pattern, support)."""
    rows = to_long(tx)
    pairs = rows.alias("a").join(rows.alias("b"), (F.col("a.tid") == F.col("b.tid")) & (F.col("a.item") < F.col("b.item")))
    return pairs.groupBy(F.concat_ws(",", F.col("a.item"), F.col("b.item")).alias("pattern")).agg(F.count("*").alias("support")).filter(F.col("support") >= min_count)


def candidates(level: DataFrame, k: int) -> DataFrame:
    """Sets of k items that join two frequent sets of k - 1 items and hold no infrequent subset."""
    a, b = level.select(F.col("items").alias("x")), level.select(F.col("items").alias("y"))
    head = lambda c: F.slice(c, 1, k - 2)
    joined = a.join(b, (head("x") == head("y")) & (F.element_at("x", -1) < F.element_at("y", -1))).select(F.concat("x", F.slice("y", -1, 1)).alias("items"))
    subset = F.transform(F.sequence(F.lit(1), F.lit(k)), lambda d: F.concat(F.slice("items", F.lit(1), d - 1), F.slice("items", d + 1, F.lit(k))))
    missing = joined.select("items", F.explode(subset).alias("sub")).join(level.select(F.col("items").alias("sub")), "sub", "left_anti").select("items").distinct()
    return joined.join(missing, "items", "left_anti")


def apriori(tx: DataFrame, min_count: int, max_len: int | None = None) -> DataFrame:
    """Level-wise search (pattern, k, support). A level's candidates are counted by extending each
    transaction's frequent sets of the level before, so candidates meet only transactions that hold them."""
    rows = to_long(tx)
    frequent = rows.groupBy("item").agg(F.count("*").alias("support")).filter(F.col("support") >= min_count)
    rows = staged(rows.join(frequent.select("item"), "item", "left_semi"))
    held = rows.select("tid", F.array("item").alias("items"))
    level = staged(frequent.select(F.array("item").alias("items"), "support"))
    out, k = level, 1
    while (max_len is None or k < max_len) and not level.isEmpty():
        k += 1
        wanted = staged(candidates(level, k))
        grown = held.join(rows, "tid").filter(F.col("item") > F.element_at("items", -1)).select("tid", F.concat("items", F.array("item")).alias("items"))
        held = staged(grown.join(wanted, "items", "left_semi"))
        level = staged(held.groupBy("items").agg(F.count("*").alias("support")).filter(F.col("support") >= min_count))
        held = held.join(level.select("items"), "items", "left_semi")
        out = out.unionByName(level)
    return out.select(pattern_text("items").alias("pattern"), F.size("items").alias("k"), "support")


def library_patterns(tx: DataFrame, min_count: int, n: int) -> DataFrame:
    """Spark's own miner, as an independent check."""
    from pyspark.ml.fpm import FPGrowth

    model = FPGrowth(itemsCol="items", minSupport=(min_count - 0.5) / n).fit(tx.select("items"))
    return model.freqItemsets.select(pattern_text("items").alias("pattern"), F.size("items").alias("k"), F.col("freq").alias("support"))
