"""Scan 1: item supports, the threshold, and the list of frequent items."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Above so many frequent items the list is ranked in partitions, not in one.
ONE_TASK = 5_000_000


def item_supports(tx: DataFrame) -> DataFrame:
    """(item, support): counted map-side, so at most the distinct items of a task are shuffled."""
    weight = F.sum("weight") if "weight" in tx.columns else F.count("*")
    rows = tx.select(F.explode("items").alias("item"), *(["weight"] if "weight" in tx.columns else []))
    return rows.groupBy("item").agg(weight.cast("long").alias("support"))


def item_counts(tx: DataFrame) -> DataFrame:
    """Scan 1 in one pass: (item, support), with the number of transactions as the support of a null item. It is
    counted like the items, and not observed beside them, so that a task that runs again counts once."""
    weight = F.sum("weight") if "weight" in tx.columns else F.count("*")
    items = F.array_append(F.array_compact(F.coalesce("items", F.array().cast("array<string>"))), F.lit(None).cast("string"))
    rows = tx.select(F.explode(items).alias("item"), *(["weight"] if "weight" in tx.columns else []))
    return rows.groupBy("item").agg(weight.cast("long").alias("support"))


def resolve_min_support(spec: int | str | Fraction, n: int) -> int:
    """An inclusive count: a number as it is, a fraction or percentage of n rounded up exactly."""
    if isinstance(spec, str):
        spec = Fraction(spec[:-1].strip()) / 100 if spec.endswith("%") else Fraction(spec)
    if isinstance(spec, Fraction):
        return max(1, -(-spec.numerator * n // spec.denominator))
    if isinstance(spec, float):
        raise TypeError("give a fraction as text or Fraction, so that it is exact")
    return max(1, spec)


def frequent_list(supports: DataFrame, min_count: int, n_items: int | None = None) -> DataFrame:
    """(item, support, rank) with rank 1 the most frequent; equal supports go by item."""
    kept = supports.filter(F.col("support") >= min_count)
    if (n_items or 0) <= ONE_TASK:
        order = Window.orderBy(F.desc("support"), "item")
        return kept.select("item", "support", F.row_number().over(order).cast("int").alias("rank"))
    spread = kept.repartitionByRange(F.desc("support"), F.asc("item")).withColumn("part", F.spark_partition_id())
    inner = spread.withColumn("place", F.row_number().over(Window.partitionBy("part").orderBy(F.desc("support"), "item")))
    before = inner.groupBy("part").count().withColumn("before", F.coalesce(F.sum("count").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    return inner.join(F.broadcast(before.select("part", "before")), "part").select("item", "support", (F.col("place") + F.col("before")).cast("int").alias("rank"))
