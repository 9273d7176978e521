"""What users draw from patterns: rules, closed and maximal patterns, top lists."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def _split(patterns: DataFrame) -> DataFrame:
    return patterns.withColumn("items", F.split("pattern", ","))


def rules(patterns: DataFrame, n: int, min_confidence: float = 0.0) -> DataFrame:
    """(antecedent, consequent, support, confidence, lift) with one item as the consequent."""
    rows = _split(patterns.filter("k > 1")).select("support", "items", F.explode("items").alias("consequent"))
    rows = rows.select(F.array_join(F.array_remove("items", F.col("consequent")), ",").alias("antecedent"), "consequent", "support")
    known = patterns.select("pattern", F.col("support").alias("s"))
    rows = rows.join(known.withColumnsRenamed({"pattern": "antecedent", "s": "s_a"}), "antecedent").join(known.withColumnsRenamed({"pattern": "consequent", "s": "s_c"}), "consequent")
    confidence = F.col("support") / F.col("s_a")
    return rows.filter(confidence >= min_confidence).select("antecedent", "consequent", "support", F.round(confidence, 6).alias("confidence"), F.round(confidence * n / F.col("s_c"), 6).alias("lift"))


def _immediate_subsets(patterns: DataFrame) -> DataFrame:
    rows = _split(patterns.filter("k > 1"))
    return rows.select(F.explode(F.transform("items", lambda i: F.array_join(F.array_remove("items", i), ","))).alias("pattern"), F.col("support").alias("above"))


def closed(patterns: DataFrame) -> DataFrame:
    """Patterns with no superset of the same support; the next larger size is enough to know."""
    same = patterns.join(_immediate_subsets(patterns), "pattern").filter("support = above").select("pattern").distinct()
    return patterns.join(same, "pattern", "left_anti")


def maximal(patterns: DataFrame) -> DataFrame:
    return patterns.join(_immediate_subsets(patterns).select("pattern").distinct(), "pattern", "left_anti")


def top_k(patterns: DataFrame, k: int) -> DataFrame:
    return patterns.orderBy(F.desc("support"), "pattern").limit(k)


def top_k_per_size(patterns: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("k").orderBy(F.desc("support"), "pattern")
    return patterns.withColumn("place", F.row_number().over(order)).filter(F.col("place") <= k)
