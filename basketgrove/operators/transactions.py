"""Making transactions (tid, items) of tables; items are distinct strings, nulls are dropped."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def from_long(df: DataFrame, tid: str | Column, item: str | Column) -> DataFrame:
    """One shuffle by tid, with map-side sets."""
    rows = df.select((F.col(tid) if isinstance(tid, str) else tid).alias("tid"), (F.col(item) if isinstance(item, str) else item).cast("string").alias("item"))
    return rows.groupBy("tid").agg(F.collect_set("item").alias("items"))


def from_arrays(df: DataFrame, tid: str, items: str | Column) -> DataFrame:
    column = F.col(items) if isinstance(items, str) else items
    return df.select(F.col(tid).alias("tid"), F.array_distinct(F.array_compact(column)).alias("items"))


def from_attributes(df: DataFrame, tid: str | Column, columns: dict[str, Column], *keep: str) -> DataFrame:
    """One transaction per row, of ``label=value`` items; a null value gives no item."""
    items = F.array(*(F.concat(F.lit(f"{label}="), value.cast("string")) for label, value in columns.items()))
    return df.select((F.col(tid) if isinstance(tid, str) else tid).alias("tid"), F.array_distinct(F.array_compact(items)).alias("items"), *keep)


def from_text(df: DataFrame, tid: str, text: str | Column, pattern: str = "[a-z]+") -> DataFrame:
    """Distinct tokens of lower-cased text; no shuffle."""
    column = F.col(text) if isinstance(text, str) else text
    return from_arrays(df, tid, F.regexp_extract_all(F.lower(F.coalesce(column, F.lit(""))), F.lit(pattern), 0))


def from_html_text(df: DataFrame, tid: str, html: str) -> DataFrame:
    return from_text(df, tid, F.regexp_replace(html, "<[^>]*>", ""))


def from_html_links(df: DataFrame, tid: str, html: str) -> DataFrame:
    return from_arrays(df, tid, F.regexp_extract_all(F.coalesce(F.col(html), F.lit("")), F.lit('href="/([a-z]+)'), 1))


def from_windows(df: DataFrame, key: str, ts: str, item: Column, window: Column) -> DataFrame:
    """One transaction per key and window (tumbling, sliding or session)."""
    rows = df.select(F.col(key).alias("key"), F.col(ts).alias(ts), item.alias("item"))
    return rows.groupBy("key", window.alias("w")).agg(F.collect_set("item").alias("items")).select("key", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "items")


def to_long(tx: DataFrame) -> DataFrame:
    return tx.select("tid", F.explode("items").alias("item"))


def validate(tx: DataFrame) -> DataFrame:
    """Rejects null tids at run time; null items and empty lists are set right."""
    tid = F.when(F.col("tid").isNull(), F.raise_error(F.lit("a transaction needs a tid"))).otherwise(F.col("tid"))
    return tx.select(tid.cast(tx.schema["tid"].dataType).alias("tid"), F.array_distinct(F.array_compact(F.coalesce("items", F.array().cast("array<string>")))).alias("items"))


def containing(tx: DataFrame, *items: str) -> DataFrame:
    return tx.filter(F.forall(F.array(*(F.lit(i) for i in items)), lambda i: F.array_contains("items", i)))
