"""The engine on streams: windowed transactions, running supports, additive path weights, drift of the top items."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

EVENTS = T.StructType([T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType())])


def events(spark: SparkSession, path: str, files_per_trigger: int = 1, late: str = "1 hour") -> DataFrame:
    """A file stream with a watermark; rows later than it are dropped by the operators downstream."""
    rows = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return rows.withWatermark("ts", late)


def item_of() -> Column:
    return F.concat_ws(":", "event_type", F.get_json_object("props", "$.k"))


def supports(stream: DataFrame, size: str = "1 day", slide: str | None = None) -> DataFrame:
    """(start, item, n) per tumbling or sliding window; final once the watermark has passed."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return stream.groupBy(w.alias("w"), item_of().alias("item")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "item", "n")


def sessions(stream: DataFrame, gap: str = "6 hours") -> DataFrame:
    """One transaction per user session: (user_id, start, items)."""
    rows = stream.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.collect_set(item_of()).alias("items"))
    return rows.select("user_id", F.col("w.start").alias("start"), "items")


def once_each(stream: DataFrame) -> DataFrame:
    """Repeated events within the watermark go."""
    return stream.dropDuplicatesWithinWatermark(["event_id"])


def path_weights(stream: DataFrame, encode: Callable[[DataFrame], DataFrame], path: str, checkpoint: str):
    """Per micro-batch, append the compressed paths of its transactions below ``path``: tree counts are
    additive, so the tree of all batches is that of the summed weights. ``encode`` ranks by a list that is
    frozen for the epoch. A batch that runs again replaces its own part."""

    def write(batch: DataFrame, number: int) -> None:
        encode(batch).groupBy("path").agg(F.sum("weight").alias("weight")).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True)


def merged_weights(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path).groupBy("path").agg(F.sum("weight").alias("weight"))


def global_top_items(stream: DataFrame, n: int, item: Column, path: str, checkpoint: str):
    """Append (batch, top, seen) below ``path`` whenever the set of the n most frequent items changes, which is when
    chunks must be planned anew. The counts are the stream's own state, spread by item over all tasks; only the n
    largest reach the driver. A batch that runs again replaces its own part."""

    def write(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        top = batch.orderBy(F.desc("n"), "item").limit(n).collect()
        now = ",".join(sorted(r["item"] for r in top if r["item"] is not None))
        held = _tops(spark, path, number)
        if now != held:
            seen = batch.agg(F.sum("n")).first()[0] or 0
            spark.createDataFrame([(number, now, int(seen))], "batch long, top string, seen long").coalesce(1).write.mode("overwrite").parquet(f"{path}/batch={number}")

    counts = stream.groupBy(item.alias("item")).agg(F.count("*").alias("n"))
    return counts.writeStream.outputMode("complete").foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True)


def _tops(spark: SparkSession, path: str, before: int) -> str | None:
    """The set that was reported last before a batch."""
    root = spark._jvm.org.apache.hadoop.fs.Path(path)
    if not root.getFileSystem(spark._jsc.hadoopConfiguration()).exists(root):
        return None
    last = spark.read.parquet(path).filter(F.col("batch") < before).orderBy(F.desc("batch")).first()
    return last["top"] if last else None


def top_item_drift(stream: DataFrame, n: int, item: Column | None = None, part: Column | None = None) -> DataFrame:
    """(part, top, seen): emitted when the set of a part's n most frequent items changes. ``part`` deals the stream
    (by default users in 64 parts), and each part's state is one count per item of its own; ``global_top_items``
    looks at all parts together."""
    out = T.StructType([T.StructField("part", T.IntegerType()), T.StructField("top", T.StringType()), T.StructField("seen", T.LongType())])
    held = T.StructType([T.StructField("items", T.ArrayType(T.StringType())), T.StructField("counts", T.ArrayType(T.LongType())), T.StructField("top", T.StringType())])

    def step(key, batches, state: GroupState):
        items, counts, top = state.get if state.exists else ([], [], "")
        total = dict(zip(items, counts))
        for b in batches:
            for item, k in b["item"].value_counts().items():
                total[item] = total.get(item, 0) + int(k)
        now = ",".join(sorted(sorted(total, key=lambda i: (-total[i], i))[:n]))
        state.update((list(total), list(total.values()), now))
        if now != top:
            yield pd.DataFrame({"part": [key[0]], "top": [now], "seen": [sum(total.values())]})

    part = F.pmod(F.xxhash64("user_id"), F.lit(64)) if part is None else part
    rows = stream.select(part.cast("int").alias("part"), (F.col("event_type") if item is None else item).alias("item"))
    return rows.groupBy("part").applyInPandasWithState(step, out, held, "update", GroupStateTimeout.NoTimeout)
