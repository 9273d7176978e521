"""Reading transactions and tables; every reader prunes to the columns asked for."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

LONG = T.StructType([T.StructField("tid", T.LongType()), T.StructField("item", T.StringType())])


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    found = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return found.select(*columns) if columns else found


#: A table of fewer bytes for each task slot is dealt to all slots; a larger one has splits enough.
SLOT_BYTES = 32 << 20


def dealt(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A table whose rows are to be worked on hard. A small one, which a few splits (or one row group) would leave to
    a few tasks, is dealt to all task slots; tables of any size are read in place."""
    found = table(spark, sf_dir, name, *columns)
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/{name}.parquet")
    n_bytes = path.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(path).getLength()
    slots = spark.sparkContext.defaultParallelism
    return found.repartition(slots) if slots > 1 and n_bytes < slots * SLOT_BYTES else found


def basket_lines(spark: SparkSession, path: str) -> DataFrame:
    """(tid, items) of a text file with one transaction per line, items parted by blanks. A tid is only
    unique, so it must not be used to deal transactions to slots."""
    items = F.filter(F.split(F.trim("value"), r"\s+"), lambda x: x != "")
    return spark.read.text(path).select(F.monotonically_increasing_id().alias("tid"), F.array_distinct(items).alias("items"))


def long_form(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    """(tid, item) rows from csv, json, orc or parquet files with a declared schema."""
    reader = spark.read.schema(LONG)
    return reader.option("header", True).csv(path) if kind == "csv" else getattr(reader, kind)(path)


def write_baskets(tx: DataFrame, path: str) -> None:
    tx.select(F.array_join("items", " ").alias("value")).write.mode("overwrite").text(path)


def write_patterns(patterns: DataFrame, path: str) -> None:
    """Parquet by pattern size, so that a reader of one size scans only that."""
    patterns.write.mode("overwrite").partitionBy("k").parquet(path)


def write_routed(paths: DataFrame, path: str) -> None:
    """Routed paths by group: later runs at other supports prune to the groups they need."""
    paths.write.mode("overwrite").partitionBy("grp").parquet(path)


def drain(df: DataFrame) -> None:
    """Compute everything and keep nothing; for timing."""
    df.write.format("noop").mode("overwrite").save()
