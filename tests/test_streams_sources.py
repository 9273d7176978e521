import os
import shutil

import pytest
from pyspark.sql import functions as F

from basketgrove.plans.single_tree import encode_all, mine_all
from basketgrove.sources import tables
from basketgrove.streaming import streams

D = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def feed(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("feed"))
    rows = spark.read.parquet(f"{D}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    rows.repartitionByRange(3, "ts").sortWithinPartitions("ts").write.mode("overwrite").parquet(path)
    return path


def drained(stream, spark, name, tmp_path, mode="append"):
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return spark.table(name)


def test_window_supports_equal_batch(spark, feed, tmp_path):
    got = drained(streams.supports(streams.events(spark, feed, 10, "60 days")), spark, "s1", tmp_path, "append")
    want = streams.supports(spark.read.schema(streams.EVENTS).parquet(feed))
    complete = drained(streams.supports(spark.readStream.schema(streams.EVENTS).parquet(feed)), spark, "s2", tmp_path, "complete")
    assert got.count() == 0  # no window is final before its watermark
    assert complete.exceptAll(want).count() == 0 and want.exceptAll(complete).count() == 0


def test_repeated_events_go(spark, feed, tmp_path):
    twice = streams.events(spark, feed, 10, "60 days").withColumn("n", F.explode(F.array(F.lit(1), F.lit(2))))
    assert drained(streams.once_each(twice), spark, "s3", tmp_path).count() == spark.read.parquet(feed).count()


def test_path_weights_add_up(spark, feed, tmp_path):
    batch = spark.read.schema(streams.EVENTS).parquet(feed)
    make = lambda df: df.select(F.col("event_id").alias("tid"), F.array(streams.item_of()).alias("items"))
    e = encode_all(make(batch), 3)
    from basketgrove.operators.encode import compress, encode_paths

    coder = lambda df: encode_paths(make(df), e.flist, e.n_frequent)
    streams.path_weights(streams.events(spark, feed), coder, str(tmp_path / "w"), str(tmp_path / "c")).start().awaitTermination(120)
    got = streams.merged_weights(spark, str(tmp_path / "w")).select("path", "weight")
    want = compress(e.paths).select("path", "weight")
    assert got.exceptAll(want).count() == 0 and want.exceptAll(got).count() == 0


def test_top_items_drift_is_reported(spark, feed, tmp_path):
    got = drained(streams.top_item_drift(streams.events(spark, feed, 10), 2, part=F.lit(0)), spark, "s4", tmp_path, "update").collect()
    counts = {r[0]: r[1] for r in spark.read.parquet(feed).groupBy("event_type").count().collect()}
    want = ",".join(sorted(sorted(counts, key=lambda i: (-counts[i], i))[:2]))
    assert got and got[-1]["top"] == want


def test_parts_drift_apart(spark, feed, tmp_path):
    got = drained(streams.top_item_drift(streams.events(spark, feed, 10), 2), spark, "s5", tmp_path, "update").collect()
    rows = spark.read.parquet(feed).select(F.pmod(F.xxhash64("user_id"), F.lit(64)).cast("int").alias("part"), "event_type")
    counts = {}
    for r in rows.groupBy("part", "event_type").count().collect():
        counts.setdefault(r["part"], {})[r["event_type"]] = r["count"]
    last = {}
    for r in sorted(got, key=lambda r: r["seen"]):
        last[r["part"]] = r["top"]
    assert last == {p: ",".join(sorted(sorted(c, key=lambda i: (-c[i], i))[:2])) for p, c in counts.items()} and len(last) > 10


def test_global_top_items_by_batch(spark, feed, tmp_path):
    path = str(tmp_path / "tops")
    for _ in range(2):  # a restart reports nothing twice
        streams.global_top_items(streams.events(spark, feed, 1), 2, F.col("event_type"), path, str(tmp_path / "c")).start().awaitTermination(120)
    got = spark.read.parquet(path).orderBy("batch").collect()
    counts = {r[0]: r[1] for r in spark.read.parquet(feed).groupBy("event_type").count().collect()}
    assert got[-1]["top"] == ",".join(sorted(sorted(counts, key=lambda i: (-counts[i], i))[:2]))
    assert all(a["top"] != b["top"] for a, b in zip(got, got[1:]))


@pytest.fixture()
def constructed(spark, tmp_path):
    """Files that arrive one after the other: the third holds a row within the watermark, the fourth one later than it."""
    files = [[(1, "2024-01-01 00:10"), (2, "2024-01-01 00:50")], [(3, "2024-01-01 06:00"), (4, "2024-01-01 06:20")], [(6, "2024-01-01 05:40")], [(5, "2024-01-01 00:20"), (7, "2024-01-01 12:00")], [(8, "2024-01-02 00:00")]]
    path = tmp_path / "late"
    for k, rows in enumerate(files):
        made = spark.createDataFrame([(i, ts, i % 2, "click", 0.0, '{"k": 1}') for i, ts in rows], "event_id long, ts string, user_id long, event_type string, value double, props string")
        made.withColumn("ts", F.to_timestamp("ts")).coalesce(1).write.parquet(f"{path}/{k}")
        for f in (path / str(k)).glob("*.parquet"):
            f.rename(path / f"{k}.parquet")
        os.utime(path / f"{k}.parquet", (1_700_000_000 + k * 100,) * 2)
        shutil.rmtree(path / str(k))
    return str(path)


def test_rows_later_than_the_watermark_are_dropped(spark, constructed, tmp_path):
    got = drained(streams.supports(streams.events(spark, constructed, 1), "1 hour"), spark, "s6", tmp_path).collect()
    assert {(r["start"].strftime("%d %H"), r["n"]) for r in got} == {("01 00", 2), ("01 05", 1), ("01 06", 2), ("01 12", 1)}


def test_sliding_windows_count_a_row_in_each(spark, constructed, tmp_path):
    got = drained(streams.supports(streams.events(spark, constructed, 1), "2 hours", "1 hour"), spark, "s7", tmp_path).collect()
    found = {(r["start"].strftime("%d %H"), r["n"]) for r in got}
    assert {("01 04", 1), ("01 05", 3), ("01 06", 2), ("01 11", 1), ("01 12", 1), ("01 00", 2)} <= found


def test_sessions_close_after_the_gap(spark, constructed, tmp_path):
    got = drained(streams.sessions(streams.events(spark, constructed, 1), "1 hour"), spark, "s8", tmp_path).collect()
    assert {(r["user_id"], r["start"].strftime("%d %H:%M"), tuple(r["items"])) for r in got} == {(1, "01 00:10", ("click:1",)), (0, "01 00:50", ("click:1",)), (1, "01 06:00", ("click:1",)), (0, "01 05:40", ("click:1",)), (1, "01 12:00", ("click:1",))}


def test_basket_lines_and_long_forms_round_trip(spark, tmp_path):
    tx = spark.createDataFrame([(1, ["a", "b"]), (2, ["c"]), (3, ["a", "b", "d"])], "tid long, items array<string>")
    tables.write_baskets(tx, str(tmp_path / "b"))
    back = tables.basket_lines(spark, str(tmp_path / "b"))
    assert sorted(sorted(r["items"]) for r in back.collect()) == [["a", "b"], ["a", "b", "d"], ["c"]]
    rows = tx.select("tid", F.explode("items").alias("item"))
    for kind in ("csv", "json", "orc", "parquet"):
        writer = rows.write.option("header", True) if kind == "csv" else rows.write
        getattr(writer, kind)(str(tmp_path / kind))
        again = tables.long_form(spark, str(tmp_path / kind), kind)
        assert again.exceptAll(rows).count() == 0 and again.count() == rows.count()


def test_pattern_sink_prunes_by_size(spark, tmp_path):
    found = mine_all(spark.createDataFrame([(1, ["a", "b"]), (2, ["a", "b"])], "tid long, items array<string>"), 2)
    tables.write_patterns(found, str(tmp_path / "p"))
    read = spark.read.parquet(str(tmp_path / "p")).filter("k = 2")
    assert read.count() == 1 and "PartitionFilters: [isnotnull(k" in read._jdf.queryExecution().executedPlan().toString()
