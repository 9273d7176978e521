"""The prefix tree as a relation: a node is a distinct prefix of ranks."""

from __future__ import annotations

from math import lcm

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from basketgrove.functions.paths import chunk_key, common_prefix, prefixes
from basketgrove.operators.encode import compress
from basketgrove.sources.staging import discard, staged


def build_tree(paths: DataFrame, *by: str) -> DataFrame:
    """(*by, prefix, rank, depth, cnt): equal paths are counted first, then every prefix gets its weight."""
    rows = compress(paths.filter(F.size("path") > 0), *by)
    nodes = rows.select(*by, F.explode(prefixes("path")).alias("prefix"), "weight").groupBy(*by, "prefix").agg(F.sum("weight").alias("cnt"))
    return nodes.select(*by, "prefix", F.element_at("prefix", -1).alias("rank"), F.size("prefix").alias("depth"), "cnt")


_NODE = "{by}prefix array<int>, rank int, depth int, cnt long"


def build_streamed(paths: DataFrame, *by: str) -> DataFrame:
    """(*by, prefix, rank, depth, cnt) from paths that are already in the partition of their ``by``: each partition is
    sorted, and one pass over it holds the current path only. A node leaves when the next path parts from it, so
    paths of any length cost their own length, not its square, and only paths are shuffled. A node that lies in
    several partitions leaves each of them with its part of the count."""
    schema = paths.select(*by).schema.fields

    def run(batches):
        last_key: tuple = ()
        path: list[int] = []  # the current path, and the count of each of its nodes so far
        counts: list[int] = []
        out: list[tuple] = []

        def close(depth: int) -> None:
            while len(path) > depth:
                out.append((*last_key, path[:], path[-1], len(path), counts.pop()))
                path.pop()

        def batch() -> pa.RecordBatch:
            columns = list(zip(*out)) if out else [()] * (len(by) + 4)
            kinds = [*(to_arrow_type(f.dataType) for f in schema), pa.list_(pa.int32()), pa.int32(), pa.int32(), pa.int64()]
            made = pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds)], names=[*by, "prefix", "rank", "depth", "cnt"])
            out.clear()
            return made

        for b in batches:
            keys = list(zip(*(b.column(c).to_pylist() for c in by))) if by else [()] * b.num_rows
            for key, new, weight in zip(keys, b.column("path").to_pylist(), b.column("weight").to_pylist()):
                same = 0
                if key == last_key:
                    top = min(len(path), len(new))
                    while same < top and path[same] == new[same]:
                        same += 1
                close(same)
                last_key = key
                for k in range(same):
                    counts[k] += weight
                path += new[same:]
                counts += [weight] * (len(new) - same)
                if len(out) >= 20_000:
                    yield batch()
        close(0)
        yield batch()

    kept = "".join(f"{f.name} {f.dataType.simpleString()}, " for f in schema)
    rows = paths.filter(F.size("path") > 0).select(*by, "path", "weight").sortWithinPartitions(*by, "path")
    return rows.mapInArrow(run, _NODE.format(by=kept))


_SEAM = "part int, own long, first array<int>, last array<int>"


def _shared_items(values: np.ndarray, begin: np.ndarray, size: np.ndarray, a: np.ndarray, b: np.ndarray) -> int:
    """Items that paths ``a`` share with paths ``b`` from the start, over all pairs."""
    shared, k = 0, 0
    while len(a):
        alive = (size[a] > k) & (size[b] > k)
        a, b = a[alive], b[alive]
        alive = values[begin[a] + k] == values[begin[b] + k]
        a, b = a[alive], b[alive]
        shared, k = shared + len(a), k + 1
    return shared


def _new_items(values: np.ndarray, offsets: np.ndarray) -> int:
    """Items of sorted paths that the path before does not share, from the second path on."""
    size = np.diff(offsets)
    after = np.arange(1, len(size))
    return int(size[1:].sum()) - _shared_items(values, offsets[:-1], size, after, after - 1)


def node_count(paths: DataFrame) -> DataFrame:
    """The number of nodes without making them: in path order a path adds what it doesn't share with its predecessor.
    Distinct paths are dealt in ranges, so parts are even however the chunks are; each part counts its own, and the
    seams between parts, of which there is one for each, are settled by their first and last paths."""
    rows = staged(paths.filter(F.size("path") > 0).select("path").distinct())

    def run(batches):
        own, first, last = 0, None, None
        for b in batches:
            column = b.column("path")
            offsets, values = np.asarray(column.offsets).astype(np.int64), np.asarray(column.values)
            if not len(column):
                continue
            head = column[0].as_py()
            if last is None:
                first = head
            else:  # the seam between two batches
                same = next((k for k, (x, y) in enumerate(zip(last, head)) if x != y), min(len(last), len(head)))
                own += len(head) - same
            own += _new_items(values, offsets)
            last = column[-1].as_py()
        if last is not None:
            yield pa.RecordBatch.from_arrays([pa.array([TaskContext.get().partitionId()], pa.int32()), pa.array([own], pa.int64()), pa.array([first], pa.list_(pa.int32())), pa.array([last], pa.list_(pa.int32()))], names=["part", "own", "first", "last"])

    parts = rows.repartitionByRange("path").sortWithinPartitions("path").mapInArrow(run, _SEAM)
    seams = parts.withColumn("before", F.lag("last").over(Window.orderBy("part")))
    return seams.agg(F.coalesce(F.sum(F.col("own") + F.size("first") - common_prefix(F.col("first"), F.col("before"))), F.lit(0)).cast("long").alias("n_nodes"))


_TREE_SEAM = "p int, tree long, part int, own long, first array<int>, last array<int>"


def node_counts(paths: DataFrame, slots: list[int], slot: Column) -> DataFrame:
    """(p, n_nodes): the nodes of the single tree as p = 0, and for each p of ``slots`` those of all private trees, of
    transactions with the same ``slot`` modulo p. No node is made: paths are counted once with their slot modulo the
    least common multiple, dealt in even ranges and sorted once, and each p's trees are read from that order by
    residue. A tree has one seam per part that holds it. A null slot has a tree of its own."""
    dealt_by = F.coalesce(F.pmod(slot, F.lit(lcm(*slots))).cast("long"), F.lit(-1).cast("long"))
    rows = staged(paths.select("path", dealt_by.alias("slot")).distinct())  # a filter here would encode each path twice

    def run(batches):
        own: dict[tuple[int, int], int] = {}
        first: dict[tuple[int, int], list[int]] = {}
        last: dict[tuple[int, int], list[int]] = {}
        for b in batches:
            if not b.num_rows:
                continue
            column, slot_of = b.column("path"), np.asarray(b.column("slot"))
            offsets, values = np.asarray(column.offsets).astype(np.int64), np.asarray(column.values)
            begin, size = offsets[:-1], np.diff(offsets)
            for p in (0, *slots):
                trees = np.where(slot_of < 0, -1, slot_of % p) if p else np.zeros(len(slot_of), np.int64)
                order = np.argsort(trees, kind="stable")
                trees = trees[order]
                starts = np.flatnonzero(np.r_[True, trees[1:] != trees[:-1]])
                for lo, hi in zip(starts, [*starts[1:], len(trees)]):
                    key, rows_of = (p, int(trees[lo])), order[lo:hi]
                    head = column[int(rows_of[0])].as_py()
                    if key not in last:
                        own[key], first[key] = 0, head
                    else:  # the seam between two batches
                        before = last[key]
                        own[key] += len(head) - next((k for k, (x, y) in enumerate(zip(before, head)) if x != y), min(len(before), len(head)))
                    own[key] += int(size[rows_of[1:]].sum()) - _shared_items(values, begin, size, rows_of[1:], rows_of[:-1])
                    last[key] = column[int(rows_of[-1])].as_py()
        if own:
            part = TaskContext.get().partitionId()
            columns = zip(*((p, tree, part, own[p, tree], first[p, tree], last[p, tree]) for p, tree in own))
            kinds = (pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.list_(pa.int32()), pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds)], names=["p", "tree", "part", "own", "first", "last"])

    parts = staged(rows.filter(F.size("path") > 0).repartitionByRange("path", "slot").sortWithinPartitions("path", "slot").mapInArrow(run, _TREE_SEAM))
    discard(rows)
    seams = parts.withColumn("before", F.lag("last").over(Window.partitionBy("p", "tree").orderBy("part")))
    found = seams.groupBy("p").agg(F.sum(F.col("own") + F.size("first") - common_prefix(F.col("first"), F.col("before"))).alias("n_nodes"))
    every = paths.sparkSession.range(1).select(F.explode(F.array(*(F.lit(p).cast("int") for p in (0, *slots)))).alias("p"))
    return every.join(F.broadcast(found), "p", "left").select("p", F.coalesce("n_nodes", F.lit(0)).cast("long").alias("n_nodes"))


def upper_nodes(hist: DataFrame, n: int) -> DataFrame:
    """(prefix, cnt) of the nodes of the top n items, from the chunk histogram alone."""
    ranks = F.filter(F.sequence(F.lit(1), F.lit(n)), lambda r: F.col("chunk").bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), F.lit(n) - r)) != 0)
    rows = hist.select(ranks.cast("array<int>").alias("path"), F.col("n_tx").alias("weight"))
    return build_tree(rows).select("prefix", "cnt")


def item_chains(nodes: DataFrame) -> DataFrame:
    """Per item the nodes that carry it and their count, which is the item's support."""
    return nodes.groupBy("rank").agg(F.count("*").alias("n_nodes"), F.sum("cnt").alias("support"))


def disjointness(paths: DataFrame, n: int) -> DataFrame:
    """(n_nodes, n_shared) below the top n items: a node in two chunks would need a lock."""
    rows = paths.filter(F.size("path") > 0).select("path", chunk_key("path", n).alias("chunk")).distinct()
    nodes = rows.select("chunk", F.explode(prefixes("path")).alias("prefix")).filter(F.element_at("prefix", -1) > n)
    each = nodes.groupBy("prefix").agg(F.count_distinct("chunk").alias("chunks"))
    return each.agg(F.count("*").alias("n_nodes"), F.count_if(F.col("chunks") > 1).alias("n_shared"))
