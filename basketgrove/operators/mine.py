"""Pattern growth with its outer loop in parallel.

Every frequent item is a unit: the patterns whose least frequent item it is.
Units are dealt to shards by cost; a path goes once to each shard that owns
one of its items, cut after the last such item. A shard is one task's group;
many more shards than slots let Spark's scheduler hand them out as slots come
free. Costly units are dealt by their second item. A unit that is too large for a worker, and with ``engine="native"``
every one, grows level by level in SQL instead, which spills and needs no
worker memory.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import partial
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from basketgrove.functions.paths import pattern_text
from basketgrove.operators.balance import greedy_groups
from basketgrove.operators.encode import compress
from basketgrove.operators.kernel import mine_shard
from basketgrove.sources.staging import discard, staged

GROWN = T.StructType([T.StructField("ranks", T.ArrayType(T.IntegerType())), T.StructField("support", T.LongType())])
#: Items whose shard is looked up in an array; beyond it ranks are dealt in turn.
PLANNED_ITEMS = 10_000
#: Frequent items that may be one broadcast row, and patterns of one output batch.
BROADCAST_ITEMS, BATCH = 1_000_000, 20_000
#: Items of a unit's prefixes (of distinct paths) that a worker may hold, some 500 MB.
UNIT_CELLS = 30_000_000
#: Even shares of a slot that a unit may cost before it is dealt by second item; below that splitting costs more than it saves.
SPLIT = 1.0


def conditional_bases(paths: DataFrame) -> DataFrame:
    """(rank, prefix, weight): what stands before an item, over all items."""
    rows = paths.select("weight", "path", F.posexplode("path").alias("pos", "rank"))
    return rows.select("rank", F.slice("path", F.lit(1), F.col("pos")).alias("prefix"), "weight").groupBy("rank", "prefix").agg(F.sum("weight").alias("weight"))


def conditional_supports(bases: DataFrame, min_count: int) -> DataFrame:
    """(rank, with_rank, support) of pairs that stay frequent: the items of each conditional tree."""
    rows = bases.select("rank", F.explode("prefix").alias("with_rank"), "weight")
    return rows.groupBy("rank", "with_rank").agg(F.sum("weight").alias("support")).filter(F.col("support") >= min_count)


def conditional_tree(bases: DataFrame, rank: int, min_count: int) -> DataFrame:
    """The paths of one item's conditional tree, infrequent items gone, equal paths summed."""
    own = bases.filter(F.col("rank") == rank)
    kept = own.select(F.explode("prefix").alias("r"), "weight").groupBy("r").agg(F.sum("weight").alias("s")).filter(F.col("s") >= min_count).agg(F.collect_set("r").alias("kept"))
    rows = own.crossJoin(F.broadcast(kept)).select(F.filter("prefix", lambda r: F.array_contains("kept", r)).alias("path"), "weight")
    return compress(rows.filter(F.size("path") > 0))


def unit_costs(paths: DataFrame) -> DataFrame:
    """(rank, support, cost, cells): the lengths of an item's prefixes, over all its transactions, and as held."""
    rows = paths.select("weight", F.posexplode("path").alias("pos", "rank"))
    return rows.groupBy("rank").agg(F.sum("weight").alias("support"), F.sum(F.col("pos").cast("long") * F.col("weight")).alias("cost"), F.sum(F.col("pos").cast("long")).alias("cells"))


def plan_shards(cost: dict[int, int], slots: int, factor: int = 8) -> dict[int, int]:
    """Units to shards, biggest first, by the same rule that balances chunks."""
    shards = max(1, min(len(cost), slots * factor))
    return greedy_groups({r: c + 1 for r, c in cost.items()}, shards, "descending")


def emit_shards(paths: DataFrame, plan: dict[int, int] | int, *by: str, skip: frozenset[int] = frozenset()) -> DataFrame:
    """(shard, *by, path, weight): each path once per shard it concerns, cut after that shard's last item. Units
    to ``skip`` and those without a shard concern none."""
    if isinstance(plan, int):
        shard_of = lambda r: F.when(r.isin(sorted(skip)), F.lit(-1)).otherwise(r % F.lit(plan)) if skip else r % F.lit(plan)
    else:
        place = F.array(*(F.lit(plan.get(r, -1)) for r in range(1, max(plan, default=0) + 1)))
        shard_of = lambda r: F.coalesce(F.get(place, r - 1), F.lit(-1))
    return _emitted(paths, shard_of, by)


def _emitted(paths: DataFrame, shard_of: Callable[[Column], Column], by: tuple[str, ...]) -> DataFrame:
    rows = paths.select(*by, "path", "weight", F.transform("path", shard_of).alias("of")).select(*by, "path", "weight", "of", F.explode(F.array_distinct("of")).alias("shard")).filter("shard >= 0")
    last = F.size("of") - F.array_position(F.reverse("of"), F.col("shard")) + 1
    return compress(rows.select("shard", *by, F.slice("path", F.lit(1), last.cast("int")).alias("path"), "weight"), "shard", *by)


def split_units(paths: DataFrame, units: list[int], *by: str) -> DataFrame:
    """(after, *by, path, weight): the conditional bases of some items as paths of their own, so that their patterns
    are units by second item."""
    held = F.array(*(F.lit(r) for r in units))
    rows = paths.select(*by, "path", "weight", F.explode(F.array_intersect("path", held)).alias("after"))
    before = F.slice("path", F.lit(1), (F.array_position("path", F.col("after")) - 1).cast("int"))
    return compress(rows.select("after", *by, before.alias("path"), "weight").filter(F.size("path") > 0), "after", *by)


@dataclass(frozen=True)
class Shards:
    """Where units go: whole ones by ``plan``, those with a second item by a rule, behind the others."""

    plan: dict[int, int] | int
    skip: frozenset[int]
    n_whole: int
    n_split: int

    def of_pair(self, after, r):
        return (after * 31 + r) % self.n_split + self.n_whole

    def owned(self, shard: int, after: int, ranks: np.ndarray) -> np.ndarray:
        if after:
            return self.of_pair(after, ranks) == shard
        mine = ranks % self.plan == shard if isinstance(self.plan, int) else np.isin(ranks, [r for r, s in self.plan.items() if s == shard])
        return mine & ~np.isin(ranks, sorted(self.skip))


def _kernel(sharded: DataFrame, shards: Shards, min_count: int, max_len: int | None, tree: str | None) -> DataFrame:
    """Every shard grown in one worker, as one task that starts when a slot is free; patterns leave in batches as
    they are found. sharded: (shard, after, path, weight), after being 0 where the whole path is meant."""
    kernel_of = mine_shard

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard = key[0].as_py()
        whole = pa.Table.from_batches(batches)
        after_of = whole.column("after").to_numpy()
        for after in np.unique(after_of).tolist():
            table = whole.filter(pa.array(after_of == after)).combine_chunks()
            paths = table.column("path").combine_chunks()
            offsets = np.asarray(paths.offsets).astype(np.int64)
            values = np.asarray(paths.values).astype(np.int64)[offsets[0] : offsets[-1]]
            trees = table.column(tree).to_numpy() if tree else None
            found = kernel_of(values, offsets - offsets[0], table.column("weight").to_numpy(), trees, partial(shards.owned, shard, after), min_count, max_len, (after,) if after else ())
            while part := list(islice(found, BATCH)):
                yield pa.RecordBatch.from_arrays([pa.array([p for p, _ in part], pa.list_(pa.int32())), pa.array([n for _, n in part], pa.int64())], names=GROWN.names)

    n = max(1, shards.n_whole + shards.n_split)
    placed = sharded.repartitionById(n, F.col("shard").cast("int")) if hasattr(sharded, "repartitionById") else sharded.repartition(n, "shard")
    return placed.groupBy("shard").applyInArrow(run, GROWN)


def grow_native(paths: DataFrame, min_count: int, max_len: int | None = None, units: list[int] | None = None) -> DataFrame:
    """(ranks, support) level by level: a pattern's rows are the prefixes before its first item. ``units``: only
    the patterns whose least frequent item is one of these."""
    level = staged(paths.select(F.array().cast("array<int>").alias("ranks"), F.col("path").alias("prefix"), "weight").groupBy("ranks", "prefix").agg(F.sum("weight").alias("weight")))
    out = None
    size = 0
    while max_len is None or size < max_len:
        rows = level.select("ranks", "prefix", "weight", F.posexplode("prefix").alias("pos", "r"))
        if units is not None and not size:
            rows = rows.filter(F.col("r").isin(units))
        found = staged(rows.groupBy("ranks", "r").agg(F.sum("weight").alias("support")).filter(F.col("support") >= min_count))
        if found.isEmpty():
            break
        size += 1
        grown = found.select(F.concat(F.array("r"), "ranks").alias("ranks"), "support")
        out = grown if out is None else out.unionByName(grown)
        below = rows.filter("pos > 0").join(found.select("ranks", "r"), ["ranks", "r"], "left_semi")
        before, level = level, staged(below.select(F.concat(F.array("r"), "ranks").alias("ranks"), F.slice("prefix", F.lit(1), F.col("pos")).alias("prefix"), "weight").groupBy("ranks", "prefix").agg(F.sum("weight").alias("weight")))
        discard(before)
    return out if out is not None else paths.sparkSession.createDataFrame([], GROWN)


def decode(grown: DataFrame, flist: DataFrame, n_frequent: int | None = None) -> DataFrame:
    """(pattern, k, support) with items ascending. The frequent items join as one broadcast row; more than
    BROADCAST_ITEMS of them join rank by rank."""
    n = flist.count() if n_frequent is None else n_frequent
    if n <= BROADCAST_ITEMS:
        names = flist.agg(F.sort_array(F.collect_list(F.struct("rank", "item"))).alias("names"))
        items = F.transform("ranks", lambda r: F.get("names", r - 1)["item"])
        return grown.crossJoin(F.broadcast(names)).select(pattern_text(items).alias("pattern"), F.size("ranks").cast("int").alias("k"), "support")
    rows = staged(grown.withColumn("id", F.monotonically_increasing_id())).select("id", "support", F.explode("ranks").alias("rank"))
    named = rows.join(flist.select("rank", "item").hint("shuffle_hash"), "rank").groupBy("id").agg(F.collect_list("item").alias("items"), F.first("support").alias("support"))
    return named.select(pattern_text("items").alias("pattern"), F.size("items").cast("int").alias("k"), "support")


def mine_patterns(paths: DataFrame, flist: DataFrame, min_count: int, engine: str = "kernel", slots: int | None = None, max_len: int | None = None, tree: str | None = None, unit_cells: int = UNIT_CELLS, split: float = SPLIT) -> DataFrame:
    """All frequent patterns (pattern, k, support) of encoded paths. ``tree`` names a column of private trees,
    whose paths are not merged with each other's. A unit that costs more than ``split`` even shares of a slot
    is dealt by second item. One with more than ``unit_cells`` prefix items is too large for one worker and grows
    level by level in SQL instead."""
    rows = paths.filter(F.size("path") > 0)
    if engine == "native":
        return decode(grow_native(rows, min_count, max_len), flist)
    slots = paths.sparkSession.sparkContext.defaultParallelism if slots is None else slots
    units = unit_costs(rows).limit(PLANNED_ITEMS + 1).collect()
    planned = len(units) <= PLANNED_ITEMS
    large = {r["rank"] for r in units if r["cells"] > unit_cells} if planned else {r["rank"] for r in unit_costs(rows).filter(F.col("cells") > unit_cells).collect()}
    share = sum(r["cost"] for r in units) / max(slots, 1)
    costly = {r["rank"]: r["support"] for r in units if r["rank"] not in large and r["cost"] > split * share and r["support"] >= min_count} if planned and slots > 1 and (max_len is None or max_len > 1) else {}
    cost = {r["rank"]: r["cost"] for r in units if r["rank"] not in large and r["rank"] not in costly}
    plan: dict[int, int] | int = plan_shards(cost, slots) if planned else max(1, slots * 8)
    n_whole = plan if isinstance(plan, int) else max(plan.values(), default=-1) + 1
    shards = Shards(plan, frozenset(large | set(costly)), n_whole, slots * 8 if costly else 0)
    by = (tree,) if tree else ()
    after = lambda c: ["shard", c.cast("int").alias("after"), *by, "path", "weight"]
    sharded = emit_shards(rows, plan, *by, skip=shards.skip).select(*after(F.lit(0)))
    if costly:
        pairs = split_units(rows, sorted(costly), *by)
        sharded = sharded.unionByName(_emitted(pairs, lambda r: shards.of_pair(F.col("after"), r), ("after", *by)).select(*after(F.col("after"))))
    if not n_whole and not costly:
        sharded = sharded.limit(0)
    grown = _kernel(sharded, shards, min_count, max_len, tree)
    if costly:
        grown = grown.unionByName(paths.sparkSession.createDataFrame([([r], n) for r, n in costly.items()], GROWN))
    if large:
        grown = grown.unionByName(grow_native(rows, min_count, max_len, sorted(large)))
    return decode(grown, flist)
