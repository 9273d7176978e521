"""The whole method: two scans, one logical tree in disjoint parts, balanced groups, parallel mining."""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from basketgrove.operators import balance, chunks, encode, flist, mine, tree
from basketgrove.sources.staging import discard, staged

#: Top items that the histogram for the choice of N looks at.
LOOK_AT = 12


@dataclass
class Encoded:
    """Scan 1's list and scan 2's paths, with the counts that the plan needs on the driver."""

    n: int
    min_count: int
    n_frequent: int
    flist: DataFrame
    paths: DataFrame


def encode_all(tx: DataFrame, support: int | str | Fraction, keep: tuple[str, ...] = (), stage: bool = False, merge: bool = False) -> Encoded:
    """Scan 1 with the threshold, and scan 2 (lazily, or staged): each reads the transactions once. ``merge``
    counts equal paths (path, weight, *keep) before they are staged."""
    counts = staged(flist.item_counts(tx))  # what follows reads these, not the source again
    n = int((counts.filter("item is null").first() or (None, 0))[1])
    min_count = flist.resolve_min_support(support, n)
    supports = counts.filter("item is not null")
    n_frequent = supports.filter(F.col("support") >= min_count).count()
    frequent = staged(flist.frequent_list(supports, min_count, n_frequent))
    discard(counts)
    paths = encode.encode_paths(tx, frequent, n_frequent, keep)
    if merge:
        paths = encode.compress(paths, *keep)
    return Encoded(n, min_count, n_frequent, frequent, staged(paths) if stage else paths)


def route(paths: DataFrame, plan: dict, n: int, groups: int, key: str = "chunk") -> DataFrame:
    """Paths with chunk (or another ``key`` that they have) and grp, each group in its own partition: group g is
    partition g."""
    rows = chunks.with_chunk(paths, n) if key == "chunk" else paths
    marked = rows.join(F.broadcast(balance.plan_frame(paths, plan, key)), key)
    if hasattr(marked, "repartitionById"):
        return marked.repartitionById(groups, F.col("grp"))
    return marked.repartitionByRange(groups, "grp")


def histogram(paths: DataFrame, n: int) -> dict[int, int]:
    """At most 2^n rows on the driver."""
    if n > 20:
        raise ValueError("plan at most 2^20 chunks on the driver")
    return {r[0]: r[1] for r in chunks.chunk_histogram(paths, n).select("chunk", "n_tx").collect()}


@dataclass
class Partitioned:
    """The tree's parts: paths routed to balanced groups by the cells that they belong to."""

    encoded: Encoded
    n: int
    plan: dict[str, int]
    loads: list[int]
    routed: DataFrame


def partition(tx: DataFrame, support: int | str | Fraction, groups: int, n: int | None = None, order: str = "descending") -> Partitioned:
    """Two scans, then all from the staged paths: the histogram, the choice of N, cells (chunks, of which those
    beyond a quarter of a group's even share are split by the next items), the greedy groups, and the routing."""
    e = encode_all(tx, support, stage=True, merge=True)
    top = max(1, n or min(LOOK_AT, e.n_frequent))
    hist = histogram(e.paths, top)
    n = n or chunks.choose_top_n(hist, top, groups, max(1, e.n_frequent))
    celled, cells = chunks.refine(e.paths, n, groups, hist=chunks.folded(hist, top, n))
    plan = balance.greedy_groups(cells, groups, order)
    return Partitioned(e, n, plan, balance.loads(plan, cells, groups), staged(route(celled, plan, n, groups, "cell")))


def build_partitioned(p: Partitioned, engine: str = "native") -> DataFrame:
    """All nodes (prefix, rank, depth, cnt) of the one tree. Below the items that its cell looks at, a node lies in
    one cell and so in one group, and needs no lock and no merge; the few above are summed over the cells.
    ``engine``: native makes every prefix of every path in SQL; streamed sorts each group once and passes over it,
    which suits long paths."""
    if engine == "streamed":
        groups = max(p.plan.values(), default=0) + 1
        placed = p.routed.repartitionById(groups, F.col("grp")) if hasattr(p.routed, "repartitionById") else p.routed.repartition("grp")
        nodes = tree.build_streamed(placed, "cell")
    else:
        nodes = tree.build_tree(p.routed, "grp", "cell")
    looked_at = (F.length("cell") - F.length(F.translate("cell", "/", "")) + 1) * p.n
    below = nodes.filter(F.col("rank") > looked_at).select("prefix", "rank", "depth", "cnt")
    above = nodes.filter(F.col("rank") <= looked_at).groupBy("prefix").agg(F.first("rank").alias("rank"), F.first("depth").alias("depth"), F.sum("cnt").alias("cnt"))
    return below.unionByName(above)


def mine_partitioned(p: Partitioned, engine: str = "kernel", slots: int | None = None, max_len: int | None = None) -> DataFrame:
    """All frequent patterns, mined from the routed paths."""
    return mine.mine_patterns(p.routed.select("path", "weight"), p.encoded.flist, p.encoded.min_count, engine, slots, max_len)


def build(paths: DataFrame, n: int, groups: int, order: str = "descending") -> tuple[DataFrame, dict[int, int]]:
    """The nodes (grp, chunk, prefix, rank, depth, cnt) below the top n items, built group by group without
    locks or merges: paths are routed once and every chunk's nodes come from one partition."""
    cells = histogram(paths, n)
    plan = balance.greedy_groups(cells, groups, order)
    routed = route(encode.compress(paths), plan, n, groups)
    rows = routed.filter(F.size("path") > 0)
    return tree.build_tree(rows, "grp", "chunk").filter(F.col("rank") > n), plan


def mine_all(tx: DataFrame, support: int | str | Fraction, engine: str = "kernel", slots: int | None = None, max_len: int | None = None) -> DataFrame:
    """All frequent patterns of transactions: (pattern, k, support)."""
    e = encode_all(tx, support, stage=True, merge=True)
    return mine.mine_patterns(e.paths, e.flist, e.min_count, engine, slots, max_len)
