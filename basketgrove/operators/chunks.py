"""Content-based chunks: transactions by which of the N most frequent items they hold."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from basketgrove.functions.paths import chunk_bits, chunk_key
from basketgrove.operators.balance import greedy_groups, loads


def with_chunk(paths: DataFrame, n: int) -> DataFrame:
    return paths.withColumn("chunk", chunk_key("path", n))


def chunk_histogram(paths: DataFrame, n: int, keep_empty: bool = True) -> DataFrame:
    """(chunk, bits, n_tx); transactions without a frequent item are in chunk 0."""
    rows = paths if keep_empty else paths.filter(F.size("path") > 0)
    return with_chunk(rows, n).groupBy("chunk").agg(F.sum("weight").alias("n_tx")).select("chunk", chunk_bits("chunk", n).alias("bits"), "n_tx")


def coarser(hist: DataFrame, n: int, to: int) -> DataFrame:
    """The histogram for fewer top items, from that for more; no scan."""
    return hist.withColumn("chunk", F.shiftright("chunk", n - to)).groupBy("chunk").agg(F.sum("n_tx").alias("n_tx")).select("chunk", chunk_bits("chunk", to).alias("bits"), "n_tx")


def choose_top_n(hist: dict[int, int], n: int, groups: int, frequent: int, default: int = 10, slack: float = 1.05) -> int:
    """The smallest N up to ``n`` whose greedy groups stay within ``slack`` of even, else the default, and
    never more than the frequent items. ``hist`` is the histogram at N = n."""
    top = min(n, frequent)
    for k in range(1, top + 1):
        cells = folded(hist, n, k)
        held = loads(greedy_groups(cells, groups, "descending"), cells, groups)
        if max(held) * groups <= slack * sum(held):
            return k
    return max(1, min(default, top))


def refine(paths: DataFrame, n: int, groups: int, rounds: int = 4, hist: dict[int, int] | None = None) -> tuple[DataFrame, dict[str, int]]:
    """Re-key chunks of more than a quarter of a group's even share by the next n items of the list, again
    and again: adds ``cell`` (text), still disjoint by content; also the transactions of each cell. At most
    4 * groups cells are split a round. ``hist`` is the histogram at n, where it is known."""
    out = paths.withColumn("cell", chunk_bits(chunk_key("path", n), n))
    count = lambda df: {r[0]: r[1] for r in df.groupBy("cell").agg(F.sum("weight")).collect()}
    cells = {format(c, f"0{n}b"): k for c, k in hist.items()} if hist is not None else count(out)
    even = sum(cells.values()) // (4 * groups)
    for k in range(1, rounds):
        big = [c for c, size in cells.items() if size > even and c.count("/") == k - 1]
        if not big:
            break
        shifted = F.transform(F.filter("path", lambda r: r > k * n), lambda r: r - k * n)
        out = out.withColumn("cell", F.when(F.col("cell").isin(big), F.concat_ws("/", "cell", chunk_bits(chunk_key(shifted, n), n))).otherwise(F.col("cell")))
        cells = {c: size for c, size in cells.items() if c not in set(big)} | count(out.filter(F.contains("cell", F.lit("/"))))
    return out, cells


def folded(hist: dict[int, int], n: int, to: int) -> dict[int, int]:
    """The histogram at ``to`` top items, from that at n."""
    out: dict[int, int] = {}
    for chunk, size in hist.items():
        out[chunk >> (n - to)] = out.get(chunk >> (n - to), 0) + size
    return out
