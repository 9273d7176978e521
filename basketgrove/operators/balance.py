"""Packing chunks into groups of about equal numbers of transactions."""

from __future__ import annotations

import heapq

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Chunks that may be planned on the driver; a histogram at N = 12 has 4,096.
MAX_CELLS = 1_000_000
#: Subset sums times chunks that the optimal split may hold.
MAX_SUMS = 50_000_000


def groups_for_threads(threads: int, dedicated_producer: bool = True) -> int:
    """One group per consumer."""
    return max(1, threads - 1 if dedicated_producer else threads)


def ordered(cells: dict, order: str) -> list:
    """``listed``: chunk numbers from all ones down. ``descending``: biggest first, ties as listed."""
    listed = sorted(cells, reverse=True)
    return listed if order == "listed" else sorted(listed, key=lambda c: -cells[c])


def greedy_groups(cells: dict, groups: int, order: str = "listed") -> dict:
    """Each chunk in turn to the least loaded group, the lowest number on ties; a heap makes it
    O(M log G)."""
    if len(cells) > MAX_CELLS:
        raise ValueError("too many chunks for one plan")
    if order == "optimal":
        if groups != 2:
            raise ValueError("the optimal split is one in two groups")
        return optimal_two_way(cells)
    heap = [(0, g) for g in range(groups)]
    plan = {}
    for c in ordered(cells, order):
        load, g = heap[0]
        plan[c] = g
        heapq.heapreplace(heap, (load + cells[c], g))
    return plan


def loads(plan: dict, cells: dict, groups: int) -> list[int]:
    out = [0] * groups
    for c, g in plan.items():
        out[g] += cells[c]
    return out


def optimal_two_way(cells: dict) -> dict:
    """The most even split in two, by subset sums; only for totals that a driver can hold."""
    sums = min(sum(cells.values()) + 1, 1 << min(len(cells), 62))  # few chunks have few sums, however large
    if sums * max(len(cells), 1) > MAX_SUMS:
        raise ValueError("too many transactions for an optimal split on the driver")
    best: dict[int, tuple] = {0: ()}
    for c in ordered(cells, "listed"):
        best |= {s + cells[c]: (*held, c) for s, held in best.items() if s + cells[c] not in best}
    total = sum(cells.values())
    chosen = set(best[min(best, key=lambda s: (abs(total - 2 * s), s))])
    return {c: 0 if c in chosen else 1 for c in cells}


def squared_deviation(held: list[int]) -> tuple[int, int]:
    """The balance objective as an exact fraction: G * sum of squares - square of sum, over G."""
    return len(held) * sum(c * c for c in held) - sum(held) ** 2, len(held)


def naive_groups(cells: dict, groups: int, kind: str) -> dict:
    """Contrasts: ``round_robin`` by listed place, ``modulo`` of the chunk number."""
    if kind == "round_robin":
        return {c: k % groups for k, c in enumerate(ordered(cells, "listed"))}
    return {c: c % groups for c in cells}


def plan_frame(df: DataFrame, plan: dict, key: str = "chunk") -> DataFrame:
    """(chunk, grp), or the cells by name, of at most MAX_CELLS rows."""
    return df.sparkSession.createDataFrame([(c, int(g)) for c, g in plan.items()], f"{key} {'long' if key == 'chunk' else 'string'}, grp int")


def greedy_native(hist: DataFrame, groups: int, order: str = "listed") -> DataFrame:
    """(chunk, bits, n_tx, grp): the same greedy rule as one fold over the histogram in a single row; a histogram
    of more than MAX_CELLS chunks raises an error."""
    first = (F.lit(0) - F.col("chunk")) if order == "listed" else (F.lit(0) - F.col("n_tx"))
    cells = hist.agg(F.sort_array(F.collect_list(F.struct(first.alias("a"), (-F.col("chunk")).alias("b"), "chunk", "bits", "n_tx"))).alias("cells"))
    cells = cells.select(F.when(F.size("cells") <= MAX_CELLS, F.col("cells")).otherwise(F.raise_error(F.lit("too many chunks for one plan"))).alias("cells"))
    start = F.struct(F.array_repeat(F.lit(0).cast("long"), groups).alias("held"), F.array().cast("array<int>").alias("grps"))

    def step(s: Column, c: Column) -> Column:
        g = F.array_position(s["held"], F.array_min(s["held"])).cast("int")
        held = F.transform(s["held"], lambda v, i: F.when(i == g - 1, v + c["n_tx"]).otherwise(v))
        return F.struct(held.alias("held"), F.concat(s["grps"], F.array(g - 1)).alias("grps"))

    folded = cells.select("cells", F.aggregate("cells", start, step).alias("s"))
    rows = folded.select(F.explode(F.arrays_zip(F.col("cells"), F.col("s.grps").alias("grps"))).alias("x"))
    return rows.select("x.cells.chunk", "x.cells.bits", "x.cells.n_tx", F.col("x.grps").alias("grp"))


def load_balance(grouped: DataFrame, groups: int) -> DataFrame:
    """From (grp, n_tx) rows: (grp, n_tx) of every group, idle ones too."""
    every = grouped.sparkSession.range(groups).select(F.col("id").cast("int").alias("grp"))
    held = grouped.groupBy("grp").agg(F.sum("n_tx").alias("n_tx"))
    return every.join(F.broadcast(held), "grp", "left").select("grp", F.coalesce("n_tx", F.lit(0)).cast("long").alias("n_tx"))


def objective(held: DataFrame) -> DataFrame:
    """f of (grp, n_tx) loads: f_times_groups exactly (38 digits), f and max over mean rounded to 6."""
    n, s, q = F.count("*"), F.sum("n_tx"), F.sum(F.col("n_tx").cast("decimal(19,0)") * F.col("n_tx").cast("decimal(19,0)"))
    exact = (n * q - s.cast("decimal(19,0)") * s.cast("decimal(19,0)")).cast("decimal(38,0)")
    return held.agg(exact.alias("f_times_groups"), F.round(exact.cast("double") / n, 6).alias("f"), F.round(F.max("n_tx") * n / s, 6).alias("max_over_mean"))
