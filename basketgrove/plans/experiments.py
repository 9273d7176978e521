"""The experiments: build, mining and total times of the single partitioned and the private trees by task slots, their
speed-ups and advantage, and ablations. Every figure is of one session with as many local slots as stated."""

from __future__ import annotations

import time
from fractions import Fraction
from statistics import median

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketgrove.operators import baselines, encode, metrics, mine, tree
from basketgrove.plans.single_tree import build_partitioned, encode_all, mine_partitioned, partition
from basketgrove.plans.workloads import WORKLOADS
from basketgrove.sources.staging import discard, staged
from basketgrove.sources.tables import drain


#: Shares low enough that mining is work at sf 0.1; the other workloads take their own.
SUPPORTS = {"basket_brand": Fraction(1, 50_000), "line_attrs": Fraction(1, 2000), "docs_big": Fraction(1, 5), "user_day": Fraction(1, 20_000)}


def _timed(f) -> tuple[float, DataFrame]:
    start = time.perf_counter()
    out = f()
    return time.perf_counter() - start, out


def run(spark: SparkSession, sf: str, name: str, slots: int, kind: str, repeat: int = 3) -> dict:
    """One cell of the tables: ``kind`` is single (one tree in disjoint parts) or multi (one tree for each slot).
    Building covers both scans of the source and ends with the nodes counted; mining starts from the built parts."""
    w, support = WORKLOADS[name], SUPPORTS.get(name, WORKLOADS[name].support)
    builds, mines, nodes, skew, moved = [], [], 0, 1.0, {}
    for _ in range(repeat):
        before = metrics.last_stage(spark)
        start = time.perf_counter()
        if kind == "single":
            p = partition(w.make(spark, sf), support, slots)
            nodes = build_partitioned(p).count()
            held, e = p.routed, p.encoded
        else:
            e = encode_all(w.make(spark, sf), support, ("slot",) if w.slot == "slot" else ())
            dealt = e.paths.withColumn("tree", F.pmod(F.expr(w.slot), F.lit(slots)).cast("long"))
            held = staged(encode.compress(dealt, "tree"))
            nodes = tree.build_tree(held, "tree").count()
        builds.append(time.perf_counter() - start)
        moved = metrics.queue_overhead(metrics.stage_metrics(spark, before))
        before = metrics.last_stage(spark)
        start = time.perf_counter()
        if kind == "single":
            drain(mine_partitioned(p, slots=slots))
        else:
            drain(mine.mine_patterns(held, e.flist, e.min_count, slots=slots, tree="tree"))
        mines.append(time.perf_counter() - start)
        skew = metrics.stage_skew(metrics.stage_metrics(spark, before))
        discard(held, e.paths)
    build, grown = median(builds), median(mines)
    return {"workload": name, "kind": kind, "slots": slots, "build_s": build, "mine_s": grown, "total_s": build + grown, "nodes": nodes, "mine_skew": skew, **{f"build_{k}": v for k, v in moved.items()}}


def ratios(cells: list[dict]) -> list[dict]:
    """Speed-ups against one slot, and both forms of the single tree's advantage: share of the private trees' mining
    time saved, and how much higher its mining speed-up is."""
    by = {(c["workload"], c["kind"], c["slots"]): c for c in cells}
    out = []
    for (name, kind, p), c in by.items():
        one = by.get((name, kind, 1))
        if one is None:
            continue
        row = {"workload": name, "kind": kind, "slots": p, **{f"{m}_speedup": metrics.speedup(one[f"{m}_s"], c[f"{m}_s"]) for m in ("build", "mine", "total")}}
        other = {q: by[name, "multi", q]["mine_s"] for q in (1, p) if (name, "multi", q) in by}
        if kind == "single" and len(other) == len({1, p}):
            row["time_saved"], row["speedup_gain"] = metrics.advantage({q: by[name, "single", q]["mine_s"] for q in other}, other)[p]
        out.append(row)
    return out


def ablations(spark: SparkSession, sf: str, name: str) -> list[dict]:
    """Kernel and SQL engine; shards of many units and one base for each item; equal paths merged and not."""
    w, support = WORKLOADS[name], SUPPORTS.get(name, WORKLOADS[name].support)
    e = encode_all(w.make(spark, sf), support, stage=True, merge=True)
    rows = e.paths.filter(F.size("path") > 0)
    out = []

    def note(what: str, f) -> None:
        before = metrics.last_stage(spark)
        seconds, _ = _timed(lambda: drain(f()))
        out.append({"workload": name, "way": what, "seconds": seconds, **metrics.queue_overhead(metrics.stage_metrics(spark, before))})

    note("kernel", lambda: mine.mine_patterns(rows, e.flist, e.min_count))
    own = encode_all(w.make(spark, sf), w.support, stage=True, merge=True)
    note("kernel at the workload's own support", lambda: mine.mine_patterns(own.paths, own.flist, own.min_count))
    note("sql engine at that support", lambda: mine.mine_patterns(own.paths, own.flist, own.min_count, "native"))
    ranks = {r["rank"]: r["rank"] for r in e.flist.select("rank").collect()}
    plan = mine.plan_shards({r["rank"]: r["cost"] for r in mine.unit_costs(rows).collect()}, spark.sparkContext.defaultParallelism)
    note("shards of units", lambda: mine.emit_shards(rows, plan))
    note("one base per item", lambda: mine.emit_shards(rows, ranks))
    apart = staged(encode_all(w.make(spark, sf), support).paths.select("path", "weight"))
    note("tree of merged paths", lambda: tree.build_tree(rows))
    note("mining from unmerged paths", lambda: mine.mine_patterns(apart, e.flist, e.min_count))
    note("serial", lambda: baselines.serial_patterns(rows, e.flist, e.min_count))
    out.append({"workload": name, "way": "paths", "merged": rows.count(), "apart": apart.count()})
    discard(apart, e.paths)
    return out


def _table(head: list[str], rows: list[list]) -> str:
    lines = [head, ["---"] * len(head), *([f"{x:.2f}" if isinstance(x, float) else str(x) for x in r] for r in rows)]
    return "\n".join("| " + " | ".join(r) + " |" for r in lines) + "\n"


def summary(whole: dict) -> str:
    """The figures as Markdown."""
    cells, ratio = whole["cells"], {(r["workload"], r["kind"], r["slots"]): r for r in whole["ratios"]}
    by = {(c["workload"], c["kind"], c["slots"]): c for c in cells}
    slots = sorted({c["slots"] for c in cells})
    names = list(dict.fromkeys(c["workload"] for c in cells))
    kinds = {"single": "one partitioned tree", "multi": "one tree per slot"}
    out = [f"# Experiments\n\nMeasured by `python bench.py experiments` at sf {whole['sf']} on {whole['cores']} cores, {whole['repeat']} run(s) a cell; slots are `local[P]`. Building covers both scans. Minimum supports: {', '.join(f'{n} {SUPPORTS.get(n, WORKLOADS[n].support)}' for n in names)}.\n"]

    def each(title: str, value, at=slots) -> None:
        rows = [[n, kinds[k], *(value(n, k, p) for p in at)] for n in names for k in kinds if (n, k, at[0]) in by]
        out.append(f"## {title}\n\n" + _table(["workload", "tree", *(f"{p}P" for p in at)], rows))

    more = [p for p in slots if p > 1]
    if 1 in slots and more:
        each("Mining speed-up", lambda n, k, p: float(ratio[n, k, p]["mine_speedup"]), more)
        each("Total speed-up", lambda n, k, p: float(ratio[n, k, p]["total_speedup"]), more)
        rows = [[n, *(f"{100 * ratio[n, 'single', p]['time_saved']:.0f} % / {100 * ratio[n, 'single', p]['speedup_gain']:.0f} %" for p in slots)] for n in names]
        out.append("## Advantage of the partitioned tree\n\nShare of the private trees' mining time saved / how much higher the mining speed-up is.\n\n" + _table(["workload", *(f"{p}P" for p in slots)], rows))
    each("Build seconds", lambda n, k, p: float(by[n, k, p]["build_s"]))
    each("Mining seconds", lambda n, k, p: float(by[n, k, p]["mine_s"]))
    each("Nodes of all trees", lambda n, k, p: by[n, k, p]["nodes"])
    each("Longest over mean task of the mining stage", lambda n, k, p: float(by[n, k, p]["mine_skew"]))
    each("MB shuffled while building", lambda n, k, p: float(by[n, k, p]["build_shuffle_bytes"] / 1e6))
    rows = [[a["workload"], a["way"], float(a["seconds"]), a["shuffle_rows"], float(a["shuffle_bytes"] / 1e6)] for a in whole["ablations"] if "seconds" in a]
    out.append("## Ablations\n\n" + _table(["workload", "way", "seconds", "rows shuffled", "MB shuffled"], rows))
    rows = [[a["workload"], a["merged"], a["apart"]] for a in whole["ablations"] if "merged" in a]
    out.append("Paths staged, equal ones merged or not:\n\n" + _table(["workload", "merged", "apart"], rows))
    return "\n".join(out)
