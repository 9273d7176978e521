import random
from collections import Counter
from fractions import Fraction
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from basketgrove.functions.paths import common_prefix, register
from basketgrove.operators import baselines, chunks, encode, flist, metrics, mine, rules, tree
from basketgrove.operators import transactions as t
from basketgrove.plans.single_tree import build, build_partitioned, encode_all, mine_all, mine_partitioned, partition, route
from basketgrove.plans.workloads import WORKLOADS, example

TINY = "tid long, items array<string>"


def brute(rows, least):
    found = Counter()
    for items in rows:
        own = sorted(set(items))
        for k in range(1, len(own) + 1):
            found.update(combinations(own, k))
    return {",".join(p): s for p, s in found.items() if s >= least}


def as_dict(patterns):
    return {r["pattern"]: r["support"] for r in patterns.collect()}


def random_rows(seed):
    rng = random.Random(seed)
    return [[rng.choice("abcdefghij") for _ in range(rng.randint(0, 8))] for _ in range(rng.randint(1, 40))]


@pytest.mark.parametrize("seed", range(4))
def test_engines_and_baselines_equal_brute_force(spark, seed):
    rows = random_rows(seed)
    tx = t.validate(spark.createDataFrame(list(enumerate(rows)), TINY))
    least = 2 + seed
    want = brute(rows, least)
    e = encode_all(tx, least)
    assert e.n == len(rows)
    assert as_dict(mine.mine_patterns(e.paths, e.flist, least)) == want
    assert as_dict(mine.mine_patterns(e.paths, e.flist, least, "native")) == want
    if seed < 2:
        assert as_dict(baselines.apriori(tx, least)) == want
        assert as_dict(baselines.multi_tree_patterns(e.paths, e.flist, least, F.pmod("tid", F.lit(3)), 3)) == want
        assert as_dict(mine.mine_patterns(e.paths, e.flist, least, max_len=2)) == {p: s for p, s in want.items() if p.count(",") < 2}


@pytest.mark.parametrize("seed", range(3))
def test_node_counts_and_disjoint_parts(spark, seed):
    rows = random_rows(seed + 50)
    e = encode_all(spark.createDataFrame(list(enumerate([list(set(r)) for r in rows])), TINY), 2)
    paths = [tuple(r["path"]) for r in e.paths.collect()]
    nodes = {p[:k] for p in paths for k in range(1, len(p) + 1)}
    assert tree.build_tree(e.paths).count() == len(nodes)
    assert tree.node_count(e.paths).first()[0] == len(nodes)
    for n in (1, 3, 10):
        assert tree.disjointness(e.paths, n).first()["n_shared"] == 0
        built, _ = build(e.paths, n, 3)
        assert built.select("prefix").distinct().count() == built.count() == sum(p[-1] > n for p in nodes)
    totals = {r["p"]: r for r in metrics.node_totals(e.paths, [1, 2, 4], F.col("tid")).collect()}
    assert totals[1]["multi_tree"] == totals[1]["single_tree"] == len(nodes)
    assert len(nodes) <= totals[2]["multi_tree"] <= totals[4]["multi_tree"]
    depth_1 = sum(r["cnt"] for r in tree.build_tree(e.paths).filter("depth = 1").collect())
    assert depth_1 + sum(not p for p in paths) == e.n


def counted(spark, tx):
    """The same transactions, and a count of how often they were read."""
    reads = spark.sparkContext.accumulator(0)

    def run(batches):
        for b in batches:
            reads.add(b.num_rows)
            yield b

    return tx.mapInArrow(run, tx.schema), reads


@pytest.mark.parametrize("way", ["mine_all", "partitioned", "tree"])
def test_the_whole_method_reads_the_transactions_twice(spark, way):
    rows = [list(set(r)) for r in random_rows(11) * 5]
    tx, reads = counted(spark, spark.createDataFrame(list(enumerate(rows)), TINY))
    if way == "mine_all":
        assert as_dict(mine_all(tx, 3)) == brute(rows, 3)
    else:
        p = partition(tx, 3, 3)
        if way == "partitioned":
            assert as_dict(mine_partitioned(p)) == brute(rows, 3)
        assert build_partitioned(p).count() > 0
    assert reads.value == 2 * len(rows)


@pytest.mark.parametrize("seed", range(3))
def test_parts_of_the_tree_make_the_whole(spark, seed):
    rows = [list(set(r)) for r in random_rows(seed + 20) * 3]
    p = partition(spark.createDataFrame(list(enumerate(rows)), TINY), 4, 3, n=1 + seed)
    whole = tree.build_tree(p.encoded.paths).select("prefix", "rank", "depth", "cnt")
    streamed = build_partitioned(p, "streamed")
    assert streamed.exceptAll(whole).count() == 0 and whole.exceptAll(streamed).count() == 0
    parts = build_partitioned(p)
    assert parts.exceptAll(whole).count() == 0 and whole.exceptAll(parts).count() == 0
    assert sum(p.loads) == p.encoded.n == len(rows)
    assert {r["grp"]: r["n"] for r in p.routed.groupBy("grp").agg(F.sum("weight").alias("n")).collect()} == {g: n for g, n in enumerate(p.loads) if n}
    assert p.routed.select("cell", "grp").distinct().count() == len(p.plan)


def test_nodes_are_counted_across_batches_and_parts(spark, monkeypatch):
    rng = random.Random(5)
    rows = sorted({tuple(sorted(rng.sample(range(1, 12), rng.randint(1, 7)))) for _ in range(400)})
    paths = spark.createDataFrame([(list(p), 1) for p in rows], "path array<int>, weight long")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        assert tree.node_count(paths).first()[0] == len({p[:k] for p in rows for k in range(1, len(p) + 1)})
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def test_node_totals_read_the_paths_once(spark):
    rng = random.Random(9)
    rows = [(sorted(rng.sample(range(1, 10), rng.randint(0, 6))), rng.choice([None, *range(-7, 40)])) for _ in range(500)]
    paths, reads = counted(spark, spark.createDataFrame([(p, 1, s) for p, s in rows], "path array<int>, weight long, slot long").repartition(5))
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "11")
    try:
        found = {r["p"]: (r["single_tree"], r["multi_tree"]) for r in metrics.node_totals(paths, [2, 3, 8], F.col("slot")).collect()}
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    nodes = lambda tree_of: len({(tree_of(s), tuple(p[:k])) for p, s in rows for k in range(1, len(p) + 1)})
    assert found == {q: (nodes(lambda s: 0), nodes(lambda s: None if s is None else s % q)) for q in (2, 3, 8)}
    assert reads.value == len(rows)
    nothing = metrics.node_totals(paths.filter("false"), [1, 4], F.col("slot")).collect()
    assert sorted(map(tuple, nothing)) == [(1, 0, 0), (4, 0, 0)]


def test_units_too_large_for_a_worker_grow_in_sql(spark):
    rows = random_rows(31)
    e = encode_all(t.validate(spark.createDataFrame(list(enumerate(rows)), TINY)), 2)
    for cells in (0, 12, 40):
        assert as_dict(mine.mine_patterns(e.paths, e.flist, 2, unit_cells=cells)) == brute(rows, 2)
    assert as_dict(mine.mine_patterns(e.paths, e.flist, 2, unit_cells=12, max_len=2)) == {p: s for p, s in brute(rows, 2).items() if p.count(",") < 2}


@pytest.mark.parametrize("seed", range(3))
def test_costly_units_are_dealt_by_second_item(spark, seed):
    rows = random_rows(40 + seed)
    e = encode_all(t.validate(spark.createDataFrame(list(enumerate(rows)), TINY)), 2)
    want = brute(rows, 2)
    for split, slots in ((0.0, 4), (0.3, 2), (0.0, 1)):
        assert as_dict(mine.mine_patterns(e.paths, e.flist, 2, split=split, slots=slots)) == want
    assert as_dict(mine.mine_patterns(e.paths, e.flist, 2, split=0.0, slots=3, max_len=2)) == {p: s for p, s in want.items() if p.count(",") < 2}
    assert as_dict(mine.mine_patterns(e.paths, e.flist, 2, split=0.1, slots=3, unit_cells=20)) == want
    private = e.paths.withColumn("slot", F.pmod("tid", F.lit(3)).cast("long")).groupBy("slot", "path").agg(F.sum("weight").alias("weight"))
    assert as_dict(mine.mine_patterns(private, e.flist, 2, split=0.0, slots=3, tree="slot")) == want


def test_unplanned_shards_and_a_list_beyond_one_broadcast(spark, monkeypatch):
    rows = random_rows(32)
    e = encode_all(t.validate(spark.createDataFrame(list(enumerate(rows)), TINY)), 2)
    monkeypatch.setattr(mine, "PLANNED_ITEMS", 3)
    monkeypatch.setattr(mine, "BROADCAST_ITEMS", 0)
    assert as_dict(mine.mine_patterns(e.paths, e.flist, 2)) == brute(rows, 2)
    assert as_dict(mine.mine_patterns(e.paths, e.flist, 2, unit_cells=15)) == brute(rows, 2)


def test_kernel_equals_brute_force_and_keeps_private_trees_apart(monkeypatch):
    from basketgrove.operators import kernel

    seen = []
    merge = kernel.merged
    monkeypatch.setattr(kernel, "MERGE_ROWS", 1)
    monkeypatch.setattr(kernel, "merged", lambda m, w, tree: (lambda x: seen.append(len(x[1])) or x)(merge(m, w, tree)))
    for seed in range(30):
        rng = random.Random(seed)
        paths = [sorted(rng.sample(range(1, 80 if seed % 5 == 0 else 9), rng.randint(0, 8))) for _ in range(rng.randint(1, 60))]
        weights = [rng.randint(1, 3) for _ in paths]
        want = Counter()
        for p, w in zip(paths, weights):
            for k in range(1, len(p) + 1):
                for c in combinations(p, k):
                    want[c] += w
        least = rng.randint(1, 6)
        values, offsets = np.array([r for p in paths for r in p], np.int64), np.cumsum([0, *map(len, paths)])
        sizes = {}
        for trees in (None, np.arange(len(paths)) % 4):
            seen.clear()
            got = dict(kernel.mine_shard(values, offsets, np.array(weights), trees, lambda r: r % 2 == seed % 2, least, None))
            assert got == {p: s for p, s in want.items() if s >= least and p[-1] % 2 == seed % 2}
            sizes[trees is None] = sum(seen)
        assert sizes[False] >= sizes[True]


def test_worked_example(spark):
    e = encode_all(example(spark, ""), 10, stage=True)
    assert [(r["item"], r["support"]) for r in e.flist.orderBy("rank").collect()] == [("A", 42), ("B", 35), ("C", 33)]
    hist = {r["bits"]: r["n_tx"] for r in chunks.chunk_histogram(e.paths, 3).collect()}
    assert hist == {"111": 14, "110": 12, "101": 10, "100": 6, "011": 4, "010": 5, "001": 5, "000": 24}
    for least, n in ((10, 7), (14, 7), (15, 6), (20, 5)):
        assert mine.mine_patterns(e.paths, e.flist, least).count() == n
    assert [r["multi_tree"] for r in metrics.node_totals(e.paths, [1, 2, 4, 8, 16], F.col("tid")).orderBy("p").collect()] == [7, 14, 28, 49, 74]
    locks = baselines.lock_events(e.paths).first()
    assert (locks[0], locks[1], locks[2]) == (110, 80, 0)
    upper = {tuple(r["prefix"]): r["cnt"] for r in tree.upper_nodes(chunks.chunk_histogram(e.paths, 3), 3).collect()}
    assert upper == {(1,): 42, (1, 2): 26, (1, 2, 3): 14, (1, 3): 10, (2,): 9, (2, 3): 4, (3,): 5}


D = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def flags(spark):
    """Orders by the ranks of the return flags of their lines of 20 and more, from plain rows."""
    held = {}
    for r in spark.read.parquet(f"{D}/lineitem.parquet").collect():
        held.setdefault(r["l_orderkey"], set()).update([r["l_returnflag"]] if r["l_quantity"] >= 20 else [])
    counts = Counter(i for items in held.values() for i in items)
    names = sorted(counts, key=lambda i: (-counts[i], i))
    assert len(names) == 3
    return Counter(tuple(k for k, i in enumerate(names, 1) if i in items) for items in held.values()), names


def chunk_counts(flags):
    return {sum(8 >> r for r in path): n for path, n in flags[0].items()}


def run_query(spark, key):
    """A query's rows; its transactions are of a given table."""
    from basketgrove.queries import QUERIES

    assert metrics.scan_count(WORKLOADS["example"].make(spark, D)) == 1
    return [tuple(r) for r in QUERIES[key](spark, D).collect()]


def test_optimal_split_is_of_a_table(spark, flags):
    cells = chunk_counts(flags)
    total, best = sum(cells.values()), None
    for k in range(9):
        for chosen in combinations(cells, k):
            s = sum(cells[c] for c in chosen)
            best = min(best or (total, 0), (abs(total - 2 * s), s))
    assert sorted(run_query(spark, "optimal_split_example")) == [(0, best[1]), (1, total - best[1])]


def test_chunk_cube_is_of_a_table(spark, flags):
    want = Counter()
    for path, n in flags[0].items():
        bits = [int(r in path) for r in (1, 2, 3)]
        for kept in range(8):
            want[tuple(b if kept >> i & 1 else -1 for i, b in enumerate(bits))] += n
    assert {r[:3]: r[3] for r in run_query(spark, "chunk_cube")} == want


def test_chunk_histogram_is_of_a_table(spark, flags):
    cells = chunk_counts(flags)
    assert len(cells) == 8 and sorted(run_query(spark, "chunk_hist_example")) == sorted((c, format(c, "03b"), n) for c, n in cells.items())


def test_greedy_groups_are_of_a_table(spark, flags):
    from basketgrove.operators.balance import greedy_groups

    cells = chunk_counts(flags)
    plan = greedy_groups(cells, 2, "listed")
    assert sorted(run_query(spark, "greedy_groups_example")) == sorted((c, format(c, "03b"), n, plan[c]) for c, n in cells.items())


@pytest.mark.parametrize("key", ["patterns_example", "patterns_example_native"])
def test_example_patterns_are_of_a_table(spark, flags, key):
    found, names = flags
    rows = [[names[r - 1] for r in path] for path, n in found.items() for _ in range(n)]
    assert {r[0]: r[2] for r in run_query(spark, key)} == brute(rows, -(-len(rows) // 8))


def test_table_function_expands_paths_of_a_table(spark, flags):
    want = {(".".join(map(str, p)), ",".join(map(str, c)), k, n) for p, n in flags[0].items() for k in (1, 2, 3) for c in combinations(p, k)}
    found = run_query(spark, "udtf_expand")
    assert set(found) == want and len(found) == len(want) == 3 * 1 + 3 * 3 + 7


def test_groups_have_their_own_partitions(spark):
    e = encode_all(example(spark, ""), 10, stage=True)
    plan = {c: c % 5 for c in range(8)}
    routed = route(e.paths, plan, 3, 5).withColumn("part", F.spark_partition_id())
    assert all(r["part"] == r["grp"] for r in routed.select("part", "grp").distinct().collect())


def test_empty_and_degenerate_databases(spark):
    nothing = spark.createDataFrame([], TINY)
    assert mine_all(nothing, 1).count() == 0
    assert tree.node_count(encode_all(nothing, 1).paths).first()[0] == 0
    assert build_partitioned(partition(nothing, 1, 3)).count() == mine_partitioned(partition(nothing, 1, 3)).count() == 0
    assert mine_all(nothing, 1, "native").count() == 0
    blank = spark.createDataFrame([(1, []), (2, ["x"])], TINY)
    assert mine_all(blank, 2).count() == 0
    e = encode_all(blank, 2)
    assert chunks.chunk_histogram(e.paths, 10).first()["n_tx"] == 2
    path = spark.createDataFrame([(k, list("abcdefgh")) for k in range(3)], TINY)
    assert mine_all(path, 3).count() == 2**8 - 1
    with pytest.raises(Exception, match="needs a tid"):
        t.validate(spark.createDataFrame([(None, ["a"])], TINY)).collect()


def test_min_support_is_exact_and_inclusive():
    assert flist.resolve_min_support("0.5%", 14743) == 74 and flist.resolve_min_support(Fraction(2, 5), 1000) == 400
    assert flist.resolve_min_support("1/3", 10) == 4 and flist.resolve_min_support(7, 10) == 7
    with pytest.raises(TypeError):
        flist.resolve_min_support(0.1, 10)


def test_both_encodings_agree(spark):
    rows = [list(set(r)) for r in random_rows(7)]
    tx = spark.createDataFrame(list(enumerate(rows)), TINY)
    f = flist.frequent_list(flist.item_supports(tx), 3)
    a = {r["tid"]: list(r["path"]) for r in encode.encode_paths(tx, f, 1).collect()}
    b = {r["tid"]: list(r["path"]) for r in encode.encode_paths(tx, f, 1000).collect()}
    assert a == b


def test_list_ranked_in_partitions_equals_one_window(spark):
    supports = spark.range(500).select(F.concat(F.lit("i"), F.col("id")).alias("item"), (F.col("id") % 37).alias("support"))
    one = {r["item"]: r["rank"] for r in flist.frequent_list(supports, 3).collect()}
    many = {r["item"]: r["rank"] for r in flist.frequent_list(supports, 3, flist.ONE_TASK + 1).collect()}
    assert one == many


def test_refined_cells_stay_disjoint_and_split_the_big_chunk(spark):
    rng = random.Random(1)
    rows = [(k, sorted({f"i{int(rng.paretovariate(0.7)) % 40:02d}" for _ in range(5)})) for k in range(600)]
    e = encode_all(spark.createDataFrame(rows, TINY), 3)
    fine, held = chunks.refine(e.paths, 3, 4)
    cells = fine.groupBy("cell").agg(F.sum("weight").alias("n"))
    assert cells.count() > chunks.chunk_histogram(e.paths, 3).count()
    assert {r["cell"]: r["n"] for r in cells.collect()} == held and sum(held.values()) == 600


def test_rules_closed_and_maximal(spark):
    rows = [["a", "b", "c"], ["a", "b"], ["a", "c"], ["a"], ["b", "c"]]
    found = mine_all(spark.createDataFrame(list(enumerate(rows)), TINY), 2)
    have = as_dict(found)
    sets = {frozenset(p.split(",")): s for p, s in have.items()}
    assert set(as_dict(rules.closed(found))) == {p for p, s in have.items() if not any(frozenset(p.split(",")) < q and s == z for q, z in sets.items())}
    assert set(as_dict(rules.maximal(found))) == {p for p in have if not any(frozenset(p.split(",")) < q for q in sets)}
    r = {(x["antecedent"], x["consequent"]): x for x in rules.rules(found, 5).collect()}
    assert r["b", "a"]["confidence"] == pytest.approx(2 / 3, abs=1e-6) and r["b", "a"]["lift"] == pytest.approx(2 / 3 / 0.8, abs=1e-5)


def test_common_prefix_and_sql_functions(spark):
    register(spark)
    rows = spark.createDataFrame([([1, 2, 3], [1, 2, 4]), ([1], [1]), ([], [1]), ([2], [1])], "a array<int>, b array<int>")
    out = rows.select(common_prefix(F.col("a"), F.col("b")).alias("n"), F.expr("common_prefix_len(a, b)").alias("m")).collect()
    assert [r["n"] for r in out] == [r["m"] for r in out] == [2, 1, 0, 0]


def test_scans_prune_columns_and_push_filters(spark):
    d = "/root/testdata/sf0.001"
    plan = WORKLOADS["docs_small"].make(spark, d)._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<doc_id:bigint,text:string>" in plan
    assert metrics.scan_count(flist.item_supports(WORKLOADS["docs_big"].make(spark, d))) == 1


def test_text_workloads_hold_every_document(spark, tmp_path):
    d = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    docs.unionByName(docs.limit(1).withColumn("doc_id", F.lit(None).cast("long"))).write.parquet(f"{tmp_path}/documents.parquet")
    want = sorted(r["doc_id"] for r in docs.select("doc_id").collect())
    for name in ("docs_small", "docs_big"):
        got = [r["tid"] for r in WORKLOADS[name].make(spark, str(tmp_path)).select("tid").collect()]
        assert sorted(x for x in got if x is not None) == want and got.count(None) == 1
        assert "%" not in WORKLOADS[name].sql + WORKLOADS[name].ids


def test_serial_baseline_is_one_shard(spark, monkeypatch):
    plans, emit = [], mine.emit_shards
    monkeypatch.setattr(mine, "emit_shards", lambda rows, plan, *a, **k: plans.append(plan) or emit(rows, plan, *a, **k))
    rows = random_rows(3)
    e = encode_all(spark.createDataFrame(list(enumerate([list(set(r)) for r in rows])), TINY), 2)
    assert as_dict(baselines.serial_patterns(e.paths, e.flist, 2)) == brute(rows, 2)
    assert len(plans[0]) > 1 and set(plans[0].values()) == {0}


def test_flagship_equals_spark_miner(spark):
    import __spark_entry__

    found = as_dict(__spark_entry__.entry(spark))
    assert len(found) == 698
    tx = WORKLOADS["basket_brand"].make(spark, "/root/testdata/sf0.001")
    assert as_dict(baselines.library_patterns(tx, 8, tx.count())) == found
