"""The registered queries of the mining engine and SQL that gives the same rows."""

from __future__ import annotations

from collections.abc import Callable
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from basketgrove.functions.paths import register
from basketgrove.functions.udaf import squared_deviation
from basketgrove.functions.udtf import expand_patterns
from basketgrove.operators import balance, baselines, chunks, encode, flist, metrics, mine, rules, tree
from basketgrove.operators import transactions as t
from basketgrove.plans.single_tree import Encoded, Partitioned, build_partitioned, encode_all, histogram, mine_partitioned, partition, route
from basketgrove.plans.workloads import WORKLOADS
from basketgrove.sources.staging import staged
from basketgrove.sources.tables import table

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
SLOTS = (1, 2, 4, 8, 16)


def _tx(spark: SparkSession, d: str, name: str) -> DataFrame:
    return WORKLOADS[name].make(spark, d)


def _encoded(spark: SparkSession, d: str, name: str, support: Fraction | None = None) -> Encoded:
    w = WORKLOADS[name]
    return encode_all(_tx(spark, d, name), support or w.support, ("slot",) if w.slot == "slot" else ())


def _mined(spark: SparkSession, d: str, name: str, engine: str = "kernel") -> tuple[Encoded, DataFrame]:
    """All patterns, from equal paths that are counted and staged once: two scans of the source."""
    e = encode_all(_tx(spark, d, name), WORKLOADS[name].support, stage=True, merge=True)
    return e, mine.mine_patterns(e.paths, e.flist, e.min_count, engine)


def _slot(name: str):
    return F.expr(WORKLOADS[name].slot)


def _sql(name: str, body: str, support: Fraction | None = None, recursive: bool = False) -> str:
    """SQL over the CTEs tx, ids, m (min_count, n), flist(item, support, rank) and paths(tid, path)."""
    w = WORKLOADS[name]
    s = support or w.support
    return f"""WITH {'RECURSIVE' if recursive else ''} tx AS MATERIALIZED ({w.sql}), ids AS ({w.ids}),
m AS (SELECT count(*)::BIGINT AS n, greatest(1, (count(*) * {s.numerator} + {s.denominator - 1}) // {s.denominator})::BIGINT AS min_count FROM ids),
supports AS (SELECT item, count(*)::BIGINT AS support FROM tx GROUP BY item),
flist AS MATERIALIZED (SELECT item, support, (row_number() OVER (ORDER BY support DESC, item))::INT AS rank FROM supports, m WHERE support >= min_count),
full_paths AS (SELECT tid, list(rank ORDER BY rank) AS path FROM tx JOIN flist USING (item) GROUP BY tid),
paths AS MATERIALIZED (SELECT tid, coalesce(path, []::INT[]) AS path FROM ids LEFT JOIN full_paths USING (tid))
{body}"""


_PATTERNS = """, enc AS MATERIALIZED (SELECT tid, item, rank FROM tx JOIN flist USING (item)),
grow AS (SELECT tid, [item] AS items, rank AS last FROM enc
  UNION ALL SELECT * FROM (SELECT g.tid, list_append(g.items, e.item) AS items, e.rank AS last FROM grow g JOIN enc e ON e.tid = g.tid AND e.rank > g.last
    QUALIFY count(*) OVER (PARTITION BY list_append(g.items, e.item)) >= (SELECT min_count FROM m))),
patterns AS (SELECT array_to_string(list_sort(items), ',') AS pattern, len(items)::INT AS k, count(*)::BIGINT AS support FROM grow GROUP BY items)
"""


def query(key: str, oracle: str | None = None):
    def keep(f: Query) -> Query:
        QUERIES[key] = f
        if oracle is not None:
            ORACLES[key] = oracle
        return f

    return keep


def _pattern_queries() -> None:
    def patterns(name: str, engine: str) -> Query:
        return lambda spark, d: _mined(spark, d, name, engine)[1]

    for name in WORKLOADS:
        sql = _sql(name, _PATTERNS + "SELECT pattern, k, support FROM patterns", recursive=True)
        for engine in ("kernel", "native"):
            key = f"patterns_{name}" + ("" if engine == "kernel" else "_native")
            QUERIES[key], ORACLES[key] = patterns(name, engine), sql

    def diff(name: str) -> Query:
        def f(spark: SparkSession, d: str) -> DataFrame:
            e, found = _mined(spark, d, name)
            return metrics.pattern_diff(found, mine.mine_patterns(e.paths, e.flist, e.min_count, "native"))

        return f

    for name in ("basket_brand", "docs_small"):
        QUERIES[f"pattern_diff_{name}"], ORACLES[f"pattern_diff_{name}"] = diff(name), "SELECT 0::BIGINT AS missing, 0::BIGINT AS extra"


_pattern_queries()


def _brand_patterns(spark: SparkSession, d: str) -> tuple[Encoded, DataFrame]:
    return _mined(spark, d, "basket_brand")


def _brand_sql(body: str) -> str:
    return _sql("basket_brand", _PATTERNS + body, recursive=True)


# transactions
def _tx_query(name: str):
    def f(spark: SparkSession, d: str) -> DataFrame:
        tx = _tx(spark, d, name)
        tid = F.col("slot") if WORKLOADS[name].slot == "slot" else F.col("tid")
        return t.to_long(tx) if WORKLOADS[name].slot != "slot" else tx.select(tid.alias("tid"), F.explode("items").alias("item"))

    return f


for _key, _name in {"tx_basket_brand": "basket_brand", "tx_docs_tokens": "docs_big", "tx_line_attrs": "line_attrs", "tx_page_links": "page_links", "tx_user_day": "user_day", "tx_cust_brandtype": "cust_brandtype", "tx_conv_tokens": "conv_tokens"}.items():
    QUERIES[_key] = _tx_query(_name)
    ORACLES[_key] = f"SELECT {'(tid % 4294967296)::BIGINT AS tid' if _name == 'line_attrs' else 'tid'}, item FROM ({WORKLOADS[_name].sql})"


@query("tx_user_session", """WITH e AS (SELECT user_id, ts, event_type, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events),
s AS (SELECT user_id, ts, event_type, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS no FROM e)
SELECT user_id, floor(epoch(min(ts)))::BIGINT AS start_s, count(DISTINCT event_type)::BIGINT AS n_items FROM s GROUP BY user_id, no""")  # fmt: skip
def tx_user_session(spark: SparkSession, d: str) -> DataFrame:
    rows = t.from_windows(table(spark, d, "events", "user_id", "ts", "event_type"), "user_id", "ts", F.col("event_type"), F.session_window("ts", "6 hours"))
    return rows.select(F.col("key").alias("user_id"), F.col("start").cast("timestamp").cast("long").alias("start_s"), F.size("items").cast("long").alias("n_items"))


@query("tx_filtered", "SELECT DISTINCT l_orderkey AS tid, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_shipdate < TIMESTAMP '1996-01-01' AND l_quantity >= 25")
def tx_filtered(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "lineitem").filter("l_shipdate < TIMESTAMP '1996-01-01' AND l_quantity >= 25").select("l_orderkey", "l_partkey")
    rows = rows.join(table(spark, d, "part", "p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    return t.to_long(t.from_long(rows, "l_orderkey", "p_brand"))


# scans 1 and 2, tree
@query("item_supports", _sql("basket_brand", "SELECT item, support FROM supports"))
def item_supports(spark: SparkSession, d: str) -> DataFrame:
    return flist.item_supports(_tx(spark, d, "basket_brand"))


@query("flist", _sql("basket_part", "SELECT item, support, rank FROM flist"))
def flist_query(spark: SparkSession, d: str) -> DataFrame:
    return _encoded(spark, d, "basket_part").flist


@query("flist_dense_rank", _sql("docs_big", "SELECT item, support, (dense_rank() OVER (ORDER BY support DESC))::INT AS level FROM flist"))
def flist_dense_rank(spark: SparkSession, d: str) -> DataFrame:
    return _encoded(spark, d, "docs_big").flist.select("item", "support", F.dense_rank().over(Window.orderBy(F.desc("support"))).cast("int").alias("level"))


def _text(c: str = "path"):
    return F.array_join(F.col(c).cast("array<string>"), ".")


@query("paths", _sql("basket_part", "SELECT tid, array_to_string(path, '.') AS path, 1::BIGINT AS weight FROM paths"))
def paths(spark: SparkSession, d: str) -> DataFrame:
    return _encoded(spark, d, "basket_part").paths.select("tid", _text().alias("path"), "weight")


@query("paths_few_items", _sql("docs_big", "SELECT tid, array_to_string(path, '.') AS path FROM paths"))
def paths_few_items(spark: SparkSession, d: str) -> DataFrame:
    return _encoded(spark, d, "docs_big").paths.select("tid", _text().alias("path"))


@query("path_weights", _sql("basket_brand", "SELECT array_to_string(path, '.') AS path, count(*)::BIGINT AS weight FROM paths GROUP BY path"))
def path_weights(spark: SparkSession, d: str) -> DataFrame:
    return encode.compress(_encoded(spark, d, "basket_brand").paths).select(_text().alias("path"), "weight")


_NODES = """, nodes AS (SELECT path[1 : k] AS prefix, path[k] AS rank, k::INT AS depth, count(*)::BIGINT AS cnt FROM paths, unnest(range(1, len(path) + 1)) AS u(k) GROUP BY ALL)
"""


@query("tree_nodes", _sql("basket_brand", _NODES + "SELECT array_to_string(prefix, '.') AS prefix, rank, depth, cnt FROM nodes"))
def tree_nodes(spark: SparkSession, d: str) -> DataFrame:
    return tree.build_tree(_encoded(spark, d, "basket_brand").paths).select(_text("prefix").alias("prefix"), "rank", "depth", "cnt")


def _parts(spark: SparkSession, d: str, name: str) -> Partitioned:
    return partition(_tx(spark, d, name), WORKLOADS[name].support, 7)


for _key, _name in {"build_partitioned_tree": "basket_brand", "build_partitioned_tree_pages": "page_links"}.items():
    QUERIES[_key] = lambda spark, d, name=_name: build_partitioned(_parts(spark, d, name)).select(_text("prefix").alias("prefix"), "rank", "depth", "cnt")
    ORACLES[_key] = _sql(_name, _NODES + "SELECT array_to_string(prefix, '.') AS prefix, rank, depth, cnt FROM nodes")
QUERIES["build_partitioned_tree_streamed"] = lambda spark, d: build_partitioned(_parts(spark, d, "basket_brand"), "streamed").select(_text("prefix").alias("prefix"), "rank", "depth", "cnt")
ORACLES["build_partitioned_tree_streamed"] = ORACLES["build_partitioned_tree"]
for _key, _name in {"patterns_partitioned": "basket_brand", "patterns_partitioned_user_day": "user_day", "patterns_partitioned_docs": "docs_big"}.items():
    QUERIES[_key] = lambda spark, d, name=_name: mine_partitioned(_parts(spark, d, name))
    ORACLES[_key] = _sql(_name, _PATTERNS + "SELECT pattern, k, support FROM patterns", recursive=True)


@query("partition_even", _sql("basket_brand", "SELECT (SELECT n FROM m) AS n_tx, 7::BIGINT AS groups, true AS even"))
def partition_even(spark: SparkSession, d: str) -> DataFrame:
    """Cells are split until the groups are even: transactions in all groups, groups, and whether the fullest holds
    no more than a tenth above its share."""
    p = _parts(spark, d, "basket_brand")
    held = p.routed.groupBy("grp").agg(F.sum("weight").alias("n"))
    return held.agg(F.sum("n").alias("n_tx"), F.count("*").alias("groups"), (F.max("n") * 7 <= 1.1 * F.sum("n")).alias("even"))


def _node_count(name: str) -> Query:
    return lambda spark, d: tree.node_count(_encoded(spark, d, name).paths)


for _key, _name in {"tree_node_count": "basket_brand", "tree_node_count_docs": "docs_big", "tree_node_count_pages": "page_links"}.items():
    QUERIES[_key], ORACLES[_key] = _node_count(_name), _sql(_name, _NODES + "SELECT count(*)::BIGINT AS n_nodes FROM nodes")


@query("item_chains", _sql("docs_small", _NODES + "SELECT rank, count(*)::BIGINT AS n_nodes, sum(cnt)::BIGINT AS support FROM nodes GROUP BY rank"))
def item_chains(spark: SparkSession, d: str) -> DataFrame:
    return tree.item_chains(tree.build_tree(_encoded(spark, d, "docs_small").paths))


@query("upper_nodes", _sql("basket_brand", _NODES + "SELECT array_to_string(prefix, '.') AS prefix, cnt FROM nodes WHERE rank <= 10"))
def upper_nodes(spark: SparkSession, d: str) -> DataFrame:
    hist = chunks.chunk_histogram(_encoded(spark, d, "basket_brand").paths, 10)
    return tree.upper_nodes(hist, 10).select(_text("prefix").alias("prefix"), "cnt")


@query("subtree_disjointness", _sql("basket_brand", _NODES + "SELECT count(*)::BIGINT AS n_nodes, 0::BIGINT AS n_shared FROM nodes WHERE rank > 10"))
def subtree_disjointness(spark: SparkSession, d: str) -> DataFrame:
    return tree.disjointness(_encoded(spark, d, "basket_brand").paths, 10)


_BASES = """, bases AS (SELECT path[k] AS rank, path[1 : k - 1] AS prefix, count(*)::BIGINT AS weight FROM paths, unnest(range(1, len(path) + 1)) AS u(k) GROUP BY ALL)
"""


@query("conditional_bases", _sql("basket_brand", _BASES + "SELECT rank, array_to_string(prefix, '.') AS prefix, weight FROM bases"))
def conditional_bases(spark: SparkSession, d: str) -> DataFrame:
    return mine.conditional_bases(_encoded(spark, d, "basket_brand").paths).select("rank", _text("prefix").alias("prefix"), "weight")


@query("conditional_supports", _sql("docs_small", _BASES + "SELECT rank, r AS with_rank, sum(weight)::BIGINT AS support FROM bases, unnest(prefix) AS u(r) GROUP BY rank, r HAVING sum(weight) >= (SELECT min_count FROM m)"))
def conditional_supports(spark: SparkSession, d: str) -> DataFrame:
    e = _encoded(spark, d, "docs_small")
    return mine.conditional_supports(mine.conditional_bases(e.paths), e.min_count)


@query("conditional_tree", _sql("docs_small", _BASES + """, b AS (SELECT prefix, weight FROM bases WHERE rank = 5),
kept AS (SELECT list(r) AS kept FROM (SELECT r FROM b, unnest(prefix) AS u(r) GROUP BY r HAVING sum(weight) >= (SELECT min_count FROM m)))
SELECT array_to_string(list_filter(prefix, lambda x: list_contains(kept, x)), '.') AS path, sum(weight)::BIGINT AS weight FROM b, kept GROUP BY 1 HAVING path <> ''"""))  # fmt: skip
def conditional_tree(spark: SparkSession, d: str) -> DataFrame:
    e = _encoded(spark, d, "docs_small")
    return mine.conditional_tree(mine.conditional_bases(e.paths), 5, e.min_count).select(_text().alias("path"), "weight")


# chunks and groups
def _chunk_sql(n: int) -> str:
    return f", ch AS (SELECT tid, coalesce(list_sum(list_transform(list_filter(path, lambda r: r <= {n}), lambda r: 1::BIGINT << ({n} - r))), 0)::BIGINT AS chunk FROM paths), hist AS (SELECT chunk, lpad(bin(chunk), {n}, '0') AS bits, count(*)::BIGINT AS n_tx FROM ch GROUP BY chunk)\n"


@query("chunk_of_tx", _sql("basket_brand", _chunk_sql(10) + "SELECT tid, chunk FROM ch"))
def chunk_of_tx(spark: SparkSession, d: str) -> DataFrame:
    return chunks.with_chunk(_encoded(spark, d, "basket_brand").paths, 10).select("tid", "chunk")


def _hist(name: str, n: int) -> Query:
    return lambda spark, d: chunks.chunk_histogram(_encoded(spark, d, name).paths, n)


for _key, _name, _n in (("chunk_hist_example", "example", 3), ("chunk_hist_n3", "basket_brand", 3), ("chunk_hist_n10", "docs_big", 10), ("chunk_hist_n12", "cust_brandtype", 12)):
    QUERIES[_key], ORACLES[_key] = _hist(_name, _n), _sql(_name, _chunk_sql(_n) + "SELECT chunk, bits, n_tx FROM hist")


@query("chunk_hist_coarser", _sql("docs_big", _chunk_sql(5) + "SELECT chunk, bits, n_tx FROM hist"))
def chunk_hist_coarser(spark: SparkSession, d: str) -> DataFrame:
    return chunks.coarser(chunks.chunk_histogram(_encoded(spark, d, "docs_big").paths, 12), 12, 5)


def _greedy_sql(order: str, groups: int) -> str:
    by = "chunk DESC" if order == "listed" else "n_tx DESC, chunk DESC"
    return f""", o AS (SELECT *, row_number() OVER (ORDER BY {by}) AS i FROM hist),
fold AS (SELECT 0::BIGINT AS i, [0::BIGINT FOR x IN range({groups})] AS held, 0 AS g, 0::BIGINT AS chunk
  UNION ALL SELECT o.i, list_transform(fold.held, lambda v, j: CASE WHEN j = list_position(fold.held, list_min(fold.held)) THEN v + o.n_tx ELSE v END), list_position(fold.held, list_min(fold.held)) - 1, o.chunk FROM fold JOIN o ON o.i = fold.i + 1),
plan AS (SELECT chunk, g::INT AS grp FROM fold WHERE i > 0)
"""


def _greedy(name: str, n: int, groups: int, order: str) -> Query:
    return lambda spark, d: balance.greedy_native(chunks.chunk_histogram(_encoded(spark, d, name).paths, n), groups, order)


for _key, _name, _n, _g, _o in (("greedy_groups_example", "example", 3, 2, "listed"), ("greedy_groups_listed", "basket_brand", 10, 7, "listed"), ("greedy_groups_desc", "basket_brand", 10, 7, "descending"), ("greedy_groups_docs", "docs_big", 10, 15, "descending")):
    QUERIES[_key] = _greedy(_name, _n, _g, _o)
    ORACLES[_key] = _sql(_name, _chunk_sql(_n) + _greedy_sql(_o, _g) + "SELECT chunk, bits, n_tx, grp FROM hist JOIN plan USING (chunk)", recursive=True)


def _planned(spark: SparkSession, d: str, name: str, n: int, groups: int, order: str) -> DataFrame:
    return balance.load_balance(balance.greedy_native(chunks.chunk_histogram(_encoded(spark, d, name).paths, n), groups, order).select("grp", "n_tx"), groups)


_LOADS = ", loads AS (SELECT g::INT AS grp, coalesce(sum(n_tx), 0)::BIGINT AS n_tx FROM range(7) r(g) LEFT JOIN (SELECT grp, n_tx FROM plan JOIN hist USING (chunk)) ON grp = g GROUP BY g)\n"


@query("group_loads", _sql("docs_big", _chunk_sql(10) + _greedy_sql("descending", 7) + _LOADS + "SELECT grp, n_tx FROM loads", recursive=True))
def group_loads(spark: SparkSession, d: str) -> DataFrame:
    return _planned(spark, d, "docs_big", 10, 7, "descending")


@query("balance_objective", _sql("docs_big", _chunk_sql(10) + _greedy_sql("descending", 7) + _LOADS + "SELECT (count(*) * sum(n_tx * n_tx) - sum(n_tx) * sum(n_tx))::BIGINT AS f_times_groups, round((count(*) * sum(n_tx * n_tx) - sum(n_tx) * sum(n_tx)) / count(*)::DOUBLE, 6) AS f, round(max(n_tx) * count(*) / sum(n_tx)::DOUBLE, 6) AS max_over_mean FROM loads", recursive=True))
def balance_objective(spark: SparkSession, d: str) -> DataFrame:
    return balance.objective(_planned(spark, d, "docs_big", 10, 7, "descending")).withColumn("f_times_groups", F.col("f_times_groups").cast("long"))


@query("udaf_squared_deviation", _sql("docs_big", _chunk_sql(10) + _greedy_sql("descending", 7) + _LOADS + "SELECT round((count(*) * sum(n_tx * n_tx) - sum(n_tx) * sum(n_tx)) / count(*)::DOUBLE, 3) AS f FROM loads", recursive=True))
def udaf_squared_deviation(spark: SparkSession, d: str) -> DataFrame:
    return _planned(spark, d, "docs_big", 10, 7, "descending").agg(F.round(squared_deviation()("n_tx"), 3).alias("f"))


@query("optimal_split_example", _sql("example", _chunk_sql(3) + """, cells AS (SELECT n_tx, row_number() OVER (ORDER BY chunk) - 1 AS i FROM hist),
splits AS (SELECT s, coalesce(sum(CASE WHEN (s >> i) % 2 = 1 THEN n_tx END), 0) AS held, coalesce(sum(n_tx), 0) AS n FROM range(256) u(s) LEFT JOIN cells ON true GROUP BY s),
best AS (SELECT held, n FROM splits ORDER BY abs(n - 2 * held), held LIMIT 1)
SELECT 0::INT AS grp, held::BIGINT AS n_tx FROM best UNION ALL SELECT 1, (n - held)::BIGINT FROM best"""))
def optimal_split_example(spark: SparkSession, d: str) -> DataFrame:
    hist = staged(chunks.chunk_histogram(_encoded(spark, d, "example").paths, 3))
    plan = balance.plan_frame(hist, balance.optimal_two_way({r["chunk"]: r["n_tx"] for r in hist.collect()}))
    return balance.load_balance(plan.join(hist, "chunk").select("grp", "n_tx"), 2)


@query("routed_load", _sql("basket_brand", _chunk_sql(10) + _greedy_sql("descending", 7) + ", pw AS (SELECT path, any_value(chunk) AS chunk FROM paths JOIN ch USING (tid) GROUP BY path) SELECT grp AS part, grp, count(*)::BIGINT AS n_paths FROM pw JOIN plan USING (chunk) GROUP BY grp", recursive=True))
def routed_load(spark: SparkSession, d: str) -> DataFrame:
    """Every group in the partition of its number."""
    rows = encode.compress(_encoded(spark, d, "basket_brand").paths)
    routed = route(rows, balance.greedy_groups(histogram(rows, 10), 7, "descending"), 10, 7)
    return routed.withColumn("part", F.spark_partition_id()).groupBy("part", "grp").agg(F.count("*").alias("n_paths"))


@query("chunk_balance_by_n", _sql("docs_big", _chunk_sql(12) + "SELECT k::INT AS top_n, count(DISTINCT chunk >> (12 - k))::BIGINT AS n_chunks, (SELECT max(c) FROM (SELECT count(*) AS c FROM ch GROUP BY chunk >> (12 - k)))::BIGINT AS biggest FROM ch, (VALUES (1), (3), (5), (10), (12)) v(k) GROUP BY k"))
def chunk_balance_by_n(spark: SparkSession, d: str) -> DataFrame:
    hist = chunks.chunk_histogram(_encoded(spark, d, "docs_big").paths, 12)
    rows = hist.select("n_tx", F.explode(F.array(*(F.struct(F.lit(k).alias("top_n"), F.shiftright("chunk", 12 - k).alias("cell")) for k in (1, 3, 5, 10, 12)))).alias("x")).groupBy("x.top_n", "x.cell").agg(F.sum("n_tx").alias("n"))
    return rows.groupBy("top_n").agg(F.count("*").alias("n_chunks"), F.max("n").alias("biggest"))




@query("balance_ablation", _sql("docs_big", _chunk_sql(10) + """, rr AS (SELECT 'round_robin' AS kind, (row_number() OVER (ORDER BY chunk DESC) - 1) % 7 AS g, n_tx FROM hist UNION ALL SELECT 'modulo', chunk % 7, n_tx FROM hist UNION ALL SELECT 'tid', tid % 7, 1 FROM ids)
SELECT kind, g::INT AS grp, sum(n_tx)::BIGINT AS n_tx FROM rr GROUP BY kind, g"""))  # fmt: skip
def balance_ablation(spark: SparkSession, d: str) -> DataFrame:
    e = encode_all(_tx(spark, d, "docs_big"), WORKLOADS["docs_big"].support, stage=True)
    hist = staged(chunks.chunk_histogram(e.paths, 10))
    cells = {r["chunk"]: r["n_tx"] for r in hist.collect()}
    rows = e.paths.select(F.lit("tid").alias("kind"), F.pmod("tid", F.lit(7)).cast("int").alias("grp"), F.col("weight").alias("n_tx"))
    for kind in ("round_robin", "modulo"):
        plan = F.broadcast(balance.plan_frame(hist, balance.naive_groups(cells, 7, kind)))
        rows = rows.unionByName(hist.join(plan, "chunk").select(F.lit(kind).alias("kind"), "grp", "n_tx"))
    return rows.groupBy("kind", "grp").agg(F.sum("n_tx").alias("n_tx"))


_GRID = [(g, k, o) for g in (2, 3, 7, 15) for k in (3, 10, 12) for o in ("listed", "descending")]


@query("balance_grid", _sql("docs_big", _chunk_sql(12) + f""", grid(g, k, o) AS (VALUES {', '.join(f"({g}, {k}, '{o}')" for g, k, o in _GRID)}),
cells AS (SELECT k, chunk >> (12 - k) AS cell, sum(n_tx)::BIGINT AS n FROM hist, (VALUES (3), (10), (12)) v(k) GROUP BY ALL),
queue AS MATERIALIZED (SELECT g, k, o, n, row_number() OVER (PARTITION BY g, k, o ORDER BY CASE WHEN o = 'listed' THEN 0 ELSE n END DESC, cell DESC) AS i FROM grid JOIN cells USING (k)),
fold AS (SELECT g, k, o, 0::BIGINT AS i, list_transform(range(g), lambda x: 0::BIGINT) AS held FROM grid
  UNION ALL SELECT f.g, f.k, f.o, q.i, list_transform(f.held, lambda v, j: CASE WHEN j = list_position(f.held, list_min(f.held)) THEN v + q.n ELSE v END) FROM fold f JOIN queue q ON q.g = f.g AND q.k = f.k AND q.o = f.o AND q.i = f.i + 1),
done AS (SELECT g, k, o, arg_max(held, i) AS held FROM fold GROUP BY g, k, o)
SELECT g::INT AS groups, k::INT AS top_n, o AS listing, (g * list_sum(list_transform(held, lambda v: v * v)) - list_sum(held) * list_sum(held))::BIGINT AS f_times_groups, round(list_max(held) * g / list_sum(held)::DOUBLE, 6) AS max_over_mean FROM done""", recursive=True))  # fmt: skip
def balance_grid(spark: SparkSession, d: str) -> DataFrame:
    """The greedy rule for every G, N and listing, on one histogram at N = 12: objective and max over mean."""
    hist = histogram(_encoded(spark, d, "docs_big").paths, 12)
    rows = []
    for groups, top_n, listing in _GRID:
        cells = chunks.folded(hist, 12, top_n)
        held = balance.loads(balance.greedy_groups(cells, groups, listing), cells, groups)
        rows.append((groups, top_n, listing, balance.squared_deviation(held)[0], round(max(held) * groups / sum(held), 6)))
    return spark.createDataFrame(rows, "groups int, top_n int, listing string, f_times_groups long, max_over_mean double")


# multi-tree and other baselines
def _multi_nodes(name: str, p: int) -> Query:
    return lambda spark, d: baselines.multi_tree(_encoded(spark, d, name).paths, F.pmod(_slot(name), F.lit(p))).agg(F.count("*").alias("n_nodes"))


def _multi_sql(name: str, p: int) -> str:
    slot = {"docs_small": "tid // 4", "line_attrs": "tid % 4294967296"}.get(name, "tid")
    return f"SELECT count(*)::BIGINT AS n_nodes FROM (SELECT DISTINCT ({slot}) % {p} AS slot, path[1 : k] AS prefix FROM paths, unnest(range(1, len(path) + 1)) AS u(k))"


for _p in SLOTS:
    QUERIES[f"multi_tree_nodes_p{_p}"], ORACLES[f"multi_tree_nodes_p{_p}"] = _multi_nodes("basket_brand", _p), _sql("basket_brand", _multi_sql("basket_brand", _p))


def _totals(name: str) -> Query:
    return lambda spark, d: metrics.node_totals(_encoded(spark, d, name).paths, list(SLOTS), _slot(name))


def _totals_sql(name: str, last: str) -> str:
    rows = " UNION ALL ".join(f"SELECT {p}::INT AS p, ({_multi_sql(name, p)}) AS multi_tree" for p in SLOTS)
    return _sql(name, f", s AS ({_multi_sql(name, 1)}), totals AS (SELECT p, n_nodes AS single_tree, multi_tree FROM ({rows}), s)\n{last}")


for _name in ("basket_brand", "basket_part", "line_attrs", "user_day", "docs_small", "docs_big", "cust_brandtype"):
    _key = "node_totals" if _name == "basket_brand" else f"node_totals_{_name}"
    QUERIES[_key], ORACLES[_key] = _totals(_name), _totals_sql(_name, "SELECT p, single_tree, multi_tree FROM totals")


@query("extra_nodes", _totals_sql("docs_small", "SELECT p, multi_tree - single_tree AS extra, round(multi_tree / single_tree::DOUBLE, 6) AS ratio FROM totals"))
def extra_nodes(spark: SparkSession, d: str) -> DataFrame:
    return metrics.extra_nodes(_totals("docs_small")(spark, d))


@query("multi_tree_patterns", _brand_sql("SELECT pattern, k, support FROM patterns"))
def multi_tree_patterns(spark: SparkSession, d: str) -> DataFrame:
    e = _encoded(spark, d, "basket_brand")
    return baselines.multi_tree_patterns(e.paths, e.flist, e.min_count, F.pmod("tid", F.lit(8)), 8)


@query("serial_patterns", _brand_sql("SELECT pattern, k, support FROM patterns"))
def serial_patterns(spark: SparkSession, d: str) -> DataFrame:
    e = _encoded(spark, d, "basket_brand")
    return baselines.serial_patterns(e.paths, e.flist, e.min_count)


@query("library_patterns", _brand_sql("SELECT pattern, k, support FROM patterns"))
def library_patterns(spark: SparkSession, d: str) -> DataFrame:
    e = _encoded(spark, d, "basket_brand")
    return baselines.library_patterns(_tx(spark, d, "basket_brand"), e.min_count, e.n)


@query("lock_events", _sql("basket_brand", "SELECT sum(len(path))::BIGINT AS shared_tree_locks, count(*)::BIGINT AS queue_operations, 0::BIGINT AS disjoint_locks FROM paths"))
def lock_events(spark: SparkSession, d: str) -> DataFrame:
    return baselines.lock_events(_encoded(spark, d, "basket_brand").paths)


def _apriori(max_len: int | None, only: int | None) -> Query:
    def f(spark: SparkSession, d: str) -> DataFrame:
        e = _encoded(spark, d, "basket_brand")
        found = baselines.apriori(_tx(spark, d, "basket_brand"), e.min_count, max_len)
        return found.filter(F.col("k") == only) if only else found

    return f


for _key, _max, _only, _where in (("apriori_k2", 2, 2, "WHERE k = 2"), ("apriori_k3", 3, 3, "WHERE k = 3"), ("apriori_all", None, None, "")):
    QUERIES[_key], ORACLES[_key] = _apriori(_max, _only), _brand_sql(f"SELECT pattern, k, support FROM patterns {_where}")


@query("apriori_prune", _brand_sql(""", f AS (SELECT string_split(pattern, ',') AS items FROM patterns WHERE k = 2)
SELECT a.items[1] || ',' || a.items[2] || ',' || b.items[2] AS candidate FROM f a JOIN f b ON a.items[1] = b.items[1] AND a.items[2] < b.items[2] SEMI JOIN f c ON c.items = [a.items[2], b.items[2]]"""))  # fmt: skip
def apriori_prune(spark: SparkSession, d: str) -> DataFrame:
    _, found = _brand_patterns(spark, d)
    level = found.filter("k = 2").select(F.split("pattern", ",").alias("items"))
    return baselines.candidates(level, 3).select(F.array_join("items", ",").alias("candidate"))


@query("pair_counts", _sql("basket_brand", "SELECT a.item || ',' || b.item AS pattern, count(*)::BIGINT AS support FROM tx a JOIN tx b ON a.tid = b.tid AND a.item < b.item GROUP BY 1 HAVING count(*) >= (SELECT min_count FROM m)"))
def pair_counts(spark: SparkSession, d: str) -> DataFrame:
    e = _encoded(spark, d, "basket_brand")
    return baselines.pair_counts(_tx(spark, d, "basket_brand"), e.min_count)


@query("mining_unit_cost", _sql("docs_big", "SELECT path[k] AS rank, count(*)::BIGINT AS support, sum(k - 1)::BIGINT AS cost FROM paths, unnest(range(1, len(path) + 1)) AS u(k) GROUP BY 1"))
def mining_unit_cost(spark: SparkSession, d: str) -> DataFrame:
    return mine.unit_costs(_encoded(spark, d, "docs_big").paths).select("rank", "support", "cost")


# what users draw from transactions and patterns
@query("filter_frequent", _sql("user_day", "SELECT tid, item FROM tx SEMI JOIN flist USING (item)"))
def filter_frequent(spark: SparkSession, d: str) -> DataFrame:
    e = _encoded(spark, d, "user_day")
    return t.to_long(_tx(spark, d, "user_day")).join(F.broadcast(e.flist.select("item")), "item", "left_semi").select("tid", "item")


@query("infrequent_items", _sql("user_day", "SELECT item, support FROM supports ANTI JOIN flist USING (item)"))
def infrequent_items(spark: SparkSession, d: str) -> DataFrame:
    e = _encoded(spark, d, "user_day")
    return flist.item_supports(_tx(spark, d, "user_day")).join(e.flist.select("item"), "item", "left_anti")


@query("patterns_containing", _sql("docs_small", _PATTERNS + "SELECT pattern, k, support FROM patterns WHERE list_contains(string_split(pattern, ','), 'de')", recursive=True))
def patterns_containing(spark: SparkSession, d: str) -> DataFrame:
    return _mined(spark, d, "docs_small")[1].filter(F.array_contains(F.split("pattern", ","), "de"))


@query("top_item_matrix", _sql("basket_brand", "SELECT tid, list_contains(path, 1)::INT AS top_1, list_contains(path, 2)::INT AS top_2, list_contains(path, 3)::INT AS top_3 FROM paths"))
def top_item_matrix(spark: SparkSession, d: str) -> DataFrame:
    return _encoded(spark, d, "basket_brand").paths.select("tid", *(F.array_contains("path", F.lit(k)).cast("int").alias(f"top_{k}") for k in (1, 2, 3)))


@query("support_by_containment", _brand_sql("SELECT pattern, support AS counted FROM patterns WHERE k = 2"))
def support_by_containment(spark: SparkSession, d: str) -> DataFrame:
    """Supports of the frequent pairs counted afresh from the transactions."""
    _, found = _brand_patterns(spark, d)
    wanted = found.filter("k = 2").select("pattern", F.explode(F.split("pattern", ",")).alias("item"))
    rows = t.to_long(_tx(spark, d, "basket_brand")).join(wanted, "item").groupBy("tid", "pattern").agg(F.count("*").alias("n")).filter("n = 2")
    return rows.groupBy("pattern").agg(F.count("*").alias("counted"))




@query("asof_prev_event", "SELECT event_id, lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS previous FROM events")
def asof_prev_event(spark: SparkSession, d: str) -> DataFrame:
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, d, "events", "event_id", "user_id", "ts", "event_type").select("event_id", F.lag("event_type").over(order).alias("previous"))


@query("interval_event_pairs", "SELECT a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE")
def interval_event_pairs(spark: SparkSession, d: str) -> DataFrame:
    """A range join by ten-minute bins: each event looks in its own bin and the next."""
    rows = table(spark, d, "events", "event_id", "user_id", "ts").withColumn("bin", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 600_000_000))
    a = rows.select("user_id", F.col("event_id").alias("first_id"), F.col("ts").alias("t1"), F.explode(F.array("bin", F.col("bin") + 1)).alias("bin"))
    b = rows.select("user_id", F.col("event_id").alias("second_id"), F.col("ts").alias("t2"), "bin")
    return a.join(b, ["user_id", "bin"]).filter("t2 > t1 AND t2 <= t1 + INTERVAL 10 MINUTES").select("first_id", "second_id")


def _hinted(hint: str) -> Query:
    def f(spark: SparkSession, d: str) -> DataFrame:
        rows = table(spark, d, "lineitem", "l_orderkey", "l_quantity").join(table(spark, d, "orders", "o_orderkey", "o_orderstatus").hint(hint), F.col("l_orderkey") == F.col("o_orderkey"))
        return rows.groupBy("o_orderstatus").agg(F.count("*").alias("n_lines"))

    return f


for _key, _hint in (("join_merge_hint", "merge"), ("join_hash_hint", "shuffle_hash")):
    QUERIES[_key], ORACLES[_key] = _hinted(_hint), "SELECT o_orderstatus, count(*)::BIGINT AS n_lines FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1"


@query("lateral_prefixes", _sql("docs_small", _NODES + "SELECT depth, count(*)::BIGINT AS n_nodes FROM nodes GROUP BY depth"))
def lateral_prefixes(spark: SparkSession, d: str) -> DataFrame:
    _encoded(spark, d, "docs_small").paths.select("path").distinct().createOrReplaceTempView("basketgrove_paths")
    return spark.sql("SELECT depth, count(DISTINCT prefix) AS n_nodes FROM basketgrove_paths, LATERAL (SELECT k AS depth, slice(path, 1, k) AS prefix FROM explode(sequence(1, greatest(size(path), 1))) AS u(k) WHERE k <= size(path)) GROUP BY depth")


@query("pattern_diff_full", """SELECT 'a' AS x, 0::BIGINT AS n WHERE false""")
def pattern_diff_full(spark: SparkSession, d: str) -> DataFrame:
    """Patterns whose supports differ between the two engines: none."""
    e = _encoded(spark, d, "basket_brand")
    rows = encode.compress(e.paths)
    a = mine.mine_patterns(rows, e.flist, e.min_count).select("pattern", F.col("support").alias("a"))
    b = mine.mine_patterns(rows, e.flist, e.min_count, "native").select("pattern", F.col("support").alias("b"))
    return a.join(b, "pattern", "full_outer").filter("NOT a <=> b").select(F.col("pattern").alias("x"), F.coalesce("a", "b").alias("n"))


@query("distinct_baskets", _sql("basket_brand", "SELECT count(DISTINCT path)::BIGINT AS n_baskets FROM paths"))
def distinct_baskets(spark: SparkSession, d: str) -> DataFrame:
    return _tx(spark, d, "basket_brand").select(F.array_sort("items").alias("items")).agg(F.count_distinct("items").alias("n_baskets"))


@query("approx_items")
def approx_items(spark: SparkSession, d: str) -> DataFrame:
    """For sizing only; no result depends on it."""
    return t.to_long(_tx(spark, d, "docs_big")).agg(F.approx_count_distinct("item").alias("about"))


_REGIONS = "lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def _regional(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "lineitem", "l_orderkey", "l_partkey").join(table(spark, d, "part", "p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    rows = rows.join(table(spark, d, "orders", "o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey")).join(table(spark, d, "customer", "c_custkey", "c_mktsegment", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    rows = rows.join(F.broadcast(table(spark, d, "nation", "n_nationkey", "n_regionkey")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(table(spark, d, "region", "r_regionkey", "r_name")), F.col("n_regionkey") == F.col("r_regionkey"))
    return rows.select("l_orderkey", "p_brand", "r_name", "c_mktsegment").distinct()


for _key, _kind in (("support_rollup", "ROLLUP (r_name, c_mktsegment)"), ("support_grouping_sets", "GROUPING SETS ((r_name), (c_mktsegment), ())")):
    def _rolled(spark: SparkSession, d: str, kind: str = _kind) -> DataFrame:
        _regional(spark, d).createOrReplaceTempView("basketgrove_regional")
        return spark.sql(f"SELECT p_brand, r_name, c_mktsegment, count(*) AS support FROM basketgrove_regional GROUP BY p_brand, {kind}")

    QUERIES[_key] = _rolled
    ORACLES[_key] = f"SELECT p_brand, r_name, c_mktsegment, count(*)::BIGINT AS support FROM (SELECT DISTINCT l_orderkey, p_brand, r_name, c_mktsegment FROM {_REGIONS}) GROUP BY p_brand, {_kind}"


@query("chunk_cube", _sql("example", "SELECT coalesce(a, -1) AS a, coalesce(b, -1) AS b, coalesce(c, -1) AS c, count(*)::BIGINT AS n_tx FROM (SELECT list_contains(path, 1)::INT AS a, list_contains(path, 2)::INT AS b, list_contains(path, 3)::INT AS c FROM paths) GROUP BY CUBE (a, b, c)"))
def chunk_cube(spark: SparkSession, d: str) -> DataFrame:
    bits = _encoded(spark, d, "example").paths.select(*(F.array_contains("path", F.lit(k + 1)).cast("int").alias(x) for k, x in enumerate("abc")))
    return bits.cube("a", "b", "c").agg(F.count("*").alias("n_tx")).fillna(-1)


@query("running_load", _sql("docs_big", _chunk_sql(10) + "SELECT chunk, (sum(n_tx) OVER (ORDER BY chunk DESC ROWS UNBOUNDED PRECEDING))::BIGINT AS running FROM hist"))
def running_load(spark: SparkSession, d: str) -> DataFrame:
    hist = chunks.chunk_histogram(_encoded(spark, d, "docs_big").paths, 10)
    return hist.select("chunk", F.sum("n_tx").over(Window.orderBy(F.desc("chunk")).rowsBetween(Window.unboundedPreceding, 0)).alias("running"))


@query("moving_support", "WITH d AS (SELECT event_type AS item, date_trunc('day', ts)::DATE AS day, count(*)::BIGINT AS n FROM events GROUP BY ALL) SELECT item, day::VARCHAR AS day, (sum(n) OVER (PARTITION BY item ORDER BY day RANGE BETWEEN INTERVAL 6 DAY PRECEDING AND CURRENT ROW))::BIGINT AS support_7d FROM d")
def moving_support(spark: SparkSession, d: str) -> DataFrame:
    days = table(spark, d, "events", "event_type", "ts").groupBy(F.col("event_type").alias("item"), F.to_date("ts").alias("day")).agg(F.count("*").alias("n"))
    order = Window.partitionBy("item").orderBy(F.unix_date("day")).rangeBetween(-6, 0)
    return days.select("item", F.col("day").cast("string").alias("day"), F.sum("n").over(order).alias("support_7d"))


@query("topn_coverage", _sql("docs_big", "SELECT item, round((sum(support) OVER (ORDER BY rank ROWS UNBOUNDED PRECEDING)) / (SELECT sum(support) FROM flist)::DOUBLE, 6) AS covered, (ntile(4) OVER (ORDER BY rank))::INT AS quarter, round(percent_rank() OVER (ORDER BY rank), 6) AS place FROM flist"))
def topn_coverage(spark: SparkSession, d: str) -> DataFrame:
    f = _encoded(spark, d, "docs_big").flist
    order = Window.orderBy("rank")
    total = F.sum("support").over(Window.partitionBy())
    return f.select("item", F.round(F.sum("support").over(order.rowsBetween(Window.unboundedPreceding, 0)) / total, 6).alias("covered"), F.ntile(4).over(order).alias("quarter"), F.round(F.percent_rank().over(order), 6).alias("place"))


@query("topk_patterns", _brand_sql("SELECT pattern, k, support FROM patterns ORDER BY support DESC, pattern LIMIT 20"))
def topk_patterns(spark: SparkSession, d: str) -> DataFrame:
    return rules.top_k(_brand_patterns(spark, d)[1], 20)


@query("topk_per_size", _brand_sql("SELECT pattern, k, support, row_number() OVER (PARTITION BY k ORDER BY support DESC, pattern)::INT AS place FROM patterns QUALIFY place <= 5"))
def topk_per_size(spark: SparkSession, d: str) -> DataFrame:
    return rules.top_k_per_size(_brand_patterns(spark, d)[1], 5)


@query("closed_patterns", _brand_sql("SELECT pattern, k, support FROM patterns p WHERE NOT EXISTS (SELECT 1 FROM patterns q WHERE q.k = p.k + 1 AND q.support = p.support AND len(list_intersect(string_split(q.pattern, ','), string_split(p.pattern, ','))) = p.k)"))
def closed_patterns(spark: SparkSession, d: str) -> DataFrame:
    return rules.closed(_brand_patterns(spark, d)[1])


@query("maximal_patterns", _brand_sql("SELECT pattern, k, support FROM patterns p WHERE NOT EXISTS (SELECT 1 FROM patterns q WHERE q.k = p.k + 1 AND len(list_intersect(string_split(q.pattern, ','), string_split(p.pattern, ','))) = p.k)"))
def maximal_patterns(spark: SparkSession, d: str) -> DataFrame:
    return rules.maximal(_brand_patterns(spark, d)[1])


@query("rules_single_consequent", _brand_sql(""", x AS (SELECT pattern, k, support, unnest(string_split(pattern, ',')) AS consequent FROM patterns WHERE k > 1),
y AS (SELECT array_to_string(list_filter(string_split(pattern, ','), lambda i: i <> consequent), ',') AS antecedent, consequent, support FROM x)
SELECT antecedent, consequent, y.support, round(y.support / a.support::DOUBLE, 6) AS confidence, round(y.support / a.support::DOUBLE * (SELECT n FROM m) / c.support, 6) AS lift
FROM y JOIN patterns a ON a.pattern = antecedent JOIN patterns c ON c.pattern = consequent"""))  # fmt: skip
def rules_single_consequent(spark: SparkSession, d: str) -> DataFrame:
    e, found = _brand_patterns(spark, d)
    return rules.rules(found, e.n)


def _cuts(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """Patterns of the smaller text set, all conversations, and of all documents."""
    return _mined(spark, d, "conv_tokens")[1].select("pattern"), _mined(spark, d, "docs_big")[1].select("pattern")


def _cut_sql(op: str) -> str:
    small = _sql("conv_tokens", _PATTERNS + "SELECT pattern FROM patterns", recursive=True)
    big = _sql("docs_big", _PATTERNS + "SELECT pattern FROM patterns", recursive=True)
    return f"SELECT pattern FROM ({small}) {op} SELECT pattern FROM ({big})"


@query("patterns_common", _cut_sql("INTERSECT"))
def patterns_common(spark: SparkSession, d: str) -> DataFrame:
    a, b = _cuts(spark, d)
    return a.intersect(b)


@query("patterns_only_small", _cut_sql("EXCEPT"))
def patterns_only_small(spark: SparkSession, d: str) -> DataFrame:
    a, b = _cuts(spark, d)
    return a.exceptAll(b)


@query("union_bases", _sql("basket_brand", "SELECT slot, count(*)::BIGINT AS n_paths, sum(w)::BIGINT AS weight FROM (SELECT tid % 4 AS slot, path, count(*) AS w FROM paths GROUP BY ALL) GROUP BY slot"))
def union_bases(spark: SparkSession, d: str) -> DataFrame:
    """The paths of four private trees, as mining over several trees reads them."""
    rows = _encoded(spark, d, "basket_brand").paths.withColumn("slot", F.col("tid") % 4)
    parts = [encode.compress(rows.filter(F.col("slot") == p), "slot") for p in range(4)]
    whole = parts[0].unionByName(parts[1]).unionByName(parts[2]).unionByName(parts[3])
    return whole.groupBy("slot").agg(F.count("*").alias("n_paths"), F.sum("weight").alias("weight"))


# function families
@query("fn_string", "SELECT p_partkey, lower(p_name) AS low, concat_ws('|', p_type, p_brand) AS joined, lpad(bin(p_size), 8, '0') AS bits FROM part")
def fn_string(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "part", "p_partkey", "p_name", "p_type", "p_brand", "p_size").select("p_partkey", F.lower("p_name").alias("low"), F.concat_ws("|", "p_type", "p_brand").alias("joined"), F.lpad(F.bin(F.col("p_size").cast("long")), 8, "0").alias("bits"))


@query("fn_date", "SELECT event_id, day(ts)::INT AS d, epoch(date_trunc('hour', ts))::BIGINT AS hour_s FROM events")
def fn_date(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events", "event_id", "ts").select("event_id", F.dayofmonth("ts").alias("d"), F.date_trunc("hour", F.col("ts")).cast("timestamp").cast("long").alias("hour_s"))


@query("fn_math", "SELECT p_partkey, floor(p_retailprice / 10)::BIGINT AS bucket, (p_partkey % 7)::BIGINT AS slot, bit_count(p_partkey)::INT AS ones, greatest(p_size, 25)::INT AS big FROM part")
def fn_math(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "part", "p_partkey", "p_retailprice", "p_size").select("p_partkey", F.floor(F.col("p_retailprice") / 10).alias("bucket"), F.pmod("p_partkey", F.lit(7).cast("long")).alias("slot"), F.bit_count("p_partkey").alias("ones"), F.greatest("p_size", F.lit(25)).alias("big"))


@query("fn_array", _sql("basket_brand", "SELECT tid, len(path)::INT AS n, list_min(path)::INT AS first, list_max(path)::INT AS last, list_sum(path)::BIGINT AS total, list_contains(path, 1) AS has_top FROM paths"))
def fn_array(spark: SparkSession, d: str) -> DataFrame:
    rows = _encoded(spark, d, "basket_brand").paths
    return rows.select("tid", F.size("path").alias("n"), F.array_min("path").alias("first"), F.array_max("path").alias("last"), F.aggregate("path", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.array_contains("path", F.lit(1)).alias("has_top"))


@query("fn_map", _sql("basket_brand", "SELECT item, rank, support FROM flist WHERE rank <= 5"))
def fn_map(spark: SparkSession, d: str) -> DataFrame:
    e = _encoded(spark, d, "basket_brand")
    held = e.flist.agg(F.map_from_entries(F.collect_list(F.struct("rank", F.struct("item", "support")))).alias("m"))
    return held.select(F.explode("m").alias("rank", "x")).filter("rank <= 5").select("x.item", "rank", "x.support")


@query("fn_json", "SELECT event_id, json_extract_string(props, '$.k')::INT AS k, '{\"k\":' || json_extract_string(props, '$.k') || '}' AS again FROM events")
def fn_json(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "events", "event_id", "props").select("event_id", F.from_json("props", "k int").alias("x"))
    return rows.select("event_id", "x.k", F.to_json("x").alias("again"))


@query("sql_functions", _sql("basket_brand", _chunk_sql(10) + "SELECT tid, lpad(bin(chunk), 10, '0') AS bits FROM ch"))
def sql_functions(spark: SparkSession, d: str) -> DataFrame:
    register(spark)
    return chunks.with_chunk(_encoded(spark, d, "basket_brand").paths, 10).select("tid", F.expr("chunk_bits(chunk, 10)").alias("bits"))


@query("udtf_expand", _sql("example", """, p AS (SELECT path, count(*)::BIGINT AS weight FROM paths GROUP BY path),
chosen AS (SELECT path, weight, list_filter(path, lambda r, i: (s >> (i - 1)) % 2 = 1) AS ranks FROM p, unnest(range(1, 1::BIGINT << len(path))) AS u(s))
SELECT array_to_string(path, '.') AS path, array_to_string(ranks, ',') AS pattern, len(ranks)::INT AS k, weight FROM chosen WHERE len(ranks) <= 3"""))
def udtf_expand(spark: SparkSession, d: str) -> DataFrame:
    """All patterns of every single path, by a table function."""
    spark.udtf.register("expand_patterns", expand_patterns)
    encode.compress(_encoded(spark, d, "example").paths).createOrReplaceTempView("basketgrove_paths")
    found = spark.sql("SELECT p.path, e.pattern, e.k, p.weight FROM basketgrove_paths p, LATERAL expand_patterns(p.path, 3) e")
    return found.withColumn("path", _text())
