"""The registered queries of the corpus operators, and SQL that gives the same rows where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketgrove.llm import decontaminate, langid, licenses, near_dedup, packing, quality_knn, quality_rules, suffix_dedup, toxicity, warc
from basketgrove.llm.sampling import held_out


def _read(spark: SparkSession, sf_dir: str, table: str, *columns: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet").select(*columns)


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _read(spark, sf_dir, "documents", "doc_id", "text")
    model = toxicity.learn(docs, _read(spark, sf_dir, "labels", "doc_id", "toxic"))
    found = quality_knn.score(docs, model)
    return found.select("doc_id", held_out(F.col("doc_id"), 5, 0).alias("held_out"), "score", F.when(F.col("score") >= 0.5, 1).otherwise(0).alias("predicted"))


def op2_language_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _read(spark, sf_dir, "documents", "doc_id", "text", "lang")
    out = held_out(F.col("doc_id"), 4, 2)
    found = langid.predict(docs.drop("lang"), langid.learn(docs.filter(~out)))
    return found.select("doc_id", out.alias("held_out"), "lang_pred", "score")


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = quality_rules.cascade(_read(spark, sf_dir, "documents", "doc_id", "text"))
    return found.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op4_quality_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _read(spark, sf_dir, "documents", "doc_id", "text")
    found = quality_knn.score(docs, quality_knn.learn(docs, _read(spark, sf_dir, "labels", "doc_id", "quality")))
    return found.select("doc_id", held_out(F.col("doc_id"), 5, 0).alias("held_out"), "score", F.when(F.col("score") >= 0.3, 1).otherwise(0).alias("predicted"))


def op5_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = licenses.scan(_read(spark, sf_dir, "documents", "doc_id", "text"))
    return found.select("doc_id", *licenses.OUT.names)


def op6_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_read(spark, sf_dir, "documents", "doc_id", "text", "source"), packing.public_vocabulary())


def op7_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.mark(_read(spark, sf_dir, "documents", "doc_id", "text"))


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    manifest = warc.write(_read(spark, sf_dir, "pages", "page_id", "url", "html"))
    return warc.read(spark, manifest, with_payload=False).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op9_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.find(_read(spark, sf_dir, "documents", "doc_id", "text"))


def op10_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _read(spark, sf_dir, "documents", "doc_id", "text")
    flagged = decontaminate.scan(docs, _read(spark, sf_dir, "benchmark", "item_id", "text"))
    digest = F.sha2(F.concat_ws(",", F.sort_array("items")).cast("binary"), 256)
    return flagged.select("doc_id", "n_words", "n_hit", "n_items", digest.alias("items_sha256"), "contaminated")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_toxicity": op1_toxicity,
    "op2_language_filters": op2_language_filters,
    "op3_quality_rules": op3_quality_rules,
    "op4_quality_neighbours": op4_quality_neighbours,
    "op5_license_scan": op5_license_scan,
    "op6_pack": op6_pack,
    "op7_suffix_dedup": op7_suffix_dedup,
    "op8_warc": op8_warc,
    "op9_near_dedup": op9_near_dedup,
    "op10_decontaminate": op10_decontaminate,
}

_FOLDED = r"list_transform(regexp_extract_all(translate({0}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x)"

ORACLES: dict[str, str] = {
    "op3_quality_rules": r"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
w AS (SELECT doc_id, t, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS w, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS l FROM d),
g AS (SELECT doc_id, k, md5(array_to_string(w[k : k + 4], ' ')) AS h FROM w, unnest(range(1, len(w) - 3)) AS u(k) WHERE len(w) >= 5),
r AS (SELECT doc_id, k FROM g QUALIFY count(*) OVER (PARTITION BY doc_id, h) > 1),
c AS (SELECT doc_id, count(DISTINCT p) AS n FROM r, unnest(range(k, k + 5)) AS u(p) GROUP BY doc_id),
m AS (SELECT w.doc_id, w, len(w)::BIGINT AS n_words, length(regexp_replace(t, '[\x20\x09-\x0D]', '', 'g'))::BIGINT AS word_chars,
  len(regexp_extract_all(t, '[#*$%&|<>]'))::BIGINT AS n_symbols, len(l)::BIGINT AS n_lines, (len(l) - len(list_distinct(l)))::BIGINT AS n_dup_lines, coalesce(c.n, 0)::BIGINT AS n_repeat_words
  FROM w LEFT JOIN c USING (doc_id)),
b AS (SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  NOT (base_failed OR 100 * n_symbols > 10 * word_chars OR 100 * n_dup_lines > 30 * n_lines OR word_chars < 2 * n_words OR word_chars > 20 * n_words
    OR 100 * len(list_filter(w, lambda x: x = upper(x) AND x <> lower(x))) > 60 * n_words
    OR 100 * len(list_filter(w, lambda x: upper(x) <> lower(x))) < 50 * n_words
    OR 100 * len(list_filter(w, lambda x: NOT regexp_matches(x, '[\p{L}\p{N}]'))) > 30 * n_words) AS kept
FROM b""",
    "op7_suffix_dedup": r"""
WITH s AS MATERIALIZED (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
seg AS (SELECT doc_id, k * 1000 AS base, substring(h, k * 2000 + 1, 2098) AS x FROM s, unnest(range(0, (len(h) + 1999) // 2000)) u(k)),
w AS MATERIALIZED (SELECT doc_id, base + i AS p, substring(x, 2 * i + 1, 100) AS g FROM seg, unnest(range(0, least(1000, len(x) // 2 - 49))) u(i)),
m AS (SELECT g, min(doc_id) AS least_id FROM w GROUP BY g HAVING min(doc_id) < max(doc_id)),
hit AS (SELECT DISTINCT doc_id, p FROM w JOIN m USING (g) WHERE doc_id > least_id),
runs AS (SELECT doc_id, p, sum(CASE WHEN p <= before + 50 THEN 0 ELSE 1 END) OVER (PARTITION BY doc_id ORDER BY p) AS k
  FROM (SELECT doc_id, p, lag(p) OVER (PARTITION BY doc_id ORDER BY p) AS before FROM hit)),
span AS MATERIALIZED (SELECT doc_id, min(p) AS a, max(p) + 50 AS b FROM runs GROUP BY doc_id, k),
piece AS (SELECT doc_id, a, substring(h, 2 * until + 1, 2 * (a - until)) AS x FROM (SELECT doc_id, a, lag(b, 1, 0) OVER (PARTITION BY doc_id ORDER BY a) AS until FROM span) JOIN s USING (doc_id)
  UNION ALL SELECT doc_id, z + 1, substring(h, 2 * z + 1) FROM (SELECT doc_id, max(b) AS z FROM span GROUP BY doc_id) JOIN s USING (doc_id)),
kept AS (SELECT doc_id, string_agg(x, '' ORDER BY a) AS kx FROM piece GROUP BY doc_id),
cut AS (SELECT doc_id, sum(b - a)::BIGINT AS n_removed, count(*)::BIGINT AS n_spans FROM span GROUP BY doc_id)
SELECT doc_id, (len(h) // 2)::BIGINT AS n_bytes, coalesce(n_removed, 0)::BIGINT AS n_removed, coalesce(n_spans, 0)::BIGINT AS n_spans, sha256(unhex(coalesce(kx, h))) AS kept_sha256
FROM s LEFT JOIN cut USING (doc_id) LEFT JOIN kept USING (doc_id)""",
    "op8_warc": """
WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
s AS (SELECT page_id, octet_length(encode(h))::BIGINT AS payload_bytes, sha1(h) AS payload_digest FROM p),
k AS (SELECT payload_digest, max(page_id) AS kept_id FROM s WHERE payload_bytes >= 1000 GROUP BY payload_digest)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN kept_id <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN kept_id <> page_id THEN kept_id END AS refers_to
FROM s LEFT JOIN k USING (payload_digest)""",
    "op9_near_dedup": r"""
WITH RECURSIVE d AS (SELECT doc_id, coalesce(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+'), []) AS w FROM documents),
s AS MATERIALIZED (SELECT DISTINCT doc_id, array_to_string(w[k : k + 4], ' ') AS g FROM d, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS u(k) WHERE len(w) > 0),
c AS MATERIALIZED (SELECT doc_id, count(*)::BIGINT AS n FROM s GROUP BY doc_id),
i AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS n FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL),
l AS MATERIALIZED (SELECT i.a, i.b FROM i JOIN c x ON x.doc_id = i.a JOIN c y ON y.doc_id = i.b WHERE 100 * i.n >= 85 * (x.n + y.n - i.n)),
e AS MATERIALIZED (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
r AS (SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT r.a, e.b FROM r JOIN e ON e.a = r.b),
f AS (SELECT a AS doc_id, min(b) AS component_id FROM r GROUP BY a)
SELECT d.doc_id, coalesce(c.n, 0)::BIGINT AS n_shingles, component_id, d.doc_id = component_id AS kept FROM d LEFT JOIN c USING (doc_id) JOIN f USING (doc_id)""",
    "op10_decontaminate": f"""
WITH d AS (SELECT doc_id, coalesce({_FOLDED.format('text')}, []) AS w FROM documents),
b AS (SELECT item_id, {_FOLDED.format('text')} AS w FROM benchmark),
bw AS (SELECT DISTINCT item_id, least(len(w), 10) AS n, array_to_string(w[k : k + least(len(w), 10) - 1], ' ') AS g
  FROM b, unnest(range(1, greatest(len(w) - 10, 0) + 2)) AS u(k) WHERE len(w) > 0),
sizes AS (SELECT DISTINCT n FROM bw),
dw AS (SELECT doc_id, n, k, array_to_string(w[k : k + n - 1], ' ') AS g FROM d, sizes, unnest(range(1, len(w) - n + 2)) AS u(k) WHERE len(w) >= n),
hits AS (SELECT doc_id, n, k, item_id FROM dw JOIN bw USING (n, g)),
words AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM hits, unnest(range(k, k + n)) AS u(p) GROUP BY doc_id),
items AS (SELECT doc_id, count(DISTINCT item_id) AS n_items, string_agg(DISTINCT item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR) AS ids FROM hits GROUP BY doc_id)
SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
  sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN words USING (doc_id) LEFT JOIN items USING (doc_id)""",
}
