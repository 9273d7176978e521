"""Bounded, repeatable samples of labelled rows for the models trained here."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from basketgrove.llm.shared import discard, materialise

#: Longer texts are left out of training samples only; they are scored whole like all others.
MAX_TRAIN_BYTES = 1 << 18
#: Bytes of all texts of a sample, which the driver holds; every label has an equal part of it.
MAX_SAMPLE_BYTES = 96 << 20


def held_out(doc_id: Column, folds: int, fold: int) -> Column:
    """True where crc32 of the id's text leaves ``fold``; a null id is not held out."""
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(folds)) == fold, F.lit(False))


def class_sample(rows: DataFrame, key: str, label: str, per_class: int, seed: int = 7) -> tuple[DataFrame, list[tuple]]:
    """At most ``per_class`` rows of each label, those of the smallest hash of the key, with their ``nth``; and
    the labels with their numbers of rows, the commonest first. One pass counts, and one takes the rows below a
    hash that lets half as many again through, so that few rows are ranked however many a label has."""
    counts = [(r[0], r[1]) for r in rows.groupBy(label).count().orderBy(F.desc("count"), label).collect()]
    span = 1 << 30
    limits = {value: min(span, span * (3 * per_class // 2 + 200) // n) for value, n in counts}
    order = F.xxhash64(F.col(key), F.lit(seed))
    if not limits:
        return rows.withColumn("nth", F.lit(1)).limit(0), counts
    limit = F.element_at(F.create_map(*(F.lit(x) for pair in limits.items() for x in pair)), F.col(label))
    ranked = rows.filter(F.pmod(order, F.lit(span)) < limit).withColumn("nth", F.row_number().over(Window.partitionBy(label).orderBy(F.pmod(order, F.lit(span)), key)))
    return ranked.filter(F.col("nth") <= per_class), counts


def sampled_texts(docs: DataFrame, chosen: DataFrame, on: list[str], label: str, n_labels: int, budget: int = MAX_SAMPLE_BYTES) -> list[tuple]:
    """(key, text, label) of the chosen rows in order of the key: of each label the first by ``nth`` whose texts
    fit its part of ``budget``, and one at least. The texts meet their bound before they reach the driver."""
    key = on[0]
    found = materialise(docs.filter(F.octet_length("text") <= MAX_TRAIN_BYTES).join(F.broadcast(chosen), on).select(key, "text", label, "nth").dropDuplicates([key]))
    sizes = found.select(key, label, "nth", F.octet_length("text").alias("size"))
    before = F.sum("size").over(Window.partitionBy(label).orderBy("nth", key).rowsBetween(Window.unboundedPreceding, -1))
    fits = sizes.withColumn("before", F.coalesce(before, F.lit(0))).filter((F.col("before") == 0) | (F.col("before") + F.col("size") <= budget // max(n_labels, 1))).select(key)
    rows = sorted((r[0], r[1], r[2]) for r in found.join(F.broadcast(fits), key).select(key, "text", label).collect())
    discard(found)
    return rows


def labelled_texts(docs: DataFrame, labels: DataFrame, label: str, per_class: int) -> list[tuple[str, int]]:
    """(text, label) of a class sample outside the held-out fold. A document with several labels takes
    the largest; rows without text or label are left out. At most 2 * per_class rows reach the driver."""
    known = labels.filter(~held_out(F.col("doc_id"), 5, 0)).groupBy("doc_id").agg(F.max(label).alias("label")).filter("label in (0, 1) and doc_id is not null")
    chosen, counts = class_sample(known, "doc_id", "label", per_class)
    return [(t, int(q)) for _, t, q in sampled_texts(docs.select("doc_id", "text"), chosen, ["doc_id"], "label", len(counts))]
