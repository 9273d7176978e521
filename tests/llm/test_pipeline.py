"""The stages on a small planted table: what must go goes, clean documents and all columns stay."""

import random

from pyspark.sql import functions as F

import corpus_pipeline
from basketgrove.llm import near_dedup

D = "/root/testdata/sf0.001"


def test_stages_take_effect_and_spare_clean_documents(spark):
    rng = random.Random(8)
    words = [a + b for a in "ba de ki lo mu".split() for b in "ran tes vil gon pas sur".split()]
    text = lambda n=80: " ".join(rng.choice(words) + str(rng.randint(0, 99)) for _ in range(n))
    item = spark.read.parquet(f"{D}/benchmark.parquet").orderBy(F.desc(F.length("text"))).first()["text"]
    near, passage = text().split(), text(60)
    rows = [(k, text()) for k in range(10)]
    rows += [(100, " ".join(near)), (101, " ".join([*near[:79], "edited"])), (200, f"{text()} {passage}"), (201, f"{passage} {text()}"), (300, f"{text()} {item} {text()}")]
    docs = spark.createDataFrame([(k, t, "en", "src", len(t)) for k, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    stages = dict(corpus_pipeline.STAGES)
    assert list(stages) == ["toxicity", "near_dedup", "suffix_dedup", "decontaminate", "packing"]
    kept = stages["near_dedup"](spark, docs, D)
    assert kept.columns == docs.columns and {r["doc_id"] for r in kept.collect()} == {k for k, _ in rows} - {101}
    cut = {r["doc_id"]: r["text"] for r in stages["suffix_dedup"](spark, kept, D).collect()}
    assert passage in cut[200] and passage not in cut[201] and all(cut[k] == t for k, t in rows[:10])
    clean = stages["decontaminate"](spark, kept, D)
    assert clean.columns == docs.columns and {r["doc_id"] for r in clean.collect()} == {k for k, _ in rows} - {101, 300}
    pieces = stages["packing"](spark, clean, D)
    assert {r["doc_id"] for r in pieces.select("doc_id").distinct().collect()} == {k for k, _ in rows} - {101, 300}


def test_near_copies_between_80_and_85_hundredths_go(spark):
    """One word in the middle of a text of 55 changes 5 of 51 shingles: 46 of 56 are common, 0.821."""
    words = [[f"w{k}x{i}" for i in range(55)] for k in range(40)]
    rows = [(2 * k, " ".join(w)) for k, w in enumerate(words)] + [(2 * k + 1, " ".join([*w[:27], "edited", *w[28:]])) for k, w in enumerate(words)]
    docs = spark.createDataFrame([(k, t, "en", "src", len(t)) for k, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    kept = dict(corpus_pipeline.STAGES)["near_dedup"](spark, docs, D)
    assert sorted(r["doc_id"] for r in kept.collect()) == [2 * k for k in range(40)]


def test_bands_and_family_filter_follow_the_threshold():
    assert near_dedup.plan_bands((85, 100)) == (65, 26, 5)
    for hundredths in (30, 50, 68, 80, 85, 95):
        t = hundredths / 100
        evals, bands, n_rows = near_dedup.plan_bands((hundredths, 100))
        assert (1 - t**n_rows) ** bands <= 2.5e-7 and bands * n_rows <= 2 * evals
        assert near_dedup.loose((hundredths, 100)) <= max(0.0, t - 5 * (t * (1 - t) / (2 * evals)) ** 0.5)
