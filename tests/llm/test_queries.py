"""The registered queries and the whole pipeline against plain versions, row by row and window by window."""

import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from basketgrove.llm import langid, licenses, near_dedup, packing, quality_knn, queries, sampling, toxicity

D = "/root/testdata/sf0.001"


def documents(spark, *columns):
    return [tuple(r) for r in spark.read.parquet(f"{D}/documents.parquet").select(*columns).collect()]


def left_out(doc_id, folds, fold):
    return zlib.crc32(str(doc_id).encode()) % folds == fold


def sigmoid(x):
    return 1 / (1 + np.exp(-x))


def logit_by_hand(net, words):
    """One window, word by word, in double precision."""
    p = {k: v.astype(np.float64) for k, v in net.p.items()}
    h = toxicity.HIDDEN
    x = []
    for w in words:
        padded = b" " + w + b" "
        grams = [int.from_bytes(padded[k : k + 3], "little") * 2654435761 % 2**32 >> 19 for k in range(len(padded) - 2)]
        x.append(np.concatenate([p["word"][net.vocab.get(w, 0)], sum(p["char"][g] for g in grams) / math.sqrt(len(grams))]))
    states = {}
    for side in "fb":
        state = np.zeros(h)
        for t in range(len(words)) if side == "f" else reversed(range(len(words))):
            a = x[t] @ p[f"w{side}"] + p[f"b{side}"]
            u = p[f"u{side}"]
            z = sigmoid(a[:h] + state @ u[:, :h])
            r = sigmoid(a[h : 2 * h] + state @ u[:, h : 2 * h])
            state = z * state + (1 - z) * np.tanh(a[2 * h :] + (r * state) @ u[:, 2 * h :])
            states[side, t] = state
    both = [np.concatenate([states["f", t], states["b", t]]) for t in range(len(words))]
    if not both:
        return float(p["bias"][0])
    weight = np.exp([np.tanh(s @ p["att"]) @ p["att_v"] for s in both])
    return float(sum(a * s for a, s in zip(weight / weight.sum(), both)) @ p["out"] + p["bias"][0])


def score_by_hand(model, text):
    words = re.findall(rb"[a-z0-9\x80-\xff@$*']+", (text or "").encode().lower())
    return sigmoid(max(logit_by_hand(model.net, words[s : s + toxicity.WINDOW]) for s in toxicity.window_starts(len(words))) - model.shift)


@pytest.fixture(scope="module")
def model(spark):
    docs = spark.read.parquet(f"{D}/documents.parquet").select("doc_id", "text")
    return toxicity.learn(docs, spark.read.parquet(f"{D}/labels.parquet").select("doc_id", "toxic"))


def test_toxicity_equals_windows_one_by_one(spark, model):
    texts = [t for _, t in documents(spark, "doc_id", "text")][:40] + [None, "", "  !", "one", "one two " * 12, "w%d x" * 40, "é" * 300]
    raw = [(t or "").encode() for t in texts]
    got = model.score(b"".join(raw), np.cumsum([0, *map(len, raw)]))
    assert got == pytest.approx([score_by_hand(model, t) for t in texts], abs=2e-3)


def test_op1_learns_nothing_from_held_out_labels(spark, tmp_path):
    rows = {r["doc_id"]: r for r in queries.op1_toxicity(spark, D).collect()}
    labels = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{D}/labels.parquet").collect()}
    assert set(rows) == {k for k, _ in documents(spark, "doc_id", "text")}
    assert all(r["held_out"] == left_out(k, 5, 0) and r["predicted"] == int(r["score"] >= 0.5) and 0 <= r["score"] <= 1 for k, r in rows.items())
    out = [k for k in labels if left_out(k, 5, 0) and k in rows]
    assert len(out) > 5 and np.mean([rows[k]["predicted"] == labels[k] for k in out]) >= 0.85
    spark.read.parquet(f"{D}/documents.parquet").withColumn("lang", F.lit("q")).withColumn("source", F.lit("q")).write.parquet(f"{tmp_path}/documents.parquet")
    away = F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(5)) == 0
    spark.read.parquet(f"{D}/labels.parquet").withColumn("toxic", F.when(away, 1 - F.col("toxic")).otherwise(F.col("toxic"))).write.parquet(f"{tmp_path}/labels.parquet")
    again = {r["doc_id"]: r["score"] for r in queries.op1_toxicity(spark, str(tmp_path)).collect()}
    assert again == pytest.approx({k: r["score"] for k, r in rows.items()})


def test_op2_folds_and_texts_without_letters(spark):
    rows = {r["doc_id"]: r for r in queries.op2_language_filters(spark, D).collect()}
    docs = documents(spark, "doc_id", "text", "lang")
    assert len(rows) == len(docs)
    for k, t, _ in docs:
        assert rows[k]["held_out"] == left_out(k, 4, 2) and (rows[k]["lang_pred"] == "und") == (not any(c.isalpha() for c in t or ""))
    out = [rows[k]["lang_pred"] == lang for k, _, lang in docs if left_out(k, 4, 2) and lang]
    assert len(out) > 20 and np.mean(out) > 0.9
    learned = {lang for k, _, lang in docs if lang and not left_out(k, 4, 2)}
    assert {r["lang_pred"] for r in rows.values()} <= learned | {"und"}


def test_op2_counts_equal_sets(spark):
    """The bit-sliced filters and a set of slots for each language count the same n-grams of whole texts."""
    docs = spark.read.parquet(f"{D}/documents.parquet").select("doc_id", "text", "lang")
    m = langid.learn(docs.filter(~sampling.held_out(F.col("doc_id"), 4, 2)), per_lang=50)
    members = []
    for k in range(len(m.langs)):
        mask = m.masks[k // langid.WORD]
        members.append({int(s) for s in np.flatnonzero(mask >> mask.dtype.type(k % langid.WORD) & mask.dtype.type(1))})
    for _, t, _ in docs.limit(25).collect():
        raw = (t or "").encode()
        grams = langid.grams(raw)
        pairs = list(zip(*(s.tolist() for s in langid.slots(grams, m.size)))) if len(grams) else []
        want = [max(sum(a in own and b in own for a, b in pairs) - len(pairs) * rate, 0) / (1 - rate) for own, rate in zip(members, m.false_rate)]
        assert m.corrected(raw, np.array([0, len(raw)]))[0] == pytest.approx(want)


def test_op4_equals_naive_cosines(spark):
    rows = {r["doc_id"]: r for r in queries.op4_quality_neighbours(spark, D).collect()}
    docs = spark.read.parquet(f"{D}/documents.parquet").select("doc_id", "text")
    m = quality_knn.learn(docs, spark.read.parquet(f"{D}/labels.parquet").select("doc_id", "quality"))
    reference = m.reference.astype(np.float64)
    for k, t in documents(spark, "doc_id", "text"):
        raw = (t or "").encode()
        counts = quality_knn.term_counts(raw, np.array([0, len(raw)]))[0].astype(np.float64)
        want = m.share
        if counts.any():
            x = np.log1p(counts) * m.idf
            y = (x / np.linalg.norm(x)) @ m.axes
            cosine = [sum(y * r) / max(np.linalg.norm(y), 1e-9) for r in reference]
            near = sorted(range(len(cosine)), key=lambda j: -cosine[j])[: quality_knn.K]
            w = [max(cosine[j], 0) ** quality_knn.POWER * m.votes[j] for j in near]
            want = sum(v * m.label[j] for v, j in zip(w, near)) / sum(w)
        r = rows[k]
        assert r["score"] == pytest.approx(want, abs=5e-3)
        assert r["held_out"] == left_out(k, 5, 0) and r["predicted"] == int(r["score"] >= 0.3)


def test_op5_base_columns_equal_regular_expressions(spark):
    rows = {r["doc_id"]: r for r in queries.op5_license_scan(spark, D).collect()}
    for k, t in documents(spark, "doc_id", "text"):
        words = re.findall(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub(rb"[A-Z]", lambda x: x[0].lower(), (t or "").encode()))
        at = [(i, label) for p, label in licenses.PHRASES.items() for i in range(len(words)) if words[i : i + len(p.split())] == p.encode().split()]
        r = rows[k]
        assert (r["n_words"], r["n_base"], r["first_word"], r["last_word"]) == (len(words), len(at), min((i for i, _ in at), default=None), max((i for i, _ in at), default=None))
        assert r["base_labels"] == ",".join(sorted({x for _, x in at})) and {x for _, x in at} <= set(filter(None, r["labels"].split(","))) and 0 <= r["score"] <= 1


def ids_of(texts):
    from tokenizers import Tokenizer

    return [[*e.ids, 2] for e in Tokenizer.from_file(packing.public_vocabulary()).encode_batch(texts, add_special_tokens=False)]


def check_pieces(rows, ids):
    """Every id in one piece; sequences gapless and full but for a few."""
    by_doc, by_sequence = defaultdict(list), defaultdict(list)
    for r in rows:
        own = ids[r["doc_id"]]
        assert r["doc_tokens"] == len(own) and r["ids_crc32"] == zlib.crc32(np.array(own[r["start"] : r["start"] + r["length"]], "<u4").tobytes())
        by_doc[r["doc_id"]].append((r["start"], r["length"]))
        by_sequence[r["sequence_id"]].append((r["offset"], r["length"]))
    assert set(by_doc) == set(ids)
    for k, pieces in [*by_doc.items(), *by_sequence.items()]:
        at = 0
        for start, n in sorted(pieces):
            assert start == at
            at += n
    assert all(sum(n for _, n in by_doc[k]) == len(x) for k, x in ids.items())
    assert all(sum(n for _, n in p) <= 4096 for p in by_sequence.values()) and sum(map(len, ids.values())) > 0.9 * 4096 * (len(by_sequence) - 12)


def test_op6_pieces_are_the_documents(spark):
    docs = documents(spark, "doc_id", "text")
    check_pieces(queries.op6_pack(spark, D).collect(), dict(zip([k for k, _ in docs], ids_of([t or "" for _, t in docs]))))


def piped_by_hand(rows, model, items):
    """The texts that reach packing, by id."""
    rows = sorted((k, t) for k, t in rows if score_by_hand(model, t) < corpus_pipeline.TOXIC)
    sets = {}
    for k, t in rows:
        w = near_dedup.words_of((t or "").encode())
        sets[k] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()
    label = {k: k for k in sets}

    def root(x):
        while label[x] != x:
            x = label[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and (both := len(sets[a] & sets[b])) and 100 * both >= 80 * (len(sets[a]) + len(sets[b]) - both):
                label[max(root(a), root(b))] = min(root(a), root(b))
    rows = [(k, (t or "").encode()) for k, t in rows if root(k) == k]
    least = {}
    for k, t in rows:
        for i in range(len(t) - 49):
            least.setdefault(t[i : i + 50], k)
    out = {}
    for k, t in rows:
        gone = bytearray(len(t))
        for i in range(len(t) - 49):
            if least[t[i : i + 50]] < k:
                gone[i : i + 50] = b"\1" * 50
        cut = bytes(b for b, g in zip(t, gone) if not g)
        words = re.findall(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub(rb"[A-Z]", lambda x: x[0].lower(), cut.decode(errors="ignore").encode()))
        windows = {n: {tuple(words[i : i + n]) for i in range(len(words) - n + 1)} for n in {n for n, _ in items}}
        if not any(w in windows[n] for n, w in items):
            out[k] = cut.decode(errors="ignore")
    return out


def test_pipeline_equals_a_plain_version(spark, model):
    items = set()
    for r in spark.read.parquet(f"{D}/benchmark.parquet").collect():
        w = re.findall(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub(rb"[A-Z]", lambda x: x[0].lower(), (r["text"] or "").encode()))
        n = min(10, len(w))
        items |= {(n, tuple(w[i : i + n])) for i in range(len(w) - n + 1)} if n else set()
    docs = documents(spark, "doc_id", "text")
    kept = piped_by_hand(docs, model, items)
    assert 0 < len(kept) < len(docs)
    check_pieces(corpus_pipeline.run(spark, D).collect(), dict(zip(kept, ids_of(list(kept.values())))))


def odd_tables(spark, path, rows):
    schema = "doc_id long, text string, lang string, source string, n_chars long, score double, n_hit string, offset long"
    spark.createDataFrame(rows, schema).repartition(3).write.parquet(f"{path}/documents.parquet")
    for name in ("labels", "benchmark"):
        spark.read.parquet(f"{D}/{name}.parquet").write.parquet(f"{path}/{name}.parquet")
    return str(path)


def test_pipeline_on_nulls_repeats_and_clashing_columns(spark, tmp_path):
    long, other = " ".join(f"word{k}" for k in range(400)), " ".join(f"other{k}" for k in range(300))
    texts = [(None, "a row without an id stays as it is"), (1, None), (2, ""), (2, ""), (3, " \n "), (4, long), (4, long), (5, long), (6, other + long[-700:] + " and more of it"), (7, "ü" * 60 + " kept once"), (8, "short one")]
    d = odd_tables(spark, tmp_path, [(k, t, None, None if (k or 0) % 2 else "s", None, 777.0, "x", 5) for k, t in texts])
    docs = spark.read.parquet(f"{d}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[:4]:
        out = stage(spark, docs, d)
        assert out.columns == docs.columns and out.schema["score"].dataType == docs.schema["score"].dataType
        rows = out.collect()
        assert {(r["score"], r["n_hit"], r["offset"]) for r in rows} <= {(777.0, "x", 5)}
        docs = spark.createDataFrame(rows, docs.schema)
    assert Counter(r["doc_id"] for r in docs.collect()) == {None: 1, 1: 1, 2: 1, 3: 1, 4: 1, 7: 1, 8: 1, 6: 1}
    assert docs.filter("doc_id = 6").first()["text"] == other + " and more of it"
    pieces = corpus_pipeline.run(spark, d)
    assert {r["doc_id"] for r in pieces.select("doc_id").distinct().collect()} == {None, 1, 2, 3, 4, 6, 7, 8}


def test_pipeline_on_an_empty_table(spark, tmp_path):
    assert corpus_pipeline.run(spark, odd_tables(spark, tmp_path, [])).count() == 0


def test_digest_of_items(spark):
    rows = queries.op10_decontaminate(spark, D).collect()
    flagged = [r for r in rows if r["contaminated"]]
    assert flagged and all(r["items_sha256"] == hashlib.sha256(b"").hexdigest() for r in rows if not r["n_items"])
