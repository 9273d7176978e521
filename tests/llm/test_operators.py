"""Each operator against brute force or a round trip on small tables, with the cases its docstring defines."""

import hashlib
import io
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from basketgrove.llm import bwt, components, decontaminate, langid, licenses, near_dedup, packing, quality_knn, quality_rules, queries, suffix_dedup, toxicity, warc
from basketgrove.llm.sampling import held_out

D = "/root/testdata/sf0.001"
ODD = [(None, "null id"), (1, None), (2, ""), (3, " \n\t "), (4, "!!! ?? 123"), (5, "é ß " * 40), (6, "same text here for two rows " * 5), (6, "same text here for two rows " * 5), (7, "same text here for two rows " * 5), (8, "word " * 30_000)]
DOCS = "doc_id long, text string"


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, DOCS).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


@pytest.fixture(scope="module")
def texts(spark):
    return [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{D}/documents.parquet").select("doc_id", "text").collect()]


# 10: decontamination
def spans_by_brute_force(text, items, n=10):
    words = re.findall(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub(rb"[A-Z]", lambda m: m[0].lower(), (text or "").encode()))
    hit, found = set(), set()
    for item, t in items:
        w = re.findall(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub(rb"[A-Z]", lambda m: m[0].lower(), (t or "").encode()))
        size = min(n, len(w))
        for k in range(len(w) - size + 1 if size else 0):
            for j in range(len(words) - size + 1):
                if words[j : j + size] == w[k : k + size]:
                    hit.update(range(j, j + size))
                    found.add(str(item))
    return len(words), len(hit), sorted(found)


def test_decontamination_equals_brute_force_in_one_or_many_blocks(spark):
    rng = random.Random(3)
    word = lambda: rng.choice(["a", "B", "c", "été", "x1"])
    items = [(k, " ".join(word() for _ in range(rng.choice([2, 3, 5, 12])))) for k in range(6)] + [(90, None), (91, "?")]
    docs = [(100 + k, "  ".join(word() for _ in range(rng.randint(0, 60)))) for k in range(30)] + ODD[1:5]
    b = spark.createDataFrame(items, "item_id long, text string")
    d = spark.createDataFrame(docs, DOCS)
    want = sorted((k, *spans_by_brute_force(t, items)) for k, t in docs)
    for most, in_pass in ((10**6, 4), (4, 100), (4, 2), (1, 3)):
        got = decontaminate.scan(d, b, max_windows=most, pass_blocks=in_pass).collect()
        assert sorted((r["doc_id"], r["n_words"], r["n_hit"], r["items"]) for r in got) == want
    clean = {r["doc_id"] for r in decontaminate.scan(d, b, mode="documents").collect()}
    assert clean == {k for k, _, n, _ in want if not n}
    assert clean == {r["doc_id"] for r in decontaminate.scan(d, b, mode="documents", max_windows=4, pass_blocks=1).collect()}
    cut = decontaminate.scan(d, b, mode="spans")
    assert sorted(map(str, cut.collect())) == sorted(map(str, decontaminate.scan(d, b, mode="spans", max_windows=3, pass_blocks=2).collect()))
    assert cut.columns == d.columns and all(len(decontaminate.folded_words(r["text"])) == w - n for r, (_, w, n, _) in zip(sorted(cut.collect(), key=lambda r: r["doc_id"]), want))


def test_decontamination_edges(spark, odd, empty):
    b = spark.createDataFrame([(1, "benchmark words that nobody wrote")], "item_id long, text string")
    assert decontaminate.scan(odd, b).filter("contaminated").count() == 0
    assert decontaminate.scan(empty, b).count() == 0
    assert decontaminate.scan(odd, b.limit(0)).count() == len(ODD)
    clash = odd.withColumn("n_hit", F.lit("x"))
    assert dict(decontaminate.scan(clash, b).dtypes)["n_hit"] == "bigint"


# 5: licences
def test_automaton_gives_the_matching_statistics():
    rng = random.Random(1)
    for _ in range(40):
        t = {f"t{k}": " ".join(rng.choice("abc") for _ in range(rng.randint(1, 9))) for k in range(3)}
        a = licenses.SuffixAutomaton(t, {"a b": "ab"})
        words = [rng.choice(["a", "b", "c", "z"]) for _ in range(25)]
        found, runs = a.walk([a.vocab.get(w.encode(), -1) for w in words], 1)
        assert sorted(s for s, _ in found) == [k for k in range(24) if words[k : k + 2] == ["a", "b"]]
        # of every template: all its places of the longest run that ends at a word and can't go on
        want = set()
        for k, x in enumerate(t.values()):
            y = x.split()
            best = [max((n for n in range(1, i + 2) if f" {' '.join(words[i + 1 - n : i + 1])} " in f" {x} "), default=0) for i in range(25)]
            want |= {(k, i + 1, e, n) for i, n in enumerate(best) if n and (i == 24 or best[i + 1] <= n) for e in range(n, len(y) + 1) if y[e - n : e] == words[i + 1 - n : i + 1]}
        assert {(k, *m) for k, every in runs.items() for m in every} == want


def cover_by_brute_force(words, template, min_match):
    """Most template words in runs of min_match or more that both sides hold in the same order."""
    n, m = len(words), len(template)
    best = [[0] * (m + 1) for _ in range(n + 1)]
    for i in range(n + 1):
        for j in range(m + 1):
            x = max(best[i - 1][j] if i else 0, best[i][j - 1] if j else 0)
            size = 0
            while size < min(i, j) and words[i - 1 - size] == template[j - 1 - size]:
                size += 1
                if size >= min_match:
                    x = max(x, best[i - size][j - size] + size)
            best[i][j] = x
    return best[n][m] / m


def test_cover_equals_brute_force():
    for trial in range(300):
        rng = random.Random(trial)
        t = {f"t{k}": " ".join(rng.choice("abcd") for _ in range(rng.randint(4, 14))) for k in range(3)}
        a = licenses.SuffixAutomaton(t, {})
        words = [rng.choice(["a", "b", "c", "d", "z"]) for _ in range(rng.randint(0, 20))]
        score = licenses.judge(a, [w.encode() for w in words], 3, 0.5)[-1]
        assert score <= max(cover_by_brute_force(words, x.split(), 1) for x in t.values()) + 1e-9
        assert score >= max(cover_by_brute_force(words, x.split(), 3) for x in t.values()) - 1e-9


@pytest.mark.parametrize(
    ("text", "labels"),
    [
        ("This work is licensed under the Apache License", "apache"),
        ("This work is licensed under the terms of service of Foo", ""),
        ("Licensed under CC BY 4.0.", "cc-by"),
        ("Licensed under CC BY-NC 4.0.", "cc-by,cc-by-nc"),
        ("This work is licensed under a Creative Commons Zero v1.0 Universal License", "cc0"),
        ("This work is licensed under a Creative Commons Attribution 4.0 International License.", "cc-by"),
        ("This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.", "cc-by-nc"),
        ("This work is licensed under a Creative Commons Attribution-NonCommercial-ShareAlike 4.0 International License.", "cc-by-nc-sa"),
        ("licensed under the GNU General Public License, version 3", "gpl"),
    ],
)
def test_labels_of_short_notices(text, labels):
    automaton = licenses.SuffixAutomaton(licenses.TEMPLATES, licenses.PHRASES, licenses.NAMES)
    assert licenses.judge(automaton, licenses.folded_words(text), licenses.MIN_MATCH, licenses.MIN_COVER)[5] == labels


def test_templates_that_share_all_but_a_word_are_both_matched():
    a = licenses.SuffixAutomaton({"s": "x a b c d e", "t": "a b c d e y"}, {})
    _, runs = a.walk([a.vocab.get(w, -1) for w in b"x a b c d e q".split()], 4)
    assert runs == {0: [(6, 6, 6)], 1: [(6, 5, 5)]}


def test_a_run_that_a_template_holds_twice_chains_at_either_place():
    t = "a b c d e f g h p q r s t u a b c d e f g h v w"
    automaton = licenses.SuffixAutomaton({"t": t}, {})
    cover = lambda text: licenses.judge(automaton, text.encode().split(), 4, 0.5)[-1]
    assert cover("p q r s z a b c d e f g h z") == 12 / 24  # only its second place follows p q r s
    assert cover("z a b c d e f g h z p q r s") == 12 / 24  # only its first place goes before
    assert cover("z a b c d e f g h z") == 8 / 24  # one run of the text is not both places
    assert cover("e f g h p q r s t u a b c d e f g h v w") == 20 / 24 and cover(t) == 1.0
    assert cover("z e f g h p q z f g h v w z") == 11 / 24 and cover("z u a b c d e f g h p z") == 9 / 24
    assert cover("x y z") == 0.0


def test_licence_scan(spark, odd, empty):
    rows = [(1, "See: MIT License. Apache-License; CC BY, gnu General public license"), (2, licenses.TEMPLATES["bsd"]), (3, "x " + " ".join(licenses.TEMPLATES["isc"].split()[:8]))]
    got = {r["doc_id"]: r for r in licenses.scan(spark.createDataFrame(rows, DOCS)).collect()}
    assert (got[1]["n_base"], got[1]["first_word"], got[1]["last_word"], got[1]["base_labels"]) == (4, 1, 7, "apache,cc-by,gpl,mit")
    assert got[2]["labels"] == "bsd" and got[2]["score"] == 1.0 and got[2]["first_word"] is None
    assert got[3]["labels"] == "" and 0 < got[3]["score"] < 0.5
    assert licenses.scan(odd).count() == len(ODD) and licenses.scan(empty).count() == 0
    assert {r["score"] for r in licenses.scan(odd).filter("doc_id in (1, 2, 3)").collect()} == {0.0}


# 2 and 4 and 1: models
def test_language_filters(spark, odd, empty):
    docs = spark.read.parquet(f"{D}/documents.parquet").select("doc_id", "text", "lang")
    out = held_out(F.col("doc_id"), 4, 2)
    m = langid.learn(docs.filter(~out), per_lang=60)
    got = langid.predict(docs, m).filter(out).select((F.col("lang") == F.col("lang_pred")).cast("int").alias("ok")).agg(F.avg("ok")).first()[0]
    assert got > 0.95
    by = {r["doc_id"]: r for r in langid.predict(odd, m).collect()}
    assert all(by[k]["lang_pred"] == "und" and by[k]["score"] == 0 for k in (1, 2, 3, 4)) and by[5]["lang_pred"] != "und"
    assert langid.predict(empty, m).count() == 0
    assert {r["lang_pred"] for r in langid.predict(odd, langid.learn(docs.limit(0))).collect()} == {"und"}


def test_filters_hold_every_learned_gram():
    m = langid.LanguageFilters([("abcd efgh", "x"), ("mnop qrst", "y")])
    x = langid.grams(b" abcd efgh ")
    assert ((m.languages(x)[0] & 1) == 1).all() and m.corrected(b"abcd", np.array([0, 4]))[0, 0] > 0


@pytest.mark.parametrize("n_langs", [3, 64, 65, 150])
def test_filters_equal_sets_with_the_false_rate_taken_off(n_langs):
    rng = random.Random(n_langs)
    word = lambda k: "".join(rng.choice("abcdefghijklmnop"[k % 9 : k % 9 + 8]) for _ in range(6))
    texts = [(" ".join(word(k) for _ in range(30)), f"l{k:03d}") for k in range(n_langs) for _ in range(2)]
    m = langid.LanguageFilters(texts, size=1 << 14)
    slots_of = {lang: [set(), set()] for lang in m.langs}
    for t, lang in texts:
        for own, s in zip(slots_of[lang], langid.slots(langid.grams(f" {t} ".encode()), m.size)):
            own.update(s.tolist())
    filters = {lang: a | b for lang, (a, b) in slots_of.items()}
    probe = " ".join(word(1) for _ in range(40)).encode()
    g = langid.grams(probe)
    pairs = list(zip(*(s.tolist() for s in langid.slots(g, m.size))))
    want = []
    for lang in m.langs:
        rate = (len(filters[lang]) / m.size) ** 2
        hits = sum(a in filters[lang] and b in filters[lang] for a, b in pairs)
        want.append(max(hits - len(g) * rate, 0) / (1 - rate))
    got = m.corrected(probe, np.array([0, len(probe)]))[0]
    assert got == pytest.approx(want) and len(m.langs) == n_langs
    assert m.predict(texts[-1][0].encode(), np.array([0, len(texts[-1][0])]))[1][0] > 0


def test_samples_keep_their_bounds(spark):
    from basketgrove.llm import sampling

    rows = [(k, "x" * (100 + k), "often" if k % 50 else "rare") for k in range(1000)] + [(5000, None, "none"), (5000, "x", None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    chosen, counts = sampling.class_sample(docs.filter("lang is not null").select("doc_id", "lang"), "doc_id", "lang", 40)
    assert counts == [("often", 980), ("rare", 20), ("none", 1)]
    assert Counter(r["lang"] for r in chosen.collect()) == {"often": 40, "rare": 20, "none": 1}
    for budget, most in ((10**9, 61), (30_000, 40), (0, 2)):
        got = sampling.sampled_texts(docs, chosen, ["doc_id", "lang"], "lang", 3, budget)
        by = Counter(lang for _, _, lang in got)
        assert set(by) == {"often", "rare"} and len(got) <= most
        assert all(n == 1 or sum(len(t) for _, t, x in got if x == lang) <= budget // 3 for lang, n in by.items())


def test_quality_neighbours(spark, odd, empty):
    docs, labels = (spark.read.parquet(f"{D}/{t}.parquet") for t in ("documents", "labels"))
    m = quality_knn.learn(docs, labels, per_class=80)
    got = quality_knn.score(docs.select("doc_id", "text"), m).join(labels, "doc_id").select(((F.col("score") >= 0.3).cast("int") == F.col("quality")).cast("int").alias("ok")).agg(F.avg("ok")).first()[0]
    assert got > 0.85
    by = {r["doc_id"]: r["score"] for r in quality_knn.score(odd, m).collect()}
    assert by[6] == by[7] and by[1] == by[2] == pytest.approx(m.share) and all(0 <= x <= 1 for x in by.values())
    assert quality_knn.score(empty, m).count() == 0
    assert quality_knn.NeighbourVotes([]).score(b"ab", np.array([0, 2]))[0] == 0.5


def test_exact_cosine_votes():
    texts = [(f"good plain words number {k} of text", 1) for k in range(30)] + [(f"BAD!! | {k} $$$ %%% &&&", 0) for k in range(30)]
    m = quality_knn.NeighbourVotes(texts)
    for t, want in (("good plain words of text", 1), ("BAD!! $$$ | %%%", 0)):
        raw = t.encode()
        assert (m.score(raw, np.array([0, len(raw)]))[0] > 0.5) == bool(want)


def test_gradients_of_the_network():
    rng = np.random.default_rng(0)
    net = toxicity.GatedReader({b"aa": 1, b"bb": 2, b"cc": 3})
    for k in net.p:
        net.p[k] = (rng.standard_normal(net.p[k].shape) * 0.4).astype(np.float64)
    windows, y = [[b"aa", b"bb", b"cc", b"dd"], [b"cc", b"aa"]], np.array([1.0, 0.0])

    def loss():
        import copy

        return copy.deepcopy(net).step(windows, y, {"t": 0}, 0.0)

    # a step of rate r along Adam's first direction moves every parameter by r against the gradient's sign
    before = {k: v.copy() for k, v in net.p.items()}
    net.step(windows, y, {"t": 0}, 1e-9)
    sign = {k: np.sign(before[k] - net.p[k]) for k in before}
    net.p = before
    for key in ("out", "att", "att_v", "uf", "ub", "wf", "wb", "bf"):
        at = np.unravel_index(np.argmax(np.abs(sign[key])), sign[key].shape)
        base = before[key][at]
        before[key][at] = base + 1e-4
        up = loss()
        before[key][at] = base - 1e-4
        down = loss()
        before[key][at] = base
        assert np.sign(up - down) == sign[key][at], key


def test_toxicity_learns_words_and_keeps_clean_texts(odd, empty):
    rng = random.Random(2)
    clean = [" ".join(rng.choice("the sun moon tree river stone house green".split()) for _ in range(60)) for _ in range(60)]
    toxic = [" ".join([*c.split()[:20], "nastyword", *c.split()[20:]]) for c in clean[:40]]
    m = toxicity.ToxicityModel([(t, 0) for t in clean] + [(t, 1) for t in toxic])
    for t, want in ((clean[5], 0), (toxic[5], 1), (clean[7] + " " + clean[8] + " NastyWord!", 1)):
        raw = t.encode()
        assert (m.score(raw, np.array([0, len(raw)]))[0] >= 0.5) == bool(want)
    got = quality_knn.score(odd, m).collect()
    assert len(got) == len(ODD) and all(0 <= r["score"] <= 1 for r in got) and quality_knn.score(empty, m).count() == 0
    wordless = toxicity.ToxicityModel([("", 0), (" !", 0), ("bad words", 1), ("bad words here", 1)])
    assert wordless.score(b"bad", np.array([0, 0, 3])).tolist() == [0.5, 0.5]
    assert toxicity.ToxicityModel([("a", 0)]).score(b"x", np.array([0, 1]))[0] == 0.0


def test_all_windows_overlap_and_reach_the_end():
    for n in (0, 1, 24, 25, 36, 100, 1001):
        starts = toxicity.window_starts(n)
        assert starts[0] == 0 and (n <= 24 or starts[-1] == n - 24) and all(b - a <= 12 for a, b in zip(starts, starts[1:]))


# 3: quality rules
def measures(text):
    t = text or ""
    words = re.findall(r"[^\x20\x09-\x0D]+", t)
    lines = [x for x in t.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    c = Counter(tuple(words[k : k + 5]) for k in range(len(words) - 4))
    rep = {p for k in range(len(words) - 4) if c[tuple(words[k : k + 5])] > 1 for p in range(k, k + 5)}
    return len(words), sum(map(len, words)), sum(t.count(x) for x in "#*$%&|<>"), len(lines) - len(set(lines)), len(rep)


def test_quality_measures_and_order(spark, odd, texts, empty):
    rng = random.Random(5)
    rows = [*ODD[:-1], *texts[:40], *((1000 + k, " ".join(rng.choice("ab") for _ in range(40)) + "\n x\n x") for k in range(20))]
    d = spark.createDataFrame(rows, DOCS)
    got = quality_rules.cascade(d, order=list(quality_rules.RULES)).collect()
    want = Counter((k, *measures(t)) for k, t in rows)
    assert Counter((r["doc_id"], r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) for r in got) == want
    other = quality_rules.cascade(d, order=list(quality_rules.RULES)[::-1]).collect()
    key = lambda r: (r["doc_id"] is None, r["doc_id"] or 0, r["n_words"], r["kept"])
    assert sorted(map(key, got)) == sorted(map(key, other))
    order = quality_rules.order_rules(d, rows=50)
    gains = [share / cost for _, share, cost in order]
    assert {n for n, _, _ in order} == set(quality_rules.RULES) and gains == sorted(gains, reverse=True)
    assert quality_rules.cascade(empty).count() == 0


def test_cascade_goes_by_what_is_left():
    a = [[True, False, True]] * 5 + [[False, True, True]] * 3 + [[False, False, False]] * 2
    assert quality_rules.greedy_order(a, [1, 1, 1]) == [(2, 0.8), (0, 0.0), (1, 0.0)]
    assert quality_rules.greedy_order(a, [1, 1, 10]) == [(0, 0.5), (1, 0.6), (2, 0.0)]
    assert quality_rules.greedy_order([], [2, 1]) == [(1, 0.0), (0, 0.0)]


def test_sample_of_rules_comes_from_everywhere(spark, monkeypatch):
    seen = []
    create = spark.createDataFrame
    docs = spark.range(0, 4000, 1, 8).select(F.concat(F.lit("row "), F.col("id")).alias("text"))
    monkeypatch.setattr(type(spark), "createDataFrame", lambda self, rows, schema: seen.extend(rows) or create(rows, schema))
    quality_rules.order_rules(docs, rows=400)
    ids = [int(r[0].split()[1]) for r in seen]
    assert len(ids) == 400 and all(20 <= sum(lo <= k < lo + 500 for k in ids) <= 80 for lo in range(0, 4000, 500))


def test_quality_rules_run_no_python(spark):
    plan = queries.op3_quality_rules(spark, D)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Arrow|Pandas", plan) and "Exchange" not in plan


# 6: packing
def test_slots_are_a_bijection_near_their_targets():
    for trial in range(40):
        rng = random.Random(trial)
        totals = [rng.choice([1, 3, 64, 100, 5000, 20000]) for _ in range(rng.randint(1, 6))]
        q = rng.choice([16, 64, 256])
        m = packing.Mixture(totals, None if trial % 2 else [rng.random() for _ in totals], length=256, quantum=q)
        cover, had = defaultdict(int), defaultdict(Counter)
        for s, total in enumerate(totals):
            x = 0
            while x < total:
                n = min(rng.randint(1, 300), total - x)
                pieces = list(m.pieces(s, x, n))
                assert sum(p[2] for p in pieces) == n
                for w, o, size in pieces:
                    had[w][s] += size
                    for i in range(o, o + size):
                        cover[w, i] += 1
                x += n
        assert set(cover.values()) == {1} and all((w, i) in cover for w, c in had.items() for i in range(sum(c.values())))
        if trial % 2:
            done = Counter()
            for w in sorted(had)[:-1]:
                done += had[w]
                for s, total in enumerate(totals):
                    assert abs(done[s] - sum(done.values()) * total / sum(totals)) <= (len(totals) + 1) * q


def test_slots_equal_a_sequential_deficit_round_robin():
    """One slot after the other to the source that is furthest behind its share, with what it is owed carried on."""
    for trial in range(60):
        rng = random.Random(trial)
        totals = sorted((16 * rng.choice([1, 2, 2, 7, 30, 31, rng.randint(1, 90)]) for _ in range(rng.randint(1, 9))), reverse=True)
        m = packing.Mixture(totals, length=64, quantum=16)
        n = [t // 16 for t in totals]
        served = [0] * len(n)
        for at in range(sum(n)):
            if at % 7 == 0:
                owed = m.deficit(at)
                assert owed == pytest.approx([at * x / sum(n) - y for x, y in zip(n, served)]) and all(abs(x) <= len(n) for x in owed)
            s = min((k for k in range(len(n)) if served[k] < n[k]), key=lambda k: ((served[k] + 0.5) / n[k], k))
            assert m.slot(s, np.array([served[s]])).tolist() == [at]
            served[s] += 1


def test_pack_of_many_sources(spark):
    docs = spark.createDataFrame([(k, "some words " * (k % 7), f"s{k % 300}" if k % 300 else None, "x") for k in range(900)], "doc_id long, text string, source string, offset string").repartition(5)
    got = packing.pack(docs, packing.public_vocabulary(), length=64, quantum=16).collect()
    by = defaultdict(list)
    for r in got:
        by[r["sequence_id"]].append((r["offset"], r["length"]))
    for pieces in by.values():
        at = 0
        for offset, length in sorted(pieces):
            assert offset == at
            at += length
        assert at <= 64
    assert sorted(by) == list(range(len(by))) and len({r["doc_id"] for r in got}) == 900


def test_pack_round_trip(spark, odd):
    from tokenizers import Tokenizer

    path = packing.public_vocabulary()
    t = Tokenizer.from_file(path)
    docs = odd.withColumn("doc_id", F.monotonically_increasing_id()).withColumn("source", F.when(F.col("doc_id") % 3 > 0, F.concat(F.lit("s"), F.col("doc_id") % 3)))
    docs = spark.createDataFrame(docs.collect(), docs.schema)
    got = packing.pack(docs, path, with_ids=True).collect()
    by, seq = defaultdict(list), defaultdict(list)
    for r in got:
        by[r["doc_id"]].append(r)
        seq[r["sequence_id"]].append((r["offset"], r["length"]))
    for r in docs.collect():
        ids = np.array([*t.encode(r["text"] or "", add_special_tokens=False).ids, 2], "<u4")
        pieces = sorted(by[r["doc_id"]], key=lambda p: p["start"])
        assert b"".join(p["ids"] for p in pieces) == ids.tobytes() and all(p["doc_tokens"] == len(ids) and p["ids_crc32"] == zlib.crc32(p["ids"]) for p in pieces)
    for pieces in seq.values():
        end = 0
        for o, n in sorted(pieces):
            assert o == end
            end += n
        assert end <= packing.LENGTH
    assert packing.pack(docs.limit(0), path).count() == 0


def test_cached_words_encode_as_whole_texts():
    from tokenizers import Tokenizer

    path = packing.public_vocabulary()
    texts = ["a<|endoftext|>b <|startoftext|>", "İSTANBUL ΑΣ Σ é é 'S it's \x1cq", "", " \n\t ", "\u0085①²½ a​b", "cats' dogs. x<| y<|endoftext|>! Ça!? 12.5", "É" * 50 + ")))"]
    want = [[*e.ids, 2] for e in Tokenizer.from_file(path).encode_batch(texts, add_special_tokens=False)]
    assert [x.tolist() for x in packing.WordEncoder(path, 2).encode([t.encode() for t in texts])] == want


# 7: suffixes
def random_strings(trial):
    rng = random.Random(trial)
    depth = rng.choice([1, 2, 3, 5, 10, 11, 20])
    strings = [bytes(rng.choice(b"ab\x00c"[: rng.randint(1, 4)]) for _ in range(rng.randint(0, 45))) for _ in range(rng.randint(1, 12))]
    return depth, strings, np.array([rng.randint(0, 4) for _ in strings]), np.array([rng.randint(0, 4) for _ in strings])


def test_merged_transforms_find_all_repeats():
    for trial in range(200):
        depth, strings, owners, shards = random_strings(trial)
        least = {}
        for s, o in zip(strings, owners):
            for i in range(len(s) - depth + 1):
                least[s[i : i + depth]] = min(least.get(s[i : i + depth], 99), o)
        want = [i + depth <= len(s) and least[s[i : i + depth]] < o for s, o in zip(strings, owners) for i in range(len(s))]
        assert bwt.repeats(strings, owners, shards, depth).tolist() == want


def test_merge_orders_suffixes_and_gives_common_prefixes():
    for trial in range(100):
        _, strings, _, shards = random_strings(trial)
        raw, sizes = b"".join(strings), np.array([len(s) for s in strings])
        symbol_at, starts = bwt.alphabet(raw, 1) if raw else np.zeros(0, np.uint32), np.cumsum(sizes) - sizes
        held = [bwt.shard(symbol_at, starts[shards == k], sizes[shards == k], 1) for k in np.unique(shards)]
        source, where, common = bwt.merge([bwt.transform(s, 6) for s in held], 6)
        suffixes = [held[k].symbols[w:].tolist() for k, w in zip(source, where)]
        heads = [x[: x.index(0)][:6] for x in suffixes]
        assert heads == sorted(heads) and sorted(zip(source.tolist(), where.tolist())) == [(k, w) for k, s in enumerate(held) for w in range(len(s.symbols))]
        for x, y, n in zip(heads, heads[1:], common[1:].tolist()):
            same = next((i for i, (p, q) in enumerate(zip(x, y)) if p != q), min(len(x), len(y)))
            assert n == same or (x == y and n == 6)


def removed_by_brute_force(rows, n=50):
    rows = [(k, (t or "").encode()) for k, t in rows]
    least = {}
    for k, t in rows:
        for i in range(len(t) - n + 1 if k is not None else 0):
            g = t[i : i + n]
            least[g] = min(least.get(g, k), k)
    out = []
    for k, t in rows:
        gone = bytearray(len(t))
        for i in range(len(t) - n + 1 if k is not None else 0):
            if least[t[i : i + n]] < k:
                gone[i : i + n] = b"\1" * n
        kept = bytes(b for b, g in zip(t, gone) if not g)
        out.append((k, len(t), sum(gone), sum(1 for i in range(len(t)) if gone[i] and (not i or not gone[i - 1])), hashlib.sha256(kept).hexdigest()))
    return Counter(out)


@pytest.mark.parametrize(("merge_bytes", "spread"), [(suffix_dedup.MERGE_BYTES, suffix_dedup.SPREAD), (700, 64), (700, 2), (suffix_dedup.MERGE_BYTES, 3)])
def test_suffix_dedup_equals_brute_force(spark, texts, merge_bytes, spread):
    rng = random.Random(1)
    passage = " ".join(rng.choice("lorem ipsum dolor sit amet ät".split()) for _ in range(40))
    rows = [*ODD[:-1], (9, "ab" * 400), (10, "x" + "ab" * 300), *texts[:60], *((2000 + k, f"{rng.random()} {passage} {rng.random()} tail") for k in range(12))]
    rows += [(2003, f"another text of one id {passage}"), (2003, passage[20:] + " and so on"), (1999, passage[:120] + passage[60:] * 2)]
    got = suffix_dedup.mark(spark.createDataFrame(rows, DOCS).repartition(9), merge_bytes=merge_bytes, spread=spread).collect()
    assert Counter(tuple(r) for r in got) == removed_by_brute_force(rows)


def test_equal_windows_are_sent_once_by_their_bytes(monkeypatch):
    """Where all hashes are equal, only equal bytes are."""
    monkeypatch.setattr(suffix_dedup, "_chain", lambda h, loads, at, size: np.zeros(len(at), np.uint64))
    raw = b"a" * 50 + b"b" * 50 + b"a" * 50 + b"a" * 51 + bytes(8)
    at, size, ids = np.array([0, 50, 100, 150]), np.array([50, 50, 50, 51]), np.array([1, 2, 3, 4])
    assert suffix_dedup.sent_once(np.zeros(4, np.uint64), ids, at, size, suffix_dedup._view(raw), 50).tolist() == [False, False, True, False]


def test_op7_query_equals_brute_force(spark):
    rows = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{D}/documents.parquet").select("doc_id", "text").collect()]
    assert Counter(tuple(r) for r in queries.QUERIES["op7_suffix_dedup"](spark, D).collect()) == removed_by_brute_force(rows)


def test_cut_keeps_rows_and_columns(spark, empty):
    text = "é" * 40 + " some words that stand here only once or twice, as it happens"
    d = spark.createDataFrame([(1, text, "x"), (2, "y" + text, None)], "doc_id long, text string, n_removed string")
    got = {r["doc_id"]: r for r in suffix_dedup.cut(d).collect()}
    assert got[1]["text"] == text and got[2]["text"] == "y" and suffix_dedup.cut(d).columns == d.columns
    assert suffix_dedup.cut(empty).count() == 0


# 8: WARC
def test_warc_round_trip_by_any_ranges(spark, tmp_path):
    big = "<p>" + "repeat " * 300
    rows = [(1, "http://a/é x", big), (2, "u", big), (3, None, None), (4, "u", "small"), (5, "u", "small"), (None, "u", big), (6, "u", "ü" * 700), (2, "u", big)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(2)
    manifest = warc.write(pages, f"file://{tmp_path}/w", archive_bytes=400)
    assert manifest.count() > 2
    for size in (7, 100, 10**6):
        got = warc.read(spark, manifest, range_bytes=size).collect()
        assert Counter(r["page_id"] for r in got) == Counter(r[0] for r in rows)
        for r in got:
            html = next(h for p, _, h in rows if p == r["page_id"]) or ""
            assert r["payload_bytes"] == len(html.encode()) and r["payload_digest"] == hashlib.sha1(html.encode()).hexdigest()
            if html == big:
                assert (r["record_type"], r["refers_to"]) == (("response", None) if r["page_id"] == 2 else ("revisit", 2))
            else:
                assert r["record_type"] == "response" and r["payload"].decode() == html
    assert warc.write(pages.limit(0), f"file://{tmp_path}/e").count() == 0


def test_reader_skips_what_only_looks_like_a_member():
    good = [warc.encode(k, "u", b"payload %d" % k * 50, None) for k in range(5)]
    raw = b"junk\x1f\x8b\x08junk" + good[0] + good[1] + zlib.compress(b"x") + b"\x1f\x8b\x08" + good[2] + good[3][:-20] + good[4]
    for step in (1, 13, 64, len(raw)):
        found = [at for s in range(0, len(raw), step) for at, _ in warc.members(io.BytesIO(raw), len(raw), s, min(s + step, len(raw)))]
        assert found == sorted(set(found)) and [raw.index(g) for g in (good[0], good[1], good[2], good[4])] == found


def test_strict_reader_loses_no_record_silently():
    rng = random.Random(4)
    good = [warc.encode(k, f"http://x/{k}", bytes(rng.randrange(32, 127) for _ in range(rng.randint(0, 300))), None) for k in range(8)]
    raw = b"".join(good)

    def read(raw, step, size=len(raw)):
        return [data for s in range(0, size, step) for _, data in warc.members(io.BytesIO(raw), size, s, min(s + step, size), strict=True)]

    whole = read(raw, len(raw))
    assert len(whole) == 8 and all(read(raw, step) == whole for step in (1, 50, 333, 1000))
    silent = 0
    for trial in range(400):
        at, step = rng.randrange(len(raw)), rng.choice([60, 333, 1000, len(raw)])
        broken = raw[:at] + bytes([raw[at] ^ (1 << rng.randrange(8))]) + raw[at + 1 :]
        try:
            silent += read(broken, step) != whole
        except warc.Damage:
            pass
    assert silent == 0
    for cut in (len(raw) - 1, sum(map(len, good[:3])), sum(map(len, good[:3])) + 5):
        with pytest.raises(warc.Damage):
            read(raw[:cut], 333)


def test_broken_archives_raise_and_targets_come_back(spark, tmp_path):
    rows = [(k, f"http://h/ä b?q=%20{k}\n" if k % 2 else f"http://h/{k}", "page " * k) for k in range(20)]
    manifest = warc.write(spark.createDataFrame(rows, "page_id long, url string, html string").coalesce(1).withColumn("payload", F.lit("x")), f"file://{tmp_path}/w")
    assert sorted((r["page_id"], r["url"]) for r in warc.read(spark, manifest).collect()) == [(k, u) for k, u, _ in rows]
    path = manifest.first()["path"].removeprefix("file://")
    raw = bytearray(open(path, "rb").read())
    raw[len(raw) // 2] ^= 0x55
    raw[len(raw) // 2 + 1] ^= 0x55
    open(path, "wb").write(raw)
    with pytest.raises(Exception, match="Damage|no whole record|no record"):
        warc.read(spark, manifest, range_bytes=500).collect()
    assert warc.read(spark, manifest, range_bytes=500, strict=False).count() == 19


# 9: near duplicates
def components_by_brute_force(rows):
    sets = []
    for _, t in rows:
        w = near_dedup.words_of((t or "").encode())
        sets.append({tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set())
    label = {k: k for k, _ in rows}
    changed = True
    while changed:
        changed = False
        for i, (a, _) in enumerate(rows):
            for j in range(i):
                b, both = rows[j][0], len(sets[i] & sets[j])
                if label[a] != label[b] and both and 100 * both >= 85 * (len(sets[i]) + len(sets[j]) - both):
                    label[a] = label[b] = min(label[a], label[b])
                    changed = True
    return {k: (len(s), label[k]) for (k, _), s in zip(rows, sets)}


@pytest.mark.parametrize("hot", [near_dedup.HOT_BUCKET, 3])
def test_near_dedup_equals_brute_force(spark, odd, empty, monkeypatch, hot):
    monkeypatch.setattr(near_dedup, "HOT_BUCKET", hot)
    rng = random.Random(4)
    rows = []
    for base in range(4):
        words = [f"w{rng.randint(0, 400)}" for _ in range(150)]
        for _ in range(14):
            own = list(words)
            for _ in range(rng.randint(0, 6)):
                own[rng.randrange(150)] = f"z{rng.random()}"
            rows.append((len(rows) * 3 + base, " ".join(own)))
    rows += [(500, None), (501, "  "), (502, "Short text"), (503, "short  TEXT"), (504, "short text more")]
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_dedup.find(spark.createDataFrame(rows, DOCS)).collect()}
    assert got == components_by_brute_force(rows)
    by = near_dedup.find(odd).collect()
    assert len(by) == len(ODD) and [r["kept"] for r in by if r["doc_id"] is None] == [True]
    assert {(r["component_id"], r["kept"]) for r in by if r["doc_id"] == 7} == {(6, False)}
    assert near_dedup.find(empty).count() == 0


def test_kept_documents_keep_their_columns(spark):
    d = spark.createDataFrame([(1, "a b c d e f g", "x"), (2, "A b c d e f g", "y"), (None, "q", "z")], "doc_id long, text string, same string")
    got = near_dedup.keep_one(d)
    assert got.columns == d.columns and sorted(r["same"] for r in got.collect()) == ["x", "z"]


def test_one_row_of_a_repeated_id_stays(spark, monkeypatch):
    rows = [(1, "a b c d e f g", "x"), (1, "a b c d e f g", "x"), (2, "A b c d e f g", "y"), (2, "A b c d e f g", "y"), (3, "other words stand in this one", "z"), (None, "q", "n"), (None, "q", "n")]
    d = spark.createDataFrame(rows * 3, "doc_id long, text string, same string").repartition(4)
    for most in (near_dedup.BROADCAST_IDS, 1):
        monkeypatch.setattr(near_dedup, "BROADCAST_IDS", most)
        got = near_dedup.keep_one(d)
        assert got.columns == d.columns and Counter(r["doc_id"] for r in got.collect()) == {1: 1, 3: 1, None: 6}


def test_components_of_chains_and_stars(spark, monkeypatch):
    rng = random.Random(9)
    pairs = [(k, k + 1) for k in range(40)] + [(100, 100 + k) for k in range(1, 20)] + [(rng.randint(200, 260), rng.randint(200, 260)) for _ in range(50)]
    label = {x: x for p in pairs for x in p}
    for _ in range(100):
        for a, b in pairs:
            label[a] = label[b] = min(label[a], label[b])
    for most in (components.BROADCAST_EDGES, 0):
        monkeypatch.setattr(components, "BROADCAST_EDGES", most)
        got = {r["node"]: r["component"] for r in components.components(spark.createDataFrame(pairs, "u long, v long")).collect()}
        assert got == {k: v for k, v in label.items() if k != v}
