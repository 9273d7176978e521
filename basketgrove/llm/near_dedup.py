"""Near-duplicate detection by min-max hashing, with links confirmed on whole shingle sets.

Each hash function runs once over a document's shingles and gives two
values, its minimum and its maximum; both are unbiased samples of the overlap
of two sets, so half the evaluations serve. The values form bands, as many as
let a pair at the linking threshold miss all of them with a chance of at most
``MISS``: 26 bands of 5 at 0.85, 39 bands of 5 at 0.8.

Texts with the same words are one class, found by a 128-bit digest, and only
one member goes on. In each band bucket every member is compared with the
bucket's smallest one. Buckets of three or more that this leaves in several
components still hold pairs that nothing has compared; buckets that share
members are one family. A family is dealt in blocks, and every two blocks
meet in one task, so neither a large family nor a hot bucket gathers in one
place. There, pairs of different components whose signatures agree in no
fewer values than ``DEVIATIONS`` standard deviations below the threshold are
confirmed until their components are one. Every link is confirmed by the
exact sizes of intersection and union.

Defined cases: a null or wordless text has an empty set and links with
nothing; one of fewer than ``SHINGLE`` words has one shingle; equal texts and
repeated rows share a component; a null id is its own row, kept, with a null
component; rows that share an id count as one document; an empty table gives
no rows; other columns pass through ``keep_one``.
"""

from __future__ import annotations

import hashlib
import math
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from basketgrove.llm.arrowtext import text_slices
from basketgrove.llm.components import components
from basketgrove.llm.shared import discard, materialise

SHINGLE = 5
THRESHOLD = (85, 100)
#: The most values in a band; fewer where a low threshold would take more than MOST_EVALS hash functions.
ROWS, MOST_EVALS = 5, 128
MISS = 2.5e-7
DEVIATIONS = 5.5
#: Documents of a family in a block: as many as give BLOCKS blocks, within these bounds.
BLOCKS, BLOCK_ROWS = 24, (128, 2048)
#: Rows of a band bucket that do not meet in one task.
HOT_BUCKET = 500
#: Ids that may be broadcast, about 40 MB.
BROADCAST_IDS = 1_000_000
_LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))


@lru_cache
def plan_bands(threshold: tuple[int, int]) -> tuple[int, int, int]:
    """(hash functions, bands, values in a band) that a threshold needs."""
    t = threshold[0] / threshold[1]
    for rows in range(ROWS, 0, -1):
        bands = max(2, math.ceil(math.log(MISS) / math.log1p(-(t**rows)))) if t < 1 else 2
        evals = math.ceil(bands * rows / 2)
        if evals <= MOST_EVALS:
            break
    return evals, bands, rows


def loose(threshold: tuple[int, int]) -> float:
    """The share of equal values from which a pair in a family is confirmed."""
    t = threshold[0] / threshold[1]
    return max(0.0, t - DEVIATIONS * math.sqrt(t * (1 - t) / (2 * plan_bands(threshold)[0])))


@lru_cache
def _seeds(evals: int) -> np.ndarray:
    return np.random.default_rng(20_240).integers(1, 2**32, (2, evals), dtype=np.uint64).astype(np.uint32) | np.uint32(1)


def words_of(raw: bytes) -> list[bytes]:
    return raw.translate(_LOWER).split()


def _mixed(h: np.ndarray) -> np.ndarray:
    h ^= h >> np.uint64(31)
    h *= np.uint64(0x9E3779B97F4A7C15)
    h ^= h >> np.uint64(29)
    return h


def shingle_sets(docs: list[list[bytes]], n: int = SHINGLE) -> list[np.ndarray]:
    """Sorted 64-bit shingle hashes of each text."""
    number: dict[bytes, int] = {}
    flat = np.array([number.setdefault(w, len(number)) for ws in docs for w in ws], np.int64)
    values = np.array([xxhash.xxh64_intdigest(w) for w in number], np.uint64)
    h = values[flat] if len(flat) else np.zeros(0, np.uint64)
    rolled = np.full(max(len(h) - n + 1, 0), n, np.uint64)
    for k in range(n):
        rolled = _mixed(rolled + h[k : k + len(rolled)])
    out, at = [], 0
    for ws in docs:
        m = len(ws)
        if m >= n:
            out.append(np.unique(rolled[at : at + m - n + 1]))
        elif m:
            one = np.full(1, m, np.uint64)
            for k in range(m):
                one = _mixed(one + h[at + k : at + k + 1])
            out.append(one)
        else:
            out.append(np.zeros(0, np.uint64))
        at += m
    return out


def min_max_values(sets: list[np.ndarray], evals: int) -> np.ndarray:
    """Both ends of every hash function over each set; sets must not be empty."""
    starts = np.concatenate([[0], np.cumsum([len(s) for s in sets])[:-1]]).astype(np.int64)
    x = np.concatenate(sets)
    x = (x ^ (x >> np.uint64(32))).astype(np.uint32)
    values, seeds = np.empty((len(sets), 2 * evals), np.uint32), _seeds(evals)
    for k in range(evals):
        v = x * seeds[0, k]
        v ^= v >> np.uint32(15)
        v *= seeds[1, k]
        v ^= v >> np.uint32(13)
        values[:, 2 * k] = np.minimum.reduceat(v, starts)
        values[:, 2 * k + 1] = np.maximum.reduceat(v, starts)
    return values


def min_max_bands(sets: list[np.ndarray], threshold: tuple[int, int] = THRESHOLD) -> np.ndarray:
    """One row of band keys a set."""
    evals, n_bands, n_rows = plan_bands(threshold)
    values = min_max_values(sets, evals)
    keys = np.repeat(np.arange(n_bands, dtype=np.uint64)[None, :] + np.uint64(1), len(sets), 0)
    # a band takes values that lie ``n_bands`` apart, so that no band holds both ends of one hash only
    for k in range(n_rows):
        keys = _mixed(keys * np.uint64(3) + values[:, k * n_bands : (k + 1) * n_bands].astype(np.uint64))
    return keys.view(np.int64)


PAIR = T.StructType([T.StructField("u", T.LongType()), T.StructField("v", T.LongType())])
SIGNED = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("n_shingles", T.LongType()), T.StructField("same", T.BinaryType()), T.StructField("bands", T.ArrayType(T.LongType()))])


def signatures(docs: DataFrame, threshold: tuple[int, int] = THRESHOLD) -> DataFrame:
    """(doc_id, n_shingles, same, bands) of rows (doc_id, text); ``same`` is a digest of the words."""

    def run(batches):
        for batch in batches:
            for part, raw, offs in text_slices(batch, "text"):
                docs = [words_of(raw[a:b]) for a, b in zip(offs[:-1].tolist(), offs[1:].tolist())]
                sets = shingle_sets(docs)
                full = [k for k, s in enumerate(sets) if len(s)]
                bands: list = [None] * len(docs)
                if full:
                    for k, row in zip(full, min_max_bands([sets[k] for k in full], threshold)):
                        bands[k] = row
                same = [hashlib.blake2b(b" ".join(ws), digest_size=16).digest() if ws else None for ws in docs]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array([len(s) for s in sets], pa.int64()), pa.array(same, pa.binary()), pa.array(bands, pa.list_(pa.int64()))], names=SIGNED.names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, SIGNED)


def confirm(pairs: DataFrame, texts: DataFrame, threshold: tuple[int, int] = THRESHOLD) -> DataFrame:
    """Of pairs (u, v) those whose shingle sets overlap enough; texts: (doc_id, text)."""
    a = texts.select(F.col("doc_id").alias("u"), F.col("text").alias("text_u"))
    b = texts.select(F.col("doc_id").alias("v"), F.col("text").alias("text_v"))

    def run(batches):
        held: dict[bytes, np.ndarray] = {}

        def sets(column: pa.Array) -> list[np.ndarray]:
            raw = [b"" if t is None else t.encode() for t in column.to_pylist()]
            keys = [hashlib.blake2b(t, digest_size=16).digest() for t in raw]
            new = [k for k in dict.fromkeys(range(len(raw))) if keys[k] not in held]
            first = {keys[k]: raw[k] for k in new}
            if len(held) > 2000:
                kept = {k: held[k] for k in keys if k in held}
                held.clear()
                held.update(kept)
            for key, s in zip(first, shingle_sets([words_of(t) for t in first.values()])):
                held[key] = s
            return [held[k] for k in keys]

        for batch in batches:
            for part, _, _ in text_slices(batch, "text_u", 2 << 20):
                for a in range(0, part.num_rows, 256):
                    rows = part.slice(a, 256)
                    left, right = sets(rows.column("text_u")), sets(rows.column("text_v"))
                    linked = [_linked(x, y, threshold) for x, y in zip(left, right)]
                    yield rows.select(["u", "v"]).filter(pa.array(linked, pa.bool_()))

    return pairs.join(b, "v").join(a, "u").select("u", "v", "text_u", "text_v").mapInArrow(run, PAIR).distinct()


def _with_bucket(rows: DataFrame, first: DataFrame) -> DataFrame:
    """Rows (id, key) with the least id and the size of their bucket (key, v, n). Hot buckets, of which there are
    few for their size, come to their rows, so that no task gathers one; past BROADCAST_IDS of them all meet by key."""
    hot = first.filter(F.col("n") > HOT_BUCKET)
    if not 0 < hot.count() <= BROADCAST_IDS:
        return rows.join(first, "key")
    cold = rows.join(F.broadcast(hot.select("key")), "key", "left_anti").join(first.filter(F.col("n") <= HOT_BUCKET), "key")
    return cold.unionByName(rows.join(F.broadcast(hot), "key"))


def _texts(docs: DataFrame, buckets: DataFrame) -> DataFrame:
    """Texts of the documents that share a bucket; rows with one id count as one document. Few ids meet the
    texts in place; past BROADCAST_IDS the texts are shuffled to them."""
    ids = materialise(buckets.select(F.col("id").alias("doc_id")).distinct())
    few = ids.count() <= BROADCAST_IDS
    return materialise(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(ids) if few else ids.hint("merge"), "doc_id", "left_semi"))


def _linked(x: np.ndarray, y: np.ndarray, threshold: tuple[int, int]) -> bool:
    num, den = threshold
    if min(len(x), len(y)) * den < max(len(x), len(y)) * num:
        return False
    both = len(x) + len(y) - len(np.union1d(x, y))
    return both > 0 and both * den >= num * (len(x) + len(y) - both)


def _family_links(members: DataFrame, threshold: tuple[int, int]) -> DataFrame:
    """Links between components within families; members: (family, id, label, n, text)."""
    least, most = BLOCK_ROWS
    enough = loose(threshold) * 2 * plan_bands(threshold)[0]
    blocks = F.ceil(F.col("n") / F.least(F.greatest(F.ceil(F.col("n") / BLOCKS), F.lit(least)), F.lit(most)))
    own = F.pmod(F.xxhash64("id"), F.col("blocks"))
    dealt = members.withColumn("blocks", blocks).withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    dealt = dealt.select("family", F.least("own", "other").alias("lo"), F.greatest("own", "other").alias("hi"), "own", "id", "label", "text")

    def run(table: pa.Table) -> pa.Table:
        ids, labels, own = (table.column(c).to_pylist() for c in ("id", "label", "own"))
        lo, hi = table.column("lo")[0].as_py(), table.column("hi")[0].as_py()
        sets = shingle_sets([words_of(t.encode()) for t in table.column("text").to_pylist()])
        values = min_max_values(sets, plan_bands(threshold)[0]).astype(np.uint8)
        parent = {x: x for x in labels}

        def root(x: int) -> int:
            while parent[x] != x:
                parent[x] = parent[parent[x]]
                x = parent[x]
            return x

        first = [k for k, o in enumerate(own) if o == lo]
        second = first if lo == hi else [k for k, o in enumerate(own) if o == hi]
        theirs = values[second]
        links = []
        for at, i in enumerate(first):
            start = at + 1 if lo == hi else 0
            if start >= len(second):
                continue
            agree = (theirs[start:] == values[i]).sum(1)
            near = np.flatnonzero(agree >= enough)
            for k in near[np.argsort(-agree[near])].tolist():
                j = second[start + k]
                a, b = root(labels[i]), root(labels[j])
                if a != b and _linked(sets[i], sets[j], threshold):
                    parent[max(a, b)] = min(a, b)
                    links.append((ids[i], ids[j]))
        return pa.Table.from_arrays([pa.array([x[k] for x in links], pa.int64()) for k in (0, 1)], names=["u", "v"])

    return dealt.groupBy("family", "lo", "hi").applyInArrow(run, PAIR)


def find(docs: DataFrame, threshold: tuple[int, int] = THRESHOLD) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id, kept."""
    signed = materialise(signatures(docs, threshold))
    classes = signed.filter("n_shingles > 0 and doc_id is not null").groupBy("same").agg(F.min("doc_id").alias("id"), F.first("bands").alias("bands"))
    classes = materialise(classes)
    rows = classes.select("id", F.explode("bands").alias("key"))
    first = materialise(rows.groupBy("key").agg(F.min("id").alias("v"), F.count("*").alias("n")).filter("n > 1"))
    buckets = materialise(_with_bucket(rows, first))  # only what shares a band
    pairs = buckets.filter("id <> v").select(F.col("id").alias("u"), "v").distinct()
    texts = _texts(docs, buckets)
    links = materialise(confirm(pairs, texts, threshold))
    comps = components(links)

    wide = buckets.filter("n > 2").join(comps.withColumnRenamed("node", "id"), "id", "left").select("key", "id", "v", F.coalesce("component", "id").alias("label"))
    open_keys = materialise(wide.groupBy("key").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).filter("lo <> hi").select("key"))
    wide = materialise(wide.join(F.broadcast(open_keys) if open_keys.count() <= BROADCAST_IDS else open_keys, "key"))
    if not wide.isEmpty():
        families = components(wide.select(F.col("id").alias("u"), "v"))
        members = wide.select("id", "label").distinct().join(families.withColumnRenamed("node", "id"), "id", "left").select("id", "label", F.coalesce("component", "id").alias("family"))
        members = members.join(members.groupBy("family").agg(F.count("*").alias("n")), "family").join(texts.withColumnRenamed("doc_id", "id"), "id")
        found = materialise(_family_links(members, threshold))
        if not found.isEmpty():
            comps = components(links.unionByName(found))
    discard(first, buckets, open_keys, texts, wide)
    labels = classes.select("same", "id").join(comps.withColumnRenamed("node", "id"), "id", "left").select("same", F.coalesce("component", "id").alias("found"))
    out = signed.select("doc_id", "n_shingles", "same").join(labels, "same", "left")
    component = F.coalesce("found", "doc_id")
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))


def keep_one(docs: DataFrame, threshold: tuple[int, int] = THRESHOLD) -> DataFrame:
    """The documents whose id names their component; of repeated rows of that id one stays. Ids that repeat are
    found by counts, and their rows are thinned in each task before they meet, so that no id gathers in one place."""
    gone = find(docs.select("doc_id", "text"), threshold).filter("not kept").select("doc_id").distinct()
    kept = docs.join(gone, "doc_id", "left_anti").select(*docs.columns)
    repeated = materialise(docs.groupBy("doc_id").agg(F.count("*").alias("n")).filter("n > 1 and doc_id is not null").select("doc_id"))
    n = repeated.count()
    if not n:
        return kept
    if n > BROADCAST_IDS:
        return kept.filter("doc_id is null").unionByName(kept.filter("doc_id is not null").dropDuplicates(["doc_id"]))
    once, often = (kept.join(F.broadcast(repeated), "doc_id", how).select(*docs.columns) for how in ("left_anti", "left_semi"))
    return once.unionByName(often.dropDuplicates(["doc_id"]))
