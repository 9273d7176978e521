"""Benchmark decontamination: a broadcast hash set of test windows, verified hits, span or document removal.

A window is ``n`` consecutive folded words of an item; an item with fewer
words, but not none, is one window of its own length. Items are gathered in
blocks of at most ``max_windows`` windows, each of them one broadcast; a long
item is dealt over several. A document passes through up to ``PASS_BLOCKS``
blocks in turn within one stage, without a shuffle. A larger test set takes
several passes over the documents, each with so many blocks: the hits are
written to the shared folder by row and meet the documents at the end, so
neither a broadcast nor what a worker holds grows with the test set.

Defined cases: a null text or one without words has no hits; a null item text
has no windows; items with the same text all count; a null item_id counts as
the text ``null``; repeated documents are judged one by one; an empty table of
either kind gives no hits; other columns of the documents pass through.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from basketgrove.llm.arrowtext import text_slices
from basketgrove.llm.shared import HELD, Shared, materialise
from basketgrove.llm.words import FOLD, WORD_BYTES, folded_words

N_GRAM = 10
MAX_WINDOWS = 500_000
#: Blocks of one pass, as many as a worker holds unpickled.
PASS_BLOCKS = HELD
_ROW, _SPANS, _ITEMS = "basketgrove_row", "basketgrove_spans", "basketgrove_items"
_MIX = np.uint64(0x9E3779B97F4A7C15)


def _window_hashes(ids: np.ndarray, n: int) -> np.ndarray:
    """A rolling hash of every run of ``n`` ids."""
    out = np.zeros(len(ids) - n + 1, np.uint64)
    for k in range(n):
        out *= _MIX
        out += ids[k : k + len(out)].astype(np.uint64)
        out ^= out >> np.uint64(29)
    return out


class WindowSet:
    """The windows of one block: words by number, window hashes by length, and the items of each window."""

    def __init__(self, items: list[tuple[str, list[bytes]]], n: int):
        self.vocab: dict[bytes, int] = {}
        self.windows: dict[tuple[int, ...], list[str]] = {}
        for item, words in items:
            ids = [self.vocab.setdefault(w, len(self.vocab)) for w in words]
            size = min(n, len(ids))
            for k in range(len(ids) - size + 1 if size else 0):
                held = self.windows.setdefault(tuple(ids[k : k + size]), [])
                if item not in held:
                    held.append(item)
        by_size: dict[int, list[tuple[int, ...]]] = {}
        for w in self.windows:
            by_size.setdefault(len(w), []).append(w)
        self.hashes = {size: np.unique(np.concatenate([_window_hashes(np.array(w, np.int64), size) for w in ws])) for size, ws in by_size.items()}

    def find(self, ids: np.ndarray) -> Iterator[tuple[int, int, list[str]]]:
        """(start, length, items) of each verified window in a run of word numbers; -1 is no word of the set."""
        known = np.concatenate([[0], np.cumsum(ids >= 0)])
        for size, hashes in self.hashes.items():
            if len(ids) < size:
                continue
            full = np.flatnonzero(known[size:] - known[:-size] == size)
            if not len(full):
                continue
            grid = np.zeros(len(full), np.uint64)
            for k in range(size):
                grid *= _MIX
                grid += ids[full + k].astype(np.uint64)
                grid ^= grid >> np.uint64(29)
            for start in full[np.isin(grid, hashes)].tolist():
                items = self.windows.get(tuple(ids[start : start + size].tolist()))
                if items:
                    yield start, size, items


def benchmark_blocks(benchmark: DataFrame, n: int = N_GRAM, max_windows: int = MAX_WINDOWS, item: str = "item_id", text: str = "text") -> Iterator[WindowSet]:
    """Stream the test items in blocks of bounded size; the driver holds one block at a time."""
    held: list[tuple[str, list[bytes]]] = []
    count = 0
    for row in benchmark.select(benchmark[item].cast("string"), text).toLocalIterator():
        words = folded_words(row[1])
        if not words:
            continue
        name = "null" if row[0] is None else row[0]
        at, total = 0, max(1, len(words) - n + 1)
        while at < total:  # windows at .. stop of the item
            stop = min(total, at + max_windows - count)
            if stop > at:
                held.append((name, words[at : stop + n - 1] if total > 1 else words))
                count += stop - at
            if count >= max_windows:
                yield WindowSet(held, n)
                held, count = [], 0
            at = stop
    if held:
        yield WindowSet(held, n)


Hits = tuple[list[tuple[int, int]], set[str]]


def _find(blocks: list[WindowSet], raw: bytes, offs: np.ndarray) -> tuple[list[int], dict[int, Hits]]:
    """The number of words of each document of a slice, and (start, length) of hits and items of those that have any."""
    folded = raw.translate(FOLD)
    per_doc = [folded[a:b].split() for a, b in zip(offs[:-1].tolist(), offs[1:].tolist())]
    sizes = [len(w) for w in per_doc]
    starts = np.concatenate([[0], np.cumsum(np.array(sizes, np.int64) + 1)])  # one gap after each document
    hits: dict[int, Hits] = {}
    for found in blocks:
        get = found.vocab.get
        ids = np.full(int(starts[-1]), -1, np.int64)
        for d, ws in enumerate(per_doc):
            if ws:
                ids[starts[d] : starts[d] + len(ws)] = [get(w, -1) for w in ws]
        for start, size, names in found.find(ids):
            d = int(np.searchsorted(starts, start, "right")) - 1
            own = hits.setdefault(d, ([], set()))
            own[0].append((start - int(starts[d]), size))
            own[1].update(names)
    return sizes, hits


def _flags(n_words: int, spans: list[tuple[int, int]]) -> np.ndarray:
    """Which words lie in a hit."""
    edge = np.zeros(n_words + 1, np.int32)
    for start, size in spans:
        edge[start] += 1
        edge[start + size] -= 1
    return np.cumsum(edge[:-1]) > 0


def cut_spans(text: str, hit: np.ndarray) -> str:
    """The text without the hit words and what stands between two hit words."""
    raw = text.encode()
    spans = [m.span() for m in re.finditer(WORD_BYTES, raw.translate(FOLD))]
    keep, at = [], 0
    edges = np.flatnonzero(np.diff(np.concatenate([[0], hit.astype(np.int8), [0]])))
    for a, b in zip(edges[::2].tolist(), edges[1::2].tolist()):
        keep.append(raw[at : spans[a][0]])
        at = spans[b - 1][1]
    return b"".join([*keep, raw[at:]]).decode()


def scan(docs: DataFrame, benchmark: DataFrame, n: int = N_GRAM, text: str = "text", mode: str = "flag", max_windows: int = MAX_WINDOWS, pass_blocks: int = PASS_BLOCKS) -> DataFrame:
    """Judge every document. ``flag`` adds n_words, n_hit, n_items, items and contaminated (an input
    column of such a name is replaced); ``spans`` returns the input's columns with hit spans cut out of
    the text; ``documents`` returns the documents without a hit."""
    spark = docs.sparkSession
    added = [T.StructField("n_words", T.LongType()), T.StructField("n_hit", T.LongType()), T.StructField("n_items", T.LongType()), T.StructField("items", T.ArrayType(T.StringType())), T.StructField("contaminated", T.BooleanType())]
    base = docs.drop(*[f.name for f in added]) if mode == "flag" else docs
    columns = base.columns
    schema = T.StructType([*base.schema.fields, *added]) if mode == "flag" else base.schema

    def judge(part: pa.RecordBatch, sizes: list[int], hits: dict[int, Hits]) -> pa.RecordBatch:
        part = part.select(columns)
        flags = [_flags(n, hits[d][0]) if d in hits else np.zeros(n, bool) for d, n in enumerate(sizes)]
        if mode == "flag":
            items = [sorted(hits[d][1]) if d in hits else [] for d in range(len(sizes))]
            return pa.RecordBatch.from_arrays([*part.columns, pa.array(sizes, pa.int64()), pa.array([int(x.sum()) for x in flags], pa.int64()), pa.array([len(x) for x in items], pa.int64()), pa.array(items, pa.list_(pa.string())), pa.array([d in hits for d in range(len(sizes))])], names=[*columns, *(f.name for f in added)])
        if mode == "documents":
            return part.filter(pa.array([d not in hits for d in range(len(sizes))], pa.bool_()))
        column = part.column(text).to_pylist()
        column = [cut_spans(t, x) if t is not None and x.any() else t for t, x in zip(column, flags)]
        k = part.schema.get_field_index(text)
        return pa.RecordBatch.from_arrays([*part.columns[:k], pa.array(column, pa.string()), *part.columns[k + 1 :]], names=columns)

    groups = _groups(benchmark_blocks(benchmark, n, max_windows), pass_blocks)
    first = [Shared(spark, b) for b in next(groups, [])]
    second = next(groups, None)
    if second is None:

        def run(batches):
            for batch in batches:
                for part, raw, offs in text_slices(batch, text):
                    yield judge(part, *_find([b.value for b in first], raw, offs))

        return base.mapInArrow(run, schema)

    numbered = materialise(base.withColumn(_ROW, F.monotonically_increasing_id()))
    passes = [_pass(numbered, first, text)]
    while second is not None:
        passes.append(_pass(numbered, [Shared(spark, b) for b in second], text))
        second = next(groups, None)
    found = passes[0]
    for more in passes[1:]:
        found = found.unionByName(more)
    by_row = found.groupBy(_ROW).agg(F.flatten(F.collect_list(_SPANS)).alias(_SPANS), F.array_distinct(F.flatten(F.collect_list(_ITEMS))).alias(_ITEMS))

    def meet(batches):
        for batch in batches:
            for part, raw, offs in text_slices(batch, text):
                folded = raw.translate(FOLD)
                sizes = [len(folded[a:b].split()) for a, b in zip(offs[:-1].tolist(), offs[1:].tolist())]
                spans, items = part.column(_SPANS).to_pylist(), part.column(_ITEMS).to_pylist()
                yield judge(part, sizes, {d: ([(x["start"], x["size"]) for x in spans[d]], set(items[d])) for d in range(len(sizes)) if spans[d]})

    return numbered.join(by_row, _ROW, "left").mapInArrow(meet, schema)


def _groups(blocks: Iterator[WindowSet], size: int) -> Iterator[list[WindowSet]]:
    while group := list(islice(blocks, size)):
        yield group


def _pass(numbered: DataFrame, blocks: list[Shared], text: str) -> DataFrame:
    """The hits of one pass by row, in the shared folder."""
    span = pa.list_(pa.struct([("start", pa.int32()), ("size", pa.int32())]))

    def run(batches):
        for batch in batches:
            for part, raw, offs in text_slices(batch, text):
                _, hits = _find([b.value for b in blocks], raw, offs)
                rows = part.column(_ROW).take(pa.array(list(hits), pa.int64()))
                yield pa.RecordBatch.from_arrays([rows, pa.array([[{"start": a, "size": n} for a, n in x] for x, _ in hits.values()], span), pa.array([sorted(x) for _, x in hits.values()], pa.list_(pa.string()))], names=[_ROW, _SPANS, _ITEMS])

    out = materialise(numbered.select(_ROW, text).mapInArrow(run, f"{_ROW} long, {_SPANS} array<struct<start:int,size:int>>, {_ITEMS} array<string>"))
    for b in blocks:
        b.raw.destroy()
    return out


def items_digest(items: list[str]) -> str:
    return hashlib.sha256(",".join(sorted(items)).encode()).hexdigest()
