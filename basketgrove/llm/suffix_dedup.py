"""Removal of repeated passages of ``LENGTH`` bytes across documents, by merged Burrows-Wheeler transforms.

A byte goes when a string of LENGTH bytes that covers it also starts in a
document with a smaller id. All of that is read off merged transforms; what
comes before only brings strings that may be equal to the same task, without
moving text that occurs once.

1. Documents are written in blocks to the shared folder, each row with a
   number. Of every window of LENGTH bytes the 16-byte string with the least
   hash is its anchor; equal windows have equal anchors, at the same place.
   Anchors that only one row holds are found by 32 hash bits per bucket (a
   false match costs work, not results) and their windows are done with.
2. The windows of a shared anchor fall into those that hold the 17 bytes before
   it and those that hold the 18 after it. The longer string is the key of its
   windows. The row of the least hash among those that hold a key is its home,
   4 KB of that row at a time: windows with one key have one home, and
   neighbouring windows of a passage mostly have the same one.
3. Windows whose key another row holds are joined, as far as they follow each
   other and share a home, to strings, which travel there. Windows of one key
   that are equal byte by byte within a task are sent once, for the smallest
   id; the others of larger ids are repeats already. So a passage that a third
   of all rows hold reaches its home once from each task.
4. The strings of a home come in order of their ids, some megabytes at a time.
   Each set of blocks is a shard with a transform of its own; the transforms
   are merged by interleave refinement, and the intervals of rows with a common
   prefix of LENGTH bytes are the repeats. A home too large for one merge goes
   on with what its strings so far hold once, as one more shard of the next.
   Keys that more than ``SPREAD`` blocks hold would bring windows that differ
   from all others to one home; each window of such a key is a key of its own
   instead, so that only repeats travel. Strings of what more than SPREAD blocks
   hold meet in rounds: those of some SPREAD blocks first, and what these hold
   once then. So no task's share grows with the number of blocks.
5. The spans go back to their blocks, where the bytes are cut.

Merged transforms decide for rare and for frequent passages alike, and no hash
decides a result: 64-bit keys only choose homes, and sending once compares the
bytes.

Defined cases: a null or empty text, one shorter than LENGTH bytes, and a row
with a null id keep all bytes and prove nothing about others; rows that share
an id do not count as smaller than each other; an empty table gives no rows;
other columns pass through ``cut``, where what is left of a character that
loses part of its bytes goes too.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow import fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from basketgrove.llm import bwt
from basketgrove.llm.arrowtext import text_slices
from basketgrove.llm.shared import delete, discard, file_system, folder, materialise

LENGTH = 50
ANCHOR = 16
#: Bytes of keys that a bucket should hold, of strings in one merge, and of text whose windows are compared at once.
BUCKET_BYTES, MERGE_BYTES, TASK_BYTES = 16 << 20, 3 << 20, 32 << 20
#: Shards of one merge; the strings of a block are in one of them.
SHARDS = 8
#: Two to this power are the bytes of a row that are one home.
HOME_BITS = 12
#: Blocks whose strings of a frequent key meet at once.
SPREAD = 64
#: Keys that a task holds at once.
MOST_KEYS = 4_000_000
_ROW = "basketgrove_row"
_LOW = np.uint64(0xFFFFFFFF)


def _loads(raw: bytes) -> np.ndarray:
    """The eight bytes from each byte on, as one number."""
    n = len(raw) - 7
    out = np.empty(n, np.uint64)
    for s in range(8):
        part = out[s::8]
        part[:] = np.frombuffer(raw, np.uint64, count=len(part), offset=s)
    return out


def _slide(a: np.ndarray, width: int, f) -> np.ndarray:
    step = 1
    while 2 * step <= width:
        a = f(a[:-step], a[step:])
        step *= 2
    return f(a[: len(a) - (width - step)], a[width - step :]) if width > step else a


def _mix(h: np.ndarray) -> np.ndarray:
    h ^= h >> np.uint64(29)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(32)
    return h


def anchors(raw: bytes, offs: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(document, position in it, hash) of the anchors of a slice of texts; the hash's upper half ranks them."""
    width = length - ANCHOR + 1
    if len(raw) < length:
        none = np.zeros(0, np.int64)
        return none, none, np.zeros(0, np.uint64)
    loads = _loads(raw)
    h = _mix(loads[:-8] * np.uint64(0x9E3779B97F4A7C15))
    h = _mix(h + loads[8:])
    first = (h >> np.uint64(32)).astype(np.uint32)
    least = _slide(first, width, np.minimum)
    edge = np.zeros(width - 1, np.uint32)
    at = np.flatnonzero(_slide(np.concatenate([edge, least, edge]), width, np.maximum) == first)
    doc = np.searchsorted(offs, at, "right") - 1
    inside = at + ANCHOR <= offs[doc + 1]
    at, doc = at[inside], doc[inside]
    return doc, at - offs[doc], h[at]


def own_windows(doc: np.ndarray, pos: np.ndarray, keys: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """First and last start of the windows whose anchor each one is: the leftmost of the least."""
    width, n = length - ANCHOR + 1, len(pos)
    value = keys >> np.uint64(32)
    low, high = pos - width + 1, pos.copy()
    for side in (-1, 1):
        left = np.arange(n)  # anchors that may still meet a smaller one on this side
        for step in range(1, width):
            other = left + side * step
            inside = (other >= 0) & (other < n)
            left, other = left[inside], other[inside]
            near = (doc[other] == doc[left]) & (np.abs(pos[other] - pos[left]) < width)
            left, other = left[near], other[near]
            if not len(left):
                break
            less = value[other] <= value[left] if side < 0 else value[other] < value[left]
            if side < 0:
                low[left[less]] = pos[other[less]] + 1
            else:
                high[left[less]] = pos[other[less]] - width
            left = left[~less]
    return low, high


def _edges(ordered: np.ndarray) -> np.ndarray:
    """Where runs of equal values begin."""
    new = np.ones(len(ordered), bool)
    new[1:] = ordered[1:] != ordered[:-1]
    return np.flatnonzero(new)


def _view(raw: bytes) -> np.ndarray:
    """The eight bytes from each byte on, without a copy: for few places."""
    return np.ndarray((len(raw) - 7,), np.uint64, raw, 0, (1,))


def _chain(h: np.ndarray, loads: np.ndarray, at: np.ndarray, size: int) -> np.ndarray:
    """``h`` mixed with the ``size`` bytes from each place on."""
    for k in [*range(0, size - 8, 8), size - 8]:
        h = _mix((h + loads[at + k]) * np.uint64(0x9E3779B97F4A7C15))
    return h


def anchor_codes(keys: np.ndarray, n_buckets: int) -> np.ndarray:
    """Bucket in the upper, 32 hash bits in the lower half."""
    h = _mix(keys * np.uint64(0xD6E8FEB86659FD93))
    return ((h >> np.uint64(32)) * np.uint64(n_buckets) >> np.uint64(32)) << np.uint64(32) | h & _LOW


def window_ranges(raw: bytes, offs: np.ndarray, length: int, doc: np.ndarray, pos: np.ndarray, keys: np.ndarray, chosen: np.ndarray) -> dict[str, np.ndarray]:
    """Of the chosen anchors their windows in two ranges each, in order of the text: document, key, first and last start."""
    low, high = own_windows(doc, pos, keys, length)
    doc, pos, low, high, keys = (x[chosen] for x in (doc, pos, low, high, keys))
    cut = (length - ANCHOR) // 2
    low, high = np.maximum(low, 0), np.minimum(high, offs[doc + 1] - offs[doc] - length)
    loads, at = _view(raw + bytes(8)), offs[doc] + pos
    lows, highs = np.stack([low, np.maximum(low, pos - cut + 1)], 1), np.stack([np.minimum(high, pos - cut), high], 1)
    real = lows <= highs
    key = np.zeros(lows.shape, np.uint64)
    left, right = real[:, 0], real[:, 1]
    key[left, 0] = _chain(keys[left], loads, at[left] - cut, cut)
    key[right, 1] = _chain(~keys[right], loads, at[right] + ANCHOR, length - ANCHOR - cut + 1)
    return {"doc": np.repeat(doc, 2)[real.ravel()], "key": key[real], "low": lows[real], "high": highs[real]}


def each_window(x: dict[str, np.ndarray], chosen: np.ndarray, raw: bytes, offs: np.ndarray, length: int) -> dict[str, np.ndarray]:
    """The windows of the chosen ranges one by one, each with a key of its own bytes."""
    n = (x["high"] - x["low"] + 1)[chosen]
    doc = np.repeat(x["doc"][chosen], n)
    low = np.repeat(x["low"][chosen] - (np.cumsum(n) - n), n) + np.arange(len(doc))
    return {"doc": doc, "key": _chain(np.zeros(len(doc), np.uint64), _view(raw + bytes(8)), offs[doc] + low, length), "low": low, "high": low}


def _rows(names: list[str], columns: list[tuple[list, pa.DataType]], most: int = 5000) -> Iterator[pa.RecordBatch]:
    for k in range(0, len(columns[0][0]), most):
        yield pa.RecordBatch.from_arrays([pa.array(c[k : k + most], t) for c, t in columns], names=names)


_TABLE = T.StructType([T.StructField("bucket", T.LongType()), T.StructField("block", T.LongType()), T.StructField("keys", T.BinaryType()), T.StructField("values", T.BinaryType())])
_REPLY = T.StructType([T.StructField("block", T.LongType()), T.StructField("keys", T.BinaryType()), T.StructField("values", T.BinaryType())])


def _by_bucket(block: int, bucket: np.ndarray, keys: np.ndarray, values: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Table rows of one block; the arrays are sorted by bucket."""
    edges = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1], [True]])) if len(bucket) else np.zeros(1, np.int64)
    parts = list(zip(edges[:-1].tolist(), edges[1:].tolist()))
    columns = [[int(bucket[a]) for a, _ in parts], [block] * len(parts), [keys[a:b].tobytes() for a, b in parts], [values[a:b].tobytes() for a, b in parts]]
    yield from _rows(_TABLE.names, list(zip(columns, (pa.int64(), pa.int64(), pa.binary(), pa.binary()))))


def _replies(table: pa.Table, kind: type, value: type, pick: Callable) -> pa.Table:
    """Of one bucket, each block's keys that ``pick`` keeps, with the value that it gives them."""
    keys = [np.frombuffer(x, kind) for x in table.column("keys").to_pylist()]
    values = np.concatenate([np.frombuffer(x, value) for x in table.column("values").to_pylist()])
    joined = np.concatenate(keys)
    order = np.argsort(joined)
    edges = _edges(joined[order])
    kept, new = pick(values[order], edges)
    number = np.empty(len(joined), np.int64)
    number[order] = np.repeat(np.arange(len(edges)), np.diff(edges, append=len(joined)))
    out, at = [], 0
    for block, own in zip(table.column("block").to_pylist(), keys):
        of = number[at : at + len(own)]
        at += len(own)
        mine = kept[of]
        if mine.any():
            out.append((block, table.column("bucket")[0].as_py(), own[mine], new[of[mine]]))
    columns = ([r[0] for r in out], [(np.uint64(r[1]) << np.uint64(32) | r[2] if kind is np.uint32 else r[2]).tobytes() for r in out], [r[3].tobytes() for r in out])
    return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.binary(), pa.binary()))], names=_REPLY.names)


def _to_blocks(df: DataFrame) -> str:
    """Write rows by block, where the task that holds a block reads its own part only."""
    path = folder(df.sparkSession)
    df.repartition("block").write.partitionBy("block").parquet(path)
    return path


def _of_block(path: str, block: int) -> list[pa.Table]:
    system, root = file_system(path)
    files = system.get_file_info(pafs.FileSelector(f"{root}/block={block}", allow_not_found=True))
    return [pq.ParquetFile(f.path, filesystem=system).read() for f in files if f.path.endswith(".parquet")]


def _frequent(home: np.ndarray) -> np.ndarray:
    return home & np.uint64(1) == 1


class _Answers:
    """The replies to the blocks at hand, in order of their keys."""

    def __init__(self, path: str | None, value: type):
        self.path, self.value, self.held = path, value, {}

    def find(self, block: int, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Which keys have a reply, and the replies of these."""
        if block not in self.held:
            tables = _of_block(self.path, block)
            known = [np.concatenate([np.zeros(0, kind), *(np.frombuffer(x, kind) for t in tables for x in t.column(c).to_pylist())]) for c, kind in (("keys", np.uint64), ("values", self.value))]
            order = np.argsort(known[0])
            if len(self.held) > 4:
                self.held.clear()
            self.held[block] = known[0][order], known[1][order]
        known, values = self.held[block]
        if not len(known):
            return np.zeros(len(keys), bool), values
        at = np.minimum(np.searchsorted(known, keys), len(known) - 1)
        found = known[at] == keys
        return found, values[at[found]]


def _slices(batches, text: str):
    """(row numbers, ids, which ids are known, texts, their offsets) of each slice; one block at a time."""
    for batch in batches:
        for part, _, _ in text_slices(batch, text):
            rows = np.asarray(part.column(_ROW))
            edges = np.flatnonzero(np.diff(rows >> 33, prepend=-1, append=-1))
            for a, b in zip(edges[:-1].tolist(), edges[1:].tolist()):
                for own, raw, offs in text_slices(part.slice(a, b - a), text):
                    ids = own.column("doc_id")
                    yield np.asarray(own.column(_ROW)), np.asarray(ids.fill_null(0)), np.asarray(ids.is_valid()), raw, offs


def _tables(docs: DataFrame, text: str, of_slice: Callable, n_buckets: int, join: Callable) -> DataFrame:
    """A table of keys by block and bucket. ``of_slice`` gives a slice's keys and values, ``join`` makes one
    of the values of equal keys (sorted, with the edges of the runs) and says what is written."""

    def run(batches):
        held: dict[int, list[tuple[np.ndarray, np.ndarray]]] = {}
        size = 0

        def flush():
            for block, parts in held.items():
                yield from _by_bucket(block, *join(np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts]), n_buckets))
            held.clear()

        for rows, _, known, raw, offs in _slices(batches, text):
            keys, values = of_slice(rows, known, raw, offs)
            if not len(keys):
                continue
            held.setdefault(int(rows[0]) >> 33, []).append((keys, values))
            size += len(keys)
            if size > MOST_KEYS:
                yield from flush()
                size = 0
        yield from flush()

    return docs.select(_ROW, "doc_id", text).mapInArrow(run, _TABLE)


def _shared_anchors(docs: DataFrame, text: str, length: int, n_buckets: int) -> DataFrame:
    """Per block the codes of anchors that two or more rows hold."""

    def of_slice(rows, known, raw, offs):
        doc, _, keys = anchors(raw, offs, length)
        own = known[doc]
        return anchor_codes(keys[own], n_buckets), rows[doc[own]]

    def join(codes, rows, _):
        order = np.argsort(codes)
        codes, rows = codes[order], rows[order]
        edges = _edges(codes)
        many = np.minimum.reduceat(rows, edges) < np.maximum.reduceat(rows, edges)
        codes = codes[edges]
        return (codes >> np.uint64(32)).astype(np.int64), (codes & _LOW).astype(np.uint32), many

    def run(table: pa.Table) -> pa.Table:
        def pick(many, edges):
            shared = (np.diff(edges, append=len(many)) > 1) | np.logical_or.reduceat(many, edges)
            return shared, shared

        return _replies(table, np.uint32, np.bool_, pick)

    return _tables(docs, text, of_slice, n_buckets, join).groupBy("bucket").applyInArrow(run, _REPLY)


def _homes(docs: DataFrame, text: str, length: int, n_buckets: int, shared: str, spread: int, homes: str | None = None) -> DataFrame:
    """Per block the keys that two or more rows hold, and the home of each; where ``homes`` are known, the same of
    the windows of frequent keys."""
    bits, spot = np.uint64(21), np.uint64((1 << 20) - 1)  # of a row's hash below: which part of the row, and whether more rows hold the key
    answers, housed = _Answers(shared, np.bool_), _Answers(homes, np.uint64)

    def of_slice(rows, known, raw, offs):
        doc, pos, keys = anchors(raw, offs, length)
        found, _ = answers.find(int(rows[0]) >> 33, anchor_codes(keys, n_buckets))
        x = window_ranges(raw, offs, length, doc, pos, keys, found & known[doc])
        if homes is not None:
            found, home = housed.find(int(rows[0]) >> 33, x["key"])
            x = each_window(x, np.flatnonzero(found)[_frequent(home)], raw, offs, length)
        rank = _mix(rows.astype(np.uint64) * np.uint64(0xA24BAED4963EE407) + np.uint64(1)) >> bits << bits
        return x["key"], rank[x["doc"]] | np.minimum((x["low"] >> HOME_BITS).astype(np.uint64), spot) << np.uint64(1)

    def least(homes, edges):
        low, high = np.minimum.reduceat(homes, edges), np.maximum.reduceat(homes, edges)
        many = (np.bitwise_or.reduceat(homes, edges) & np.uint64(1)).astype(bool) | (low >> bits != high >> bits)
        return low & ~np.uint64(1), many

    def join(keys, homes, n):
        order = np.argsort(keys)
        keys, homes = keys[order], homes[order]
        edges = _edges(keys)
        low, many = least(homes, edges)
        keys = keys[edges]
        return ((keys >> np.uint64(32)) * np.uint64(n) >> np.uint64(32)).astype(np.int64), keys, low | many

    def run(table: pa.Table) -> pa.Table:
        def pick(homes, edges):
            low, many = least(homes, edges)
            # a block sends a key once, so a run is as long as the number of its blocks; the last bit tells frequent keys
            return many, low | (np.diff(edges, append=len(homes)) > spread).astype(np.uint64)

        return _replies(table, np.uint64, np.uint64, pick)

    return _tables(docs, text, of_slice, n_buckets, join).groupBy("bucket").applyInArrow(run, _REPLY)


_SPANS = T.StructType([T.StructField("row", T.LongType()), T.StructField("start", T.IntegerType()), T.StructField("stop", T.IntegerType())])
_FOUND = T.StructType([T.StructField("home", T.LongType()), T.StructField("doc_id", T.LongType()), T.StructField("row", T.LongType()), T.StructField("start", T.IntegerType()), T.StructField("stop", T.IntegerType()), T.StructField("string", T.BinaryType())])


def _span_rows(row: np.ndarray, start: np.ndarray, stop: np.ndarray) -> Iterator[pa.RecordBatch]:
    none = [None] * len(row)
    yield from _rows(_FOUND.names, [(row, pa.int64()), (none, pa.int64()), (row, pa.int64()), (start, pa.int32()), (stop, pa.int32()), (none, pa.binary())], 100_000)


def _string_rows(home: np.ndarray, ids: np.ndarray, row: np.ndarray, start: np.ndarray, strings: list[bytes]) -> Iterator[pa.RecordBatch]:
    stop = start + np.array([len(s) for s in strings], np.int64)
    yield from _rows(_FOUND.names, [(home, pa.int64()), (ids, pa.int64()), (row, pa.int64()), (start, pa.int32()), (stop, pa.int32()), (strings, pa.binary())], 20_000)


def _runs(row: np.ndarray, low: np.ndarray, high: np.ndarray, home: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Join ranges that follow each other: which is the first of each run, and its first and last start."""
    new = np.ones(len(row), bool)
    new[1:] = (row[1:] != row[:-1]) | (low[1:] != high[:-1] + 1)
    if home is not None:
        new[1:] |= home[1:] != home[:-1]
    edges = np.flatnonzero(new)
    return edges, low[edges], high[np.append(edges[1:], len(row)) - 1] if len(edges) else high


def sent_once(key: np.ndarray, ids: np.ndarray, at: np.ndarray, size: np.ndarray, loads: np.ndarray, length: int) -> np.ndarray:
    """Which of the windows of one key, ``size`` bytes from ``at`` on, are equal to such of a smaller id."""
    g = _chain(_chain(key + size.astype(np.uint64), loads, at, length), loads, at + size - length, length)
    order = np.lexsort((ids, g))
    edges = _edges(g[order])
    first = np.empty(len(g), np.int64)
    first[order] = np.repeat(order[edges], np.diff(edges, append=len(g)))
    out = np.flatnonzero(ids > ids[first])
    same = size[out] == size[first[out]]
    for k in range(0, int(size.max(initial=8)) + 1, 8):  # the bytes themselves
        k = np.minimum(k, size[out] - 8)
        same &= loads[at[out] + k] == loads[at[first[out]] + k]
    equal = np.zeros(len(g), bool)
    equal[out[same]] = True
    return equal


def _strings(docs: DataFrame, text: str, length: int, n_buckets: int, shared: str, homes: str, windows: str | None) -> DataFrame:
    """The strings to compare at their homes, and the spans that a task finds itself (without a string)."""
    anchored, housed, single = _Answers(shared, np.bool_), _Answers(homes, np.uint64), _Answers(windows, np.uint64)

    def flush(held):
        raw = b"".join(h["raw"] for h in held)
        base = np.cumsum([0, *(len(h["raw"]) for h in held)])
        key, home, row, ids, low, high = (np.concatenate([h[c] for h in held]) for c in ("key", "home", "row", "ids", "low", "high"))
        at = np.concatenate([h["at"] + b for h, b in zip(held, base)])
        gone = sent_once(key, ids, at, high - low + length, _view(raw + bytes(8)), length)
        first, a, b = _runs(row[gone], low[gone], high[gone])
        yield from _span_rows(row[gone][first], a, b + length)
        key, home, row, ids, low, high, at = (x[~gone] for x in (key, home, row, ids, low, high, at))
        first, a, b = _runs(row, low, high, home)
        begin = at[first]
        strings = [raw[x:y] for x, y in zip(begin.tolist(), (begin + (b - a) + length).tolist())]
        yield from _string_rows(home[first].view(np.int64), ids[first], row[first], a, strings)

    def run(batches):
        held: list[dict] = []
        size = 0
        for rows, ids, known, raw, offs in _slices(batches, text):
            block = int(rows[0]) >> 33
            doc, pos, keys = anchors(raw, offs, length)
            found, _ = anchored.find(block, anchor_codes(keys, n_buckets))
            x = window_ranges(raw, offs, length, doc, pos, keys, found & known[doc])
            found, home = housed.find(block, x["key"])
            if not found.any():
                continue
            own = np.flatnonzero(found)
            if windows is not None and (often := _frequent(home)).any():
                y = each_window(x, own[often], raw, offs, length)
                found, more = single.find(block, y["key"])
                x = {c: np.concatenate([x[c][own[~often]], y[c][found]]) for c in x}
                own, home = np.lexsort((x["low"], x["doc"])), np.concatenate([home[~often], more])
                home = home[own]
            x = {c: v[own] for c, v in x.items()}
            doc, low = x["doc"], x["low"]
            held.append({"raw": raw, "key": x["key"], "home": home, "row": rows[doc], "ids": ids[doc], "low": low, "high": x["high"], "at": offs[doc] + low})
            size += len(raw)
            if size > TASK_BYTES:
                yield from flush(held)
                held, size = [], 0
        if held:
            yield from flush(held)

    return docs.select(_ROW, "doc_id", text).mapInArrow(run, _FOUND)


class _Home:
    """Strings in order of their place and id, merged some megabytes at a time. Of frequent keys, where this is not
    the ``last`` round, what no smaller id holds here leaves as strings again."""

    def __init__(self, length: int, budget: int, last: bool):
        self.length, self.budget, self.last, self.size = length, budget, last, 0
        self.strings: list[bytes] = []
        self.parts: list[tuple[np.ndarray, ...]] = []  # place, home, id, row, start

    def add(self, place, home, ids, row, start, strings: list[bytes]) -> Iterator[pa.RecordBatch]:
        ends = np.cumsum([len(s) for s in strings])
        a = 0
        while a < len(strings):
            b = max(a + 1, int(np.searchsorted(ends, (ends[a - 1] if a else 0) + self.budget - self.size, "right")))
            self.strings += strings[a:b]
            self.parts.append((place[a:b], home[a:b], ids[a:b], row[a:b], start[a:b]))
            self.size += int(ends[b - 1] - (ends[a - 1] if a else 0))
            a = b
            if self.size >= self.budget or a < len(strings):
                yield from self.settle()

    def settle(self, over: bool = False) -> Iterator[pa.RecordBatch]:
        """Merge what is held; ``over``: nothing follows."""
        if not self.strings:
            return
        place, home, ids, row, start = (np.concatenate(x) for x in zip(*self.parts))
        n, sizes = self.length, np.array([len(s) for s in self.strings], np.int64)
        begin = np.cumsum(sizes) - sizes
        hit = bwt.repeats(self.strings, ids, (row >> 33) % SHARDS, n)
        string = np.repeat(np.arange(len(sizes)), sizes)

        def stretches(marked):
            """String, first and last place of each run of marked places in one string."""
            at = np.flatnonzero(marked)
            new = np.ones(len(at), bool)
            new[1:] = (np.diff(at) > 1) | (string[at[1:]] != string[at[:-1]])
            edges = np.flatnonzero(new)
            of = string[at[edges]]
            return of, at[edges] - begin[of], at[np.append(edges[1:], len(at)) - 1] - begin[of] if len(edges) else at

        def strings_of(chosen):
            """What the chosen strings hold that no smaller id does."""
            marked = chosen[string] & ~hit
            marked[(begin + sizes)[string] - np.arange(len(string)) < n] = False
            of, first, last = stretches(marked)
            return of, first, [self.strings[k][a : b + n] for k, a, b in zip(of.tolist(), first.tolist(), last.tolist())]

        of, first, last = stretches(hit)
        yield from _span_rows(row[of], start[of] + first, start[of] + last + n)
        # the last place may go on: its windows that no smaller id holds meet those of larger ids
        goes_on = (place == place[-1]) & (not over)
        if not self.last:
            of, first, strings = strings_of(~goes_on & ((home & 1) == 1))
            yield from _string_rows(home[of], ids[of], row[of], start[of] + first, strings)
        of, first, self.strings = strings_of(goes_on)
        self.parts = [(place[of], home[of], ids[of], row[of], start[of] + first)]
        # a place with much that differs: the rest still comes in parts of half the budget
        self.size = min(sum(map(len, self.strings)), self.budget // 2)


def _met(found: DataFrame, length: int, budget: int, salts: int) -> DataFrame:
    """One round: an exchange by home (and salt, if there are several), and the merges."""
    salt = F.pmod(F.shiftright("row", 33), F.lit(salts))
    place = F.when((F.col("home").bitwiseAND(1) == 1) & F.col("string").isNotNull(), F.xxhash64("home", salt)).otherwise(F.col("home")) if salts > 1 else F.col("home")

    def run(batches):
        held = _Home(length, budget, salts == 1)
        for batch in batches:
            table = pa.Table.from_batches([batch])
            through = table.filter(table.column("string").is_null())
            if through.num_rows:
                yield from through.select(_FOUND.names).to_batches()
            own = table.filter(table.column("string").is_valid())
            if own.num_rows:
                yield from held.add(*(own.column(c).to_numpy() for c in ("place", "home", "doc_id", "row", "start")), own.column("string").to_pylist())
        yield from held.settle(over=True)

    return found.withColumn("place", place).repartition("place").sortWithinPartitions("place", "doc_id").mapInArrow(run, _FOUND)


def _spans(found: DataFrame, length: int, budget: int, n_blocks: int, spread: int) -> tuple[DataFrame, list[DataFrame]]:
    """All spans (row, start, stop), in one exchange by home, and more rounds (staged) for keys of very many blocks."""
    rounds = []
    while n_blocks > spread:
        n_blocks = -(-n_blocks // spread)
        rounds.append(materialise(_met(found, length, budget, max(n_blocks, 2))))
        found = rounds[-1].filter("string is not null")
    out = _met(found, length, budget, 1)
    for met in rounds:
        out = out.unionByName(met.filter("string is null"))
    return out.select(*_SPANS.names), rounds


def repeats(docs: DataFrame, text: str = "text", length: int = LENGTH, merge_bytes: int = MERGE_BYTES, spread: int = SPREAD) -> tuple[DataFrame, str]:
    """The documents as numbered blocks, and the place of the spans to cut by block."""
    if length < ANCHOR + 16:
        raise ValueError(f"passages have {ANCHOR + 16} bytes or more")
    kept = materialise(docs.withColumn(_ROW, F.monotonically_increasing_id()))
    size, newest = (x or 0 for x in kept.agg(F.sum(F.octet_length(text)), F.max(_ROW)).first())
    n_buckets = max(256, int(size * 0.06 * 12 / BUCKET_BYTES))  # about 0.06 anchors a byte, and 8 bytes each on average
    numbered = kept.withColumn("doc_id", F.col("doc_id").cast("long"))
    shared = _to_blocks(_shared_anchors(numbered, text, length, n_buckets))
    homes = _to_blocks(_homes(numbered, text, length, n_buckets, shared, spread))
    n_blocks = (newest >> 33) + 1
    windows = _to_blocks(_homes(numbered, text, length, n_buckets, shared, spread, homes)) if n_blocks > spread else None
    spans, rounds = _spans(_strings(numbered, text, length, n_buckets, shared, homes, windows), length, merge_bytes, n_blocks, spread)
    place = _to_blocks(spans.withColumn("block", F.shiftright("row", 33)))
    discard(*rounds)
    for path in (shared, homes, windows):
        if path:
            delete(docs.sparkSession, path)
    return kept, place


def joined(pairs: np.ndarray) -> list[int]:
    """Union of [start, stop) rows, flat: the starts and stops of the runs that remain."""
    pairs = pairs[np.argsort(pairs[:, 0], kind="stable")]
    reach = np.maximum.accumulate(pairs[:, 1])
    new = np.ones(len(pairs), bool)
    new[1:] = pairs[1:, 0] > reach[:-1]
    edges = np.flatnonzero(new)
    return np.stack([pairs[edges, 0], reach[np.append(edges[1:], len(pairs)) - 1]], 1).ravel().tolist()


def _cutting(batches, text: str, spans: str):
    """(rows, their texts as bytes, their spans) of each slice."""
    held: dict[int, tuple[np.ndarray, np.ndarray]] = {}
    for batch in batches:
        for part, raw, offs in text_slices(batch, text):
            rows = np.asarray(part.column(_ROW)).tolist()
            out = []
            for k, row in enumerate(rows):
                block = row >> 33
                if block not in held:
                    if len(held) > 4:
                        held.clear()
                    tables = _of_block(spans, block)
                    of, a, b = (np.concatenate([np.zeros(0, np.int64), *(t.column(c).to_numpy() for t in tables)]) for c in _SPANS.names)
                    order = np.argsort(of, kind="stable")
                    held[block] = of[order], np.stack([a[order], b[order]], 1)
                of, pairs = held[block]
                x, y = np.searchsorted(of, [row, row + 1]).tolist()
                out.append((raw[offs[k] : offs[k + 1]], joined(pairs[x:y]) if y > x + 1 else pairs[x:y].ravel().tolist()))
            yield part, out


def remaining(raw: bytes, spans: list[int]) -> bytes:
    edges = [0, *spans, len(raw)]
    return b"".join(raw[a:b] for a, b in zip(edges[::2], edges[1::2]))


MARKED = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("n_bytes", T.LongType()), T.StructField("n_removed", T.LongType()), T.StructField("n_spans", T.LongType()), T.StructField("kept_sha256", T.StringType())])


def mark(docs: DataFrame, text: str = "text", length: int = LENGTH, merge_bytes: int = MERGE_BYTES, spread: int = SPREAD) -> DataFrame:
    """What ``cut`` would do: bytes, bytes removed, removed runs, and a digest of what remains."""
    numbered, spans = repeats(docs, text, length, merge_bytes, spread)

    def run(batches):
        for part, texts in _cutting(batches, text, spans):
            rows = [(len(raw), sum(at[1::2]) - sum(at[::2]), len(at) // 2, hashlib.sha256(remaining(raw, at)).hexdigest()) for raw, at in texts]
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), *(pa.array([r[k] for r in rows], pa.int64()) for k in range(3)), pa.array([r[3] for r in rows], pa.string())], names=MARKED.names)

    return numbered.select(F.col("doc_id").cast("long").alias("doc_id"), _ROW, text).mapInArrow(run, MARKED)


def cut(docs: DataFrame, text: str = "text", length: int = LENGTH, merge_bytes: int = MERGE_BYTES, spread: int = SPREAD) -> DataFrame:
    """The documents without their repeated passages; every document stays, with the input's columns."""
    numbered, spans = repeats(docs, text, length, merge_bytes, spread)
    columns = docs.columns

    def run(batches):
        for part, texts in _cutting(batches, text, spans):
            part = part.select(columns)
            column = part.column(text).to_pylist()
            for k, (raw, at) in enumerate(texts):
                if at:
                    column[k] = remaining(raw, at).decode(errors="ignore")
            i = part.schema.get_field_index(text)
            yield pa.RecordBatch.from_arrays([*part.columns[:i], pa.array(column, pa.string()), *part.columns[i + 1 :]], names=columns)

    return numbered.mapInArrow(run, docs.schema)
