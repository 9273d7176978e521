"""Mixture-controlled packing: deficit round-robin over source queues.

Every source is a queue of its documents' tokens, served in quanta of
``quantum`` tokens. Each slot of a window goes to the source that is furthest
behind its target share of all slots so far; what it is still owed when the
window is full stays its deficit in the next. With the shares fixed before
packing, the i-th of a source's n quanta falls due at (i + 1/2) / n of the
whole, and its slot is the number of quanta that fall due earlier. Any task
works that out for any queue position by itself, so deficits carry across
windows and partitions exactly and nothing is packed in sequence.

Target proportions are the sources' own token counts (so all queues empty
together and only the last window is short), or ``weights`` for a mixture:
then windows hold the weights for as long as every weighted queue lasts, and
the rest follows by the counts that remain. The last quantum of a queue may be
short; what follows it in its window moves up.

Two passes: tokens are made once and written to the shared folder with each
document's place in its partition; prefix sums over partitions give queue
positions; pieces are then cut without moving tokens when the sums are few
enough to broadcast, and by a join otherwise.

Defined cases: a null or empty text is the end token alone; a null source is
a queue of its own; equal rows are packed each; an empty table gives no
pieces; extra columns are ignored.
"""

from __future__ import annotations

import os
import sys
import types
import zlib
from array import array

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from basketgrove.llm.arrowtext import text_slices
from basketgrove.llm.shared import materialise

LENGTH = 4096
QUANTUM = 256
END_ID = 2
#: Prefix-sum rows (partitions x sources) that may be broadcast, about 40 MB.
BROADCAST_ROWS = 500_000
#: Word forms in a generation of a worker's cache of token ids; it holds two, about 80 MB.
CACHE = 250_000
#: Signs that end a word as a token run of their own.
SIGNS = b"!\"#$%&()*+,-./:;=?@[]^_`{|}~"
#: Byte values that byte-level vocabularies write as letters above 0xFF, in order of value.
_MOVED = [b for b in range(256) if not (33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255)]
BYTE_LETTERS = {b: 256 + k for k, b in enumerate(_MOVED)}


def public_vocabulary(name: str = "word_bpe_49k.json") -> str:
    """The place of an installed public vocabulary, the same on every machine."""
    from basketgrove import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


class _Forms(dict):
    """Token ids of word forms, as bytes; what is not held is taken from the generation before, or encoded, and kept."""

    def __init__(self, encode, before: dict | None = None):
        super().__init__()
        self.encode, self.before = encode, before or {}

    def __missing__(self, form: bytes) -> bytes:
        ids = self.before.pop(form, None)
        if ids is None:
            ids = self.encode(form)
        self[form] = ids
        return ids


class WordEncoder:
    """Ids of a tokenizer whose words never cross white space: each form is encoded once."""

    def __init__(self, path: str, end_id: int):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # a task has one core
        from tokenizers import Tokenizer

        self.tokenizer, self.known = Tokenizer.from_file(path), _Forms(self._form)
        self.code = "H" if max(self.tokenizer.get_vocab_size(True), end_id + 1) <= 65536 else "I"
        self.end = array(self.code, [end_id]).tobytes()

    def _form(self, form: bytes) -> bytes:
        """A run of letters goes to the model at once; signs after it are a token run of their own; the rest
        goes through the whole tokenizer."""
        stem = form.rstrip(SIGNS)
        letters = self._letters(stem) if stem else ""
        if letters and len(stem) < len(form):
            return self.known[stem] + self.known[form[len(stem) :]]
        if letters:
            return array(self.code, [t.id for t in self.tokenizer.model.tokenize(letters)]).tobytes()
        return array(self.code, self.tokenizer.encode(form.decode(), add_special_tokens=False).ids).tobytes()

    @staticmethod
    def _letters(form: bytes) -> str:
        """The form in the model's alphabet, if it is all Latin letters that lower-case one by one."""
        if form.isalpha():  # ASCII letters stand for themselves
            return form.decode().lower()
        text = form.decode()
        if text.isalpha() and max(map(ord, text)) < 0x180 and "\u0130" not in text:
            return text.lower().encode().decode("latin-1").translate(BYTE_LETTERS)
        return ""

    def encode(self, texts: list[bytes]) -> list[np.ndarray]:
        """Ids of whole texts. Forms are what stands between ASCII white space, with A-Z lower-cased unless
        the text may name a special token."""
        kind, out = np.uint16 if self.code == "H" else np.uint32, []
        for t in texts:
            if len(self.known) > CACHE:
                self.known.before = {}
                self.known = _Forms(self._form, self.known)
            out.append(np.frombuffer(b"".join([*map(self.known.__getitem__, (t if b"<|" in t else t.lower()).split()), self.end]), kind))
        return out


def worker_encoder(path: str, end_id: int) -> WordEncoder:
    """One encoder for all tasks of a Python worker; it outlives the pickled function that asks for it."""
    held = sys.modules.setdefault("basketgrove_worker", types.ModuleType("basketgrove_worker"))
    encoders = held.__dict__.setdefault("encoders", {})
    if (path, end_id) not in encoders:
        encoders[path, end_id] = WordEncoder(path, end_id)
    return encoders[path, end_id]


TOKENS = T.StructType([T.StructField("part", T.LongType()), T.StructField("source", T.StringType()), T.StructField("at", T.LongType()), T.StructField("doc_id", T.LongType()), T.StructField("n", T.LongType()), T.StructField("ids", T.BinaryType())])


def tokenise(docs: DataFrame, tokenizer: str, end_id: int = END_ID) -> DataFrame:
    """Every document's ids (32-bit little-endian when the vocabulary needs it, else 16-bit), its partition,
    and where it starts among the partition's tokens of its source."""

    def run(batches):
        encoder = worker_encoder(tokenizer, end_id)
        part = TaskContext.get().partitionId()
        had: dict[str | None, int] = {}
        for batch in batches:
            for rows, raw, offs in text_slices(batch, "text"):
                ids = encoder.encode([raw[a:b] for a, b in zip(offs[:-1].tolist(), offs[1:].tolist())])
                at = []
                for s, x in zip(rows.column("source").to_pylist(), ids):
                    at.append(had.get(s, 0))
                    had[s] = at[-1] + len(x)
                yield pa.RecordBatch.from_arrays([pa.array([part] * len(ids), pa.int64()), rows.column("source"), pa.array(at, pa.int64()), rows.column("doc_id"), pa.array([len(x) for x in ids], pa.int64()), pa.array([x.tobytes() for x in ids], pa.binary())], names=TOKENS.names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.col("source").cast("string").alias("source")).mapInArrow(run, TOKENS)


class Mixture:
    """Queue positions to slots. ``totals``: tokens of each source in visiting order."""

    def __init__(self, totals: list[int], weights: list[float] | None = None, length: int = LENGTH, quantum: int = QUANTUM):
        if length % quantum:
            raise ValueError("a window holds whole quanta")
        self.quantum, self.slots, self.totals = quantum, length // quantum, totals
        quanta = [-(-t // quantum) for t in totals]
        self.phases: list[tuple[int, list[int], list[int]]] = []  # first slot, quanta before, quanta of each source
        done, first = [0] * len(totals), 0
        if weights and any(weights):
            scale = min((t // quantum / w for t, w in zip(totals, weights) if w > 0 and t), default=0)
            held = [min(t // quantum, int(scale * w)) for t, w in zip(totals, weights)]
            if any(held):
                self.phases.append((0, done, held))
                done, first = held, sum(held)
        self.phases.append((first, done, [n - d for n, d in zip(quanta, done)]))
        # sources with as many quanta are reckoned with at once: of each phase the distinct counts and who has them
        self.alike = [[(m, np.flatnonzero(np.array(n) == m)) for m in sorted({m for m in n if m}, reverse=True)] for _, _, n in self.phases]
        # slots of short quanta, and the tokens that they and those before lack
        short = sorted((int(self.slot(s, np.array([n - 1]))[0]), n * quantum - t) for s, (n, t) in enumerate(zip(quanta, totals)) if n * quantum > t)
        self.short, self.lacking = np.array([at for at, _ in short], np.int64), np.cumsum([0, *(n for _, n in short)])

    def slot(self, s: int, i: np.ndarray) -> np.ndarray:
        """The slots of source s's quanta i."""
        out = np.zeros(len(i), np.int64)
        for (first, before, n), alike in zip(self.phases, self.alike):
            own = (i >= before[s]) & (i < before[s] + n[s])
            if not own.any():
                continue
            k = i[own] - before[s]
            exact = 4 * max(n) ** 2 < 2**62
            due = 2 * k + 1 if exact else (2 * k + 1).astype(object)
            rank = k + first
            for m, members in alike:  # quanta due before, or at the same time where their source comes first
                ahead = int(np.searchsorted(members, s))
                behind = len(members) - ahead - (m == n[s])
                if ahead:
                    rank = rank + ahead * np.clip((due * m + n[s]) // (2 * n[s]), 0, m).astype(np.int64)
                if behind:
                    rank = rank + behind * np.clip(-((n[s] - due * m) // (2 * n[s])), 0, m).astype(np.int64)
            out[own] = rank
        return out

    def deficit(self, slots: int) -> list[float]:
        """The quanta that each source is owed (or has had too early, below 0) after so many slots of the whole."""
        out = []
        for s in range(len(self.totals)):
            owed = had = 0.0
            for first, before, n in self.phases:
                t = min(max(slots - first, 0), sum(n))
                owed += t * n[s] / max(sum(n), 1)
                had += int((self.slot(s, np.arange(before[s], before[s] + n[s])) < slots).sum())
            out.append(owed - had)
        return out

    def place(self, slots: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Window and offset of the slots' first tokens."""
        window, k = np.divmod(slots, self.slots)
        lacking = self.lacking[np.searchsorted(self.short, slots)] - self.lacking[np.searchsorted(self.short, window * self.slots)]
        return window, k * self.quantum - lacking

    def pieces(self, s: int, start: int, n: int) -> list[tuple[int, int, int]]:
        """(window, offset, length) of each piece of queue s's tokens start .. start + n."""
        return self.pieces_of(s, np.array([start]), np.array([n]))[0]

    def pieces_of(self, s: int, starts: np.ndarray, sizes: np.ndarray) -> list[list[tuple[int, int, int]]]:
        """The pieces of many documents of one queue."""
        q = self.quantum
        first, last = starts // q, (starts + sizes - 1) // q
        counts = last - first + 1
        of = np.repeat(np.arange(len(starts)), counts)
        quanta = np.arange(len(of)) - np.repeat(np.cumsum(counts) - counts, counts) + first[of]
        slots = self.slot(s, quanta)
        begin = np.maximum(starts[of], quanta * q)
        size = np.minimum((starts + sizes)[of], (quanta + 1) * q) - begin
        windows, offsets = self.place(slots)
        out: list[list[tuple[int, int, int]]] = [[] for _ in starts]
        for d, window, offset, n in zip(of.tolist(), windows.tolist(), (offsets + begin - quanta * q).tolist(), size.tolist()):
            own = out[d]
            if own and own[-1][0] == window and own[-1][1] + own[-1][2] == offset:
                own[-1] = (window, own[-1][1], own[-1][2] + n)
            else:
                own.append((window, offset, n))
        return out


PIECES = T.StructType([T.StructField(n, T.LongType()) for n in ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")])


def pack(docs: DataFrame, tokenizer: str, weights: dict[str, float] | None = None, length: int = LENGTH, quantum: int = QUANTUM, end_id: int = END_ID, with_ids: bool = False) -> DataFrame:
    """One row per piece; ``with_ids`` adds the ids themselves as 32-bit little-endian bytes."""
    tokens = materialise(tokenise(docs, tokenizer, end_id))
    sums = tokens.groupBy("part", F.coalesce(F.col("source"), F.lit("\0null")).alias("queue")).agg(F.sum("n").alias("n"))
    sums = materialise(sums)
    totals = [(r[0], int(r[1])) for r in sums.groupBy("queue").agg(F.sum("n")).collect()]  # one row a source
    totals.sort(key=lambda x: (-x[1], x[0]))
    order = [q for q, _ in totals]
    mixture = Mixture([n for _, n in totals], [weights.get(q, 0.0) for q in order] if weights else None, length, quantum)
    offsets = sums.withColumn("before", F.sum("n").over(Window.partitionBy("queue").orderBy("part").rowsBetween(Window.unboundedPreceding, -1))).select(F.col("part").alias("of_part"), F.col("queue").alias("of_queue"), F.coalesce("before", F.lit(0)).alias("before"))
    placed = tokens.withColumn("queue", F.coalesce(F.col("source"), F.lit("\0null")))
    few = sums.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    placed = placed.join(F.broadcast(offsets) if few else offsets, (F.col("part") == F.col("of_part")) & (F.col("queue") == F.col("of_queue"))).select("queue", (F.col("before") + F.col("at")).alias("at"), "doc_id", "n", "ids")
    number = {q: k for k, q in enumerate(order)}
    schema = T.StructType([*PIECES.fields, *([T.StructField("ids", T.BinaryType())] if with_ids else [])])

    def run(batches):
        for batch in batches:
            out: list[list] = [[] for _ in schema.fields]
            queues, docs_of, all_ids = (batch.column(c).to_pylist() for c in ("queue", "doc_id", "ids"))
            at, sizes = (np.asarray(batch.column(c)).astype(np.int64) for c in ("at", "n"))
            by: dict[str, list[int]] = {}
            for k, q in enumerate(queues):
                by.setdefault(q, []).append(k)
            for q, own_rows in by.items():
                for k, pieces in zip(own_rows, mixture.pieces_of(number[q], at[own_rows], sizes[own_rows])):
                    ids, n, done = all_ids[k], int(sizes[k]), 0
                    words = np.frombuffer(ids, np.uint16 if len(ids) == 2 * n else np.uint32).astype("<u4").tobytes()
                    for window, offset, size in pieces:
                        own = words[4 * done : 4 * (done + size)]
                        for column, value in zip(out, (docs_of[k], done, size, zlib.crc32(own), n, window, offset, own)):
                            column.append(value)
                        done += size
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.binary() if f.name == "ids" else pa.int64()) for c, f in zip(out, schema.fields)], names=schema.names)

    return placed.mapInArrow(run, schema)
