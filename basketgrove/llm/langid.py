"""Language identification with language-bitmask n-gram filters.

One Bloom filter per language, stored bit-sliced: slot s holds one bit per
language (in words of 64), so the AND of an n-gram's ``HASHES`` slots names at
once every language whose filter contains it. A text counts, per language, the n-grams
found; each count is corrected by that filter's false-positive rate. The
language with the largest corrected count is predicted, and the score is its
share in all corrected counts.

Learning takes a bounded sample: at most ``per_lang`` documents of each
language, and of these the ``top`` most frequent n-grams in proportion.

Defined cases: a null text, or one without a letter, is ``und`` with score 0;
a text with letters whose n-grams no filter knows takes the commonest learned
language with score 0; ties go to the first language by name; no learned
language at all gives ``und``; texts of any length are read whole; other
columns pass through and ``lang_pred`` and ``score`` are replaced.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from basketgrove.llm.arrowtext import text_slices
from basketgrove.llm.sampling import class_sample, sampled_texts
from basketgrove.llm.shared import Shared

GRAM = 4
SLOTS = 1 << 19
PER_LANG = 400
TOP = 2_000
#: Languages in one word of a mask.
WORD = 64
# Odd multipliers of the two slot hashes.
HASHES = (np.uint32(2654435761), np.uint32(2246822519))
_LETTER = np.zeros(256, np.uint8)
_LETTER[[*range(65, 91), *range(97, 123), *range(128, 256)]] = 1
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_LOWER[_LETTER == 0] = 32


def grams(raw: bytes) -> np.ndarray:
    """The n-gram that starts at each byte, letters lower-cased and all else a blank; GRAM - 1 fewer than bytes."""
    b = _LOWER[np.frombuffer(raw, np.uint8)]
    if len(b) < GRAM:
        return np.zeros(0, np.uint32)
    upper = (b[:-1] == 0xC3) & (b[1:] >= 0x80) & (b[1:] <= 0x9E)  # accented capitals of two bytes
    b[1:][upper] += 32
    g = b[:-3].astype(np.uint32)
    for k in range(1, GRAM):
        g |= b[k : len(b) - GRAM + 1 + k].astype(np.uint32) << np.uint32(8 * k)
    return g


def slots(g: np.ndarray, size: int) -> list[np.ndarray]:
    shift = np.uint32(32 - int(np.log2(size)))
    return [((g ^ (g >> np.uint32(15))) * h) >> shift for h in HASHES]


class LanguageFilters:
    def __init__(self, texts: list[tuple[str, str]], top: int = TOP, size: int = SLOTS):
        self.langs = sorted({lang for _, lang in texts})
        kinds = ((8, np.uint8), (16, np.uint16), (32, np.uint32), (WORD, np.uint64))
        widths = [min(WORD, len(self.langs) - k) for k in range(0, len(self.langs), WORD)]
        self.size, self.masks = size, [np.zeros(size, next(t for n, t in kinds if w <= n)) for w in widths]
        of: dict[str, list[str]] = {lang: [] for lang in self.langs}
        for t, lang in texts:
            of[lang].append(t)
        rates = []
        for k, lang in enumerate(self.langs):
            mask, bit = self.masks[k // WORD], k % WORD
            g, n = np.unique(np.concatenate([grams(b" " + t.encode() + b" ") for t in of[lang]]), return_counts=True)
            g = g[np.lexsort((g, -n))[:top]]
            for s in slots(g, size):
                np.bitwise_or.at(mask, s, mask.dtype.type(1 << bit))
            rates.append(float(np.mean(mask >> mask.dtype.type(bit) & mask.dtype.type(1))) ** len(HASHES))
        self.false_rate = np.array(rates)

    def languages(self, g: np.ndarray) -> list[np.ndarray]:
        """The words of the mask of languages that contain each n-gram."""
        first, *rest = slots(g, self.size)
        out = [mask[first] for mask in self.masks]
        for s in rest:
            for own, mask in zip(out, self.masks):
                own &= mask[s]
        return out

    def corrected(self, raw: bytes, offs: np.ndarray) -> np.ndarray:
        """Per text and language, the count of contained n-grams less what chance gives."""
        n = len(offs) - 1
        g = grams(raw)
        counts = np.zeros((n, len(self.langs)))
        sizes = np.maximum(np.diff(offs) - GRAM + 1, 0)  # n-grams that stay inside their text
        own = np.flatnonzero(sizes)
        if len(own):
            found = self.languages(g)
            edges = np.stack([offs[:-1][own], offs[:-1][own] + sizes[own]], 1).ravel()
            for k in range(len(self.langs)):
                word = found[k // WORD]
                bit = (word >> word.dtype.type(k % WORD) & word.dtype.type(1)).astype(np.uint8)
                total = np.concatenate([[0], np.cumsum(bit, dtype=np.int64)])
                counts[own, k] = total[edges[1::2]] - total[edges[::2]]
        rate = self.false_rate[None, :]
        return np.maximum(counts - sizes[:, None] * rate, 0) / np.maximum(1 - rate, 1e-9)

    def predict(self, raw: bytes, offs: np.ndarray) -> tuple[list[str], np.ndarray]:
        n = len(offs) - 1
        letters = np.concatenate([[0], np.cumsum(_LETTER[np.frombuffer(raw, np.uint8)] * (np.frombuffer(raw, np.uint8) < 128), dtype=np.int64)])
        has = letters[offs[1:]] > letters[offs[:-1]]
        for k in np.flatnonzero(~has).tolist():  # letters outside ASCII, if any
            has[k] = any(c.isalpha() for c in raw[offs[k] : offs[k + 1]].decode())
        if not self.langs:
            return ["und"] * n, np.zeros(n)
        c = self.corrected(raw, offs)
        total = c.sum(1)
        best = np.where(total > 0, c.argmax(1), self.common)
        score = np.where(has & (total > 0), c.max(1) / np.maximum(total, 1e-9), 0.0)
        return [self.langs[b] if h else "und" for b, h in zip(best.tolist(), has.tolist())], np.clip(score, 0, 1)

    common = 0


def learn(docs: DataFrame, per_lang: int = PER_LANG, top: int = TOP) -> LanguageFilters:
    """From rows (doc_id, text, lang) without nulls: at most per_lang texts of each language, and of all of them
    no more bytes than a sample may have."""
    known = docs.filter("text is not null and lang is not null and doc_id is not null")
    chosen, counts = class_sample(known.select("doc_id", "lang"), "doc_id", "lang", per_lang)
    if not counts:
        return LanguageFilters([])
    rows = sampled_texts(known.select("doc_id", "text", "lang"), chosen, ["doc_id", "lang"], "lang", len(counts))
    filters = LanguageFilters([(t, lang) for _, t, lang in rows], top)
    filters.common = next((filters.langs.index(lang) for lang, _ in counts if lang in filters.langs), 0)
    return filters


OUT = T.StructType([T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])


def predict(docs: DataFrame, filters: LanguageFilters, text: str = "text") -> DataFrame:
    base = docs.drop(*OUT.names)
    held = Shared(docs.sparkSession, filters)  # SLOTS masks of as many bits as languages, whatever the input

    def run(batches):
        for batch in batches:
            for part, raw, offs in text_slices(batch, text):
                langs, score = held.value.predict(raw, offs)
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(langs, pa.string()), pa.array(score, pa.float64())], names=[*part.schema.names, *OUT.names])

    return base.mapInArrow(run, T.StructType([*base.schema.fields, *OUT.fields]))
