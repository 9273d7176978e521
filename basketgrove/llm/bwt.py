"""Burrows-Wheeler transforms of string shards, and their merge by interleave refinement.

A shard is a list of byte strings. Symbols are runs of ``width`` bytes: a byte
string gives one symbol string for each phase, so every byte starts a suffix,
and 50 bytes take five rounds of ten-byte symbols. Symbol 0 ends each string.

Merging starts with an interleave that takes the shards one after the other
and refines it: round k puts the rows in order of their first k symbols, from
the symbols before them (the transforms) and the interleave of round k - 1
alone. No suffix of one shard is compared with one of another, and none is
sorted again. A row that still agrees with the row above it after round k has
a common prefix of k symbols or more with it; runs of rows with a common
prefix of the whole depth are the repeated intervals.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

#: Shards that one merge takes.
MOST_SHARDS = 255


@dataclass
class Transform:
    last: np.ndarray  # the symbol before each suffix, in suffix order
    where: np.ndarray  # the suffix's place in the shard's symbols
    ends: int


@dataclass
class Shard:
    """Symbols of the strings' phases, each with its end; for each symbol the byte it starts at (-1 at an end)."""

    symbols: np.ndarray
    byte: np.ndarray


def names(keys: np.ndarray) -> np.ndarray:
    """The rank of each key among the distinct ones."""
    return _ranks(keys, np.argsort(keys))


def _ranks(keys: np.ndarray, order: np.ndarray) -> np.ndarray:
    ordered = keys[order]
    step = np.zeros(len(keys), np.uint32)
    step[1:] = ordered[1:] != ordered[:-1]
    rank = np.empty(len(keys), np.uint32)
    rank[order] = np.cumsum(step, dtype=np.uint32)
    return rank


def alphabet(raw: bytes, width: int) -> np.ndarray:
    """The symbol (from 1) of the ``width`` bytes from each byte on; those that leave ``raw`` are not given."""
    n = len(raw) - width + 1
    half = (width + 1) // 2 if width > 8 else width
    padded = np.frombuffer(raw + bytes(16), np.uint8)
    key = np.zeros(len(raw) + 8, np.uint64)
    for k in range(half):
        key = key << np.uint64(8) | padded[k : k + len(key)]
    if width > half:
        first = names(key[: len(raw)]).astype(np.uint64)
        key = first[:n] << np.uint64(32) | first[width - half : width - half + n]
    return names(key[:n]) + np.uint32(1)


def shard(symbol_at: np.ndarray, starts: np.ndarray, sizes: np.ndarray, width: int) -> Shard:
    """The strings that start at bytes ``starts``, as symbols."""
    per_phase = np.maximum(sizes[:, None] - np.arange(width), 0) // width + 1
    stop = np.cumsum(per_phase.ravel())
    base = stop - per_phase.ravel()
    string = np.repeat(np.arange(len(sizes)), np.maximum(sizes - width + 1, 0))
    offset = np.arange(len(string)) - np.repeat(np.concatenate([[0], np.cumsum(np.maximum(sizes - width + 1, 0))[:-1]]), np.maximum(sizes - width + 1, 0))
    phase, nth = offset % width, offset // width
    place = base[string * width + phase] + nth
    byte = np.full(stop[-1] if len(stop) else 0, -1, np.int64)
    byte[place] = starts[string] + offset
    symbols = np.zeros(len(byte), np.uint32)
    symbols[place] = symbol_at[byte[place]]
    return Shard(symbols, byte)


def transform(own: Shard, depth: int) -> Transform:
    """The suffix order to ``depth`` symbols or more, by doubling."""
    symbols, n = own.symbols, len(own.symbols)
    ends = np.flatnonzero(symbols == 0)
    left = np.repeat(ends, np.diff(ends, prepend=-1)) - np.arange(n)  # symbols before the end of each one's string
    rank, width, order = symbols, 1, None
    while width < depth or order is None:
        tail = np.zeros(n, np.uint64)
        tail[: max(n - width, 0)] = rank[width:]
        tail[left < width] = 0
        key = rank.astype(np.uint64) << np.uint64(32) | tail
        order = np.argsort(key)
        rank = _ranks(key, order) + np.uint32(1)
        rank[ends] = 0
        width *= 2
    before = np.zeros(n, np.uint32)
    before[1:] = symbols[:-1]
    return Transform(before[order], order, len(ends))


def merge(shards: list[Transform], depth: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of the rows in merged order: their shard, their place in it, and how many symbols (to ``depth``) they
    have in common with the row above."""
    if len(shards) > MOST_SHARDS:
        raise ValueError(f"a merge takes {MOST_SHARDS} shards")
    last = np.concatenate([s.last for s in shards])
    n, m = len(last), sum(s.ends for s in shards)
    source = np.repeat(np.arange(len(shards), dtype=np.uint8), [len(s.last) for s in shards])
    head = np.repeat(np.arange(len(shards), dtype=np.uint8), [s.ends for s in shards])
    begins = np.zeros(n, bool)
    begins[:1] = True
    common = np.zeros(n, np.uint8)
    number = np.arange(n, dtype=np.uint64)
    symbol = np.empty(n, np.uint64)
    for k in range(depth):
        symbol[np.argsort(source, kind="stable")] = last
        # rows that start a string lead to its end; the ends come first
        order = (np.sort(symbol << np.uint64(32) | number)[m:] & np.uint64(0xFFFFFFFF)).astype(np.int64)
        block = np.cumsum(begins, dtype=np.uint32)[order]
        of = symbol[order]
        begins = np.zeros(n, bool)
        begins[0] = True
        begins[m:] = True
        begins[m + 1 :] = (of[1:] != of[:-1]) | (block[1:] != block[:-1])
        source = np.concatenate([head, source[order]])
        common[~begins] = k + 1
    where = np.empty(n, np.int64)
    where[np.argsort(source, kind="stable")] = np.concatenate([s.where for s in shards])
    return source, where, common


def repeats(strings: list[bytes], owners: np.ndarray, shards: np.ndarray, depth: int) -> np.ndarray:
    """For each byte of the joined strings, whether the ``depth`` bytes from it on lie in its string and also
    start in a string of a smaller owner. ``shards`` numbers the shard of each string."""
    raw = b"".join(strings)
    hit = np.zeros(len(raw), bool)
    sizes = np.array([len(s) for s in strings], np.int64)
    if not len(raw) or sizes.max() < depth:
        return hit
    width = next(w for w in range(10, 0, -1) if depth % w == 0)
    starts = np.cumsum(sizes) - sizes
    symbol_at = alphabet(raw, width)
    held = []
    for k in np.unique(shards).tolist():
        own = np.flatnonzero(shards == k)
        held.append(shard(symbol_at, starts[own], sizes[own], width))
    source, where, common = merge([transform(s, depth // width) for s in held], depth // width)
    shift = np.cumsum([0, *(len(s.byte) for s in held)])[:-1]
    byte = np.concatenate([s.byte for s in held])[where + shift[source]]
    owner, stop = np.repeat(owners, sizes), np.repeat(starts + sizes, sizes)
    full = (byte >= 0) & (byte + depth <= stop[byte])
    rows = np.flatnonzero(full)  # the rows of an interval are neighbours, and full all together
    byte = byte[rows]
    interval = np.cumsum(common[rows] < depth // width) - 1
    if len(rows):
        edges = np.flatnonzero(np.diff(interval, prepend=-1))
        least = np.minimum.reduceat(owner[byte], edges)
        hit[byte] = owner[byte] > least[interval]
    return hit
