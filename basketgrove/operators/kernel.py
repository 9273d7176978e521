"""Pattern growth over a shard of paths held in one worker, in numpy.

A unit is a frequent item. Its conditional base, the prefixes before it, is a
0/1 matrix of its frequent items with a weight for each row; equal rows are
one, which is what a conditional tree's shared paths are. Growing a pattern
by an item selects the rows that hold it and the columns before it, and counts
all of these with one product.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np

Pattern = tuple[tuple[int, ...], int]
#: Equal rows are sought among so many rows or more.
MERGE_ROWS = 256


def merged(m: np.ndarray, w: np.ndarray, tree: np.ndarray | None) -> tuple[np.ndarray, np.ndarray, np.ndarray | None]:
    """Equal rows once, with the sum of their weights; rows of different trees stay apart."""
    packed = np.packbits(m, axis=1)
    packed = np.pad(packed, ((0, 0), (0, -packed.shape[1] % 8)))
    words = np.ascontiguousarray(packed).view(np.uint64)
    keys = [*words.T, *([] if tree is None else [tree])]
    order = np.argsort(keys[0]) if len(keys) == 1 else np.lexsort(keys)
    new = np.zeros(len(w), bool)
    new[:1] = True
    for k in keys:
        own = k[order]
        new[1:] |= own[1:] != own[:-1]
    edges = np.flatnonzero(new)
    first = order[edges]
    return m[first], np.add.reduceat(w[order], edges), None if tree is None else tree[first]


def grow(m: np.ndarray, w: np.ndarray, tree: np.ndarray | None, ranks: np.ndarray, support: np.ndarray, least: int, suffix: tuple[int, ...], max_len: int | None) -> Iterator[Pattern]:
    """All patterns that end in ``suffix`` and go on with a column of m; every column is frequent."""
    if len(w) >= MERGE_ROWS:
        m, w, tree = merged(m, w, tree)
    for c in range(len(ranks)):
        pattern = (int(ranks[c]), *suffix)
        yield pattern, int(support[c])
        if c == 0 or (max_len is not None and len(pattern) >= max_len):
            continue
        rows = m[:, c]
        below, own = np.compress(rows, m[:, :c], axis=0), w[rows]
        counts = own @ below
        keep = counts >= least
        if keep.any():
            yield from grow(below if keep.all() else below[:, keep], own, None if tree is None else tree[rows], ranks[:c][keep], counts[keep], least, pattern, max_len)


def mine_shard(values: np.ndarray, offsets: np.ndarray, weights: np.ndarray, tree: np.ndarray | None, owned: Callable[[np.ndarray], np.ndarray], least: int, max_len: int | None, suffix: tuple[int, ...] = ()) -> Iterator[Pattern]:
    """The patterns of a shard's units, before ``suffix``. Paths are values[offsets[i] : offsets[i + 1]], ascending
    ranks; ``tree`` numbers the private tree of each, if there are several; ``owned`` tells which ranks are the
    shard's units. Supports are exact below 2^53."""
    sizes = np.diff(offsets)
    row, w = np.repeat(np.arange(len(sizes)), sizes), weights.astype(np.float64)
    order = np.argsort(values, kind="stable")
    units, begins = np.unique(values[order], return_index=True)
    ends = np.append(begins[1:], len(order))
    for k in np.flatnonzero(owned(units)).tolist():
        r, at = int(units[k]), order[begins[k] : ends[k]]
        total = w[row[at]].sum()
        if total < least:
            continue
        pattern = (r, *suffix)
        yield pattern, int(total)
        if max_len is not None and len(pattern) >= max_len:
            continue
        start = offsets[row[at]]
        at, start = at[at > start], start[at > start]
        n = at - start
        if not len(n):
            continue
        base = np.repeat(np.arange(len(n)), n)
        items = values[np.arange(len(base)) - np.repeat(np.cumsum(n) - n, n) + np.repeat(start, n)]
        own = w[row[at]]
        support = np.bincount(items, own[base], minlength=r)
        ranks = np.flatnonzero(support >= least)
        if not len(ranks):
            continue
        column = np.full(len(support), -1)
        column[ranks] = np.arange(len(ranks))
        kept = column[items] >= 0
        m = np.zeros((len(n), len(ranks)), bool)
        m[base[kept], column[items[kept]]] = True
        some = m.any(1)
        yield from grow(m[some], own[some], None if tree is None else tree[row[at]][some], ranks, support[ranks], least, pattern, max_len)
