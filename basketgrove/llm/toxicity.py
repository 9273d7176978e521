"""Toxicity: a bidirectional gated recurrent network with attention pooling, in numpy.

A word's input joins a learned vector of the word (of a vocabulary taken from
the training sample; one shared vector for the rest) and the scaled sum of
learned vectors of its hashed character trigrams. A forward and a backward gated
recurrent layer read windows of ``WINDOW`` words, attention pools their
states, and a logistic unit scores the window. Windows start every ``STRIDE``
words, so all overlap; the last one ends with the text. The text's score is
its highest window's.

Labels are of whole texts, so training is by multiple instances: the window
of a toxic text with the highest log odds of its words is its first positive;
after the first epochs the network picks it itself. Clean texts give random
windows and, later, those that the network scores highest. From the fifth
epoch a toxic text whose best window scores like a clean text's is taken for
mislabelled and left out of training.

Scoring is exact over the whole text: the input part of each gate is computed
once for each distinct word of a slice, and all windows advance together.

Defined cases: a null, empty or wordless text has one window without words,
whose score is the output for no evidence; equal texts get equal scores;
without texts that have words and labels of both classes every score is the
share of toxic labels (0 without labels); other columns pass through, and ``score`` is replaced.
"""

from __future__ import annotations

import math
from collections import Counter

import numpy as np
from pyspark.sql import DataFrame

from basketgrove.llm.sampling import labelled_texts

WINDOW, STRIDE = 24, 12
HIDDEN, D_WORD, D_CHAR, CHARS = 8, 8, 12, 8192
PER_CLASS = 1500
MAX_VOCAB = 20_000
EPOCHS = 9
#: Letters stay (A-Z as lower case), as do all bytes of non-ASCII characters and signs that stand in for letters.
_FOLD = bytes(b + 32 if 65 <= b <= 90 else b if 97 <= b <= 122 or 48 <= b <= 57 or b >= 128 or b in b"@$*'" else 32 for b in range(256))


def words_of(raw: bytes) -> list[bytes]:
    return raw.translate(_FOLD).split()


def char_grams(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Hashed trigrams of all words, each between two blanks, and where each word's begin: as many as it has bytes."""
    b = np.frombuffer(b" " + b" ".join(words) + b"  ", np.uint8)
    g = b[:-2].astype(np.uint32) | b[1:-1].astype(np.uint32) << np.uint32(8) | b[2:].astype(np.uint32) << np.uint32(16)
    sizes = np.array([len(w) for w in words], np.int64)
    own = np.ones(len(g), bool)
    own[np.cumsum(sizes + 1) - 1] = False  # from a word's last byte into the next word
    return (g[own] * np.uint32(2654435761)) >> np.uint32(32 - 13), np.cumsum(sizes) - sizes


def window_starts(n: int) -> list[int]:
    return [0] if n <= WINDOW else [*range(0, n - WINDOW, STRIDE), n - WINDOW]


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


class GatedReader:
    """The network. Gates are stacked as update, reset, candidate."""

    def __init__(self, vocab: dict[bytes, int], seed: int = 5):
        r = np.random.default_rng(seed)
        h, d = HIDDEN, D_WORD + D_CHAR
        f = lambda *s: (r.standard_normal(s) / math.sqrt(s[0])).astype(np.float32)
        self.vocab = vocab
        self.p = {"word": (0.1 * r.standard_normal((len(vocab) + 1, D_WORD))).astype(np.float32), "char": (0.1 * r.standard_normal((CHARS, D_CHAR))).astype(np.float32), "att": f(2 * h, 8), "att_v": f(8), "out": f(2 * h), "bias": np.zeros(1, np.float32)}
        for side in "fb":
            self.p |= {f"w{side}": f(d, 3 * h), f"u{side}": f(h, 3 * h), f"b{side}": np.zeros(3 * h, np.float32)}

    def embed(self, words: list[bytes]) -> tuple[np.ndarray, tuple]:
        ids = np.array([self.vocab.get(w, 0) for w in words], np.int64)
        grams, starts = char_grams(words)
        total = np.add.reduceat(self.p["char"][grams], starts, axis=0)
        sizes = np.diff(starts, append=len(grams)).astype(np.float32)[:, None]
        return np.concatenate([self.p["word"][ids], total / np.sqrt(sizes)], 1), (ids, grams, starts, sizes)

    def _read(self, gates: np.ndarray, u: np.ndarray, mask: np.ndarray, order: range, keep: bool):
        """States of one direction; gates: (windows, words, 3 h)."""
        n, _, h3 = gates.shape
        h = h3 // 3
        state = np.zeros((n, h), np.float32)
        states = np.zeros((n, gates.shape[1], h), np.float32)
        cache = []
        for t in order:
            a = gates[:, t]
            zr = _sigmoid(a[:, : 2 * h] + state @ u[:, : 2 * h])
            z, r = zr[:, :h], zr[:, h:]
            c = np.tanh(a[:, 2 * h :] + (r * state) @ u[:, 2 * h :])
            m = mask[:, t, None]
            new = state + m * (1 - z) * (c - state)
            if keep:
                cache.append((t, state, z, r, c, m))
            state = new
            states[:, t] = state
        return states, cache

    def forward(self, gf: np.ndarray, gb: np.ndarray, mask: np.ndarray, keep: bool = False):
        p, t = self.p, mask.shape[1]
        sf, cf = self._read(gf, p["uf"], mask, range(t), keep)
        sb, cb = self._read(gb, p["ub"], mask, range(t - 1, -1, -1), keep)
        s = np.concatenate([sf, sb], 2)
        e = np.tanh(s @ p["att"])
        a = np.where(mask > 0, e @ p["att_v"], -1e9)
        a = np.exp(a - a.max(1, keepdims=True)) * (mask > 0)
        a /= np.maximum(a.sum(1, keepdims=True), 1e-9)
        pooled = np.einsum("nt,nth->nh", a, s)
        logit = pooled @ p["out"] + p["bias"][0]
        return logit, (s, e, a, pooled, cf, cb) if keep else None

    def backward(self, d_logit: np.ndarray, kept, grads: dict) -> tuple[np.ndarray, np.ndarray]:
        """Adds to ``grads``; returns the gradients of both directions' gates."""
        p = self.p
        s, e, a, pooled, cf, cb = kept
        grads["out"] += pooled.T @ d_logit
        grads["bias"] += d_logit.sum()
        d_pool = d_logit[:, None] * p["out"]
        d_s = a[:, :, None] * d_pool[:, None, :]
        d_a = np.einsum("nth,nh->nt", s, d_pool)
        d_raw = a * (d_a - (a * d_a).sum(1, keepdims=True))
        grads["att_v"] += np.einsum("nt,ntk->k", d_raw, e)
        d_e = d_raw[:, :, None] * p["att_v"] * (1 - e * e)
        grads["att"] += np.einsum("nth,ntk->hk", s, d_e)
        d_s += d_e @ p["att"].T
        out = []
        for side, cache, part in (("f", cf, d_s[:, :, :HIDDEN]), ("b", cb, d_s[:, :, HIDDEN:])):
            u, h = p[f"u{side}"], HIDDEN
            d_gates = np.zeros((*part.shape[:2], 3 * h), np.float32)
            d_state = np.zeros((len(part), h), np.float32)
            for t, state, z, r, c, m in reversed(cache):
                d_state = d_state + part[:, t]
                d_c = d_state * m * (1 - z) * (1 - c * c)
                d_z = -d_state * m * (c - state) * z * (1 - z)
                d_rs = d_c @ u[:, 2 * h :].T
                d_r = d_rs * state * r * (1 - r)
                d_zr = np.concatenate([d_z, d_r], 1)
                grads[f"u{side}"][:, : 2 * h] += state.T @ d_zr
                grads[f"u{side}"][:, 2 * h :] += (r * state).T @ d_c
                d_gates[:, t] = np.concatenate([d_zr, d_c], 1)
                d_state = d_state * (1 - m * (1 - z)) + d_rs * r + d_zr @ u[:, : 2 * h].T
            out.append(d_gates)
        return out[0], out[1]

    def step(self, windows: list[list[bytes]], y: np.ndarray, adam: dict, rate: float) -> float:
        words = sorted({w for ws in windows for w in ws})
        number = {w: k for k, w in enumerate(words)}
        x, (ids, grams, starts, sizes) = self.embed(words)
        idx = np.zeros((len(windows), WINDOW), np.int64)
        mask = np.zeros((len(windows), WINDOW), np.float32)
        for k, ws in enumerate(windows):
            idx[k, : len(ws)] = [number[w] for w in ws]
            mask[k, : len(ws)] = 1
        p = self.p
        logit, kept = self.forward((x @ p["wf"] + p["bf"])[idx], (x @ p["wb"] + p["bb"])[idx], mask, True)
        prob = _sigmoid(logit)
        grads = {k: np.zeros_like(v) for k, v in p.items()}
        dx = np.zeros_like(x)
        for side, d_gates in zip("fb", self.backward(((prob - y) / len(y)).astype(np.float32), kept, grads)):
            flat = d_gates.reshape(-1, d_gates.shape[2])
            per_word = np.zeros((len(words), flat.shape[1]), np.float32)
            np.add.at(per_word, idx.ravel(), flat)
            grads[f"w{side}"] += x.T @ per_word
            grads[f"b{side}"] += flat.sum(0)
            dx += per_word @ p[f"w{side}"].T
        np.add.at(grads["word"], ids, dx[:, :D_WORD])
        counts = sizes[:, 0].astype(np.int64)
        each = np.repeat(np.arange(len(words)), counts)
        np.add.at(grads["char"], grams[np.concatenate([np.arange(s, s + c) for s, c in zip(starts, counts)])], (dx[:, D_WORD:] / np.sqrt(sizes))[each])
        adam["t"] += 1
        for k, g in grads.items():
            m, v = adam.setdefault(k, [np.zeros_like(g), np.zeros_like(g)])
            m += 0.1 * (g - m)
            v += 0.001 * (g * g - v)
            p[k] -= rate * (m / (1 - 0.9 ** adam["t"])) / (np.sqrt(v / (1 - 0.999 ** adam["t"])) + 1e-8)
        return float(-np.mean(np.where(y > 0, np.log(prob + 1e-9), np.log(1 - prob + 1e-9))))

    def window_logits(self, docs: list[list[bytes]], block: int = 4096) -> tuple[np.ndarray, np.ndarray]:
        """Logits of all windows of all texts, and where each text's begin."""
        number: dict[bytes, int] = {}
        flat = [number.setdefault(w, len(number)) for ws in docs for w in ws]
        flat_ids = np.array([*flat, len(number)], np.int32)  # the last stands for no word
        p = self.p
        if number:
            x, _ = self.embed(list(number))
        else:
            x = np.zeros((0, D_WORD + D_CHAR), np.float32)
        x = np.concatenate([x, np.zeros((1, x.shape[1]), np.float32)])
        gf, gb = x @ p["wf"] + p["bf"], x @ p["wb"] + p["bb"]
        base, begins, ends, firsts = 0, [], [], []
        for ws in docs:
            firsts.append(len(begins))
            at = window_starts(len(ws))
            begins += [base + s for s in at]
            ends += [base + len(ws)] * len(at)
            base += len(ws)
        begins, ends = np.array(begins, np.int64), np.array(ends, np.int64)
        logits = np.empty(len(begins), np.float32)
        for a in range(0, len(begins), block):
            at = begins[a : a + block, None] + np.arange(WINDOW)
            inside = at < ends[a : a + block, None]
            idx = flat_ids[np.where(inside, at, len(flat))]
            logits[a : a + block] = self.forward(gf[idx], gb[idx], inside.astype(np.float32))[0]
        return logits, np.array(firsts, np.int64)


class ToxicityModel:
    def __init__(self, texts: list[tuple[str, int]], seed: int = 5):
        docs = [words_of(t.encode()) for t, _ in texts]
        y = np.array([q for _, q in texts])
        self.share, self.net = float(y.mean()) if len(y) else 0.0, None
        if len({int(q) for ws, q in zip(docs, y) if ws}) < 2:
            return
        rng = np.random.default_rng(seed)
        seen = [Counter(w for ws, q in zip(docs, y) if q == c for w in set(ws)) for c in (0, 1)]
        total = [max(1, int((y == c).sum())) for c in (0, 1)]
        odds = {w: math.log((seen[1][w] + 0.3) / total[1]) - math.log((seen[0][w] + 0.3) / total[0]) for w in seen[1]}
        known = [w for w, n in sorted((seen[0] + seen[1]).items(), key=lambda x: (-x[1], x[0])) if n >= 3][:MAX_VOCAB]
        self.net = GatedReader({w: k + 1 for k, w in enumerate(known)}, seed)
        cut = [[ws[s : s + WINDOW] for s in window_starts(len(ws))] for ws in docs]
        toxic, clean = [k for k in range(len(docs)) if y[k] and docs[k]], [k for k in range(len(docs)) if not y[k] and docs[k]]
        best = {k: max(range(len(cut[k])), key=lambda j: max(odds.get(w, 0.0) for w in cut[k][j])) for k in toxic}
        adam: dict = {"t": 0}
        for epoch in range(EPOCHS):
            hard: dict[int, int] = {}
            if epoch >= 2:
                logits, firsts = self.net.window_logits(docs)
                ends = np.append(firsts[1:], len(logits))
                top = {k: int(np.argmax(logits[firsts[k] : ends[k]])) for k in range(len(docs))}
                best, hard = {k: top[k] for k in toxic}, {k: top[k] for k in clean}
            sure = toxic
            if epoch >= 4:
                bar = np.quantile([logits[firsts[k] + top[k]] for k in clean], 0.98)
                sure = [k for k in toxic if logits[firsts[k] + top[k]] >= bar] or toxic
            rows = [(cut[k][best[k]], 1) for k in sure]
            for k in clean:
                rows += [(cut[k][int(rng.integers(len(cut[k])))], 0)] + ([(cut[k][hard[k]], 0)] if k in hard else [])
            order = rng.permutation(len(rows))
            for a in range(0, len(order), 64):
                part = [rows[k] for k in order[a : a + 64]]
                # a word is now and then taken for an unknown one, so that its characters count too
                windows = [[w if rng.random() > 0.05 else w + b"'" for w in ws] for ws, _ in part]
                self.net.step(windows, np.array([q for _, q in part], np.float32), adam, 0.01 if epoch < EPOCHS - 2 else 0.003)
        logits, firsts = self.net.window_logits(docs)
        top = np.maximum.reduceat(logits, firsts)
        # where few texts of either class fall on the wrong side
        edges = np.linspace(-4, 8, 61)
        wrong = [((top >= e) & (y == 0)).mean() * 2 + ((top < e) & (y == 1)).mean() for e in edges]
        best_edges = edges[np.isclose(wrong, min(wrong))]
        self.shift = float(np.median(best_edges))

    def score(self, raw: bytes, offs: np.ndarray) -> np.ndarray:
        n = len(offs) - 1
        if self.net is None or not n:
            return np.full(n, self.share)
        folded = raw.translate(_FOLD)
        logits, firsts = self.net.window_logits([folded[a:b].split() for a, b in zip(offs[:-1].tolist(), offs[1:].tolist())])
        return _sigmoid(np.maximum.reduceat(logits, firsts).astype(np.float64) - self.shift)


def learn(docs: DataFrame, labels: DataFrame, label: str = "toxic", per_class: int = PER_CLASS) -> ToxicityModel:
    return ToxicityModel(labelled_texts(docs, labels, label, per_class))
