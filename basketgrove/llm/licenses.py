"""Licence scans: matching statistics against a generalised suffix automaton of licence tokens.

Every text streams its words through one automaton of all templates. At each
word the automaton knows the longest run ending there that occurs in some
template, and its suffix links the longest one of every other template: the
matching statistics of each. Runs of ``min_match`` words or more that can't go
on are chained, in order of both text and template, into the part of each
template that the text covers. A template with a name (short notices are half
common wording) counts only where one run holds the name. A phrase (a short
fixed wording) is found where its own state lies on the suffix links of the
current state.

Defined cases: a null or empty text has no words, no labels and score 0; a
text of any length is walked whole; repeated phrases all count; other columns
pass through, and those named as an output are replaced.
"""

from __future__ import annotations

from collections import deque
from itertools import groupby

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from basketgrove.llm.arrowtext import text_slices
from basketgrove.llm.shared import Shared
from basketgrove.llm.words import FOLD, folded_words

# Phrases and their labels.
PHRASES = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}
# Public notices of common licences, by label.
TEMPLATES = {
    "mit": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    "apache": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    "gpl": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.",
    "bsd": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    "isc": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "mpl": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.",
    "unlicense": "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
    "apache-short": "Licensed under the Apache License, Version 2.0.",
    "gpl-short": "This work is licensed under the GNU General Public License, version 3.",
    "mit-short": "Released under the MIT License.",
    "cc-by-nc": "Licensed under CC BY-NC 4.0.",
    "cc-by-sa": "Licensed under CC BY-SA 4.0.",
    "cc-by-4": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "cc-by-nc-4": "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.",
    "cc-by-sa-4": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    "cc-by-nd-4": "This work is licensed under a Creative Commons Attribution-NoDerivatives 4.0 International License.",
    "cc-by-nc-sa-4": "This work is licensed under a Creative Commons Attribution-NonCommercial-ShareAlike 4.0 International License.",
    "cc-by-nc-nd-4": "This work is licensed under a Creative Commons Attribution-NonCommercial-NoDerivatives 4.0 International License.",
    "cc0": "This work is licensed under a Creative Commons Zero v1.0 Universal License.",
}
# What names the licence in a short notice.
NAMES = {
    "apache-short": "Apache License",
    "gpl-short": "GNU General Public License",
    "mit-short": "MIT License",
    "cc-by-nc": "CC BY-NC 4",
    "cc-by-sa": "CC BY-SA 4",
    "cc-by-4": "Commons Attribution 4",
    "cc-by-nc-4": "Attribution-NonCommercial 4",
    "cc-by-sa-4": "Attribution-ShareAlike 4",
    "cc-by-nd-4": "Attribution-NoDerivatives 4",
    "cc-by-nc-sa-4": "NonCommercial-ShareAlike 4",
    "cc-by-nc-nd-4": "NonCommercial-NoDerivatives 4",
    "cc0": "Creative Commons Zero",
}
MIN_MATCH = 4
MIN_COVER = 0.5


class SuffixAutomaton:
    """Of several token sequences: one state for each class of runs that end at the same places."""

    def __init__(self, templates: dict[str, str], phrases: dict[str, str], names: dict[str, str] | None = None):
        self.names = [*templates, *phrases]
        self.n_templates = len(templates)
        texts = [folded_words(t) for t in (*templates.values(), *phrases)]
        self.sizes = [len(t) for t in texts]
        self.vocab: dict[bytes, int] = {}
        self.next: list[dict[int, int]] = [{}]
        self.link, self.length = [-1], [0]
        ends: list[dict[int, set[int]]] = [{}]  # template: all ends
        for t, words in enumerate(texts):
            last = 0
            for k, w in enumerate(words):
                last = self._extend(last, self.vocab.setdefault(w, len(self.vocab)), ends)
                ends[last].setdefault(t, set()).add(k + 1)
        for s in sorted(range(1, len(self.link)), key=lambda s: -self.length[s]):
            above = ends[self.link[s]]
            for t, e in ends[s].items():
                above[t] = above.get(t, set()) | e
        self.ends = [{t: tuple(sorted(every)) for t, every in x.items() if t < len(templates)} for x in ends]
        self.name_at: dict[int, list[tuple[int, int]]] = {}  # template: where its name stands in it
        for t, (template, words) in enumerate(zip(templates, texts)):
            name = folded_words((names or {}).get(template, ""))
            places = [(k, k + len(name)) for k in range(len(words)) if name and words[k : k + len(name)] == name]
            if name and not places:
                raise ValueError(f"the template {template} does not hold its name")
            if name:
                self.name_at[t] = places
        self.longest: dict[int, list[tuple[int, int]]] = {}
        own: list[list[tuple[int, str]]] = [[] for _ in self.link]
        for phrase, label in phrases.items():
            s = 0
            words = folded_words(phrase)
            for w in words:
                s = self.next[s][self.vocab[w]]
            own[s].append((len(words), label))
        self.phrases: list[tuple[tuple[int, str], ...]] = [()] * len(self.link)
        for s in sorted(range(1, len(self.link)), key=lambda s: self.length[s]):
            self.phrases[s] = self.phrases[self.link[s]] + tuple(own[s])

    def _copy(self, s: int, length: int, ends: list) -> int:
        self.next.append(dict(self.next[s]))
        self.link.append(self.link[s])
        self.length.append(length)
        ends.append({})
        self.link[s] = len(self.link) - 1
        return len(self.link) - 1

    def _redirect(self, p: int, w: int, old: int, new: int) -> None:
        while p >= 0 and self.next[p].get(w) == old:
            self.next[p][w] = new
            p = self.link[p]

    def _extend(self, last: int, w: int, ends: list) -> int:
        if w in self.next[last]:  # seen in an earlier template
            q = self.next[last][w]
            if self.length[q] == self.length[last] + 1:
                return q
            c = self._copy(q, self.length[last] + 1, ends)
            self._redirect(last, w, q, c)
            return c
        self.next.append({})
        self.length.append(self.length[last] + 1)
        self.link.append(0)
        ends.append({})
        new, p = len(self.link) - 1, last
        while p >= 0 and w not in self.next[p]:
            self.next[p][w] = new
            p = self.link[p]
        if p >= 0:
            q = self.next[p][w]
            if self.length[q] != self.length[p] + 1:
                c = self._copy(q, self.length[p] + 1, ends)
                self._redirect(p, w, q, c)
                q = c
            self.link[new] = q
        return new

    def per_template(self, s: int) -> list[tuple[int, int]]:
        """Each template that holds a run which ends in state s, with the first state on the links that it holds."""
        if s not in self.longest:
            first: dict[int, int] = {}
            v = s
            while v > 0:
                for t in self.ends[v]:
                    first.setdefault(t, v)
                v = self.link[v]
            self.longest[s] = list(first.items())
        return self.longest[s]

    def walk(self, ids: list[int], min_match: int) -> tuple[list[tuple[int, str]], dict[int, list[tuple[int, int, int]]]]:
        """Phrase places (start, label), and per template the maximal matches (text end, template end, length)."""
        nxt, link, length, phrases = self.next, self.link, self.length, self.phrases
        found: list[tuple[int, str]] = []
        runs: dict[int, list[tuple[int, int, int]]] = {}
        going: dict[int, tuple[int, int]] = {}  # template: length and state of its run that ends here
        s = n = 0
        for i, w in enumerate(ids):
            if w < 0:
                s = n = 0
            else:
                while s and w not in nxt[s]:
                    s = link[s]
                    n = length[s]
                s = nxt[s].get(w, 0)
                n = n + 1 if s else 0
                if phrases[s]:
                    found += [(i + 1 - m, label) for m, label in phrases[s] if m <= n]
            if n >= min_match or going:
                now = {t: (size, v) for t, v in self.per_template(s) if (size := min(n, length[v])) >= min_match} if n >= min_match else {}
                for t, (size, v) in going.items():
                    if t not in now or now[t][0] <= size:
                        runs.setdefault(t, []).extend((i, e, size) for e in self.ends[v][t])
                going = now
        for t, (size, v) in going.items():
            runs.setdefault(t, []).extend((len(ids), e, size) for e in self.ends[v][t])
        return found, runs


def chained(matches: list[tuple[int, int, int]], size: int) -> int:
    """Most template words covered by matches that go forward in both text and template. A run of the text that the
    template holds in several places comes with each of them; no word of the text counts twice."""
    best = [0] * (size + 1)  # by template end, over the matches that end before the run at hand begins
    late: deque[tuple[int, int, int]] = deque()  # (text end, template end, words) of those that overlap it
    for (at, n), run in groupby(sorted(set(matches)), key=lambda m: (m[0], m[2])):
        while late and late[0][0] <= at - n:  # runs begin in the order in which they end
            _, e, words = late.popleft()
            best[e] = max(best[e], words)
        found = []
        for _, end, _ in run:
            before = max((best[e] + min(n, end - e) for e in range(1, end) if best[e]), default=0)
            over = max((words + min(n, end - e, at - i) for i, e, words in late if e < end), default=0)
            found.append((at, end, max(n, before, over)))
        late.extend(found)
    return max(*best, *(words for _, _, words in late))


# Labels of templates that do not bear their own.
LABEL_OF = {"apache-short": "apache", "gpl-short": "gpl", "mit-short": "mit", "cc-by-4": "cc-by", "cc-by-nc-4": "cc-by-nc", "cc-by-sa-4": "cc-by-sa", "cc-by-nd-4": "cc-by-nd", "cc-by-nc-sa-4": "cc-by-nc-sa", "cc-by-nc-nd-4": "cc-by-nc-nd"}


def judge(automaton: SuffixAutomaton, words: list[bytes], min_match: int, min_cover: float):
    get = automaton.vocab.get
    found, runs = automaton.walk([get(w, -1) for w in words], min_match)
    cover: dict[str, float] = {}
    for t, matches in runs.items():
        named = automaton.name_at.get(t)
        if named is None or any(e - n <= a and b <= e for _, e, n in matches for a, b in named):
            label = LABEL_OF.get(automaton.names[t], automaton.names[t])
            cover[label] = max(cover.get(label, 0.0), chained(matches, automaton.sizes[t]) / automaton.sizes[t])
    base = sorted({label for _, label in found})
    labels = sorted({*base, *(k for k, v in cover.items() if v >= min_cover)})
    starts = [s for s, _ in found]
    return len(words), len(found), min(starts, default=None), max(starts, default=None), ",".join(base), ",".join(labels), 1.0 if base else max(cover.values(), default=0.0)


OUT = T.StructType([T.StructField("n_words", T.LongType()), T.StructField("n_base", T.LongType()), T.StructField("first_word", T.LongType()), T.StructField("last_word", T.LongType()), T.StructField("base_labels", T.StringType()), T.StructField("labels", T.StringType()), T.StructField("score", T.DoubleType())])


def scan(docs: DataFrame, text: str = "text", templates: dict[str, str] = TEMPLATES, phrases: dict[str, str] = PHRASES, names: dict[str, str] = NAMES, min_match: int = MIN_MATCH, min_cover: float = MIN_COVER) -> DataFrame:
    """Each document with its words, phrase places, labels and best covered share of a template."""
    base = docs.drop(*OUT.names)
    held = Shared(docs.sparkSession, SuffixAutomaton(templates, phrases, {t: n for t, n in names.items() if t in templates}))  # bounded by the templates

    def run(batches):
        automaton = held.value
        for batch in batches:
            for part, raw, offs in text_slices(batch, text):
                folded = raw.translate(FOLD)
                rows = [judge(automaton, folded[a:b].split(), min_match, min_cover) for a, b in zip(offs[:-1].tolist(), offs[1:].tolist())]
                types = [pa.int64()] * 4 + [pa.string()] * 2 + [pa.float64()]
                yield pa.RecordBatch.from_arrays([*part.columns, *(pa.array([r[k] for r in rows], t) for k, t in enumerate(types))], names=[*part.schema.names, *OUT.names])

    return base.mapInArrow(run, T.StructType([*base.schema.fields, *OUT.fields]))
