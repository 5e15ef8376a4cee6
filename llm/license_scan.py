"""License scans: template markup compiled to token automata.

A template is wording with two kinds of markup: `[[...]]` encloses words that may be left out, and
`{{n}}` stands for up to n arbitrary words (a name, a year, a list of holders). Both compile into a
nondeterministic automaton over words. A text contains a license if, from some word on, the automaton
reaches its end; every mandatory word must then have matched exactly, in order. Case, punctuation
and white space don't count.

Documents are split into words and hashed in columns. Phrases of the base list are found by
comparing hashes of neighbouring words. Automata run only from words that can begin a template, in
documents that hold the template's three longest mandatory words; that test loses nothing, because an
accepted text contains every mandatory word.

Defined cases: null and empty texts have no words, no labels and score 0; places of overlapping
phrases all count; of several runs from one word the shortest accepted counts; repeated rows get equal
results; a very long text is scanned in one piece of columns, with memory in proportion to it; only the id
and the text are read, so other columns may have any name; templates without mandatory words are refused.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from . import textkernel
from .spark_util import documents, keyed, map_batches

# Phrases of the base scan; licence texts and notices from the licences' public wording, in lower case without punctuation, with holders,
# years, titles and numbering as replaceable or optional regions; the wordings that refer to a licence by name.
PHRASES = [("gnu general public license", "gpl"), ("apache license", "apache"), ("cc by", "cc-by"), ("mit license", "mit")]
_AS_IS = (
    "the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular purpose and noninfringement "
    "in no event shall the {{6}} be liable for any claim damages or other liability whether in an action of contract tort or otherwise arising from out of or in connection with the software or the use or other dealings in the software"
)
_BSD = (
    "[[copyright {{12}}]] [[all rights reserved]] redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met "
    "[[1]] [[a]] redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer "
    "[[2]] [[b]] redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution"
)
_BSD_NAMES = "[[3]] [[c]] neither the name of {{12}} nor the names of [[its]] [[other]] contributors may be used to endorse or promote products derived from this software without specific prior written permission"
_BSD_END = (
    "this software is provided by {{8}} as is and any express or implied warranties including but not limited to the implied warranties of merchantability and fitness for a particular purpose are disclaimed "
    "in no event shall {{10}} be liable for any direct indirect incidental special exemplary or consequential damages including but not limited to procurement of substitute goods or services loss of use data or profits or business interruption "
    "however caused and on any theory of liability whether in contract strict liability or tort including negligence or otherwise arising in any way out of the use of this software even if advised of the possibility of such damage"
)
_ISC_END = (
    "the software is provided as is and {{6}} all warranties with regard to this software including all implied warranties of merchantability and fitness in no event shall {{6}} be liable for any special direct indirect or consequential damages "
    "or any damages whatsoever resulting from loss of use data or profits whether in an action of contract negligence or other tortious action arising out of or in connection with the use or performance of this software"
)
_FREE = "is free software you can redistribute it and or modify it under the terms of the gnu {family} public license as published by the free software foundation {version}"
_VERSIONS = {"2.0-only": "version 2 [[of the license]] only", "2.0-or-later": "either version 2 of the license or at your option any later version", "3.0-only": "version 3 [[of the license]] only", "3.0-or-later": "either version 3 of the license or at your option any later version"}
TEMPLATES = [
    (
        "mit",
        "[[the]] [[mit license]] [[copyright {{12}}]] permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software "
        "to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense "
        "and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions "
        "the above copyright notice and this permission notice [[including the next paragraph]] shall be included in all copies or substantial portions of the software " + _AS_IS,
    ),
    ("isc", "[[isc license]] [[copyright {{12}}]] permission to use copy modify and [[or]] distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies " + _ISC_END),
    ("0bsd", "[[copyright {{12}}]] permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted " + _ISC_END),
    ("bsd-2-clause", f"{_BSD} {_BSD_END}"),
    ("bsd-3-clause", f"{_BSD} {_BSD_NAMES} {_BSD_END}"),
    (
        "zlib",
        "[[copyright {{12}}]] this software is provided as is without any express or implied warranty in no event will the authors be held liable for any damages arising from the use of this software "
        "permission is granted to anyone to use this software for any purpose including commercial applications and to alter it and redistribute it freely subject to the following restrictions "
        "[[1]] the origin of this software must not be misrepresented you must not claim that you wrote the original software if you use this software in a product an acknowledgment in the product documentation would be appreciated but is not required "
        "[[2]] altered source versions must be plainly marked as such and must not be misrepresented as being the original software [[3]] this notice may not be removed or altered from any source distribution",
    ),
    (
        "unlicense",
        "this is free and unencumbered software released into the public domain anyone is free to copy modify publish use compile sell or distribute this software either in source code form or as a compiled binary for any purpose commercial or non commercial and by any means",
    ),
    (
        "apache-2.0",
        "[[copyright {{12}}]] licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license you may obtain a copy of the license at {{1}} www apache org licenses license 2 0 "
        "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied "
        "see the license for the specific language governing permissions and limitations under the license",
    ),
    ("mpl-2.0", "this source code form is subject to the terms of the mozilla public license v 2 0 if a copy of the mpl was not distributed with this file you can obtain one at {{1}} mozilla org mpl 2 0"),
    *[(f"{short}-{v}", _FREE.format(family=family, version=words)) for short, family in (("gpl", "general"), ("lgpl", "lesser general"), ("agpl", "affero general")) for v, words in _VERSIONS.items()],
    ("cc-by-4.0", "this work is licensed under [[a]] [[the]] creative commons attribution 4 0 international license"),
    ("cc-by-sa-4.0", "this work is licensed under [[a]] [[the]] creative commons attribution share alike 4 0 international license"),
    ("cc-by-nc-4.0", "this work is licensed under [[a]] [[the]] creative commons attribution non commercial 4 0 international license"),
    ("cc0-1.0", "to the extent possible under law {{12}} waived all copyright and related or neighboring rights to"),
    # by name
    ("mit", "[[licensed]] [[released]] under the [[terms of the]] mit license"),
    ("apache-2.0", "[[licensed]] [[released]] under the [[terms of the]] apache license version 2 0"),
    ("gpl-2.0", "[[licensed]] [[released]] under the [[terms of the]] gnu general public license [[as published by the free software foundation]] [[either]] version 2"),
    ("gpl-3.0", "[[licensed]] [[released]] under the [[terms of the]] gnu general public license [[as published by the free software foundation]] [[either]] version 3"),
    ("cc-by-4.0", "[[licensed]] [[released]] under [[a]] [[the]] [[creative commons]] [[attribution]] cc by 4 0"),
    ("cc-by-sa-4.0", "[[licensed]] [[released]] under [[a]] [[the]] [[creative commons]] [[attribution share alike]] cc by sa 4 0"),
    ("cc-by-nc-4.0", "[[licensed]] [[released]] under [[a]] [[the]] [[creative commons]] [[attribution non commercial]] cc by nc 4 0"),
    ("cc0-1.0", "cc0 1 0 universal"),
]

_WORD_BYTES = np.zeros(256, dtype=bool)
_WORD_BYTES[48:58] = _WORD_BYTES[65:91] = _WORD_BYTES[97:123] = _WORD_BYTES[128:] = True


class Automaton:
    """States are numbers; `steps[s]` lists (word or None for any, next state), `jumps[s]` the states reached for free."""

    def __init__(self, template: str):
        self.steps: list[list[tuple[str | None, int]]] = [[]]
        self.jumps: list[list[int]] = [[]]
        self.mandatory: list[str] = []
        state, opened = 0, []
        for part in re.findall(r"\[\[|\]\]|\{\{\d+\}\}|[^\s\[\]{}]+", template):
            if part == "[[":
                opened.append(state)
            elif part == "]]":
                self.jumps[opened.pop()].append(state)
            elif part.startswith("{{"):
                before = [state]
                for _ in range(int(part[2:-2])):
                    state = self._step(state, None)
                    before.append(state)
                for s in before[:-1]:
                    self.jumps[s].append(state)
            else:
                state = self._step(state, part)
                if not opened:
                    self.mandatory.append(part)
        self.end = state
        self._start, self._moves = frozenset(self._closed({0})), {}
        self._known = frozenset(w for step in self.steps for w, _ in step if w is not None)
        if opened or not self.mandatory:
            raise ValueError("a template needs mandatory words and closed markup")

    def _step(self, state: int, word: str | None) -> int:
        self.steps.append([])
        self.jumps.append([])
        self.steps[state].append((word, len(self.steps) - 1))
        return len(self.steps) - 1

    def _closed(self, states: set[int]) -> set[int]:
        todo, out = list(states), set(states)
        while todo:
            for s in self.jumps[todo.pop()]:
                if s not in out:
                    out.add(s)
                    todo.append(s)
        return out

    def firsts(self) -> set[str | None]:
        return {w for s in self._closed({0}) for w, _ in self.steps[s]}

    def match(self, words: list[str], at: int) -> int | None:
        """The end of the shortest accepted run of words from place `at` on. Steps between sets of states are kept; words that no template step names are all alike."""
        now = self._start
        while now:
            if self.end in now:
                return at
            if at == len(words):
                return None
            word = words[at] if words[at] in self._known else None
            then = self._moves.get((now, word))
            if then is None:
                then = frozenset(self._closed({t for s in now for w, t in self.steps[s] if w is None or w == word}))
                if len(self._moves) < 100_000:
                    self._moves[now, word] = then
            now = then
            at += 1
        return None


def _hash(words: list[str]) -> np.ndarray:
    raw = np.frombuffer(" ".join(words).encode(), np.uint8)
    return textkernel.words(raw, np.array([0, len(raw)]), True, _WORD_BYTES)[2]


class Scanner:
    """Phrases and templates ready to be applied to columns."""

    def __init__(self, phrases: list[tuple[str, str]], templates: list[tuple[str, str]]):
        self.phrases = [(_hash(p.split()), label) for p, label in phrases]
        self.templates = [(label, Automaton(t)) for label, t in templates]
        needed = [sorted(set(a.mandatory), key=lambda w: (-len(w), w))[:3] for _, a in self.templates]
        self.needed = [np.sort(_hash(n)) for n in needed]
        self.telling = np.unique(np.concatenate(self.needed)) if self.needed else np.zeros(0, np.uint64)
        self.places = [np.searchsorted(self.telling, n) for n in self.needed]

    def scan(self, raw: np.ndarray, offsets: np.ndarray):
        """For each document: words, places, first and last place, base labels, all labels, share of its words inside accepted templates."""
        start, end, hashes, first = textkernel.words(raw, offsets, True, _WORD_BYTES)
        docs, n = len(offsets) - 1, len(hashes)
        doc = np.repeat(np.arange(docs), np.diff(first))
        counts, low, high = np.zeros(docs, np.int64), np.full(docs, -1), np.full(docs, -1)
        base: list[set[str]] = [set() for _ in range(docs)]
        for wanted, label in self.phrases:
            k = len(wanted)
            if n < k:
                continue
            hit = doc[: n - k + 1] == doc[k - 1 :]
            for i in range(k):
                hit &= hashes[i : n - k + 1 + i] == wanted[i]
            at = np.flatnonzero(hit)
            owner, place = doc[at], at - first[doc[at]]
            np.add.at(counts, owner, 1)
            for d, p in zip(owner.tolist(), place.tolist(), strict=True):
                base[d].add(label)
                low[d] = p if low[d] < 0 else min(low[d], p)
                high[d] = max(high[d], p)
        labels, score = [set(b) for b in base], np.zeros(docs)
        lowered = textkernel.lower(raw).tobytes()
        at = np.minimum(np.searchsorted(self.telling, hashes), max(len(self.telling) - 1, 0))
        tells = self.telling[at] == hashes if len(self.telling) else np.zeros(n, bool)
        owners, back = np.unique(doc[tells], return_inverse=True)
        held = np.zeros((len(owners), len(self.telling)), bool)
        held[back, at[tells]] = True
        possible = np.array([held[:, w].all(axis=1) for w in self.places]) if self.places else np.zeros((0, len(owners)), bool)
        for k in np.flatnonzero(possible.any(axis=0)).tolist():
            d = int(owners[k])
            chosen = np.flatnonzero(possible[:, k]).tolist()
            words = [lowered[a:b].decode("utf-8", "replace") for a, b in zip(start[first[d] : first[d + 1]].tolist(), end[first[d] : first[d + 1]].tolist(), strict=True)]
            covered = np.zeros(len(words), bool)
            for i in chosen:
                label, automaton = self.templates[i]
                begins = automaton.firsts()
                for at, word in enumerate(words):
                    if word in begins or None in begins:
                        stop = automaton.match(words, at)
                        if stop is not None:
                            labels[d].add(label)
                            covered[at:stop] = True
            score[d] = covered.mean() if len(words) else 0.0
        return np.diff(first), counts, low, high, base, labels, score


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", phrases: list | None = None, templates: list | None = None) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score: the share of words that accepted templates cover."""
    scanner = Scanner(PHRASES if phrases is None else phrases, TEMPLATES if templates is None else templates)

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        raw, off = textkernel.utf8_column(batch.column("text"))
        parts = [scanner.scan(raw[off[a] : off[b]], off[a : b + 1] - off[a]) for a, b in textkernel.slices(off)]
        if not parts:
            return None
        words, counts, low, high, _, _, score = (np.concatenate([p[k] for p in parts]) if k not in (4, 5) else None for k in range(7))
        joined = lambda k: pa.array([",".join(sorted(x)) for p in parts for x in p[k]], pa.string())
        none = counts == 0
        columns = [batch.column("doc_id"), pa.array(words.astype(np.int64)), pa.array(counts), pa.array(low.astype(np.int64), mask=none), pa.array(high.astype(np.int64), mask=none), joined(4), joined(5), pa.array(score)]
        return pa.RecordBatch.from_arrays(columns, names=["doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score"])

    return map_batches(keyed(docs, id_col, text_col), run, "doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double")


def op10_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(documents(spark, sf_dir))
