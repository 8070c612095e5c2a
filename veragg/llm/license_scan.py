"""License scans with a generalised suffix automaton over the words of license templates.

The automaton recognises every run of words that stands in any template. A text is streamed through it once; at each word the
length of the longest run that ends there is known (matching statistics). Maximal long runs are chained in the order of text and
template, by the chain that covers most words, into spans; the share of a template's words that a chain covers decides its
label. The short phrases by which licenses are named are templates, too: each place where one stands whole is counted.

Defined cases. Null, empty and wordless texts have no label, no place and score 0. A word that no template holds ends every
run, so only the runs of known words are streamed. Repeated rows are scanned alike; ties between chains go to the earlier.
Columns other than doc_id and text are not looked at.
"""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

# Phrases and their labels.
PHRASES: tuple[tuple[str, str], ...] = (
    ("mit license", "mit"),
    ("apache license", "apache"),
    ("general public license", "gpl"),
)

# Notices of public licenses, from their published texts.
TEMPLATES: tuple[tuple[str, str], ...] = (
    ("mit", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software."),
    ("mit", "Released under the MIT License."),
    ("apache", "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0"),
    ("apache", "Licensed under the Apache License, Version 2.0."),
    ("gpl", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    ("gpl", "This work is licensed under the GNU General Public License, version 3."),
    ("bsd", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer."),
    ("mpl", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/."),
    ("isc", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."),
    ("bsd", "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."),
    ("mit", "THE SOFTWARE IS PROVIDED AS IS, WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."),
    ("apache", "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License."),
    ("lgpl", "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version."),
    ("agpl", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    ("epl", "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0 which is available at https://www.eclipse.org/legal/epl-2.0/"),
    ("cc-by", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    ("cc-by-sa", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."),
    ("bsl", "Distributed under the Boost Software License, Version 1.0. (See accompanying file LICENSE_1_0.txt or copy at https://www.boost.org/LICENSE_1_0.txt)"),
    ("zlib", "This software is provided as-is, without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions"),
    ("unlicense", "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means."),
)

#: Everything below 0x80 but digits and small letters separates words, once A-Z are small.
_TO_BLANK = bytes(b if b >= 0x80 or 0x30 <= b <= 0x39 or 0x61 <= b <= 0x7A else 0x20 for b in range(256))


def words_of(text: bytes) -> list[bytes]:
    return text.lower().translate(_TO_BLANK).split()


@dataclass(frozen=True)
class Settings:
    """least_run: words in a run that counts. gap: words that a chain may skip, in text or template. least_cover: share of a
    template's words that a chain must cover to give its label."""

    least_run: int = 4
    gap: int = 12
    least_cover: float = 0.6


@dataclass
class Automaton:
    """States of the automaton over word numbers. For each state: its longest run, suffix link, edges, the (template, end
    place) pairs at which its runs end, gathered from the states that it is a suffix of, and the whole templates that its
    longest run ends with."""

    words: dict[bytes, int]
    labels: list[str]
    lengths: list[int]
    longest: list[int] = field(default_factory=lambda: [0])
    link: list[int] = field(default_factory=lambda: [-1])
    edges: list[dict[int, int]] = field(default_factory=lambda: [{}])
    ends: list[set[tuple[int, int]]] = field(default_factory=lambda: [set()])
    whole: list[tuple[int, ...]] = field(default_factory=list)

    def _state(self, longest: int, edges: dict[int, int], link: int) -> int:
        self.longest.append(longest)
        self.edges.append(edges)
        self.link.append(link)
        self.ends.append(set())
        return len(self.longest) - 1

    def _split(self, p: int, q: int, word: int) -> int:
        """A state for the shorter runs of q that end with p's runs and the word."""
        clone = self._state(self.longest[p] + 1, dict(self.edges[q]), self.link[q])
        while p >= 0 and self.edges[p].get(word) == q:
            self.edges[p][word] = clone
            p = self.link[p]
        self.link[q] = clone
        return clone

    def extend(self, last: int, word: int) -> int:
        known = self.edges[last].get(word)
        if known is not None:
            return known if self.longest[known] == self.longest[last] + 1 else self._split(last, known, word)
        new, p = self._state(self.longest[last] + 1, {}, 0), last
        while p >= 0 and word not in self.edges[p]:
            self.edges[p][word] = new
            p = self.link[p]
        if p >= 0:
            q = self.edges[p][word]
            self.link[new] = q if self.longest[q] == self.longest[p] + 1 else self._split(p, q, word)
        return new

    def add(self, template: int, words: list[int]) -> None:
        state = 0
        for place, word in enumerate(words):
            state = self.extend(state, word)
            self.ends[state].add((template, place))

    def close(self) -> None:
        by_length = sorted(range(1, len(self.longest)), key=lambda s: self.longest[s])
        self.whole = [()] * len(self.longest)
        for state in by_length:
            own = tuple(t for t, end in sorted(self.ends[state]) if end + 1 == self.lengths[t] == self.longest[state])
            self.whole[state] = own + self.whole[self.link[state]]
        for state in reversed(by_length):
            self.ends[self.link[state]] |= self.ends[state]
        self.ends[0] = set()


def build(templates: tuple[tuple[str, str], ...] = TEMPLATES, phrases: tuple[tuple[str, str], ...] = PHRASES) -> Automaton:
    """One automaton for templates and phrases; the phrases are the first templates."""
    texts = [words_of(p.encode()) for p, _ in phrases] + [words_of(t.encode()) for _, t in templates]
    numbers = {w: i for i, w in enumerate(dict.fromkeys(w for t in texts for w in t))}
    made = Automaton(numbers, [label for _, label in phrases] + [label for label, _ in templates], [len(t) for t in texts])
    for i, t in enumerate(texts):
        made.add(i, [numbers[w] for w in t])
    made.close()
    return made


def _runs(ids: np.ndarray, least: int) -> Iterator[tuple[int, int]]:
    """Stretches of known words, least long at least."""
    known = np.concatenate([[False], ids >= 0, [False]])
    turns = np.flatnonzero(known[1:] != known[:-1])
    starts, stops = turns[::2], turns[1::2]
    for i in np.flatnonzero(stops - starts >= least):
        yield int(starts[i]), int(stops[i])


def scan_words(ids: np.ndarray, auto: Automaton, n_phrases: int, settings: Settings = Settings()) -> dict:
    """places: (start, phrase) of whole phrases. matches: (start, stop, {(template, end)}) of maximal long runs. spans: chains
    (cover, template, start, stop)."""
    shortest = min([auto.lengths[i] for i in range(n_phrases)], default=settings.least_run)
    places: list[tuple[int, int]] = []
    matches: list[tuple[int, int, set[tuple[int, int]]]] = []
    for start, stop in _runs(ids, min(shortest, settings.least_run)):
        state, length = 0, 0
        for at in range(start, stop):
            word = int(ids[at])
            before = (state, length)
            while state and word not in auto.edges[state]:
                state = auto.link[state]
                length = auto.longest[state]
            if word in auto.edges[state]:
                state, length = auto.edges[state][word], length + 1
            if length <= before[1] and before[1] >= settings.least_run:
                matches.append((at - before[1], at, auto.ends[before[0]]))
            for template in auto.whole[state]:
                if template < n_phrases and length >= auto.lengths[template]:
                    places.append((at + 1 - auto.lengths[template], template))
        if length >= settings.least_run:
            matches.append((stop - length, stop, auto.ends[state]))
    return {"places": sorted(places), "matches": matches, "spans": chains(matches, auto, settings)}


def chains(matches: list[tuple[int, int, set[tuple[int, int]]]], auto: Automaton, settings: Settings) -> list[tuple[float, int, int, int]]:
    """For each template the chains of runs in order of text and template, (cover, template, start, stop), that cover most words.
    A run may follow another that ends within the gap before it, in text and in template; words that overlap count once. Of
    chains that share text the one that covers more is taken, then the earlier. A run can only follow runs that end less than
    its own length and the gap before its end, so the work for a run does not grow with the text."""
    anchors: dict[int, list[tuple[int, int, int]]] = {}
    for start, stop, ends in matches:
        for template, end in ends:
            anchors.setdefault(template, []).append((stop, end + 1, stop - start))
    done: list[tuple[float, int, int, int]] = []
    for template, runs in anchors.items():
        runs.sort()
        cover, before, first = [], [], 0
        for i, (stop, end, n) in enumerate(runs):
            best, link = n, -1
            while runs[first][0] < stop - settings.gap - auto.lengths[template]:
                first += 1
            for j in range(first, i):
                s, e, _ = runs[j]
                if s < stop and e < end and stop - n - s <= settings.gap and end - n - e <= settings.gap:
                    value = cover[j] + min(n, stop - s, end - e)
                    if value > best:
                        best, link = value, j
            cover.append(best)
            before.append(link)
        taken: list[tuple[int, int]] = []  # in order; they share no text
        used: set[int] = set()
        for i in sorted(range(len(runs)), key=lambda i: (-cover[i], runs[i])):
            if i in used:
                continue
            at = i
            while before[at] >= 0:
                at = before[at]
                used.add(at)
            start, stop = runs[at][0] - runs[at][2], runs[i][0]
            place = bisect_left(taken, (start, stop))
            if (place == 0 or taken[place - 1][1] <= start) and (place == len(taken) or stop <= taken[place][0]):
                taken.insert(place, (start, stop))
                done.append((min(1.0, cover[i] / auto.lengths[template]), template, start, stop))
    return sorted(done, key=lambda x: (-x[0], x[2], x[1]))


FINDINGS = "n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, spans array<struct<label:string,start:long,stop:long,cover:double>>"


def scan(docs: DataFrame, keep: tuple[str, ...] = ("doc_id",), settings: Settings = Settings(), templates=TEMPLATES, phrases=PHRASES) -> DataFrame:
    """The columns keep and the findings for each row of docs (text). The automaton holds the templates only, whatever the
    corpus; each worker builds its own."""
    fields = {f.name: f for f in docs.schema.fields}
    schema = ", ".join([f"`{k}` {fields[k].dataType.simpleString()}" for k in keep]) + ", " + FINDINGS
    n_phrases = len(phrases)

    def findings(text: bytes, auto: Automaton) -> dict:
        words = words_of(text)
        ids = np.fromiter(map(auto.words.get, words, repeat(-1)), np.int32, len(words))
        got = scan_words(ids, auto, n_phrases, settings)
        places, spans = got["places"], [s for s in got["spans"] if s[0] >= settings.least_cover]
        base = sorted({auto.labels[t] for _, t in places})
        more = sorted({*base, *(auto.labels[t] for _, t, _, _ in spans)})
        top = max([1.0 if places else 0.0, *(s[0] for s in got["spans"])])
        return {
            "n_words": len(words), "n_base": len(places), "first_word": places[0][0] if places else None, "last_word": places[-1][0] if places else None,
            "base_labels": ",".join(base), "labels": ",".join(more), "score": top, "spans": [{"label": auto.labels[t], "start": a, "stop": b, "cover": c} for c, t, a, b in spans],
        }

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        auto = build(templates, phrases)
        kinds = pa.schema([("n_words", pa.int64()), ("n_base", pa.int64()), ("first_word", pa.int64()), ("last_word", pa.int64()), ("base_labels", pa.string()), ("labels", pa.string()), ("score", pa.float64()), ("spans", pa.list_(pa.struct([("label", pa.string()), ("start", pa.int64()), ("stop", pa.int64()), ("cover", pa.float64())])))])
        for whole in batches:
            for at in range(0, whole.num_rows, 512):
                batch = whole.slice(at, 512)
                rows = [findings(t.as_py() or b"", auto) for t in batch.column("text").cast(pa.binary())]
                found = pa.RecordBatch.from_pylist(rows, kinds)
                yield pa.RecordBatch.from_arrays([*[batch.column(k) for k in keep], *found.columns], [*keep, *kinds.names])

    return docs.select(*dict.fromkeys([*keep, "text"])).mapInArrow(run, schema)


