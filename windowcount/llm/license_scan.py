"""License scans by patience alignment of texts with license templates.

A text and a template are word sequences (ASCII letters and digits lower-cased, other ASCII characters are gaps, bytes beyond
ASCII are letters).  Common words at both ends are aligned first; then words that occur once in both are anchors, the longest
increasing subsequence of anchors is kept (patience sorting), and every gap between neighbouring anchors is aligned in the
same way.  Coverage is the share of the template's words that were aligned, within the stretch of the text that the
anchors span.

Every text meets every template: a template is skipped only where it cannot reach the threshold, since an aligned word must
occur in the text: the share of its words that the text has at all is an upper bound of coverage.

Anchors fail where a notice is repeated or its words also occur elsewhere.  Where anchors leave a template below the threshold,
the longest common subsequence with it is taken over every stretch of twice its length (bits of an integer are the
template's words); a stretch is skipped only where the words it shares, or the words new since the last one tried, are too few.

Defined results: null or empty text has no match.  Ties between templates go to the longer one, then by name; a reference
inside the stretch of a whole notice comes after it, whatever the notice's coverage.  Repeated rows: each by itself.  Empty table: empty result.
"""

from __future__ import annotations

import math
from bisect import bisect_left
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from ._common import documents, extended, plain, ship

MIN_COVERAGE = 0.8
SHORT = 12  # templates of fewer words must be there in full

# Public license texts and notices.
_WARRANTY = """the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of
merchantability fitness for a particular purpose and noninfringement in no event shall the authors or copyright holders be liable for any claim
damages or other liability whether in an action of contract tort or otherwise arising from out of or in connection with the software or the use or
other dealings in the software"""
_BSD_TAIL = """this software is provided by the copyright holders and contributors as is and any express or implied warranties including but not
limited to the implied warranties of merchantability and fitness for a particular purpose are disclaimed in no event shall the copyright holder or
contributors be liable for any direct indirect incidental special exemplary or consequential damages including but not limited to procurement of
substitute goods or services loss of use data or profits or business interruption however caused and on any theory of liability whether in contract
strict liability or tort including negligence or otherwise arising in any way out of the use of this software even if advised of the possibility of
such damage"""
_BSD_HEAD = """redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions
are met redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer redistributions in
binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials
provided with the distribution"""
TEMPLATES = {
    "MIT": "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software " + _WARRANTY,
    "BSD-2-Clause": _BSD_HEAD + " " + _BSD_TAIL,
    "BSD-3-Clause": _BSD_HEAD + " neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission " + _BSD_TAIL,
    "ISC": "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies the software is provided as is and the author disclaims all warranties with regard to this software including all implied warranties of merchantability and fitness in no event shall the author be liable for any special direct indirect or consequential damages or any damages whatsoever resulting from loss of use data or profits whether in an action of contract negligence or other tortious action arising out of or in connection with the use or performance of this software",
    "Apache-2.0-header": "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license you may obtain a copy of the license at http www apache org licenses license 2 0 unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied see the license for the specific language governing permissions and limitations under the license",
    "GPL-3.0-notice": "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version this program is distributed in the hope that it will be useful but without any warranty without even the implied warranty of merchantability or fitness for a particular purpose see the gnu general public license for more details you should have received a copy of the gnu general public license along with this program if not see https www gnu org licenses",
    "MPL-2.0-notice": "this source code form is subject to the terms of the mozilla public license v 2 0 if a copy of the mpl was not distributed with this file you can obtain one at https mozilla org mpl 2 0",
    "MIT-reference": "under the mit license",
    "Apache-2.0-reference": "under the apache license version 2 0",
    "BSD-reference": "under the bsd license",
    "GPL-reference": "under the gnu general public license",
    "CC-BY-reference": "under the creative commons attribution license",
}
# References name their license by the words that set it apart; the verb before them (released, licensed, distributed) is free.
for _name, _full, _versions in (("GPL", "gnu general public", ("2", "3")), ("LGPL", "gnu lesser general public", ("2 1", "3")), ("AGPL", "gnu affero general public", ("3",)), ("MPL", "mozilla public", ("2 0",))):
    TEMPLATES.setdefault(f"{_name}-reference", f"under the {_full} license")
    for _v in _versions:
        TEMPLATES[f"{_name}-{'.'.join([*_v.split(), '0'][:2])}-reference"] = f"under the {_full} license version {_v}"
for _kind in ("by", "by sa", "by nc", "by nd", "by nc sa", "by nc nd"):
    _name = "CC-" + _kind.upper().replace(" ", "-")
    TEMPLATES[f"{_name}-short-reference"] = f"under cc {_kind}"
    for _v in ("2 0", "2 5", "3 0", "4 0"):
        TEMPLATES[f"{_name}-{_v.replace(' ', '.')}-reference"] = f"under cc {_kind} {_v}"

_GAPS = bytes(b if b >= 128 or chr(b).isalnum() else 32 for b in range(256))


def words_of(text: str) -> list[bytes]:
    return text.encode().lower().translate(_GAPS).split()


def increasing(values: list[int]) -> list[int]:
    """Positions of a longest strictly increasing subsequence, by patience sorting."""
    tops, top_at, before = [], [], []
    for i, v in enumerate(values):
        k = bisect_left(tops, v)
        before.append(top_at[k - 1] if k else -1)
        if k == len(tops):
            tops.append(v)
            top_at.append(i)
        else:
            tops[k], top_at[k] = v, i
    out, at = [], top_at[-1] if top_at else -1
    while at >= 0:
        out.append(at)
        at = before[at]
    return out[::-1]


def _once(words: list[bytes], low: int, high: int) -> dict[bytes, int]:
    """Words that occur once in words[low:high], and where."""
    seen: dict[bytes, int] = {}
    for i in range(low, high):
        seen[words[i]] = i if words[i] not in seen else -1
    return {w: i for w, i in seen.items() if i >= 0}


def anchors(text: list[bytes], template: list[bytes], a0: int, a1: int, b0: int, b1: int) -> list[tuple[int, int]]:
    once = _once(template, b0, b1)
    if not once:
        return []
    mine = _once(text, a0, a1)
    both = sorted((mine[w], j) for w, j in once.items() if w in mine)
    keep = increasing([j for _, j in both])
    return [both[i] for i in keep]


def align(text: list[bytes], template: list[bytes]) -> list[tuple[int, int]]:
    """Aligned (text, template) positions, increasing in both."""
    found = []
    stack = [(0, len(text), 0, len(template), True)]
    while stack:
        a0, a1, b0, b1, whole = stack.pop()
        if not whole:  # a whole text may begin and end with other words than the template's
            while a0 < a1 and b0 < b1 and text[a0] == template[b0]:
                found.append((a0, b0))
                a0, b0 = a0 + 1, b0 + 1
            while a0 < a1 and b0 < b1 and text[a1 - 1] == template[b1 - 1]:
                a1, b1 = a1 - 1, b1 - 1
                found.append((a1, b1))
        if a0 >= a1 or b0 >= b1:
            continue
        fixed = anchors(text, template, a0, a1, b0, b1)
        if not fixed:
            continue
        found += fixed
        if whole:
            # beyond the outer anchors look no further than the template reaches
            lead, trail = fixed[0], fixed[-1]
            fixed = [(max(a0 - 1, lead[0] - 2 * (lead[1] - b0) - 1), b0 - 1), *fixed, (min(a1, trail[0] + 2 * (b1 - trail[1])), b1)]
        else:
            fixed = [(a0 - 1, b0 - 1), *fixed, (a1, b1)]
        for (i, j), (k, m) in zip(fixed, fixed[1:]):
            if k - i > 1 and m - j > 1:
                stack.append((i + 1, k, j + 1, m, False))
    return sorted(found)


def densest(pairs: list[tuple[int, int]], width: int) -> list[tuple[int, int]]:
    """The most pairs that lie within `width` words of the text; the first such stretch."""
    best, low = (0, 0), 0
    for high in range(len(pairs)):
        while pairs[high][0] - pairs[low][0] >= width:
            low += 1
        if high + 1 - low > best[1] - best[0]:
            best = (low, high + 1)
    return pairs[best[0] : best[1]]


def _rows(words: list[tuple[int, bytes]], masks: dict[bytes, int], size: int) -> list[int]:
    """Row by row of the table of common subsequences: the template's words that do not lengthen it, as bits."""
    full = row = (1 << size) - 1
    out = [row]
    for _, w in words:
        hit = row & masks[w]
        row = ((row + hit) | (row - hit)) & full
        out.append(row)
    return out


def longest_common(words: list[tuple[int, bytes]], masks: dict[bytes, int], size: int) -> list[tuple[int, int]]:
    """A longest common subsequence of (position, word) pairs and a template, as (text, template) positions."""
    rows = _rows(words, masks, size)
    length = lambda i, j: j - (rows[i] & ((1 << j) - 1)).bit_count()
    out, i, j = [], len(words), size
    while i and j:
        here = length(i, j)
        if length(i - 1, j) == here:
            i -= 1
        elif length(i, j - 1) == here:
            j -= 1
        else:
            i, j = i - 1, j - 1
            out.append((words[i][0], j))
    return out[::-1]


def best_stretch(text: list[bytes], masks: dict[bytes, int], size: int, needed: float) -> list[tuple[int, int]]:
    """The longest common subsequence within any 2 * size words of the text, the first such; empty if under `needed`."""
    at = [(i, w) for i, w in enumerate(text) if w in masks]
    goal, best = max(1, math.ceil(needed)), None
    have = dict.fromkeys(masks, 0)
    shared = high = fresh = lacking = 0
    for low, (start, first) in enumerate(at):
        while high < len(at) and at[high][0] - start < 2 * size:
            w = at[high][1]
            shared += have[w] < masks[w].bit_count()
            have[w] += 1
            high, fresh = high + 1, fresh + 1
        if shared >= goal and fresh >= lacking:
            n = size - _rows(at[low:high], masks, size)[-1].bit_count()
            if n >= goal:
                best, goal = (low, high), n + 1
                if n == size:
                    break
            fresh, lacking = 0, goal - n  # a word more lengthens it by one at most
        have[first] -= 1
        shared -= have[first] < masks[first].bit_count()
    return longest_common(at[best[0] : best[1]], masks, size) if best else []


class Templates:
    def __init__(self, texts: dict[str, str]):
        self.words = {name: words_of(t) for name, t in texts.items()}
        self.sets = {name: {x: w.count(x) for x in set(w)} for name, w in self.words.items()}
        self.masks = {name: {x: sum(1 << i for i, y in enumerate(w) if y == x) for x in set(w)} for name, w in self.words.items()}
        self.order = sorted(self.words, key=lambda n: (-len(self.words[n]), n))
        self.vocabulary = {w for words in self.words.values() for w in words}

    def matches(self, words: list[bytes], least: float) -> list[tuple[str, float, int, int]]:
        """(template, coverage, first word, last word) of every template that reaches the threshold."""
        out = []
        shared = self.vocabulary.intersection(words)
        for name in self.order:
            template = self.words[name]
            needed = len(template) * (1.0 if len(template) < SHORT else least)
            bound = sum(n for w, n in self.sets[name].items() if w in shared)
            if bound < needed:
                continue
            pairs = densest(align(words, template), 2 * len(template))
            if len(pairs) < needed:
                pairs = best_stretch(words, self.masks[name], len(template), needed)
            if pairs and len(pairs) >= needed:
                out.append((name, len(pairs) / len(template), pairs[0][0], pairs[-1][0]))
        return out

    def ranked(self, hits: list[tuple[str, float, int, int]]) -> list[tuple[str, float, int, int]]:
        """Best first: by coverage, longer templates, names; a reference inside a whole notice comes after the notices."""
        whole = [h for h in hits if len(self.words[h[0]]) >= SHORT]
        inside = lambda h: len(self.words[h[0]]) < SHORT and any(w[2] <= h[2] and h[3] <= w[3] for w in whole)
        return sorted(hits, key=lambda h: (inside(h), -h[1]))  # stable


_MATCH = pa.struct([("license", pa.string()), ("coverage", pa.float64()), ("first_word", pa.int32()), ("last_word", pa.int32())])


def scan_licenses(docs: DataFrame, templates: dict[str, str] | None = None, min_coverage: float = MIN_COVERAGE) -> DataFrame:
    """(doc_id, n_words, license, coverage, matches): the best match, and all that reach the threshold, best first."""
    ship(docs.sparkSession)
    texts = templates or TEMPLATES

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        models = Templates(texts)
        for batch in batches:
            n_words, best, coverage, found = [], [], [], []
            for t in batch.column(1):
                words = words_of(t.as_py())
                hits = models.ranked(models.matches(words, min_coverage))
                n_words.append(len(words))
                best.append(hits[0][0] if hits else None)
                coverage.append(hits[0][1] if hits else None)
                found.append([{"license": n, "coverage": c, "first_word": a, "last_word": b} for n, c, a, b in hits])
            columns = [pa.array(n_words, pa.int64()), pa.array(best, pa.string()), pa.array(coverage, pa.float64()), pa.array(found, pa.list_(_MATCH))]
            yield pa.RecordBatch.from_arrays([batch.column(0), *columns], names=["doc_id", "n_words", "license", "coverage", "matches"])

    schema = extended(docs.select("doc_id").schema, "n_words long, license string, coverage double, matches array<struct<license: string, coverage: double, first_word: int, last_word: int>>")
    return plain(docs, "doc_id", "text").mapInArrow(run, schema)


def op8_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_licenses(documents(spark, sf_dir))


QUERIES = {"op8_license_scan": op8_license_scan}
