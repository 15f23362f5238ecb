"""License scans with a trained paragraph classifier.

A template is looked for in every paragraph, that is the lines up to a blank one
without their comment marks; a sparse softmax regression over word n-grams names
the licence family of the stretch found, one class standing for text that is no
known licence.  Its logits are calibrated by temperature, and a family counts only
where template and regression agree.  One paragraph may hold several families.

Edge cases: null counts as empty; an empty text has no licence; very long
paragraphs are read in overlapping windows; repeated rows are each reported; an
empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import functools
import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import least_hashes, sliced, text_of

#: Labelled sample of the unknown class: documents, their paragraphs, lines of these that
#: are fitted, and lines that pad the templates, at most.
BACKGROUND_DOCS, BACKGROUND_PARAGRAPHS, BACKGROUND_LINES, FILLER_LINES = 1500, 6000, 1500, 400
#: Share of all ordinary lines of the corpus above which a word is no mark of a licence.
ORDINARY = 0.02
WINDOW, STEP = 160, 100
UNKNOWN = "unknown"
#: Short public notices of common licence families.
TEMPLATES = {
    "apache-2.0": [
        "Licensed under the Apache License, Version 2.0.",
        "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at",
        "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
        "SPDX-License-Identifier: Apache-2.0",
    ],
    "mit": [
        "Released under the MIT License.",
        "Licensed under the MIT license.",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction",
        "SPDX-License-Identifier: MIT",
    ],
    "gpl-3.0": [
        "This work is licensed under the GNU General Public License, version 3.",
        "it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
        "SPDX-License-Identifier: GPL-3.0-only",
    ],
    "gpl-2.0": [
        "This work is licensed under the GNU General Public License, version 2.",
        "it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
        "SPDX-License-Identifier: GPL-2.0-only",
    ],
    "lgpl": [
        "it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation",
        "Licensed under the GNU Lesser General Public License.",
    ],
    "agpl-3.0": [
        "it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3",
        "Licensed under the GNU Affero General Public License, version 3.",
    ],
    "bsd": [
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
        "Licensed under the BSD 3-Clause License.",
        "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file.",
    ],
    "mpl-2.0": [
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
        "Licensed under the Mozilla Public License, version 2.0.",
    ],
    "isc": ["Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted"],
    "cc-by-4.0": ["This work is licensed under a Creative Commons Attribution 4.0 International License.", "Licensed under CC BY 4.0."],
    "cc-by-sa-4.0": ["This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.", "Licensed under CC BY-SA 4.0."],
    "cc-by-nc-4.0": ["This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.", "Licensed under CC BY-NC 4.0."],
    "cc0": ["To the extent possible under law, the author has dedicated all copyright to the public domain worldwide under CC0 1.0 Universal."],
    "unlicense": ["This is free and unencumbered software released into the public domain."],
    "proprietary": ["All rights reserved. Unauthorized copying of this file, via any medium is strictly prohibited. Proprietary and confidential."],
    "rights-reserved": ["All rights reserved."],
}
#: A claim of rights names no licence: it is counted and has a span, but is not in ``families``.
CLAIMS = {"rights-reserved"}
_BLANK = re.compile(r"\n[ \t\r]*\n")
_WORD = re.compile(r"[a-z0-9]+(?:[.-][a-z0-9]+)*")


def words_of(text: str) -> list[str]:
    return _WORD.findall(text.lower())


def grams(words: list[str], anchors: set[str], most: int = 3):
    """n-grams of one to three words that hold an anchor word."""
    for n in range(1, most + 1):
        for i in range(len(words) - n + 1):
            part = words[i : i + n]
            if not anchors.isdisjoint(part):
                yield " ".join(part)


_MARK = re.compile(r"[ \t]*(?:(?://+!?|/\*+!?|\*+/|\*+|#+!?|;+|%+|--+|<!--|\"\"\"|'''|rem\b|dnl\b|>+|\|)[ \t]*)*", re.I)


def paragraphs(text: str):
    """(words, spans, lines) of every stretch up to a blank line: words without comment marks, where they stand, the lines they are on."""
    words, spans, lines, at = [], [], [], 0
    for line in text.split("\n"):
        begin = _MARK.match(line).end()
        low = line.lower() if line.isascii() else low_of(line)
        found = [(m.group(), m.span()) for m in _WORD.finditer(low, begin)]
        if not found and not line[begin:].strip(" \t\r*/#-"):
            if words:
                yield words, spans, lines
            words, spans, lines = [], [], []
        for w, (a, b) in found:
            words.append(w)
            spans.append((at + a, at + b))
            lines.append((at, at + len(line)))
        at += len(line) + 1
    if words:
        yield words, spans, lines


def low_of(line: str) -> str:
    """Lower case of the same length."""
    return "".join(c if len(x := c.lower()) != 1 else x for c in line)


def aligned(words: list[str], template: list[str]) -> list[int]:
    """Places of the longest run of template words in order, a longest common subsequence."""
    n, m = len(words), len(template)
    best = [[0] * (m + 1) for _ in range(n + 1)]
    for i in range(n - 1, -1, -1):
        row, below, w = best[i], best[i + 1], words[i]
        for j in range(m - 1, -1, -1):
            row[j] = below[j + 1] + 1 if w == template[j] else max(below[j], row[j + 1])
    out, i, j = [], 0, 0
    while i < n and j < m:
        if words[i] == template[j]:
            out.append(i)
            i, j = i + 1, j + 1
        elif best[i + 1][j] >= best[i][j + 1]:
            i += 1
        else:
            j += 1
    return out


def stretches(words: list[str], template: list[str], share: float):
    """(places, share found): stretches that hold at least ``share`` of the template's words in order.

    Of the template's words so many may be missing, so a stretch can only begin at
    one of its first words; every such place is looked at.
    """
    m = len(template)
    here = set(words)
    if sum(w in here for w in template) < share * m:
        return
    first = set(template[: int(m - share * m) + 1])
    at = 0
    while at < len(words):
        if words[at] in first:
            part = words[at : at + m + max(3, m // 4)]
            held = set(part)
            if sum(w in held for w in template) >= share * m:
                found = aligned(part, template)
                if len(found) >= share * m:
                    # a later start may hold more of it
                    for later in range(at + 1, at + found[-1] + 1):
                        if words[later] in first:
                            other = aligned(words[later : later + m + max(3, m // 4)], template)
                            if len(other) > len(found):
                                at, found = later, other
                    places = [at + i for i in found]
                    yield places, len(found) / m
                    at = places[-1] + 1
                    continue
        at += 1


def contained(paragraph: list[str], template: list[str], share: float = 0.5) -> float:
    """Share of the template's ordered words found in order in the best stretch; 0 below ``share``."""
    return max((x for _, x in stretches(paragraph, template, share)), default=0.0)


@dataclass
class LicenseModel:
    families: list[str]
    anchors: set[str]
    index: dict[str, int]
    weights: np.ndarray
    bias: np.ndarray
    temperature: float
    accept: float = 0.6
    confirm: float = 0.8

    def probabilities(self, words: list[str]) -> np.ndarray:
        at = sorted({self.index[g] for g in grams(words, self.anchors) if g in self.index})
        logits = (self.weights[at].sum(0) / max(1.0, len(at)) ** 0.5 + self.bias) / self.temperature
        e = np.exp(logits - logits.max())
        return e / e.sum()

    def notices(self, words: list[str]) -> list[tuple[list[int], str, float]]:
        """(places of matched words, family, confidence): every notice classifier and template agree on.

        The words of a stretch decide; where two notices interleave, the matched
        words alone do, if one of them stands in no other family's templates.
        """
        found, here = [], set(words)
        if self.anchors.isdisjoint(here):
            return found
        for name, template, keys in _PLAIN:
            if sum(w in here for w in template) < self.confirm * len(template):
                continue
            k = self.families.index(name)
            for places, match in stretches(words, template, self.confirm):
                p = self.probabilities(words[places[0] : places[-1] + 1])[k]
                if not (p >= self.accept or (match >= 0.99 and p >= self.accept / 2)):
                    mine = [words[i] for i in places]
                    p = self.probabilities(mine)[k] if not keys.isdisjoint(mine) else 0.0
                    if p < self.accept:
                        continue
                found.append((places, name, float(p)))
        # a notice whose words all belong to a longer one of another family is none of its own
        sets = [set(f[0]) for f in found]
        keep = [not any(a < b and f[1] != g[1] for b, g in zip(sets, found)) for a, f in zip(sets, found)]
        return [f for f, k in zip(found, keep) if k]


_TOLD = {name: {w for t in ts for w in words_of(t)} for name, ts in TEMPLATES.items()}
#: (family, template's words, words of it in no other family's templates)
_PLAIN = [
    (name, words_of(t), set(words_of(t)) - set().union(*(v for k, v in _TOLD.items() if k != name)))
    for name, ts in TEMPLATES.items() for t in ts
]


#: Frequent English words that a stretch of a template never consists of alone.
_PLAINEST = set(
    "a an and any are as at be by can do file files following for free from if in is it its must no not of on only or other same so such that the their these "
    "this those to under use used via were which will with without work you your".split()
)


def touched(words: list[str], lines: list, templates: list[list[str]], share: float = 0.6) -> set:
    """Lines of a paragraph that hold part of a template."""
    out, here = set(), set(words)
    for t in templates:
        if _telling(tuple(t), share).isdisjoint(here):
            continue
        for places, _ in stretches(words, t, share):
            out.update(lines[places[0] : places[-1] + 1])
    return out


@functools.cache
def _telling(template: tuple[str, ...], share: float = 0.6) -> frozenset:
    """Words of a template of which every stretch of that share holds one: all but plain ones, as far as these are too few for a stretch."""
    for plain in (_PLAINEST, {"the", "a", "of", "and", "to", "in", "or", "is"}, set()):
        found = frozenset(template) - plain
        if sum(w not in found for w in template) < share * len(template):
            return found
    return frozenset(template)


def ordinary_lines(paragraph: str, templates: list[list[str]], share: float = 0.6) -> list[list[str]]:
    """Words of every line of a background paragraph that no template touches."""
    out = []
    for words, _, lines in paragraphs(paragraph):
        taken = touched(words, lines, templates, share)
        held: dict[tuple, list[str]] = {}
        for w, line in zip(words, lines):
            if line not in taken:
                held.setdefault(line, []).append(w)
        out += held.values()
    return out


_WHOLE = [words for _, words, _ in _PLAIN]
_VOCABULARY = sorted(set().union(*map(set, _WHOLE)))
_ANY = frozenset().union(*(_telling(tuple(t)) for t in _WHOLE))


def numbered(text: str):
    """(words, line numbers) of the same paragraphs as ``paragraphs``, without places."""
    words, at = [], []
    for k, line in enumerate(text.split("\n")):
        begin = _MARK.match(line).end()
        found = _WORD.findall(line.lower() if line.isascii() else low_of(line), begin)
        if found:
            words += found
            at += [k] * len(found)
        elif not line[begin:].strip(" \t\r*/#-"):
            if words:
                yield words, at
            words, at = [], []
    if words:
        yield words, at


def ordinary_words(docs: DataFrame, share: float = ORDINARY) -> set[str]:
    """Words of the templates that stand in more than ``share`` of the corpus's lines outside notices.

    Counted over all whole texts; a task hands on one row, of as many numbers as
    the templates have words.
    """
    place = {w: i for i, w in enumerate(_VOCABULARY)}

    def run(batches):
        counts = np.zeros(len(place) + 1, np.int64)
        for batch in batches:
            for text in batch.column(0).to_pylist():
                for words, lines in numbered(text):
                    # only lines of paragraphs with a telling word can lie in a notice
                    taken = set() if _ANY.isdisjoint(words) else touched(words, lines, _WHOLE)
                    counts[-1] += len(set(lines) - taken)
                    for w, line in {(w, line) for w, line in zip(words, lines) if w in place}:
                        if line not in taken:
                            counts[place[w]] += 1
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(counts)), pa.int32()), pa.array(counts, pa.int64())], names=["i", "n"])

    sums = docs.select(text_of(docs).alias("text")).mapInArrow(run, "i int, n long").groupBy("i").agg(F.sum("n").alias("n")).collect()
    found = {r["i"]: r["n"] for r in sums}
    lines = max(1, found.get(len(place), 0))
    return {w for w, i in place.items() if found.get(i, 0) > share * lines}


def fit(background: list[str], often: set[str], seed: int = 4, rounds: int = 300) -> LicenseModel:
    """Fit on templates, changed at random, and paragraphs of ordinary text.

    ``often`` are words of the templates that are no mark of a licence.
    """
    rng = np.random.default_rng(seed)
    families = [*TEMPLATES, UNKNOWN]
    whole = _WHOLE
    clean = [w for p in background for w in ordinary_lines(p, whole)]
    short = {w for t in TEMPLATES.values() for x in t for w in words_of(x) if len(w) < 3 and w not in ("cc", "by", "nc", "sa")}
    anchors = {w for t in TEMPLATES.values() for x in t for w in words_of(x)} - (often - {"license", "licensed"}) - short
    chosen = [clean[i] for i in rng.permutation(len(clean))[:BACKGROUND_LINES]]
    filler = [w for words in chosen[:FILLER_LINES] for w in words] or ["text"]
    samples, target = [], []
    for k, name in enumerate(TEMPLATES):
        for t in TEMPLATES[name]:
            words = words_of(t)
            for r in range(14):
                kept = [w for w in words if r == 0 or rng.random() > 0.08]
                pad = list(rng.choice(filler, rng.integers(0, 12))) if r > 2 else []
                samples.append(pad + kept)
                target.append(k)
    vocabulary = list(set().union(*(set(w) for w in whole)))
    for words in chosen:
        samples.append(words)
        target.append(len(families) - 1)
    for _ in range(400):  # licence words out of order and out of context are no licence
        samples.append([*rng.choice(filler, 20), *rng.choice(vocabulary, rng.integers(1, 4)), *rng.choice(filler, 10)])
        target.append(len(families) - 1)
    index: dict[str, int] = {}
    rows = [sorted({index.setdefault(g, len(index)) for g in grams(words, anchors)}) for words in samples]
    y = np.eye(len(families))[target]
    indptr = np.cumsum([0] + [len(r) for r in rows])
    cols = np.array([c for r in rows for c in r], dtype=np.int64)
    owner = np.repeat(np.arange(len(rows)), np.diff(indptr))
    value = 1 / np.sqrt(np.maximum(1, np.diff(indptr)))[owner]
    hold = rng.random(len(rows)) < 0.2
    w, b = np.zeros((len(index), len(families))), np.zeros(len(families))

    def logits():
        z = np.zeros((len(rows), len(families)))
        np.add.at(z, owner, value[:, None] * w[cols])
        return z + b

    use = (~hold)[:, None] / max(1, (~hold).sum())
    vw, vb = np.zeros_like(w), np.zeros_like(b)
    for _ in range(rounds):
        z = logits()
        q = np.exp(z - z.max(1, keepdims=True))
        q /= q.sum(1, keepdims=True)
        d = (q - y) * use
        g = np.zeros_like(w)
        np.add.at(g, cols, value[:, None] * d[owner])
        vw, vb = 0.9 * vw + g + 1e-5 * w, 0.9 * vb + d.sum(0)
        w, b = w - 4.0 * vw, b - 4.0 * vb
    z, best, heat = logits(), np.inf, 1.0
    for t in np.geomspace(0.25, 4, 33):  # temperature by held-out likelihood
        s = z[hold] / t
        loss = float((np.log(np.exp(s - s.max(1, keepdims=True)).sum(1)) + s.max(1) - (s * y[hold]).sum(1)).mean()) if hold.any() else 0.0
        if loss < best:
            best, heat = loss, float(t)
    return LicenseModel(families, anchors, index, w, b, heat)


def background(docs: DataFrame, most: int = BACKGROUND_DOCS, kept: int = BACKGROUND_PARAGRAPHS) -> list[str]:
    """At most ``kept`` paragraphs of at most ``most`` whole documents, both chosen by a hash."""
    slim = docs.select(docs["doc_id"].cast("long").alias("doc_id"), text_of(docs).alias("text"))
    sample = least_hashes(slim, most, 17)
    parts = sample.select("doc_id", F.posexplode(F.split("text", _BLANK.pattern)).alias("at", "part")).where(F.trim("part") != "")
    rows = parts.orderBy(F.xxhash64(F.lit(19), "doc_id", "at", "part"), "doc_id", "at", "part").limit(kept).collect()
    return [r.part for r in rows]


def find(model: LicenseModel, text: str) -> list[tuple[int, int, str, float]]:
    """(start, end, family, confidence) of licence notices, in characters, as whole lines."""
    seen = []
    for words, _, lines in paragraphs(text):
        for s in range(0, max(1, len(words) - WINDOW + STEP), STEP):
            for places, name, p in model.notices(words[s : s + WINDOW]):
                seen.append((lines[s + places[0]][0], lines[s + places[-1]][1], name, p))
    out: dict[str, list] = {}
    for a, b, name, p in sorted(seen):
        mine = out.setdefault(name, [])
        if mine and mine[-1][1] >= a:
            mine[-1] = (mine[-1][0], max(b, mine[-1][1]), name, max(p, mine[-1][3]))
        else:
            mine.append((a, b, name, p))
    return sorted(x for v in out.values() for x in v)


def learnt(docs: DataFrame) -> LicenseModel:
    """The model of a corpus: word frequencies of all of it, the unknown class from a sample."""
    return fit(background(docs), ordinary_words(docs))


def licenses(docs: DataFrame, model: LicenseModel) -> DataFrame:
    """(doc_id, n_paragraphs, families, spans): licence notices of every whole text, claims of rights in spans only."""

    def run(batches):
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for some, part in sliced(ids, texts):
                found = [find(model, t) for t in part]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(some, pa.int64()), pa.array([len(f) for f in found], pa.int64()),
                     pa.array([",".join(sorted({x[2] for x in f} - CLAIMS)) for f in found], pa.string()),
                     pa.array([",".join(f"{k}:{a}:{b}" for a, b, k, _ in f) for f in found], pa.string())],
                    names=["doc_id", "n_paragraphs", "families", "spans"],
                )

    slim = docs.select(docs["doc_id"].cast("long").alias("doc_id"), text_of(docs).alias("text"))
    return slim.mapInArrow(run, "doc_id long, n_paragraphs long, families string, spans string")
