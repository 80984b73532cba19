"""License scans: winnowed fingerprints of templates pick candidates, banded alignment verifies them.

Templates are cut into words; of the hashes of their word triples, winnowing keeps the least in
every two neighbours, so that any passage of four words shared with a template (three, where that is
all it has) meets one of its fingerprints.  The inverted index from fingerprint to template and
place is small and fixed, so it goes to every worker; a text's triples are looked up as numbers of
template words, and most texts end there.  Hits of one template on neighbouring diagonals are one
candidate, unless they are fewer than a finding must have: each changed or lost word of a template
spoils at most GRAM of its triples.  The template is aligned to the words around in a band about those
diagonals, and the matched share of the template and the place in the text are reported.  Of overlapping findings the
one with more matched and fewer missing words stays.

Nulls: a null text is an empty one, without findings.  Repeated rows are reported each.  An empty
table gives an empty result.
"""

from __future__ import annotations

import math
import re
from bisect import bisect_left, bisect_right
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.remote import task
from .common import small
from .license_texts import WHOLE

#: Public wordings of common licenses and license lines.
TEMPLATES = (
    ("MIT", "Released under the MIT License."),
    ("MIT", "Licensed under the MIT License."),
    ("MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions"),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("Apache-2.0", "you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0"),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("GPL-3.0", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    ("GPL-2.0", "This work is licensed under the GNU General Public License, version 2."),
    ("LGPL-3.0", "licensed under the GNU Lesser General Public License, version 3."),
    ("BSD", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"),
    ("BSD", "Licensed under the BSD 3-Clause License."),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
    ("ISC", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted"),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0."),
    ("CC-BY-4.0", "Licensed under CC BY 4.0."),
    ("CC-BY-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    ("Proprietary", "All rights reserved."),
    *WHOLE,
)
GRAM, NEIGHBOURS, BAND, COVERAGE = 3, 2, 6, 0.8
GAP, MISMATCH = -0.6, -0.8
_BYTES, _TEXT = re.compile(rb"[A-Za-z0-9]+"), re.compile(r"[A-Za-z0-9]+")
_index: dict[int, "Index"] = {}


class Index:
    """Words of the templates, and the places of their winnowed fingerprints."""

    def __init__(self, templates=TEMPLATES):
        self.names = [n for n, _ in templates]
        words = [_TEXT.findall(t.lower()) for _, t in templates]
        self.vocab = {w: i + 1 for i, w in enumerate(sorted({w for t in words for w in t}))}
        self.size = len(self.vocab) + 1
        self.words = [[self.vocab[w] for w in t] for t in words]
        self.bytes = {w.encode(): i for w, i in self.vocab.items()}
        self.places: dict[int, list[tuple[int, int]]] = defaultdict(list)
        for t, ids in enumerate(self.words):
            codes = self.codes(np.array(ids))
            hashes = codes.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
            for k in sorted({int(lo + hashes[lo : lo + NEIGHBOURS].argmin()) for lo in range(max(1, len(codes) - NEIGHBOURS + 1))}):
                self.places[int(codes[k])].append((t, k))
        self.known = np.array(sorted(self.places))
        kept = [0] * len(self.words)
        for own in self.places.values():
            for t, _ in own:
                kept[t] += 1
        self.kept = kept

    def least_hits(self, t: int, coverage: float) -> int:
        """How many fingerprints of template t a finding has at least."""
        n = len(self.words[t])
        return max(1, self.kept[t] - GRAM * (n - math.ceil(coverage * n - 1e-9)))

    def codes(self, ids: np.ndarray) -> np.ndarray:
        """A number for each three words in a row."""
        n = len(ids) - GRAM + 1
        return (ids[:n] * self.size + ids[1 : n + 1]) * self.size + ids[2 : n + 2] if n > 0 else np.zeros(0, np.int64)

    def hits(self, ids: np.ndarray) -> list[tuple[int, int, int]]:
        """(template, diagonal, place in the text) of every fingerprint that occurs."""
        c = self.codes(ids)
        if not len(c) or not len(self.known):
            return []
        at = np.searchsorted(self.known, c)
        found = np.flatnonzero(self.known[np.minimum(at, len(self.known) - 1)] == c)
        return [(t, int(p) - k, int(p)) for p in found for t, k in self.places[int(c[p])]]


def align(a: list[int], b: list[int], shift: int, band: int = BAND) -> tuple[int, int, int, float]:
    """Aligns all of a to a part of b: (matched words, first word of b, end word, score).

    Cell (i, j) is kept where |j - i - shift| <= band; b may start and end anywhere.
    """
    width = 2 * band + 1
    score = [0.0 if 0 <= j <= len(b) else float("-inf") for j in range(shift - band, shift + band + 1)]
    come = [(0, j) for j in range(shift - band, shift + band + 1)]  # matched, first
    for i in range(1, len(a) + 1):
        new, new_come = [float("-inf")] * width, [(0, 0)] * width
        for k in range(width):
            j = i + shift - band + k
            if not 0 <= j <= len(b):
                continue
            best, way = float("-inf"), (0, 0)
            if j > 0:  # diagonal: same offset k in the row above
                hit = a[i - 1] == b[j - 1] and a[i - 1] > 0
                best, way = score[k] + (1.0 if hit else MISMATCH), (come[k][0] + hit, come[k][1])
            if k + 1 < width and score[k + 1] + GAP > best:  # a word of a is missing
                best, way = score[k + 1] + GAP, come[k + 1]
            if k > 0 and new[k - 1] + GAP > best:  # b has another word
                best, way = new[k - 1] + GAP, new_come[k - 1]
            new[k], new_come[k] = best, way
        score, come = new, new_come
    k = max(range(width), key=lambda k: (score[k], -k))
    return come[k][0], come[k][1], len(a) + shift - band + k, score[k]


def scan(raw: bytes, index: Index, coverage: float = COVERAGE, band: int = BAND) -> list[tuple[int, int, int, int, int]]:
    """Findings in one text: (template, start, end, matched, words of the template), places in code points."""
    if not raw:
        return []
    get = index.bytes.get
    words = _BYTES.findall(raw.lower())
    ids = np.array([get(w, 0) for w in words], np.int64)
    hits = index.hits(ids)
    if not hits:
        return []
    groups: list[list[int]] = []
    hits.sort()
    for t, d, _ in hits:
        if groups and groups[-1][0] == t and d - groups[-1][2] <= band // 2 and d - groups[-1][1] <= band:
            groups[-1][2] = d
        else:
            groups.append([t, d, d])
    found = []
    for t, low, high in groups:
        a, lo, mid = index.words[t], max(0, low - band), (low + high) // 2
        if (least := index.least_hits(t, coverage)) > 1:
            about = hits[bisect_left(hits, (t, mid - band)) : bisect_right(hits, (t, mid + band + 1))]
            if len({p - d for _, d, p in about}) < least:
                continue
        b = ids[lo : high + len(index.words[t]) + band].tolist()
        matched, first, end, score = align(a, b, mid - lo, band)
        if matched >= coverage * len(a):
            found.append((score, matched, t, lo + first, lo + end))
    taken, out = [], []  # taken: disjoint spans in order
    for _, matched, t, first, end in sorted(found, key=lambda f: (-f[0], -f[1], f[2], f[3])):
        k = bisect_left(taken, (first, end))
        if (k == 0 or taken[k - 1][1] <= first) and (k == len(taken) or taken[k][0] >= end):
            taken.insert(k, (first, end))
            out.append((t, first, end, matched, len(index.words[t])))
    spots = [m.span() for m in _TEXT.finditer(raw.decode("utf-8", "replace"))]
    return sorted((t, spots[max(0, s)][0], spots[min(e, len(spots)) - 1][1], m, n) for t, s, e, m, n in out if e > s)


FOUND = "doc_id long, license string, template int, start long, end long, matched_words int, template_words int, coverage double"


def found_in(batches, templates, coverage: float):
    """Worker: FOUND of each row."""
    key = hash(templates)
    if key not in _index:
        _index[key] = Index(templates)
    index = _index[key]
    for b in small(batches):
        cols: list[list] = [[] for _ in range(8)]
        for doc, raw in zip(b.column(0).to_pylist(), b.column(1).cast(pa.binary()).to_pylist(), strict=True):
            for t, s, e, m, n in scan(raw or b"", index, coverage):
                for c, v in zip(cols, (doc, index.names[t], t, s, e, m, n, m / n), strict=True):
                    c.append(v)
        kinds = (pa.int64(), pa.string(), pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.float64())
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], [x.split()[0] for x in FOUND.split(", ")])


def find(docs: DataFrame, templates=TEMPLATES, coverage: float = COVERAGE) -> DataFrame:
    """One row per finding."""
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return d.mapInArrow(task("typedcom.llm.licenses:found_in", tuple(templates), coverage), FOUND)
