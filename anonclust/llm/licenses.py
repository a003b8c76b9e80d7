"""Licence scan: winnowed fingerprints pick candidates, banded alignment reports spans.

Word trigrams of every template are hashed and winnowed (the smallest hash of
each window of ``WINNOW`` trigrams); the inverted index maps a fingerprint to
(template, word).  A document's own winnowed fingerprints are looked up; hits
on neighbouring diagonals of one template make a candidate, whose document words
are aligned with the template inside a band of ``2 * BAND`` words around these
diagonals, wherever the document begins or ends.  Words that the document puts in
between are charged.  A match is reported if at least ``COVERAGE`` of the template's
words are matched; the words beside it are aligned again.

Licences of a family differ in a word or two, so words that tell them apart
(``TELLING`` and all numbers) must agree: none of a template's may be missing, and
none may be put in.  Of overlapping matches the one of most words matched per words
of template and text stays.

The index grows with the templates, never with the data.  Defined results: a
null or empty text has no match; a template found twice is reported twice; one
row is returned per document, with or without matches, repeated ids too.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from anonclust.llm import textcore as tc

GRAM = 3
WINNOW = 2
COVERAGE = 0.8
BAND = 6
_U = np.uint64

#: charge of a document word put in between
CHARGE = 0.25

#: Words that tell licences of a family apart, besides numbers.
TELLING = ("affero", "by", "cc0", "generic", "international", "lesser", "library", "nc", "nd", "noderivatives", "noncommercial", "sa", "sharealike", "unported", "zero")

_CC = {"BY": "Attribution", "BY-SA": "Attribution-ShareAlike", "BY-NC": "Attribution-NonCommercial", "BY-ND": "Attribution-NoDerivatives", "BY-NC-SA": "Attribution-NonCommercial-ShareAlike", "BY-NC-ND": "Attribution-NonCommercial-NoDerivatives"}
_GNU = {"gpl": "", "lgpl": "Lesser ", "agpl": "Affero "}

#: Notices of public licences.
NOTICES = {
    "mit-line": "Released under the MIT License.",
    "mit-grant": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:",
    "mit-warranty": "THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    "isc-grant": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "bsd-line": "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file.",
    "bsd-grant": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
    "bsd-source-clause": "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.",
    "bsd-binary-clause": "Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    "bsd-endorsement-clause": "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    "bsd-advertising-clause": "All advertising materials mentioning features or use of this software must display the following acknowledgement:",
    "apache-line": "Licensed under the Apache License, Version 2.0.",
    "apache-notice": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at",
    "mpl2-notice": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
    "epl2-notice": "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0",
    "bsl1-line": "Distributed under the Boost Software License, Version 1.0.",
    "cc0-line": "Licensed under CC0 1.0.",
    "cc0-long": "This work is dedicated to the public domain under the CC0 1.0 Universal Public Domain Dedication.",
    "unlicense-line": "This is free and unencumbered software released into the public domain.",
    "zlib-grant": "Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions:",
    "gpl2-notice": "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
    "gpl3-notice": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "lgpl3-notice": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "agpl3-notice": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "lgpl2.1-notice": "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version.",
}


def _family_lines() -> dict[str, str]:
    """One-line notices of families whose members differ in a tag or a version."""
    out = {}
    for tag, name in _CC.items():
        for version, scope in (("4.0", "International"), ("3.0", "Unported")):
            end = "" if version == "4.0" else "-3"
            out[f"cc-{tag.lower()}-line{end}"] = f"Licensed under CC {tag} {version}."
            out[f"cc-{tag.lower()}-long{end}"] = f"This work is licensed under a Creative Commons {name} {version} {scope} License."
    for short, word in _GNU.items():
        for version in ("2", "3") if short == "gpl" else ("2.1", "3") if short == "lgpl" else ("3",):
            out[f"{short}{version}-line"] = f"This work is licensed under the GNU {word}General Public License, version {version}."
    return out


TEMPLATES = NOTICES | _family_lines()


def winnow(grams: np.ndarray, counts: np.ndarray, window: int = WINNOW) -> np.ndarray:
    """Indices of the winnowed grams of each text (texts with fewer grams than the window keep their smallest)."""
    n = len(grams)
    keep = np.zeros(n, bool)
    if not n:
        return np.flatnonzero(keep)
    own = tc.owners(counts)
    first = np.cumsum(counts) - counts
    if n >= window:
        best = np.arange(n - window + 1)
        for k in range(1, window):
            other = np.arange(k, n - window + 1 + k)
            best = np.where(grams[other] <= grams[best], other, best)
        inside = own[: n - window + 1] == own[window - 1 :]
        keep[best[inside]] = True
    for t in np.flatnonzero((counts > 0) & (counts < window)):
        part = grams[first[t] : first[t] + counts[t]]
        keep[first[t] + int(np.argmin(part))] = True
    return np.flatnonzero(keep)


class Index:
    """Fingerprint -> places in the templates."""

    def __init__(self, templates: dict[str, str]):
        self.names = list(templates)
        data, offsets = tc.buffers(pa.array(list(templates.values()), pa.string()))
        starts, ends, h, counts = tc.words(data, offsets)
        edge = np.cumsum(counts) - counts
        self.words = [h[a : a + n] for a, n in zip(edge, counts)]
        low = tc.ALNUM[data]
        spelled = [low[a:b].tobytes().decode() for a, b in zip(starts, ends)]
        telling = np.array([w in TELLING or w.isdigit() for w in spelled], bool)
        self.telling = [telling[a : a + n] for a, n in zip(edge, counts)]
        grams, per = tc.shingles(h, counts, GRAM)
        chosen = winnow(grams, per)
        own = tc.owners(per)
        place = np.arange(len(grams)) - np.repeat(np.cumsum(per) - per, per)
        order = np.argsort(grams[chosen], kind="stable")
        chosen = chosen[order]
        self.prints, self.template, self.word = grams[chosen], own[chosen], place[chosen]


def align(template: np.ndarray, words: np.ndarray, least: int = -2 * BAND, most: int = 2 * BAND) -> list[tuple[int, int]]:
    """(template word, document word) pairs of the best alignment on the diagonals (document less template
    word) from ``least`` to ``most``: one for each pair, less ``CHARGE`` for each document word between them."""
    m, n, width = len(template), len(words), most - least + 1
    slope = CHARGE * np.arange(width)
    scores = np.zeros((m + 1, width + 1))
    same = np.zeros((m, width), bool)
    if not m or not n:
        return []
    for i in range(m):
        j = i + least + np.arange(width)
        inside = (j >= 0) & (j < n)
        same[i] = inside & (words[np.clip(j, 0, n - 1)] == template[i])
        before = scores[i]
        best = np.maximum(np.maximum(before[:width] + np.where(same[i], 1.0, -CHARGE), before[1:]), 0.0)
        best[~inside] = 0.0
        scores[i + 1, :width] = np.maximum(np.maximum.accumulate(best + slope) - slope, 0.0) * inside
    i, k = divmod(int(np.argmax(scores[1:])), width + 1)
    pairs = []
    while i >= 0 and k >= 0 and scores[i + 1, k] > 0:
        score = scores[i + 1, k]
        if same[i, k] and score == scores[i, k] + 1:
            pairs.append((i, i + least + k))
            i -= 1
        elif score == scores[i, k + 1]:
            i, k = i - 1, k + 1
        elif score == scores[i, k] - CHARGE:
            i -= 1
        else:
            k -= 1
    return pairs[::-1]


def best_of_overlapping(found: list[tuple]) -> list[tuple[int, str, int, int, float]]:
    """Of overlapping matches of a text the one of most matched words per words of template and text stays, then of most words, then by name."""
    taken: dict[int, list[tuple[int, int]]] = {}
    out = []
    for t, name, a, e, share, _, _ in sorted(set(found), key=lambda x: (x[0], -x[5], -x[6], x[1], x[2])):
        if all(e <= x or a >= y for x, y in taken.get(t, ())):
            taken.setdefault(t, []).append((a, e))
            out.append((t, name, a, e, share))
    return sorted(out)


def scan_block(data: np.ndarray, offsets: np.ndarray, index: Index) -> list[tuple[int, str, int, int, float]]:
    """(text, template, first byte, end byte, coverage) matches of one block."""
    starts, ends, h, counts = tc.words(data, offsets)
    if not len(h):
        return []
    grams, per = tc.shingles(h, counts, GRAM)
    chosen = winnow(grams, per)
    value = grams[chosen]
    lo, hi = np.searchsorted(index.prints, value, "left"), np.searchsorted(index.prints, value, "right")
    hit = np.flatnonzero(hi > lo)
    own, base = tc.owners(per), np.cumsum(counts) - counts
    gram_base = np.cumsum(per) - per
    seen: dict[tuple, list[int]] = {}
    for k in hit.tolist():
        g = int(chosen[k])
        t = int(own[g])
        at = g - int(gram_base[t])
        for p in range(int(lo[k]), int(hi[k])):
            template = int(index.template[p])
            seen.setdefault((t, template), []).append(at - int(index.word[p]))
    out = []
    low = tc.ALNUM[data]

    def tells(word: int) -> bool:
        spelled = low[starts[word] : ends[word]].tobytes()
        return spelled.isdigit() or spelled.decode(errors="replace") in TELLING

    for (t, template), diagonals in sorted(seen.items()):
        words = index.words[template]
        held: list[tuple[int, int]] = []
        every, tried = sorted(set(diagonals)), None
        for at, d in enumerate(every):
            if (tried is not None and d <= tried) or any(d < y and x < d + len(words) for x, y in held):
                continue
            reach = d
            for other in every[at + 1 :]:
                if other > min(reach + 2 * BAND, d + len(words)):
                    break
                reach = other
            free, before = [(max(0, d - BAND), min(int(counts[t]), reach + len(words) + BAND))], len(held)
            while free:
                a, b = free.pop()
                a, b = max([a, *[y for x, y in held if x <= a < y]]), min([b, *[x for x, y in held if a <= x < b]])
                if b - a < COVERAGE * len(words):
                    continue
                pairs = align(words, h[base[t] + a : base[t] + b], d - a - 2 * BAND, reach - a + 2 * BAND)
                if len(pairs) < COVERAGE * len(words):
                    continue
                first, end = pairs[0][1], pairs[-1][1] + 1
                placed = {j for _, j in pairs}
                put_in = [j for j in range(first, end) if j not in placed]
                missing = index.telling[template].copy()
                missing[[i for i, _ in pairs]] = False
                if not missing.any() and not any(tells(int(base[t]) + a + j) for j in put_in):
                    i, j = int(base[t]) + a + first, int(base[t]) + a + end - 1
                    out.append((t, index.names[template], int(starts[i]), int(ends[j]), len(pairs) / len(words), len(pairs) / (len(words) + len(put_in)), len(pairs)))
                held.append((a + first, a + end))
                free += [(a, a + first), (a + end, b)]
            if len(held) == before:
                tried = reach
    return best_of_overlapping(out)


def scan(docs: DataFrame, templates: dict[str, str] | None = None) -> DataFrame:
    """One row per document with its matches (template, code-point span, coverage)."""
    shared = docs.sparkSession.sparkContext.broadcast(templates or TEMPLATES)

    def run(batches):
        index = Index(shared.value)
        kind = pa.list_(pa.struct([("license", pa.string()), ("start", pa.int64()), ("end", pa.int64()), ("coverage", pa.float64())]))
        for b in batches:
            data, offsets = tc.buffers(b.column(1))
            found: list[list] = [[] for _ in range(b.num_rows)]
            for lo, hi in tc.blocks(offsets):
                d, o = data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
                for t, name, a, e, share in scan_block(d, o, index):
                    head = d[o[t] : a].tobytes().decode()
                    body = d[a:e].tobytes().decode()
                    found[lo + t].append({"license": name, "start": len(head), "end": len(head) + len(body), "coverage": round(share, 6)})
            for f in found:
                f.sort(key=lambda x: (x["start"], x["license"]))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(found, kind)], ["doc_id", "matches"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id bigint, matches array<struct<license:string,start:bigint,end:bigint,coverage:double>>")


def op2_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    from anonclust.llm.base import table

    found = scan(table(spark, sf_dir, "documents"))
    text = F.array_join(F.transform("matches", lambda m: F.concat_ws(":", m["license"], m["start"].cast("string"), m["end"].cast("string"), m["coverage"].cast("string"))), ",")
    return found.select("doc_id", F.size("matches").cast("bigint").alias("n_matches"), F.array_join(F.array_sort(F.array_distinct(F.transform("matches", lambda m: m["license"]))), ",").alias("licenses"), text.alias("spans"))
