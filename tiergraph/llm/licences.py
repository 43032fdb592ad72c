"""Licence scan: a trained paragraph classifier whose predictions are confirmed against templates."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .arrow_text import mixed, raw, slices, whole, word_hashes
from .shared import mapped

# Notices of public licences, by family. A paragraph is confirmed by the 3-word runs of one of these.
TEMPLATES = {
    "agpl-3.0": [
        "licensed under the GNU Affero General Public License, version 3",
        "either version 3 of the GNU Affero General Public License, or (at your option) any later version.",
        "under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    ],
    "apache-2.0": [
        "licensed under the Apache License, Version 2.0",
        "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License.",
        "You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
        "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
    ],
    "bsd": [
        "released under the BSD License",
        "licensed under the 3-Clause BSD License",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
        "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.",
        "Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    ],
    "cc-by": [
        "licensed under CC BY 4.0",
        "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    ],
    "cc-by-nc": [
        "licensed under CC BY-NC 4.0",
        "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.",
    ],
    "cc-by-sa": [
        "licensed under CC BY-SA 4.0",
        "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    ],
    "cc0": [
        "dedicated to the public domain under CC0 1.0",
        "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work.",
    ],
    "gpl-2.0": [
        "GNU GENERAL PUBLIC LICENSE Version 2, June 1991",
        "licensed under the GNU General Public License, version 2",
        "either version 2 of the License, or (at your option) any later version.",
        "under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
    ],
    "gpl-3.0": [
        "GNU GENERAL PUBLIC LICENSE Version 3, 29 June 2007",
        "licensed under the GNU General Public License, version 3",
        "under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    ],
    "lgpl": [
        "licensed under the GNU Lesser General Public License, version 2.1",
        "licensed under the GNU Lesser General Public License, version 3",
        "under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version.",
        "under the terms of the GNU Lesser General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
        "under the terms of the GNU Library General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
    ],
    "mit": [
        "released under the MIT License",
        "licensed under the MIT License",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction",
        "including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:",
        "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    ],
    "mpl-2.0": [
        "licensed under the Mozilla Public License, version 2.0",
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
    ],
    "proprietary": [
        "All rights reserved.",
        "Alle Rechte vorbehalten.",
        "Tous droits réservés.",
        "Todos los derechos reservados.",
        "All rights reserved. No part of this publication may be reproduced without prior written permission.",
        "This document is proprietary and confidential. Unauthorized copying is prohibited.",
    ],
    "isc": ["Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."],
    "unlicense": ["This is free and unencumbered software released into the public domain."],
}

# Words around notices that training varies them with.
AROUND = "this work the software file code project text page document is are was and of to a in it by copyright 2019 2021 2024 author authors contributors all see full notice terms for details".split()

BUCKETS, NONE = 1 << 16, "none"
#: Public licences are often given beside a reserved-rights line: this family is named only where no other is confirmed.
RESERVED = "proprietary"
_DROP = np.zeros(256, bool)
_DROP[[ord(c) for c in "\"'(),.:;!?[]{}<>*#$%&|_"]] = True


def paragraphs(body: np.ndarray, edges: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of texts with punctuation and the marks that comment lines begin with as spaces, and the edges of their
    lines (each text begins one)."""
    clean = np.where(_DROP[body], np.uint8(0x20), body)
    mark = np.flatnonzero((clean == 0x2F) | (clean == 0x2D))  # / and - that no word precedes, up to four in a row
    for _ in range(4):
        mark = mark[(mark == 0) | (clean[mark - 1] == 0x20) | (clean[mark - 1] == 0x0A)]
        clean[mark] = 0x20
        mark = mark[mark + 1 < len(clean)] + 1
        mark = mark[(clean[mark] == 0x2F) | (clean[mark] == 0x2D)]
    cuts = np.union1d(edges, np.flatnonzero(body == 0x0A))
    return clean, cuts.astype(np.int64)


def ngrams(body: np.ndarray, cuts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of the 1-, 2- and 3-word runs within each paragraph, the paragraph of each, and which are of 3 words."""
    h, _, upto = word_hashes(body, cuts)
    return _ngrams(h, np.repeat(np.arange(len(cuts) - 1), np.diff(upto)))


def _ngrams(h: np.ndarray, owner: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    out, own, long = [h], [owner], [np.zeros(len(h), bool)]
    run = h
    for k in (1, 2):
        n = max(0, len(h) - k)
        run = mixed(run[:n] * np.uint64(0x9E3779B97F4A7C15) + h[k : k + n])
        inside = owner[:n] == owner[k : k + n]
        out.append(run[inside])
        own.append(owner[:n][inside])
        long.append(np.full(int(inside.sum()), k == 2))
    return np.concatenate(out), np.concatenate(own), np.concatenate(long)


def _windows(at: np.ndarray, run: np.ndarray, total: int) -> Iterator[tuple[int, int, int]]:
    """Disjoint ranges of words, from the first run's first to the last run's last, in which 0.8 of a template's `total`
    runs are found, and how many are: hits (word, run) in ascending order, a range at most twice the template."""
    i, seen = 0, Counter()
    for j in range(len(at)):
        seen[run[j]] += 1
        while at[j] - at[i] > 2 * total + 8 or seen[run[i]] > 1:
            seen[run[i]] -= 1
            if not seen[run[i]]:
                del seen[run[i]]
            i += 1
        if len(seen) >= 0.8 * total and (j + 1 == len(at) or at[j + 1] - at[i] > 2 * total + 8 or run[j + 1] in seen):
            yield int(at[i]), int(at[j]) + 2, len(seen)
            i, seen = j + 1, Counter()


class Classifier:
    """Logistic regression over hashed word n-grams, one class a family and one for no licence.

    `temperature` and `least` are calibrated on paragraphs held out of the fit: the temperature makes held-out
    likelihood greatest, and `least` is the probability that no held-out paragraph without a licence reaches.
    """

    def __init__(self, negatives: list[str], seed: int = 7, copies: int = 40, rounds: int = 60):
        self.families = [NONE, *TEMPLATES]
        rng = np.random.default_rng(seed)
        texts, y = [], []
        for k, family in enumerate(self.families[1:], 1):
            for t in TEMPLATES[family]:
                for _ in range(copies):
                    texts.append(self._varied(t, rng))
                    y.append(k)
        filler = [" ".join(rng.choice(AROUND, rng.integers(3, 14))) for _ in range(400)]
        texts, y = [*texts, *negatives, *filler], np.array([*y, *[0] * (len(negatives) + len(filler))])
        x, own = self._features(texts)
        held = rng.random(len(texts)) < 0.25
        self.weights = np.zeros((BUCKETS, len(self.families)), np.float32)
        self.bias = np.zeros(len(self.families), np.float32)
        size = np.maximum(1, np.bincount(own, minlength=len(texts)))
        use = ~held[own]
        xs, os = x[use], own[use]
        share = (1 / np.sqrt(size)).astype(np.float32)
        each = np.where(y == 0, 1.0 / max(1, (y == 0).sum()), 1.0 / max(1, (y > 0).sum())).astype(np.float32) * len(y) / 2
        gain = np.full_like(self.weights, 1e-6)
        order = np.argsort(xs, kind="stable")
        used, starts = np.unique(xs[order], return_index=True)
        os, scale = os[order], share[os[order]][:, None]
        truth = np.eye(len(self.families), dtype=np.float32)[y]
        for _ in range(rounds):
            gap = (self._probability(self._scores(x, own, len(texts), size)) - truth) * ((~held) * each / len(y))[:, None]
            step = 1e-6 * self.weights
            step[used] += np.add.reduceat(gap[os] * scale, starts, axis=0)
            gain += step**2
            self.weights -= 0.3 * step / np.sqrt(gain)
            self.bias -= 0.5 * gap.sum(axis=0)
        z = self._scores(x, own, len(texts), size)[held]
        fit = [(-np.log(self._probability(z / t)[np.arange(len(z)), y[held]] + 1e-9).mean(), t) for t in (0.5, 0.7, 1.0, 1.4, 2.0, 3.0)]
        self.temperature = min(fit)[1]
        p = self._probability(z / self.temperature)
        best = p[:, 1:].max(axis=1)
        self.least = float(min(0.9, max(0.5, best[y[held] == 0].max(initial=0.0) + 1e-6)))
        self.held_out_accuracy = float(((p.argmax(axis=1) == y[held])).mean())

    @staticmethod
    def _varied(t: str, rng: np.random.Generator) -> str:
        words = t.split()
        if len(words) > 8:
            a = rng.integers(0, 3)
            words = words[a : len(words) - rng.integers(0, 3)]
        before, after = (list(rng.choice(AROUND, rng.integers(0, 6))) for _ in range(2))
        return " ".join([*before, *words, *after])

    @staticmethod
    def _features(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        body, edges = raw(pa.array([t.replace("\n", " ") for t in texts], pa.string()))
        g, own, _ = ngrams(np.where(_DROP[body], np.uint8(0x20), body), edges)
        return (g >> np.uint64(48)).astype(np.int64), own

    def _scores(self, x: np.ndarray, own: np.ndarray, n: int, size: np.ndarray) -> np.ndarray:
        out = np.zeros((n, len(self.families)), np.float32)
        for c in range(len(self.families)):
            out[:, c] = np.bincount(own, self.weights[x, c], n)
        return out / np.sqrt(size)[:, None] + self.bias

    @staticmethod
    def _probability(z: np.ndarray) -> np.ndarray:
        e = np.exp(z - z.max(axis=1, keepdims=True))
        return e / e.sum(axis=1, keepdims=True)

    @property
    def runs(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """3-word runs of all templates in ascending order, each with its template; and the templates' families."""
        return _template_runs()

    def scan(self, texts: pa.Array) -> list[list[tuple[int, str, float, float]]]:
        """For each text its licence paragraphs: line number, family (`unknown` where the probability is short of the
        calibrated one or no template confirms), probability, and share of the nearest template that is there."""
        body, edges = raw(texts)
        clean, cuts = paragraphs(body, edges)
        n = len(cuts) - 1
        words, _, upto = word_hashes(clean, cuts)
        line = np.repeat(np.arange(n), np.diff(upto))
        g, own, long = _ngrams(words, line)
        found: list[list[tuple[int, str, float, float]]] = [[] for _ in range(len(texts))]
        if not n or not len(g):
            return found
        x = (g >> np.uint64(48)).astype(np.int64)
        size = np.maximum(1, np.bincount(own, minlength=n))
        # A paragraph is scored whole; where a notice is lost in a long one, the runs of its template still find it.
        p = self._probability(self._scores(x, own, n, size) / self.temperature)
        keys, template, families = self.runs
        tri, tri_own = g[long], own[long]
        at = np.searchsorted(keys, tri)
        at[at == len(keys)] = 0
        hit = keys[at] == tri if len(keys) else np.zeros(len(tri), bool)
        share: dict[tuple[int, int], float] = {}
        if hit.any():
            first = np.searchsorted(keys, tri[hit], side="left")
            last = np.searchsorted(keys, tri[hit], side="right")
            many = last - first
            spot = np.repeat(first - (np.cumsum(many) - many), many) + np.arange(many.sum())
            pair = np.unique(np.stack([np.repeat(tri_own[hit], many), spot], 1), axis=0)
            pt, n_hit = np.unique(np.stack([pair[:, 0], template[pair[:, 1]]], 1), axis=0, return_counts=True)
            total = np.bincount(template)
            share = {(int(a), int(t)): float(k) / float(total[t]) for (a, t), k in zip(pt, n_hit, strict=True)}
        line_of = np.searchsorted(edges, cuts[:-1], side="right") - 1
        first_line = np.searchsorted(cuts, edges[:-1])
        best = p[:, 1:].max(axis=1)
        near: dict[int, tuple[float, str]] = {}
        for (a, t), s in share.items():
            near[a] = max(near.get(a, (0.0, "")), (s, families[t]), key=lambda v: (v[0] >= 0.8, v[1] != RESERVED, v))
        for i in sorted({*np.flatnonzero(best >= self.least).tolist(), *[a for a, (s, _) in near.items() if s >= 0.8]}):
            family = self.families[1 + int(p[i, 1:].argmax())]
            own_share = max((s for (a, t), s in share.items() if a == i and families[t] == family), default=0.0) if i in near else 0.0
            if near.get(i, (0.0, ""))[0] >= 0.8 and (best[i] < self.least or family == RESERVED):
                family, own_share = near[i][1], near[i][0]
            confirmed = own_share >= 0.8
            if confirmed or best[i] >= self.least:
                d = int(line_of[i])
                found[d].append((int(i - first_line[d]), family if confirmed else "unknown", float(best[i]), own_share))
        for first, last, family, s in self._wrapped(words, line, upto, np.isin(cuts[:-1], edges)):
            d, a, b = int(line_of[first]), int(first - first_line[line_of[first]]), int(last - first_line[line_of[first]])
            inside = [x for x in found[d] if a <= x[0] <= b]
            x, whose, _ = _ngrams(words[upto[first] : upto[last + 1]], np.zeros(upto[last + 1] - upto[first], np.int64))
            score = self._probability(self._scores((x >> np.uint64(48)).astype(np.int64), whose, 1, np.array([len(x)])) / self.temperature)[0, 1:].max()
            # lines that confirm another family, or begin or end beside the notice, stay paragraphs of their own
            others = [x for x in found[d] if not a <= x[0] <= b or x[1] not in ("unknown", family)]
            found[d] = sorted([*others, (a, family, max([float(score), *[x[2] for x in inside if x[1] == family]]), s)])
        return found

    def _wrapped(self, words: np.ndarray, line: np.ndarray, upto: np.ndarray, begins: np.ndarray) -> list[tuple[int, int, str, float]]:
        """Notices wrapped over lines: first and last line, family and template share of each. Runs cross the ends of
        consecutive lines with words of one text; where notices overlap, the one of which most is there is it."""
        keys, template, families = self.runs
        if len(words) < 3:
            return []
        block = np.cumsum(begins | (np.diff(upto) == 0))[line]
        step = mixed(words[:-1] * np.uint64(0x9E3779B97F4A7C15) + words[1:])
        tri = mixed(step[:-1] * np.uint64(0x9E3779B97F4A7C15) + words[2:])
        first, last = np.searchsorted(keys, tri, side="left"), np.searchsorted(keys, tri, side="right")
        at = np.flatnonzero((last > first) & (block[:-2] == block[2:]))
        many = (last - first)[at]
        spot = np.repeat(first[at] - (np.cumsum(many) - many), many) + np.arange(many.sum())
        at, t = np.repeat(at, many), template[spot]
        order = np.lexsort((at, t, block[at]))
        at, t, spot = at[order], t[order], spot[order]
        edge = np.flatnonzero(np.r_[True, (t[1:] != t[:-1]) | (block[at[1:]] != block[at[:-1]]), True]) if len(at) else np.zeros(1, np.int64)
        total = np.bincount(template)
        seen = []
        for a, b in zip(edge[:-1], edge[1:], strict=True):
            k = int(t[a])
            if b - a >= 0.8 * total[k] and line[at[a]] != line[at[b - 1] + 2]:
                for x, y, n in _windows(at[a:b], spot[a:b], int(total[k])):
                    if line[x] != line[y]:
                        seen.append((n, n / float(total[k]), families[k], x, y))
        out: list[tuple[int, int, str, float]] = []
        taken: list[tuple[int, int]] = []
        for _, s, family, x, y in sorted(seen, key=lambda v: (v[0] * v[1], v[2]), reverse=True):
            if all(y < a or x > b for a, b in taken):
                taken.append((x, y))
                out.append((int(line[x]), int(line[y]), family, s))
        return sorted(out)


@lru_cache(1)
def _template_runs() -> tuple[np.ndarray, np.ndarray, tuple[str, ...]]:
    names = [(f, t) for f, ts in TEMPLATES.items() for t in ts]
    body, edges = raw(pa.array([t for _, t in names], pa.string()))
    g, own, long = ngrams(np.where(_DROP[body], np.uint8(0x20), body), edges)
    pair = np.unique(np.stack([g[long], own[long].astype(np.uint64)], 1), axis=0)
    return np.ascontiguousarray(pair[:, 0]), pair[:, 1].astype(np.int64), tuple(f for f, _ in names)


def train(docs: DataFrame, sample: int = 500) -> Classifier:
    """Fits the classifier on varied templates and, as paragraphs without a licence, all lines of about `sample`
    documents (chosen by a hash of doc_id; whole texts; this bounds the fit, not the scan) that share no 3-word run with
    a template."""
    rows = docs.where("text is not null").select("doc_id", "text")
    space = 1 << 52
    least = round(min(1.0, sample / max(1, rows.count())) * space)
    rows = rows.where(F.pmod(F.xxhash64("doc_id"), F.lit(space)) < F.lit(least).cast("long"))
    lines = [line for r in rows.select("text").toLocalIterator() for line in r["text"].split("\n") if line.strip()]
    body, edges = raw(pa.array(lines, pa.string()))
    g, own, long = ngrams(np.where(_DROP[body], np.uint8(0x20), body), edges)
    spoilt = np.isin(np.arange(len(lines)), own[long][np.isin(g[long], _template_runs()[0])])
    wordless = ~np.isin(np.arange(len(lines)), own)
    return Classifier([line for line, bad in zip(lines, spoilt | wordless, strict=True) if not bad])


def scan(docs: DataFrame, model: Classifier | None = None) -> DataFrame:
    """The licences of each document: doc_id, licence (the family of the surest confirmed paragraph, `proprietary`
    only where no other is confirmed; `unknown` if all found are unconfirmed; `none`), score, n_paragraphs found, and `found array<struct<line,family,score,share>>`.

    Whole texts are scanned, paragraph by paragraph: a line is one, and so are the lines that a template's runs span
    where a notice is wrapped (its `line` is the first of them). Null and empty texts have `none`; repeated rows
    are scanned alike; an empty table gives no rows. No shuffle: the classifier (4 MB) is a broadcast of fixed size.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model or train(docs))
    kind = pa.list_(pa.struct([("line", pa.int32()), ("family", pa.string()), ("score", pa.float64()), ("share", pa.float64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            found = shared.value.scan(whole(b.column("text")))
            sure = [max(((f, p) for _, f, p, _ in x if f != "unknown"), key=lambda v: (v[0] != RESERVED, v[1], v[0]), default=("unknown", max(p for *_, p, _ in x)) if x else ("none", 0.0)) for x in found]
            lists = pa.array([[dict(zip(("line", "family", "score", "share"), v, strict=True)) for v in x] for x in found], kind)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array([f for f, _ in sure], pa.string()), pa.array([p for _, p in sure], pa.float64()), pa.array([len(x) for x in found], pa.int64()), lists], ["doc_id", "licence", "score", "n_paragraphs", "found"])

    schema = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, licence string, score double, n_paragraphs long, found array<struct<line:int,family:string,score:double,share:double>>"
    return mapped(docs.select("doc_id", "text"), run, schema)
