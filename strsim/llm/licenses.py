"""Licence scans: a trained paragraph classifier, confirmed by comparison with templates.

Every paragraph (a line with a word in it) is scored by a softmax regression over hashed word unigrams
and bigrams. Its classes are licence families and "unknown". It is trained on seeded variants of
templates (words dropped, added, cut off, embedded in other text) and, as unknown, on paragraphs of a
bounded sample of the corpus and on sentences that merely use licence words. A temperature fitted
on held-out variants calibrates the probabilities; a family below ``MIN_PROBABILITY`` counts as
unknown. What remains must also share ``MIN_CONTAINMENT`` of some template's word trigrams.

A notice wrapped over lines is scored as one text: where neighbouring lines, none of which is
a licence alone, hold word trigrams of a template together, the lines from the first to the last of
them go through the same classifier and the same comparison, and count as one licence.

A notice inside a line of other words is scored by itself: where a line that is no licence as a whole
holds enough trigrams of a template at most ``GAP`` words apart, the words from the first to the last
of them go through the classifier and the comparison.

No family is confirmed where a template of another one fits better, so that a notice whose words include
those of a shorter one (LGPL and GPL) is not taken for it.

Nulls: a null text is empty; empty texts have no paragraph. Rows are independent, so repeated rows,
empty tables and further columns need no rule of their own; the kept columns may have any names but
``_text``, n_paragraphs and licences. Very long texts are read whole, in a block of their own. Ties: of
classes with equal probability the first by name counts; of overlapping notices the one with the
larger containment, then the longer, the earlier, the first by name. A corpus sample without text leaves
the written sentences as the only unknown ones.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterable
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.shipping import ship
from .blocks import Block, blocks, row_slices, run_hashes, splitmix, tidy
from .sampling import sampled

#: Documents whose paragraphs serve as unknown in training, the first by a hash of the id, and most paragraphs taken.
SAMPLE_ROWS, SAMPLE_PARAGRAPHS = 400, 3000
BITS = 14
MIN_PROBABILITY = 0.8
MIN_CONTAINMENT = 0.6
#: Words between trigrams of a template up to which they may belong to one notice inside a line.
GAP = 64
UNKNOWN = "unknown"

# Usual notices of each family.
TEMPLATES = {
    "agpl": (
        "This work is licensed under the GNU Affero General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation",
        "Released under the AGPL v3.",
    ),
    "apache-2.0": (
        "Licensed under the Apache License, Version 2.0.",
        "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License.",
        "This project is released under the Apache 2.0 license.",
    ),
    "bsd": (
        "Released under the BSD 3-Clause License.",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
        "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software",
    ),
    "cc-by": (
        "This work is licensed under a Creative Commons Attribution 4.0 International License.",
        "Licensed under CC BY 4.0.",
        "Available under the Creative Commons Attribution-ShareAlike license, CC BY-SA 4.0.",
    ),
    "cc-by-nc": (
        "Licensed under CC BY-NC 4.0.",
        "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.",
        "Licensed under CC BY-NC-SA 4.0, no commercial use.",
    ),
    "cc0": (
        "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work.",
        "This work is dedicated to the public domain under CC0 1.0 Universal.",
        "Released under the Creative Commons Zero dedication, CC0 1.0.",
    ),
    "epl-2.0": (
        "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0",
        "Licensed under the Eclipse Public License, version 2.0.",
        "Released under the EPL 2.0.",
    ),
    "gpl": (
        "This work is licensed under the GNU General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation",
        "Released under the GPL v3.",
    ),
    "isc": (
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted",
        "Released under the ISC License.",
        "Licensed under the ISC license.",
    ),
    "lgpl": (
        "This work is licensed under the GNU Lesser General Public License, version 3.",
        "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation",
        "Released under the LGPL v3.",
    ),
    "mit": (
        "Released under the MIT License.",
        "Licensed under the MIT license.",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction",
    ),
    "mpl-2.0": (
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
        "If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.",
        "Licensed under the Mozilla Public License, version 2.0.",
    ),
    "proprietary": (
        "All rights reserved.",
        "Copyright 2024 by the publisher. All rights reserved.",
        "No part of this publication may be reproduced or transmitted in any form without the prior written permission of the publisher",
    ),
    "unlicense": (
        "This is free and unencumbered software released into the public domain.",
        "Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
        "Released under the Unlicense.",
    ),
}
#: Sentences with licence words that name no family.
NOT_LICENCES = (
    "Her driving license expired in March and she had to apply for a new version.",
    "The warranty covers parts and labour for two years.",
    "Public transport is free of charge in the old town.",
    "The committee granted permission to build under certain conditions.",
    "He works for a general contractor licensed under state law.",
    "The source of the river was released to the public record.",
    "Software engineers discussed binary forms and source code.",
    "Permission slips are due on Friday.",
    "You may use this coupon once, with or without a purchase.",
    "The new version 3 of the album was released under another name.",
    "All seats are reserved for members of the club.",
    "The rights of the child are reserved to the court.",
    "A fishing licence is needed for the lake.",
    "The work is done under the supervision of the general manager.",
    "See the attached license for details.",
)

_INSIDE = np.zeros(256, dtype=bool)
_INSIDE[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_WORDS = re.compile(r"[^\W_]+")


def _slots(h: np.ndarray) -> np.ndarray:
    return (splitmix(h) >> np.uint64(64 - BITS)).astype(np.int64)


def paragraph_features(block: Block) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of the paragraphs with words: row, start, end (bytes); and of all features: paragraph (ascending), slot."""
    starts, ends, row = block.words(_INSIDE)
    e = np.zeros(0, dtype=np.int64)
    if not len(starts):
        return e, e, e, e, e
    breaks = np.union1d(np.flatnonzero(block.data == 10), block.off)
    line = np.searchsorted(breaks, starts, side="right")
    new = np.ones(len(line), dtype=bool)
    new[1:] = line[1:] != line[:-1]
    para = np.cumsum(new) - 1
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(line)) - 1
    h = run_hashes(_LOWER[block.data], starts, ends, seed=4)
    pair = np.flatnonzero(~new[1:])
    with np.errstate(over="ignore"):
        ids = np.concatenate([_slots(h), _slots(h[pair] * np.uint64(3) + h[pair + 1] * np.uint64(7) + np.uint64(11))])
    paras = np.concatenate([para, para[pair]])
    order = np.argsort(paras, kind="stable")
    return row[first], starts[first], ends[last], paras[order], ids[order]


@lru_cache(maxsize=256)
def trigrams(text: str) -> set[tuple[str, ...]]:
    """The word trigrams of a template."""
    w = _WORDS.findall(text.lower())
    n = min(3, max(1, len(w)))
    return {tuple(w[i : i + n]) for i in range(len(w) - n + 1)}


def containments(text: str) -> dict[str, float]:
    """Of each family the largest share of a template's word trigrams that the text holds."""
    w = _WORDS.findall(text.lower())
    own = {n: {tuple(w[i : i + n]) for i in range(len(w) - n + 1)} for n in (1, 2, 3)}
    return {f: max(len(g & own[len(next(iter(g)))]) / len(g) for g in map(trigrams, TEMPLATES[f])) for f in TEMPLATES}


def confirmed(text: str, family: str) -> float:
    """The family's containment in the text where it is enough and no other family has more, else 0."""
    share = containments(text)
    return share[family] if share[family] >= max(MIN_CONTAINMENT, *share.values()) else 0.0


def _gram_hashes(b: Block, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A hash of the three words from each word on; those of the last two words have no meaning."""
    h = run_hashes(_LOWER[b.data], starts, ends, seed=4)
    with np.errstate(over="ignore"):
        return splitmix(h[:-2] * np.uint64(3) + h[1:-1] * np.uint64(7) + h[2:] * np.uint64(13))


@lru_cache(maxsize=1)
def _template_grams() -> np.ndarray:
    """The sorted hashes of the word trigrams of all templates."""
    b = _block([t for f in TEMPLATES for t in TEMPLATES[f]])
    starts, ends, row = b.words(_INSIDE)
    return np.unique(_gram_hashes(b, starts, ends)[row[:-2] == row[2:]])


@lru_cache(maxsize=1)
def _template_needs() -> list[tuple[str, np.ndarray, int]]:
    """Of each template: its family, the sorted hashes of its word trigrams, and how many of them make a notice."""
    out = []
    for family, templates in TEMPLATES.items():
        for t in templates:
            b = _block([t])
            own = np.unique(_gram_hashes(b, *b.words(_INSIDE)[:2]))
            out.append((family, own, _need(len(own))))
    return out


def _need(grams: int) -> int:
    return math.ceil(MIN_CONTAINMENT * grams - 1e-9)


def _line_spans(lines: list[str], family: str) -> set[tuple[int, int]]:
    """First and last lines that hold enough of a template's trigrams together, closest first, then widened while lines add more of them."""
    words = [(w, k) for k, line in enumerate(lines) for w in _WORDS.findall(line.lower())]
    out = set()
    for t in TEMPLATES[family]:
        grams = trigrams(t)
        size = len(next(iter(grams)))
        hits = [(words[i][1], words[i + size - 1][1], g) for i in range(len(words) - size + 1) if (g := tuple(w for w, _ in words[i : i + size])) in grams]
        need, held, at = _need(len(grams)), Counter(), 0
        for k, (_, last, g) in enumerate(hits):
            held[g] += 1
            while held[hits[at][2]] > 1:
                held[hits[at][2]] -= 1
                at += 1
            if len(held) < need:
                continue
            # the least run of hits that ends here; the next begins past its first
            lo, hi, have = at, k, {h[2] for h in hits[at : k + 1]}
            out.add((hits[lo][0], last))
            while lo and hits[lo][0] - hits[lo - 1][1] <= 1 and hits[lo - 1][2] not in have:
                lo -= 1
                have.add(hits[lo][2])
            while hi + 1 < len(hits) and hits[hi + 1][0] - hits[hi][1] <= 1 and hits[hi + 1][2] not in have:
                hi += 1
                have.add(hits[hi][2])
            out.add((hits[lo][0], hits[hi][1]))
            del held[hits[at][2]]
            at += 1
    return {(a, b) for a, b in out if b > a}


def wrapped(b: Block, model: Model, para: tuple[np.ndarray, np.ndarray, np.ndarray], alone: list[str]) -> list[tuple[int, int, int, str, float, float]]:
    """(row, start, end, family, probability, containment) of the notices that span lines.

    alone has the families of the paragraphs that are licences by themselves, else empty strings. Lines next to
    one of the same family go on with that notice and are no second one.
    """
    row, start, end = para
    if len(row) < 2:
        return []
    # runs of lines next to one another: a blank line, another text or a licence parts them
    newlines = np.concatenate([[0], np.cumsum(b.data == 10)])
    near = (row[1:] == row[:-1]) & (newlines[start[1:]] - newlines[end[:-1]] == 1)
    own = np.array([f != "" for f in alone])
    joined = near & ~own[1:] & ~own[:-1]
    run = np.concatenate([[0], np.cumsum(~joined)])
    starts, ends, _ = b.words(_INSIDE)
    if len(starts) < 3:
        return []
    line = np.searchsorted(start, starts, side="right") - 1
    hit = np.isin(_gram_hashes(b, starts, ends), _template_grams())
    crossing = hit & (run[line[:-2]] == run[line[2:]]) & (line[:-2] != line[2:])
    out = []
    first = np.searchsorted(run, np.arange(run[-1] + 2), side="left")
    for k in np.unique(run[line[:-2][crossing]]).tolist():
        at = first[k]
        lines = [b.data[start[i] : end[i]].tobytes().decode("utf-8", "replace") for i in range(at, first[k + 1])]
        found = _scored(model, lines, TEMPLATES)
        taken: set[int] = set()
        for share, prob, x, y, family in sorted(found, key=lambda f: (-f[0], f[2] - f[3], f[2], f[4])):
            above = at + x > 0 and near[at + x - 1] and alone[at + x - 1] == family
            below = at + y < len(near) and near[at + y] and alone[at + y + 1] == family
            if not above and not below and taken.isdisjoint(range(x, y + 1)):
                taken.update(range(x, y + 1))
                out.append((int(row[at]), int(start[at + x]), int(end[at + y]), family, float(prob), share))
    return out


def embedded(b: Block, model: Model, para: tuple[np.ndarray, np.ndarray, np.ndarray], alone: list[str]) -> list[tuple[int, int, int, str, float, float]]:
    """As wrapped(), of the notices inside lines that are no licences by themselves."""
    row, start, end = para
    starts, ends, _ = b.words(_INSIDE)
    if len(starts) < 3:
        return []
    line = np.searchsorted(start, starts, side="right") - 1
    grams = _gram_hashes(b, starts, ends)
    free = np.array([f == "" for f in alone])
    hit = np.flatnonzero((line[:-2] == line[2:]) & free[line[:-2]] & np.isin(grams, _template_grams()))
    if not len(hit):
        return []
    group = np.concatenate([[0], np.cumsum((line[hit[1:]] != line[hit[:-1]]) | (np.diff(hit) > GAP))])
    first = np.searchsorted(group, np.arange(group[-1] + 2), side="left")
    asked: dict[int, set[str]] = {}
    for family, own, need in _template_needs():
        for k in np.flatnonzero(np.bincount(group[np.isin(grams[hit], own)]) >= need).tolist():
            asked.setdefault(k, set()).add(family)
    newlines = np.concatenate([[0], np.cumsum(b.data == 10)])
    out = []
    for k in sorted(asked):
        lo, hi = int(hit[first[k]]), int(hit[first[k + 1] - 1]) + 3
        words = [b.data[starts[i] : ends[i]].tobytes().decode("utf-8", "replace") for i in range(lo, hi)]
        at = line[lo]
        beside = [alone[i] for i in (at - 1, at + 1) if 0 <= i < len(row) and row[i] == row[at] and abs(newlines[start[i]] - newlines[start[at]]) == 1]
        taken: set[int] = set()
        for share, prob, x, y, family in sorted(_scored(model, words, sorted(asked[k])), key=lambda f: (-f[0], f[2] - f[3], f[2], f[4])):
            if family not in beside and taken.isdisjoint(range(x, y + 1)):
                taken.update(range(x, y + 1))
                out.append((int(row[at]), int(starts[lo + x]), int(ends[lo + y]), family, float(prob), share))
    return out


def _scored(model: Model, pieces: list[str], families: Iterable[str]) -> list[tuple[float, float, int, int, str]]:
    """(containment, probability, first piece, last piece, family) of the spans that classifier and templates take for a licence."""
    found = []
    for family in families:
        spans = sorted(_line_spans(pieces, family))
        if spans:
            texts = [" ".join(pieces[x : y + 1]) for x, y in spans]
            _, p = model.probabilities(_block(texts))
            mine = model.classes.index(family)
            for (x, y), t, q in zip(spans, texts, p, strict=True):
                if q.argmax() == mine and q[mine] >= MIN_PROBABILITY and (share := confirmed(t, family)):
                    found.append((share, q[mine], x, y, family))
    return found


def variants(rng: np.random.Generator, template: str, filler: np.ndarray, n: int) -> list[str]:
    out = [template]
    words = template.split()
    for _ in range(n - 1):
        keep = [w for w in words if rng.random() > 0.08]
        if len(words) > 8 and rng.random() < 0.3:
            keep = keep[: max(6, int(len(keep) * rng.uniform(0.7, 1)))]
        around = [str(x) for x in rng.choice(filler, size=int(rng.integers(0, 7)))] if len(filler) and rng.random() < 0.5 else []
        cut = int(rng.integers(0, len(around) + 1))
        out.append(" ".join([*around[:cut], *(keep or words), *around[cut:]]))
    return out


@dataclass
class Model:
    classes: list[str]
    weights: np.ndarray  # (2**BITS, classes)
    bias: np.ndarray
    temperature: float = 1.0

    def probabilities(self, block: Block) -> tuple[tuple[np.ndarray, ...], np.ndarray]:
        row, start, end, para, ids = paragraph_features(block)
        n = len(row)
        if not n:
            return (row, start, end), np.zeros((0, len(self.classes)))
        cuts = row_slices(para, n)
        sums = np.add.reduceat(self.weights[ids], cuts[:-1], axis=0)
        z = (sums / np.sqrt(np.diff(cuts))[:, None] + self.bias) / self.temperature
        z = np.exp(z - z.max(axis=1, keepdims=True))
        return (row, start, end), z / z.sum(axis=1, keepdims=True)


def _block(texts: list[str]) -> Block:
    batch = pa.record_batch({"text": pa.array(texts, pa.string())})
    return next(blocks([batch], limit=1 << 40))


def train(corpus: list[str], seed: int = 23) -> Model:
    """Learn from the templates and from texts of the corpus."""
    rng = np.random.default_rng(seed)
    lines = [p for t in corpus for p in t.split("\n") if _WORDS.search(p)]
    lines = [p for p in lines if max(containments(p).values()) < 0.3]
    if len(lines) > SAMPLE_PARAGRAPHS:
        lines = [lines[i] for i in np.sort(rng.choice(len(lines), SAMPLE_PARAGRAPHS, replace=False))]
    filler = np.array([w for p in lines[:500] for w in p.split()] or ["and", "of", "the"], dtype=object)
    texts, labels = list(lines), [UNKNOWN] * len(lines)
    for s in NOT_LICENCES:
        texts += variants(rng, s, filler, 40)
        labels += [UNKNOWN] * 40
    for family, templates in TEMPLATES.items():
        for t in templates:
            texts += variants(rng, t, filler, 120)
            labels += [family] * 120
    texts = [t.replace("\n", " ") for t in texts]
    classes = [*sorted(TEMPLATES), UNKNOWN]
    y = np.array([classes.index(c) for c in labels])
    row, _, _, para, ids = paragraph_features(_block(texts))
    cuts = row_slices(para, len(row))
    y = y[row]
    held = rng.random(len(row)) < 0.2
    w, g = np.zeros((1 << BITS, len(classes))), np.full((1 << BITS, len(classes)), 1e-6)
    b, gb = np.zeros(len(classes)), np.full(len(classes), 1e-6)
    order = np.flatnonzero(~held)
    own = [np.unique(ids[a:b], return_counts=True) for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True)]
    for _ in range(5):
        for k in rng.permutation(order):
            i, count = own[k]
            x = 1 / np.sqrt(count.sum())
            z = (count @ w[i]) * x + b
            p = np.exp(z - z.max())
            p /= p.sum()
            p[y[k]] -= 1
            step = p * x
            g[i] += step * step
            w[i] -= 0.2 * step / np.sqrt(g[i])
            gb += p * p
            b -= 0.2 * p / np.sqrt(gb)
    model = Model(classes, w.astype(np.float32), b.astype(np.float32))
    z = (np.add.reduceat(w[ids], cuts[:-1], axis=0) / np.sqrt(np.diff(cuts))[:, None] + b)[held]

    def loss(t: float) -> float:
        s = z / t - (z / t).max(axis=1, keepdims=True)
        return float((np.log(np.exp(s).sum(axis=1)) - s[np.arange(len(s)), y[held]]).mean())

    model.temperature = min((float(t) for t in np.geomspace(0.3, 6, 40)), key=loss)
    return model


def fit(docs: DataFrame) -> Model:
    rows = sampled(docs.select("doc_id", "text"), SAMPLE_ROWS).toArrow().sort_by([("doc_id", "ascending"), ("text", "ascending")])
    return train([t for t in rows.column("text").to_pylist() if t])


def scan(docs: DataFrame, model: Model, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The kept columns with n_paragraphs and licences: array<struct<start, end, family, probability, containment>>.

    start and end are byte positions in the text: of the paragraph, of the first and last line of a wrapped notice, or of
    the first and last word of a notice inside a line.
    """
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast((model.classes, model.weights, model.bias, model.temperature))
    names = list(keep)
    fields = [docs.schema[n] for n in names]
    item = "struct<start:long,end:long,family:string,probability:double,containment:double>"
    ddl = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in fields] + [f"n_paragraphs long, licences array<{item}>"])
    kind = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("family", pa.string()), ("probability", pa.float64()), ("containment", pa.float64())]))

    @tidy
    def run(batches):
        m = Model(*shared.value)
        unknown = m.classes.index(UNKNOWN)
        for b in blocks(batches, "_text"):
            (row, start, end), p = m.probabilities(b)
            found: list[list[dict]] = [[] for _ in range(b.n)]
            best = p.argmax(axis=1)
            sure = (best != unknown) & (p[np.arange(len(p)), best] >= MIN_PROBABILITY)
            alone = [""] * len(row)
            for i in np.flatnonzero(sure):
                family = m.classes[best[i]]
                if share := confirmed(b.data[start[i] : end[i]].tobytes().decode("utf-8", "replace"), family):
                    alone[i] = family
                    at = b.off[row[i]]
                    found[row[i]].append({"start": int(start[i] - at), "end": int(end[i] - at), "family": family, "probability": float(p[i, best[i]]), "containment": share})
            over = wrapped(b, m, (row, start, end), alone)
            within = [f for f in embedded(b, m, (row, start, end), alone) if all(f[2] <= x or y <= f[1] for r, x, y, *_ in over if r == f[0])]
            for r, x, y, family, prob, share in over + within:
                found[r].append({"start": int(x - b.off[r]), "end": int(y - b.off[r]), "family": family, "probability": prob, "containment": share})
            found = [sorted(f, key=lambda x: x["start"]) for f in found]
            cols = [b.rows.column(b.rows.schema.get_field_index(n)) for n in names]
            count = np.bincount(row, minlength=b.n) if len(row) else np.zeros(b.n, np.int64)
            yield pa.RecordBatch.from_arrays([*cols, pa.array(count, pa.int64()), pa.array(found, kind)], names=[*names, "n_paragraphs", "licences"])

    return docs.select(*[docs[n] for n in names], docs["text"].alias("_text")).mapInArrow(run, ddl)


def op1_licenses(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = scan(docs, fit(docs))
    return out.select(
        "doc_id",
        "n_paragraphs",
        F.size("licences").cast("long").alias("n_licences"),
        F.array_join(F.array_sort(F.array_distinct(F.col("licences.family"))), ",").alias("families"),
    )


OP1_SQL = """
WITH p AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line FROM documents),
f AS (
  SELECT doc_id, line,
         CASE WHEN contains(line, 'Apache License, Version 2.0') THEN 'apache-2.0'
              WHEN contains(line, 'Licensed under CC BY-NC 4.0') THEN 'cc-by-nc'
              WHEN contains(line, 'GNU General Public License, version 3') THEN 'gpl'
              WHEN contains(line, 'Released under the MIT License') THEN 'mit'
              WHEN contains(line, 'All rights reserved') THEN 'proprietary' END AS family
  FROM p WHERE regexp_matches(line, '[0-9A-Za-z\\x{80}-\\x{10FFFF}]')),
g AS (
  SELECT doc_id, count(*) AS n_paragraphs, count(family) AS n_licences, coalesce(string_agg(DISTINCT family, ',' ORDER BY family), '') AS families
  FROM f GROUP BY doc_id)
SELECT d.doc_id, coalesce(n_paragraphs, 0) AS n_paragraphs, coalesce(n_licences, 0) AS n_licences, coalesce(families, '') AS families
FROM documents d LEFT JOIN g USING (doc_id)"""
