"""Licence scans: a trained paragraph classifier, confirmed by template comparison.

A paragraph is a run of lines that are not blank, up to a line that ends a sentence: a notice wrapped over
several lines is one, with comment marks and line ends taken for a blank. Both the paragraph and each of
its lines are passages; a passage of more than ``WINDOW`` words is read in windows that overlap by half.

Sparse counts of word n-grams (one to three words) feed a multinomial logistic regression over the licence
families, ``none`` (prose) and ``unknown`` (licence wording of no family). It is trained here on variants
of the template lines below (other lead-ins, dropped and added words, prose around them), on licence wording
of no family, and on at most ``prose_passages`` windows of a bounded sample of the corpus
(``prose_documents`` documents by the smallest hashes). N-grams that training never saw weigh nothing. A
temperature is fitted on held-out variants, and a family is only predicted with a calibrated probability of
at least ``least_probability``; other licence wording is ``unknown``. A predicted family is confirmed if a
template of the family shares at least ``least_overlap`` of its word pairs with the window (all of them, if
it has four or fewer), else it too counts as ``unknown``.

Every window of every text is classified. One sum a window decides most of them: with the largest lead that
each n-gram gives any class over ``none``, a window whose leads cannot reach 0 is ``none`` for certain.

A paragraph's families are those of its windows; it is ``unknown`` if none is found but some window is.

Defined cases: null and empty texts have no licence; repeated rows are each scanned; an empty table
gives an empty result; a family found twice in a paragraph is listed once; further columns pass through,
and one named ``licences`` comes back as ``licences_in``.
"""

from __future__ import annotations

import random
import re
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from crowddedup.llm.arrow_text import GOLDEN, mix64, text_slices, word_hashes
from crowddedup.llm.columns import by_position, with_added
from crowddedup.llm.sampling import smallest_hashes

# Well-known notice lines by family.
TEMPLATES = {
    "agpl-3.0": ["This program is licensed under the GNU Affero General Public License, version 3.", "SPDX-License-Identifier: AGPL-3.0-only"],
    "apache-2.0": [
        "Licensed under the Apache License, Version 2.0.",
        "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License.",
        "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
        "SPDX-License-Identifier: Apache-2.0",
    ],
    "bsd": [
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
        "Released under the BSD 3-Clause License.",
        "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.",
        "SPDX-License-Identifier: BSD-3-Clause",
    ],
    "cc-by-4.0": ["This work is licensed under a Creative Commons Attribution 4.0 International License.", "Licensed under CC BY 4.0.", "SPDX-License-Identifier: CC-BY-4.0"],
    "cc-by-nc-4.0": ["Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.", "SPDX-License-Identifier: CC-BY-NC-4.0"],
    "cc-by-sa-4.0": ["Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.", "SPDX-License-Identifier: CC-BY-SA-4.0"],
    "gpl-2.0": ["This work is licensed under the GNU General Public License, version 2.", "SPDX-License-Identifier: GPL-2.0-only"],
    "gpl-3.0": ["This work is licensed under the GNU General Public License, version 3.", "SPDX-License-Identifier: GPL-3.0-or-later"],
    "lgpl-3.0": ["This library is licensed under the GNU Lesser General Public License, version 3.", "SPDX-License-Identifier: LGPL-3.0-only"],
    "mit": [
        "Released under the MIT License.",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files",
        "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
        "SPDX-License-Identifier: MIT",
    ],
    "mpl-2.0": ["This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.", "SPDX-License-Identifier: MPL-2.0"],
    "reserved": ["All rights reserved."],
    "unlicense": ["This is free and unencumbered software released into the public domain.", "SPDX-License-Identifier: Unlicense"],
}
# Licence wording of no family, and words around notices.
OTHER_WORDING = [
    "Licensed under the terms of the vendor agreement.", "Released under the community licence, see the attached file.", "This work is licensed under an open licence.",
    "Use is subject to the licence terms of the publisher.", "Distributed under a custom permissive license.", "Licensed under the Example Software License, Version 7.1.",
    "SPDX-License-Identifier: LicenseRef-Vendor",
]
LEAD_INS = ["", "", "", "Note:", "Copyright (c) 2021 the authors.", "(c) 2019", "//", "#", "Legal notice:", "*"]

NONE, UNKNOWN = "none", "unknown"
CLASSES = [*TEMPLATES, NONE, UNKNOWN]
AT_NONE, AT_UNKNOWN = CLASSES.index(NONE), CLASSES.index(UNKNOWN)
#: Words that are classified at once; longer passages are read in windows at every half of it.
WINDOW = 64
GRAMS = 3
_WORD = re.compile(r"[a-z0-9\u0080-\U0010ffff]+")
_BLANKS = " \t\r\x0b\x0c"
_BEFORE, _AFTER = _BLANKS + "#*/;%!>-", _BLANKS + "*/"


def words(line: str) -> list[str]:
    return _WORD.findall(line.lower())


def paragraphs(text: str | None) -> list[tuple[int, list[str]]]:
    """(first line's number, lines) of each paragraph; lines without their comment marks."""
    out: list[tuple[int, list[str]]] = []
    open_ = False
    for i, line in enumerate((text or "").split("\n")):
        bare = line.lstrip(_BEFORE).rstrip(_AFTER)
        if not bare:
            open_ = False
            continue
        if open_:
            out[-1][1].append(bare)
        else:
            out.append((i, [bare]))
        open_ = bare.rstrip("\"')]")[-1:] not in (".", ":", "!", "?")
    return out


def passages(lines: list[str]) -> list[str]:
    """A paragraph's lines, and the whole of it."""
    return [*lines, " ".join(lines)] if len(lines) > 1 else lines


def grams(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hash, row, place) of all runs of one to three words; the place is the first word's."""
    hashes, row = word_hashes(texts)
    n = len(hashes)
    if not n:
        return hashes, row, row
    first = np.concatenate(([0], np.cumsum(np.bincount(row, minlength=len(texts)))))[row]
    place = np.arange(n) - first
    out_h, out_r, out_p = [], [], []
    mixed = np.zeros(n, np.uint64)
    for k in range(GRAMS):
        m = n - k
        if m <= 0:
            break
        mixed = mixed[:m] * GOLDEN + hashes[k:] + np.uint64(1)
        same = row[:m] == row[k:]
        out_h.append(mix64(mixed[same] + np.uint64(k)))
        out_r.append(row[:m][same])
        out_p.append(place[:m][same])
    return np.concatenate(out_h), np.concatenate(out_r), np.concatenate(out_p)


def windows(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(hash, window) of all n-grams, and (text, first word) of each window.

    An n-gram belongs to the windows that its first word is in.
    """
    h, row, place = grams(texts)
    last = np.zeros(len(texts), np.int64)
    np.maximum.at(last, row, place)
    half = WINDOW // 2
    n_windows = np.maximum(1, -(-(last + 1) // half) - 1)  # the last one reaches the end
    base = np.concatenate(([0], np.cumsum(n_windows)))
    cell = place // half
    ids = [base[row] + np.minimum(cell, n_windows[row] - 1)]
    twice = (cell > 0) & (cell < n_windows[row])  # the window that began half a window earlier
    ids.append(base[row][twice] + cell[twice] - 1)
    owner = np.repeat(np.arange(len(texts)), n_windows)
    return np.concatenate([h, h[twice]]), np.concatenate(ids), owner, (np.arange(len(owner)) - base[owner]) * half


def _variants(line: str, rng: random.Random, n: int) -> Iterator[str]:
    for _ in range(n):
        said = line.split()
        if len(said) > 8 and rng.random() < 0.5:
            del said[rng.randrange(len(said))]
        if len(said) > 3 and rng.random() < 0.3:
            said.insert(rng.randrange(len(said) + 1), rng.choice(["and", "hereby", "fully", "the", "project"]))
        text = f"{rng.choice(LEAD_INS)} {' '.join(said)}".strip()
        yield rng.choice([text, text, text.upper(), text.lower(), text.rstrip(".")])


def _softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(axis=-1, keepdims=True))
    return e / e.sum(axis=-1, keepdims=True)


@dataclass(frozen=True)
class LicenceModel:
    known: np.ndarray  # sorted hashes of the n-grams of training
    weights: np.ndarray  # n-grams x classes
    bias: np.ndarray
    temperature: float
    least_probability: float
    least_overlap: float

    def _slots(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Which n-grams are known, and where."""
        if not len(self.known):
            return np.empty(0, np.int64), np.empty(0, np.int64)
        k = np.searchsorted(self.known, h)
        k[k == len(self.known)] = 0
        hit = np.flatnonzero(self.known[k] == h)
        return hit, k[hit]

    def probabilities(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(text, first word, class probabilities) of all windows: the plain form, for tests."""
        h, window, owner, start = windows(texts)
        z = np.tile(self.bias, (len(owner), 1))
        hit, slot = self._slots(h)
        np.add.at(z, window[hit], self.weights[slot])
        return owner, start, _softmax(z / self.temperature)

    def classify(self, texts: list[str]) -> list[list[tuple[str, float]]]:
        """(family or ``unknown``, calibrated probability) of the windows of each text that are not ``none``."""
        h, window, owner, start = windows(texts)
        out: list[list[tuple[str, float]]] = [[] for _ in texts]
        hit, slot = self._slots(h)
        lead = np.bincount(window[hit], self.leads[slot], len(owner)) + self.bias_lead
        open_ = np.flatnonzero(lead > -1e-6)  # the others cannot be anything but none
        if not len(open_):
            return out
        at = np.full(len(owner), -1)
        at[open_] = np.arange(len(open_))
        mine = at[window[hit]]
        z = np.tile(self.bias, (len(open_), 1))
        np.add.at(z, mine[mine >= 0], self.weights[slot[mine >= 0]])
        p = _softmax(z / self.temperature)
        for j, k in enumerate(p.argmax(axis=1)):
            if k != AT_NONE:
                t = int(owner[open_[j]])
                out[t].append(self.confirmed(texts[t], int(start[open_[j]]), int(k), float(p[j, k])))
        return out

    def confirmed(self, text: str, start: int, k: int, sure: float) -> tuple[str, float]:
        name = CLASSES[k]
        if name in TEMPLATES:
            said = words(text)[start : start + WINDOW + GRAMS - 1]
            if sure < self.least_probability or not matches_template(said, name, self.least_overlap):
                name = UNKNOWN
        return name, sure

    @cached_property
    def leads(self) -> np.ndarray:
        return _leads(self.weights)

    @cached_property
    def bias_lead(self) -> float:
        return float(_leads(self.bias[None])[0])


def _leads(w: np.ndarray) -> np.ndarray:
    return (np.delete(w, AT_NONE, axis=1) - w[:, [AT_NONE]]).max(axis=1)


def _pairs(said: list[str]) -> set:
    return set(zip(said, said[1:], strict=False))


_TEMPLATE_PAIRS = {f: [_pairs(words(t)) for t in ts] for f, ts in TEMPLATES.items()}


def matches_template(said: list[str], family: str, least_overlap: float) -> bool:
    have = _pairs(said)
    return any(len(t & have) >= (len(t) if len(t) <= 4 else least_overlap * len(t)) for t in _TEMPLATE_PAIRS[family])


def _fit(rows: list[np.ndarray], label: np.ndarray, steps: int = 120, rate: float = 0.05, l2: float = 1e-5) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Multinomial logistic regression by full-batch Adam on n-gram counts: hashes, weights, bias.

    N-grams of prose alone that stand in one row only are left out: they would tell that row and no other.
    """
    who = np.repeat(np.arange(len(rows)), [len(r) for r in rows])
    used, flat, count = np.unique(np.concatenate(rows), return_inverse=True, return_counts=True)
    marked = np.bincount(flat, label[who] != AT_NONE, len(used)) > 0
    keep = marked | (count > 1)
    who, flat = who[keep[flat]], (np.cumsum(keep) - 1)[flat[keep[flat]]]
    used = used[keep]
    order = np.argsort(flat, kind="stable")
    first = np.flatnonzero(np.concatenate(([True], np.diff(flat[order]) > 0)))
    n, k = len(rows), len(CLASSES)
    w, b = np.zeros((len(used), k), np.float32), np.zeros(k)
    m, v = np.zeros((len(used) + 1, k), np.float32), np.zeros((len(used) + 1, k), np.float32)
    truth = np.eye(k)[label] / n
    begin = np.searchsorted(who, np.arange(n))
    empty = np.diff(np.append(begin, len(who))) == 0
    begin = np.minimum(begin, max(len(who) - 1, 0))
    for t in range(1, steps + 1):
        z = np.add.reduceat(w[flat], begin, axis=0)
        z[empty] = 0
        d = (_softmax(z + b) / n - truth).astype(np.float32)
        g = np.concatenate([np.add.reduceat(d[who[order]], first, axis=0) + np.float32(l2) * w, d.sum(axis=0)[None]])
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        step = rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-9)
        w, b = w - step[:-1], b - step[-1]
    return used, w.astype(np.float64), b.astype(np.float64)


def train(documents: DataFrame, prose_documents: int = 400, prose_passages: int = 3000, variants: int = 30, least_probability: float = 0.6, least_overlap: float = 0.6, seed: int = 3) -> LicenceModel:
    """Fit on template variants and a bounded sample of prose: at most ``prose_passages`` windows of ``prose_documents`` documents."""
    ids = smallest_hashes(documents.where("doc_id IS NOT NULL").select("doc_id"), "doc_id", prose_documents)
    sample = documents.select("doc_id", "text").where("text IS NOT NULL").join(F.broadcast(ids.distinct()), "doc_id", "left_semi")
    sample = sample.groupBy("doc_id").agg(F.min("text").alias("text")).orderBy("doc_id")
    rng = random.Random(seed)
    prose = []
    for r in sample.toLocalIterator():
        for _, lines in paragraphs(r["text"]):
            said = words(" ".join(lines))
            prose += [" ".join(said[i : i + WINDOW]) for i in range(0, len(said), WINDOW)]
    # a passage that matches a template is no prose
    prose = [x for x in prose if not any(matches_template(words(x), f, 0.4) for f in TEMPLATES)]
    rng.shuffle(prose)
    prose = prose[:prose_passages]
    labelled = [(x, NONE) for x in prose]
    labelled += [(x, f) for f, ts in TEMPLATES.items() for t in ts for x in _variants(t, rng, variants)]
    labelled += [(x, UNKNOWN) for t in OTHER_WORDING for x in _variants(t, rng, variants)]
    # notices also stand within prose
    near = [" ".join(x.split()[:20]) for x in prose] or [""]
    labelled += [(f"{rng.choice(near)} {x} {rng.choice(near)}", y) for x, y in labelled if y != NONE and rng.random() < 0.3]
    rng.shuffle(labelled)
    cut = len(labelled) * 4 // 5
    h, row, _ = grams([x for x, _ in labelled])
    order = np.argsort(row, kind="stable")
    rows = np.split(h[order], np.cumsum(np.bincount(row, minlength=len(labelled)))[:-1])
    y = np.array([CLASSES.index(c) for _, c in labelled])
    known, w, b = _fit(rows[:cut], y[:cut])
    model = LicenceModel(known, w, b, 1.0, least_probability, least_overlap)
    z = []
    for r in rows[cut:]:
        _, slot = model._slots(r)
        z.append(w[slot].sum(axis=0) + b)
    z, held = np.array(z), y[cut:]
    loss = lambda t: -np.log(_softmax(z / t)[np.arange(len(held)), held] + 1e-12).mean()
    temperature = float(min((loss(t), t) for t in np.geomspace(0.3, 10, 40))[1])
    return LicenceModel(known, w, b, temperature, least_probability, least_overlap)


def find(model: LicenceModel, texts: list[str | None]) -> list[list[dict]]:
    """The licences of each text: the paragraph's first line from 0, family or ``unknown``, probability."""
    out: list[list[dict]] = [[] for _ in texts]
    told, about = [], []
    for d, text in enumerate(texts):
        for line, lines in paragraphs(text):
            for p in passages(lines):
                told.append(p)
                about.append((d, line))
    best: dict = {}
    for where, found in zip(about, model.classify(told), strict=True):
        for family, sure in found:
            kept = best.setdefault(where, {})
            kept[family] = max(sure, kept.get(family, 0.0))
    for (d, line), found in sorted(best.items()):
        if len(found) > 1:
            found.pop(UNKNOWN, None)
        out[d] += [{"line": line, "family": f, "probability": p} for f, p in sorted(found.items())]
    return out


_FOUND = T.ArrayType(T.StructType([T.StructField("line", T.IntegerType()), T.StructField("family", T.StringType()), T.StructField("probability", T.DoubleType())]))
_FOUND_ARROW = pa.list_(pa.struct([("line", pa.int32()), ("family", pa.string()), ("probability", pa.float64())]))


def scan(documents: DataFrame, model: LicenceModel) -> DataFrame:
    """The documents with ``licences``: the paragraph's first line from 0, family or ``unknown``, probability."""
    inner, at = by_position(documents)
    names, body = inner.columns, at["text"]
    shared = documents.sparkSession.sparkContext.broadcast(model)
    schema = T.StructType([*inner.schema.fields, T.StructField("licences", _FOUND)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in batches:
            for part in text_slices(batch, body, max_bytes=1 << 20):
                got = find(m, part.column(body).to_pylist())
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), pa.array(got, _FOUND_ARROW)], names=[*names, "licences"])

    return with_added(inner.mapInArrow(run, schema), documents.columns, {"licences": F.col("licences")})


def digest(scanned: DataFrame) -> DataFrame:
    """Families of the text, paragraphs of licence wording without a family, and findings in all."""
    family = F.transform("licences", lambda x: x["family"])
    return scanned.select(
        "doc_id",
        F.array_sort(F.array_distinct(F.filter(family, lambda f: f != UNKNOWN))).alias("families"),
        F.size(F.filter(family, lambda f: f == UNKNOWN)).cast("bigint").alias("n_unknown"),
        F.size("licences").cast("bigint").alias("n_paragraphs"),
    )
