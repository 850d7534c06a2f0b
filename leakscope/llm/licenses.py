"""Operator 7, licence scans by conditional compression.

Every template is aligned word by word with every stretch of a text with a cue word that has enough
of the template's words, across lines (case, and punctuation and comment marks at a word's ends or
alone, aside): all marked key words must be there, in order and unchanged, and at most a tenth of the
other words may differ.  Each place found is compressed alone and once more with its template as a
raw-content zstandard dictionary; the share of the compressed size that is saved is its score.  Where
places of one template overlap, the alignment decides: the one with more confirmed words stays, then the
one with fewer words added.  Where places of several templates overlap, compression decides: the one whose
template saves most bytes stays.  These bytes are of the words as they are compared (case, punctuation
and comment marks aside).

Defined results: null, empty and cue-less texts give no row; a text with several licences gives one
row for each place; equal savings are ranked by confirmed words, then by the template's name; repeated rows give repeated
results; an empty table gives no row; other columns do not matter.
"""

from __future__ import annotations

import collections
import itertools
import re
from collections.abc import Iterable, Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from leakscope.llm.base import bounded_batches, free, table

#: Public wording of licence notices.  Words in braces must match as they are.
TEMPLATES = {
    "all-rights-reserved": "{All} {rights} {reserved}.",
    "apache-2.0": "{Licensed} {under} {the} {Apache} License, Version {2.0}.",
    "apache-2.0-header": "Licensed under the {Apache} License, Version {2.0} (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
    "bsd": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
    "cc-by-4.0": "Licensed under {CC} {BY} {4.0}.",
    "cc-by-sa-4.0": "Licensed under {CC} {BY-SA} {4.0}.",
    "cc-by-nc-4.0": "Licensed under {CC} {BY-NC} {4.0}.",
    "cc-by-nc-4.0-name": "This work is licensed under a {Creative} {Commons} {Attribution-NonCommercial} {4.0} International License.",
    "cc-by-4.0-name": "This work is licensed under a {Creative} {Commons} {Attribution} {4.0} International License.",
    "gpl-3.0": "This work is licensed under the {GNU} {General} Public License, version {3}.",
    "gpl-2.0": "This work is licensed under the {GNU} {General} Public License, version {2}.",
    "gpl-header": "This program is free software: you can redistribute it and/or modify it under the terms of the {GNU} {General} Public License as published by the Free Software Foundation",
    "lgpl-3.0": "This work is licensed under the {GNU} {Lesser} General Public License, version {3}.",
    "isc": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "mit": "{Released} {under} the {MIT} License.",
    "mit-grant": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software",
    "mpl-2.0": "This Source Code Form is subject to the terms of the {Mozilla} Public License, v. {2.0}.",
    "public-domain": "This is free and unencumbered software released into the {public} {domain}.",
}
#: Between the words of a cue there may be the end of a line and the marks of a comment.
CUE = r"(?i)licen[cs]e|rights reserved|permission is hereby|permission to use|redistribution and use|public domain|free software".replace(" ", r"[\s*#/;%>|-]+")
CUE_RE = re.compile(CUE)
DIFFER = 0.1
STEP, FORBIDDEN = 1 << 15, 1 << 20


class Template(NamedTuple):
    name: str
    words: tuple[str, ...]
    keys: frozenset[int]
    compressor: zstandard.ZstdCompressor
    bare: zstandard.ZstdCompressor  # for words as they are compared
    number: dict[str, int]  # of every word of any template; -1 is any other word
    numbers: np.ndarray  # of the words
    known: np.ndarray  # which numbers are words of this template


def bare(word: str) -> str:
    """Without punctuation and comment marks at its ends; empty for marks alone."""
    return word.strip(".,;:!?()[]{}\"'*#/%<>|-").lower()


def build(templates: dict[str, str] | None = None) -> list[Template]:
    out = []
    number: dict[str, int] = {}
    for name, text in sorted((templates or TEMPLATES).items()):
        words = text.split()
        raw = text.replace("{", "").replace("}", "").encode()
        held, plain = (zstandard.ZstdCompressionDict(x, dict_type=zstandard.DICT_TYPE_RAWCONTENT) for x in (raw, " ".join(map(bare, words)).encode()))
        numbers = np.array([number.setdefault(bare(w), len(number)) for w in words])
        out.append(Template(name, tuple(map(bare, words)), frozenset(i for i, w in enumerate(words) if w[0] == "{"), zstandard.ZstdCompressor(level=9, dict_data=held), zstandard.ZstdCompressor(level=9, dict_data=plain), number, numbers, numbers))
    return [t._replace(known=np.append(np.isin(np.arange(len(number)), t.numbers), False)) for t in out]


class Found(NamedTuple):
    start: int
    end: int
    license: str
    saved: float
    missing: int
    extra: int
    confirmed: int
    spared: int  # bytes that the template saves


def allowed(t: Template) -> int:
    """So many words may be missing or added."""
    return int(DIFFER * len(t.words) + 1e-9)


def windows_of(t: Template, words: np.ndarray) -> Iterator[tuple[int, int]]:
    """(first, end) of the stretches of words that can hold the template: a place has at most its words and
    the allowed ones, and all but the allowed ones of its words are in it.  `words` are numbers of Template.numbers."""
    least, size = len(t.words) - allowed(t), len(t.words) + allowed(t)
    total = np.concatenate([[0], np.cumsum(t.known[words])])
    end = np.minimum(np.arange(len(words)) + size, len(words))
    first = np.flatnonzero(total[end] - total[:-1] >= least)
    if not len(first):
        return
    gaps = np.flatnonzero(first[1:] > end[first[:-1]])
    for a, b in zip(first[np.concatenate([[0], gaps + 1])].tolist(), end[first[np.concatenate([gaps, [len(first) - 1]])]].tolist(), strict=True):
        for at in range(a, max(a + 1, b - size), STEP):  # each place lies in one step and its overlap
            yield at, min(b, at + STEP + size)


def places(t: Template, words: np.ndarray) -> set[tuple[int, int, int]]:
    """(first word, last word, confirmed words) of every place whose wording allows the template.

    Template and words are aligned with the fewest missing and added words for every last word at once;
    a key word can't be missing.
    """
    m, n, most = len(t.words), len(words), allowed(t)
    at = np.arange(n + 1, dtype=np.int32)
    cost = np.zeros((m + 1, n + 1), np.int32)
    for i in range(1, m + 1):
        best = cost[i - 1] + (FORBIDDEN if i - 1 in t.keys else 1)
        np.minimum(best[1:], np.where(words == t.numbers[i - 1], cost[i - 1, :-1], FORBIDDEN), out=best[1:])
        cost[i] = np.minimum.accumulate(best - at) + at
    out = set()
    for end in np.flatnonzero(cost[m] <= most).tolist():
        i, j, hits = m, end, []
        while i:
            if j and words[j - 1] == t.numbers[i - 1] and cost[i, j] == cost[i - 1, j - 1]:
                i, j = i - 1, j - 1
                hits.append(j)
            elif j and cost[i, j] == cost[i, j - 1] + 1:
                j -= 1
            else:
                i -= 1
        out.add((hits[-1], hits[0], len(hits)))
    return out


def scan_text(text: str, templates: list[Template], plain: zstandard.ZstdCompressor) -> list[Found]:
    """Every template is looked for in the whole of a text with a cue, across its lines."""
    if not CUE_RE.search(text):
        return []
    found: set[Found] = set()
    spots = [(*m.span(), w) for m in re.finditer(r"\S+", text) if (w := bare(m[0]))]
    words = np.array([templates[0].number.get(w, -1) for _, _, w in spots], np.int64)
    for t in templates:
        for lo, hi in windows_of(t, words):
            for first, last, hits in places(t, words[lo:hi]):
                start, end = spots[lo + first][0], spots[lo + last][1]
                raw = text[start:end].encode()
                saved = 1 - len(t.compressor.compress(raw)) / len(plain.compress(raw))
                same = " ".join(w for _, _, w in spots[lo + first : lo + last + 1]).encode()
                spared = len(plain.compress(same)) - len(t.bare.compress(same))
                found.add(Found(start, end, t.name, saved, len(t.words) - hits, last - first + 1 - hits, hits, spared))
    return resolve(found)


def resolve(found: Iterable[Found]) -> list[Found]:
    """Places that don't overlap: each template offers its best aligned place that is still free, and the one
    of these whose template saves most bytes is taken."""
    kept: list[Found] = []
    free_ = lambda f: all(f.end <= k.start or k.end <= f.start for k in kept)
    aligned = sorted(found, key=lambda x: (x.license, -x.confirmed, x.extra, -x.spared, x.start))
    queues = [collections.deque(own) for _, own in itertools.groupby(aligned, key=lambda x: x.license)]
    while True:
        for q in queues:
            while q and not free_(q[0]):
                q.popleft()
        queues = [q for q in queues if q]
        if not queues:
            return sorted(kept)
        kept.append(min(queues, key=lambda q: (-q[0].spared, -q[0].confirmed, q[0].license, q[0].start)).popleft())


SCHEMA = "start long, end long, license string, saved double, n_missing long, n_extra long"


def scan(df: DataFrame, key: str = "doc_id", text: str = "text", templates: dict[str, str] | None = None) -> DataFrame:
    """(key, place, licence, share saved, words missing and added) of every confirmed place; `_` goes
    before a name that the key has."""
    bounded_batches(df.sparkSession)
    kind = df.schema[key].dataType.simpleString()
    names = [x.split()[0] for x in SCHEMA.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, plain = build(templates), zstandard.ZstdCompressor(level=9)
        for batch in batches:
            rows, out = [], []
            texts = batch.column(1)
            for i in pc.indices_nonzero(pc.fill_null(pc.match_substring_regex(texts, CUE), False)).to_pylist():
                got = scan_text(texts[i].as_py(), known, plain)
                out += got
                rows += [i] * len(got)
            cols = [pa.array([f[j] for f in out], kind_) for j, kind_ in enumerate((pa.int64(), pa.int64(), pa.string(), pa.float64(), pa.int64(), pa.int64()))]
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(rows, pa.int64())), *cols], names=["_key", *names])

    found = df.select(F.col(key).alias("_key"), F.col(text).alias("_text")).mapInArrow(run, f"_key {kind}, {SCHEMA}")
    return found.select(F.col("_key").alias(key), *[F.col(c).alias(free(c, [key])) for c in names])


def op7_dictionary_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(table(spark, sf_dir, "documents").select("doc_id", "text"))
