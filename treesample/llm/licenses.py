"""License scans with a positional index of rare words.

Licence notices are templates with mandatory key phrases. The document frequency of every word of the templates
is counted over all documents; each template and phrase is indexed by its rarest words only. In a document all
indexed words present are looked up, highest IDF first; each of their places votes for the template start that the
relative position implies, starts with enough votes are aligned word by word, and a notice is accepted if its
mandatory phrases stand where they should (a few inserted words are allowed) and enough of it agrees. Base
phrases are found the same way without the limit on words: at all places of a phrase's rarest word, the other
words are checked at their relative positions.

Defined cases: null or empty text has no words, no places and empty labels; phrases may overlap and all places
count; equal documents get equal rows; an empty table gives no rows.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common
from . import text as tx

# Base phrases and their labels.
BASE = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}

# Public licence notices and licence bodies (label, text, mandatory phrases).
NOTICES = [
    ("gpl-3.0", "licensed under the GNU General Public License, version 3", ["gnu general public license", "version 3"]),
    ("gpl-2.0", "licensed under the GNU General Public License, version 2", ["gnu general public license", "version 2"]),
    ("gpl-or-later", "you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation", ["gnu general public license", "free software foundation"]),
    ("lgpl", "under the terms of the GNU Lesser General Public License as published by the Free Software Foundation", ["gnu lesser general public license"]),
    ("agpl-3.0", "under the terms of the GNU Affero General Public License version 3", ["gnu affero general public license"]),
    ("apache-2.0", "Licensed under the Apache License, Version 2.0", ["apache license", "version 2 0"]),
    ("mit-notice", "Released under the MIT License", ["mit license"]),
    ("mit-text", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files", ["permission is hereby granted free of charge"]),
    ("cc-by-4.0", "Licensed under CC BY 4.0", ["cc by 4 0"]),
    ("cc-by-nc", "Licensed under CC BY-NC 4.0", ["cc by nc"]),
    ("cc-by-sa", "Licensed under CC BY-SA 4.0", ["cc by sa"]),
    ("cc-by-nd", "Licensed under CC BY-ND 4.0", ["cc by nd"]),
    ("cc-by-text", "licensed under a Creative Commons Attribution 4.0 International License", ["creative commons attribution"]),
    ("cc0", "CC0 1.0 Universal Public Domain Dedication", ["cc0 1 0"]),
    ("bsd", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met", ["redistribution and use in source and binary forms"]),
    ("mpl-2.0", "subject to the terms of the Mozilla Public License, v. 2.0", ["mozilla public license"]),
    ("isc", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted", ["permission to use copy modify"]),
    ("unlicense", "This is free and unencumbered software released into the public domain", ["free and unencumbered software"]),
    ("all-rights-reserved", "Copyright. All rights reserved", ["all rights reserved"]),
    ("proprietary", "This software is proprietary and confidential", ["proprietary and confidential"]),
    (
        "mit-body",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, "
        "including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished "
        "to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS "
        "PROVIDED AS IS, WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO "
        "EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH "
        "THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
        ["permission is hereby granted free of charge", "the above copyright notice and this permission notice shall be included"],
    ),
    (
        "isc-body",
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice "
        "appear in all copies. THE SOFTWARE IS PROVIDED AS IS AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO "
        "EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF "
        "CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
        ["permission to use copy modify", "appear in all copies"],
    ),
    (
        "bsd-2-body",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain "
        "the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the "
        "following disclaimer in the documentation and/or other materials provided with the distribution. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS AS IS AND ANY EXPRESS OR "
        "IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED.",
        ["redistribution and use in source and binary forms", "redistributions of source code must retain", "redistributions in binary form must reproduce"],
    ),
    (
        "unlicense-body",
        "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or "
        "as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
        ["free and unencumbered software", "anyone is free to copy modify publish use compile sell or distribute"],
    ),
]

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def words(s: str) -> list[str]:
    return WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in s))


def vocabulary() -> list[str]:
    own = {w for _, notice, keys in NOTICES for s in [notice, *keys] for w in words(s)}
    return sorted(own | {w for p in BASE for w in words(p)})


class _Lookup:
    """Word hashes to numbers of a small vocabulary; -1 for other words."""

    def __init__(self, vocab: list[str]):
        h = tx.hash_words(vocab)
        self.number = np.argsort(h).astype(np.int64)
        self.keys = h[self.number]
        self.gate = np.zeros(1 << 16, bool)
        self.gate[(h & np.uint64(0xFFFF)).astype(np.int64)] = True

    def hits(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places and numbers of the vocabulary words among ``h``."""
        at = np.flatnonzero(self.gate[(h & np.uint64(0xFFFF)).astype(np.int64)])
        k = np.minimum(np.searchsorted(self.keys, h[at]), len(self.keys) - 1)
        ok = self.keys[k] == h[at]
        return at[ok], self.number[k[ok]]


def document_frequency(docs: DataFrame, vocab: list[str]) -> tuple[int, list[int]]:
    """Number of documents, and of those that hold each word, over all documents."""
    size = len(vocab)

    def run(batches):
        look, n, df = _Lookup(vocab), 0, np.zeros(size, np.int64)
        for batch in batches:
            for lo, hi, data, off in tx.blocks(batch.column(0)):
                w = tx.Words(data, off, "alnum")
                at, k = look.hits(w.hashes)
                row = np.searchsorted(w.ptr, at, "right") - 1
                df += np.bincount(np.unique(row * size + k) % size, minlength=size)
                n += hi - lo
        yield pa.RecordBatch.from_arrays([pa.array([-1, *range(size)], pa.int32()), pa.array([n, *df.tolist()], pa.int64())], names=["k", "n"])

    got = {r.k: r.n for r in common.map_arrow(docs.select("text"), run, "k int, n long").groupBy("k").agg(F.sum("n").alias("n")).collect()}
    return got.get(-1, 0), [got.get(i, 0) for i in range(size)]


class Index:
    """Postings of the rarest words of each template: word number -> [(template, position)]."""

    def __init__(self, n_docs: int, df: list[int], vocab: list[str], rare: int = 4):
        self.vocab = vocab
        of = {w: i for i, w in enumerate(vocab)}
        self.idf = [float(np.log((n_docs + 1) / (d + 1))) for d in df]
        by_idf = lambda ks: sorted(set(ks), key=lambda k: (-self.idf[k], vocab[k]))
        self.base = []
        for phrase, label in BASE.items():
            ks = [of[w] for w in words(phrase)]
            first = by_idf(ks)[0]
            self.base.append((label, np.array(ks), first, ks.index(first)))
        self.templates, self.postings = [], {}
        for t, (label, notice, keys) in enumerate(NOTICES):
            ks = [of[w] for w in words(notice)]
            need = [([of[w] for w in words(k)]) for k in keys]
            place = [self._find(ks, k) for k in need]
            chosen = by_idf(ks)[:rare]
            self.templates.append((label, np.array(ks), list(zip(place, map(np.array, need))), min(2, len(chosen))))
            for p, k in enumerate(ks):
                if k in chosen:
                    self.postings.setdefault(k, []).append((t, p))

    @staticmethod
    def _find(ks: list[int], part: list[int]) -> int:
        return next((i for i in range(len(ks) - len(part) + 1) if ks[i : i + len(part)] == part), 0)


def _scan(index: Index, at: np.ndarray, number: np.ndarray, size: int, slack: int, share: float) -> tuple[int, int | None, int | None, set, set, float]:
    """One document with vocabulary words ``number`` at ``at``: base places, base labels, labels, score."""
    places, labels, n_base = [], set(), 0
    word_at = dict(zip(at.tolist(), number.tolist()))
    by_word: dict[int, np.ndarray] = {k: at[number == k] for k in set(number.tolist())}
    for label, ks, rare, shift in index.base:
        start = by_word.get(rare, np.zeros(0, np.int64)) - shift
        for j, k in enumerate(ks.tolist()):
            if not len(start):
                break
            start = start[np.isin(start + j, by_word.get(k, ()))]
        if len(start):
            n_base += len(start)
            places += [int(start.min()), int(start.max())]
            labels.add(label)
    votes: dict[tuple[int, int], int] = {}
    rare_here = sorted((k for k in by_word if k in index.postings), key=lambda k: (-index.idf[k], index.vocab[k]))
    for k in rare_here:
        for t, p in index.postings[k]:
            for s in (by_word[k] - p).tolist():
                votes[t, s] = votes.get((t, s), 0) + 1
    found, best = set(), 0.0
    for (t, s), n in votes.items():
        label, ks, need, least = index.templates[t]
        if n < least or label in found and best >= 1:  # nothing more to learn about it
            continue
        ok = all(any(all(word_at.get(s + place + d + j) == k for j, k in enumerate(key.tolist())) for d in range(-slack, slack + 1)) for place, key in need)
        if ok:
            agree = sum(word_at.get(s + j) == k for j, k in enumerate(ks.tolist())) / len(ks)
            if agree >= share:
                found.add(label)
                best = max(best, agree)
    score = max(best, 0.5 if n_base else 0.0)
    return n_base, min(places, default=None), max(places, default=None), labels, labels | found, score


def scan(docs: DataFrame, keep: list[str], slack: int = 3, share: float = 0.5) -> DataFrame:
    """The columns ``keep`` with n_words, n_base, first_word, last_word, base_labels, labels and score."""
    vocab = vocabulary()
    n_docs, df = document_frequency(docs, vocab)
    index = Index(n_docs, df, vocab)
    rows = docs.select(*keep, "text")
    kinds = [("n_words", T.LongType()), ("n_base", T.LongType()), ("first_word", T.LongType()), ("last_word", T.LongType()), ("base_labels", T.ArrayType(T.StringType())), ("labels", T.ArrayType(T.StringType())), ("score", T.DoubleType())]
    schema = T.StructType([*(rows.schema[c] for c in keep), *(T.StructField(*k) for k in kinds)])

    def run(batches, m=len(keep), names=[*keep, *(k for k, _ in kinds)]):
        look = _Lookup(index.vocab)
        for batch in batches:
            for lo, hi, data, off in tx.blocks(batch.column(m)):
                w = tx.Words(data, off, "alnum")
                at, k = look.hits(w.hashes)
                cut = np.searchsorted(at, w.ptr)
                n = hi - lo
                n_base, first, last, base, labels, score = [0] * n, [None] * n, [None] * n, [[]] * n, [[]] * n, [0.0] * n
                for d in np.flatnonzero(np.diff(cut)).tolist():
                    a, b = cut[d], cut[d + 1]
                    n_base[d], first[d], last[d], x, y, score[d] = _scan(index, at[a:b] - w.ptr[d], k[a:b], n, slack, share)
                    base[d], labels[d] = sorted(x), sorted(y)
                ints = lambda v: pa.array(v, pa.int64())
                texts = lambda v: pa.array(v, pa.list_(pa.string()))
                yield pa.RecordBatch.from_arrays([*(batch.column(i).slice(lo, n) for i in range(m)), ints(w.counts()), ints(n_base), ints(first), ints(last), texts(base), texts(labels), pa.array(score, pa.float64())], names=names)

    return common.map_arrow(rows, run, schema)


def report(docs: DataFrame) -> DataFrame:
    """One row for each document; labels comma-joined."""
    found = scan(docs.select("doc_id", "text"), ["doc_id"])
    return found.select(F.col("doc_id").cast("long").alias("doc_id"), "n_words", "n_base", "first_word", "last_word", F.array_join("base_labels", ",").alias("base_labels"), F.array_join("labels", ",").alias("labels"), "score")
