"""License scans with a positional index of rare template words.

The words of the license templates are weighted by how few documents of the corpus hold them (one counting pass; the result has
one row per template word). Of each file, the words of every template whose key phrases stand in it are looked up in the template's
postings; every pair (place in the file, place in the template) votes for a relative position, and a position with enough distinct
words is an alignment. Templates do not share votes. An alignment counts when the template's mandatory key phrases stand in the aligned stretch; its score is the share
of the template's weight found there at the right distance.

Defined cases: null counts as empty; ids may repeat or be null; an empty table gives an empty result. Whole texts are read.
"""

from __future__ import annotations

import math
import re
from bisect import bisect_left
from collections import Counter, defaultdict
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

# The base phrases with their labels, and public notices of common licenses with their key phrases.
PHRASES = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}
TEMPLATES = {
    "apache": (
        "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
        ("licensed under the apache license",),
    ),
    "gpl": (
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
        ("gnu general public license",),
    ),
    "gpl-notice": ("This program is licensed under the GNU General Public License, version 3.", ("licensed under the gnu general public license",)),
    "lgpl": (
        "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation",
        ("gnu lesser general public license",),
    ),
    "mit": (
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software",
        ("permission is hereby granted free of charge", "without restriction"),
    ),
    "mit-notice": ("Released under the MIT License.", ("mit license",)),
    "bsd": (
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.",
        ("redistribution and use in source and binary forms",),
    ),
    "isc": (
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
        ("permission to use copy modify and or distribute this software",),
    ),
    "mpl": (
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
        ("mozilla public license",),
    ),
    "cc-by": ("This work is licensed under a Creative Commons Attribution 4.0 International License.", ("creative commons attribution",)),
    "cc-by-notice": ("Licensed under CC BY 4.0.", ("licensed under cc by",)),
    "unlicense": ("This is free and unencumbered software released into the public domain.", ("unencumbered software released into the public domain",)),
}

#: How far apart relative positions may lie.
SLACK = 2
#: An alignment needs this share of the template's weight.
LEAST = 0.6
SPLIT = re.compile(rb"[0-9a-z\x80-\xff]+")


def words_of(text: str | None) -> list[bytes]:
    """The words of the text, A-Z lower-cased. As bytes: no byte of a character beyond ASCII is below 0x80."""
    return SPLIT.findall((text or "").encode("utf-8", "surrogatepass").lower())


@lru_cache(1)
def templates() -> dict[str, tuple[list[bytes], list[list[bytes]]]]:
    return {k: (words_of(body), [words_of(p) for p in phrases]) for k, (body, phrases) in TEMPLATES.items()}


def vocabulary() -> set[bytes]:
    return {w for body, _ in templates().values() for w in body}


def places(words: list[bytes], phrase: list[bytes], where: dict[bytes, list[int]]) -> list[int]:
    return [i for i in where.get(phrase[0], ()) if words[i : i + len(phrase)] == phrase]


class Index:
    """The templates' postings, weighted by inverse document frequency."""

    def __init__(self, docs: int, counts: dict[bytes, int]):
        self.weight = {w: math.log((docs + 1) / (counts.get(w, 0) + 1)) + 0.1 for w in vocabulary()}
        self.postings: dict[str, dict[bytes, list[int]]] = {name: defaultdict(list) for name in templates()}
        for name, (body, _) in templates().items():
            for i, w in enumerate(body):
                self.postings[name][w].append(i)
        self.total = {name: sum(self.weight[w] for w in body) for name, (body, _) in templates().items()}
        self.base = [(words_of(p), label) for p, label in PHRASES.items()]
        self.watch = {*self.weight, *(w for p, _ in self.base for w in p)}

    def scan(self, text: str | None) -> dict:
        words = words_of(text)
        out = {"n_words": len(words), "n_base": 0, "first_word": None, "last_word": None, "base_labels": "", "labels": "", "score": 0.0}
        known = self.watch.intersection(words)
        if not known:
            return out
        where: dict[bytes, list[int]] = defaultdict(list)
        for i, w in enumerate(words):
            if w in known:
                where[w].append(i)
        found, labels = [], set()
        for phrase, label in self.base:
            if hits := places(words, phrase, where):
                found += hits
                labels.add(label)
        own, best = set(labels), 1.0 if labels else 0.0
        votes: dict[tuple[str, int], set[int]] = defaultdict(set)
        stand: dict[str, list[list[int]]] = {}
        for name, (_, phrases) in templates().items():
            # every key phrase must stand in any alignment, so no template is lost here
            if not all(hits := [places(words, p, where) for p in phrases]):
                continue
            stand[name] = hits
            for w in known.intersection(self.postings[name]):
                for k in self.postings[name][w]:
                    for i in where[w]:
                        votes[name, i - k].add(k)
        for (name, shift), ks in votes.items():
            body = templates()[name][0]
            if len(ks) < min(3, len(body)):
                continue
            low, high = max(0, shift - SLACK), shift + len(body) + SLACK
            if not all((k := bisect_left(hits, low)) < len(hits) and hits[k] < high for hits in stand[name]):
                continue
            hit = sum(self.weight[w] for k, w in enumerate(body) if any(words[i : i + 1] == [w] for i in range(max(0, shift + k - SLACK), shift + k + SLACK + 1)))
            if (score := hit / self.total[name]) >= LEAST:
                own.add(name.removesuffix("-notice"))
                best = max(best, min(1.0, score))
        if found:
            out |= {"n_base": len(found), "first_word": min(found), "last_word": max(found)}
        return out | {"base_labels": ",".join(sorted(labels)), "labels": ",".join(sorted(own)), "score": best}


def document_frequencies(docs: DataFrame, text: str = "text") -> tuple[int, dict[bytes, int]]:
    """Over all documents: their number, and how many hold each template word. At most one row per template word reaches the driver."""
    vocab = frozenset(vocabulary())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: Counter = Counter()
        for batch in batches:
            total[b""] += batch.num_rows
            for t in batch.column(0):
                if t.is_valid:
                    total.update(vocab.intersection(words_of(t.as_py())))
        yield pa.RecordBatch.from_arrays([pa.array([k.decode() for k in total], pa.string()), pa.array([*total.values()], pa.int64())], names=["w", "n"])

    rows = docs.select(docs[text].alias("t")).mapInArrow(run, "w string, n long").groupBy("w").agg(F.sum("n").alias("n")).collect()
    counts = {r.w.encode(): r.n for r in rows}
    return counts.pop(b"", 0), counts


RESULT = {"n_words": pa.int64(), "n_base": pa.int64(), "first_word": pa.int64(), "last_word": pa.int64(), "base_labels": pa.string(), "labels": pa.string(), "score": pa.float64()}


def scanned(docs: DataFrame, keep: list[str], text: str = "text") -> DataFrame:
    """The columns `keep` of every row and what the scan finds in its text."""
    size, counts = document_frequencies(docs, text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = Index(size, counts)
        for batch in batches:
            rows = [index.scan(t.as_py()) for t in batch.column(batch.num_columns - 1)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], *(pa.array([r[k] for r in rows], kind) for k, kind in RESULT.items())], names=[*batch.schema.names[:-1], *RESULT])

    picked = docs.select(*(docs[c].alias(f"k{i}") for i, c in enumerate(keep)), docs[text].alias("t"))
    kinds = "".join(f"k{i} {docs.schema[c].dataType.simpleString()}, " for i, c in enumerate(keep))
    out = picked.mapInArrow(run, kinds + "n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double")
    return out.select(*(F.col(f"k{i}").alias(c) for i, c in enumerate(keep)), *RESULT)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scanned(table(spark, sf_dir, "documents"), ["doc_id"])
