"""License scan: base phrases, and an exact set-similarity join of text blocks with templates.

Words are lower-cased (A-Z only) maximal runs of letters, digits and bytes above 127.  A *block*
is a run of words of the text, line ends or not, at most twice as long as the template's distinct
words; it meets a template when it holds at least ``threshold`` of those distinct words.  For each
template the blocks stand apart: those with all words are taken first, from the left, then those
with one less in the gaps, down to the least that meets it.  Blocks of different templates may
overlap; a block begins and ends with words of its template.

The join is the prefix-filter kind: tokens are ordered by how many lines of the whole corpus hold
them (rarest first, ties by spelling); a template of m words can only be met by a text that
shares one of its first m - need + 1 words, where need = ceil(threshold * m); the text must have
``need`` words (length filter); and after the first shared word, at place i of the template, no
more than m - i words can be shared (positional filter).  What passes is counted exactly.

Templates are a table in code of a few hundred words, so the index over them is a constant; the
corpus is read twice (token counts, then the join) and only counts are shuffled.

Cases: null texts are empty; without words there are no places, labels are empty and the score is
0; repeated rows are scanned alike; an empty table gives no rows.
"""

from __future__ import annotations

import math
import re
from bisect import bisect_right
from collections import defaultdict
from collections.abc import Iterator
from itertools import accumulate

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meshground.llm.arrow import over_texts, texts_of

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
_LOWER = {i: i + 32 for i in range(65, 91)}
THRESHOLD = 0.8

# The base phrases and their labels.
PHRASES = {
    "under the mit license": "mit",
    "apache license version 2": "apache-2",
    "cc by nc": "cc-by-nc",
}

# Openings and notices of public licence texts, by label.
TEMPLATES: tuple[tuple[str, str], ...] = (
    ("mit", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files"),
    ("mit", "Released under the MIT License"),
    ("apache-2", "Licensed under the Apache License, Version 2.0"),
    ("apache-2", "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS"),
    ("bsd", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"),
    ("gpl", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License"),
    ("gpl", "This work is licensed under the GNU General Public License, version 3"),
    ("lgpl", "under the terms of the GNU Lesser General Public License as published by the Free Software Foundation"),
    ("mpl-2", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0"),
    ("cc-by", "This work is licensed under a Creative Commons Attribution 4.0 International License"),
    ("cc-by-nc", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License"),
    ("cc-by-nc", "Licensed under CC BY-NC 4.0"),
    ("cc0", "To the extent possible under law, the author has waived all copyright and related rights to this work"),
    ("isc", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted"),
    ("unlicense", "This is free and unencumbered software released into the public domain"),
    ("proprietary", "All rights reserved. No part of this work may be reproduced without permission"),
)


def words_of(text: str) -> list[str]:
    return WORD.findall(text.translate(_LOWER))


Templates = tuple[tuple[str, str], ...]


def template_sets(templates: Templates) -> list[frozenset[str]]:
    return [frozenset(words_of(t)) for _, t in templates]


def token_counts(docs: DataFrame, templates: Templates = TEMPLATES, text: str = "text") -> dict[str, int]:
    """Lines of the whole corpus that hold each template word; at most as many rows as such words."""
    vocab = frozenset().union(*template_sets(templates))

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            held: dict[str, int] = defaultdict(int)
            for t in batch.column("text").to_pylist():
                for line in t.translate(_LOWER).split("\n"):
                    for w in vocab.intersection(WORD.findall(line)):
                        held[w] += 1
            return {"token": list(held), "n": list(held.values())}

        return work

    rows = over_texts(texts_of(docs, text).select("text"), make, "token string, n long").groupBy("token").agg(F.sum("n").alias("n"))
    seen = {r["token"]: r["n"] for r in rows.toLocalIterator()}
    return {w: seen.get(w, 0) for w in vocab}


class TemplateIndex:
    """Inverted lists over the prefixes of the frequency-ordered templates."""

    def __init__(self, templates: Templates, counts: dict[str, int], threshold: float) -> None:
        self.labels = [k for k, _ in templates]
        self.sets = template_sets(templates)
        self.need = [max(1, math.ceil(threshold * len(s) - 1e-9)) for s in self.sets]
        self.prefix: dict[str, list[tuple[int, int]]] = defaultdict(list)
        for k, s in enumerate(self.sets):
            ranked = sorted(s, key=lambda w: (counts.get(w, 0), w))
            for i, w in enumerate(ranked[: len(s) - self.need[k] + 1]):
                self.prefix[w].append((i, k))
        self.vocab = frozenset(self.prefix)

    def candidates(self, block: frozenset[str]) -> list[int]:
        """Templates that pass the prefix, length and positional filters and then the exact count."""
        seen: dict[int, int] = {}
        for w in self.vocab.intersection(block):
            for i, k in self.prefix[w]:
                seen[k] = min(i, seen.get(k, i))
        return [k for k, i in seen.items() if len(block) >= self.need[k] <= len(self.sets[k]) - i and len(self.sets[k] & block) >= self.need[k]]

    def matches(self, words: list[str]) -> list[tuple[int, int, str, float]]:
        """(first word, last word, label, containment) of all blocks."""
        out: list[tuple[int, int, str, float]] = []
        for k in self.candidates(frozenset(words)):
            m = len(self.sets[k])
            hits = [(i, w) for i, w in enumerate(words) if w in self.sets[k]]
            out += [(a, b, self.labels[k], n / m) for a, b, n in blocks_of(hits, 2 * m, self.need[k], m)]
        return sorted(out, key=lambda x: (x[0], -x[3], x[2], x[1]))


Hits = list[tuple[int, str]]


def _apart(hits: Hits, low: int, high: int, width: int, n: int) -> Iterator[tuple[int, int]]:
    """First and last hit of runs within ``low`` to ``high`` that hold ``n`` different words, earliest end first."""
    held: dict[str, int] = {}
    a = low
    for b in range(low, high):
        i, w = hits[b]
        held[w] = held.get(w, 0) + 1
        while hits[a][0] <= i - width or held[hits[a][1]] > 1:
            held[hits[a][1]] -= 1
            if not held[hits[a][1]]:
                del held[hits[a][1]]
            a += 1
        if len(held) == n:
            yield a, b
            held, a = {}, b + 1


def blocks_of(hits: Hits, width: int, need: int, most: int) -> list[tuple[int, int, int]]:
    """(first word, last word, different words) of blocks that stand apart, the fullest taken first."""
    out, free = [], [(0, len(hits))]
    for n in range(most, need - 1, -1):
        gaps = []
        for low, high in free:
            for a, b in _apart(hits, low, high, width, n):
                out.append((hits[a][0], hits[b][0], n))
                gaps.append((low, a))
                low = b + 1
            gaps.append((low, high))
        free = gaps
    return sorted(out)


def phrase_places(words: list[str], phrase: list[str]) -> list[int]:
    """Every start of the phrase, overlapping ones too."""
    out, at, n = [], 0, len(phrase)
    rare = max(range(n), key=lambda i: len(phrase[i]))
    try:
        while True:
            at = words.index(phrase[rare], at)
            a = at - rare
            if a >= 0 and words[a : a + n] == phrase:
                out.append(a)
            at += 1
    except ValueError:
        return out


SCHEMA = (
    "doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels string, "
    "labels string, score double, n_blocks long, blocks array<struct<line:int,first:int,last:int,label:string,containment:double>>"
)


def scanned(docs: DataFrame, templates: Templates = TEMPLATES, threshold: float = THRESHOLD, text: str = "text") -> DataFrame:
    """One row per document with the base columns, all labels, the score and the blocks found."""
    counts = token_counts(docs, templates, text)

    def make():
        index = TemplateIndex(templates, counts, threshold)
        wanted = [(p.split(" "), label) for p, label in PHRASES.items()]

        def one(t: str) -> tuple:
            low = t.translate(_LOWER)
            words = WORD.findall(low)
            places, base = [], set()
            for phrase, label in wanted:
                if all(w in low for w in phrase):
                    found = phrase_places(words, phrase)
                    if found:
                        places += found
                        base.add(label)
            blocks = index.matches(words)
            ends = list(accumulate(len(WORD.findall(line)) for line in low.split("\n"))) if blocks else []
            labels = base | {k for _, _, k, _ in blocks}
            score = 1.0 if base else max((c for *_, c in blocks), default=0.0)
            return (
                len(words), len(places), min(places, default=None), max(places, default=None), ",".join(sorted(base)), ",".join(sorted(labels)), float(score), len(blocks),
                [{"line": bisect_right(ends, a), "first": a, "last": b, "label": k, "containment": c} for a, b, k, c in blocks],
            )

        def work(batch: pa.RecordBatch) -> dict:
            cols = list(zip(*[one(t) for t in batch.column("text").to_pylist()], strict=True))
            names = ["n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score", "n_blocks", "blocks"]
            return {"doc_id": batch.column("doc_id")} | {n: list(c) for n, c in zip(names, cols, strict=True)}

        return work

    return over_texts(texts_of(docs, text), make, SCHEMA)
