"""License scan: an exact set-similarity join of text windows with license clauses.

A template is a clause or notice of at most 32 words with its label and its marks: phrases of which
one must stand word by word where the clause matches, because only they tell the license
from its relatives (a version, "lesser", "nc").  Texts are read in windows of ``BLOCK`` words over all
words, whatever the line breaks; windows overlap by half, so any run of ``BLOCK / 2`` words lies whole
in one.  A template is met by a window that holds at least ``threshold`` of its distinct
words.  Tokens are ordered by their frequency in the whole corpus, rarest first.  A window that
misses all of a template's first ``size - need + 1`` tokens cannot match (prefix filter), nor can one
with fewer than ``need`` known tokens (length filter) or with too few tokens after the first
shared one (positional filter); what remains is verified on the whole sets, so the join is exact.
A met template counts at each place of its marks where the words around the mark, as many before
and behind it as the template has, hold the needed tokens too; where marks of several templates
overlap, the longest decides, so "lesser general public license" is not taken for its shorter relative.

The templates are a fixed list of some thousand tokens, so the broadcast does not grow.

Edge cases: null or empty text has no words, labels or positions and scores 0; ties in token
frequency are ordered by the token's hash, ties of marks by containment and label; repeated rows
get equal results; extra columns are ignored; empty tables give empty results; whole texts are
read whatever their length.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .text import ALNUM, Words, buffers, slices

#: Phrases of the base scan and their labels.
PHRASES = (("cc by", "cc-by"), ("general public license", "gpl"), ("all rights reserved", "reserved"))

#: Notices and clauses of public licenses (label, wording, marks).
TEMPLATES = (
    ("mit", "released under the mit license", ("mit license",)),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files", ("associated documentation files",)),
    ("mit", "without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software", ("merge publish distribute sublicense",)),
    ("mit", "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software", ("this permission notice shall be included",)),
    ("apache", "licensed under the apache license", ("apache license",)),
    ("apache-2.0", "licensed under the apache license version 2 0", ("apache license version 2 0", "apache license 2 0", "apache 2 0")),
    ("apache-2.0", "you may not use this file except in compliance with the license you may obtain a copy of the license at", ("except in compliance with the license",)),
    ("apache-2.0", "each contributor hereby grants to you a perpetual worldwide non exclusive no charge royalty free irrevocable copyright license", ("non exclusive no charge royalty free irrevocable",)),
    ("bsd", "released under the bsd license", ("bsd license", "bsd 2 clause license", "bsd 3 clause license")),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met", ("redistribution and use in source and binary forms",)),
    ("bsd", "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer", ("must retain the above copyright notice",)),
    ("bsd", "redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation", ("must reproduce the above copyright notice",)),
    ("bsd-3-clause", "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software", ("may be used to endorse or promote products",)),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted", ("for any purpose with or without fee",)),
    ("zlib", "the origin of this software must not be misrepresented you must not claim that you wrote the original software", ("origin of this software must not be misrepresented",)),
    ("boost", "distributed under the boost software license version 1 0", ("boost software license",)),
    ("unlicense", "this is free and unencumbered software released into the public domain", ("free and unencumbered software",)),
    ("gpl", "licensed under the gnu general public license", ("gnu general public license",)),
    ("gpl", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license", ("gnu general public license",)),
    ("gpl", "this program is distributed in the hope that it will be useful but without any warranty see the gnu general public license for more details", ("gnu general public license",)),
    ("gpl", "you should have received a copy of the gnu general public license along with this program", ("gnu general public license",)),
    ("gpl-2.0", "licensed under the gnu general public license version 2", ("general public license version 2", "general public license v2")),
    ("gpl-3.0", "licensed under the gnu general public license version 3", ("general public license version 3", "general public license v3")),
    ("gpl-2.0", "gnu general public license as published by the free software foundation either version 2 of the license or any later version", ("version 2 of the license",)),
    ("gpl-3.0", "gnu general public license as published by the free software foundation either version 3 of the license or any later version", ("version 3 of the license",)),
    ("lgpl", "licensed under the gnu lesser general public license", ("gnu lesser general public license",)),
    ("lgpl", "you can redistribute it and or modify it under the terms of the gnu lesser general public license", ("gnu lesser general public license",)),
    ("lgpl-2.1", "licensed under the gnu lesser general public license version 2 1", ("lesser general public license version 2 1", "lesser general public license v2 1")),
    ("lgpl-3.0", "licensed under the gnu lesser general public license version 3", ("lesser general public license version 3", "lesser general public license v3")),
    ("agpl", "licensed under the gnu affero general public license", ("gnu affero general public license",)),
    ("agpl-3.0", "licensed under the gnu affero general public license version 3", ("affero general public license version 3", "affero general public license v3")),
    ("mpl-2.0", "this source code form is subject to the terms of the mozilla public license v 2 0", ("mozilla public license v 2 0", "mozilla public license version 2 0")),
    ("epl", "made available under the terms of the eclipse public license", ("eclipse public license",)),
    ("cc0", "the person who associated a work with this deed has dedicated the work to the public domain", ("dedicated the work to the public domain",)),
    ("cc0", "released under cc0 1 0 universal", ("cc0 1 0",)),
    ("cc-by", "licensed under cc by", ("cc by",)),
    ("cc-by-sa", "licensed under cc by sa", ("cc by sa",)),
    ("cc-by-nd", "licensed under cc by nd", ("cc by nd",)),
    ("cc-by-nc", "licensed under cc by nc", ("cc by nc",)),
    ("cc-by-nc-sa", "licensed under cc by nc sa", ("cc by nc sa",)),
    ("cc-by-nc-nd", "licensed under cc by nc nd", ("cc by nc nd",)),
    ("cc-by", "licensed under a creative commons attribution international license", ("creative commons attribution",)),
    ("cc-by-sa", "licensed under a creative commons attribution sharealike international license", ("creative commons attribution sharealike", "creative commons attribution share alike")),
    ("cc-by-nd", "licensed under a creative commons attribution noderivatives international license", ("creative commons attribution noderivatives",)),
    ("cc-by-nc", "licensed under a creative commons attribution noncommercial international license", ("creative commons attribution noncommercial", "creative commons attribution non commercial")),
    ("cc-by-nc-sa", "licensed under a creative commons attribution noncommercial sharealike international license", ("creative commons attribution noncommercial sharealike",)),
    ("cc-by-nc-nd", "licensed under a creative commons attribution noncommercial noderivatives international license", ("creative commons attribution noncommercial noderivatives",)),
    ("proprietary", "no part of this publication may be reproduced without the prior written permission of the publisher", ("prior written permission of the publisher",)),
    ("proprietary", "this software is proprietary and confidential unauthorized copying of this file via any medium is strictly prohibited", ("proprietary and confidential",)),
)

THRESHOLD_PERCENT = 80
#: Words of a window; templates hold at most half as many.
BLOCK = 64


def hashed(text: str) -> np.ndarray:
    raw, offsets = buffers(pa.array([text]))
    return Words(raw, offsets, ALNUM, True).hashes


def token_frequencies(docs: DataFrame, tokens: np.ndarray, text: str = "text") -> dict[int, int]:
    """How often each of the given tokens occurs in all of docs; one row for each task and token is shuffled."""
    known = np.sort(tokens)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(len(known), np.int64)
        for _, raw, offsets in slices(batches, text=text):
            at, found = lookup(Words(raw, offsets, ALNUM, True).hashes, known)
            total += np.bincount(found, minlength=len(known))
        yield pa.RecordBatch.from_arrays([pa.array(known.view(np.int64)), pa.array(total)], ["token", "n"])

    rows = docs.select(text).mapInArrow(run, "token bigint, n bigint").groupBy("token").agg(F.sum("n").alias("n")).collect()
    return {int(r.token) & 0xFFFFFFFFFFFFFFFF: int(r.n) for r in rows}


def lookup(hashes: np.ndarray, known: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Positions of hashes that are in the sorted array known, and their places in it."""
    top = np.zeros(1 << 16, bool)
    top[known >> np.uint64(48)] = True
    at = np.flatnonzero(top[hashes >> np.uint64(48)])
    place = np.minimum(np.searchsorted(known, hashes[at]), len(known) - 1)
    ok = known[place] == hashes[at]
    return at[ok], place[ok]


class TemplateIndex:
    """Templates as rank sets in global frequency order, with an index of their prefixes."""

    def __init__(self, templates: tuple[tuple[str, str, tuple[str, ...]], ...], frequency: dict[int, int], threshold_percent: int):
        sets = [np.unique(hashed(t)) for _, t, _ in templates]
        every = np.unique(np.concatenate(sets))
        self.known = every
        order = sorted(range(len(every)), key=lambda i: (frequency.get(int(every[i]), 0), int(every[i])))
        #: place among the sorted hashes to rank in the global order, rarest first
        self.rank = np.empty(len(every), np.int64)
        self.rank[order] = np.arange(len(every))
        self.labels = [name for name, _, _ in templates]
        phrases = sorted({m for _, _, marks in templates for m in marks})
        #: all marks as hashed words, and those of each template
        self.phrases = tuple(hashed(m) for m in phrases)
        self.marks = [[phrases.index(m) for m in marks] for _, _, marks in templates]
        self.ranks = [np.sort(self.rank[np.searchsorted(every, s)]) for s in sets]
        self.need = [-(-threshold_percent * len(s) // 100) for s in sets]
        self.prefix: dict[int, list[tuple[int, int]]] = {}
        for t, ranks in enumerate(self.ranks):
            for i, r in enumerate(ranks[: len(ranks) - self.need[t] + 1].tolist()):
                self.prefix.setdefault(r, []).append((t, i))
        self.opens = np.zeros(len(every), bool)
        self.opens[list(self.prefix)] = True

    def match(self, block: np.ndarray) -> list[int]:
        """Every template that the window's sorted distinct ranks meet."""
        out, seen = [], set()
        for j, r in enumerate(block.tolist()):
            for t, i in self.prefix.get(r, ()):
                if t in seen:
                    continue
                seen.add(t)  # the first shared token decides, later ones are counted by the verification
                ranks, need = self.ranks[t], self.need[t]
                if len(block) < need or 1 + min(len(ranks) - i - 1, len(block) - j - 1) < need:
                    continue
                shared = len(np.intersect1d(ranks, block, assume_unique=True))
                if shared >= need:
                    out.append(t)
        return out


def windows(words: Words) -> tuple[np.ndarray, np.ndarray]:
    """First and last-but-one word of the windows of all texts of the slice."""
    full = words.counts > 0
    first, n = words.first[:-1][full], words.counts[full]
    half = BLOCK // 2
    parts = np.maximum(1, -(-(n - half) // half))
    step = np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts)
    begin = np.repeat(first, parts) + half * step
    return begin, np.minimum(begin + BLOCK, np.repeat(first + n, parts))


def decided(found: dict[tuple[int, int, int], float], labels: list[str]) -> list[tuple[str, int, int, float]]:
    """(label, first word, end word, containment) of the met templates; found: (template, first, end word of a mark) to containment.

    Longest mark first; a place that a decided mark holds is taken, but equal marks may name one license twice."""
    out: dict[tuple[str, int, int], float] = {}
    taken: list[tuple[int, int]] = []
    for (t, a, b), c in sorted(found.items(), key=lambda x: (x[0][1] - x[0][2], -x[1], labels[x[0][0]], x[0][1])):
        own = (labels[t], a, b)
        if own not in out and any(a < q and p < b for p, q in taken):
            continue
        out[own] = max(c, out.get(own, 0.0))
        taken.append((a, b))
    return sorted((k, a, b, c) for (k, a, b), c in out.items())


def phrase_places(words: Words, phrases: tuple[np.ndarray, ...]) -> list[np.ndarray]:
    """For each phrase, the words where it begins."""
    out = []
    for p in phrases:
        at = np.flatnonzero(words.hashes[: max(0, len(words) - len(p) + 1)] == p[0])
        for k in range(1, len(p)):
            at = at[(words.hashes[at + k] == p[k]) & (words.doc[at + k] == words.doc[at])]
        out.append(at)
    return out


RESULT = pa.schema([
    ("n_words", pa.int64()), ("n_base", pa.int64()), ("first_word", pa.int64()), ("last_word", pa.int64()),
    ("base_labels", pa.list_(pa.string())),
    ("matches", pa.list_(pa.struct([("label", pa.string()), ("first_word", pa.int64()), ("last_word", pa.int64()), ("containment", pa.float64())]))),
])


def scan(docs: DataFrame, templates=TEMPLATES, threshold_percent: int = THRESHOLD_PERCENT, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Per document: the kept columns, base phrases (number, extreme places, labels) and every place where a template is met."""
    frequency = token_frequencies(docs, np.unique(np.concatenate([hashed(t) for _, t, _ in templates])), text)
    index = TemplateIndex(templates, frequency, threshold_percent)
    phrases, names = tuple(hashed(p) for p, _ in PHRASES), [label for _, label in PHRASES]
    fields = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, raw, offsets in slices(batches, text=text):
            words = Words(raw, offsets, ALNUM, True)
            n = words.n_docs
            base, low, high = np.zeros(n, np.int64), np.full(n, np.iinfo(np.int64).max), np.full(n, -1)
            labels: list[list[str]] = [[] for _ in range(n)]
            for name, at in zip(names, phrase_places(words, phrases), strict=True):
                d = words.doc[at]
                own = at - words.first[d]
                np.add.at(base, d, 1)
                np.minimum.at(low, d, own)
                np.maximum.at(high, d, own)
                for i in np.unique(d).tolist():
                    labels[i].append(name)
            found: dict[int, dict[tuple[int, int, int], float]] = {}
            at, place = lookup(words.hashes, index.known)
            hot = at[index.opens[place]]
            begin, end = windows(words)
            # a word lies in one or two windows: the last that begins at or before it, and the one before that
            last = np.searchsorted(begin, hot, "right") - 1
            near = np.unique(np.r_[last, last - 1])
            near = near[near >= 0]
            marks = phrase_places(words, index.phrases) if len(near) else []
            for a, b in zip(begin[near].tolist(), end[near].tolist(), strict=True):
                i, j = np.searchsorted(at, (a, b))
                ranks = np.unique(index.rank[place[i:j]])
                for t in index.match(ranks):
                    d = int(words.doc[a])
                    for m in index.marks[t]:
                        size = len(index.phrases[m])
                        lo, hi = np.searchsorted(marks[m], (a, b - size + 1))
                        for w in marks[m][lo:hi].tolist():
                            i, j = np.searchsorted(at, (max(a, w - len(index.ranks[t])), min(b, w + size + len(index.ranks[t]))))
                            shared = len(np.intersect1d(index.ranks[t], index.rank[place[i:j]]))
                            if shared >= index.need[t]:
                                w -= int(words.first[d])
                                key, own = (t, w, w + size), found.setdefault(d, {})
                                own[key] = max(shared / len(index.ranks[t]), own.get(key, 0.0))
            matches: list[list[dict]] = [[] for _ in range(n)]
            for d, own in found.items():
                matches[d] = [{"label": k, "first_word": a, "last_word": b - 1, "containment": c} for k, a, b, c in decided(own, index.labels)]
            none = base == 0
            columns = [pa.array(words.counts, pa.int64()), pa.array(base), pa.array(low, mask=none), pa.array(high, mask=none), pa.array([sorted(x) for x in labels], RESULT.field("base_labels").type), pa.array(matches, RESULT.field("matches").type)]
            yield pa.RecordBatch.from_arrays([*[part.column(c) for c in keep], *columns], [*keep, *RESULT.names])

    return docs.select(*dict.fromkeys([*keep, text])).mapInArrow(run, f"{fields}, n_words bigint, n_base bigint, first_word bigint, last_word bigint, base_labels array<string>, matches array<struct<label:string,first_word:bigint,last_word:bigint,containment:double>>")


def query(docs: DataFrame) -> DataFrame:
    """The digest columns; the score is the best containment, and 1 where a base phrase stands."""
    both = F.array_sort(F.array_distinct(F.concat("base_labels", F.transform("matches", lambda m: m["label"]))))
    best = F.coalesce(F.array_max(F.transform("matches", lambda m: m["containment"])), F.lit(0.0))
    return scan(docs).select(
        "doc_id", "n_words", "n_base", "first_word", "last_word", F.array_join(F.array_sort("base_labels"), ",").alias("base_labels"),
        F.array_join(both, ",").alias("labels"), F.when(F.col("n_base") > 0, 1.0).otherwise(best).alias("score"),
    )
