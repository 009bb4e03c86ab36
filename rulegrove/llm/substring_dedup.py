"""Substring deduplication by sliding sentence spans.

Texts are cut into sentences, at their punctuation and at line breaks.  A run-on of more than
``LONG_SENTENCE`` words without either is no sentence in this sense: it is cut behind words chosen by
their own hash, so that equal passages in it are cut alike whatever surrounds them.  Every run of several
consecutive sentences (at least ``RUN``, and as many as it takes to hold ``MIN_WORDS`` words) is
hashed and looked up among the runs of all documents.  The first occurrence of a run (smallest
doc_id, then place) stays; sentences covered by any other occurrence are removed.

Edge cases: null or empty text has no sentences and stays as it is; rows with one doc_id are one
document, so exactly repeated rows keep their text; a null doc_id comes after all others; runs
may overlap themselves, then the leftmost stays; extra columns are kept by ``deduplicated`` and
ignored by ``scan``; an empty table gives an empty result; texts are read whole.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .exchange import Blocks
from .text import NOT_SPACE, Words, chain, mix, slices

#: Sentences of a run and least number of its words.
RUN, MIN_WORDS = 3, 30
#: A sentence of more words is cut behind words whose hash is 0 modulo CUT_EVERY.
LONG_SENTENCE, CUT_EVERY = 32, 4
_LAST = np.iinfo(np.int64).max
_STEP = np.uint64(0xD6E8FEB86659FD93)
_STEP_BACK = np.uint64(pow(0xD6E8FEB86659FD93, -1, 1 << 64))
_ENDS = np.zeros(256, bool)
_ENDS[list(b".!?")] = True
_CLOSERS = np.zeros(256, bool)
_CLOSERS[list(b"\"')]")] = True


def sentence_starts(words: Words) -> np.ndarray:
    """Words of the slice that begin a sentence or a part of a long one."""
    n = len(words)
    last = words.raw[words.ends - 1]
    before = words.raw[np.maximum(words.ends - 2, words.starts)]
    stop = _ENDS[last] | (_CLOSERS[last] & _ENDS[before])
    newline = np.flatnonzero(words.raw == 0x0A)
    line = np.searchsorted(newline, words.starts)
    begin = np.r_[True, stop[:-1] | (np.diff(line) != 0) | (np.diff(words.doc) != 0)] if n else np.empty(0, bool)
    first = np.flatnonzero(begin)
    size = np.diff(np.r_[first, n])
    long = np.repeat(size > LONG_SENTENCE, size)
    cut = np.r_[False, (words.hashes[:-1] % np.uint64(CUT_EVERY) == 0)] if n else begin
    return np.flatnonzero(begin | (long & cut))


def runs(words: Words, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(first sentence, end sentence, hash) of every run inside one document."""
    n, s = len(words), len(starts)
    if not s:
        return np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0, np.uint64)
    bounds = np.r_[starts, n]
    begin = np.arange(s)
    end = np.maximum(begin + RUN, np.searchsorted(bounds, bounds[:-1] + MIN_WORDS))
    doc_end = np.searchsorted(starts, words.first[words.doc[starts] + 1])
    ok = end <= doc_end
    begin, end = begin[ok], end[ok]
    # hashes of word ranges from prefix sums: sum of mixed word hashes times powers, shifted back
    up, down = np.full(n + 1, _STEP), np.full(n + 1, _STEP_BACK)
    up[0] = down[0] = 1
    up, down = np.multiply.accumulate(up), np.multiply.accumulate(down)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum(words.hashes * up[:n], out=sums[1:])
    a, b = bounds[begin], bounds[end]
    return begin, end, mix(chain([(sums[b] - sums[a]) * down[a], (b - a).astype(np.uint64)]))


class Sentences:
    """Sentences and runs of the rows of a table: numbered by document."""

    def __init__(self, table: pa.Table):
        self.parts = []
        keys, docs, places = [], [], []
        for part, raw, offsets in slices(table.to_batches()):
            words = Words(raw, offsets, NOT_SPACE, True)
            starts = sentence_starts(words)
            begin, end, hashes = runs(words, starts)
            ids = part.column("doc_id").fill_null(_LAST).to_numpy(zero_copy_only=False)
            first = np.searchsorted(starts, words.first)
            self.parts.append((part, words, starts, first, begin, end))
            keys.append(hashes)
            d = words.doc[starts[begin]]
            docs.append(ids[d])
            places.append(begin - first[d])
        self.keys = np.concatenate(keys) if keys else np.empty(0, np.uint64)
        self.docs = np.concatenate(docs) if docs else np.empty(0, np.int64)
        self.places = np.concatenate(places) if places else np.empty(0, np.int64)

    def firsts(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(distinct keys, index of each one's first occurrence, distinct key of each run)."""
        order = np.lexsort((self.places, self.docs, self.keys))
        keys = self.keys[order]
        fresh = np.r_[True, keys[1:] != keys[:-1]] if len(keys) else np.empty(0, bool)
        owner = np.empty(len(order), np.int64)
        owner[order] = np.cumsum(fresh) - 1
        return keys[fresh], order[fresh], owner


SCAN = "doc_id bigint, n_sentences bigint, n_words bigint, removed array<struct<start:bigint,end:bigint,sentences:bigint,words:bigint>>, repeats_of array<bigint>, text string"


def scan(docs: DataFrame, text: str = "text", doc: str = "doc_id") -> DataFrame:
    """Per document: sentences, words, the removed spans (bytes of the UTF-8 text), the documents that keep what was removed, and the remaining text."""
    blocks = Blocks.of(docs, {"doc_id": F.col(doc).cast("long"), "text": F.col(text)})

    def keys_of(table: pa.Table):
        found = Sentences(table)
        keys, first, _ = found.firsts()
        return keys, [found.docs[first], found.places[first]]

    def reduce(first, owner, facts):
        ids, places = facts[0].astype(np.int64), facts[1].astype(np.int64)
        least = np.minimum.reduceat(ids, first)[owner]
        here = np.where(ids == least, places, _LAST)
        wins = here == np.minimum.reduceat(here, first)[owner]
        return [np.where(wins, 0, least), wins.astype(np.uint8)]

    def score(table: pa.Table, answers: list[np.ndarray]) -> pa.Table:
        found = Sentences(table)
        keys, first, owner = found.firsts()
        if len(keys) != len(answers[1]):
            raise RuntimeError("answers for another content of this block")
        own, wins = answers[0], answers[1].astype(bool)
        # an occurrence is the first of all if its key's block wins and it equals the block's first
        same = (found.docs == found.docs[first][owner]) & (found.places == found.places[first][owner])
        later = ~(wins[owner] & same)
        keeper = np.where(wins[owner], found.docs[first][owner], own.astype(np.int64)[owner])
        out: dict[str, list] = {k: [] for k in ("doc_id", "n_sentences", "n_words", "removed", "repeats_of", "text")}
        at = 0
        for part, words, starts, first_of, begin, end in found.parts:
            gone, from_ = later[at : at + len(begin)], keeper[at : at + len(begin)]
            at += len(begin)
            edge = np.zeros(len(starts) + 1, np.int64)
            np.add.at(edge, begin[gone], 1)
            np.add.at(edge, end[gone], -1)
            covered = np.cumsum(edge[:-1]) > 0
            bounds = np.r_[starts, len(words)]
            texts = part.column("text").to_pylist()
            who = words.doc[starts[begin]] if len(begin) else begin
            cuts = np.searchsorted(who, np.arange(words.n_docs + 1))
            for d in range(words.n_docs):
                a, b = first_of[d], first_of[d + 1]
                spans, kept, pos = [], [], int(words.offsets[d])
                if covered[a:b].any():
                    flips = np.diff(np.r_[0, covered[a:b].astype(np.int8), 0])
                    for i, j in zip(np.flatnonzero(flips == 1) + a, np.flatnonzero(flips == -1) + a, strict=True):
                        p = int(words.starts[bounds[i]])
                        q = int(words.starts[bounds[j]]) if j < b else int(words.offsets[d + 1])
                        spans.append({"start": p - int(words.offsets[d]), "end": q - int(words.offsets[d]), "sentences": int(j - i), "words": int(bounds[j] - bounds[i])})
                        kept.append(words.raw[pos:p].tobytes())
                        pos = q
                    texts[d] = b"".join([*kept, words.raw[pos : int(words.offsets[d + 1])].tobytes()]).decode()
                out["n_sentences"].append(int(b - a))
                out["removed"].append(spans)
                mine = slice(cuts[d], cuts[d + 1])
                out["repeats_of"].append(np.unique(from_[mine][gone[mine]]).tolist())
            out["doc_id"] += part.column("doc_id").to_pylist()
            out["n_words"] += words.counts.tolist()
            out["text"] += texts
        span = pa.struct([(k, pa.int64()) for k in ("start", "end", "sentences", "words")])
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.list_(span), pa.list_(pa.int64()), pa.string())
        return pa.table([pa.array(out[k], kind) for k, kind in zip(out, kinds, strict=True)], names=list(out))

    return blocks.meet(blocks.ask(keys_of, reduce), score, SCAN, 2)


def deduplicated(docs: DataFrame) -> DataFrame:
    """docs with the repeated spans cut out of ``text``; rows and other columns stay as they are.  One doc_id names one text."""
    spans = scan(docs).where("size(removed) > 0").groupBy(F.col("doc_id").alias("_id")).agg(F.max_by("removed", F.size("removed")).alias("_spans"))
    raw = F.encode("text", "utf-8")
    piece = lambda a, n: F.substring(raw, (a + 1).cast("int"), n.cast("int"))
    start = F.struct(F.lit(0).cast("long").alias("at"), F.lit(b"").alias("out"))
    step = lambda s, x: F.struct(x["end"].alias("at"), F.concat(s["out"], piece(s["at"], x["start"] - s["at"])).alias("out"))
    cut = F.aggregate("_spans", start, step, lambda s: F.decode(F.concat(s["out"], piece(s["at"], F.length(raw))), "utf-8"))
    out = docs.join(spans, docs["doc_id"] == spans["_id"], "left")
    return out.withColumn("text", F.when(F.col("_spans").isNull(), F.col("text")).otherwise(cut)).select(*docs.columns)


def query(docs: DataFrame) -> DataFrame:
    """Per document: what was removed and the digest of what stays."""
    words = F.aggregate("removed", F.lit(0).cast("long"), lambda s, x: s + x["words"])
    sentences = F.aggregate("removed", F.lit(0).cast("long"), lambda s, x: s + x["sentences"])
    return scan(docs).select("doc_id", "n_sentences", "n_words", sentences.alias("n_removed"), words.alias("words_removed"), F.size("removed").cast("long").alias("n_spans"), (F.size("removed") > 0).alias("has_repeats"), "repeats_of", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))
