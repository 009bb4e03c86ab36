"""Benchmark decontamination with a broadcast hash set of normalised test n-grams.

Test items are lower-cased, split into alphanumeric words and cut into windows of ``n`` words
(a shorter item is one window).  The windows' hashes are broadcast; training texts are scanned
window by window, every hash hit is verified against the words themselves, and hit words are
counted.  A training document is contaminated if its hit words make up the given share.

The broadcast is bounded.  A block of windows is a handful of flat arrays: the normalised text,
four bytes a word, and a hash and a place (12 bytes) a window; that is at most nine bytes a byte of
test text.  Long items are cut into pieces that share n - 1 words, so that no window is lost;
distinct pieces are dealt by their hash into blocks of about ``block_bytes``, and the documents
pass through one scan per block with their hits carried along, so no executor ever holds more
than one block.

Edge cases: null or empty text has no words, so no hits, and is never contaminated; a null or
wordless item has no windows; items with equal text all count as occurring; items without an id
count as one item, which stands last as null in ``items`` and is left out of the digest; repeated document rows get equal results; extra columns are
carried by ``decontaminated`` and ignored by ``scan``; empty tables give empty results.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .exchange import lineage_cut
from .text import ALNUM, Words, buffers, filled, slices

WINDOW = 13
#: Bytes of benchmark text whose windows are broadcast at once; bytes of a piece of a long item.
BLOCK_BYTES, PIECE_BYTES = 8 << 20, 1 << 20


class WindowSet:
    """Windows of test items in flat arrays: normalised text, bounds of words, and, for each window length, sorted hashes with the places of the windows."""

    def __init__(self, items: list[tuple[object, str | None, bool]], n: int = WINDOW):
        """items: (id, text, whether the text is a piece of a longer item); a whole item of fewer than n words is one window."""
        self.ids = [None if k is None else str(k) for k, _, _ in items]
        words = Words(*buffers(pa.array([t or "" for _, t, _ in items], pa.string())), ALNUM, True)
        # words joined by one space each, so that a window is one run of bytes
        size = words.ends - words.starts
        self.begin = np.r_[0, np.cumsum(size + 1)].astype(np.uint32)
        self.text = np.full(int(self.begin[-1]), 0x20, np.uint8)
        self.text[np.arange(int(size.sum())) + np.repeat(np.arange(len(words)), size)] = words.codes[np.arange(int(size.sum())) + np.repeat(words.starts - (np.cumsum(size) - size), size)]
        #: first word of each item, and the number of all words at the end
        self.first = words.first.astype(np.uint32)
        length = np.where(np.array([piece for _, _, piece in items], bool), n, np.minimum(words.counts, n))
        self.tables: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
        for k in sorted({int(x) for x in length[words.counts > 0]}):
            at, hashes = words.grams(k)
            own = length[words.doc[at]] == k
            at, hashes = at[own], hashes[own]
            order = np.argsort(hashes, kind="stable")
            top = np.zeros(1 << 16, bool)
            top[hashes >> np.uint64(48)] = True
            self.tables[k] = (hashes[order], at[order].astype(np.uint32), top)

    @property
    def nbytes(self) -> int:
        return self.begin.nbytes + self.text.nbytes + self.first.nbytes + sum(x.nbytes for t in self.tables.values() for x in t)

    def bytes_of(self, i: int, j: int) -> bytes:
        """Words i to j-1, joined by a space."""
        return self.text[self.begin[i] : int(self.begin[j]) - 1].tobytes()

    def hits(self, words: Words) -> tuple[np.ndarray, dict[int, set[int]]]:
        """Which words of the slice are inside an occurring window, and the items (places in ids) found in each document."""
        edge = np.zeros(len(words) + 1, np.int64)
        items: dict[int, set[int]] = {}
        for size, (hashes, places, top) in self.tables.items():
            at, got = words.grams(size)
            maybe = np.flatnonzero(top[got >> np.uint64(48)])
            lo = np.searchsorted(hashes, got[maybe])
            equal = hashes[np.minimum(lo, len(hashes) - 1)] == got[maybe]
            maybe, lo = maybe[equal], lo[equal]
            hi = np.searchsorted(hashes, got[maybe], "right")
            for i, a, b in zip(at[maybe].tolist(), lo.tolist(), hi.tolist(), strict=True):
                key = words.bytes_of(i, i + size)
                held = [w for w in places[a:b].tolist() if self.bytes_of(w, w + size) == key]
                if held:
                    edge[i] += 1
                    edge[i + size] -= 1
                    items.setdefault(int(words.doc[i]), set()).update((np.searchsorted(self.first, held, "right") - 1).tolist())
        return np.cumsum(edge[:-1]) > 0, items


def item_pieces(bench: DataFrame, n: int = WINDOW, item: str = "item_id", text: str = "text", piece_bytes: int = PIECE_BYTES) -> DataFrame:
    """(id, text, piece): distinct items; an item of more than piece_bytes in pieces that overlap by n - 1 words, so that every window lies in one."""
    rows = bench.select(F.col(item).cast("string").alias("id"), F.col(text).cast("string").alias("text"), F.lit(False).alias("piece"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                row = batch.slice(i, 1)
                raw, offsets = buffers(filled(row.column("text")))
                words = Words(raw, offsets, ALNUM, True)
                if len(raw) <= piece_bytes or len(words) <= n:
                    yield row
                    continue
                a = 0
                while a < len(words):
                    b = max(a + n, int(np.searchsorted(words.ends, words.starts[a] + piece_bytes, "right")))
                    b = min(b, len(words))
                    part = raw[words.starts[a] : words.ends[b - 1]].tobytes().decode()
                    yield pa.RecordBatch.from_arrays([row.column("id"), pa.array([part], pa.string()), pa.array([True])], ["id", "text", "piece"])
                    if b == len(words):
                        break
                    a = b - n + 1

    return rows.where(F.octet_length("text") <= piece_bytes).unionByName(rows.where(F.octet_length("text") > piece_bytes).mapInArrow(run, "id string, text string, piece boolean")).distinct()


def blocks(bench: DataFrame, n: int = WINDOW, block_bytes: int = BLOCK_BYTES, piece_bytes: int = PIECE_BYTES) -> Iterator[list[tuple[object, str | None, bool]]]:
    """Pieces of test items in blocks of about block_bytes of text; one block unless the test set is larger."""
    pieces = item_pieces(bench, n, piece_bytes=min(piece_bytes, block_bytes))
    size = pieces.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    parts = -(-size // block_bytes) or 1
    for k in range(parts):
        part = pieces if parts == 1 else pieces.where(F.pmod(F.xxhash64("id", "text"), F.lit(parts)) == k)
        yield [tuple(r) for r in part.select("id", "text", "piece").collect()]


def scan(docs: DataFrame, bench: DataFrame, n: int = WINDOW, block_bytes: int = BLOCK_BYTES, text: str = "text") -> DataFrame:
    """The rows of docs with ``n_words``, ``hit_runs`` (arrays of [first, last] hit word) and ``items`` (distinct ids as strings, sorted) added.

    Columns of docs with these names are replaced.  No shuffle; one Arrow pass per block of the benchmark."""
    spark = docs.sparkSession
    added = ("n_words", "hit_runs", "items")
    out = docs.drop(*added).withColumns({"n_words": F.lit(0).cast("long"), "hit_runs": F.array().cast("array<array<bigint>>"), "items": F.array().cast("array<string>")})
    for k, block in enumerate(blocks(bench, n, block_bytes)):
        windows = spark.sparkContext.broadcast(WindowSet(block, n))

        def run(batches: Iterator[pa.RecordBatch], windows=windows) -> Iterator[pa.RecordBatch]:
            known = windows.value
            for part, raw, offsets in slices(batches, text=text):
                words = Words(raw, offsets, ALNUM, True)
                hit, found = known.hits(words)
                runs, names = part.column("hit_runs").to_pylist(), part.column("items").to_pylist()
                for d in np.unique(words.doc[hit]).tolist():
                    at = np.flatnonzero(hit[words.first[d] : words.first[d + 1]])
                    breaks = np.flatnonzero(np.diff(at) > 1)
                    fresh = np.stack([at[np.r_[0, breaks + 1]], at[np.r_[breaks, len(at) - 1]]], 1).tolist()
                    runs[d] = merged([*runs[d], *fresh])
                for d, who in found.items():
                    names[d] = sorted({*names[d], *(known.ids[i] for i in who)}, key=lambda x: (x is None, x))
                new = {"n_words": pa.array(words.counts, pa.int64()), "hit_runs": pa.array(runs, pa.list_(pa.list_(pa.int64()))), "items": pa.array(names, pa.list_(pa.string()))}
                yield pa.RecordBatch.from_arrays([new.get(c, part.column(i)) for i, c in enumerate(part.schema.names)], part.schema.names)

        if k:
            lineage_cut(spark)
            out = out.checkpoint()  # the scan of each block stands alone: one block in memory
        out = out.mapInArrow(run, out.schema)
    return out


def merged(runs: list[list[int]]) -> list[list[int]]:
    """Runs joined where they overlap or touch, ascending."""
    out: list[list[int]] = []
    for a, b in sorted(map(list, runs)):
        if out and a <= out[-1][1] + 1:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return out


def n_hit() -> Column:
    return F.aggregate("hit_runs", F.lit(0).cast("long"), lambda s, r: s + r[1] - r[0] + 1)


def contaminated(share_percent: int = 5) -> Column:
    """At least share_percent of the words are hit."""
    return (n_hit() > 0) & (100 * n_hit() >= share_percent * F.col("n_words"))


def decontaminated(docs: DataFrame, bench: DataFrame, share_percent: int = 5, **options) -> DataFrame:
    """The documents that are not contaminated, with the columns of docs."""
    return scan(docs, bench, **options).where(~contaminated(share_percent)).select(*docs.columns)


def cleaned(docs: DataFrame, bench: DataFrame, text: str = "text", **options) -> DataFrame:
    """The documents with hit words cut out of the text, span by span; contaminated parts go, the rest stays byte for byte."""
    marked = scan(docs, bench, text=text, **options)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column, out = filled(batch.column(text)), []
            for t, runs in zip(column.to_pylist(), batch.column("hit_runs").to_pylist(), strict=True):
                if runs:
                    raw = t.encode()
                    words = Words(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]), ALNUM, True)
                    at, kept = 0, []
                    for a, b in runs:
                        kept.append(raw[at : words.starts[a]])
                        at = words.ends[b]
                    t = b"".join([*kept, raw[at:]]).decode()
                out.append(t)
            i = batch.schema.get_field_index(text)
            same = pc.if_else(batch.column(text).is_valid(), pa.array(out, pa.string()), pa.scalar(None, pa.string()))
            yield batch.set_column(i, batch.schema.field(i), same.cast(batch.schema.field(i).type))

    return marked.mapInArrow(run, marked.schema).select(*docs.columns)


def query(docs: DataFrame, bench: DataFrame) -> DataFrame:
    """The digest columns, derived from the operator's hit runs and items."""
    return scan(docs.select("doc_id", "text"), bench).select(
        "doc_id", "n_words", n_hit().alias("n_hit"), F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), contaminated().alias("contaminated"),
    )


def digest(ids: list[str]) -> str:
    return hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest()
