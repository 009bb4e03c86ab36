"""Byte-level BPE encoding and decoding by overlapping chunks.

A text is cut into overlapping chunks; each chunk is pre-tokenised by itself and
neighbours are stitched at the first boundary inside their overlap that both of them found:
from a shared boundary on, a pattern without look-behind finds the same pre-tokens in either
chunk, so the stitched sequence equals that of the whole text.  If an overlap holds no shared
boundary, the left chunk's matching simply goes on until it meets one of the right chunk's.
The pieces are encoded one by one by merging the pair of lowest rank, with the library's compiled
merge of a whole piece or with the loop here (``native=False``); decoding concatenates the tokens'
raw bytes.

On the cluster the chunks of a long text are rows of their own, dealt over all tasks, encoded
there, and stitched per text; equal long texts are encoded once.  An encoded chunk is its ids, with
the boundaries of its two overlaps.  A text with an overlap that shows no shared boundary is read
on in one task; a text of one chunk needs no stitching and stays where it is.

Edge cases: null or empty text has no tokens and the digest of nothing; texts of any length are
encoded whole, with ids hashed as they come; repeated rows, empty tables and extra columns are
fine: each row stands alone.  Surrogates cannot occur, Spark's strings are valid UTF-8.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator
from functools import lru_cache
from heapq import heapify, heappop, heappush
from itertools import pairwise

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .exchange import lineage_cut
from .text import filled

#: Code points of a chunk and of the overlap with the next one.
CHUNK, OVERLAP = 1 << 14, 256
#: What a pattern may look at behind the end of a pre-token, beside white space.
AHEAD = 16
#: Pieces whose encoding is remembered by a worker, in each of two generations.
REMEMBERED = 120_000
#: The longest piece that is remembered; bytes of a piece up to which its pairs are looked through.
LONGEST, SHORT = 64, 48


def boundaries(find, text: str, start: int, stop: int) -> list[int]:
    """Starts of the pre-tokens that begin in [start, stop), and the end of the last one."""
    out, at = [], start
    for m in find(text, start):
        at = m.start()
        if at >= stop:
            break
        out.append(at)
        at = m.end()
    out.append(at)
    return out


def pieces(find, text: str, chunk: int = CHUNK, overlap: int = OVERLAP) -> Iterator[list[str]]:
    """Pre-tokens of the text, in order, a list for each chunk.

    ``find(text, start)`` iterates over matches from start on; matches cover the text without gaps."""
    n = len(text)
    starts = range(0, max(n, 1), chunk)
    marks = (boundaries(find, text, a, min(n, a + chunk + overlap)) for a in starts)
    at, left = 0, None
    for k, own in enumerate(marks):
        if left is not None:
            # where the left chunk's boundaries and this one's first agree
            both = set(own)
            meet = next((b for b in left if b >= starts[k] and b in both), None)
            while meet is None:  # no shared boundary in the overlap: the left matching goes on
                more = boundaries(find, text, left[-1], min(n, left[-1] + overlap)) if left[-1] < n else [n]
                meet = next((b for b in more if b in both), None)
                if meet is None and more[-1] >= own[-1]:
                    meet, own = more[-1], [more[-1]]  # this chunk is passed whole
                left = left[:-1] + more
            keep = left[: left.index(meet) + 1]
            if len(keep) > 1:
                yield [text[a:b] for a, b in zip(keep, keep[1:], strict=False)]
            at = meet
        left = own[own.index(at) :] if at in own else [at]
    if left and left[-1] < n:
        left = left[:-1] + boundaries(find, text, left[-1], n)
    if left and len(left) > 1:
        yield [text[a:b] for a, b in zip(left, left[1:], strict=False)]


def merged(ranks: dict[bytes, int], piece: bytes) -> list[int]:
    """Ids of a piece: while a pair of neighbours is a token, the pair of lowest rank (the leftmost of equals) becomes one part."""
    if piece in ranks:
        return [ranks[piece]]
    n, rank, none = len(piece), ranks.get, len(ranks) + 256
    if n <= SHORT:  # few parts: the pairs are looked through
        ends = list(range(n + 1))
        pairs = [rank(piece[i : i + 2], none) for i in range(n - 1)]
        while pairs and (low := min(pairs)) < none:
            i = pairs.index(low)
            del ends[i + 1], pairs[i]
            if i < len(pairs):
                pairs[i] = rank(piece[ends[i] : ends[i + 2]], none)
            if i:
                pairs[i - 1] = rank(piece[ends[i - 1] : ends[i + 1]], none)
        return [ranks[piece[a:b]] for a, b in pairwise(ends)]
    end = list(range(1, n + 1))  # of the part that begins here; 0 where none does
    before = list(range(-1, n - 1))  # where the part before it begins
    heap = [(r, i) for i in range(n - 1) if (r := rank(piece[i : i + 2])) is not None]
    heapify(heap)
    while heap:
        r, i = heappop(heap)
        j = end[i]
        if not j or j >= n or rank(piece[i : end[j]]) != r:
            continue  # one of the two parts has grown since
        k = end[j]
        end[i], end[j] = k, 0
        if k < n:
            before[k] = i
            if (r := rank(piece[i : end[k]])) is not None:
                heappush(heap, (r, i))
        if (h := before[i]) >= 0 and (r := rank(piece[h:k])) is not None:
            heappush(heap, (r, h))
    out, i = [], 0
    while i < n:
        out.append(ranks[piece[i : end[i]]])
        i = end[i]
    return out


class Memory(dict):
    """What a worker knows of pieces: when a generation is full it becomes the old one, and what of it is asked for again moves on."""

    def __init__(self, make):
        self.make, self.old = make, {}

    def __missing__(self, piece: str):
        out = self.old.get(piece)
        if out is None:
            out = self.make(piece)
        if len(piece) <= LONGEST:
            if len(self) >= REMEMBERED:
                self.old = dict(self)
                self.clear()
            self[piece] = out
        return out


class Codec:
    """Encodes and decodes with the ranks of a vocabulary file and its pre-token pattern."""

    def __init__(self, path: str, pattern: str, native: bool = True):
        import regex
        import tiktoken

        with open(path, "rb") as lines:
            self.ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        self.bytes_of = {i: t for t, i in self.ranks.items()}
        self._pattern = regex.compile(pattern)
        # a pattern that takes any text as one piece: the library merges, and cuts nothing
        whole = tiktoken.Encoding("whole", pat_str=r"[\s\S]+", mergeable_ranks=self.ranks, special_tokens={})
        self.merge = whole.encode_ordinary if native else lambda piece: merged(self.ranks, piece.encode())
        self._known = Memory(self.piece)

    def find(self, text: str, start: int):
        return self._pattern.finditer(text, start)

    def piece(self, piece: str) -> tuple[str, int, bytes]:
        """(ids in decimal joined by a space, number of ids, bytes of the decoded ids) of one pre-token."""
        ids = self.merge(piece)
        return " ".join(map(str, ids)), len(ids), self.decode(ids)

    def known(self, piece: str) -> tuple[str, int, bytes]:
        return self._known[piece]

    def runs(self, text: str, chunk: int = CHUNK, overlap: int = OVERLAP) -> Iterator[list[tuple[str, int, bytes]]]:
        """Encoded pieces, a list for each chunk."""
        known = self._known
        if len(text) <= chunk:
            found = [self._pattern.findall(text)] if text else []
        else:
            found = pieces(self.find, text, chunk, overlap)
        for part in found:
            yield [known[p] for p in part]

    def encode(self, text: str, chunk: int = CHUNK, overlap: int = OVERLAP) -> list[int]:
        return [int(i) for run in self.runs(text, chunk, overlap) for ids, _, _ in run for i in ids.split(" ")]

    def decode(self, ids: list[int]) -> bytes:
        return b"".join([self.bytes_of[i] for i in ids])

    def trusted(self, text: str, last: bool) -> list[int]:
        """Starts of the pre-tokens of a chunk, and the end of the last one, as far as what follows the chunk cannot change them.

        A pre-token is certain if a sign other than white space and AHEAD more follow it in the chunk."""
        if last:
            return [0, *(m.end() for m in self._pattern.finditer(text))]
        stop = len(text[: max(0, len(text) - AHEAD)].rstrip()) - 1
        out = [0]
        for m in self._pattern.finditer(text):
            if m.end() > stop:
                break
            out.append(m.end())
        return out


class Digest:
    """Number of ids and the digests of the joined ids and of the decoded bytes, fed run by run."""

    def __init__(self, codec: Codec):
        self.codec, self.n, self.ids, self.raw = codec, 0, hashlib.sha256(), hashlib.sha256()

    def feed(self, ids: list[int]) -> None:
        if ids:
            self.ids.update((" " if self.n else "").encode() + " ".join(map(str, ids)).encode())
            self.raw.update(self.codec.decode(ids))
            self.n += len(ids)

    def encoded(self, run: list[tuple[str, int, bytes]]) -> None:
        if run:
            self.ids.update((" " if self.n else "").encode() + " ".join([r[0] for r in run]).encode())
            self.raw.update(b"".join([r[2] for r in run]))
            self.n += sum([r[1] for r in run])

    def done(self) -> tuple[int, str, str]:
        return self.n, self.ids.hexdigest(), self.raw.hexdigest()


@lru_cache(maxsize=2)
def codec(path: str, pattern: str) -> Codec:
    """One codec for each worker process and vocabulary."""
    return Codec(path, pattern)


def vocabulary(name: str = "byte_bpe_50k.tiktoken") -> tuple[str, str]:
    """(path, pattern) of an installed public vocabulary."""
    from rulegrove import _tokenizer_assets

    return _tokenizer_assets.path(name), _tokenizer_assets.PATTERN


def encoded(docs: DataFrame, path: str, pattern: str, text: str = "text", ids: str = "ids") -> DataFrame:
    """The rows of docs with an array column of token ids added (a column of that name is replaced)."""
    kept = docs.drop(ids)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = codec(path, pattern)
        for batch in batches:
            for i in range(0, batch.num_rows, 256):
                part = batch.slice(i, 256)
                out = pa.array([bpe.encode(t) for t in filled(part.column(text)).to_pylist()], pa.list_(pa.int32()))
                yield pa.RecordBatch.from_arrays([*part.columns, out], [*part.schema.names, ids])

    from pyspark.sql.types import ArrayType, IntegerType, StructType

    return kept.mapInArrow(run, StructType([*kept.schema.fields]).add(ids, ArrayType(IntegerType())))


def decoded(rows: DataFrame, path: str, pattern: str, ids: str = "ids", out: str = "decoded") -> DataFrame:
    """The rows with a binary column of the bytes that the ids stand for; null ids are no bytes."""
    kept = rows.drop(out)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = codec(path, pattern)
        for batch in batches:
            for i in range(0, batch.num_rows, 256):
                part = batch.slice(i, 256)
                raw = pa.array([bpe.decode(x or []) for x in part.column(ids).to_pylist()], pa.binary())
                yield pa.RecordBatch.from_arrays([*part.columns, raw], [*part.schema.names, out])

    from pyspark.sql.types import BinaryType, StructType

    return kept.mapInArrow(run, StructType([*kept.schema.fields]).add(out, BinaryType()))


DIGESTS = "n_tokens bigint, ids_sha256 string, decoded_sha256 string"
CHUNKS = "_key string, k int, n int, chunk string"
#: An encoded chunk: boundaries (from its start) in its two overlaps, the ids in front of each, and all ids.
ENCODED = "_key string, k int, marks array<int>, before array<int>, ids binary"


def cut_rows(batches: Iterator[pa.RecordBatch], chunk: int, overlap: int) -> Iterator[pa.RecordBatch]:
    """(_key, text) to rows (_key, number of the chunk, number of all, code points of the chunk and the overlap)."""
    for batch in batches:
        for key, t in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            t = t.as_py()
            n = -(-len(t) // chunk)
            for a in range(0, n, 64):
                ks = range(a, min(n, a + 64))
                yield pa.RecordBatch.from_arrays([pa.array([key] * len(ks)), pa.array(ks, pa.int32()), pa.array([n] * len(ks), pa.int32()), pa.array([t[k * chunk : (k + 1) * chunk + overlap] for k in ks])], ["_key", "k", "n", "chunk"])


def stitched(codec: Codec, marks: list[list[int]], before: list[list[int]], ids: list[np.ndarray], chunk: int) -> list[np.ndarray] | None:
    """Ids of a text, run by run, from its encoded chunks in order; None if two neighbours share no boundary.

    marks: boundaries in the overlaps, and the end, from each chunk's start; before: ids in front of each."""
    place = [{k * chunk + m: b for m, b in zip(own, count, strict=True)} for k, (own, count) in enumerate(zip(marks, before, strict=True))]
    out, at = [], 0
    for k, own in enumerate(place):
        if k + 1 == len(place):
            return [*out, ids[k][own[at] :]]
        meet = next((p for p in own if p >= (k + 1) * chunk and p in place[k + 1]), None)
        if meet is None:
            return None
        out.append(ids[k][own[at] : own[meet]])
        at = meet
    return out


def digests(docs: DataFrame, path: str, pattern: str, text: str = "text", keep: tuple[str, ...] = ("doc_id",), chunk: int = CHUNK, overlap: int = OVERLAP) -> DataFrame:
    """Per document: the kept columns, the number of ids and the digests of the ids and of the bytes decoded from them."""
    fields = "".join(f"`{c}` {docs.schema[c].dataType.simpleString()}, " for c in keep)
    names = [*keep, "n_tokens", "ids_sha256", "decoded_sha256"]

    def one(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = codec(path, pattern)
        for batch in batches:
            out = []
            for t in filled(batch.column(text)):
                digest = Digest(bpe)
                for run in bpe.runs(t.as_py(), max(chunk, 1)):
                    digest.encoded(run)
                out.append(digest.done())
            n, ids, raw = zip(*out, strict=True) if out else ((), (), ())
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in keep], pa.array(n, pa.int64()), pa.array(ids, pa.string()), pa.array(raw, pa.string())], names)

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = codec(path, pattern)
        for batch in batches:
            for i in range(0, batch.num_rows, 64):
                part = batch.slice(i, 64)
                marks, before, ids = [], [], []
                for k, n, t in zip(part.column("k").to_pylist(), part.column("n").to_pylist(), part.column("chunk").to_pylist(), strict=True):
                    own = bpe.trusted(t, k + 1 == n)
                    runs = [bpe.known(t[a:b]) for a, b in pairwise(own)]
                    count = np.r_[0, np.cumsum([r[1] for r in runs], dtype=np.int64)]
                    own = np.array(own)
                    near = (own <= overlap) | (own >= chunk)
                    marks.append(own[near].tolist())
                    before.append(count[near].tolist())
                    ids.append(np.fromstring(" ".join([r[0] for r in runs]), "<u4", sep=" ").tobytes())
                kind = pa.list_(pa.int32())
                yield pa.RecordBatch.from_arrays([part.column("_key"), part.column("k"), pa.array(marks, kind), pa.array(before, kind), pa.array(ids, pa.binary())], ["_key", "k", "marks", "before", "ids"])

    def stitch(table: pa.Table) -> pa.Table:
        bpe, rows = codec(path, pattern), table.sort_by("k")
        runs = stitched(bpe, rows.column("marks").to_pylist(), rows.column("before").to_pylist(), [np.frombuffer(x.as_py(), "<u4") for x in rows.column("ids")], chunk)
        if runs is None:
            return pa.table([[rows.column("_key")[0].as_py()], pa.array([None], pa.int64()), pa.array([None], pa.string()), pa.array([None], pa.string())], names=["_key", *names[len(keep) :]])
        digest = Digest(bpe)
        for run in runs:
            digest.feed(run.tolist())
        return pa.table([[rows.column("_key")[0].as_py()], *[[x] for x in digest.done()]], names=["_key", *names[len(keep) :]])

    docs = docs.select(*dict.fromkeys([*keep, text]))
    long = F.coalesce(F.length(text), F.lit(0)) > chunk
    short = docs.where(~long).mapInArrow(one, fields + DIGESTS)
    keyed = docs.where(long).withColumn("_key", F.sha2(F.col(text).cast("binary"), 256))
    chunks = keyed.select("_key", text).mapInArrow(lambda b: cut_rows(b, chunk, overlap), CHUNKS).dropDuplicates(["_key", "k"])
    done = chunks.mapInArrow(encode, ENCODED).groupBy("_key").applyInArrow(stitch, f"_key string, {DIGESTS}")
    lineage_cut(docs.sparkSession)
    done = done.checkpoint()  # a row of digests for each long text, used twice
    met = done.where("n_tokens IS NOT NULL")
    # no shared boundary somewhere: the text is read on from there, which takes it whole
    rest = keyed.join(done.where("n_tokens IS NULL").select("_key"), "_key", "left_semi").select(*docs.columns).mapInArrow(one, fields + DIGESTS)
    return short.unionByName(keyed.select("_key", *keep).join(met, "_key").select(*names)).unionByName(rest)


def query(docs: DataFrame) -> DataFrame:
    return digests(docs, *vocabulary())
