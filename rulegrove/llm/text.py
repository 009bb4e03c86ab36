"""Byte-level tokenising and hashing of Arrow text columns with NumPy.

A word is a maximal run of bytes of a byte class; every class used here is closed over
non-ASCII bytes, so working on UTF-8 bytes equals working on code points.  Word hashes are
64-bit and depend only on the bytes of the word, never on the batch that holds it.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: ASCII white space, the bytes 20 and 09 to 0D.
SPACES = (0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D)

NOT_SPACE = np.ones(256, bool)
NOT_SPACE[list(SPACES)] = False

#: Digits, lower-case letters and everything beyond ASCII (after lower-casing).
ALNUM = np.zeros(256, bool)
ALNUM[0x30:0x3A] = ALNUM[0x61:0x7B] = ALNUM[0x80:] = True

LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 0x20

_ODD = 0x9E3779B97F4A7C15
_INVERSE = pow(_ODD, -1, 1 << 64)
_STEP = np.uint64(0xD6E8FEB86659FD93)
_BYTE_CODES = np.random.Generator(np.random.PCG64(20240229)).integers(1, 1 << 63, 256, dtype=np.uint64)
#: Bytes hashed together; a longer word gets a span of its own.
SPAN = 1 << 16
_POWERS: dict[str, np.ndarray] = {}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS.get("up", ())) < n + 1:
        for name, base in (("up", _ODD), ("down", _INVERSE)):
            x = np.full(n + 1, base, np.uint64)
            x[0] = 1
            _POWERS[name] = np.multiply.accumulate(x)
    return _POWERS["up"], _POWERS["down"]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser: every input bit reaches every output bit."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def hash_runs(codes: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of the byte runs [starts, ends) of codes; runs ascend and don't overlap."""
    out = np.empty(len(starts), np.uint64)
    i = 0
    while i < len(starts):
        j = max(i + 1, int(np.searchsorted(ends, starts[i] + SPAN, "right")))
        a, b = int(starts[i]), int(ends[j - 1])
        up, down = _powers(max(b - a, SPAN))
        sums = np.zeros(b - a + 1, np.uint64)
        np.cumsum(_BYTE_CODES[codes[a:b]] * up[: b - a], out=sums[1:])
        s, e = starts[i:j] - a, ends[i:j] - a
        out[i:j] = (sums[e] - sums[s]) * down[s] + (e - s).astype(np.uint64)
        i = j
    return mix(out)


class Words:
    """Words of a slice of documents: byte bounds, document index and hash of each word."""

    def __init__(self, raw: np.ndarray, offsets: np.ndarray, word: np.ndarray, fold: bool):
        self.raw, self.offsets = raw, offsets
        self.codes = LOWER[raw] if fold else raw
        inside = word[self.codes]
        begin, end = inside.copy(), inside.copy()
        begin[1:] &= ~inside[:-1]
        end[:-1] &= ~inside[1:]
        full = np.flatnonzero(offsets[1:] > offsets[:-1])
        begin[offsets[full]] = inside[offsets[full]]
        end[offsets[full + 1] - 1] = inside[offsets[full + 1] - 1]
        self.starts, self.ends = np.flatnonzero(begin), np.flatnonzero(end) + 1
        self.n_docs = len(offsets) - 1
        #: first word of each document, and the number of all words at the end
        self.first = np.searchsorted(self.starts, offsets)
        self.counts = np.diff(self.first)
        self.doc = np.repeat(np.arange(self.n_docs), self.counts)
        self._hashes: np.ndarray | None = None

    def __len__(self) -> int:
        return len(self.starts)

    @property
    def hashes(self) -> np.ndarray:
        if self._hashes is None:
            self._hashes = hash_runs(self.codes, self.starts, self.ends)
        return self._hashes

    def bytes_of(self, i: int, j: int) -> bytes:
        """Normalised words i to j-1, joined by a space."""
        return b" ".join(self.codes[a:b].tobytes() for a, b in zip(self.starts[i:j], self.ends[i:j], strict=True))

    def grams(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        """(start word, hash) of every run of n words inside one document."""
        m = len(self) - n + 1
        if m <= 0:
            return np.empty(0, np.int64), np.empty(0, np.uint64)
        at = np.flatnonzero(self.doc[:m] == self.doc[n - 1 :])
        return at, chain([self.hashes[at + k] for k in range(n)])


def chain(parts: list[np.ndarray]) -> np.ndarray:
    """Hash of a sequence of hashes, position by position."""
    out = np.full(len(parts[0]), len(parts), np.uint64)
    for x in parts:
        out = out * _STEP + x
    return mix(out)


def filled(column: pa.Array) -> pa.Array:
    return pc.fill_null(column.cast(pa.string()), "")


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets from 0) of a string array without nulls."""
    if not len(column):
        return np.empty(0, np.uint8), np.zeros(1, np.int64)
    offsets = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = column.buffers()[2]
    raw = np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]] if data is not None else np.empty(0, np.uint8)
    return raw, offsets - offsets[0]


def cuts(offsets: np.ndarray, limit: int) -> list[int]:
    """Row bounds of slices of at most limit bytes; a longer row is a slice by itself."""
    out, n = [0], len(offsets) - 1
    while out[-1] < n:
        i = out[-1]
        out.append(max(i + 1, int(np.searchsorted(offsets, offsets[i] + limit, "right")) - 1))
    return out


def slices(batches: Iterator[pa.RecordBatch], limit: int = 1 << 20, text: str = "text") -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Rows of the batches in slices of about limit bytes of text, with their bytes and offsets; null is empty."""
    for batch in batches:
        column = filled(batch.column(text))
        raw, offsets = buffers(column)
        bounds = cuts(offsets, limit)
        for i, j in zip(bounds, bounds[1:], strict=False):
            yield batch.slice(i, j - i), raw[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]


def crc32_mod(column: str, n: int):
    """The fold of a row: crc32 of the column as text, modulo n; null counts as the empty text."""
    from pyspark.sql import functions as F

    return F.pmod(F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")), F.lit(n))


def plan_bytes(df) -> int:
    """Catalyst's estimate of the input's size: file sizes for a scan, so no pass over the data is needed."""
    size = int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    return size if size < 1 << 58 else 1 << 34
