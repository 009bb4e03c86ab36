"""Global facts about the keys of a corpus, asked for block by block.

Documents are dealt into blocks by a hash of their content.  A block asks once for each of its
distinct keys (n-grams, shingles, sentence runs): sorted 64-bit hashes, packed, one row for each
block and key range.  A key range gathers the asks of all blocks, reduces equal keys, and
answers every block in the order asked, so an answer needs no keys.  The blocks' documents then
meet their answers.  A key that all documents hold is asked once a block, not once a document,
so no key range is hot; blocks and key ranges are sized in bytes and grow in number, not in
size.  The exchange of documents by block is planned once and reused by both sides.

Most long n-grams stand in one block only.  ``ask_shared`` first asks with the leading bits of each
key, at a quarter of its size, whether another block holds the same bits; only for those keys it
sends the facts and the other bits of the key, which meet the leading bits of the first question
where they already lie.  A chance agreement of two keys costs an ask, never a fact.
"""

from __future__ import annotations

import contextlib
import ctypes
import uuid
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .text import plan_bytes

#: Bytes of input (as stored) in a block; least number of blocks.
BLOCK_BYTES, MIN_BLOCKS = 2 << 20, 8
#: Blocks for each key range, and for each partition of documents.
BLOCKS_PER_RANGE, BLOCKS_PER_PART = 2, 8


def lineage_cut(spark: SparkSession) -> None:
    """Makes sure that checkpoint() has a folder: the cluster's, or one of our own where none is set."""
    if spark.sparkContext.getCheckpointDir() is None:
        where = spark.conf.get("spark.checkpoint.dir", "") or f"{spark.conf.get('spark.sql.warehouse.dir')}/_checkpoints/{uuid.uuid4().hex}"
        spark.sparkContext.setCheckpointDir(where)


def give_back() -> None:
    """Returns freed memory to the system: a worker lives through many groups and stages."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


@dataclass(frozen=True)
class Blocks:
    """Documents with a column ``_block``, dealt out by it."""

    rows: DataFrame
    n: int
    ranges: int

    @classmethod
    def of(cls, docs: DataFrame, columns: dict, block_bytes: int = BLOCK_BYTES) -> Blocks:
        """columns: name to Column, as the functions of a block will see them; the hash of all of them deals the rows out."""
        n = max(MIN_BLOCKS, -(-plan_bytes(docs) // block_bytes))
        rows = docs.select(*[c.alias(k) for k, c in columns.items()])
        rows = rows.withColumn("_block", F.pmod(F.xxhash64(*columns), F.lit(n)).cast("int")).repartition(max(2, n // BLOCKS_PER_PART), "_block")
        return cls(rows, n, max(4, n // BLOCKS_PER_RANGE))

    def ask(self, keys_of: Callable[[pa.Table], tuple[np.ndarray, list[np.ndarray]]], reduce: Callable[[np.ndarray, np.ndarray, list[np.ndarray]], list[np.ndarray]]) -> DataFrame:
        """Rows (_range, _block, answer).

        keys_of: sorted distinct keys of a block, with arrays of integer facts beside them.
        reduce(first, owner, facts): for the asks of a key range, sorted by key (first: where each
        distinct key begins; owner: the distinct key of each ask), the answers' arrays, one element for each ask."""
        return self._answer(self._asks(keys_of), reduce)

    def _asks(self, keys_of: Callable[[pa.Table], tuple[np.ndarray, list[np.ndarray]]]) -> DataFrame:
        """Rows (_range, _block, data): a block's sorted keys of a range, with the facts beside them."""
        ranges = self.ranges

        def asked(table: pa.Table) -> pa.Table:
            keys, facts = keys_of(table)
            cut = np.r_[np.searchsorted(keys, range_starts(ranges)), len(keys)]
            full = np.flatnonzero(np.diff(cut))
            block = table.column("_block")[0].as_py()
            give_back()
            data = [packed([keys[cut[r] : cut[r + 1]], *[x[cut[r] : cut[r + 1]] for x in facts]]) for r in full]
            return pa.table({"_range": pa.array(full, pa.int32()), "_block": pa.array(np.full(len(full), block), pa.int32()), "data": pa.array(data, pa.binary())})

        return self.rows.groupBy("_block").applyInArrow(asked, "_range int, _block int, data binary")

    def ask_shared(self, held: Callable[[pa.Table], np.ndarray], keys_of: Callable[[pa.Table], tuple[np.ndarray, list[np.ndarray]]], reduce: Callable[[np.ndarray, np.ndarray, list[np.ndarray]], list[np.ndarray]], bits: int) -> DataFrame:
        """As ask, for keys that other blocks may hold too; an answer begins with one flag for each key of the block, and the rest is for flagged keys.

        held: the keys of keys_of alone; bits: leading bits of a key that the first question sends."""
        ranges = self.ranges
        several = lambda first, owner, facts: [(np.diff(np.r_[first, len(owner)]) > 1).astype(np.int64)[owner]]
        # keys of one block with the same leading bits are sent apart, so that the rest of each finds its own
        leads = self._asks(lambda table: (leading(held(table), bits), []))
        flags = self._answer(leads, several)

        def asked(left: pa.Table, right: pa.Table) -> pa.Table:
            keys, facts = keys_of(left)
            known = [unpacked(x.as_py())[0] for x in right.sort_by("_range").column("answer")]
            flag = np.concatenate(known) if known else np.empty(0, np.int64)
            if len(flag) != len(keys):
                raise RuntimeError("answers for another content of this block")
            cut = np.r_[np.searchsorted(leading(keys, bits), range_starts(ranges)), len(keys)]
            full = np.flatnonzero(np.diff(cut))
            block = left.column("_block")[0].as_py() if left.num_rows else None
            give_back()
            data = []
            for r in full:
                own = slice(cut[r], cut[r + 1])
                sent = flag[own] == 1
                rest = keys[own][sent] & np.uint64((1 << (64 - bits)) - 1)
                data.append(packed([x[own][sent] for x in facts]) + cut_bits(rest, 64 - bits))
            return pa.table({
                "_range": pa.array(full, pa.int32()), "_block": pa.array([block] * len(full), pa.int32()),
                "flags": pa.array([packed([flag[cut[r] : cut[r + 1]]]) for r in full], pa.binary()), "data": pa.array(data, pa.binary()),
            })

        def answered(left: pa.Table, right: pa.Table) -> pa.Table:
            row_of, asks = {b: i for i, b in enumerate(left.column("_block").to_pylist())}, []
            if left.num_rows != right.num_rows:
                raise RuntimeError("answers for another content of this block")
            for block, flags, data in zip(*[right.column(c) for c in ("_block", "flags", "data")], strict=True):
                lead = unpacked(left.column("data")[row_of[block.as_py()]].as_py())[0][unpacked(flags.as_py())[0] == 1]
                *facts, rest = unpacked(data.as_py())
                asks.append([lead | rest, *facts])
            out = replies(asks, reduce)
            return pa.table({"_range": right.column("_range"), "_block": right.column("_block"), "answer": pa.array([f.as_py() + a for f, a in zip(right.column("flags"), out, strict=True)], pa.binary())})

        asks = self.rows.groupBy("_block").cogroup(flags.groupBy("_block")).applyInArrow(asked, "_range int, _block int, flags binary, data binary")
        return leads.groupBy("_range").cogroup(asks.groupBy("_range")).applyInArrow(answered, "_range int, _block int, answer binary")

    def _answer(self, asks: DataFrame, reduce: Callable[[np.ndarray, np.ndarray, list[np.ndarray]], list[np.ndarray]]) -> DataFrame:
        def answered(table: pa.Table) -> pa.Table:
            answers = replies([unpacked(x.as_py()) for x in table.column("data")], reduce)
            return pa.table({"_range": table.column("_range"), "_block": table.column("_block"), "answer": pa.array(answers, pa.binary())})

        return asks.groupBy("_range").applyInArrow(answered, "_range int, _block int, answer binary")

    def meet(self, answers: DataFrame, score: Callable[[pa.Table, list[np.ndarray]], pa.Table], schema: str, width: int) -> DataFrame:
        """score(documents of a block, the answers' width arrays in the order of the block's keys), for every block."""

        def both(left: pa.Table, right: pa.Table) -> pa.Table:
            parts = [unpacked(x.as_py()) for x in right.sort_by("_range").column("answer")]
            arrays = [np.concatenate([p[i] for p in parts]) if parts else np.empty(0, np.int64) for i in range(width)]
            del parts, right
            out = score(left, arrays)
            give_back()
            return out

        return self.rows.groupBy("_block").cogroup(answers.groupBy("_block")).applyInArrow(both, schema)


def replies(asks: list[list[np.ndarray]], reduce: Callable[[np.ndarray, np.ndarray, list[np.ndarray]], list[np.ndarray]]) -> list[bytes]:
    """The packed answer to each ask (keys and facts) of a key range."""
    ends = np.cumsum([len(x[0]) for x in asks])
    columns = [np.concatenate(c) for c in zip(*asks, strict=True)]
    asks.clear()
    order = np.argsort(columns[0])
    keys = columns[0][order]
    fresh = np.r_[True, keys[1:] != keys[:-1]] if len(keys) else np.empty(0, bool)
    first, owner = np.flatnonzero(fresh), np.cumsum(fresh) - 1
    out = []
    for x in reduce(first, owner, [c[order] for c in columns[1:]]):
        back = np.empty_like(x)
        back[order] = x
        out.append(back)
    answers = [packed([x[a:b] for x in out]) for a, b in zip(np.r_[0, ends[:-1]], ends, strict=True)]
    del columns, order, keys, owner, out
    give_back()
    return answers


def range_starts(n: int) -> np.ndarray:
    """The lowest key of each of n equal ranges of 64-bit keys."""
    return np.array([(i << 64) // n for i in range(n)], np.uint64)


def leading(keys: np.ndarray, bits: int) -> np.ndarray:
    """Keys with all but the leading bits cleared."""
    return keys >> np.uint64(64 - bits) << np.uint64(64 - bits)


def packed(arrays: list[np.ndarray]) -> bytes:
    """Integer arrays, each in the narrowest form: sorted keys as six-byte gaps if all gaps fit, other sorted keys and leading bits by their own low bits and a unary code of the rest, flags as bits, small numbers as one byte an element with the larger ones listed behind, or a whole type."""
    out = []
    for x in arrays:
        rising = x.dtype == np.uint64 and len(x) > 1 and (x[1:] >= x[:-1]).all()
        every = int(np.bitwise_or.reduce(x)) if rising else 0
        zeros = (every & -every).bit_length() - 1
        if rising and zeros < 8 and x[-1] > 1 << 56 and (gaps := np.diff(x)).max() < 1 << 48:
            raw = x[:1].astype("<u8").tobytes() + np.ascontiguousarray(gaps.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6]).tobytes()
            out.append(b"gaps" + len(x).to_bytes(8, "little") + len(raw).to_bytes(8, "little") + raw)
            continue
        if every > 1 << 32:
            raw = bytes([zeros]) + _near(x >> np.uint64(zeros))
            out.append(b"near" + len(x).to_bytes(8, "little") + len(raw).to_bytes(8, "little") + raw)
            continue
        low, high = (int(x.min()), int(x.max())) if len(x) else (0, 0)
        if len(x) and x.dtype != np.uint64 and low >= 0 and high <= 1:
            raw = np.packbits(x.astype(np.uint8), bitorder="little").tobytes()
            out.append(b"bits" + len(x).to_bytes(8, "little") + len(raw).to_bytes(8, "little") + raw)
            continue
        large = np.flatnonzero(x >= 255) if low >= 0 else x
        if low >= 0 and len(large) * 12 < len(x) and len(x) < 1 << 32:
            kind, raw = b"few ", np.minimum(x, 255).astype("<u1").tobytes() + large.astype("<u4").tobytes() + x[large].astype("<u8").tobytes()
        else:
            x = x.astype(next((k for k in ("<u1", "<u2", "<u4", "<u8") if low >= 0 and high <= np.iinfo(k).max), "<i8"))
            kind, raw = x.dtype.str.encode().ljust(4), x.tobytes()
        out.append(kind + len(x).to_bytes(8, "little") + len(raw).to_bytes(8, "little") + raw)
    return b"".join(out)


def cut_bits(x: np.ndarray, width: int) -> bytes:
    """Numbers of so many bits each, in any order, as packed() would write an array."""
    raw = bytes([width]) + _lows(x, width)
    return b"cut " + len(x).to_bytes(8, "little") + len(raw).to_bytes(8, "little") + raw


def _lows(x: np.ndarray, low: int) -> bytes:
    """The low bits of numbers: whole bytes, then what is left of them as bits."""
    whole, rest = divmod(low, 8)
    octets = x.astype("<u8").view(np.uint8).reshape(-1, 8)
    part = np.unpackbits(octets[:, whole : whole + 1], axis=1, bitorder="little")[:, :rest] if rest else np.empty(0, np.uint8)
    return np.ascontiguousarray(octets[:, :whole]).tobytes() + np.packbits(part, bitorder="little").tobytes()


def _lows_from(data: bytes, n: int, low: int, at: int) -> tuple[np.ndarray, int]:
    """(what _lows wrote at a place, where it ends)."""
    whole, rest = divmod(low, 8)
    octets = np.zeros((n, 8), np.uint8)
    octets[:, :whole] = np.frombuffer(data, np.uint8, n * whole, at).reshape(n, whole)
    at += n * whole
    size = -(-n * rest // 8)
    if rest:
        bits = np.zeros((n, 8), np.uint8)
        bits[:, :rest] = np.unpackbits(np.frombuffer(data, np.uint8, size, at), count=n * rest, bitorder="little").reshape(n, rest)
        octets[:, whole] = np.packbits(bits, axis=1, bitorder="little")[:, 0]
    return octets.reshape(-1).view("<u8"), at + size


def _near(x: np.ndarray) -> bytes:
    """Sorted numbers above the first one: the low bits, and the high ones as the places of ones in a bit string."""
    x, first = x - x[0], x[0]
    low = max(0, (int(x[-1]) // len(x)).bit_length() - 1)
    high = (x >> np.uint64(low)).astype(np.int64) + np.arange(len(x))
    ones = np.zeros(int(high[-1]) + 1, np.uint8)
    ones[high] = 1
    return int(first).to_bytes(8, "little") + bytes([low]) + _lows(x, low) + np.packbits(ones, bitorder="little").tobytes()


def _far(data: bytes, n: int, at: int, end: int) -> np.ndarray:
    """What _near wrote between at and end."""
    first, low = np.uint64(int.from_bytes(data[at : at + 8], "little")), data[at + 8]
    lows, at = _lows_from(data, n, low, at + 9)
    high = np.flatnonzero(np.unpackbits(np.frombuffer(data, np.uint8, end - at, at), bitorder="little"))[:n] - np.arange(n)
    return (lows | high.astype(np.uint64) << np.uint64(low)) + first


def unpacked(data: bytes) -> list[np.ndarray]:
    out, at = [], 0
    while at < len(data):
        kind, n, size = data[at : at + 4], int.from_bytes(data[at + 4 : at + 12], "little"), int.from_bytes(data[at + 12 : at + 20], "little")
        at += 20
        if kind == b"few ":
            m = (size - n) // 12
            x = np.frombuffer(data, "<u1", n, at).astype(np.int64)
            x[np.frombuffer(data, "<u4", m, at + n)] = np.frombuffer(data, "<u8", m, at + n + 4 * m)
        elif kind == b"bits":
            x = np.unpackbits(np.frombuffer(data, np.uint8, size, at), count=n, bitorder="little").astype(np.int64)
        elif kind == b"near":
            x = _far(data, n, at + 1, at + size) << np.uint64(data[at])
        elif kind == b"cut ":
            x = _lows_from(data, n, data[at], at + 1)[0]
        elif kind == b"gaps":
            gaps = np.zeros((n, 8), np.uint8)
            gaps[0] = np.frombuffer(data, np.uint8, 8, at)
            gaps[1:, :6] = np.frombuffer(data, np.uint8, 6 * (n - 1), at + 8).reshape(-1, 6)
            x = np.cumsum(gaps.reshape(-1).view("<u8"), dtype=np.uint64)
        else:
            x = np.frombuffer(data, np.dtype(kind.decode().strip()), n, at)
        out.append(x)
        at += size
    return out


def sorted_unique(x: np.ndarray) -> np.ndarray:
    """Distinct values in order, by sorting (np.unique hashes, which is slower here)."""
    x = np.sort(x)
    return x[np.r_[True, x[1:] != x[:-1]]] if len(x) else x
