"""LM scoring with an Elias-Fano n-gram trie.

Training counts n-grams of words over the whole corpus.  Probabilities are smoothed with a
Dirichlet prior on the next lower order: p(w | h) = (c(hw) + mu p(w | shorter h)) / (c(h) + mu),
down to the add-0.1 unigram; they sum to one at every order.  The model is a trie: level one
holds the word hashes, level k the successors of the nodes of level k-1.  Each level is a
monotone sequence (parent * words + word) and monotone pointers to each parent's range, both
Elias-Fano coded, beside probabilities and back-off weights quantised to 16 bits.  The levels
are one flat buffer, read through a memory map.  A lookup is a successor search for the word
relative to its context: the first value at or above parent * words + word within the range.

On the cluster every block of documents gets the trie of exactly the n-grams it can ask for,
with counts and totals of the whole corpus, so scores equal those of the undivided model and
no task ever holds the model of everything.

Edge cases: null or empty text is the end token alone; words never seen in training get the
unigram floor; with no training text at all the floor is uniform; repeated rows score alike;
extra columns are ignored; an empty table gives an empty result; texts are scored whole.
"""

from __future__ import annotations

import mmap
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .exchange import Blocks, give_back, packed, range_starts, sorted_unique, unpacked
from .text import NOT_SPACE, Words, chain, crc32_mod, slices

#: Added to every count of the unigram level.
ADDED = 0.1
#: Order of the model; prior weight of the lower order, from order 2 on (the last one repeats).
ORDER, PRIOR = 3, (40.0, 4.0)
#: Fixed hashes of the sentinels before and behind a text.
BEGIN, END = np.uint64(0x5B7A11CE0DDBA11), np.uint64(0xE4D0F7EC57A9ED1)
#: N-grams that ask the trie at a time: working memory, not results, depends on it.
ASKED = 1 << 18
#: Levels of quantisation.
LEVELS = 1 << 16


class EliasFano:
    """A non-decreasing sequence in about 2 + log2(universe / n) bits an element."""

    def __init__(self, values: np.ndarray, universe: int):
        self.n = n = len(values)
        self.low = max(0, (max(1, universe) // max(1, n)).bit_length() - 1)
        values = values.astype(np.uint64)
        high = (values >> np.uint64(self.low)).astype(np.int64)
        size = n + (int(high[-1]) if n else 0) + 1
        bits = np.zeros((size + 63) // 64 * 64, np.uint8)
        bits[high + np.arange(n)] = 1
        self.high = np.packbits(bits, bitorder="little").view("<u8")
        self.lows = self._pack(values & np.uint64((1 << self.low) - 1))
        self._index()

    def _pack(self, values: np.ndarray) -> np.ndarray:
        out = np.zeros(self.n * self.low // 64 + 2, np.uint64)
        if self.low:
            at = np.arange(self.n, dtype=np.uint64) * np.uint64(self.low)
            word, shift = (at >> np.uint64(6)).astype(np.int64), at & np.uint64(63)
            np.bitwise_or.at(out, word, values << shift)
            over = np.flatnonzero(shift.astype(np.int64) + self.low > 64)
            np.bitwise_or.at(out, word[over] + 1, values[over] >> (np.uint64(64) - shift[over]))
        return out

    def _index(self) -> None:
        """Ones before each word of the high bits."""
        ones = np.bitwise_count(self.high).astype(np.int64)
        self.before = np.r_[0, np.cumsum(ones)].astype("<u4")

    def lows_at(self, i: np.ndarray) -> np.ndarray:
        if not self.low:
            return np.zeros(len(i), np.uint64)
        at = i.astype(np.uint64) * np.uint64(self.low)
        word, shift = (at >> np.uint64(6)).astype(np.int64), at & np.uint64(63)
        out = self.lows[word] >> shift
        out |= np.where(shift > 0, self.lows[word + 1] << ((np.uint64(64) - shift) & np.uint64(63)), np.uint64(0))
        return out & np.uint64((1 << self.low) - 1)

    def _select(self, before: np.ndarray, words: np.ndarray, k: np.ndarray) -> np.ndarray:
        """Place of the k-th set bit (from 0) of words, whose set bits before each word are given."""
        w = np.searchsorted(before, k, "right") - 1
        rest, bits, at = (k - before[w]).astype(np.int64), words[w], np.zeros(len(k), np.int64)
        for half in (32, 16, 8, 4, 2, 1):
            count = np.bitwise_count(bits & np.uint64((1 << half) - 1)).astype(np.int64)
            up = rest >= count
            rest -= np.where(up, count, 0)
            bits = np.where(up, bits >> np.uint64(half), bits)
            at += np.where(up, half, 0)
        return w * 64 + at

    def access(self, i: np.ndarray) -> np.ndarray:
        if len(i) * 16 > self.n:  # a large batch decodes the places of all elements once
            place = np.flatnonzero(np.unpackbits(self.high.view(np.uint8), bitorder="little"))[i]
        else:
            place = self._select(self.before, self.high, i)
        return ((place - i).astype(np.uint64) << np.uint64(self.low)) | self.lows_at(i)

    def bucket(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """First and end index of the elements whose high part is h."""
        if len(h) * 16 > self.n:  # a large batch decodes the directory of buckets once
            zeros = np.flatnonzero(np.unpackbits(self.high.view(np.uint8), bitorder="little") == 0)
            starts = np.minimum(np.r_[0, zeros - np.arange(len(zeros))], self.n)
            return starts[np.minimum(h, len(zeros))], starts[np.minimum(h + 1, len(zeros))]
        zeros = (np.arange(len(self.high) + 1, dtype=np.int64) * 64 - self.before).astype(np.int64)
        top = zeros[-1]
        start = lambda x: np.where(x <= 0, 0, np.where(x > top, self.n, self._select(zeros, ~self.high, np.clip(x - 1, 0, max(0, top - 1))) - x + 1))
        return np.minimum(start(h), self.n), np.minimum(start(h + 1), self.n)

    def successor(self, x: np.ndarray, within: tuple[np.ndarray, np.ndarray] | None = None) -> tuple[np.ndarray, np.ndarray]:
        """(index of the first element >= x or n, whether it equals x); within: [first, end) to search in."""
        lo, hi = self.bucket((x >> np.uint64(self.low)).astype(np.int64))
        if within is not None:
            lo, hi = np.maximum(lo, within[0]), np.minimum(hi, within[1])
        want, end = x & np.uint64((1 << self.low) - 1), hi.copy()
        while len(open_ := np.flatnonzero(lo < hi)):  # halve the few elements of the bucket
            mid = (lo[open_] + hi[open_]) >> 1
            less = self.lows_at(mid) < want[open_]
            lo[open_] = np.where(less, mid + 1, lo[open_])
            hi[open_] = np.where(less, hi[open_], mid)
        equal = lo < end
        equal[equal] = self.lows_at(lo[equal]) == want[equal]
        return lo, equal

    def arrays(self) -> list[np.ndarray]:
        return [np.array([self.n, self.low], "<i8"), self.high, self.lows, self.before]

    @classmethod
    def view(cls, arrays: list[np.ndarray]) -> EliasFano:
        out = cls.__new__(cls)
        (out.n, out.low), out.high, out.lows, out.before = map(int, arrays[0]), *arrays[1:]
        return out


@dataclass
class Codes:
    """Values in 16 bits: equal steps between the extremes."""

    low: float
    step: float
    codes: np.ndarray

    @classmethod
    def of(cls, values: np.ndarray) -> Codes:
        low, high = (float(values.min()), float(values.max())) if len(values) else (0.0, 0.0)
        step = (high - low) / (LEVELS - 1) or 1.0
        return cls(low, step, np.rint((values - low) / step).astype("<u2"))

    def at(self, i: np.ndarray) -> np.ndarray:
        return self.low + self.step * self.codes[i]


class Trie:
    """Levels of an n-gram trie in one memory map.

    words: sorted hashes of level one.  Level k >= 2: nodes sorted by (parent node, word), with
    log10 probabilities; every node that can be a context carries a log10 back-off weight."""

    def __init__(self, levels: list[dict], floor: float):
        self.levels, self.floor = levels, floor

    @classmethod
    def build(cls, words: np.ndarray, scores: list[np.ndarray], backoffs: list[np.ndarray], parents: list[np.ndarray], suffixes: list[np.ndarray], floor: float) -> Trie:
        """scores[k], backoffs[k]: of level k+1; parents, suffixes: node of the level below and word, for levels 2 on, sorted."""
        n = len(words)
        levels = [{"key": EliasFano(words, 1 << 64), "score": Codes.of(scores[0]), "backoff": Codes.of(backoffs[0])}]
        below = n
        for k, (parent, word) in enumerate(zip(parents, suffixes, strict=True), 1):
            pointers = np.searchsorted(parent, np.arange(below + 1))
            key = parent.astype(np.uint64) * np.uint64(max(1, n)) + word.astype(np.uint64)
            levels.append({"key": EliasFano(key, max(1, below * n)), "pointer": EliasFano(pointers, len(parent) + 1), "score": Codes.of(scores[k]), "backoff": Codes.of(backoffs[k])})
            below = len(parent)
        return cls(levels, floor).mapped()

    def pieces(self) -> list[bytes]:
        """The levels as one flat buffer, in pieces."""
        head, parts, at = [], [], 0
        for level in self.levels:
            for name, x in level.items():
                for a in x.arrays() if isinstance(x, EliasFano) else [np.array([x.low, x.step], "<f8"), x.codes]:
                    raw = a.tobytes()
                    head.append(f"{name},{a.dtype.str},{at},{len(raw)}")
                    parts.append(raw + b"\0" * (-len(raw) % 8))
                    at += len(parts[-1])
            head.append("|")
        first = (repr(self.floor) + ";" + ";".join(head)).encode()
        return [len(first).to_bytes(8, "little"), first + b"\0" * (-len(first) % 8), *parts]

    @classmethod
    def view(cls, buffer) -> Trie:
        """A trie that reads its levels from the buffer, without a copy."""
        n = int.from_bytes(buffer[:8], "little")
        floor, *head = bytes(buffer[8 : 8 + n]).decode().split(";")
        base, levels, level = 8 + n + (-n % 8), [], {}
        for entry in head:
            if entry == "|":
                levels.append({k: EliasFano.view(v) if k in ("key", "pointer") else Codes(float(v[0][0]), float(v[0][1]), v[1]) for k, v in level.items()})
                level = {}
                continue
            name, kind, at, size = entry.split(",")
            level.setdefault(name, []).append(np.frombuffer(buffer, kind, int(size) // np.dtype(kind).itemsize, base + int(at)))
        return cls(levels, float(floor))

    def mapped(self) -> Trie:
        """The same trie in an anonymous memory map."""
        pieces = self.pieces()
        place = mmap.mmap(-1, sum(map(len, pieces)))
        for piece in pieces:
            place.write(piece)
        return Trie.view(place)

    def save(self, path: str) -> None:
        with open(path, "wb") as f:
            f.writelines(self.pieces())

    @classmethod
    def open(cls, path: str) -> Trie:
        """Maps a saved trie; pages are read as they are asked for."""
        with open(path, "rb") as f:
            return cls.view(mmap.mmap(f.fileno(), 0, access=mmap.ACCESS_READ))

    def words(self, hashes: np.ndarray) -> np.ndarray:
        """Nodes of level one; -1 for unknown words."""
        i, ok = self.levels[0]["key"].successor(hashes)
        return np.where(ok, i, -1)

    def child(self, k: int, parent: np.ndarray, word: np.ndarray) -> np.ndarray:
        """Nodes of level k + 1 below nodes of level k for words of level one; -1 where there is none."""
        out = np.full(len(parent), -1)
        level, n = self.levels[k], self.levels[0]["key"].n
        ask = np.flatnonzero((parent >= 0) & (word >= 0))
        if len(ask) and level["key"].n:
            key = parent[ask].astype(np.uint64) * np.uint64(max(1, n)) + word[ask].astype(np.uint64)
            order = np.argsort(key)  # context after context, so neighbours are read together
            ask, key = ask[order], key[order]
            p = parent[ask]
            fresh = np.r_[True, p[1:] != p[:-1]]
            own = np.cumsum(fresh) - 1
            first, end = (level["pointer"].access(p[fresh] + d).astype(np.int64)[own] for d in (0, 1))
            i, ok = level["key"].successor(key, (first, end))
            out[ask] = np.where(ok, i, -1)
        return out

    def log10(self, context: list[np.ndarray], word: np.ndarray) -> np.ndarray:
        """log10 p(word | context): arrays of level-one nodes, the most recent context word first."""
        total = np.where(word >= 0, self.levels[0]["score"].at(np.maximum(word, 0)) if self.levels[0]["key"].n else self.floor, self.floor)
        for k in range(1, len(self.levels)):
            node = context[k - 1]
            for j in range(1, k):
                node = self.child(j, node, context[k - 1 - j])
            found = self.child(k, node, word)
            back = self.levels[k - 1]["backoff"]
            lowered = total + np.where(node >= 0, back.at(np.maximum(node, 0)) if len(back.codes) else 0.0, 0.0)
            total = np.where(found >= 0, self.levels[k]["score"].at(np.maximum(found, 0)) if len(self.levels[k]["score"].codes) else 0.0, lowered)
        return total


class Tokens:
    """Tokens of a block with their contexts: every document's words, then its end."""

    def __init__(self, table: pa.Table, order: int):
        tokens, docs, firsts, train, self.ids, at = [], [], [], [], [], 0
        for part, raw, offsets in slices(table.to_batches()):
            words = Words(raw, offsets, NOT_SPACE, True)
            n = len(words) + words.n_docs
            out = np.full(n, END)
            out[np.arange(len(words)) + words.doc] = words.hashes
            tokens.append(out)
            docs.append(np.repeat(np.arange(at, at + words.n_docs, dtype=np.int32), words.counts + 1))
            at += words.n_docs
            train.append(~part.column("held_out").to_numpy(zero_copy_only=False).astype(bool))
        none = np.empty(0, np.int32)
        self.token, self.doc = np.concatenate(tokens or [np.empty(0, np.uint64)]), np.concatenate(docs or [none])
        self.train = np.concatenate(train or [np.empty(0, bool)])
        self.n_docs = at
        self.first = np.searchsorted(self.doc, np.arange(at + 1))
        self.learn = self.train[self.doc]
        #: context[k]: the token k + 1 places before, or the beginning
        self.context = []
        for k in range(1, order):
            before = np.full(len(self.token), BEGIN)
            before[k:] = self.token[:-k] if k < len(self.token) else before[k:]
            inside = np.arange(len(self.token)) - self.first[self.doc] >= k
            self.context.append(np.where(inside, before, BEGIN))

    def grams(self, k: int) -> np.ndarray:
        """Hashes of the k-grams that end at each token."""
        return self.token if k == 1 else chain([*self.context[k - 2 :: -1], self.token]) if k > 1 else self.token


def distinct(tokens: Tokens, order: int) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """For each order: (distinct grams, index of an occurrence, gram of each token)."""
    return [_distinct(tokens.grams(k)) for k in range(1, order + 1)]


def _distinct(grams: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """As np.unique, but with any occurrence, so without its slower stable sort; places in four bytes, as a block is small."""
    order = np.argsort(grams)
    ranked = grams[order]
    fresh = np.r_[True, ranked[1:] != ranked[:-1]] if len(grams) else np.empty(0, bool)
    of = np.empty(len(grams), np.int32)
    of[order] = np.cumsum(fresh, dtype=np.int32) - 1
    return ranked[fresh], order[fresh].astype(np.int32), of


def all_grams(tokens: Tokens, order: int) -> np.ndarray:
    """Keys of the k-grams of all orders that end at each token; orders share one key space, the hash of a k-gram is chained with its length."""
    return np.concatenate([tokens.token, *[tokens.grams(k) ^ np.uint64(k - 1) for k in range(2, order + 1)]])


def counted(tokens: Tokens, order: int) -> tuple[np.ndarray, np.ndarray]:
    """(sorted distinct keys of a block's n-grams of all orders, their occurrences in training texts of the block)."""
    keys = all_grams(tokens, order)
    at = np.argsort(keys)
    keys = keys[at]
    first = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]]) if len(keys) else np.empty(0, np.int64)
    counts = np.add.reduceat(np.tile(tokens.learn, order)[at].astype(np.int64), first) if len(keys) else np.empty(0, np.int64)
    return keys[first], counts


def totals(docs: DataFrame, held_out: Column, text: str = "text") -> tuple[int, int, int]:
    """(training tokens, distinct training tokens, training documents) of the corpus: one row of sums."""
    ranges = 64

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, tokens, n = [], 0, 0

        def out(keys: np.ndarray) -> pa.RecordBatch:
            cut = np.r_[np.searchsorted(keys, range_starts(ranges)), len(keys)]
            data = [packed([keys[cut[r] : cut[r + 1]]]) for r in range(ranges)]
            return pa.RecordBatch.from_arrays([pa.array(range(ranges), pa.int32()), pa.array(data, pa.binary()), pa.array([tokens] + [0] * (ranges - 1), pa.int64()), pa.array([n] + [0] * (ranges - 1), pa.int64())], ["r", "keys", "tokens", "docs"])

        for part, raw, offsets in slices(batches):
            words = Words(raw, offsets, NOT_SPACE, True)
            learn = ~part.column("held_out").to_numpy(zero_copy_only=False).astype(bool)
            tokens += int((words.counts[learn] + 1).sum())
            n += int(learn.sum())
            known.append(sorted_unique(words.hashes[learn[words.doc]]))
            if sum(map(len, known)) > 1 << 20:
                known = [sorted_unique(np.concatenate(known))]
                if len(known[0]) > 1 << 21:  # bounded memory: an early part, deduped by the reducers
                    yield out(known[0])
                    known, tokens, n = [], 0, 0
        if n:
            yield out(sorted_unique(np.concatenate([*known, np.array([END])])))

    def unite(table: pa.Table) -> pa.Table:
        keys = sorted_unique(np.concatenate([unpacked(x)[0].astype(np.uint64) for x in table.column("keys").to_pylist()]))
        total = lambda c: int(table.column(c).to_numpy().sum())
        return pa.table({"v": pa.array([len(keys)], pa.int64()), "tokens": pa.array([total("tokens")], pa.int64()), "docs": pa.array([total("docs")], pa.int64())})

    rows = docs.select(F.col(text).alias("text"), held_out.alias("held_out")).mapInArrow(run, "r int, keys binary, tokens bigint, docs bigint")
    got = rows.groupBy("r").applyInArrow(unite, "v bigint, tokens bigint, docs bigint").agg(F.sum("tokens"), F.sum("v"), F.sum("docs")).first()
    return int(got[0] or 0), int(got[1] or 0), int(got[2] or 0)


SCORES = "doc_id bigint, held_out boolean, n_tokens bigint, n_known bigint, base_score double, score double"


def scored(docs: DataFrame, held_out: Column, order: int = ORDER, prior: tuple[float, ...] = PRIOR, text: str = "text", doc: str = "doc_id") -> tuple[DataFrame, int]:
    """(per document: tokens, known ones, unigram and model log10 probability; number of training tokens).

    The model learns from rows where held_out is false."""
    n_train, v_train, d_train = totals(docs, held_out, text)
    blocks = Blocks.of(docs, {"doc_id": F.col(doc).cast("long"), "held_out": held_out, "text": F.col(text)})
    floor = float(np.log10(ADDED / (n_train + ADDED * (v_train + 1))))

    def held(table: pa.Table) -> np.ndarray:
        return sorted_unique(all_grams(Tokens(table, order), order))

    def keys_of(table: pa.Table):
        keys, counts = counted(Tokens(table, order), order)
        return keys, [counts]

    def reduce(first, owner, facts):
        return [np.add.reduceat(facts[0].astype(np.int64), first)[owner]]

    def score(table: pa.Table, answers: list[np.ndarray]) -> pa.Table:
        tokens = Tokens(table, order)
        parts = distinct(tokens, order)
        tokens.context.clear()
        own = [u if k == 0 else u ^ np.uint64(k) for k, (u, _, _) in enumerate(parts)]
        every = np.concatenate(own)
        rank = np.argsort(every)
        every = every[rank]
        fresh = np.r_[True, every[1:] != every[:-1]] if len(every) else np.empty(0, bool)
        owner = np.empty(len(every), np.int32)
        owner[rank] = np.cumsum(fresh, dtype=np.int32) - 1
        place, total_of = np.split(owner, np.cumsum([len(u) for u in own])[:-1]), np.zeros(int(fresh.sum()), np.int64)
        for p, (u, _, of) in zip(place, parts, strict=True):
            total_of[p] += np.bincount(of, weights=tokens.learn, minlength=len(u)).astype(np.int64)
        shared, elsewhere = answers
        if len(total_of) != len(shared) or int(shared.sum()) != len(elsewhere):
            raise RuntimeError("answers for another content of this block")
        total_of[shared == 1] = elsewhere  # the other n-grams stand in this block alone
        count = [total_of[p] for p in place]
        del every, rank, fresh, owner, own, place, total_of, shared, elsewhere
        answers.clear()
        trie = block_trie(tokens, parts, count, d_train, n_train, v_train, order, prior)
        give_back()
        # distinct n-grams of the highest order ask the trie; tokens take their answers
        node = trie.words(parts[0][0]).astype(np.int32)[parts[0][2]]
        begin = int(trie.words(np.array([BEGIN]))[0])

        def asked(at: np.ndarray) -> np.ndarray:
            at = at.astype(np.int64)
            behind = at - tokens.first[tokens.doc[at]]
            context = [np.where(behind >= k, node[np.maximum(at - k, 0)], begin) for k in range(1, order)]
            return trie.log10(context, node[at])

        _, at, of = parts[-1]
        model = np.concatenate([asked(at[i : i + ASKED]) for i in range(0, len(at), ASKED)] or [np.empty(0)])[of]
        known = count[0][parts[0][2]]
        base = np.log10((known + ADDED) / (n_train + ADDED * (v_train + 1)))
        total = lambda x: np.bincount(tokens.doc, weights=x, minlength=tokens.n_docs)
        return pa.table([
            table.column("doc_id"), table.column("held_out"), pa.array(np.diff(tokens.first), pa.int64()), pa.array(total(known > 0).astype(np.int64)),
            pa.array(total(base)), pa.array(total(model)),
        ], names=["doc_id", "held_out", "n_tokens", "n_known", "base_score", "score"])

    def block_trie(tokens, parts, count, d_train, n_train, v_train, order, prior) -> Trie:
        """The trie of a block's n-grams that training has seen, with the counts of all the corpus."""
        mu = lambda k: prior[min(k - 2, len(prior) - 1)]
        u, at, of = parts[0]
        prob = [(count[0] + ADDED) / (n_train + ADDED * (v_train + 1))]
        seen = count[0] > 0
        # level one: the words seen, and the beginning, which is a context only
        words = np.r_[u[seen], BEGIN]
        rank = np.argsort(words)
        words = words[rank]
        uses = np.r_[count[0][seen], d_train][rank].astype(float)
        own = np.r_[prob[0][seen], 1.0][rank]
        scores, backs = [np.log10(own)], [np.log10(mu(2) / (uses + mu(2)))]
        parents, suffixes = [], []
        node_of = np.searchsorted(words, u)  # of each distinct word, if seen
        node_of[~seen] = -1
        begin = int(np.searchsorted(words, BEGIN))
        node_at = {0: node_of}
        lower, uses_of = prob[0], count[0]
        for k in range(2, order + 1):
            g, at, of = parts[k - 1]
            word = parts[0][2][at]
            # the context: the (k-1)-gram that ends one token earlier; its node and count
            first = at == tokens.first[tokens.doc[at]]
            prev = np.maximum(at - 1, 0)
            below = parts[k - 2][2][prev]
            held = np.where(first, d_train, uses_of[below]).astype(float)
            if k == 2:
                parent = np.where(first, begin, node_at[0][below])
            else:
                parent = np.where(first, -1, node_at[k - 2][below])  # texts' first tokens back off to shorter contexts
            p = (count[k - 1] + mu(k) * lower[parts[k - 2][2][at]]) / (held + mu(k))
            ok = (count[k - 1] > 0) & (parent >= 0) & (node_at[0][word] >= 0)
            if k > 2:
                p = np.where(first, lower[parts[k - 2][2][at]], p)
            place = np.flatnonzero(ok)
            place = place[np.argsort(parent[place].astype(np.int64) * len(words) + node_at[0][word[place]])]
            parents.append(parent[place].astype(np.int32))
            suffixes.append(node_at[0][word[place]].astype(np.int32))
            scores.append(np.log10(p[place]))
            backs.append(np.log10(mu(k + 1) / (count[k - 1][place] + mu(k + 1))))
            node_at[k - 1] = np.full(len(g), -1, np.int32)
            node_at[k - 1][place] = np.arange(len(place), dtype=np.int32)
            lower, uses_of = p, count[k - 1]
            del word, first, prev, below, held, parent, p, ok, place
        del node_at, lower, uses_of
        return Trie.build(words, scores, backs, parents, suffixes, floor)

    # leading bits for the first question: enough that few of all n-grams agree by chance
    bits = min(56, (order * blocks.n + order * 2 * n_train).bit_length() + 3)
    return blocks.meet(blocks.ask_shared(held, keys_of, reduce, bits), score, SCORES, 2), n_train


def query(docs: DataFrame) -> DataFrame:
    rows, n_train = scored(docs.select("doc_id", "text"), crc32_mod("doc_id", 10) == 0)
    return rows.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(n_train).cast("long").alias("train_tokens"), "base_score", "score")
