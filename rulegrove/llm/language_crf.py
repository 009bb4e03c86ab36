"""Language identification of words and texts by a linear-chain conditional random field.

A word's features are its affixes, its byte n-grams (hashed) and, if training saw it often, its
place in the learned lexicon; transitions between neighbouring words are learned with them.
Training sees only the language of whole texts: every word starts with its text's label, and
words that the chain confidently gives to another language are relabelled, so code-switched
passages teach their own language.  Forward-backward is exact over whole texts: chains are cut
into segments whose transfer matrices are multiplied, then filled in, all segments at once.

The model is fitted on the driver on a bounded sample: ``PER_LANGUAGE`` texts of each language;
of a text of more than ``MAX_CHARS`` characters one piece of that length, picked by its hash,
teaches (whole words of it), so that a language of long texts alone is learned too.

Edge cases: a text that is null or has no letter is ``und`` with score 0, as is every text if
there is no labelled text; rows with a null language are not learned from; repeated rows score
alike; extra columns are ignored; an empty table gives an empty result; texts are read whole.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .text import ALNUM, Words, buffers, crc32_mod, cuts, filled, mix

#: Bounds of the training sample.
PER_LANGUAGE, MAX_CHARS = 250, 8000
#: Hashed features; places of the lexicon follow.
HASHED = 1 << 17
#: A word is in the lexicon from so many training occurrences on.
LEXICON_COUNT = 4
ROUNDS, RELABEL_AT, RATE, DECAY = 30, (8, 16), 0.25, 1e-3
#: Words of a segment.
SEGMENT = 32
LETTER = regex.compile(r"\p{L}")
_HAS_LETTER = np.zeros(256, bool)
_HAS_LETTER[0x41:0x5B] = _HAS_LETTER[0x61:0x7B] = True
UNKNOWN = "und"


def features(words: Words, at: np.ndarray, lexicon: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(feature ids, first feature of each word) of the words at the given places."""
    starts, ends = words.starts[at], words.ends[at]
    size = ends - starts + 2  # with a mark at either end
    first = np.cumsum(size) - size
    n = int(size.sum())
    code = np.zeros(n + 4, np.uint32)
    body = np.ones(n, bool)
    body[first] = body[first + size - 1] = False
    # bytes of the words, one after the other
    take = np.arange(int((size - 2).sum())) - np.repeat(np.cumsum(size - 2) - (size - 2), size - 2) + np.repeat(starts, size - 2)
    code[:n][body] = words.codes[take].astype(np.uint32) + 1
    owner = np.repeat(np.arange(len(at)), size)
    room = np.repeat(first + size, size) - np.arange(n)  # bytes to the word's end mark, inclusive
    ids, owners = [], []
    for k in (2, 3, 4):  # n-grams; those that hold a mark are the affixes
        ok = np.flatnonzero(room >= k)
        gram = np.full(len(ok), k, np.uint64)
        for j in range(k):
            gram = gram * np.uint64(257) + code[ok + j].astype(np.uint64)
        ids.append((mix(gram) % np.uint64(HASHED)).astype(np.int64))
        owners.append(owner[ok])
    if len(lexicon):
        hashes = words.hashes[at]
        place = np.minimum(np.searchsorted(lexicon, hashes), len(lexicon) - 1)
        known = np.flatnonzero(lexicon[place] == hashes)
        ids.append(HASHED + place[known])
        owners.append(known)
    ids, owners = np.concatenate(ids), np.concatenate(owners)
    order = np.argsort(owners, kind="stable")
    return ids[order], np.searchsorted(owners[order], np.arange(len(at)))


class Chain:
    """Exact marginals of many chains at once."""

    def __init__(self, lengths: np.ndarray):
        self.lengths = lengths
        parts = -(-lengths // SEGMENT)
        self.doc_first = np.cumsum(parts) - parts
        self.parts = parts
        n = int(parts.sum())
        self.doc = np.repeat(np.arange(len(lengths)), parts)
        step = np.arange(n) - self.doc_first[self.doc]
        self.size = np.minimum(SEGMENT, lengths[self.doc] - step * SEGMENT)
        offsets = np.cumsum(lengths) - lengths
        self.token = offsets[self.doc] + step * SEGMENT
        self.n = n
        #: segments that begin a chain: nothing comes before their first word
        self.opens = step == 0

    def marginals(self, emission: np.ndarray, transition: np.ndarray) -> np.ndarray:
        """emission: log scores (tokens, labels), chain after chain; transition: log scores (from, to)."""
        return self.expected(emission, transition)[0]

    def expected(self, emission: np.ndarray, transition: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(marginal of every token, expected number of transitions between every two labels in all chains).

        The probability of two neighbours is forward mass x transition x emission x backward mass."""
        m = emission.shape[1]
        a = np.exp(transition - transition.max()).astype(np.float32)
        e = np.ones((SEGMENT, self.n, m), np.float32)
        place = np.minimum(self.token[None, :] + np.arange(SEGMENT)[:, None], max(0, len(emission) - 1))
        inside = np.arange(SEGMENT)[:, None] < self.size[None, :]
        scaled = np.exp(emission - emission.max(1, keepdims=True)).astype(np.float32)
        e[inside] = scaled[place[inside]]
        product = np.broadcast_to(np.eye(m, dtype=np.float32), (self.n, m, m)).copy()
        for t in range(SEGMENT):
            step = product @ a
            if t == 0:
                step[self.opens] = 1
            step = step * e[t][:, None, :]
            step /= step.max((1, 2), keepdims=True)
            product = step if inside[t].all() else np.where(inside[t][:, None, None], step, product)
        ahead = np.full((self.n, m), 1 / m, np.float32)
        behind = np.ones((self.n, m), np.float32)
        docs = np.argsort(-self.parts, kind="stable")
        for k in range(int(self.parts.max(initial=0)) - 1):
            docs = docs[: np.searchsorted(-self.parts[docs], -(k + 1), "left")]
            i = self.doc_first[docs] + k
            x = np.einsum("nj,njk->nk", ahead[i], product[i])
            ahead[i + 1] = x / x.sum(1, keepdims=True)
            i = self.doc_first[docs] + self.parts[docs] - 1 - k
            x = np.einsum("njk,nk->nj", product[i], behind[i])
            behind[i - 1] = x / x.sum(1, keepdims=True)
        alpha = np.empty_like(e)
        x = ahead
        for t in range(SEGMENT):
            x = x @ a
            if t == 0:
                x[self.opens] = 1
            x = x * e[t]
            x = x / x.sum(1, keepdims=True)
            alpha[t] = x if inside[t].all() else np.where(inside[t][:, None], x, 0)
            if not inside[t].all():
                x = np.where(inside[t][:, None], x, 1 / m)
        out = np.empty((len(emission), m), np.float32)
        moves = np.zeros((m, m))
        beta = behind
        for t in range(SEGMENT - 1, -1, -1):
            here = inside[t]
            both = alpha[t] * beta
            both = both[here]
            out[place[t][here]] = both / both.sum(1, keepdims=True)
            from_, to = alpha[t - 1] if t else ahead, e[t] * beta
            pair = here if t else here & ~self.opens
            from_, to = from_[pair], to[pair]
            mass = ((from_ @ a) * to).sum(1, keepdims=True)
            moves += (from_.T.astype(np.float64) @ (to / mass)) * a
            back = (e[t] * beta) @ a.T
            back = back / back.sum(1, keepdims=True)
            beta = back if here.all() else np.where(here[:, None], back, beta)
        return out, moves

    def pairs(self, marginals: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Token places whose successor is in the same chain, and the successors."""
        last = np.zeros(len(marginals), bool)
        last[np.cumsum(self.lengths[self.lengths > 0]) - 1] = True
        i = np.flatnonzero(~last)
        return i, i + 1


@dataclass
class Model:
    labels: list[str]
    weights: np.ndarray
    transition: np.ndarray
    lexicon: np.ndarray

    def emissions(self, words: Words) -> np.ndarray:
        """Log scores of every word: distinct words are scored once."""
        _, at, of = np.unique(words.hashes, return_index=True, return_inverse=True)
        ids, first = features(words, at, self.lexicon)
        return np.add.reduceat(self.weights[ids], first, axis=0)[of] if len(at) else np.empty((0, len(self.labels)), np.float32)

    def label_words(self, words: Words) -> np.ndarray:
        """Posterior of each word over the labels."""
        return Chain(words.counts).marginals(self.emissions(words), self.transition)


def lowered(column: pa.Array) -> pa.Array:
    return pc.utf8_lower(filled(column))


def fit(texts: list[str], languages: list[str], rounds: int = ROUNDS) -> Model:
    """Maximum likelihood with Adagrad steps along the exact gradient over the whole sample."""
    labels = sorted(set(languages))
    words = Words(*buffers(lowered(pa.array(texts, pa.string()))), ALNUM, False)
    m = len(labels)
    key, at, of, count = np.unique(words.hashes, return_index=True, return_inverse=True, return_counts=True)
    lexicon = key[count >= LEXICON_COUNT]
    ids, first = features(words, at, lexicon)
    sizes = np.diff(np.r_[first, len(ids)])
    weights, square = np.zeros((HASHED + len(lexicon), m), np.float32), np.full((HASHED + len(lexicon), m), 1e-4, np.float32)
    transition, t_square = np.eye(m) * 2.0, np.full((m, m), 1e-4)
    own = np.array([labels.index(x) for x in languages])[words.doc] if len(words) else np.empty(0, np.int64)
    gold = own.copy()
    chain = Chain(words.counts)
    for r in range(rounds if len(words) else 0):
        emission = np.add.reduceat(weights[ids], first, axis=0)[of]
        post, expected = chain.expected(emission, transition)
        if r in RELABEL_AT:
            best = post.argmax(1)
            gold = np.where((post[np.arange(len(own)), own] < 0.1) & (post.max(1) > 0.9), best, own)
        pull = -post
        pull[np.arange(len(gold)), gold] += 1
        by_word = np.stack([np.bincount(of, weights=pull[:, k], minlength=len(at)) for k in range(m)], 1)
        spread = np.repeat(by_word, sizes, axis=0)
        gradient = np.stack([np.bincount(ids, weights=spread[:, k], minlength=len(weights)) for k in range(m)], 1) / max(1, len(gold)) * 1e3 - DECAY * weights
        square += gradient**2
        weights += (RATE * gradient / np.sqrt(square)).astype(np.float32)
        i, j = chain.pairs(post)
        seen = np.zeros((m, m))
        np.add.at(seen, (gold[i], gold[j]), 1.0)
        t_gradient = (seen - expected) / max(1, len(i)) * 10 - DECAY * transition
        t_square += t_gradient**2
        transition = transition + RATE * t_gradient / np.sqrt(t_square)
    return Model(labels, weights, transition, lexicon)


def piece_of(text: Column, max_chars: int) -> Column:
    """The text, or of a longer one the piece of max_chars characters that its hash picks; cut words at its ends are dropped."""
    pieces = F.ceil(F.length(text) / max_chars)
    k = F.pmod(F.xxhash64(text, F.lit(13)), pieces)
    cut = F.substring(text, (k * max_chars + 1).cast("int"), F.lit(max_chars))
    whole = F.regexp_replace(F.when(k > 0, F.regexp_replace(cut, r"^\S+(?=\s)", "")).otherwise(cut), r"(?<=\s)\S+$", "")
    return F.when(F.length(text) <= max_chars, text).otherwise(F.when(k + 1 < pieces, whole).otherwise(F.regexp_replace(cut, r"^\S+(?=\s)", "")))


def training_sample(docs: DataFrame, learn: Column, per_language: int = PER_LANGUAGE, max_chars: int = MAX_CHARS) -> tuple[list[str], list[str]]:
    """At most per_language texts of each language, chosen by a hash of the text, at most max_chars characters of each."""
    rows = docs.where(learn & F.col("lang").isNotNull() & F.col("text").isNotNull())
    counts = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not counts:
        return [], []
    share = F.coalesce(*[F.when(F.col("lang") == k, F.lit(min(1.0, 1.5 * per_language / n))) for k, n in counts.items()])
    draw = F.pmod(F.xxhash64("text", F.lit(7)), F.lit(1 << 20)) / float(1 << 20)
    from pyspark.sql import Window

    rank = F.row_number().over(Window.partitionBy("lang").orderBy("h", "text"))
    few = rows.where(draw < share).select("lang", F.xxhash64("text", F.lit(7)).alias("h"), piece_of(F.col("text"), max_chars).alias("text")).distinct()
    got = few.withColumn("k", rank).where(F.col("k") <= per_language).select("text", "lang").orderBy("lang", "text").collect()
    return [r["text"] for r in got], [r["lang"] for r in got]


RESULT = "lang_pred string, score double, shares map<string,double>, switches bigint"


def identified(docs: DataFrame, model: Model, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Per document: the kept columns, the language with the largest posterior mass (words weighted by length), its share, all shares, and how often neighbouring words differ."""
    known = docs.sparkSession.sparkContext.broadcast(model)  # its size depends on the number of languages alone
    fields = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = known.value
        labels = np.array([*m.labels, UNKNOWN], object)
        for batch in batches:
            column = lowered(batch.column(text))
            raw, offsets = buffers(column)
            bounds = cuts(offsets, 1 << 20)
            for i, j in zip(bounds, bounds[1:], strict=False):
                part, own = batch.slice(i, j - i), offsets[i : j + 1] - offsets[i]
                data = raw[offsets[i] : offsets[j]]
                words = Words(data, own, ALNUM, False)
                n = words.n_docs
                ascii_letters = np.r_[0, np.cumsum(_HAS_LETTER[data])]
                lettered = ascii_letters[own[1:]] > ascii_letters[own[:-1]]
                for d in np.flatnonzero(~lettered).tolist():
                    lettered[d] = bool(LETTER.search(data[own[d] : own[d + 1]].tobytes().decode()))
                k = len(m.labels)
                if k and len(words):
                    post = m.label_words(words)
                    length = (words.ends - words.starts).astype(np.float64)
                    mass = np.stack([np.bincount(words.doc, weights=post[:, c] * length, minlength=n) for c in range(k)], 1)
                    best = post.argmax(1)
                    change = np.r_[False, (best[1:] != best[:-1]) & (words.doc[1:] == words.doc[:-1])]
                    switches = np.bincount(words.doc, weights=change, minlength=n).astype(np.int64)
                else:
                    mass, switches = np.zeros((n, k)), np.zeros(n, np.int64)
                total = mass.sum(1)
                ok = lettered & (total > 0)
                share = mass / np.where(total > 0, total, 1)[:, None]
                best = np.where(ok, share.argmax(1), k) if k else np.full(n, k)
                score = np.where(ok, share.max(1), 0.0) if k else np.zeros(n)
                shares = [list(zip(m.labels, row, strict=True)) if good else [] for row, good in zip(share.tolist(), ok.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([
                    *[part.column(c) for c in keep], pa.array(labels[best].tolist(), pa.string()), pa.array(np.clip(score, 0, 1)),
                    pa.array(shares, pa.map_(pa.string(), pa.float64())), pa.array(switches),
                ], [*keep, "lang_pred", "score", "shares", "switches"])

    return docs.select(*dict.fromkeys([*keep, text])).mapInArrow(run, f"{fields}, {RESULT}")


def query(docs: DataFrame) -> DataFrame:
    fold = crc32_mod("doc_id", 4)
    model = fit(*training_sample(docs, fold != 2))
    return identified(docs, model).select("doc_id", (fold == 2).alias("held_out"), "lang_pred", "score", "switches")
