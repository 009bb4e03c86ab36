"""Quality classifier by attention-based multiple-instance learning.

A text is a bag of passages of ``PASSAGE`` words.  Every passage is encoded (byte classes, word
shapes and repetition, hashed words) and projected; gated attention weights, learned from the
labels of whole documents, mix the passages into one representation that is scored.  A passage
that gives a bad document away can so speak for it, however long the rest is.

The model is fitted on the driver on a bounded sample: at most ``SAMPLE`` labelled documents; one
of more than ``MAX_PASSAGES`` passages teaches with that many of them, spread evenly over it.
Every text is scored whole.

Edge cases: null or empty text is one empty passage and gets a score; a label that is null is
not learned from; of several labels of a document the smallest counts, of several rows of a
document one; without labels every score is 0.5; repeated rows score alike; extra columns are ignored; empty tables give empty
results.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .text import NOT_SPACE, Words, crc32_mod, slices

PASSAGE = 64
#: Bounds of the training sample.
SAMPLE, MAX_PASSAGES = 4000, 48
HASHED, HIDDEN, GATE = 32, 24, 12
STEPS, RATE, DECAY = 250, 0.02, 1e-3
_CLASSES = 9
_CLASS = np.full(256, 5)  # other punctuation
_CLASS[0x61:0x7B], _CLASS[0x41:0x5B], _CLASS[0x30:0x3A] = 0, 1, 2
_CLASS[0x80:] = 3
_CLASS[[0x20, 9, 11, 12, 13]] = 4
_CLASS[0x0A] = 6
_CLASS[list(b"#*$%&|<>{}[]\\^~_=+")] = 7
_CLASS[list(b"!?")] = 8
WIDTH = _CLASSES + 7 + HASHED


def passages(words: Words) -> tuple[np.ndarray, np.ndarray]:
    """(encoded passages, first passage of each document); an empty document has one passage."""
    n_docs, counts = words.n_docs, words.counts
    parts = np.maximum(1, -(-counts // PASSAGE))
    first = np.cumsum(parts) - parts
    n = int(parts.sum())
    doc = np.repeat(np.arange(n_docs), parts)
    begin = words.first[doc] + (np.arange(n) - first[doc]) * PASSAGE
    end = np.minimum(begin + PASSAGE, words.first[doc + 1])
    size = np.maximum(end - begin, 0)
    x = np.zeros((n, WIDTH), np.float32)
    of_word = np.repeat(np.arange(n), size)
    if len(words):
        full = size > 0
        a, b = words.starts[begin[full]], np.r_[words.starts[begin[full]][1:], 0]
        b = np.where(np.r_[doc[full][1:] == doc[full][:-1], False], b, words.offsets[doc[full] + 1])
        span = b - a
        owner = np.repeat(np.flatnonzero(full), span)
        at = np.arange(int(span.sum())) - np.repeat(np.cumsum(span) - span, span) + np.repeat(a, span)
        shares = np.bincount(owner * _CLASSES + _CLASS[words.raw[at]], minlength=n * _CLASSES).reshape(n, _CLASSES)
        x[:, :_CLASSES] = shares / np.maximum(1, shares.sum(1, keepdims=True))
        length = (words.ends - words.starts).astype(np.float64)
        mean = lambda v: np.bincount(of_word, weights=v, minlength=n) / np.maximum(1, size)
        h = words.hashes
        order = np.lexsort((h, of_word))
        again = np.r_[False, (h[order][1:] == h[order][:-1]) & (of_word[order][1:] == of_word[order][:-1])]
        c = _CLASSES
        x[:, c] = mean(np.minimum(length, 40)) / 10
        x[:, c + 1] = np.bincount(of_word[order], weights=again, minlength=n) / np.maximum(1, size)
        same = np.r_[False, (h[1:] == h[:-1]) & (of_word[1:] == of_word[:-1])]
        x[:, c + 2] = mean(same)
        last = _CLASS[words.raw[words.ends - 1]]
        x[:, c + 3], x[:, c + 4] = mean((last == 7) | (last == 8)), mean(last == 5)
        x[:, c + 5] = np.sqrt(np.maximum(0, mean(length**2) - mean(length) ** 2)) / 10
        sign = np.where((h >> np.uint64(20)) & np.uint64(1), 1.0, -1.0)
        bag = np.bincount(of_word * HASHED + (h % np.uint64(HASHED)).astype(np.int64), weights=sign, minlength=n * HASHED).reshape(n, HASHED)
        x[:, c + 7 :] = bag / np.sqrt(np.maximum(1, size))[:, None] / 4
    x[:, _CLASSES + 6] = np.log1p(counts[doc]) / 10
    return x, first


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


@dataclass
class Model:
    """Projection, gated attention and the scoring layer; mean and scale of the encoding."""

    mean: np.ndarray
    scale: np.ndarray
    p: dict[str, np.ndarray]

    def forward(self, x: np.ndarray, first: np.ndarray) -> dict[str, np.ndarray]:
        p = self.p
        sizes = np.diff(np.r_[first, len(x)])
        doc = np.repeat(np.arange(len(first)), sizes)
        x = np.clip((x - self.mean) / self.scale, -6, 6)
        h = np.tanh(x @ p["W"] + p["b"])
        v, u = np.tanh(h @ p["V"]), sigmoid(h @ p["U"])
        e = (v * u) @ p["a"]
        e = np.exp(e - np.maximum.reduceat(e, first)[doc])
        weight = e / np.add.reduceat(e, first)[doc]
        z = np.add.reduceat(weight[:, None] * h, first, axis=0)
        return {"x": x, "doc": doc, "h": h, "v": v, "u": u, "weight": weight, "z": z, "score": sigmoid(z @ p["w"] + p["c"])}

    def score(self, x: np.ndarray, first: np.ndarray) -> np.ndarray:
        return self.forward(x, first)["score"] if len(first) else np.empty(0)


def blank() -> Model:
    """A model that knows nothing: every score is 0.5."""
    shapes = {"W": (WIDTH, HIDDEN), "b": (HIDDEN,), "V": (HIDDEN, GATE), "U": (HIDDEN, GATE), "a": (GATE,), "w": (HIDDEN,), "c": ()}
    return Model(np.zeros(WIDTH), np.ones(WIDTH), {k: np.zeros(s) for k, s in shapes.items()})


def fit(x: np.ndarray, first: np.ndarray, labels: np.ndarray, steps: int = STEPS, seed: int = 5) -> Model:
    """Adam on the mean log loss of whole documents, both labels weighted alike."""
    model = blank()
    if not len(labels) or labels.min() == labels.max():
        if len(labels):
            model.p["c"] = np.array(3.0 if labels[0] else -3.0)
        return model
    draw = np.random.default_rng(seed)
    model.mean, model.scale = x.mean(0), x.std(0) + 1e-3
    model.p = {k: draw.normal(0, 1 / np.sqrt(max(1, s.shape[0] if s.ndim else 1)), s.shape) if k not in ("b", "c") else s for k, s in model.p.items()}
    one, two = {k: np.zeros_like(s) for k, s in model.p.items()}, {k: np.zeros_like(s) for k, s in model.p.items()}
    balance = np.where(labels == 1, 0.5 / labels.mean(), 0.5 / (1 - labels.mean())) / len(labels)
    for t in range(1, steps + 1):
        f, p = model.forward(x, first), model.p
        d = (f["score"] - labels) * balance
        g = {"w": f["z"].T @ d, "c": d.sum()}
        dz = d[:, None] * p["w"]
        dh = f["weight"][:, None] * dz[f["doc"]]
        pull = (f["h"] * dz[f["doc"]]).sum(1)
        de = f["weight"] * (pull - np.add.reduceat(f["weight"] * pull, first)[f["doc"]])
        g["a"] = (f["v"] * f["u"]).T @ de
        dv = de[:, None] * p["a"] * f["u"] * (1 - f["v"] ** 2)
        du = de[:, None] * p["a"] * f["v"] * f["u"] * (1 - f["u"])
        g["V"], g["U"] = f["h"].T @ dv, f["h"].T @ du
        dh = (dh + dv @ p["V"].T + du @ p["U"].T) * (1 - f["h"] ** 2)
        g["W"], g["b"] = f["x"].T @ dh, dh.sum(0)
        for k in p:
            step = g[k] + DECAY * p[k] / len(labels) * (k not in ("b", "c"))
            one[k] = 0.9 * one[k] + 0.1 * step
            two[k] = 0.999 * two[k] + 0.001 * step**2
            p[k] = p[k] - RATE * (one[k] / (1 - 0.9**t)) / (np.sqrt(two[k] / (1 - 0.999**t)) + 1e-9)
    return model


def encoded(rows: DataFrame, text: str = "text", max_passages: int | None = None) -> DataFrame:
    """The rows without the text, with their passages' encoding as bytes of float32; max_passages: so many of a longer text, spread evenly over it."""
    rest = [c for c in rows.columns if c != text]
    fields = ", ".join(f"`{c}` {rows.schema[c].dataType.simpleString()}" for c in rest)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, raw, offsets in slices(batches, text=text):
            x, first = passages(Words(raw, offsets, NOT_SPACE, True))
            bags = [(b if max_passages is None or len(b) <= max_passages else b[np.linspace(0, len(b) - 1, max_passages).astype(int)]).tobytes() for b in np.split(x, first[1:])]
            yield pa.RecordBatch.from_arrays([*[part.column(c) for c in rest], pa.array(bags, pa.binary())], [*rest, "bag"])

    return rows.mapInArrow(run, f"{fields}, bag binary")


def trained(docs: DataFrame, labels: DataFrame, label: str = "quality", sample: int = SAMPLE, max_passages: int = MAX_PASSAGES) -> Model:
    """Fits on labelled documents; labels: (doc_id, label), only rows to learn from."""
    labels = labels.where(F.col(label).isNotNull()).groupBy("doc_id").agg(F.min(label).cast("int").alias("label"))
    n = labels.count()
    draw = F.pmod(F.xxhash64("doc_id", F.lit(11)), F.lit(1 << 20)) / float(1 << 20)
    chosen = labels.where(draw < min(1.0, 1.2 * sample / max(1, n)))
    bags = encoded(docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id"), max_passages=max_passages)  # at most about 1.2 * sample rows of two numbers
    bags = bags.groupBy("doc_id", "label").agg(F.min("bag").alias("bag"))  # a document of many rows teaches once
    rows = bags.orderBy(F.xxhash64("doc_id", F.lit(11)), "doc_id").limit(sample).collect()
    rows = sorted(rows, key=lambda r: (r["doc_id"], bytes(r["bag"])))
    if not rows:
        return blank()
    xs = [np.frombuffer(r["bag"], np.float32).reshape(-1, WIDTH) for r in rows]
    sizes = np.array([len(x) for x in xs])
    return fit(np.concatenate(xs).astype(np.float64), np.cumsum(sizes) - sizes, np.array([r["label"] for r in rows], float))


def scored(docs: DataFrame, model: Model, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Per document: the kept columns, score, passages, and the passage with the largest attention."""
    known = docs.sparkSession.sparkContext.broadcast(model)
    fields = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, raw, offsets in slices(batches, text=text):
            x, first = passages(Words(raw, offsets, NOT_SPACE, True))
            f = known.value.forward(x, first)
            sizes = np.diff(np.r_[first, len(x)])
            order = np.lexsort((np.arange(len(x)), -f["weight"], f["doc"]))
            top = order[first] - first
            yield pa.RecordBatch.from_arrays([*[part.column(c) for c in keep], pa.array(f["score"].astype(np.float64)), pa.array(sizes, pa.int64()), pa.array(top, pa.int64())], [*keep, "score", "n_passages", "top_passage"])

    return docs.select(*dict.fromkeys([*keep, text])).mapInArrow(run, f"{fields}, score double, n_passages bigint, top_passage bigint")


def query(docs: DataFrame, labels: DataFrame) -> DataFrame:
    model = trained(docs, labels.select("doc_id", "quality").where(crc32_mod("doc_id", 5) != 0))
    out = scored(docs, model)
    return out.select("doc_id", (crc32_mod("doc_id", 5) == 0).alias("held_out"), "score", F.when(F.col("score") >= 0.3, 1).otherwise(0).cast("int").alias("predicted"), "n_passages", "top_passage")
