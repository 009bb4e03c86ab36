"""N-gram Jaccard join by grouped prefixes, and its connected components.

Every text is the set of its distinct word n-grams.  Shingles are ordered by the number of
documents that hold them (rarest first, ties by hash), counted over all documents; shingles that
one document holds cannot link, so only shared ones travel further.  With the threshold t, two
sets of sizes n <= m link only if m * t <= n and their prefixes (the first n - ceil(t n) + 1
shingles) meet.  Equal sets are one class from the start.  Classes with the same prefix and
size form a group; groups, not documents, are paired through an index of prefix tokens, and
filtered by length and position; the members of surviving pairs are verified on their shared
shingles, which is exact because unshared ones never count towards an intersection.

Classes that meet through prefix tokens form clusters.  A cluster is verified in one task if it
is small.  A larger one is cut into random blocks that are linked by themselves; what is linked
already needs no more checks, so a family of near copies falls together at once; then the
classes outside a cluster's largest component are checked against all of it, block by block.
No pair is skipped unless its ends are connected, and no list of pairs is ever written.

Edge cases: null or empty text has no shingles and links with nothing; a text with fewer words
than n is one shingle; rows with equal doc_id and text are the same document; one doc_id names one text; a row
without an id takes part through rows with an equal text that have one; ties cannot matter, labels are smallest
ids; extra columns are kept by ``deduplicated``; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import components
from .exchange import Blocks, lineage_cut, sorted_unique
from .text import NOT_SPACE, Words, chain, mix, slices

SHINGLE, PERCENT = 3, 90
#: A cluster with more classes or bytes of shared shingles than this is cut into blocks.
MAX_CLASSES, MAX_BYTES = 2000, 8 << 20


def shingle_sets(table: pa.Table, n: int) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of every row's text."""
    out = []
    for _, raw, offsets in slices(table.to_batches()):
        words = Words(raw, offsets, NOT_SPACE, True)
        at, grams = words.grams(n)
        bounds = np.searchsorted(at, words.first)
        for d in range(words.n_docs):
            if words.counts[d] >= n:
                out.append(sorted_unique(grams[bounds[d] : bounds[d + 1]]))
            else:
                own = words.hashes[words.first[d] : words.first[d + 1]]
                out.append(chain([own[k : k + 1] for k in range(len(own))]) if len(own) else np.empty(0, np.uint64))
    return out


def prefix_length(n: int, percent: int) -> int:
    return n - -(-percent * n // 100) + 1


PROFILE = "doc_id bigint, n bigint, sig_a bigint, sig_b bigint, alone bigint, prefix array<bigint>, shared binary"


def profiles(docs: DataFrame, shingle: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """Per document: set size, signature of the set, and, unless shingles of its own fill the prefix, their number, the shared tokens of the prefix in global order, and all shared shingles."""
    blocks = Blocks.of(docs, {"doc_id": F.col("doc_id").cast("long"), "text": F.col("text")})

    def keys_of(table: pa.Table):
        sets = shingle_sets(table, shingle)
        every = np.sort(np.concatenate(sets))
        first = np.flatnonzero(np.r_[True, every[1:] != every[:-1]]) if len(every) else np.empty(0, np.int64)
        return every[first], [np.diff(np.r_[first, len(every)])]

    def reduce(first, owner, facts):
        return [np.add.reduceat(facts[0].astype(np.int64), first)[owner]]

    def score(table: pa.Table, answers: list[np.ndarray]) -> pa.Table:
        sets = shingle_sets(table, shingle)
        keys = sorted_unique(np.concatenate(sets))
        if len(keys) != len(answers[0]):
            raise RuntimeError("answers for another content of this block")
        held = answers[0].astype(np.int64)
        sig_a, sig_b, alone, prefix, shared = [], [], [], [], []
        for s in sets:
            sig_a.append(int(np.add.reduce(s).view(np.int64)) if len(s) else 0)
            sig_b.append(int(np.bitwise_xor.reduce(mix(s)).view(np.int64)) if len(s) else 0)
            df = held[np.searchsorted(keys, s)]
            often = df >= 2
            lonely = len(s) - int(often.sum())
            take = prefix_length(len(s), percent) - lonely
            alone.append(lonely)
            if len(s) and take > 0:
                own = s[often]
                order = np.lexsort((own, df[often]))[:take]
                prefix.append(own[order].view(np.int64))
                shared.append(own.tobytes())
            else:
                prefix.append(None)
                shared.append(None)
        return pa.table([
            table.column("doc_id"), pa.array([len(s) for s in sets], pa.int64()), pa.array(sig_a, pa.int64()), pa.array(sig_b, pa.int64()),
            pa.array(alone, pa.int64()), pa.array(prefix, pa.list_(pa.int64())), pa.array(shared, pa.binary()),
        ], names=["doc_id", "n", "sig_a", "sig_b", "alone", "prefix", "shared"])

    return blocks.meet(blocks.ask(keys_of, reduce), score, PROFILE, 1)


class Linker:
    """Links of one block of classes; connected ones are not checked again."""

    def __init__(self, table: pa.Table, percent: int):
        self.percent = percent
        self.ids = table.column("doc_id").to_numpy()
        self.n, self.alone = table.column("n").to_numpy(), table.column("alone").to_numpy()
        self.prefix = [np.asarray(x, np.int64) for x in table.column("prefix").to_pylist()]
        self.shared = [np.frombuffer(x, np.uint64) for x in table.column("shared").to_pylist()]
        self.label = np.unique(table.column("label").to_numpy(), return_inverse=True)[1]
        self.links: list[tuple[int, int]] = []

    def need(self, a: np.ndarray | int, b: int):
        """Least intersection at which sizes a and b link: percent * (a + b) / (100 + percent), rounded up."""
        return -(-self.percent * (a + b) // (100 + self.percent))

    def groups(self) -> list[tuple[np.ndarray, int, int, np.ndarray]]:
        """(prefix tokens, size, least number of own shingles, members) of classes with equal prefix and size, by size."""
        found: dict[tuple[int, bytes], list[int]] = {}
        for i in range(len(self.ids)):
            found.setdefault((int(self.n[i]), self.prefix[i].tobytes()), []).append(i)
        return [(self.prefix[m[0]], n, int(self.alone[m].min()), np.array(m)) for (n, _), m in sorted(found.items(), key=lambda x: x[0][0])]

    def verify(self, x: int, ys: np.ndarray) -> None:
        """Checks class x against the classes ys, skipping those connected meanwhile."""
        own = self.shared[x]
        while len(ys := ys[self.label[ys] != self.label[x]]):
            y, ys = int(ys[0]), ys[1:]
            other = self.shared[y]
            need = int(self.need(self.n[y], self.n[x]))
            if min(len(own), len(other)) < need:
                continue
            a, b = (own, other) if len(own) <= len(other) else (other, own)
            at = np.minimum(np.searchsorted(b, a), len(b) - 1)
            if int((b[at] == a).sum()) >= need:
                self.links.append((int(self.ids[x]), int(self.ids[y])))
                self.label[self.label == self.label[y]] = self.label[x]

    def run(self, probe: np.ndarray | None = None) -> list[tuple[int, int]]:
        """Links among all classes, or, if probe is given, between the classes it marks and the others."""
        index: dict[int, list[tuple[int, int]]] = {}
        groups = self.groups()
        for g, (tokens, n, alone, members) in enumerate(groups):
            met, out = {g}, set()
            for i, token in enumerate(tokens.tolist()):
                for h, j in index.get(token, ()):
                    if h in met or h in out:
                        continue
                    m = groups[h][1]
                    # sizes, then places: what follows the first shared token bounds the intersection
                    bound = 1 + min(n - alone - i - 1, m - groups[h][2] - j - 1)
                    (met if 100 * m >= self.percent * n and bound >= self.need(m, n) else out).add(h)
                index.setdefault(token, []).append((g, i))
            others = np.concatenate([groups[h][3] for h in sorted(met)])
            for x in members.tolist():
                self.verify(x, others if probe is None else others[probe[others] != probe[x]])
        return self.links


def linked(rows: DataFrame, by: list[str], percent: int, probe: bool = False) -> DataFrame:
    """Links (a, b) inside every group of rows."""

    def run(table: pa.Table) -> pa.Table:
        linker = Linker(table, percent)
        links = linker.run(table.column("probe").to_numpy(zero_copy_only=False) if probe else None)
        return pa.table({"a": pa.array([a for a, _ in links], pa.int64()), "b": pa.array([b for _, b in links], pa.int64())})

    return rows.groupBy(*by).applyInArrow(run, "a bigint, b bigint")


def class_links(classes: DataFrame, percent: int = PERCENT, max_classes: int = MAX_CLASSES, max_bytes: int = MAX_BYTES) -> DataFrame:
    """Links between different classes (profiles with distinct ids), enough of them to connect every pair that links."""
    lineage_cut(classes.sparkSession)
    tokens = classes.select("doc_id", F.explode("prefix").alias("token"))
    heads = tokens.groupBy("token").agg(F.min("doc_id").alias("head"), F.count("*").alias("n")).where("n > 1")
    clusters = components(tokens.join(heads, "token").select(F.col("doc_id").alias("a"), F.col("head").alias("b")))
    clusters = clusters.select(F.col("node").alias("doc_id"), F.col("label").alias("cluster"))
    rows = classes.join(clusters, "doc_id")
    sizes = rows.groupBy("cluster").agg(F.greatest(F.ceil(F.count("*") / max_classes), F.ceil(F.sum(F.length("shared")) / max_bytes)).alias("parts"))
    rows = rows.join(sizes, "cluster").withColumn("label", F.col("doc_id")).checkpoint()
    part = lambda salt: F.pmod(F.xxhash64("doc_id", F.lit(salt)), F.col("parts"))
    links = linked(rows.withColumn("part", part(0)), ["cluster", "part"], percent)
    large = rows.where("parts > 1")
    if large.isEmpty():
        return links
    links, left = links.checkpoint(), None
    for salt in (1, 2, 3):
        labelled = relabelled(large, links)
        now = labelled.select("cluster", "label").distinct().count()
        if now == left or now == large.select("cluster").distinct().count():
            break
        left = now
        more = linked(labelled.withColumn("part", part(salt)), ["cluster", "part"], percent)
        links = links.unionByName(more).checkpoint()
    labelled = relabelled(large, links).checkpoint()
    share = labelled.groupBy("cluster", "label").count()
    most = share.groupBy("cluster").agg(F.max_by("label", F.struct("count", "label")).alias("most"))
    labelled = labelled.join(most, "cluster")
    minor = labelled.where("label <> most")
    cut = minor.groupBy("cluster").agg(F.ceil(F.count("*") / max_classes).alias("cuts"))
    alone = minor.join(cut, "cluster").withColumn("cut", F.pmod(F.xxhash64("doc_id", F.lit(9)), F.col("cuts")))
    probes = alone.withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1))).withColumn("probe", F.lit(True)).drop("cuts")
    every = labelled.join(cut, "cluster").withColumn("part", part(4)).withColumn("cut", F.explode(F.sequence(F.lit(0).cast("long"), F.col("cuts") - 1))).withColumn("probe", F.lit(False)).drop("cuts")
    # a minor class meets itself among all classes: same label, so never checked
    return links.unionByName(linked(probes.unionByName(every.select(*probes.columns)), ["cluster", "part", "cut"], percent, probe=True))


def relabelled(rows: DataFrame, links: DataFrame) -> DataFrame:
    labels = components(links).select(F.col("node").alias("doc_id"), F.col("label").alias("_label"))
    return rows.join(labels, "doc_id", "left").withColumn("label", F.coalesce("_label", "label")).drop("_label")


def joined(docs: DataFrame, shingle: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """(doc_id, n_shingles, component_id): one row per document."""
    lineage_cut(docs.sparkSession)
    every = profiles(docs, shingle, percent).checkpoint()
    names = every.where("n > 0").groupBy("sig_a", "sig_b", "n").agg(F.min("doc_id").alias("class"))
    sets = every.where("prefix IS NOT NULL AND doc_id IS NOT NULL")
    classes = sets.join(names.select(F.col("class").alias("doc_id")), "doc_id", "left_semi").dropDuplicates(["doc_id"])
    labels = components(class_links(classes, percent)).select(F.col("node").alias("class"), "label")
    names = names.join(labels, "class", "left").select("sig_a", "sig_b", "n", F.coalesce("label", "class").alias("component_id"))
    out = every.select("doc_id", "n", "sig_a", "sig_b").join(names, ["sig_a", "sig_b", "n"], "left")
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))


def deduplicated(docs: DataFrame, shingle: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """The documents that name their component (smallest id), with all columns of docs; rows without an id stay, repeated rows too."""
    out = joined(docs.select("doc_id", "text"), shingle, percent).where("component_id <> doc_id").select("doc_id").distinct()
    return docs.join(out, "doc_id", "left_anti")


def query(docs: DataFrame) -> DataFrame:
    return joined(docs.select("doc_id", "text"))
