"""Sizes, neighbourhoods, subgraphs, fragments and the most frequent edge patterns of a graph."""

from __future__ import annotations

import uuid
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.patterns import NodeCond, Pattern, Rule
from ..sources.graph import PropertyGraph
from ..sources.tables import read_edges


def checkpoint_folder(spark) -> None:
    """checkpoint() writes to the folder the cluster names; one of our own only where none is set."""
    if spark.sparkContext.getCheckpointDir() is None:
        where = spark.conf.get("spark.checkpoint.dir", "") or f"{spark.conf.get('spark.sql.warehouse.dir')}/_checkpoints"
        spark.sparkContext.setCheckpointDir(where)


def stored(g: PropertyGraph, relations: Iterable[str] = ()) -> PropertyGraph:
    """The graph (or the given relations of it) written once to the shared folder, edges by relation, and read back.

    A view derives its relations from joins and windows over the tables; whoever uses them more than
    once reads them from here, pruned to the relations that a plan names."""
    checkpoint_folder(g.spark)
    base = f"{g.spark.sparkContext.getCheckpointDir()}/graph-{uuid.uuid4().hex}"
    names = list(relations)
    edges = g.edges.where(F.col("elabel").isin(names)) if names else g.edges
    edges.write.partitionBy("elabel").parquet(f"{base}/edges")
    g.nodes.write.parquet(f"{base}/nodes")
    return PropertyGraph(g.spark.read.schema(g.nodes.schema).parquet(f"{base}/nodes"), read_edges(g.spark, f"{base}/edges"))


def size(g: PropertyGraph) -> int:
    """Nodes plus edges."""
    return g.nodes.count() + g.edges.count()


def label_stats(g: PropertyGraph) -> DataFrame:
    return g.nodes.groupBy("label").agg(F.count("*").alias("n"))


def edge_stats(g: PropertyGraph) -> DataFrame:
    return g.edges.groupBy("elabel").agg(F.count("*").alias("n"))


def degree_histogram(g: PropertyGraph) -> DataFrame:
    """(elabel, dir, degree, n): how many nodes have so many edges of a relation."""
    one = lambda end, name: g.edges.groupBy("elabel", end).agg(F.count("*").alias("degree")).groupBy("elabel", "degree").agg(F.count("*").alias("n")).select("elabel", F.lit(name).alias("dir"), "degree", "n")
    return one("src", "out").unionByName(one("dst", "in"))


def induced(g: PropertyGraph, ids: DataFrame) -> PropertyGraph:
    """Subgraph of the nodes in ids (column id) and all edges between them: two semi joins."""
    keep = ids.select("id").distinct()
    edges = g.edges.join(keep.select(F.col("id").alias("src")), "src", "left_semi").join(keep.select(F.col("id").alias("dst")), "dst", "left_semi")
    return PropertyGraph(g.nodes.join(keep, "id", "left_semi"), edges.select(*g.edges.columns))


def subgraph(g: PropertyGraph, condition) -> PropertyGraph:
    """All nodes, and the edges that meet the condition."""
    return PropertyGraph(g.nodes, g.edges.where(condition))


def neighbourhood(g: PropertyGraph, seeds: DataFrame, r: int) -> DataFrame:
    """(center, id): nodes within r undirected hops of each seed (column id), the seed included; one join a hop from the nodes new in the last."""
    both = g.edges.select("src", "dst").unionByName(g.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    reached = seeds.select(F.col("id").alias("center"), "id").distinct()
    frontier = reached
    for _ in range(r):
        near = frontier.join(both, frontier["id"] == both["src"]).select("center", F.col("dst").alias("id")).distinct()
        frontier = near.join(reached, ["center", "id"], "left_anti")
        reached = reached.unionByName(frontier)
    return reached


#: A node with more links than this is a hub, if there are not more than so many; hubs of a set that are bits of one number.
HUB_LINKS, MOST_HUBS, TOP_HUBS = 256, 1 << 16, 63
#: Nodes and bits of a bucket, sets of a block, bytes of a row and sets that are worked on at once.
BUCKET_NODES, BUCKET_BITS, BLOCK_SETS, ROW_BYTES, SETS_AT_ONCE = 1 << 18, 1 << 29, 1 << 15, 1024, 512


def neighbourhood_counts(g: PropertyGraph, seeds: DataFrame, r: int) -> DataFrame:
    """(center, label, n): how many nodes of each label lie within r undirected hops of each seed, the seed left out.

    The last hop is counted, not listed: behind a hub nearly every pair of a center and a node lies
    within two hops.  A center's nodes behind hubs depend on its set of hubs alone, so they are counted
    once for each set, from rows of bits; beside them only those nodes are listed that none of its hubs has."""
    if r < 2:
        near = neighbourhood(g, seeds, r).where("center <> id").join(g.nodes.select("id", "label"), "id")
        return near.groupBy("center", "label").agg(F.count("*").alias("n"))
    checkpoint_folder(g.spark)
    col, top_hubs = F.col, TOP_HUBS
    nodes = g.nodes.where("id IS NOT NULL").select("id", "label")
    both = g.edges.select("src", "dst").unionByName(g.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).where("src <> dst")
    least = max(HUB_LINKS, both.count() // MOST_HUBS)
    # fewer than MOST_HUBS nodes can have so many links: numbered in one task, sent to all
    numbered = Window.partitionBy(F.lit(0)).orderBy(col("links").desc(), "src")
    hubs = both.groupBy("src").agg(F.count("*").alias("links")).where(col("links") > least).select(col("src").alias("hub"), (F.row_number().over(numbered) - 1).alias("no")).checkpoint()

    def sets(rows: DataFrame, key: str) -> DataFrame:
        """(key, top, rest): the numbers of the hubs in a set, the first ones as bits, the others as a list."""
        bit, other = F.expr(f"IF(no < {top_hubs}, shiftleft(1L, no), 0L)"), F.expr(f"IF(no < {top_hubs}, NULL, no)")
        return rows.groupBy(key).agg(F.bit_or(bit).alias("top"), F.array_sort(F.collect_set(other)).alias("rest"))

    def apart(a: str, b: str):
        return (col(f"{a}top").bitwiseAND(col(f"{b}top")) == 0) & ~F.arrays_overlap(f"{a}rest", f"{b}rest")

    filled = lambda name: (F.coalesce(f"{name}top", F.lit(0).cast("long")).alias(f"{name}top"), F.coalesce(f"{name}rest", F.array().cast("array<int>")).alias(f"{name}rest"))
    of_hub = both.join(F.broadcast(hubs), col("dst") == col("hub")).select(col("src").alias("id"), "no")
    held = sets(of_hub, "id").checkpoint().select("id", col("top").alias("its_top"), col("rest").alias("its_rest"))
    seeds = seeds.where("id IS NOT NULL").select("id").distinct()
    # hubs within r - 1 hops: next to a node one hop nearer, or the center itself
    nearer = neighbourhood(g, seeds, r - 2).join(of_hub, "id").select("center", "no")
    own = sets(nearer.unionByName(seeds.join(F.broadcast(hubs), col("id") == col("hub")).select(col("id").alias("center"), "no")), "center").checkpoint()
    reached = neighbourhood(g, seeds, r - 1)

    through = own.join(_behind_hubs(of_hub.join(nodes, "id"), own.select("top", "rest").distinct(), hubs.count(), held.count(), own.count()), ["top", "rest"]).select("center", "label", "n")
    itself = own.join(held, col("center") == col("id")).where(~apart("", "its_")).join(nodes, "id").select("center", "label", F.lit(-1).cast("long").alias("n"))

    count = lambda pairs: pairs.groupBy("center", "label").agg(F.count("*").alias("n"))
    walk = reached.join(F.broadcast(hubs), col("id") == col("hub"), "left_anti").join(own, "center", "left").select("center", col("id").alias("at"), *filled(""))
    links = both.join(F.broadcast(hubs), col("src") == col("hub"), "left_anti").join(F.broadcast(hubs), col("dst") == col("hub"), "left_anti")
    links = links.join(nodes, col("dst") == col("id")).drop("id").join(held, col("dst") == col("id"), "left").select("src", "dst", "label", *filled("its_"))
    listed = walk.join(links, (col("at") == col("src")) & (col("dst") != col("center")) & apart("", "its_")).select("center", "label", "dst")
    # hubs that a center meets on its ways
    met = walk.join(held, col("at") == col("id"))
    first = met.groupBy("center", "top", "rest").agg(F.bit_or("its_top").alias("met")).select("center", "top", "rest", F.explode(F.expr(f"filter(sequence(0, {top_hubs - 1}), i -> (shiftright(met, i) & 1) = 1)")).alias("no"))
    others = met.select("center", "top", "rest", F.explode("its_rest").alias("no")).distinct()
    kinds = hubs.join(nodes, col("hub") == col("id")).drop("id").join(held, col("hub") == col("id"), "left").select("no", "hub", "label", *filled("its_"))
    seen = first.unionByName(others).join(F.broadcast(kinds), "no").where((col("hub") != col("center")) & apart("", "its_"))
    out = through.unionByName(itself).unionByName(_distinct_counts(listed)).unionByName(count(seen))
    return out.groupBy("center", "label").agg(F.sum("n").alias("n")).where("n > 0")


def _distinct_counts(pairs: DataFrame) -> DataFrame:
    """(center, label, n): how many distinct dst of each label a center has; pairs (center, label, dst) come sorted by center, so a task holds no more than a batch and one center's pairs."""

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names: dict[str, int] = {}
        held: list[list[np.ndarray]] = []  # pieces of the last center

        def told(center: np.ndarray, label: np.ndarray, dst: np.ndarray) -> pa.RecordBatch:
            order = np.lexsort((dst, label, center))
            center, label, dst = center[order], label[order], dst[order]
            group = np.r_[True, (center[1:] != center[:-1]) | (label[1:] != label[:-1])]
            fresh = group | np.r_[True, dst[1:] != dst[:-1]]
            first = np.flatnonzero(group)
            n = np.add.reduceat(fresh.astype(np.int64), first)
            known = pa.DictionaryArray.from_arrays(pa.array(label[first], pa.int32()), pa.array(list(names), pa.string()))
            return pa.RecordBatch.from_arrays([pa.array(center[first]), known.cast(pa.string()), pa.array(n)], ["center", "label", "n"])

        for batch in batches:
            if not batch.num_rows:
                continue
            coded = batch.column("label").dictionary_encode()
            code = np.array([names.setdefault(name, len(names)) for name in coded.dictionary.to_pylist()], np.int64)
            new = batch.column("center").to_numpy(), code[coded.indices.to_numpy()], batch.column("dst").to_numpy()
            cut = int(np.searchsorted(new[0], new[0][-1]))  # where the last center begins
            if held and (cut or held[0][0][0] != new[0][0]):
                yield told(*(np.concatenate(c) for c in zip(*held, [c[:cut] for c in new], strict=True)))
                held = []
            elif cut:
                yield told(*(c[:cut] for c in new))
            held.append([c[cut:] for c in new])
        if held:
            yield told(*(np.concatenate(c) for c in zip(*held, strict=True)))

    return pairs.repartition("center").sortWithinPartitions("center").select("center", "label", "dst").mapInArrow(counted, "center bigint, label string, n bigint")


def _behind_hubs(links: DataFrame, sets: DataFrame, n_hubs: int, n_nodes: int, n_sets: int) -> DataFrame:
    """(top, rest, label, n): how many nodes of each label the hubs of a set have together; links (id, no, label) are nodes and their hubs.

    Nodes are dealt into buckets, where a hub is a row of bits for each label, and sets into blocks;
    a task unites the rows of a bucket for the sets of a block."""
    buckets = max(1, -(-n_nodes // max(64, min(BUCKET_NODES, BUCKET_BITS // max(1, n_hubs)))))
    blocks = max(8, -(-n_sets // BLOCK_SETS))
    all_of = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    dealt = lambda n, *c: F.pmod(F.xxhash64(*c), F.lit(n)).cast("int")
    rows = links.select(dealt(buckets, "id").alias("bucket"), "label", "no", "id").groupBy("bucket").applyInArrow(_bit_rows, "bucket int, label string, no int, bits binary")
    rows = rows.withColumn("block", all_of(blocks)).groupBy("bucket", "block")
    asked = sets.withColumn("block", dealt(blocks, "top", "rest")).withColumn("bucket", all_of(buckets)).groupBy("bucket", "block")
    top_hubs = TOP_HUBS

    def united(rows: pa.Table, sets: pa.Table) -> pa.Table:
        return _unite(rows, sets, top_hubs)

    return rows.cogroup(asked).applyInArrow(united, "top bigint, rest array<int>, label string, n bigint").groupBy("top", "rest", "label").agg(F.sum("n").alias("n"))


def _bit_rows(table: pa.Table) -> pa.Table:
    """Rows (bucket, label, no, bits) of a bucket's (bucket, label, no, id): for each label and hub one bit for each node of the label."""
    coded = table.column("label").combine_chunks().dictionary_encode()
    names, code = coded.dictionary.to_pylist(), coded.indices.to_numpy(zero_copy_only=False)
    no, ids, out = table.column("no").to_numpy(), table.column("id").to_numpy(), []
    for k, name in enumerate(names):
        here = code == k
        nodes, bit = np.unique(ids[here], return_inverse=True)
        hubs, row = np.unique(no[here], return_inverse=True)
        bits = np.zeros((len(hubs), -(-len(nodes) // 64) * 8), np.uint8)
        np.bitwise_or.at(bits.reshape(-1), row * bits.shape[1] + (bit >> 3), np.left_shift(1, bit & 7).astype(np.uint8))
        out += [(name, int(h), b.tobytes()) for h, b in zip(hubs, bits, strict=True)]
    bucket = pa.array(np.full(len(out), table.column("bucket")[0].as_py()), pa.int32())
    return pa.table({"bucket": bucket, "label": pa.array([o[0] for o in out], pa.string()), "no": pa.array([o[1] for o in out], pa.int32()), "bits": pa.array([o[2] for o in out], pa.binary())})


def _unite(rows: pa.Table, sets: pa.Table, top_hubs: int) -> pa.Table:
    """(top, rest, label, n) for each set and label: bits in the union of its hubs' rows; eight of the first hubs at a time, by a table of all their unions."""
    top, rest = sets.column("top").to_numpy(), sets.column("rest").combine_chunks()
    lists = np.r_[0, np.cumsum(rest.value_lengths().to_numpy(zero_copy_only=False))].astype(np.int64)
    others, names = rest.flatten().to_numpy(zero_copy_only=False), rows.column("label").to_pylist()
    no, bits = rows.column("no").to_numpy(), rows.column("bits")
    which, label, n = [], [], []
    for name in dict.fromkeys(names):
        mine = [i for i, other in enumerate(names) if other == name]
        mine.sort(key=lambda i: no[i])
        hubs = no[mine]
        data = np.stack([np.frombuffer(bits[i].as_py(), np.uint64) for i in mine])
        n_top = int(np.searchsorted(hubs, top_hubs))
        found = np.minimum(np.searchsorted(hubs, others), len(hubs) - 1)
        known = hubs[found] == others
        total = np.zeros(len(top), np.int64)
        for at in range(0, data.shape[1], ROW_BYTES // 8):
            part = data[:, at : at + ROW_BYTES // 8]
            tables = {}
            for h, row in zip(hubs[:n_top], part[:n_top], strict=True):
                table = tables.setdefault(int(h) >> 3, np.zeros((256, part.shape[1]), np.uint64))
                table[(np.arange(256) >> (int(h) & 7)) & 1 == 1] |= row
            for first in range(0, len(top), SETS_AT_ONCE):
                some = top[first : first + SETS_AT_ONCE]
                union = np.zeros((len(some), part.shape[1]), np.uint64)
                for k, table in tables.items():
                    union |= table[(some >> (8 * k)) & 255]
                for i in range(len(some)) if len(others) else ():
                    span = slice(lists[first + i], lists[first + i + 1])
                    if len(own := found[span][known[span]]):
                        union[i] |= np.bitwise_or.reduce(part[own], axis=0)
                total[first : first + SETS_AT_ONCE] += np.bitwise_count(union).sum(axis=1, dtype=np.int64)
        hit = np.flatnonzero(total)
        which.append(hit)
        n.append(total[hit])
        label += [name] * len(hit)
    which, n = (np.concatenate(c) if c else np.empty(0, np.int64) for c in (which, n))
    return pa.table({"top": pa.array(top[which], pa.int64()), "rest": rest.take(pa.array(which)).cast(pa.list_(pa.int32())), "label": pa.array(label, pa.string()), "n": pa.array(n, pa.int64())})


def neighbour_edges(g: PropertyGraph, centers: DataFrame, d: int) -> DataFrame:
    """(center, src, elabel, dst, ...): the subgraph induced by each center's d-neighbourhood."""
    near = neighbourhood(g, centers, d)
    out = near.withColumnRenamed("id", "src").join(g.edges, "src")
    return out.join(near.select("center", F.col("id").alias("dst")), ["center", "dst"], "left_semi").select("center", *g.edges.columns)


def descendants(edges: DataFrame, seeds: DataFrame, max_hops: int | None = None) -> DataFrame:
    """(seed, id, hops): nodes on directed paths from each seed with the fewest hops; semi-naive, checkpointed each round."""
    checkpoint_folder(edges.sparkSession)
    reached = frontier = None
    hop = 0
    while max_hops is None or hop < max_hops:
        hop += 1
        if frontier is None:
            step = seeds.select(F.col("id").alias("seed"), F.col("id").alias("src")).distinct()
        else:
            step = frontier.select("seed", F.col("id").alias("src"))
        near = step.join(edges.select("src", "dst"), "src").select("seed", F.col("dst").alias("id")).distinct()
        fresh = near if reached is None else near.join(reached, ["seed", "id"], "left_anti")
        frontier = fresh.withColumn("hops", F.lit(hop)).checkpoint()
        if frontier.isEmpty():
            break
        reached = frontier if reached is None else reached.unionByName(frontier)
    return reached if reached is not None else seeds.select(F.col("id").alias("seed"), "id", F.lit(0).alias("hops")).limit(0)


def top_edge_patterns(g: PropertyGraph, m: int) -> DataFrame:
    """(src_label, elabel, dst_label, n, rk) of the m most frequent kinds of edges."""
    counts = g.edges.groupBy("src_label", "elabel", "dst_label").agg(F.count("*").alias("n"))
    order = [F.col("n").desc(), "src_label", "elabel", "dst_label"]
    top = counts.orderBy(*order).limit(m)  # the kinds are few; the rank runs over m rows
    return top.withColumn("rk", F.row_number().over(Window.partitionBy(F.lit(0)).orderBy(*order)))


def fragment(g: PropertyGraph, centers: DataFrame, d: int, n: int, method: str = "ranged") -> DataFrame:
    """(center, n_edges, frag): even pieces by the sizes of the centers' neighbourhoods.

    hashed: by the id alone. ranged: centers in the order of a hash, cut where the running size
    passes each n-th of the whole, from a histogram of 1024 hash buckets that the driver sees."""
    sizes = neighbour_edges(g, centers, d).groupBy("center").agg(F.count("*").alias("n_edges"))
    sizes = centers.select(F.col("id").alias("center")).join(sizes, "center", "left").fillna(0, ["n_edges"])
    if method == "hashed":
        return sizes.withColumn("frag", F.pmod(F.xxhash64("center"), F.lit(n)).cast("int"))
    bucketed = sizes.withColumn("_b", F.pmod(F.xxhash64("center"), F.lit(1024)).cast("int"))
    weights = {r["_b"]: r["w"] for r in bucketed.groupBy("_b").agg((F.sum("n_edges") + F.count("*")).alias("w")).collect()}
    load, place = [0] * n, [0] * 1024
    for b in sorted(weights, key=lambda b: (-weights[b], b)):  # heaviest bucket to the lightest fragment
        k = min(range(n), key=lambda i: (load[i], i))
        load[k], place[b] = load[k] + weights[b], k
    return bucketed.withColumn("frag", F.element_at(F.array(*map(F.lit, place)), F.col("_b") + 1)).drop("_b")


def balance(fragments: DataFrame) -> DataFrame:
    """(frag, n_centers, n_edges)."""
    return fragments.groupBy("frag").agg(F.count("*").alias("n_centers"), F.sum("n_edges").alias("n_edges"))


def gap(seconds: list[float]) -> float:
    """Spread of the fragments' times: (largest - smallest) / sum."""
    return (max(seconds) - min(seconds)) / sum(seconds) if seconds and sum(seconds) else 0.0


def sample_rules(g: PropertyGraph, consequent: Rule, n_nodes: int, n_edges: int, count: int, d: int = 2, seed: int = 1, near_edges: int = 12) -> list[Rule]:
    """Rules of a given size whose antecedents are drawn from real surroundings of x nodes that have the consequent, so that they occur.

    Each one gathers n_nodes nodes within d hops of a sampled center, preferring nodes with many
    edges to those it has, and keeps n_edges of the edges among them.  The surroundings hold at
    most near_edges edges of each kind and direction of a node, so what the driver sees is bounded
    by the arguments; fewer rules come back if the surroundings have no more of that size."""
    import random

    draw = random.Random(seed)
    q = consequent.antecedent
    x, y = q.node(q.x), q.node(q.y)
    held = g.relation(consequent.elabel, x.label, y.label).join(g.candidates(y).select(F.col("id").alias("dst")), "dst")
    pairs = held.groupBy("src").agg(F.min("dst").alias("dst")).orderBy(F.xxhash64("src", F.lit(seed))).limit(2 * count).collect()
    y_of = {r["src"]: r["dst"] for r in pairs}
    few = Window.partitionBy("at", "elabel", "dir").orderBy(F.xxhash64("other", F.lit(seed)))

    def around(ids: list[int]) -> list:
        at = g.spark.createDataFrame([(i,) for i in ids], "at bigint")
        out = at.join(g.edges, at["at"] == g.edges["src"]).select("at", "elabel", F.lit("out").alias("dir"), F.col("dst").alias("other"), F.col("dst_label").alias("label"))
        back = at.join(g.edges, at["at"] == g.edges["dst"]).select("at", "elabel", F.lit("in").alias("dir"), F.col("src").alias("other"), F.col("src_label").alias("label"))
        return out.unionByName(back).withColumn("k", F.row_number().over(few)).where(F.col("k") <= near_edges).orderBy("at", "elabel", "dir", "k").collect()

    label: dict[int, str] = {c: x.label for c in y_of} | {c: y.label for c in y_of.values()}
    links: dict[int, set[tuple[int, str, int]]] = {}
    frontier = sorted(y_of)
    for _ in range(d if frontier else 0):
        reached: set[int] = set()
        for r in around(frontier):
            label[r["other"]] = r["label"]
            edge = (r["at"], r["elabel"], r["other"]) if r["dir"] == "out" else (r["other"], r["elabel"], r["at"])
            for end in (r["at"], r["other"]):
                links.setdefault(end, set()).add(edge)
            reached.add(r["other"])
        frontier = sorted(reached - set(y_of) - set(y_of.values()))
    rules: dict[str, Rule] = {}
    from ..functions.patterns import canonical_code, is_connected, radius

    centers = sorted(y_of)
    for _ in range(60 * count):
        if len(rules) == count or not centers:
            break
        center = draw.choice(centers)
        name = {center: q.x, y_of[center]: q.y}
        while len(name) < n_nodes:
            score: dict[int, int] = {}
            for at in name:
                for a, _, b in links.get(at, ()):
                    other = b if a == at else a
                    if other not in name and (at != y_of[center] or label[other] == x.label):
                        score[other] = score.get(other, 0) + 1
            if not score:
                break
            ranked = sorted(sorted(score), key=lambda v: (-score[v] * draw.random(), v))
            name[ranked[0]] = f"n{len(name)}"
        inner = sorted({(name[a], e, name[b]) for at in name for a, e, b in links.get(at, ()) if a in name and b in name} - {(q.x, consequent.elabel, q.y)})
        if len(name) < n_nodes or len(inner) < n_edges:
            continue
        draw.shuffle(inner)
        edges, linked, grown = set(), {q.x}, True
        while grown:  # edges that reach every node first
            grown = False
            for a, e, b in inner:
                if (a in linked) != (b in linked):
                    edges.add((a, e, b))
                    linked |= {a, b}
                    grown = True
        for edge in inner:
            if len(edges) < n_edges:
                edges.add(edge)
        if len(edges) != n_edges:
            continue
        nodes = {q.x: x, q.y: y} | {n: NodeCond(n, label[i]) for i, n in name.items() if n not in (q.x, q.y)}
        rule = Rule("", Pattern.of(nodes.values(), edges, q.x, q.y), consequent.elabel)
        if is_connected(rule.whole) and radius(rule.whole, q.x) <= d:
            rules.setdefault(canonical_code(rule.whole), rule)
    return [Rule(f"g{i:02d}", r.antecedent, r.elabel) for i, (_, r) in enumerate(sorted(rules.items()))]
