"""Property graphs as pairs of DataFrames, and the graph views of the given tables."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .tables import EDGE_SCHEMA, NODE_SCHEMA, read_table

#: Codes of keyed node kinds: the bits above the key.
KINDS = ("cust", "part", "supplier", "nation", "region", "doc", "user", "page", "vec", "conv", "turn", "node", "order")
_SHIFT = 52
_MASK = (1 << _SHIFT) - 1


def keyed(kind: str, key: Column) -> Column:
    """Id of the node of this kind with an integer key."""
    return key.cast("long").bitwiseAND(F.lit(_MASK)).bitwiseOR(F.lit((KINDS.index(kind) + 1) << _SHIFT))


def valued(label: str, value: Column) -> Column:
    """Id of the node that stands for a value."""
    return F.xxhash64(F.lit(label), value.cast("string")).bitwiseAND(F.lit(_MASK))


def key_of(node: Column) -> Column:
    """The integer key of a keyed node's id."""
    return node.bitwiseAND(F.lit(_MASK))


@dataclass(frozen=True)
class PropertyGraph:
    """nodes (id, label, value, ...) and edges (src, elabel, dst, src_label, dst_label); ids are unique, edges distinct."""

    nodes: DataFrame
    edges: DataFrame

    @property
    def spark(self) -> SparkSession:
        return self.nodes.sparkSession

    @classmethod
    def from_tables(cls, spark: SparkSession, folder: str, view: str = "retail") -> PropertyGraph:
        return VIEWS[view](spark, folder)

    @classmethod
    def of(cls, spark: SparkSession, nodes: list[tuple], edges: list[tuple]) -> PropertyGraph:
        """Literal rows: (id, label, value) and (src, elabel, dst)."""
        label = {n[0]: n[1] for n in nodes}
        rows = [(s, e, d, label[s], label[d]) for s, e, d in dict.fromkeys(edges)]
        return cls(spark.createDataFrame(nodes, NODE_SCHEMA), spark.createDataFrame(rows, EDGE_SCHEMA))

    def relation(self, elabel: str, src_label: str | None = None, dst_label: str | None = None) -> DataFrame:
        """(src, dst) of one relation; the filters reach the scan of a partitioned edge store and prune the other views' branches."""
        out = self.edges.where(F.col("elabel") == elabel)
        if src_label is not None:
            out = out.where(F.col("src_label") == src_label)
        if dst_label is not None:
            out = out.where(F.col("dst_label") == dst_label)
        return out.select("src", "dst")

    def candidates(self, cond) -> DataFrame:
        """(id) of the nodes that satisfy a condition."""
        out = self.nodes.where(F.col("label") == cond.label)
        if cond.value is not None:
            out = out.where(F.col("value") == cond.value)
        if cond.predicate is not None:
            out = out.where(cond.predicate(F.col))
        return out.select("id")

    def persist(self) -> PropertyGraph:
        return PropertyGraph(self.nodes.persist(), self.edges.persist())

    def unpersist(self) -> None:
        self.nodes.unpersist()
        self.edges.unpersist()


def _nodes(label: str, ids: DataFrame, node: Column, value: Column | None = None, extra: Column | None = None) -> DataFrame:
    value = F.lit(None).cast("string") if value is None else value.cast("string")
    number = F.lit(None).cast("double") if extra is None else extra.cast("double")
    return ids.select(node.alias("id"), F.lit(label).alias("label"), value.alias("value"), number.alias("number"))


def _edges(elabel: str, src_label: str, dst_label: str, rows: DataFrame, src: Column, dst: Column, distinct: bool = True) -> DataFrame:
    out = rows.select(src.alias("src"), F.lit(elabel).alias("elabel"), dst.alias("dst"), F.lit(src_label).alias("src_label"), F.lit(dst_label).alias("dst_label"))
    out = out.where(F.col("src").isNotNull() & F.col("dst").isNotNull())
    return out.distinct() if distinct else out


def _graph(nodes: list[DataFrame], edges: list[DataFrame]) -> PropertyGraph:
    return PropertyGraph(reduce(DataFrame.unionByName, nodes), reduce(DataFrame.unionByName, edges))


def purchases(spark: SparkSession, folder: str) -> DataFrame:
    """Order lines with the customer and the part's brand, columns pruned before the joins."""
    orders = read_table(spark, folder, "orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority")
    lines = read_table(spark, folder, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_returnflag")
    return lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))


def followers(spark: SparkSession, folder: str, days: int = 30) -> DataFrame:
    """(x, px): x bought a part right after px did, within so many days; one window over the part's purchases."""
    order = Window.partitionBy("l_partkey").orderBy("o_orderdate", "o_orderkey", "l_linenumber", "o_custkey", "l_suppkey")
    seen = purchases(spark, folder).select("o_custkey", "o_orderdate", F.lag("o_custkey").over(order).alias("px"), F.lag("o_orderdate").over(order).alias("before"))
    near = F.col("o_orderdate") <= F.col("before") + F.expr(f"INTERVAL {days} DAYS")
    return seen.where((F.col("px") != F.col("o_custkey")) & near).select(F.col("o_custkey").alias("x"), "px").distinct()


def retail(spark: SparkSession, folder: str) -> PropertyGraph:
    c, n, r = (read_table(spark, folder, t) for t in ("customer", "nation", "region"))
    p, s = read_table(spark, folder, "part"), read_table(spark, folder, "supplier")
    buys, col = purchases(spark, folder), F.col
    brands = buys.where(col("o_orderpriority") == "1-URGENT").join(p.select("p_partkey", "p_brand"), col("l_partkey") == col("p_partkey"))
    cust, part = keyed("cust", col("o_custkey")), keyed("part", col("l_partkey"))
    nodes = [
        _nodes("cust", c, keyed("cust", col("c_custkey")), extra=col("c_acctbal")),
        _nodes("nation", n, keyed("nation", col("n_nationkey")), col("n_name")),
        _nodes("region", r, keyed("region", col("r_regionkey")), col("r_name")),
        _nodes("segment", c.select("c_mktsegment").distinct(), valued("segment", col("c_mktsegment")), col("c_mktsegment")),
        _nodes("part", p, keyed("part", col("p_partkey")), extra=col("p_size")),
        _nodes("brand", p.select("p_brand").distinct(), valued("brand", col("p_brand")), col("p_brand")),
        _nodes("ptype", p.select("p_type").distinct(), valued("ptype", col("p_type")), col("p_type")),
        _nodes("supplier", s, keyed("supplier", col("s_suppkey")), extra=col("s_acctbal")),
    ]
    f = followers(spark, folder)
    edges = [
        _edges("lives_in", "cust", "nation", c, keyed("cust", col("c_custkey")), keyed("nation", col("c_nationkey")), False),
        _edges("part_of", "nation", "region", n, keyed("nation", col("n_nationkey")), keyed("region", col("n_regionkey")), False),
        _edges("in_segment", "cust", "segment", c, keyed("cust", col("c_custkey")), valued("segment", col("c_mktsegment")), False),
        _edges("buys", "cust", "part", buys, cust, part),
        _edges("prefers", "cust", "brand", brands, cust, valued("brand", col("p_brand"))),
        _edges("returned", "cust", "part", buys.where(col("l_returnflag") == "R"), cust, part),
        _edges("made_by", "part", "brand", p, keyed("part", col("p_partkey")), valued("brand", col("p_brand")), False),
        _edges("typed", "part", "ptype", p, keyed("part", col("p_partkey")), valued("ptype", col("p_type")), False),
        _edges("stocked_by", "part", "supplier", read_table(spark, folder, "lineitem"), part, keyed("supplier", col("l_suppkey"))),
        _edges("based_in", "supplier", "nation", s, keyed("supplier", col("s_suppkey")), keyed("nation", col("s_nationkey")), False),
        _edges("follows", "cust", "cust", f, keyed("cust", col("x")), keyed("cust", col("px")), False),
    ]
    return _graph(nodes, edges)


def long_lines(spark: SparkSession, folder: str, least: int = 40, low: int = 2, high: int = 50) -> DataFrame:
    """(doc_id, line): distinct lines of at least so many characters that between low and high documents hold."""
    rows = read_table(spark, folder, "documents").select("doc_id", F.explode(F.array_distinct(F.split("text", "\n"))).alias("line")).where(F.length("line") >= least)
    often = rows.groupBy("line").agg(F.count("*").alias("n")).where(F.col("n").between(low, high)).select("line")
    return rows.join(often, "line").select("doc_id", "line")


def docs(spark: SparkSession, folder: str) -> PropertyGraph:
    d, lab, col = read_table(spark, folder, "documents"), read_table(spark, folder, "labels"), F.col
    lines = long_lines(spark, folder)
    pairs = lines.alias("a").join(lines.alias("b"), (col("a.line") == col("b.line")) & (col("a.doc_id") != col("b.doc_id"))).select(col("a.doc_id").alias("a"), col("b.doc_id").alias("b"))
    doc = keyed("doc", col("doc_id"))
    nodes = [
        _nodes("doc", d, doc, extra=col("n_chars")),
        _nodes("source", d.select("source").distinct(), valued("source", col("source")), col("source")),
        _nodes("lang", d.select("lang").distinct(), valued("lang", col("lang")), col("lang")),
        _nodes("quality", lab.select("quality").distinct(), valued("quality", col("quality")), col("quality")),
        _nodes("toxic", lab.select("toxic").distinct(), valued("toxic", col("toxic")), col("toxic")),
        _nodes("line", lines.select("line").distinct(), valued("line", col("line")), F.sha2(col("line"), 256)),
    ]
    edges = [
        _edges("from", "doc", "source", d, doc, valued("source", col("source")), False),
        _edges("in_lang", "doc", "lang", d, doc, valued("lang", col("lang")), False),
        _edges("contains", "doc", "line", lines, doc, valued("line", col("line")), False),
        _edges("shares", "doc", "doc", pairs, keyed("doc", col("a")), keyed("doc", col("b"))),
        _edges("is_a", "doc", "quality", lab, doc, valued("quality", col("quality"))),
        _edges("flag", "doc", "toxic", lab, doc, valued("toxic", col("toxic"))),
    ]
    return _graph(nodes, edges)


def activity(spark: SparkSession, folder: str) -> PropertyGraph:
    e, c, col = read_table(spark, folder, "events"), read_table(spark, folder, "customer"), F.col
    item = F.get_json_object(col("props"), "$.k")
    user = keyed("user", col("user_id"))
    rows = e.select("user_id", "event_type", item.alias("item")).where(col("item").isNotNull()).distinct()
    nodes = [
        _nodes("user", e.select("user_id").distinct(), user),
        _nodes("item", e.select(item.alias("item")).where(col("item").isNotNull()).distinct(), valued("item", col("item")), col("item")),
        _nodes("cust", c, keyed("cust", col("c_custkey")), extra=col("c_acctbal")),
    ]
    acts = rows.select(user.alias("src"), col("event_type").alias("elabel"), valued("item", col("item")).alias("dst"), F.lit("user").alias("src_label"), F.lit("item").alias("dst_label"))
    same = e.select("user_id").distinct().join(c.select("c_custkey"), col("user_id") == col("c_custkey"))
    return _graph(nodes, [acts, _edges("same_as", "user", "cust", same, user, keyed("cust", col("c_custkey")), False)])


def web(spark: SparkSession, folder: str) -> PropertyGraph:
    p, col = read_table(spark, folder, "pages"), F.col
    page = keyed("page", col("page_id"))
    host = F.regexp_extract(col("url"), r"^[a-z]+://([^/:]+)", 1)
    lang = F.regexp_extract(col("html"), r'<html[^>]*\slang="([A-Za-z-]+)"', 1)
    links = p.select("page_id", F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), 1))).alias("href"))
    rows = p.select("page_id", host.alias("host"), lang.alias("lang"))
    nodes = [
        _nodes("page", p, page, col("url")),
        _nodes("host", rows.select("host").distinct(), valued("host", col("host")), col("host")),
        _nodes("href", links.select("href").distinct(), valued("href", col("href")), col("href")),
        _nodes("lang", rows.where("lang <> ''").select("lang").distinct(), valued("lang", col("lang")), col("lang")),
    ]
    edges = [
        _edges("on", "page", "host", rows, page, valued("host", col("host")), False),
        _edges("links", "page", "href", links, page, valued("href", col("href")), False),
        _edges("lang", "page", "lang", rows.where("lang <> ''"), page, valued("lang", col("lang")), False),
    ]
    return _graph(nodes, edges)


def dialogue(spark: SparkSession, folder: str) -> PropertyGraph:
    t, col = read_table(spark, folder, "conversations"), F.col
    # a turn's key: conversation and number, packed into one integer
    key = col("conv_id") * F.lit(1 << 20) + col("turn")
    after = t.select("conv_id", "turn", F.lead("turn").over(Window.partitionBy("conv_id").orderBy("turn")).alias("next")).where(col("next").isNotNull())
    turn = keyed("turn", key)
    nodes = [
        _nodes("turn", t, turn, col("role")),
        _nodes("conv", t.select("conv_id").distinct(), keyed("conv", col("conv_id"))),
        _nodes("role", t.select("role").distinct(), valued("role", col("role")), col("role")),
    ]
    edges = [
        _edges("next", "turn", "turn", after, turn, keyed("turn", col("conv_id") * F.lit(1 << 20) + col("next")), False),
        _edges("in", "turn", "conv", t, turn, keyed("conv", col("conv_id")), False),
        _edges("by", "turn", "role", t, turn, valued("role", col("role")), False),
    ]
    return _graph(nodes, edges)


def nearest(vectors: DataFrame, queries: DataFrame, k: int = 10, block: int = 2048) -> DataFrame:
    """(src, dst, cosine, rk): for every query vector its k nearest others by cosine, ties by id.

    The queries are a stated set, held against all vectors in blocks of about so many; a task keeps
    k partial results for each query, and these meet per query."""
    spark = vectors.sparkSession
    n = -(-queries.count() // block)
    parts = []
    for b in range(n):
        rows = queries.where(F.pmod(F.xxhash64("vec_id"), F.lit(n)) == b).select("vec_id", "embedding").orderBy("vec_id").collect()
        ids = np.array([r["vec_id"] for r in rows], np.int64)
        q = np.array([r["embedding"] for r in rows], np.float64)
        sent = spark.sparkContext.broadcast((ids, q / np.linalg.norm(q, axis=1, keepdims=True)))

        def partial(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            ids, q = sent.value
            best = None
            for batch in batches:
                if not batch.num_rows:
                    continue
                own = batch.column("vec_id").to_numpy(zero_copy_only=False)
                x = np.stack(batch.column("embedding").to_numpy(zero_copy_only=False)).astype(np.float64)
                c = (x / np.linalg.norm(x, axis=1, keepdims=True)) @ q.T
                c[own[:, None] == ids[None, :]] = -np.inf
                who = np.repeat(own[:, None], len(ids), 1)
                if best is not None:
                    who, c = np.concatenate([best[0], who]), np.concatenate([best[1], c])
                order = np.lexsort((who, -c), axis=0)[:k]
                best = np.take_along_axis(who, order, 0), np.take_along_axis(c, order, 0)
            if best is not None:
                who, c = best
                ok = np.isfinite(c)
                yield pa.RecordBatch.from_arrays([pa.array(np.broadcast_to(ids, c.shape)[ok]), pa.array(who[ok]), pa.array(c[ok])], ["src", "dst", "cosine"])

        parts.append(vectors.select("vec_id", "embedding").mapInArrow(partial, "src bigint, dst bigint, cosine double"))
    if not parts:
        return spark.createDataFrame([], "src bigint, dst bigint, cosine double, rk int")
    rank = Window.partitionBy("src").orderBy(F.col("cosine").desc(), "dst")
    return reduce(DataFrame.unionByName, parts).withColumn("rk", F.row_number().over(rank)).where(F.col("rk") <= k)


def vectors(spark: SparkSession, folder: str, every: int = 50) -> PropertyGraph:
    """Near edges go from the vectors whose id is divisible by ``every``, the stated query set, to their ten nearest."""
    v, col = read_table(spark, folder, "embeddings"), F.col
    near = nearest(v, v.where(col("vec_id") % every == 0))
    nodes = [_nodes("vec", v, keyed("vec", col("vec_id"))), _nodes("vlabel", v.select("label").distinct(), valued("vlabel", col("label")), col("label"))]
    edges = [
        _edges("near", "vec", "vec", near, keyed("vec", col("src")), keyed("vec", col("dst")), False),
        _edges("tagged", "vec", "vlabel", v, keyed("vec", col("vec_id")), valued("vlabel", col("label")), False),
    ]
    return _graph(nodes, edges)


def placed(spark: SparkSession, folder: str) -> PropertyGraph:
    """Customers labelled by nation and their orders labelled by priority and month, linked by the order's status: many labels and no values."""
    c, o, col = read_table(spark, folder, "customer"), read_table(spark, folder, "orders"), F.col
    told = lambda c, other: F.coalesce(col(c).cast("string"), F.lit(other))
    buyers = c.select("c_custkey", F.concat(F.lit("N"), told("c_nationkey", "?")).alias("label"))
    orders = o.where(col("o_orderkey").isNotNull()).select("o_orderkey", "o_custkey", told("o_orderstatus", "?").alias("elabel"), F.concat(told("o_orderpriority", "?"), F.lit("/"), F.coalesce(F.month("o_orderdate").cast("string"), F.lit("?"))).alias("label"))
    nodes = buyers.select(keyed("cust", col("c_custkey")).alias("id"), "label").unionByName(orders.select(keyed("order", col("o_orderkey")).alias("id"), "label"))
    ends = orders.join(buyers.select(col("c_custkey").alias("o_custkey"), col("label").alias("src_label")), "o_custkey")
    edges = ends.select(keyed("cust", col("o_custkey")).alias("src"), "elabel", keyed("order", col("o_orderkey")).alias("dst"), "src_label", col("label").alias("dst_label"))
    return PropertyGraph(nodes.select("id", "label", F.lit(None).cast("string").alias("value")), edges)


VIEWS = {"retail": retail, "placed": placed, "docs": docs, "activity": activity, "web": web, "dialogue": dialogue, "vectors": vectors}


def synthetic_graph(spark: SparkSession, v: int, e: int, n_labels: int = 100, seed: int = 7) -> PropertyGraph:
    """v nodes and about e distinct edges with labels from n_labels, all drawn by hashes of row numbers: no shuffle but the distinct."""
    col = F.col
    label = lambda c: F.concat(F.lit("L"), F.pmod(F.xxhash64(c, F.lit(seed)), F.lit(n_labels)).cast("string"))
    ids = spark.range(v)
    nodes = ids.select(keyed("node", col("id")).alias("id"), label(col("id")).alias("label"), F.lit(None).cast("string").alias("value"))
    end = lambda k: F.pmod(F.xxhash64("id", F.lit(seed), F.lit(k)), F.lit(v))
    ends = spark.range(e).select(end(1).alias("a"), end(2).alias("b"), F.concat(F.lit("R"), F.pmod(F.xxhash64("id", F.lit(seed), F.lit(3)), F.lit(max(1, n_labels // 10))).cast("string")).alias("elabel")).where("a <> b").distinct()
    edges = ends.select(keyed("node", col("a")).alias("src"), "elabel", keyed("node", col("b")).alias("dst"), label(col("a")).alias("src_label"), label(col("b")).alias("dst_label"))
    return PropertyGraph(nodes, edges)
