"""Nodes within two hops are counted behind hubs without a list of all pairs."""

import random

from pyspark.sql import functions as F

from rulegrove.operators import topology
from rulegrove.plans import graph_oracles, graph_queries
from rulegrove.sources.graph import PropertyGraph
from rulegrove.sources.tables import EDGE_SCHEMA, NODE_SCHEMA
from tests.conftest import SMALL


def test_counts_equal_lists(spark):
    draw = random.Random(3)
    nodes = [(i, "cust", None) for i in range(900)] + [(1000 + i, "brand", f"b{i}") for i in range(2)]
    edges = [(i, "prefers", 1000 + draw.randrange(2)) for i in range(900)] + [(draw.randrange(900), "follows", draw.randrange(900)) for _ in range(500)]
    g = PropertyGraph.of(spark, nodes, edges)
    seeds = g.nodes.where("id % 30 < 2").select("id")
    for r in (1, 2, 3):
        listed = topology.neighbourhood(g, seeds, r).where("center <> id").join(g.nodes.select("id", "label"), "id").groupBy("center", "label").agg(F.count("*").alias("n"))
        got = topology.neighbourhood_counts(g, seeds, r)
        assert sorted(map(tuple, got.select("center", "label", "n").collect())) == sorted(map(tuple, listed.select("center", "label", "n").collect()))
    assert topology.neighbourhood(g, seeds, 2).count() > 20_000 and g.edges.groupBy("dst").count().where(F.col("count") > topology.HUB_LINKS).count() == 2


def test_counts_of_nothing(spark):
    g = PropertyGraph.of(spark, [(1, "cust", None), (2, "cust", None)], [(1, "follows", 2)])
    assert topology.neighbourhood_counts(g, g.nodes.where("id > 5").select("id"), 2).collect() == []


def test_two_hops_around_every_customer(spark):
    every = {r.c_custkey for r in spark.read.parquet(f"{SMALL}/customer.parquet").select("c_custkey").collect()}
    got = graph_queries.QUERIES["g_hop2"](spark, SMALL)
    assert {r.x for r in got.select("x").collect()} == every and len(every) > 100
    assert "% 50" not in graph_oracles.ORACLES["g_hop2"]


def test_many_hubs_in_small_buckets_and_blocks(spark, monkeypatch):
    """Hubs beyond those that are bits, hubs among the centers, hubs without a node and a node without an id."""
    for name, value in (("HUB_LINKS", 12), ("TOP_HUBS", 3), ("BUCKET_NODES", 64), ("BLOCK_SETS", 16)):
        monkeypatch.setattr(topology, name, value)
    draw = random.Random(5)
    nodes = [(i, "cust", None) for i in range(300)] + [(1000 + i, "brand", f"b{i}") for i in range(9)] + [(None, "cust", None)]
    ends = [(i, "prefers", 1000 + draw.randrange(9)) for i in range(300) for _ in range(2)] + [(i, "prefers", 2000) for i in range(0, 300, 7)]
    ends += [(draw.randrange(300), "follows", draw.randrange(300)) for _ in range(300)] + [(7, "follows", i) for i in range(100, 140)]
    rows = [(s, e, d, "cust", "cust" if e == "follows" else "brand") for s, e, d in dict.fromkeys(ends)]
    g = PropertyGraph(spark.createDataFrame(nodes, NODE_SCHEMA), spark.createDataFrame(rows, EDGE_SCHEMA))
    seeds = g.nodes.where("label = 'cust'").select("id")
    for r in (2, 3):
        listed = topology.neighbourhood(g, seeds, r).where("center <> id").join(g.nodes.select("id", "label"), "id").groupBy("center", "label").agg(F.count("*").alias("n"))
        got = topology.neighbourhood_counts(g, seeds, r)
        assert sorted(map(tuple, got.select("center", "label", "n").collect())) == sorted(map(tuple, listed.select("center", "label", "n").collect()))
