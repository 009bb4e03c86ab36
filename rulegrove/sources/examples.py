"""Small literal graphs and rules that tests and worked examples use."""

from __future__ import annotations

from pyspark.sql import SparkSession

from ..functions.patterns import NodeCond, Pattern, Rule
from .graph import PropertyGraph


def restaurants(spark: SparkSession) -> tuple[PropertyGraph, dict[str, int]]:
    """Customers, cities and restaurants; with the id of each name."""
    kinds = {**{f"c{i}": "cust" for i in range(1, 7)}, "NY": "city", "LA": "city", "r1": "AR"}
    french = ["a1", "a2", "a3", "b1", "b2", "b3", "d1", "d2", "d3", "y1", "y2", "y3"]
    kinds |= dict.fromkeys(french, "FR")
    links = {
        "live_in": {"c1": "NY", "c2": "NY", "c3": "NY", "c4": "LA", "c5": "LA", "c6": "LA"},
        "in": {"a1": "NY", "a2": "NY", "a3": "NY", "b1": "NY", "b2": "NY", "b3": "NY", "y1": "NY", "y2": "NY", "d1": "LA", "d2": "LA", "d3": "LA", "y3": "LA", "r1": "LA"},
        "like": {"c1": "a1 a2 a3", "c2": "a1 a2 a3 b1 b2 b3", "c3": "b1 b2 b3", "c4": "d1 d2 d3 r1", "c5": "d1 d2 d3 r1", "c6": "r1"},
        "visit": {"c1": "y1", "c2": "y1 y2", "c3": "y2", "c4": "y3", "c6": "y3", "c5": "r1"},
        "friend": {"c1": "c2", "c2": "c1 c3", "c3": "c2", "c5": "c4", "c6": "c4"},
    }
    ids = {n: i for i, n in enumerate(kinds, 1)}
    edges = [(ids[a], e, ids[b]) for e, rows in links.items() for a, bs in rows.items() for b in bs.split()]
    return PropertyGraph.of(spark, [(ids[n], k, n) for n, k in kinds.items()], edges), ids


def restaurant_rules() -> dict[str, Rule]:
    x, y, p, city = NodeCond("x", "cust"), NodeCond("y", "FR"), NodeCond("p", "cust"), NodeCond("c", "city")
    three, asian = NodeCond("f", "FR", copies=3), NodeCond("a", "AR")
    visit = lambda name, nodes, edges: Rule(name, Pattern.of(nodes, edges), "visit")
    both = [("x", "friend", "p"), ("x", "like", "f"), ("p", "like", "f"), ("p", "visit", "y")]
    return {
        "R1": visit("R1", [x, y, p, city, three], [*both, ("x", "live_in", "c"), ("p", "live_in", "c"), ("f", "in", "c"), ("y", "in", "c")]),
        "R5": visit("R5", [x, y, three], [("x", "like", "f")]),
        "R6": visit("R6", [x, y, asian], [("x", "like", "a")]),
        "R7": visit("R7", [x, y, p, three], both),
        "R8": visit("R8", [x, y, p, asian], [("x", "friend", "p"), ("x", "like", "a"), ("p", "like", "a"), ("p", "visit", "y")]),
    }


def accounts(spark: SparkSession) -> tuple[PropertyGraph, dict[str, int]]:
    """Accounts that post and like blogs with keywords; some are known to be fake."""
    kinds = {**{f"a{i}": "acct" for i in range(1, 5)}, **{f"p{i}": "blog" for i in range(1, 8)}, "w1": "keyword", "w2": "keyword", "fake": "status", "genuine": "status"}
    values = {"w1": "claim a prize", "w2": "weather", "fake": "fake", "genuine": "genuine"}
    links = {
        "post": {f"a{i}": f"p{i}" for i in range(1, 5)},
        "contains": {"p1": "w1", "p2": "w1", "p3": "w1", "p4": "w2"},
        "like": {"a1": "p5 p6", "a2": "p5 p6", "a3": "p5 p6", "a4": "p7"},
        "is_a": {"a1": "fake", "a2": "fake", "a3": "fake", "a4": "genuine"},
    }
    ids = {n: i for i, n in enumerate(kinds, 1)}
    edges = [(ids[a], e, ids[b]) for e, rows in links.items() for a, bs in rows.items() for b in bs.split()]
    return PropertyGraph.of(spark, [(ids[n], k, values.get(n)) for n, k in kinds.items()], edges), ids


def suspect_rule(k: int = 2, keyword: str = "claim a prize", status: str = "fake") -> Rule:
    """x and a known suspect like the same k blogs and post blogs with one keyword."""
    nodes = [NodeCond("x", "acct"), NodeCond("y", "status", status), NodeCond("p", "acct"), NodeCond("b", "blog", copies=k), NodeCond("u", "blog"), NodeCond("v", "blog"), NodeCond("w", "keyword", keyword)]
    edges = [("p", "is_a", "y"), ("x", "like", "b"), ("p", "like", "b"), ("x", "post", "u"), ("p", "post", "v"), ("u", "contains", "w"), ("v", "contains", "w")]
    return Rule(f"suspect_{k}", Pattern.of(nodes, edges), "is_a")


def albums(spark: SparkSession) -> tuple[PropertyGraph, dict[str, int]]:
    """Three fans: one likes the album, one likes another, one has told nothing."""
    names = ["v1", "v2", "v3", *[f"u{i}{j}" for i in (1, 2, 3) for j in (1, 2)]]
    kinds = {**dict.fromkeys(names, "cust"), "ecuador": "country", "target": "album", "other": "album"}
    ids = {n: i for i, n in enumerate(kinds, 1)}
    values = {"ecuador": "ecuador", "target": "target", "other": "other"}
    links = [(n, "live_in", "ecuador") for n in names] + [(f"u{i}{j}", "like", "target") for i in (1, 2, 3) for j in (1, 2)]
    links += [(f"v{i}", "friend", f"u{i}{j}") for i in (1, 2, 3) for j in (1, 2)] + [("v1", "like", "target"), ("v2", "like", "other")]
    return PropertyGraph.of(spark, [(ids[n], k, values.get(n)) for n, k in kinds.items()], [(ids[a], e, ids[b]) for a, e, b in links]), ids


def album_rule() -> Rule:
    """Two friends in the same country like the album; x has friends, so it is one of the three fans."""
    nodes = [NodeCond("x", "cust"), NodeCond("y", "album", "target"), NodeCond("p", "cust", copies=2), NodeCond("c", "country")]
    return Rule("album", Pattern.of(nodes, [("x", "friend", "p"), ("p", "like", "y"), ("x", "live_in", "c"), ("p", "live_in", "c")]), "like")


BRAND = "Brand#1"


def retail_rules(brand: str = BRAND) -> list[Rule]:
    """Eight rules on who prefers a brand."""
    x, y, p = NodeCond("x", "cust"), NodeCond("y", "brand", brand), NodeCond("p", "cust")
    base = [("x", "follows", "p"), ("p", "prefers", "y")]
    make = lambda name, nodes, edges: Rule(name, Pattern.of([x, y, *nodes], edges), "prefers")
    return [
        make("segment", [NodeCond("s", "segment", "BUILDING")], [("x", "in_segment", "s")]),
        make("brand2", [NodeCond("b", "brand", "Brand#2")], [("x", "prefers", "b")]),
        make("follows", [p], base),
        make("follows_segment", [p, NodeCond("s", "segment")], [*base, ("x", "in_segment", "s"), ("p", "in_segment", "s")]),
        make("follows_nation", [p, NodeCond("n", "nation")], [*base, ("x", "lives_in", "n"), ("p", "lives_in", "n")]),
        make("follows_twins", [p, NodeCond("t", "part", copies=2)], [*base, ("x", "buys", "t"), ("p", "buys", "t")]),
        make("two_followees", [NodeCond("p", "cust", copies=2)], base),
        make("mutual", [p], [*base, ("p", "follows", "x")]),
    ]


def docs_rules() -> list[Rule]:
    """Two rules on low-quality documents."""
    x, y, p, s = NodeCond("x", "doc"), NodeCond("y", "quality", "0"), NodeCond("p", "doc"), NodeCond("s", "source")
    base = [("x", "shares", "p"), ("p", "is_a", "y")]
    return [Rule("shares", Pattern.of([x, y, p], base), "is_a"), Rule("shares_source", Pattern.of([x, y, p, s], [*base, ("x", "from", "s"), ("p", "from", "s")]), "is_a")]
