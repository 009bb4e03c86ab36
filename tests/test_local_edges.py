"""What the local kernels are sent around each candidate."""

from rulegrove.functions.patterns import NodeCond, Pattern, Rule
from rulegrove.operators import identify, local, measures
from rulegrove.sources.graph import PropertyGraph

X, Y, P = NodeCond("x", "cust"), NodeCond("y", "brand", "b0"), NodeCond("p", "cust")


def same_as_naive(g, rule):
    classes = measures.lcwa(g, rule)
    want = sorted((r.id, r.in_q, r.in_r) for r in identify.naive_matches(g, [rule], classes).collect())
    for kernel, two in (("enumerate", True), ("enumerate", False), ("first", False), ("guided", False), ("selective", False)):
        got = {r.id: (r.in_q, r.in_r) for r in local.local_matches(g, [rule], classes, kernel, two).collect()}
        assert got == {i: (q, r) for i, q, r in want}
    return len(want)


def test_only_edges_of_use_are_sent(spark):
    """Two of 20 followees prefer the brand; other brands and parts that the candidate does not share stay away."""
    nodes = [(i, "cust", None) for i in range(21)] + [(100 + i, "brand", f"b{i}") for i in range(10)] + [(200 + i, "part", None) for i in range(300)]
    edges = [(0, "follows", i) for i in range(1, 21)] + [(i, "prefers", 100) for i in (1, 2)] + [(i, "prefers", 100 + k) for i in range(21) for k in range(1, 10)]
    edges += [(i, "buys", 200 + (i * 14 + k) % 300) for i in range(1, 21) for k in range(14)] + [(0, "buys", 214), (0, "buys", 215), (0, "buys", 499)]
    g = PropertyGraph.of(spark, nodes, edges).persist()
    rule = Rule("twins", Pattern.of([X, Y, P, NodeCond("t", "part", copies=2)], [("x", "follows", "p"), ("p", "prefers", "y"), ("x", "buys", "t"), ("p", "buys", "t")]), "prefers")
    rows, kinds = local.guided_edges(g, [rule.antecedent], g.nodes.where("id = 0").select("id"))
    sent = {(r.src, kinds[r.kind][1], r.dst) for r in rows.collect()}
    want = {(0, "follows", 1), (0, "follows", 2), (1, "prefers", 100), (2, "prefers", 100), (0, "buys", 214), (0, "buys", 215), (0, "buys", 499), (1, "buys", 214), (1, "buys", 215)}
    assert sent == want
    assert same_as_naive(g, rule) == 1


def test_candidate_without_an_edge_of_use(spark):
    """The antecedent asks nothing of x itself: candidates without an edge match too."""
    g = PropertyGraph.of(spark, [(1, "cust", None), (2, "cust", None), (3, "cust", None), (100, "brand", "b0"), (101, "brand", "b1")], [(1, "prefers", 100), (2, "prefers", 101)]).persist()
    rule = Rule("apart", Pattern.of([X, Y, NodeCond("f", "brand", "b1"), P], [("p", "prefers", "f")]), "prefers")
    assert same_as_naive(g, rule) == 2
