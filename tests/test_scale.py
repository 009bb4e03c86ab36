"""Plans that must not grow with the square of a hub, a repeated table or a number of partitions."""

import contextlib
import io

from rulegrove.functions.patterns import NodeCond, Pattern, Rule
from rulegrove.operators import matching, measures, mine
from rulegrove.operators.relational import salted_join
from rulegrove.operators.topology import checkpoint_folder
from rulegrove.sources.graph import PropertyGraph
from tests.conftest import rows


def plan(df) -> str:
    out = io.StringIO()
    with contextlib.redirect_stdout(out):
        df.explain()
    return out.getvalue()


def hub(spark, n=300):
    """n customers of one segment, half of them with one brand, in a ring of followers."""
    nodes = [(i, "cust", None) for i in range(1, n + 1)] + [(n + 1, "segment", "s"), (n + 2, "brand", "b"), (n + 3, "brand", "c")]
    edges = [(i, "in_segment", n + 1) for i in range(1, n + 1)] + [(i, "prefers", n + 2 + i % 2) for i in range(1, n + 1)] + [(i, "follows", i % n + 1) for i in range(1, n + 1)]
    return PropertyGraph.of(spark, nodes, edges)


def test_miner_counts_the_neighbours_of_hubs(spark):
    """Every binding holds the brand: its ways to grow are the kinds of edges there, not all other customers."""
    checkpoint_folder(spark)
    n, kinds = 300, [("cust", "follows", "cust"), ("cust", "prefers", "brand"), ("cust", "in_segment", "segment")]
    opts = mine.Options(vocabulary=tuple(kinds), bind_labels=("segment",))
    g, q = hub(spark, n), mine.consequent(NodeCond("x", "cust"), "prefers", NodeCond("y", "brand", "b"))
    miner = mine.Miner(g, q, 2, 4, 2, 0.5, opts)
    miner.prepare(mine.incident(g, kinds, opts.bind_labels).checkpoint())
    level, pos, neg = miner.start()
    assert (pos, neg) == (n // 2, n // 2)
    for hop in (1, 2):
        options = miner.options_of(level, hop)
        assert options.closing.count() + options.fresh.count() <= 8 * n
    out = {mine.described(m.rule): (m.supp_r, m.supp_qn) for m in mine.mine_plain(g, q, 2, 4, 2, 0.5, opts).known}
    # all others are in the segment of x, and a follower of x tells of the other brand
    assert out["cust@2>in_segment>segment=s@1, x>in_segment>segment=s@1 [4]"] == (n // 2, n // 2)
    assert out["x>follows>cust@1 [3]"] == (n // 2, n // 2)
    assert "cust@1>prefers>y, x>follows>cust@1 [3]" not in out


def test_salted_join_never_broadcasts_the_repeated_side(spark):
    large, small = spark.range(100).selectExpr("id % 5 AS k", "id AS v"), spark.range(5).selectExpr("id AS k", "id * 10 AS w")
    out = salted_join(large, small, "k")
    assert "Broadcast" not in plan(out)
    assert rows(out, ["k", "v", "w"]) == rows(large.join(small, "k"), ["k", "v", "w"])


def test_twins_by_lists_and_by_joins_agree(spark, monkeypatch):
    links = {1: (11, 12, 13), 2: (12, 13), 3: (13, 14), 4: (11,)}
    g = PropertyGraph.of(spark, [(i, "cust", None) for i in links] + [(i, "part", None) for i in range(11, 15)], [(i, "buys", t) for i, ts in links.items() for t in ts] + [(1, "follows", 2), (2, "follows", 3), (3, "follows", 1), (4, "follows", 1)])
    p = Pattern.of([NodeCond("x", "cust"), NodeCond("p", "cust"), NodeCond("t", "part", copies=2)], [("x", "follows", "p"), ("x", "buys", "t"), ("p", "buys", "t")], y="p")
    assert "array_intersect" in plan(matching.image(g, p)).lower()
    for most in (1000, 2, 0):
        monkeypatch.setattr(matching, "MAX_LIST", most)
        assert [r.x for r in matching.image(g, p).collect()] == [1]


def test_one_node_y_settles_the_rule(spark):
    g = hub(spark, 12)
    rule = Rule("f", Pattern.of([NodeCond("x", "cust"), NodeCond("y", "brand", "b"), NodeCond("p", "cust")], [("x", "follows", "p"), ("p", "in_segment", "s")][:1]), "prefers")
    assert measures.settled(g, rule)
    two = PropertyGraph(g.nodes.unionByName(spark.createDataFrame([(99, "brand", "b")], g.nodes.schema)), g.edges)
    assert not measures.settled(two, rule)
    table = {r.rule: (r.supp_r, r.supp_q, r.supp_qn) for r in measures.rules_table(g, [rule]).collect()}
    assert table == {r.rule: (r.supp_r, r.supp_q, r.supp_qn) for r in measures.rules_table(two, [rule]).collect()} == {"f": (6, 12, 6)}
