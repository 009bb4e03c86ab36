"""What the miner lists for each binding, and what it leaves out."""

import pytest
from pyspark.sql import functions as F

from rulegrove.functions.patterns import NodeCond
from rulegrove.operators import diversify, mine
from rulegrove.operators.topology import checkpoint_folder
from rulegrove.sources.graph import PropertyGraph
from tests.conftest import rows
from tests.test_scale import hub, plan

KINDS = (("cust", "follows", "cust"), ("cust", "prefers", "brand"), ("cust", "in_segment", "segment"))
Q = mine.consequent(NodeCond("x", "cust"), "prefers", NodeCond("y", "brand", "b"))


def miner(spark, g, d=2, edges=1):
    checkpoint_folder(spark)
    opts = mine.Options(vocabulary=KINDS, bind_labels=("segment",), max_new_edges=edges)
    return mine.Miner(g, Q, 2, 4, d, 0.5, opts)


def test_closing_edges_are_those_a_pattern_can_take(spark):
    """The consequent is in the pattern already, and edges of the first hop are not the second one's."""
    g = hub(spark, 12)
    m = miner(spark, g)
    m.prepare(mine.incident(g, list(KINDS), ("segment",)).checkpoint())
    level, _, _ = m.start()
    assert [m.options_of(level, hop).closing.count() for hop in (1, 2)] == [0, 0]


def test_one_x_asks_once_for_its_kinds(spark):
    """Ten followees of one x make ten bindings, but the same new edges at x."""
    nodes = [(i, "cust", None) for i in range(1, 23)] + [(30, "brand", "b"), (31, "brand", "c"), (32, "brand", "d"), (40, "segment", "s")]
    edges = [(x, "follows", p) for x in (1, 2) for p in range(3, 23)] + [(1, "prefers", 30), (2, "prefers", 31), (2, "prefers", 32)] + [(i, "in_segment", 40) for i in range(1, 23)]
    m = miner(spark, PropertyGraph.of(spark, nodes, edges), 1, 2)
    m.prepare(mine.incident(m.g, list(KINDS), ("segment",)).checkpoint())
    level, _, _ = m.start()
    first = m.options_of(level, 1)
    key = {"pos": 0, "dir": "out", "elabel": "follows", "kind": "new", "label": "cust", "value": "", "close": -1}
    p = m.extended(level.rules[0], key, 1)
    step = mine._Level({1: p}, m.advance(first, [(0, *key.values(), 1)]))
    assert step.bind.count() == 40
    assert m.options_of(step, 1).fresh.count() == 2 * 3 + 1  # for each x: another followee, the segment, the segment by value; for one: a brand


@pytest.mark.parametrize("plain", [True, False])
def test_the_last_round_asks_what_lies_beyond_only_for_a_tally(spark, monkeypatch, plain):
    asked = []
    own = mine.Miner.beyond
    monkeypatch.setattr(mine.Miner, "beyond", lambda self, *a: asked.append(1) or own(self, *a))
    opts = mine.Options(vocabulary=KINDS, bind_labels=("segment",), max_new_edges=2)
    out = (mine.mine_plain if plain else mine.mine_diverse)(hub(spark, 30), Q, 2, 4, 1, 0.5, opts)
    assert not asked
    pruned = out.counters["pruned_by_bound"]
    assert bool(out.tallied() and asked) != plain and out.counters["pruned_by_bound"] >= pruned == 0
    found = {mine.described(m.rule): (m.supp_r, m.supp_qn) for m in out.known}
    assert found["cust@1>follows>x, x>follows>cust@1 [4]"] == (15, 15) and found["x>follows>cust@1, x>in_segment>segment=s@1 [4]"] == (15, 15)


def test_loops_are_closing_edges(spark):
    nodes = [(i, "cust", None) for i in range(1, 9)] + [(30, "brand", "b"), (31, "brand", "c")]
    edges = [(i, "prefers", 30 + i % 2) for i in range(1, 9)] + [(i, "follows", i) for i in (1, 2, 4, 6)]
    out = mine.mine_plain(PropertyGraph.of(spark, nodes, edges), Q, 2, 4, 1, 0.5, mine.Options(vocabulary=KINDS))
    assert {mine.described(m.rule): (m.supp_r, m.supp_qn) for m in out.known}["x>follows>x [2]"] == (3, 1)


def test_differences_are_counted_by_sets_of_rules(spark):
    """Entities with equal rules are one row before pairs are formed."""
    held = [(r, i) for i in range(60) for r in "abcd" if (i % 4, r) not in ((0, "a"), (1, "b"), (2, "c"))]
    m = spark.createDataFrame(held, "rule string, id bigint")
    ids = {r: {i for s, i in held if s == r} for r in "abcd"}
    want = [(a, b, len(ids[a] & ids[b]), len(ids[a] | ids[b])) for a in "abcd" for b in "abcd" if a < b]
    out = diversify.rule_diff(m)
    assert rows(out, ["rule_i", "rule_j", "inter", "uni"]) == sorted(want, key=str)
    fresh = diversify.rule_diff(m.withColumn("fresh", F.col("rule") == "a"))
    assert rows(fresh, ["rule_i", "rule_j", "inter", "uni"]) == sorted([w for w in want if w[0] == "a"], key=str)
    assert not any("id#" in line and "Join" in line for line in plan(out).splitlines())
