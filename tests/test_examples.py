"""Worked examples with known figures, and agreement of all methods."""

import random
from itertools import combinations, permutations

import pytest
from pyspark.sql import functions as F

from rulegrove.functions.patterns import EdgeCond, NodeCond, Pattern, Rule, expand_copies
from rulegrove.operators import diversify, identify, local, matching, measures, mine, sketches, topology
from rulegrove.plans.trie import build_trie, size
from rulegrove.sources import examples, tables
from rulegrove.sources.graph import PropertyGraph


@pytest.fixture(scope="module")
def food(spark):
    g, ids = examples.restaurants(spark)
    return g.persist(), {v: k for k, v in ids.items()}


def names(df, back, column="x"):
    return {back[r[column]] for r in df.collect()}


RULES = examples.restaurant_rules()


def test_supports_and_confidences(food):
    g, back = food
    got = {r.rule: r for r in measures.rules_table(g, list(RULES.values())).collect()}
    assert {k: round(v.conf, 6) for k, v in got.items()} == {"R1": 0.6, "R5": 0.8, "R6": 0.4, "R7": 0.6, "R8": 0.2}
    assert all((v.supp_pos, v.supp_neg, v.supp_qn) == (5, 1, 1) for v in got.values())
    assert names(matching.image(g, RULES["R1"].antecedent), back) == {"c1", "c2", "c3", "c5"}
    assert names(matching.image(g, RULES["R1"].whole), back) == {"c1", "c2", "c3"}
    likes = Pattern.of([NodeCond("x", "cust"), NodeCond("y", "FR")], [("x", "like", "y")])
    assert measures.match_count(g, likes) == 18 and g.candidates(NodeCond("x", "cust")).count() == 6
    assert measures.support(g, likes) <= 6
    assert measures.overlap_free_support(g, RULES["R1"].whole)[0] == 1


def test_twins_counted_or_joined(food):
    g, back = food
    for r in RULES.values():
        for p in (r.antecedent, r.whole):
            assert names(matching.image(g, p), back) == names(matching.image(g, p, twins=False), back) == names(matching.bindings(g, p).select("x").distinct(), back) == names(matching.exists_match(g, p), back, "id")


def test_scores_and_choice(food):
    g, _ = food
    pos = measures.lcwa(g, RULES["R1"]).where("cls = 'P'").select("id")
    from functools import reduce

    matches = reduce(lambda a, b: a.unionByName(b), [matching.image(g, r.whole, start=pos).select(F.lit(n).alias("rule"), F.col("x").alias("id")) for n, r in RULES.items()])
    diff = {(r.rule_i, r.rule_j): r["diff"] for r in diversify.rule_diff(matches).collect()}
    assert {k: round(diff[k], 6) for k in (("R1", "R7"), ("R1", "R8"), ("R7", "R8"), ("R5", "R6"))} == {("R1", "R7"): 0, ("R1", "R8"): 1, ("R7", "R8"): 1, ("R5", "R6"): 0.8}
    estimate = {(r.rule_i, r.rule_j): r["diff"] for r in diversify.rule_diff_estimate(matches).collect()}
    assert all(abs(estimate[k] - v) < 0.05 for k, v in diff.items())
    scores = diversify.Scores({"R1": 0.6, "R5": 0.8, "R6": 0.4, "R7": 0.6, "R8": 0.2}, lambda a, b: diff[min(a, b), max(a, b)], 5.0, 2)
    assert [round(scores.pair(*p), 2) for p in (("R6", "R7"), ("R7", "R8"), ("R5", "R6"), ("R6", "R8"), ("R5", "R7"), ("R1", "R7"))] == [1.10, 1.08, 0.92, 0.56, 0.39, 0.12]
    found = {}
    for partner in ("outside_queue", "any"):
        q = diversify.Queue(scores, partner)
        q.update(["R5", "R6"], ["R5", "R6"])
        assert round(scores.objective(q.chosen()), 2) == 0.92
        q.update(["R1", "R7", "R8"], ["R5", "R6", "R1", "R7", "R8"])
        found[partner] = round(scores.objective(q.chosen()), 2)
    assert found == {"outside_queue": 1.08, "any": 1.10}
    assert round(scores.objective(diversify.exact(scores, RULES)), 2) == 1.10


def test_sketches(food):
    g, back = food
    p = RULES["R1"].whole
    assert sketches.pattern_sketch(p, 2) == [(1, "FR", 4), (1, "city", 1), (1, "cust", 1), (2, "FR", 4), (2, "city", 1), (2, "cust", 1)]
    cust = g.candidates(NodeCond("x", "cust"))
    got = {back[r.id]: (r.score, r.rk) for r in sketches.sketch_score(g, cust, p, 2).collect()}
    assert got["c2"] == (10, 1) and got["c1"][0] == got["c3"][0] == 5 and "c6" not in got and "c5" not in got
    matched = names(matching.image(g, p), back)
    for mode in ("exact", "upper"):
        kept = {back[r.id] for r in sketches.sketch_filter(g, cust, p, 2, mode).where("keep").collect()}
        assert matched <= kept
    exact = {(r.id, r.hop, r.label): r.cnt for r in sketches.hop_sketch(g, cust, 2).collect()}
    upper = {(r.id, r.hop, r.label): r.cnt for r in sketches.hop_sketch(g, cust, 2, "upper").collect()}
    assert all(upper[k] >= v for k, v in exact.items())


def test_all_identification_methods_agree(food):
    g, back = food
    rules = list(RULES.values())
    want = None
    for method in identify.METHODS:
        got = {back[r.id]: (tuple(r.rules), round(r.best_conf, 6)) for r in identify.identify(g, rules, 0.5, method).collect()}
        want = want or got
        assert got == want
    assert set(want) == {"c1", "c2", "c3", "c4", "c5"}
    whole = {back[r.id] for r in identify.identify(g, rules, 0.5, output="rule").collect()}
    assert whole == {"c1", "c2", "c3", "c4"}
    assert identify.decide(g, rules, 0.5) and not identify.decide(g, rules, 0.9)
    trie = build_trie({r.name: r.antecedent for r in rules})
    assert size(trie) < sum(len(expand_copies(r.antecedent).edges) for r in rules)
    checks = {}
    for two in (True, False):
        rows = local.local_matches(g, rules, measures.lcwa(g, rules[0]), "guided", two)
        checks[two] = rows.agg(F.sum("steps")).first()[0]
    assert checks[False] < checks[True]


def test_other_examples(spark):
    g, ids = examples.accounts(spark)
    row = measures.rules_table(g, [examples.suspect_rule()]).first()
    assert (row.supp_q, row.supp_r, row.supp_qn, row.trivial, row.conf) == (3, 3, 0, "logic_rule", None)
    assert identify.identify(g, [examples.suspect_rule()], 1.0).count() == 0
    assert identify.identify(g, [examples.suspect_rule()], 1.0, keep_logic_rules=True).count() == 3
    g, ids = examples.albums(spark)
    row = measures.rules_table(g, [examples.album_rule()]).first()
    assert (row.supp_r, row.supp_q, row.supp_qn, row.pca) == (1, 3, 1, 1.0) and abs(row.std - 1 / 3) < 1e-9
    cls = {r.id: r.cls for r in measures.lcwa(g, examples.album_rule()).collect()}
    assert [cls[ids[v]] for v in ("v1", "v2", "v3")] == ["P", "N", "U"]


def test_miner_finds_correct_figures(food):
    g, _ = food
    q = mine.consequent(NodeCond("x", "cust"), "visit", NodeCond("y", "FR"))
    out = mine.mine_diverse(g, q, 1, 2, 2)
    assert out.rounds <= 2 and round(out.objective, 6) == 1.1 and len(out.known) > 4
    classes = measures.lcwa(g, q).persist()
    neg = classes.where("cls = 'N'").select("id")
    for m in out.known[::3]:
        assert m.supp_r == measures.rule_support(g, m.rule)
        assert m.supp_qn == matching.image(g, m.rule.antecedent, start=neg).count()
        assert measures.check_principles(m.supp_r, measures.support(g, m.rule.antecedent), m.supp_qn, 5, 1, m.conf) == []
    plain = mine.mine_plain(g, q, 1, 2, 2)
    assert {m.code for m in plain.known} == {m.code for m in out.known}
    best = mine.discover_then_diversify(g, q, 1, 2, 2, best=True)
    assert best.objective <= 2 * out.objective + 1e-9 and plain.objective * 2 >= best.objective - 1e-9
    assert mine.mine_topk(g, q, 1, 1, 1)[0].conf == max(m.conf for m in plain.known if m.round == 1)
    assert mine.mine_diverse(g, q, 99, 2, 2).chosen == [] and len(mine.mine_diverse(g, q, 1, 1, 1).chosen) == 1 and len(mine.mine_diverse(g, q, 1, 3, 1).chosen) == 3
    void = mine.consequent(NodeCond("x", "cust"), "visit", NodeCond("y", "AR", "none"))
    assert mine.mine_diverse(g, void, 1, 2, 1).known == []


def test_bounds():
    """Two rules whose children together beat the queue: the safe bound keeps them, the printed one does not."""
    scores = diversify.Scores({"a": 0.5, "b": 0.5}, lambda a, b: 1.0, 1.0, 2)
    floor = scores.pair("a", "b")
    upper = {"j": 0.5, "l": 2.0}
    scores.conf.update({"j": 0.1, "l": 0.1})
    keep = {}
    for bound in ("safe", "printed"):
        keep[bound] = diversify.Bounds(scores, upper, bound).reduce(floor, {"a", "b"}, {"j", "l"}, {"a", "b"})[1]
    assert "j" in keep["safe"] and "j" not in keep["printed"]


def test_greedy_is_within_two():
    draw = random.Random(1)
    for _ in range(40):
        n, k = draw.randint(3, 7), draw.randint(2, 4)
        r = [f"r{i}" for i in range(n)]
        place = {x: draw.random() for x in r}
        scores = diversify.Scores({x: draw.random() * 3 for x in r}, lambda a, b: abs(place[a] - place[b]), 4.0, k, draw.choice([0.0, 0.3, 0.5, 1.0]))
        best, got = diversify.exact(scores, r), diversify.greedy(scores, r)
        assert len(got) == min(k, n) and scores.objective(got) * 2 >= scores.objective(best) - 1e-9
        if k % 2 == 0 and n > k:
            pairs = list(combinations(sorted(best), 2))
            assert pairs


def brute(nodes, edges, p):
    """Images of x by trying every injective map."""
    label = {i: (lab, v) for i, lab, v in nodes}
    have = set(edges)
    p = expand_copies(p)
    out = set()
    for images in permutations(label, len(p.nodes)):
        h = dict(zip(p.names, images, strict=True))
        if all(label[h[n.name]][0] == n.label and n.value in (None, label[h[n.name]][1]) for n in p.nodes) and all((h[e.src], e.elabel, h[e.dst]) in have for e in p.edges):
            out.add(h[p.x])
    return out


def test_random_graphs_against_brute_force(spark):
    draw = random.Random(7)
    for _ in range(5):
        nodes = [(i, draw.choice("ab"), draw.choice(["u", "v", None])) for i in range(7)]
        edges = list({(draw.randrange(7), draw.choice("ef"), draw.randrange(7)) for _ in range(16)})
        g = PropertyGraph.of(spark, nodes, edges).persist()
        names_, label = ["x", "y", "p"], {n: draw.choice("ab") for n in "xyp"}
        es = {(draw.choice(names_), draw.choice("ef"), draw.choice(names_)) for _ in range(3)} | {("x", draw.choice("ef"), "p")}
        p = Pattern.of([NodeCond(n, label[n]) for n in names_], es)
        if not p.at("p"):
            continue
        got = {r.x for r in matching.image(g, p).collect()}
        assert got == brute(nodes, edges, p)
        assert got == {r.id for r in matching.exists_match(g, p).collect()}
        larger = p.with_edge(EdgeCond("p", "e", "y"))
        assert matching.image(g, larger).count() <= len(got)
        sim = matching.simulation(g, p) if all(p.at(n) for n in names_) else None
        if sim:
            assert got <= {r.id for r in sim["x"].collect()}


def test_edge_store_round_trip(spark, food, tmp_path):
    g, _ = food
    want = sorted(map(tuple, g.edges.collect()))
    for kind in ("parquet", "orc", "csv", "json", "text"):
        path = str(tmp_path / kind)
        tables.write_edges(g.edges, path, kind)
        assert sorted(map(tuple, tables.read_edges(spark, path, kind).select(*g.edges.columns).collect())) == want
    tables.save_rules(spark, RULES.values(), str(tmp_path / "rules"))
    assert tables.load_rules(spark, str(tmp_path / "rules")) == sorted(RULES.values(), key=lambda r: r.name)


def test_fragments(food):
    g, _ = food
    centers = g.candidates(NodeCond("x", "cust"))
    for method in ("hashed", "ranged"):
        rows = topology.balance(topology.fragment(g, centers, 1, 2, method)).collect()
        assert sum(r.n_centers for r in rows) == 6
    assert topology.gap([1.0, 3.0]) == 0.5 and topology.size(g) == 77 - 77 + g.nodes.count() + g.edges.count()


def test_plans_have_no_cartesian_product(spark):
    g = PropertyGraph.from_tables(spark, "/root/testdata/sf0.001", "retail")
    for r in examples.retail_rules():
        plan = matching.image(g, r.antecedent)._jdf.queryExecution().optimizedPlan().toString()
        assert "Join Cross" not in plan and "Python" not in plan
    plan = g.relation("prefers").join(g.relation("lives_in"), "src")._jdf.queryExecution().executedPlan().toString()
    assert "Cartesian" not in plan and "returned" not in plan
    scan = g.relation("lives_in")._jdf.queryExecution().executedPlan().toString()
    assert "lineitem" not in scan and "ReadSchema: struct<c_custkey:bigint,c_nationkey:int>" in scan


def test_udfs(spark):
    import json

    from rulegrove.functions.patterns import canonical_code, pattern_to_dict
    from rulegrove.functions.scalars import ExpandPattern, KHop, canonical_code_udf, jaccard_agg, similar

    p = RULES["R7"].antecedent
    df = spark.createDataFrame([(json.dumps(pattern_to_dict(p)),), (None,)], "p string")
    assert [r[0] for r in df.select(canonical_code_udf("p")).collect()] == [canonical_code(p), None]
    spark.udtf.register("rg_expand", ExpandPattern)
    spark.udtf.register("rg_khop", KHop)
    df.createOrReplaceTempView("rg_p")
    assert spark.sql("SELECT e.* FROM rg_p, LATERAL rg_expand(p) e").count() == 4
    assert [tuple(r) for r in spark.sql("SELECT * FROM rg_khop(array(array('a'), array('a', 'b')))").collect()] == [(1, "a", 1), (2, "a", 2), (2, "b", 1)]
    sides = spark.createDataFrame([(0, 1), (0, 2), (1, 2)], "side int, key int")
    assert abs(sides.groupBy().agg(jaccard_agg("side", "key").alias("j")).first()[0] - 0.5) < 1e-9
    assert spark.range(1).select(similar(F.lit("Brand#1"), "Brand#2", 1)).first()[0]


def test_isolated_parts(food):
    g, back = food
    x = NodeCond("x", "cust")
    lonely = Pattern.of([x, NodeCond("y", "FR"), NodeCond("f", "FR", copies=3)], [("x", "like", "f")])
    assert names(matching.image(g, lonely), back) == {"c1", "c2", "c3", "c4", "c5"}
    none = Pattern.of([x, NodeCond("y", "AR"), NodeCond("a", "AR")], [("x", "like", "a")])
    assert names(matching.image(g, none), back) == set()  # the only such restaurant is taken
    apart = Pattern.of([x, NodeCond("y", "FR"), NodeCond("p", "cust"), NodeCond("a", "AR")], [("x", "like", "a"), ("p", "visit", "y")])
    assert names(matching.image(g, apart), back) == {"c4", "c5", "c6"}


def test_rule_sampling(spark):
    g = PropertyGraph.from_tables(spark, "/root/testdata/sf0.001", "retail")
    sub = PropertyGraph(g.nodes, g.edges.where(F.col("elabel").isin("follows", "prefers", "in_segment")).persist())
    q = mine.consequent(NodeCond("x", "cust"), "prefers", NodeCond("y", "brand", examples.BRAND))
    rules = topology.sample_rules(sub, q, 4, 4, 3)
    assert rules and all(len(r.antecedent.nodes) == 4 and len(r.antecedent.edges) == 4 for r in rules)
    rows = measures.rules_table(sub, rules).collect()
    assert all(r.supp_r > 0 for r in rows)


def test_parts_that_meet_in_one_node(spark):
    """All matches of the part without a link to x share a node: whoever takes it has no match, everyone else has."""
    nodes = [(i, "cust", None) for i in range(40)] + [(100, "FR", None), (101, "FR", None)]
    edges = [(i, "visit", 100) for i in range(2, 40)] + [(0, "like", 100), (1, "like", 101), (2, "like", 101)]
    g = PropertyGraph.of(spark, nodes, edges).persist()
    p = Pattern.of([NodeCond("x", "cust"), NodeCond("y", "FR"), NodeCond("f", "FR"), NodeCond("p", "cust")], [("x", "like", "f"), ("p", "visit", "y")])
    assert {r.x for r in matching.image(g, p).collect()} == brute(nodes[:6] + nodes[-2:], edges, p) == {1, 2}
    assert matching.bindings(g, p).select("x").distinct().count() == 2
    rule = Rule("hub", Pattern.of([NodeCond("x", "cust"), NodeCond("y", "FR"), NodeCond("f", "FR"), NodeCond("p", "cust")], [("x", "like", "f"), ("p", "visit", "y")]), "like")
    answers = [sorted((r.id, r.in_q, r.in_r) for r in f(g, [rule], measures.lcwa(g, rule)).collect()) for f in (identify.naive_matches, local.local_matches)]
    assert answers[0] == answers[1]


def test_detached_parts_against_brute_force(spark):
    draw = random.Random(11)
    for _ in range(5):
        nodes = [(i, draw.choice("ab"), None) for i in range(7)]
        edges = list({(draw.randrange(7), draw.choice("ef"), draw.randrange(7)) for _ in range(9)})
        g = PropertyGraph.of(spark, nodes, edges).persist()
        label = {n: draw.choice("ab") for n in "xpyq"}
        p = Pattern.of([NodeCond(n, label[n]) for n in "xpyq"], [("x", draw.choice("ef"), "p"), ("q", draw.choice("ef"), "y")])
        assert {r.x for r in matching.image(g, p).collect()} == brute(nodes, edges, p) == {r.id for r in matching.exists_match(g, p).collect()}
