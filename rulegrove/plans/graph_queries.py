"""Registered queries of the graph methods on the given tables; outputs carry business keys."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.patterns import NodeCond, Pattern, Rule, radius
from ..operators import diversify, experiments, identify, local, matching, measures, mine, sketches, topology
from ..sources import examples
from ..sources.graph import PropertyGraph, key_of

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
CUST = NodeCond("x", "cust")
P = NodeCond("p", "cust")
BRAND = NodeCond("y", "brand", examples.BRAND)
ETA = 1.0
#: Smallest support of mined rules, as a share of the candidates.
SIGMA_SHARE = 0.01


def query(view: str) -> Callable:
    """Registers f(g) or f(g, spark, folder) under its own name on a view of the tables."""

    def add(f: Callable) -> Callable:
        QUERIES[f.__name__] = lambda spark, folder: f(PropertyGraph.from_tables(spark, folder, view))
        return f

    return add


STORED = ("follows", "prefers", "in_segment", "lives_in", "buys")


def stored_query(*relations: str) -> Callable:
    """As query("retail"), on the given relations written once: the plans read them several times."""

    def add(f: Callable) -> Callable:
        QUERIES[f.__name__] = lambda spark, folder: f(topology.stored(PropertyGraph.from_tables(spark, folder, "retail"), relations))
        return f

    return add


def k(name: str, alias: str | None = None):
    return key_of(F.col(name)).alias(alias or name)


def six(name: str):
    return F.round(name, 6).alias(name)


def union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


@query("retail")
def g_nodes_by_label(g):
    return topology.label_stats(g)


@query("retail")
def g_edges_by_label(g):
    return topology.edge_stats(g)


@query("retail")
def g_follows(g):
    return g.relation("follows").select(k("src", "x"), k("dst", "px"))


@query("retail")
def g_degree_hist(g):
    return topology.degree_histogram(topology.subgraph(g, F.col("elabel").isin("follows", "prefers")))


@query("retail")
def g_top_edge_patterns(g):
    return topology.top_edge_patterns(g, 20)


@query("retail")
def g_induced_nation(g):
    near = g.relation("lives_in").join(g.nodes.where(F.col("value").isin("NATION_1", "NATION_2", "NATION_3")).select(F.col("id").alias("dst")), "dst", "left_semi")
    sub = topology.induced(g, near.select(F.col("src").alias("id")))
    return sub.relation("follows").select(k("src", "x"), k("dst", "px"))


def _small(g: PropertyGraph) -> PropertyGraph:
    """Relations of bounded fan-out, on which two hops stay readable."""
    return topology.subgraph(g, F.col("elabel").isin("follows", "prefers", "in_segment"))


def _hop(g: PropertyGraph, seeds: DataFrame, r: int) -> DataFrame:
    return topology.neighbourhood_counts(_small(g), seeds.select("id"), r).select(k("center", "x"), "label", "n")


@query("retail")
def g_hop1(g):
    return _hop(g, g.nodes.where("label = 'cust'").where(key_of(F.col("id")) % 50 == 0), 1)


@stored_query(*STORED[:3])
def g_hop2(g):
    """Around every customer."""
    return _hop(g, g.nodes.where("label = 'cust'"), 2)


@query("retail")
def g_descendants(g):
    segment = g.relation("in_segment")
    same = g.relation("follows").join(segment.select(F.col("src"), F.col("dst").alias("s")), "src").join(segment.select(F.col("src").alias("dst"), F.col("dst").alias("s")), ["dst", "s"]).select("src", "dst")
    seeds = g.nodes.where("label = 'cust'").where(key_of(F.col("id")) % 50 == 0).select("id")
    return topology.descendants(same, seeds, 3).select(k("seed", "x"), k("id", "y"), F.col("hops").cast("long").alias("hops"))


@query("retail")
def g_fragment_balance(g):
    centers = g.nodes.where("label = 'cust'").select("id")
    sizes = topology.neighbour_edges(_small(g), centers, 1).groupBy("center").agg(F.count("*").alias("n_edges"))
    return topology.balance(sizes.withColumn("frag", key_of(F.col("center")) % 2))


@query("retail")
def g_neighbour_edges(g):
    seeds = g.nodes.where("label = 'cust'").where(key_of(F.col("id")) % 50 == 0).select("id")
    return topology.neighbour_edges(topology.subgraph(g, F.col("elabel") == "follows"), seeds, 1).groupBy("center").agg(F.count("*").alias("n_edges")).select(k("center", "x"), "n_edges")


@query("placed")
def g_synthetic(g):
    """Edges by relation of the graph of many labels."""
    return topology.edge_stats(g)


def _edge(elabel: str, a: str, b: str) -> Pattern:
    return Pattern.of([NodeCond("x", a), NodeCond("y", b)], [("x", elabel, "y")])


@query("retail")
def p_match_count(g):
    rows = [(label, measures.match_count(g, _edge(e, "cust", label)), g.nodes.where("label = 'cust'").count()) for e, label in (("prefers", "brand"), ("follows", "cust"))]
    return g.spark.createDataFrame(rows, "label string, n_matches bigint, n_nodes bigint")


@query("retail")
def p_support_edge(g):
    """Support of every one-edge pattern from a customer, in one pass."""
    return g.edges.where("src_label = 'cust'").groupBy("elabel").agg(F.count_distinct("src").alias("supp"))


def _x(g: PropertyGraph, nodes, edges) -> DataFrame:
    return matching.image(g, Pattern.of([CUST, *nodes], edges, y=nodes[-1].name)).select(k("x"))


@query("retail")
def p_support_triangle(g):
    return _x(g, [P, NodeCond("r", "cust")], [("x", "follows", "p"), ("p", "follows", "r"), ("r", "follows", "x")])


@stored_query("follows")
def p_support_square(g):
    """Two followees with a common followee: twins that lead on, counted instead of paired."""
    return _x(g, [NodeCond("p", "cust", copies=2), NodeCond("s", "cust")], [("x", "follows", "p"), ("p", "follows", "s")])


@query("retail")
def p_support_path3(g):
    p = Pattern.of([CUST, P, NodeCond("r", "cust"), NodeCond("s", "cust")], [("x", "follows", "p"), ("p", "follows", "r"), ("r", "follows", "s")], y="s")
    return matching.image(g, p).agg(F.count("*").alias("supp"))


@query("retail")
def p_exists_match(g):
    """Candidates with a match, found by folding the pattern's leaves into semi joins."""
    p = Pattern.of([CUST, P, NodeCond("n", "nation"), NodeCond("t", "part"), NodeCond("b", "brand", "Brand#2")], [("x", "follows", "p"), ("p", "prefers", "b"), ("x", "lives_in", "n"), ("x", "returned", "t")], y="n")
    return matching.exists_match(g, p).select(k("id", "x"))


@query("retail")
def p_twins_parts(g):
    shared = matching.bindings(g, Pattern.of([CUST, P, NodeCond("t", "part")], [("x", "follows", "p"), ("x", "buys", "t"), ("p", "buys", "t")], y="t"))
    return shared.groupBy("x", "p").agg(F.count_distinct("t").alias("n_shared")).where("n_shared >= 2").select(k("x"), k("p", "px"), "n_shared")


@query("docs")
def p_twins_lines(g):
    lines = g.relation("contains")
    a, b = lines.select(F.col("src").alias("a"), "dst"), lines.select(F.col("src").alias("b"), "dst")
    two = a.join(b, "dst").where("a <> b").groupBy("a", "b").agg(F.count("*").alias("n")).where("n >= 2")
    return two.groupBy("a").agg(F.max("n").alias("n_shared")).select(k("a", "doc_id"), "n_shared")


@query("retail")
def p_isolated_y(g):
    p = Pattern.of([CUST, NodeCond("y", "brand"), NodeCond("b", "brand", "Brand#2")], [("x", "prefers", "b")])
    return matching.image(g, p).agg(F.count("*").alias("supp"))


RETURNED = Rule("returned", Pattern.of([CUST, NodeCond("y", "part"), P], [("x", "follows", "p"), ("p", "returned", "y")]), "returned")


@query("retail")
def p_unbound_y(g):
    row = (measures.support(g, RETURNED.antecedent), measures.rule_support(g, RETURNED), matching.image(g, RETURNED.antecedent).withColumnRenamed("x", "id").join(measures.lcwa(g, RETURNED).where("cls = 'P'"), "id", "left_semi").count())
    return g.spark.createDataFrame([row], "supp_q bigint, supp_r bigint, wrong_r bigint")


@query("retail")
def p_similarity_node(g):
    """x and a customer of the same nation with a balance within 100 of x's: bucketed balances make it an equi join."""
    cust = g.nodes.where("label = 'cust'").select("id", "number").join(g.relation("lives_in").select(F.col("src").alias("id"), F.col("dst").alias("n")), "id")
    a = cust.select(F.col("id").alias("x"), "n", F.col("number").alias("u"), F.explode(F.array(*[F.floor(F.col("number") / 100) + i for i in (-1, 0, 1)])).alias("w"))
    b = cust.select(F.col("id").alias("px"), "n", F.col("number").alias("v"), F.floor(F.col("number") / 100).alias("w"))
    return a.join(b, ["n", "w"]).where("x <> px AND abs(u - v) <= 100").select(k("x"), k("px"))


@query("retail")
def p_predicate_node(g):
    """A node condition that is a test on the node: big parts only."""
    big = NodeCond("t", "part", predicate=lambda c: c("number") >= 40)
    return _x(g, [big], [("x", "returned", "t")])


@query("retail")
def p_subsumption_chain(g):
    nodes, edges = [CUST, P, BRAND, NodeCond("s", "segment")], [("x", "follows", "p"), ("p", "prefers", "y"), ("x", "in_segment", "s"), ("p", "in_segment", "s")]
    chain = [(1, 1), (2, 2), (3, 3), (3, 4)]
    rows = []
    for step, (n, e) in enumerate(chain, 1):
        names = {"x"} | {z for edge in edges[:e] for z in (edge[0], edge[2])}
        p = Pattern.of([c for c in nodes if c.name in names], edges[:e], y=sorted(names - {"x"})[0])
        rows.append((step, measures.support(g, p)))
    return g.spark.createDataFrame(rows, "step bigint, supp bigint")


@query("retail")
def s_lcwa_retail(g):
    return measures.lcwa(g, examples.retail_rules()[0]).select(k("id", "x"), "cls")


@query("docs")
def s_lcwa_docs(g):
    return measures.lcwa(g, examples.docs_rules()[0]).select(k("id", "doc_id"), "cls")


def _rounded(rows: DataFrame) -> DataFrame:
    return rows.select("rule", "supp_r", "supp_q", "supp_qn", six("conf"), six("pca"), six("std"))


@stored_query(*STORED)
def s_rule_table_retail(g):
    return _rounded(measures.rules_table(g, examples.retail_rules()))


@query("docs")
def s_rule_table_docs(g):
    return _rounded(measures.rules_table(g, examples.docs_rules()))


@query("retail")
def s_image_mni(g):
    rules = {r.name: r for r in examples.retail_rules()}
    rows = [(n, measures.mni_support(g, rules[n].antecedent), measures.mni_support(g, rules[n].whole)) for n in ("follows", "follows_segment")]
    return g.spark.createDataFrame(rows, "rule string, mni_q bigint, mni_r bigint")


@query("retail")
def s_iconf(g):
    rules = {r.name: r for r in examples.retail_rules()}
    rows = []
    for n in ("follows", "follows_segment"):
        value = measures.image_confidence(g, rules[n])["iconf"]
        rows.append((n, None if value is None else round(value, 6)))
    return g.spark.createDataFrame(rows, "rule string, iconf double")


@query("retail")
def s_trivial(g):
    void = Rule("void", Pattern.of([CUST, NodeCond("y", "brand", "no such brand"), NodeCond("s", "segment", "BUILDING")], [("x", "in_segment", "s")]), "prefers")
    rare = Rule("rare", Pattern.of([CUST, BRAND, NodeCond("s", "segment", "no such segment")], [("x", "in_segment", "s")]), "prefers")
    return union([measures.rules_table(g, [r]).select("rule", F.col("trivial").alias("kind")) for r in (void, rare, examples.retail_rules()[0])])


@query("retail")
def s_uconf(g):
    rule = examples.retail_rules()[2]
    sub = topology.subgraph(g, F.col("elabel").isin("follows", "prefers", "in_segment"))
    u = measures.upper_support(sub, rule)
    n = measures.lcwa(g, rule).groupBy("cls").count().collect()
    c = {r["cls"]: r["count"] for r in n}
    return g.spark.createDataFrame([(rule.name, u, round(u * c.get("N", 0) / c["P"], 6) if c.get("P") else None)], "rule string, usupp bigint, uconf double")


@query("retail")
def s_multi_predicates(g):
    """Positives and negatives of every brand as a consequent, in one aggregation."""
    told = g.relation("prefers").join(g.nodes.select(F.col("id").alias("dst"), F.col("value").alias("brand")), "dst")
    every = told.agg(F.count_distinct("src").alias("n"))
    return told.groupBy("brand").agg(F.count_distinct("src").alias("supp_pos")).join(F.broadcast(every)).select("brand", "supp_pos", (F.col("n") - F.col("supp_pos")).alias("supp_neg"))


ONE_EDGE = (("follows", "cust"), ("in_segment", "segment"), ("lives_in", "nation"), ("prefers", "brand"), ("buys", "part"), ("returned", "part"))


def one_edge_rules(g: PropertyGraph, classes: DataFrame | None = None, brand: str = examples.BRAND) -> DataFrame:
    """(rule, supp_r, supp_q, supp_qn, supp_pos, supp_neg, conf) of every antecedent of one edge from x, value-bound where the end has a value: the first growth step, counted in one aggregation."""
    classes = measures.lcwa(g, examples.retail_rules(brand)[0]) if classes is None else classes
    ends = g.edges.where(F.col("src_label") == "cust").join(g.nodes.select(F.col("id").alias("dst"), "value"), "dst")
    ends = ends.where(F.coalesce(F.col("value") != brand, F.lit(True)) | (F.col("elabel") != "prefers"))
    named = ends.withColumn("end", F.explode(F.when(F.col("value").isNull(), F.array(F.col("dst_label"))).otherwise(F.array(F.col("dst_label"), F.concat("dst_label", F.lit("="), "value")))))
    keys = named.select(F.col("src").alias("id"), F.concat("elabel", F.lit(":"), "end").alias("rule")).distinct()
    totals = classes.agg(F.count_if(F.col("cls") == "P").alias("supp_pos"), F.count_if(F.col("cls") == "N").alias("supp_neg"))
    out = keys.join(classes, "id").groupBy("rule").agg(F.count_if(F.col("cls") == "P").alias("supp_r"), F.count("*").alias("supp_q"), F.count_if(F.col("cls") == "N").alias("supp_qn")).join(F.broadcast(totals))
    c = [F.col(z) for z in ("supp_r", "supp_qn", "supp_q", "supp_pos", "supp_neg")]
    return out.withColumn("conf", measures.confidence(*c)).withColumn("pca", measures.confidence(*c, metric="pca"))


@query("retail")
def d_grow_radius1(g):
    return one_edge_rules(g).where("supp_r > 0").select("rule", "supp_r", "supp_q", "supp_qn", six("conf"))


@query("retail")
def d_grow_radius2(g):
    """x follows p, and one edge at p."""
    classes = measures.lcwa(g, examples.retail_rules()[0])
    ends = g.edges.where(F.col("src_label") == "cust").where(F.col("elabel").isin("in_segment", "prefers")).join(g.nodes.select(F.col("id").alias("dst"), "value"), "dst")
    near = g.relation("follows").select(F.col("src").alias("id"), F.col("dst").alias("src")).join(ends, "src")
    keys = near.select("id", F.concat(F.lit("follows>"), "elabel", F.lit(":"), "dst_label", F.lit("="), "value").alias("rule")).distinct()
    totals = classes.agg(F.count_if(F.col("cls") == "P").alias("supp_pos"), F.count_if(F.col("cls") == "N").alias("supp_neg"))
    out = keys.join(classes, "id").groupBy("rule").agg(F.count_if(F.col("cls") == "P").alias("supp_r"), F.count("*").alias("supp_q"), F.count_if(F.col("cls") == "N").alias("supp_qn")).join(F.broadcast(totals))
    c = [F.col(z) for z in ("supp_r", "supp_qn", "supp_q", "supp_pos", "supp_neg")]
    return out.withColumn("conf", measures.confidence(*c)).select("rule", "supp_r", "supp_q", "supp_qn", six("conf"))


@query("retail")
def d_mine_topk_r1(g):
    from pyspark.sql import Window

    rows = one_edge_rules(g).where("supp_r > 0 AND conf IS NOT NULL").orderBy(F.round("conf", 6).desc(), "rule").limit(10)
    return rows.select(F.row_number().over(Window.partitionBy(F.lit(0)).orderBy(F.round("conf", 6).desc(), "rule")).cast("long").alias("rk"), "rule", six("conf"))


def _matches(g: PropertyGraph) -> DataFrame:
    """(rule, id): match sets of the retail rules, written once."""
    rules = examples.retail_rules()
    pos = measures.lcwa(g, rules[0]).where("cls = 'P'").select("id").checkpoint()
    return union([matching.image(g, r.antecedent if measures.settled(g, r) else r.whole, start=pos).select(F.lit(r.name).alias("rule"), F.col("x").alias("id")) for r in rules]).checkpoint()


@stored_query(*STORED)
def d_diff_pairs(g):
    return diversify.rule_diff(_matches(g)).select("rule_i", "rule_j", "inter", "uni", six("diff"))


def _scores(g: PropertyGraph, k_rules: int, lam: float = 0.5) -> diversify.Scores:
    """Scores of the eight retail rules: one row for each rule and each pair of them."""
    rules = examples.retail_rules()
    classes = measures.lcwa(g, rules[0]).checkpoint()
    matches = measures.all_matches(g, rules, classes).checkpoint()
    table = measures.rules_table(g, rules, classes, matches).collect()
    diffs = {(r["rule_i"], r["rule_j"]): r["diff"] for r in diversify.rule_diff(matches.where("in_r").select("rule", "id")).collect()}
    n = float(table[0]["supp_pos"] * table[0]["supp_neg"])
    return diversify.Scores({r["rule"]: r["conf"] for r in table}, lambda a, b: diffs[min(a, b), max(a, b)], n, k_rules, lam)


@stored_query(*STORED)
def d_pair_scores(g):
    scores = _scores(g, 2)
    return g.spark.createDataFrame([(a, b, round(v, 6)) for v, a, b in diversify.ranked(scores, scores.conf)], "rule_i string, rule_j string, score double")


@stored_query(*STORED)
def d_objective(g):
    """Objective of all eight rules together."""
    scores = _scores(g, 8)
    return g.spark.createDataFrame([(round(scores.objective(scores.conf), 6), len(diversify.ranked(scores, scores.conf)))], "objective double, n_pairs bigint")


@stored_query(*STORED)
def d_best_pair(g):
    """The greedy choice of two rules, which for two is the best one."""
    scores = _scores(g, 2)
    a, b = sorted(diversify.greedy(scores, scores.conf))
    assert [a, b] == sorted(diversify.exact(scores, scores.conf)), "greedy and exact choice of two differ"
    return g.spark.createDataFrame([(a, b, round(scores.pair(a, b), 6))], "rule_i string, rule_j string, score double")


@query("retail")
def d_frequent_edges(g):
    """Edge patterns by the smaller number of distinct ends; the first step without a consequent."""
    out = g.edges.groupBy("src_label", "elabel", "dst_label").agg(F.least(F.count_distinct("src"), F.count_distinct("dst")).alias("mni"))
    return out.where("mni >= 10").select(F.concat_ws("-", "src_label", "elabel", "dst_label").alias("pattern"), "mni")


@query("retail")
def d_estimate_params(g):
    out = measures.estimate_params(g, one_edge_rules(g).where("supp_r > 0"))
    return out.select(F.posexplode("supp_r").alias("i", "supp_r"), "conf").select(F.element_at(F.array(*map(F.lit, (10, 50, 90))), F.col("i") + 1).cast("long").alias("percentile"), "supp_r", F.round(F.element_at("conf", F.col("i") + 1), 6).alias("conf"))


VOCABULARY = (("cust", "follows", "cust"), ("cust", "prefers", "brand"), ("cust", "in_segment", "segment"), ("cust", "lives_in", "nation"))
#: One edge a round at radius 2: every match is a binding, and a customer with a dozen followees has too many of more edges.
MINE = mine.Options(vocabulary=VOCABULARY, bind_labels=("segment",), max_new_edges=1)


def _sigma(g: PropertyGraph) -> int:
    return max(2, int(SIGMA_SHARE * g.nodes.where("label = 'cust'").count()))


def _target() -> Rule:
    return mine.consequent(CUST, "prefers", BRAND)


@stored_query(*STORED[:4])
def d_mine_diverse(g):
    return mine.mine_diverse(g, _target(), _sigma(g), 4, 2, 0.5, MINE).table(g)


@stored_query(*STORED[:4])
def d_mine_diverse_wide(g):
    """Radius 1 with two edges a round: mutual followers, triangles with y, pairs of conditions."""
    return mine.mine_diverse(g, _target(), _sigma(g), 4, 1, 0.5, replace(MINE, max_new_edges=2)).table(g)


def _found(g: PropertyGraph, d: int, edges: int) -> DataFrame:
    """Every rule that the miner finds at radius d with so many edges a round, with its figures."""
    opts = mine.Options(vocabulary=VOCABULARY[:3], bind_labels=("segment",), max_new_edges=edges)
    return mine.figures(g, mine.mine_plain(g, _target(), _sigma(g), 4, d, 0.5, opts)).select("rule", "supp_r", "supp_qn", six("conf"))


@stored_query(*STORED[:3])
def d_mine_rules_r1(g):
    return _found(g, 1, 2)


@stored_query(*STORED[:3])
def d_mine_rules_r2(g):
    return _found(g, 2, 1)


@stored_query(*STORED[:4])
def d_mine_plain(g):
    return mine.mine_plain(g, _target(), _sigma(g), 4, 2, 0.5, MINE).table(g)


@stored_query(*STORED[:4])
def d_two_phase(g):
    return mine.discover_then_diversify(g, _target(), _sigma(g), 4, 2, 0.5, MINE).table(g)


@stored_query(*STORED[:4])
def d_mine_auto(g):
    out = mine.mine_diverse_auto(g, 1, _sigma(g), 2, 1, 0.5, MINE, elabel="prefers")
    return union([r.table(g).withColumn("consequent", F.lit(n)) for n, r in sorted(out.items())])


@query("retail")
def d_frequent_patterns(g):
    sub = PropertyGraph(g.nodes, g.edges.where(F.col("elabel").isin("follows", "in_segment")).persist())
    rows = [(", ".join(f"{e.src}-{e.elabel}>{e.dst}" for e in sorted(p.edges)), n, all(e.elabel == "follows" for e in p.edges)) for p, n in mine.frequent_patterns(sub, 10, 2)]
    return g.spark.createDataFrame(rows, "pattern string, mni bigint, follows_only boolean")


def _identified(method: str, output: str = "antecedent") -> Query:
    def run(spark: SparkSession, folder: str) -> DataFrame:
        g = topology.stored(PropertyGraph.from_tables(spark, folder, "retail"), STORED)
        out = identify.identify(g, examples.retail_rules(), ETA, method, output)
        return out.select(k("id", "x"), F.col("n_rules").cast("long").alias("n_rules"), six("best_conf"))

    return run


for _m in identify.METHODS:
    QUERIES[f"i_{_m}"] = _identified(_m)
QUERIES["i_join_rule_output"] = _identified("join", "rule")


@stored_query(*STORED)
def i_decide(g):
    return g.spark.createDataFrame([(identify.decide(g, examples.retail_rules(), ETA),)], "answer boolean")


@stored_query(*STORED[:3])
def i_recommend(g):
    y = NodeCond("y", "brand")
    rules = [Rule("follows_any", Pattern.of([CUST, P, y], [("x", "follows", "p"), ("p", "prefers", "y")]), "prefers"), Rule("segment_any", Pattern.of([CUST, P, y, NodeCond("s", "segment")], [("x", "follows", "p"), ("p", "prefers", "y"), ("x", "in_segment", "s"), ("p", "in_segment", "s")]), "prefers")]
    measured = [Rule(r.name, Pattern(tuple(BRAND if n.name == "y" else n for n in r.antecedent.nodes), r.antecedent.edges), "prefers") for r in rules]
    return identify.recommend(g, rules, ETA, 3, measured).select(k("id", "x"), "item", "rule", six("conf"), F.col("rk").cast("long").alias("rk"))


@query("retail")
def i_cfd_like(g):
    rule = identify.dependency_rule("cfd", CUST, BRAND, "prefers", [("in_segment", "segment"), ("lives_in", "nation")], "follows")
    return matching.image(g, rule.antecedent).select(k("x"))


@query("retail")
def i_itemset(g):
    rules = [identify.itemset_rule(f"{a}+{b}", CUST, [a, b], examples.BRAND, "prefers", "brand") for a, b in (("Brand#2", "Brand#3"), ("Brand#4", "Brand#5"))]
    return measures.rules_table(g, rules).select("rule", "supp_r", "supp_qn", six("conf"))


@query("docs")
def i_fraud_like(g):
    """Documents that share two lines with a low-quality document."""
    p = Pattern.of([NodeCond("x", "doc"), NodeCond("y", "quality", "0"), NodeCond("p", "doc"), NodeCond("l", "line", copies=2)], [("x", "contains", "l"), ("p", "contains", "l"), ("p", "is_a", "y")])
    return matching.image(g, p).select(k("x", "doc_id"))


@query("retail")
def i_multi_consequent(g):
    x, y, t = CUST, BRAND, NodeCond("t", "part")
    antecedent = Pattern.of([x, y, P], [("x", "follows", "p"), ("p", "prefers", "y")])
    wanted = Pattern.of([x, y, t], [("x", "prefers", "y"), ("x", "returned", "t"), ("t", "made_by", "y")])
    return identify.multi_confidence(g, "follows_returns", antecedent, wanted).select("rule", "supp_r", "supp_qn", six("conf"))


def _sketch_graph(g: PropertyGraph) -> tuple[PropertyGraph, DataFrame]:
    return _small(g), g.nodes.where("label = 'cust'").where(key_of(F.col("id")) % 50 == 0).select("id")


@query("retail")
def k_sketch1(g):
    sub, ids = _sketch_graph(g)
    return sketches.hop_sketch(sub, ids, 1).select(k("id", "x"), F.col("hop").cast("long").alias("hop"), "label", F.col("cnt").alias("n"))


@stored_query(*STORED[:3])
def k_sketch2(g):
    sub, ids = _sketch_graph(g)
    return sketches.hop_sketch(sub, ids, 2).select(k("id", "x"), F.col("hop").cast("long").alias("hop"), "label", F.col("cnt").alias("n"))


@query("retail")
def k_sketch_upper(g):
    sub, ids = _sketch_graph(g)
    return sketches.hop_sketch(sub, ids, 1, "upper").select(k("id", "x"), "label", F.col("cnt").alias("n"))


K_PATTERN = Pattern.of([CUST, BRAND, NodeCond("p", "cust"), NodeCond("r", "cust"), NodeCond("s", "segment")], [("x", "follows", "p"), ("x", "follows", "r"), ("x", "in_segment", "s"), ("x", "prefers", "y")])


@query("retail")
def k_filter(g):
    sub, ids = _sketch_graph(g)
    return sketches.sketch_filter(sub, ids, K_PATTERN, 1).select(k("id", "x"), "keep")


@query("retail")
def k_rank(g):
    sub, ids = _sketch_graph(g)
    return sketches.sketch_score(sub, ids, K_PATTERN, 1).select(k("id", "x"), "score", F.col("rk").cast("long").alias("rk"))


M_PATTERN = Pattern.of([CUST, NodeCond("y", "brand", "Brand#2"), P], [("x", "follows", "p"), ("p", "prefers", "y")])


@stored_query("follows", "prefers")
def m_simulation(g):
    sets = matching.simulation(g, M_PATTERN)
    return union([v.select(F.lit(u).alias("u"), k("id", "x")) for u, v in sets.items() if u != "y"])


def _parity(g: PropertyGraph, r: int) -> PropertyGraph:
    """The part of the graph whose customers have keys of this parity."""
    ok = lambda end, label: (F.col(label) != "cust") | (key_of(F.col(end)) % 2 == r)
    return PropertyGraph(g.nodes.where((F.col("label") != "cust") | (key_of(F.col("id")) % 2 == r)), g.edges.where(ok("src", "src_label") & ok("dst", "dst_label")))


@query("retail")
def c_precision_top(g):
    """Rules of one edge ranked on the even customers by each metric; mean share of right predictions on the odd ones."""
    from pyspark.sql import Window

    first, second = (one_edge_rules(_parity(g, r)) for r in (0, 1))
    prec = second.select("rule", (F.col("supp_r") / F.col("supp_q")).alias("prec"))
    out = []
    for metric in ("conf", "pca"):
        rank = Window.partitionBy(F.lit(0)).orderBy(F.round(metric, 6).desc(), "rule")  # over rules, not data
        top = first.where("supp_r > 0").where(F.col(metric).isNotNull()).withColumn("rk", F.row_number().over(rank)).join(prec, "rule", "left").fillna(0.0, ["prec"])
        out += [top.where(F.col("rk") <= n).agg(F.round(F.avg("prec"), 6).alias("prec")).select(F.lit(metric).alias("metric"), F.lit(n).cast("long").alias("top"), "prec") for n in (10, 30)]
    return union(out)


@query("retail")
def c_candidates(g):
    rows = one_edge_rules(g)
    sigma = _sigma(g)
    return rows.agg(F.count("*").alias("generated"), F.count_if(F.col("supp_r") >= sigma).alias("kept"), F.count_if((F.col("supp_r") >= sigma) & (F.col("supp_qn") == 0)).alias("logic")).select(
        F.explode(F.array(*[F.struct(F.lit(n).alias("step"), F.col(n).alias("n")) for n in ("generated", "kept", "logic")])).alias("r")).select("r.step", "r.n")


@stored_query(*STORED[:3])
def c_checks(g):
    """Pattern checks by method: one search a candidate against two in full."""
    rules = examples.retail_rules()[2:4]
    classes = measures.lcwa(g, rules[0])
    out = []
    for name, kernel, two in (("two_checks", "enumerate", True), ("local", "enumerate", False), ("guided", "guided", False)):
        out.append(local.local_matches(g, rules, classes, kernel, two).agg(F.sum("checks").alias("checks"), F.sum("steps").alias("steps")).select(F.lit(name).alias("method"), "checks", "steps"))
    return union(out)


@query("activity")
def x_activity_edges(g):
    return topology.edge_stats(g)


@query("web")
def x_web_links(g):
    value = g.nodes.select(F.col("id").alias("dst"), F.col("value").alias("host"))
    return g.relation("on").join(value, "dst").join(g.relation("links").withColumnRenamed("dst", "href"), "src").groupBy("host").agg(F.count("*").alias("n_links"))


@query("dialogue")
def x_dialogue_chain(g):
    """Supports of reply chains of one to five turns."""
    rows = []
    for d in range(1, 6):
        nodes = [NodeCond("x", "turn"), *[NodeCond(f"t{i}", "turn") for i in range(1, d + 1)]]
        names = [n.name for n in nodes]
        rows.append((d, measures.support(g, Pattern.of(nodes, [(a, "next", b) for a, b in zip(names, names[1:], strict=False)], y=f"t{d}"))))
    return g.spark.createDataFrame(rows, "d bigint, supp bigint")


@query("vectors")
def x_vectors_near(g):
    return g.relation("near").select(k("src", "vec_id"), k("dst", "near_id"))


@query("docs")
def x_docs_twins(g):
    return g.relation("shares").groupBy("src").agg(F.count("*").alias("n_docs")).select(k("src", "doc_id"), "n_docs")


@query("retail")
def w_case_studies(g):
    """Followers in a triangle, mutual followers and same nation with same segment, each with a shared brand."""
    y, r = BRAND, NodeCond("r", "cust")
    triangle = Rule("triangle", Pattern.of([CUST, P, r, y], [("x", "follows", "p"), ("p", "follows", "r"), ("r", "follows", "x"), ("p", "prefers", "y"), ("r", "prefers", "y")]), "prefers")
    mutual = Rule("mutual_segment", Pattern.of([CUST, P, y, NodeCond("s", "segment")], [("x", "follows", "p"), ("p", "follows", "x"), ("p", "prefers", "y"), ("x", "in_segment", "s"), ("p", "in_segment", "s")]), "prefers")
    home = identify.dependency_rule("nation_segment", CUST, y, "prefers", [("in_segment", "segment"), ("lives_in", "nation")], "follows")
    return _rounded(measures.rules_table(g, [triangle, mutual, home]))


SAMPLED = ("follows", "prefers", "in_segment", "lives_in")


def _customers(spark: SparkSession, folder: str) -> PropertyGraph:
    g = PropertyGraph.from_tables(spark, folder, "retail")
    return PropertyGraph(g.nodes, g.edges.where(F.col("elabel").isin(*SAMPLED))).persist()


def w_sampled_rules(spark: SparkSession, folder: str) -> DataFrame:
    """Up to 24 rules of five nodes and eight edges, drawn from real surroundings."""
    rules = topology.sample_rules(_customers(spark, folder), _target(), 5, 8, 24)
    rows = [(r.name, len(r.antecedent.nodes), len(r.antecedent.edges), radius(r.whole, r.antecedent.x), ", ".join(f"{e.src}-{e.elabel}>{e.dst}" for e in sorted(r.antecedent.edges))) for r in rules]
    return spark.createDataFrame(rows, "rule string, n_nodes bigint, n_edges bigint, radius bigint, pattern string")


def w_identify_sampled(spark: SparkSession, folder: str) -> DataFrame:
    """Entities by four and eight sampled rules of five nodes and eight edges, at bounds from 0.5 to 1.5."""
    g = _customers(spark, folder)
    return experiments.sweep_identification(g, topology.sample_rules(g, _target(), 5, 8, 8), (4, 8), (0.5, 1.0, 1.5), "size (5,8)")


def w_identify_radius(spark: SparkSession, folder: str) -> DataFrame:
    """Entities by rules drawn within one to three hops."""
    return experiments.vary_rule_radius(_customers(spark, folder), _target(), (1, 2, 3), 0.5, 4, 4, 4)


def w_identify_synthetic(spark: SparkSession, folder: str) -> DataFrame:
    return experiments.identify_synthetic(spark, ((5000, 10000), (10000, 20000), (20000, 40000)), 0.1, 8)


QUERIES |= {"w_sampled_rules": w_sampled_rules, "w_identify_sampled": w_identify_sampled, "w_identify_radius": w_identify_radius, "w_identify_synthetic": w_identify_synthetic}


MINING_COLUMNS = ("setting", "method", "chosen", "rounds", "generated", "below_sigma", "verified", "pruned")


@query("retail")
def w_vary_sigma(g):
    """Fewer candidates with a larger bound; seconds are left to bench.py."""
    n = g.nodes.where("label = 'cust'").count()
    return experiments.vary_sigma(g.persist(), _target(), [max(1, int(n * s)) for s in (0.01, 0.02, 0.04)], 4, 1, MINE, plain=False).select(*MINING_COLUMNS)


@query("retail")
def w_vary_k(g):
    return experiments.vary_k(g.persist(), _target(), _sigma(g), (2, 5, 10), 1, MINE).select(*MINING_COLUMNS)


@query("retail")
def w_ablation(g):
    return experiments.ablation(g.persist(), _target(), _sigma(g), 4, 1, MINE).select(*MINING_COLUMNS)


@query("retail")
def w_vary_radius(g):
    """Rounds and candidates of mining at radius 1 and 2."""
    sub = PropertyGraph(g.nodes, g.edges.where(F.col("elabel").isin(*(e for _, e, _ in VOCABULARY[:3])))).persist()
    return experiments.vary_radius(sub, _target(), _sigma(g), 4, (1, 2), replace(MINE, vocabulary=VOCABULARY[:3])).select(*MINING_COLUMNS)


@query("placed")
def w_vary_synthetic(g):
    """Mining on the edges of the customers with even keys, then on all edges of the graph of many labels."""
    g = topology.stored(g)
    half = topology.subgraph(g, key_of(F.col("src")) % 2 == 0)
    return experiments.vary_size([("even customers", half), ("all customers", g)], 2, 4).select(*MINING_COLUMNS)


@query("retail")
def w_vary_rules(g):
    """Entities identified with the first 2, 4 and 8 rules by the shared joins."""
    return experiments.vary_rules(g, examples.retail_rules(), ETA, (2, 4, 8), ("join",)).select("setting", "method", "entities")


@query("retail")
def w_precision(g):
    return experiments.precision(g, examples.retail_rules(), (2, 4)).select("metric", "top", F.round("prec", 6).alias("prec"))


@query("retail")
def w_fragment_gap(g):
    """Skew of two ways to deal out the customers with their neighbourhoods."""
    centers = g.nodes.where("label = 'cust'").select("id")
    rows = [(m, round(experiments.fragment_gap(_small(g), centers, 1, 4, m), 6)) for m in ("hashed", "ranged")]
    return g.spark.createDataFrame(rows, "method string, gap double")


@query("retail")
def w_precision_pooled(g):
    """Rules on the five most frequent brands in one ranking: only across consequents do the two confidences rank differently."""
    from pyspark.sql import Window

    g = PropertyGraph(g.nodes.persist(), g.edges.where("src_label = 'cust'").persist())
    top = g.relation("prefers").groupBy(F.col("dst").alias("id")).agg(F.count("*").alias("n")).join(g.nodes.select("id", "value"), "id").orderBy(F.col("n").desc(), "value").limit(5)
    brands = [r["value"] for r in top.collect()]
    first, second = experiments.halves(g)
    pooled = lambda part: union([one_edge_rules(part, brand=b).withColumn("brand", F.lit(b)) for b in brands])
    prec = pooled(second).select("brand", "rule", (F.col("supp_r") / F.col("supp_q")).alias("prec"))
    rows = pooled(first).where("supp_r > 0").join(prec, ["brand", "rule"], "left").fillna(0.0, ["prec"]).persist()
    out = []
    for metric in ("conf", "pca"):
        rank = Window.partitionBy(F.lit(0)).orderBy(F.round(metric, 6).desc(), "brand", "rule")  # over rules, not data
        ranked = rows.where(F.col(metric).isNotNull()).withColumn("rk", F.row_number().over(rank))
        out += [ranked.where(F.col("rk") <= n).agg(F.round(F.avg("prec"), 6).alias("prec")).select(F.lit(metric).alias("metric"), F.lit(n).cast("long").alias("top"), "prec") for n in (10, 30, 60)]
    return union(out)
