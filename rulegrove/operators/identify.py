"""Entities to which trusted rules apply.

All methods return the same rows; they differ in how often a pattern is searched and what is
shared.  ``join`` is the default at scale: a shared plan of joins in two phases, first on
candidates with a known class for the confidences, then, for the rules that pass, on the rest."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.patterns import NodeCond, Pattern, Rule
from ..plans.trie import build_trie, evaluate
from ..sources.graph import PropertyGraph
from .local import local_matches
from .matching import apart, bindings, exists_match, image
from .measures import confidence, lcwa

METHODS = ("naive", "two_checks", "local", "guided", "selective", "join")


def stats_of(matches: DataFrame, classes: DataFrame) -> DataFrame:
    """(rule, supp_r, supp_qn, supp_pos, supp_neg, conf) from rows (rule, id, in_q, in_r)."""
    totals = classes.agg(F.count_if(F.col("cls") == "P").alias("supp_pos"), F.count_if(F.col("cls") == "N").alias("supp_neg"))
    counted = matches.join(classes, "id").groupBy("rule").agg(F.count_if("in_r").alias("supp_r"), F.count_if(F.col("in_q") & (F.col("cls") == "N")).alias("supp_qn"))
    out = counted.join(F.broadcast(totals))  # one row
    return out.withColumn("conf", confidence(F.col("supp_r"), F.col("supp_qn"), F.lit(None), F.col("supp_pos"), F.col("supp_neg")))


def naive_matches(g: PropertyGraph, rules: list[Rule], classes: DataFrame) -> DataFrame:
    """Every rule by itself, all matches of antecedent and rule over the whole graph."""
    parts = []
    for r in rules:
        x = r.antecedent.x
        q = bindings(g, r.antecedent).select(F.col(x).alias("id")).distinct()
        whole = bindings(g, r.whole).select(F.col(x).alias("id")).distinct()
        both = q.withColumn("in_q", F.lit(True)).join(whole.withColumn("in_r", F.lit(True)), "id", "full_outer")
        parts.append(both.select(F.lit(r.name).alias("rule"), "id", F.coalesce("in_q", F.lit(False)).alias("in_q"), F.coalesce("in_r", F.lit(False)).alias("in_r")))
    return reduce(DataFrame.unionByName, parts)


def trie_matches(g: PropertyGraph, rules: list[Rule], start: DataFrame, classes: DataFrame, held: list[DataFrame]) -> DataFrame:
    """Shared joins from the start candidates: (rule, id, in_q, in_r)."""
    few = {r.name: apart(g, r.antecedent) for r in rules}
    rules = [r for r in rules if few[r.name] is not None]
    schema = "rule string, id bigint, in_q boolean, in_r boolean"
    if not rules:
        return g.spark.createDataFrame([], schema)
    found = evaluate(g, build_trie({r.name: r.antecedent for r in rules}), start, held)
    parts = []
    for r in rules:
        rows, with_y = found[r.name]
        if few[r.name]:  # a part without a link to x has only a few matches, whose nodes others may take: row by row, outside the trie
            q = r.antecedent
            names = {"id": q.x, "y": q.y} if with_y else {"id": q.x}
            rows = image(g, q, list(names.values()), start=start).select(*[F.col(n).alias(c) for c, n in names.items()])
        y = r.antecedent.node(r.antecedent.y)
        if with_y:
            edge = g.relation(r.elabel, r.antecedent.node(r.antecedent.x).label, y.label).select(F.col("src").alias("id"), F.col("dst").alias("y"), F.lit(True).alias("hit"))
            rows = rows.join(edge, ["id", "y"], "left").groupBy("id").agg(F.bool_or(F.coalesce("hit", F.lit(False))).alias("in_r"))
        else:  # y stands apart in the antecedent: the rule's own pattern decides, among positives that match
            r_rows = image(g, r.whole, start=rows.join(classes.where("cls = 'P'"), "id", "left_semi")).select(F.col(r.antecedent.x).alias("id"), F.lit(True).alias("hit"))
            rows = rows.join(r_rows, "id", "left").select("id", F.coalesce("hit", F.lit(False)).alias("in_r"))
        parts.append(rows.select(F.lit(r.name).alias("rule"), "id", F.lit(True).alias("in_q"), "in_r"))
    return reduce(DataFrame.unionByName, parts)


def answer(matches: DataFrame, trusted: DataFrame, output: str) -> DataFrame:
    """(id, rules, n_rules, best_conf) over the trusted rules."""
    rows = matches.where("in_q" if output == "antecedent" else "in_r").join(trusted.select("rule", "conf"), "rule")
    return rows.groupBy("id").agg(F.array_sort(F.collect_set("rule")).alias("rules"), F.count_distinct("rule").alias("n_rules"), F.max("conf").alias("best_conf"))


def identify(g: PropertyGraph, rules: list[Rule], eta: float, method: str = "join", output: str = "antecedent", keep_logic_rules: bool = False, classes: DataFrame | None = None) -> DataFrame:
    """(id, rules, n_rules, best_conf): candidates that match the antecedent (output="antecedent") or the whole rule (output="rule") of some rule with confidence at least eta.

    Rules without a counter-example have no finite confidence; keep_logic_rules trusts them too, with a null confidence."""
    for r in rules:
        r.validate()
    classes = lcwa(g, rules[0]) if classes is None else classes
    trusted = lambda stats: stats.where((F.col("conf") >= eta) | (F.lit(keep_logic_rules) & (F.col("supp_qn") == 0) & (F.col("supp_r") > 0)))
    if method == "join":
        held: list[DataFrame] = []
        known = trie_matches(g, rules, classes.where("cls <> 'U'").select("id"), classes, held).persist()
        passed = trusted(stats_of(known, classes)).select("rule", "conf").collect()  # one row for each rule
        names = {r["rule"] for r in passed}
        table = g.spark.createDataFrame([tuple(r) for r in passed], "rule string, conf double")
        rest = [r for r in rules if r.name in names]
        if rest and output == "antecedent":
            known = known.unionByName(trie_matches(g, rest, classes.where("cls = 'U'").select("id"), classes, []))
        return answer(known, F.broadcast(table), output)
    if method == "naive":
        matches = naive_matches(g, rules, classes)
    elif method == "two_checks":
        matches = local_matches(g, rules, classes, two_checks=True).persist()  # read for the confidences and for the answer
    else:
        kernel = {"local": "enumerate", "guided": "guided", "selective": "selective"}[method]
        matches = local_matches(g, rules, classes, kernel).persist()
    return answer(matches, trusted(stats_of(matches, classes)), output)


def decide(g: PropertyGraph, rules: list[Rule], eta: float) -> bool:
    """Is there any entity to identify?  Rules are tried one after the other, and the first that passes with a match ends it."""
    classes = lcwa(g, rules[0]).persist()
    try:
        return any(not identify(g, [r], eta, classes=classes).limit(1).isEmpty() for r in rules)
    finally:
        classes.unpersist()


def recommend(g: PropertyGraph, rules: list[Rule], eta: float, top: int = 3, measured: list[Rule] | None = None) -> DataFrame:
    """(id, y, item, rule, conf, rk): for each x the best y that trusted antecedents offer and x does not have yet; ties by y's value (item), then its id.

    measured: rules of the same names whose confidences count, where those of the rules themselves
    say nothing: with every y of a kind as the conclusion nobody who tells of one is a counter-example."""
    from .measures import rules_table

    trusted = rules_table(g, measured or rules).where(F.col("conf") >= eta).select("rule", "conf")
    parts = []
    for r in rules:
        if not any(r.antecedent.y in (e.src, e.dst) for e in r.antecedent.edges):
            continue
        q = r.antecedent
        pairs = image(g, q, [q.x, q.y]).select(F.col(q.x).alias("id"), F.col(q.y).alias("y"))
        have = g.relation(r.elabel).select(F.col("src").alias("id"), F.col("dst").alias("y"))
        parts.append(pairs.join(have, ["id", "y"], "left_anti").withColumn("rule", F.lit(r.name)))
    rows = reduce(DataFrame.unionByName, parts).join(trusted, "rule")
    best = rows.groupBy("id", "y").agg(F.max_by(F.struct("rule", "conf"), F.struct("conf", "rule")).alias("b")).select("id", "y", "b.rule", "b.conf")
    best = best.join(g.nodes.select(F.col("id").alias("y"), F.col("value").alias("item")), "y").select("id", "y", "item", "rule", "conf")
    rank = Window.partitionBy("id").orderBy(F.round("conf", 6).desc(), "item", "y")
    return best.withColumn("rk", F.row_number().over(rank)).where(F.col("rk") <= top)


def multi_classes(g: PropertyGraph, consequent: Pattern) -> DataFrame:
    """(id, cls) for a consequent that is a pattern: P matches it, N has some of its relations at x but no match, U has none of them."""
    relations = sorted({e.elabel for e in consequent.edges if e.src == consequent.x})
    pos = exists_match(g, consequent).withColumn("p", F.lit(True))
    told = g.edges.where(F.col("elabel").isin(relations)).select(F.col("src").alias("id")).distinct().withColumn("t", F.lit(True))
    rows = g.candidates(consequent.node(consequent.x)).join(pos, "id", "left").join(told, "id", "left")
    return rows.select("id", F.when(F.col("p"), "P").when(F.col("t"), "N").otherwise("U").alias("cls"))


def multi_confidence(g: PropertyGraph, name: str, antecedent: Pattern, consequent: Pattern) -> DataFrame:
    """(rule, supp_r, supp_qn, supp_pos, supp_neg, conf) of a rule whose consequent is a pattern over x, y and nodes of its own."""
    nodes = {n.name: n for n in (*antecedent.nodes, *consequent.nodes)}
    whole = Pattern(tuple(nodes.values()), antecedent.edges | consequent.edges, antecedent.x, antecedent.y)
    classes = multi_classes(g, consequent)
    r = image(g, whole).select(F.col(whole.x).alias("id"), F.lit(False).alias("in_q"), F.lit(True).alias("in_r"))
    q = image(g, antecedent).select(F.col(whole.x).alias("id"), F.lit(True).alias("in_q"), F.lit(False).alias("in_r"))
    return stats_of(q.unionByName(r).groupBy("id").agg(F.bool_or("in_q").alias("in_q"), F.bool_or("in_r").alias("in_r")).withColumn("rule", F.lit(name)), classes)


def dependency_rule(name: str, x: NodeCond, y: NodeCond, elabel: str, same: list[tuple[str, str]], link: str) -> Rule:
    """A conditional dependency: x and a linked x' agree on the relations in same (relation, label), and x' has y; then so has x."""
    other = NodeCond("p", x.label)
    nodes = [x, y, other, *[NodeCond(f"s{i}", label) for i, (_, label) in enumerate(same)]]
    edges = [("x", link, "p"), ("p", elabel, "y"), *[(end, e, f"s{i}") for i, (e, _) in enumerate(same) for end in ("x", "p")]]
    return Rule(name, Pattern.of(nodes, edges), elabel)


def itemset_rule(name: str, x: NodeCond, items: list[str], item: str, elabel: str, label: str) -> Rule:
    """A classical association rule as a star: x linked to all the items is linked to the item."""
    nodes = [x, NodeCond("y", label, item), *[NodeCond(f"i{k}", label, v) for k, v in enumerate(items)]]
    return Rule(name, Pattern.of(nodes, [("x", elabel, f"i{k}") for k in range(len(items))]), elabel)
