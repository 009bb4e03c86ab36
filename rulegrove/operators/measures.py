"""Support, confidence and the three-valued classes of candidates."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.patterns import Pattern, Rule
from ..sources.graph import PropertyGraph
from .matching import bindings, image, start_rows


def support(g: PropertyGraph, p: Pattern) -> int:
    """Distinct images of x; never grows when a pattern grows."""
    return image(g, p).count()


def match_count(g: PropertyGraph, p: Pattern) -> int:
    """Number of matches; may grow with the pattern, so it is no measure of support."""
    return bindings(g, p).count()


def rule_support(g: PropertyGraph, rule: Rule) -> int:
    return support(g, rule.whole)


def lcwa(g: PropertyGraph, rule: Rule) -> DataFrame:
    """(id, cls) for every candidate for x: P has the consequent, N has its relation but not the consequent, U tells nothing."""
    q = rule.antecedent
    x, y = q.node(q.x), q.node(q.y)
    told = g.edges.where(F.col("elabel") == rule.elabel).where(F.col("src_label") == x.label)
    ok = g.candidates(y).select(F.col("id").alias("dst"), F.lit(True).alias("ok"))
    told = told.join(ok, "dst", "left").groupBy(F.col("src").alias("id")).agg(F.bool_or(F.coalesce("ok", F.lit(False)) & (F.col("dst_label") == y.label) & (F.col("src") != F.col("dst"))).alias("positive"))
    rows = start_rows(g, Pattern((x,), frozenset(), q.x, q.y), None).withColumnRenamed(q.x, "id").join(told, "id", "left")
    return rows.select("id", F.when(F.col("positive"), "P").when(F.col("positive").isNotNull(), "N").otherwise("U").alias("cls"))


def settled(g: PropertyGraph, rule: Rule) -> bool:
    """y can be one node only: a positive that matches the antecedent then matches the whole rule."""
    y = rule.antecedent.node(rule.antecedent.y)
    return y.value is not None and y.copies == 1 and len(g.candidates(y).limit(2).collect()) == 1


def rule_matches(g: PropertyGraph, rule: Rule, classes: DataFrame, whole: bool = True) -> DataFrame:
    """(rule, id, in_q, in_r): images of x in the antecedent (among positives and negatives only, unless whole) and in the rule."""
    start = None if whole else classes.where("cls <> 'U'").select("id")
    if settled(g, rule):
        rows = image(g, rule.antecedent, start=start).select(F.col(rule.antecedent.x).alias("id")).join(classes, "id")
        return rows.select(F.lit(rule.name).alias("rule"), "id", F.lit(True).alias("in_q"), (F.col("cls") == "P").alias("in_r"))
    q = image(g, rule.antecedent, start=start).select(F.col(rule.antecedent.x).alias("id"), F.lit(1).alias("in_q"), F.lit(0).alias("in_r"))
    r = image(g, rule.whole, start=classes.where("cls = 'P'").select("id")).select(F.col(rule.antecedent.x).alias("id"), F.lit(0).alias("in_q"), F.lit(1).alias("in_r"))
    both = q.unionByName(r).groupBy("id").agg((F.max("in_q") > 0).alias("in_q"), (F.max("in_r") > 0).alias("in_r"))
    return both.select(F.lit(rule.name).alias("rule"), "id", "in_q", "in_r")


def confidence(supp_r: Column, supp_qn: Column, supp_q: Column, supp_pos: Column, supp_neg: Column, metric: str = "bayes_lcwa") -> Column:
    """bayes_lcwa: supp(R) supp(not q) / (supp(Q and not q) supp(q)); pca: supp(R) / supp(Q and not q); standard: supp(R) / supp(Q). Null where the divisor is 0."""
    if metric == "bayes_lcwa":
        return F.try_divide(supp_r * supp_neg.cast("double"), supp_qn * supp_pos.cast("double"))
    return F.try_divide(supp_r.cast("double"), supp_qn.cast("double") if metric == "pca" else supp_q.cast("double"))


def triviality(supp_qn: Column, supp_pos: Column) -> Column:
    """void_consequent: nothing has the consequent; logic_rule: no counter-example; else none."""
    return F.when(supp_pos == 0, "void_consequent").when(supp_qn == 0, "logic_rule").otherwise("none")


def all_matches(g: PropertyGraph, rules: list[Rule], classes: DataFrame) -> DataFrame:
    """(rule, id, in_q, in_r) of rules that share one consequent."""
    return reduce(DataFrame.unionByName, [rule_matches(g, r, classes) for r in rules])


def rules_table(g: PropertyGraph, rules: list[Rule], classes: DataFrame | None = None, matches: DataFrame | None = None) -> DataFrame:
    """One row for each rule: supports, the confidences and the kind of triviality.

    The rules share one consequent; their matches are united and counted in one aggregation."""
    classes = lcwa(g, rules[0]) if classes is None else classes
    matches = all_matches(g, rules, classes) if matches is None else matches
    totals = classes.agg(F.count_if(F.col("cls") == "P").alias("supp_pos"), F.count_if(F.col("cls") == "N").alias("supp_neg"))
    counted = matches.join(classes, "id", "left").groupBy("rule").agg(
        F.count_if("in_r").alias("supp_r"), F.count_if("in_q").alias("supp_q"), F.count_if(F.col("in_q") & (F.col("cls") == "N")).alias("supp_qn"))
    names = g.spark.createDataFrame([(r.name,) for r in rules], "rule string")
    out = names.join(counted, "rule", "left").fillna(0, ["supp_r", "supp_q", "supp_qn"]).join(F.broadcast(totals))  # totals: one row
    c = [F.col(k) for k in ("supp_r", "supp_qn", "supp_q", "supp_pos", "supp_neg")]
    return out.select(
        "rule", "supp_r", "supp_q", "supp_qn", "supp_pos", "supp_neg",
        confidence(*c).alias("conf"), confidence(*c, metric="pca").alias("pca"), confidence(*c, metric="standard").alias("std"),
        triviality(F.col("supp_qn"), F.col("supp_pos")).alias("trivial"),
    )


def mni_support(g: PropertyGraph, p: Pattern) -> int:
    """Minimum over the pattern's nodes of their distinct images."""
    rows = bindings(g, p)
    got = rows.agg(*[F.count_distinct(c).alias(c) for c in rows.columns]).first()
    return min(got) if len(got) else 0


def overlap_free_support(g: PropertyGraph, p: Pattern, exact_limit: int = 16) -> tuple[int, bool]:
    """(size of a maximal set of matches without a shared node, whether it is the largest).

    Few matches are searched exhaustively; many by rounds in which a match stays if its random
    priority is the least at each of its nodes, and matches that touch it leave."""
    from .topology import checkpoint_folder

    rows = bindings(g, p)
    head = [frozenset(r) for r in rows.distinct().limit(exact_limit + 1).collect()]
    if len(head) <= exact_limit:
        sets = sorted(set(head), key=sorted)
        best = 0

        def grow(i: int, used: frozenset, n: int) -> None:
            nonlocal best
            best = max(best, n)
            for j in range(i, len(sets)):
                if not used & sets[j]:
                    grow(j + 1, used | sets[j], n + 1)

        grow(0, frozenset(), 0)
        return best, True
    checkpoint_folder(g.spark)
    members = rows.select(F.array_sort(F.array(*rows.columns)).alias("m")).distinct().select("m", F.xxhash64("m").alias("prio")).checkpoint()
    total = 0
    while not members.isEmpty():
        flat = members.select("m", "prio", F.explode("m").alias("node"))
        least = flat.groupBy("node").agg(F.min(F.struct("prio", "m")).alias("best"))
        won = flat.join(least, "node").groupBy("m").agg(F.bool_and(F.col("best.m") == F.col("m")).alias("won")).where("won").select("m").checkpoint()
        total += won.count()
        used = won.select(F.explode("m").alias("node")).distinct()
        hit = flat.join(used, "node", "left_semi").select("m").distinct()
        members = members.join(hit, "m", "left_anti").checkpoint()
    return total, False


def image_confidence(g: PropertyGraph, rule: Rule, classes: DataFrame | None = None) -> dict[str, float | int | None]:
    """The Bayes-factor confidence with each support replaced by the minimum over nodes of distinct images."""
    classes = lcwa(g, rule) if classes is None else classes
    least = lambda df: min(df.agg(*[F.count_distinct(c) for c in df.columns]).first())
    q = rule.antecedent
    edge = Pattern(tuple(n for n in q.nodes if n.name in (q.x, q.y)), frozenset({rule.consequent}), q.x, q.y)
    neg = classes.where("cls = 'N'").select("id")
    r, pos = least(bindings(g, rule.whole)), least(bindings(g, edge))
    qn, n = least(bindings(g, q, neg)), neg.count()
    return {"mni_r": r, "mni_qn": qn, "mni_pos": pos, "mni_neg": n, "iconf": r * n / (qn * pos) if qn and pos else None}


def check_principles(supp_r: int, supp_q: int, supp_qn: int, supp_pos: int, supp_neg: int, conf: float | None) -> list[str]:
    """Which principles of an interestingness measure a row of figures breaks (none, if it is consistent)."""
    out = []
    if supp_r == 0 and conf not in (None, 0.0):
        out.append("incompatible, but not 0")
    if conf is not None and supp_qn and supp_pos and abs(supp_r * supp_neg - supp_qn * supp_pos) == 0 and abs(conf - 1) > 1e-9:
        out.append("independent, but not 1")
    if supp_r > supp_pos or supp_qn > supp_neg or supp_r > supp_q or supp_qn > supp_q:
        out.append("counts out of bounds")
    return out


def upper_support(g: PropertyGraph, rule: Rule) -> int:
    """Positives matched by the rule that still have an edge one hop beyond it: what extensions can support at most."""
    from ..functions.patterns import distances

    reach = distances(rule.whole, rule.antecedent.x)
    r = max(reach.values())
    rim = sorted(n for n, k in reach.items() if k == r)
    rows = image(g, rule.whole, [rule.antecedent.x, *[n for n in rim if n != rule.antecedent.x]], twins=False)
    ends = g.edges.select(F.explode(F.array("src", "dst")).alias("_e")).groupBy("_e").agg(F.count("*").alias("_n"))
    hits = []
    for n in rim:
        inside = sum(1 for e in rule.whole.edges if n in (e.src, e.dst))
        hits.append(rows.join(ends, rows[n] == ends["_e"]).where(F.col("_n") > inside).select(rule.antecedent.x))
    return reduce(DataFrame.unionByName, hits).distinct().count()


def estimate_params(g: PropertyGraph, one_edge: DataFrame) -> DataFrame:
    """Quantiles of support and confidence of given one-edge rules (supp_r, conf), as suggestions for the bounds."""
    at = F.array(*map(F.lit, (0.1, 0.5, 0.9)))
    return one_edge.agg(F.percentile_approx("supp_r", at).alias("supp_r"), F.percentile_approx("conf", at).alias("conf"))
