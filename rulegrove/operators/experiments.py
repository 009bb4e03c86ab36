"""Experiment workloads: parameters varied, methods compared, measures taken.

Every runner returns a small DataFrame, one row for each run.  Varying the number of workers is a
matter of the session (``BENCH_CPUS`` in bench.py); everything else is an argument here."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.patterns import NodeCond, Rule
from ..sources.graph import PropertyGraph, key_of, synthetic_graph
from . import identify, local, measures, mine, topology

MINING = "setting string, method string, seconds double, chosen int, objective double, rounds int, generated bigint, below_sigma bigint, automorphic bigint, verified bigint, pruned bigint, messages bigint"


def timed(f: Callable):
    began = time.time()
    out = f()
    return out, time.time() - began


def mean_seconds(f: Callable, runs: int = 5) -> float:
    return sum(timed(f)[1] for _ in range(runs)) / runs


def speedup(few: float, many: float) -> float:
    """Time with few workers over time with many."""
    return few / many


def mining_row(setting: str, method: str, f: Callable[[], mine.MiningResult]) -> tuple:
    out, seconds = timed(lambda: f().tallied())
    c = out.counters
    return (setting, method, seconds, len(out.chosen), float(out.objective), out.rounds, c["generated"], c["below_sigma"], c["automorphic"], c["verified"], c["pruned_by_bound"], c["messages"])


def vary_sigma(g: PropertyGraph, q: Rule, sigmas: Iterable[int], k: int, d: int, opts: mine.Options, lam: float = 0.5, plain: bool = True) -> DataFrame:
    rows = []
    for s in sigmas:
        rows.append(mining_row(f"sigma={s}", "optimised", lambda s=s: mine.mine_diverse(g, q, s, k, d, lam, opts)))
        if plain:
            rows.append(mining_row(f"sigma={s}", "plain", lambda s=s: mine.mine_plain(g, q, s, k, d, lam, opts)))
    return g.spark.createDataFrame(rows, MINING)


def vary_k(g: PropertyGraph, q: Rule, sigma: int, ks: Iterable[int], d: int, opts: mine.Options, lam: float = 0.5) -> DataFrame:
    return g.spark.createDataFrame([mining_row(f"k={k}", "optimised", lambda k=k: mine.mine_diverse(g, q, sigma, k, d, lam, opts)) for k in ks], MINING)


def vary_radius(g: PropertyGraph, q: Rule, sigma: int, k: int, ds: Iterable[int], opts: mine.Options, lam: float = 0.5) -> DataFrame:
    return g.spark.createDataFrame([mining_row(f"d={d}", "optimised", lambda d=d: mine.mine_diverse(g, q, sigma, k, d, lam, opts)) for d in ds], MINING)


def ablation(g: PropertyGraph, q: Rule, sigma: int, k: int, d: int, opts: mine.Options, lam: float = 0.5) -> DataFrame:
    """All optimisations, none, and each one alone left out."""
    rows = [mining_row("all", "optimised", lambda: mine.mine_diverse(g, q, sigma, k, d, lam, opts)), mining_row("none", "plain", lambda: mine.mine_plain(g, q, sigma, k, d, lam, opts))]
    for flag in ("incremental", "reduce", "bisim"):
        rows.append(mining_row(f"without {flag}", "optimised", lambda flag=flag: mine.mine_diverse(g, q, sigma, k, d, lam, replace(opts, **{flag: False}))))
    return g.spark.createDataFrame(rows, MINING)


IDENTIFYING = "setting string, method string, seconds double, entities bigint"


def compare_identification(g: PropertyGraph, rules: list[Rule], eta: float, methods: Iterable[str] = identify.METHODS, setting: str = "") -> DataFrame:
    rows = []
    for m in methods:
        n, seconds = timed(lambda m=m: identify.identify(g, rules, eta, m).count())
        rows.append((setting or f"rules={len(rules)}", m, seconds, n))
    return g.spark.createDataFrame(rows, IDENTIFYING)


def vary_rules(g: PropertyGraph, rules: list[Rule], eta: float, sizes: Iterable[int], methods: Iterable[str] = ("two_checks", "local", "guided", "join")) -> DataFrame:
    out = None
    for n in sizes:
        part = compare_identification(g, rules[:n], eta, methods)
        out = part if out is None else out.unionByName(part)
    return out


SWEEP = "setting string, rules bigint, eta double, entities bigint"


def sweep_identification(g: PropertyGraph, rules: list[Rule], sizes: Iterable[int], etas: Iterable[float], setting: str = "") -> DataFrame:
    """Entities that the first so many rules identify at each bound.  Candidates are matched once, through the shared joins of all rules; every size and bound only reads the matches."""
    if not rules:
        return g.spark.createDataFrame([], SWEEP)
    classes, held = measures.lcwa(g, rules[0]).persist(), []
    matches = identify.trie_matches(g, rules, classes.select("id"), classes, held).persist()
    try:
        conf = {r["rule"]: r["conf"] for r in identify.stats_of(matches, classes).collect()}  # one row for each rule
        rows = []
        for n in sizes:
            for eta in etas:
                passed = [r.name for r in rules[:n] if conf.get(r.name) is not None and conf[r.name] >= eta]
                entities = matches.where(F.col("in_q") & F.col("rule").isin(*passed)).select("id").distinct().count() if passed else 0
                rows.append((setting, min(n, len(rules)), float(eta), entities))
        return g.spark.createDataFrame(rows, SWEEP)
    finally:
        for d in (classes, matches, *held):
            d.unpersist()


def vary_rule_radius(g: PropertyGraph, consequent: Rule, ds: Iterable[int], eta: float, n_nodes: int, n_edges: int, count: int) -> DataFrame:
    """Identification by rules drawn within d hops of their centers."""
    out = [sweep_identification(g, topology.sample_rules(g, consequent, n_nodes, n_edges, count, d), [count], [eta], f"d={d}") for d in ds]
    return reduce(DataFrame.unionByName, out)


def identify_synthetic(spark: SparkSession, sizes: Iterable[tuple[int, int]], eta: float, count: int, n_labels: int = 20, n_nodes: int = 5, n_edges: int = 3) -> DataFrame:
    """Identification on generated graphs of growing size, by rules drawn from each of them for its most frequent kind of edge."""
    out = []
    for v, e in sizes:
        g = synthetic_graph(spark, v, e, n_labels).persist()
        top = topology.top_edge_patterns(g, 1).first()
        q = mine.consequent(NodeCond("x", top["src_label"]), top["elabel"], NodeCond("y", top["dst_label"]))
        out.append(sweep_identification(g, topology.sample_rules(g, q, n_nodes, n_edges, count), [count], [eta], f"v={v},e={e}"))
        g.unpersist()
    return reduce(DataFrame.unionByName, out)


def vary_size(graphs: list[tuple[str, PropertyGraph]], sigma: int, k: int, d: int = 1) -> DataFrame:
    """Mining the most frequent kind of edge of graphs of growing size (setting, graph)."""
    rows = []
    for setting, g in graphs:
        top = topology.top_edge_patterns(g, 1).first()
        q = mine.consequent(NodeCond("x", top["src_label"]), top["elabel"], NodeCond("y", top["dst_label"]))
        rows.append(mining_row(setting, "optimised", lambda g=g, q=q: mine.mine_diverse(g, q, sigma, k, d, 0.5, mine.Options())))
    return graphs[0][1].spark.createDataFrame(rows, MINING)


def halves(g: PropertyGraph, label: str = "cust") -> tuple[PropertyGraph, PropertyGraph]:
    """Two parts of the graph by the parity of the keys of one kind of node; edges across parts go."""
    out = []
    for r in (0, 1):
        own = lambda end, kind, r=r: (F.col(kind) != label) | (key_of(F.col(end)) % 2 == r)
        out.append(PropertyGraph(g.nodes.where((F.col("label") != label) | (key_of(F.col("id")) % 2 == r)), g.edges.where(own("src", "src_label") & own("dst", "dst_label"))))
    return out[0], out[1]


def precision(g: PropertyGraph, rules: list[Rule], tops: Iterable[int], metrics: Iterable[str] = ("bayes_lcwa", "pca", "image")) -> DataFrame:
    """(metric, top, prec): rules ranked by each metric on one half; mean share of antecedent matches on the other half that have the consequent."""
    first, second = halves(g)
    table = {r["rule"]: r for r in measures.rules_table(first, rules).collect()}
    held = {r["rule"]: r for r in measures.rules_table(second, rules).collect()}
    value = {"bayes_lcwa": lambda r: table[r.name]["conf"], "pca": lambda r: table[r.name]["pca"], "image": lambda r: measures.image_confidence(first, r)["iconf"]}
    rows = []
    for m in metrics:
        scored = [(value[m](r), r.name) for r in rules]
        ranked = [n for v, n in sorted(((v, n) for v, n in scored if v is not None), key=lambda t: (-t[0], t[1]))]
        for top in tops:
            own = [held[n] for n in ranked[:top]]
            rows.append((m, top, sum(h["supp_r"] / h["supp_q"] if h["supp_q"] else 0.0 for h in own) / len(own) if own else None))
    return g.spark.createDataFrame(rows, "metric string, top int, prec double")


def check_counts(g: PropertyGraph, rules: list[Rule]) -> DataFrame:
    """(method, checks, steps): searches and search steps of each local method."""
    classes = measures.lcwa(g, rules[0])
    out = None
    for name, kernel, two in (("two_checks", "enumerate", True), ("local", "enumerate", False), ("first", "first", False), ("guided", "guided", False), ("selective", "selective", False)):
        part = local.local_matches(g, rules, classes, kernel, two).agg(F.sum("checks").alias("checks"), F.sum("steps").alias("steps")).select(F.lit(name).alias("method"), "checks", "steps")
        out = part if out is None else out.unionByName(part)
    return out


def fragment_gap(g: PropertyGraph, centers: DataFrame, d: int, n: int, method: str = "ranged") -> float:
    """Skew of fragments, with their numbers of edges in place of seconds."""
    sizes = [float(r["n_edges"] or 0) for r in topology.balance(topology.fragment(g, centers, d, n, method)).collect()]
    return topology.gap(sizes)
