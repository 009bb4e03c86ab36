"""Matching inside the neighbourhood of each candidate, by backtracking kernels.

The neighbourhood of a candidate holds what the patterns can reach on shortest ways from x: each
hop follows only the relations, directions, labels and values that some pattern asks for, and keeps
nodes that have the relations which all patterns ask of them there, so hubs are entered but not
left.  Every match lies inside it, hence the result is exact.  A candidate's edges come as one row of
arrays, with a code for each kind of edge."""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.patterns import EdgeCond, Pattern, Rule, distances, expand_copies
from ..sources.graph import PropertyGraph
from .matching import Few, Step, apart, reachable, walk

KERNELS = ("enumerate", "first", "guided", "selective")


#: A kind of edges: src_label, elabel, dst_label, src_value, dst_value; values that no pattern asks for are None.
Kind = tuple[str, str, str, str | None, str | None]


def coded_edges(g: PropertyGraph, patterns: list[Pattern]) -> tuple[DataFrame, list[Kind]]:
    """((src, dst, elabel, src_label, dst_label, src_value, dst_value, kind) of the edges that fit an edge of some expanded pattern, the kinds by number)."""
    asked = {(a.label, e.elabel, b.label, a.value, b.value) for p in patterns for e in p.edges for a, b in ((p.node(e.src), p.node(e.dst)),)}
    values: dict[str, set] = {}
    for p in patterns:
        for n in p.nodes:
            values.setdefault(n.label, {None}).add(n.value)
    some = lambda xs: sorted(xs, key=lambda v: (v is not None, v))
    kinds = [
        (*t, v, w) for t in sorted({k[:3] for k in asked}) for v in some(values[t[0]]) for w in some(values[t[2]])
        if any(k[:3] == t and k[3] in (None, v) and k[4] in (None, w) for k in asked)
    ]
    names = ("src_label", "elabel", "dst_label", "src_value", "dst_value")
    table = F.broadcast(g.spark.createDataFrame([(*k, i) for i, k in enumerate(kinds)], ", ".join(f"k_{n} string" for n in names) + ", kind int"))
    edges = g.edges
    for end in ("src", "dst"):
        named = [(label, v) for label, vs in sorted(values.items()) for v in sorted(vs - {None})]
        if named:
            known = F.broadcast(g.spark.createDataFrame(named, "label string, value string"))
            value = g.nodes.join(known, ["label", "value"], "left_semi").select(F.col("id").alias(end), F.col("value").alias(f"{end}_value"))
            edges = edges.join(value, end, "left")
        else:
            edges = edges.withColumn(f"{end}_value", F.lit(None).cast("string"))
    fits = [F.col(n) == F.col(f"k_{n}") for n in names[:3]] + [F.col(n).eqNullSafe(F.col(f"k_{n}")) for n in names[3:]]
    on = fits[0]
    for c in fits[1:]:
        on = on & c
    return edges.join(table, on).select("src", "dst", *names, "kind"), kinds


def guided_edges(g: PropertyGraph, patterns: list[Pattern], centers: DataFrame) -> tuple[DataFrame, list[Kind]]:
    """((vx, src, dst, kind) that the patterns can use around each center (column id), the kinds by number)."""
    patterns = [expand_copies(p) for p in patterns]
    edges, kinds = coded_edges(g, patterns)
    # steps of each hop, and what every pattern node behind a step asks of its own edges
    steps: dict[int, dict[tuple[str, str, str, str], set]] = {}
    for p in patterns:
        near = distances(p, p.x)
        for n in sorted(near, key=lambda n: (near[n], n)):
            if n == p.x:
                continue
            ways = [("out", e, e.src) if e.dst == n else ("in", e, e.dst) for e in p.at(n) if e.src != e.dst]
            options = [(p.node(o).label, e.elabel, way, p.node(n).label) for way, e, o in ways if near[o] == near[n] - 1]
            known = steps.setdefault(near[n], {})
            step = min(options, key=lambda o: (o not in known, o[2] != "out", o))
            needs = {(way, e.elabel, p.node(o).label, p.node(o).value) for way, e, o in ways}
            known[step] = known[step] & needs if step in known else needs
    reached = frontier = centers.select(F.col("id").alias("vx"), "id")
    for k in sorted(steps):
        near = []
        for (a, e, way, b), needs in sorted(steps[k].items(), key=lambda s: s[0]):
            at, to = ("src", "dst") if way == "out" else ("dst", "src")
            own = edges.where((F.col("elabel") == e) & (F.col(f"{at}_label") == a) & (F.col(f"{to}_label") == b))
            for w, el, label, value in sorted(needs, key=str):
                if value is None and (w, el, label) == (way, e, a):
                    continue  # the step's own edge
                mine, other = ("dst", "src") if w == "out" else ("src", "dst")
                have = edges.where((F.col("elabel") == el) & (F.col(f"{mine}_label") == b) & (F.col(f"{other}_label") == label))
                if value is not None:
                    have = have.where(F.col(f"{other}_value") == value)
                own = own.join(have.select(F.col(mine).alias(to)), to, "left_semi")
            near.append(frontier.join(own.select(F.col(at).alias("id"), F.col(to).alias("to")), "id").select("vx", F.col("to").alias("id")))
        frontier = near[0]
        for step in near[1:]:
            frontier = frontier.unionByName(step)
        frontier = frontier.distinct()
        reached = reached.unionByName(frontier).distinct()
    out = reached.withColumnRenamed("id", "src").join(edges.select("src", "dst", "kind"), "src")
    return out.join(reached.withColumnRenamed("id", "dst"), ["vx", "dst"], "left_semi").select("vx", "src", "dst", "kind"), kinds


@dataclass
class LocalGraph:
    """One candidate's surroundings as adjacency lists."""

    out: dict = field(default_factory=dict)
    into: dict = field(default_factory=dict)
    label: dict = field(default_factory=dict)
    value: dict = field(default_factory=dict)

    @classmethod
    def of(cls, edges: Iterable[tuple[int, int, int]], kinds: list[Kind]) -> LocalGraph:
        """Of rows (src, dst, kind)."""
        g = cls()
        for s, d, k in edges:
            sl, e, dl, sv, dv = kinds[k]
            g.out.setdefault((s, e), []).append(d)
            g.into.setdefault((d, e), []).append(s)
            g.label[s], g.label[d] = sl, dl
            g.value[s], g.value[d] = sv, dv
        return g

    def fits(self, v: int, cond) -> bool:
        return self.label.get(v) == cond.label and (cond.value is None or self.value.get(v) == cond.value)

    def counts(self, v: int) -> dict[str, int]:
        """Labels one hop around v."""
        if not hasattr(self, "_counts"):
            near: dict[int, set[int]] = {}
            for (s, _), ds in self.out.items():
                for d in ds:
                    near.setdefault(s, set()).add(d)
                    near.setdefault(d, set()).add(s)
            self._counts = {}
            for a, bs in near.items():
                c: dict[str, int] = {}
                for b in bs - {a}:
                    c[self.label[b]] = c.get(self.label[b], 0) + 1
                self._counts[a] = c
        return self._counts.get(v, {})


class Search:
    """Backtracking over one expanded pattern; counts its steps."""

    def __init__(self, p: Pattern, kernel: str):
        self.p, self.kernel, self.steps_taken = expand_copies(p), kernel, 0
        self.plan = walk(self.p)
        self.plans: dict[tuple[int, ...], list[Step]] = {}
        self.around: dict[str, dict[str, int]] = {}
        for n in self.p.nodes:
            near = {o for e in self.p.at(n.name) for o in (e.src, e.dst) if o != n.name}
            c: dict[str, int] = {}
            for o in near:
                c[self.p.node(o).label] = c.get(self.p.node(o).label, 0) + 1
            self.around[n.name] = c

    def matches(self, g: LocalGraph, x: int, few: Few | None = None):
        """Matches that map the pattern's x to the node x, as dicts; lazily, so the first one ends the search.

        few: parts without a link to x that these matches decide."""
        plan = self.plan
        if self.kernel == "selective":
            size: dict[tuple[str, str], int] = {}
            for (s, e), ds in g.out.items():
                size[e, g.label[s]] = size.get((e, g.label[s]), 0) + len(ds)
            plan = self._planned(size)
        if not g.fits(x, self.p.node(self.p.x)):
            return
        starts = [{self.p.x: x}]
        for names, matches in (few or {}).items():
            starts = [{**h, **dict(zip(names, ids, strict=True))} for h in starts for ids in matches if not set(ids) & set(h.values())]
        for h in starts:
            yield from self._grow(g, h, plan, 0)

    def _planned(self, size: dict[tuple[str, str], int]) -> list[Step]:
        """The walk for relations of these sizes; it depends on their order alone."""
        edges = sorted(self.p.edges)
        costs = [size.get((e.elabel, self.p.node(e.src).label), 0) for e in edges]
        rank = {c: i for i, c in enumerate(sorted(set(costs)))}
        order = tuple(rank[c] for c in costs)
        if order not in self.plans:
            own = dict(zip(edges, order, strict=True))
            self.plans[order] = walk(self.p, lambda p, e: own[e])
        return self.plans[order]

    def _grow(self, g: LocalGraph, h: dict[str, int], plan: list, i: int):
        self.steps_taken += 1
        if i == len(plan):
            yield h
            return
        e: EdgeCond = plan[i].edge
        new = plan[i].new
        if new is None:
            if h[e.dst] in g.out.get((h[e.src], e.elabel), ()):
                yield from self._grow(g, h, plan, i + 1)
            return
        cond = self.p.node(new)
        near = g.out.get((h[e.src], e.elabel), ()) if new == e.dst else g.into.get((h[e.dst], e.elabel), ())
        used = set(h.values())
        found = [v for v in dict.fromkeys(near) if v not in used and g.fits(v, cond)]
        if self.kernel == "guided":
            need = self.around[new]
            scored = []
            for v in found:
                have = g.counts(v)
                if all(have.get(label, 0) >= n for label, n in need.items()):
                    scored.append((-sum(have.get(label, 0) - n for label, n in need.items()), v))
            found = [v for _, v in sorted(scored)]
        for v in found:
            yield from self._grow(g, {**h, new: v}, plan, i + 1)


def linked_y(rule: Rule) -> bool:
    return rule.antecedent.y in reachable(rule.antecedent)


def local_matches(g: PropertyGraph, rules: list[Rule], classes: DataFrame, kernel: str = "first", two_checks: bool = False) -> DataFrame:
    """(rule, id, in_q, in_r, checks, steps) for every candidate and rule with a match.

    enumerate lists all matches; the other kernels stop at the first.  Positives are searched for
    the whole rule first, a hit settles the antecedent too; two_checks searches both in full."""
    if any(n.predicate is not None for r in rules for n in r.antecedent.nodes):
        raise ValueError("local kernels test labels and values only")
    few = {r.name: apart(g, r.antecedent) for r in rules}
    rules = [r for r in rules if few[r.name] is not None]
    few_r = {r.name: apart(g, r.whole) for r in rules}
    schema = "rule string, id bigint, in_q boolean, in_r boolean, checks bigint, steps bigint"
    if not rules:
        return g.spark.createDataFrame([], schema)
    edges, kinds = guided_edges(g, [p for r in rules for p in (r.whole, r.antecedent)], classes)
    lists = edges.groupBy("vx").agg(F.collect_list(F.struct("src", "dst", "kind")).alias("e")).select(F.col("vx").alias("id"), *[F.col(f"e.{c}").alias(c) for c in ("src", "dst", "kind")])
    # candidates without an edge of use may still match patterns that ask for none at x
    rows = classes.select("id", "cls").join(g.nodes.select("id", "label", "value"), "id").join(lists, "id", "left")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mode = "enumerate" if two_checks else kernel
        searches = [(r.name, Search(r.whole, mode), Search(r.antecedent, mode)) for r in rules]
        for batch in batches:
            out = []
            for x, cls, label, value, *lists in zip(*[batch.column(c).to_pylist() for c in ("id", "cls", "label", "value", "src", "dst", "kind")], strict=True):
                local = LocalGraph.of(zip(*[v or () for v in lists], strict=True), kinds)
                local.label[x], local.value[x] = label, value
                for name, whole, q in searches:
                    whole.steps_taken = q.steps_taken = 0
                    if two_checks or kernel == "enumerate":
                        in_r = few_r[name] is not None and (two_checks or cls == "P") and sum(1 for _ in whole.matches(local, x, few_r[name])) > 0
                        in_q = sum(1 for _ in q.matches(local, x, few[name])) > 0
                        checks = 2 if two_checks or cls == "P" else 1
                    else:
                        in_r = cls == "P" and few_r[name] is not None and next(whole.matches(local, x, few_r[name]), None) is not None
                        in_q = in_r or next(q.matches(local, x, few[name]), None) is not None
                        checks = 1 + (cls == "P" and not in_r)
                    if in_q or in_r:
                        out.append((name, x, in_q, in_r, checks, whole.steps_taken + q.steps_taken))
            names, types = ("rule", "id", "in_q", "in_r", "checks", "steps"), (pa.string(), pa.int64(), pa.bool_(), pa.bool_(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array([o[i] for o in out], t) for i, t in enumerate(types)], list(names))

    return rows.mapInArrow(run, schema)
