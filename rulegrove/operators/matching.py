"""Pattern matching as planned chains of joins.

Matching is injective and not induced.  A plan walks from x outwards: each step binds one new
node by an equi join on a bound node and a relation, later edges between bound nodes are semi
joins, and inequality is tested only between nodes whose conditions can coincide.  If only
some nodes' images are asked for, every column that no later step needs is dropped and rows are
deduplicated, so row growth becomes set growth.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.patterns import EdgeCond, NodeCond, Pattern, expand_copies
from ..sources.graph import PropertyGraph


@dataclass(frozen=True)
class Step:
    """Binds ``new`` along an edge, or, if new is None, tests an edge between bound nodes."""

    edge: EdgeCond
    new: str | None


def reachable(p: Pattern) -> set[str]:
    """Nodes connected with x."""
    out, todo = {p.x}, [p.x]
    while todo:
        name = todo.pop()
        for e in p.at(name):
            for other in (e.src, e.dst):
                if other not in out:
                    out.add(other)
                    todo.append(other)
    return out


def walk(p: Pattern, cost: Callable[[Pattern, EdgeCond], float] | None = None) -> list[Step]:
    """Steps from x over all edges it reaches: tests as soon as both ends are bound, then the cheapest edge (value-bound ends first, then by name)."""
    bound, rest, out = {p.x}, {e for e in p.edges if e.src in reachable(p)}, []
    while rest:
        tests = sorted(e for e in rest if e.src in bound and e.dst in bound)
        if tests:
            out += [Step(e, None) for e in tests]
            rest -= set(tests)
            continue
        open_ = [e for e in rest if e.src in bound or e.dst in bound]
        new = lambda e: e.dst if e.src in bound else e.src
        links = lambda e: sum(1 for f in rest if new(e) in (f.src, f.dst) and (f.src in bound or f.dst in bound))
        old = lambda e: e.src if e.src in bound else e.dst
        # value nodes are hubs: end there early, leave from them last
        key = lambda e: (cost(p, e) if cost else 0, p.node(old(e)).value is not None, p.node(new(e)).value is None, -len(p.at(new(e))), -links(e), e)
        e = min(open_, key=key)
        out.append(Step(e, new(e)))
        bound.add(new(e))
        rest.discard(e)
    return out


def detached(p: Pattern) -> list[Pattern]:
    """The connected parts of the (expanded) pattern that x doesn't reach."""
    rest, out = [n for n in p.nodes if n.name not in reachable(p)], []
    while rest:
        own = reachable(Pattern(p.nodes, p.edges, rest[0].name, p.y))
        nodes = tuple(n for n in rest if n.name in own)
        out.append(Pattern(nodes, frozenset(e for e in p.edges if e.src in own), nodes[0].name, nodes[0].name))
        rest = [n for n in rest if n.name not in own]
    return out


#: Nodes of a part and the few matches of it that decide, each a tuple of ids.
Few = dict[tuple[str, ...], list[tuple[int, ...]]]


def representatives(rows: DataFrame, k: int) -> list[tuple[int, ...]] | None:
    """Matches (rows of ids) that stand for all: whatever k ids are taken, one of them avoids these if any row does.  None if k + 1 rows share no id, so that one always does.

    A search over sets of taken ids: a set that every row found so far hits asks the table for one
    row that avoids it, and each id of the row that does is taken next, to a depth of k.  The rows
    found are at most 1 + c + ... + c^k for c columns, whatever the table holds."""
    found: list[tuple[int, ...]] = []
    asked: dict[frozenset[int], tuple[int, ...] | None] = {}

    def avoiding(taken: frozenset[int]) -> tuple[int, ...] | None:
        if taken not in asked:
            hit = next((r for r in found if not taken & set(r)), None)
            if hit is None:
                free = rows
                for c in rows.columns if taken else ():
                    free = free.where(~F.col(c).isin(*sorted(taken)))
                row = free.first()
                if row is not None:
                    hit = tuple(row)
                    found.append(hit)
            asked[taken] = hit
        return asked[taken]

    used: frozenset[int] = frozenset()
    for n in range(k + 1):
        row = avoiding(used)
        if row is None:
            break
        if n == k:
            return None
        used |= set(row)
    level = {frozenset()}
    for _ in range(k + 1):
        level = {taken | {v} for taken in level for v in avoiding(taken) or ()}
    return found


def apart(g: PropertyGraph, p: Pattern) -> Few | None:
    """How the parts without a link to x are met; None if they cannot be.

    A global test, never a join: the rest of the pattern can spoil at most as many matches of a
    part, disjoint in the nodes that can clash, as it has clashing nodes; one more such match is
    always enough.  Where the whole table has no such matches, the part's few representatives
    are returned, to be bound row by row."""
    p, few = expand_copies(p), {}
    for part in detached(p):
        others = [n for n in p.nodes if n.name not in part.names]
        clash = tuple(n.name for n in part.nodes if any(n.coincides(m) for m in others))
        k = sum(1 for m in others if any(m.coincides(part.node(n)) for n in clash))
        if not part.edges:
            ids = sorted(r["id"] for r in g.candidates(part.nodes[0]).limit(k + 1).collect())
            if not ids:
                return None
            if len(ids) <= k:
                few[part.nodes[0].name,] = [(i,) for i in ids]
            continue
        if not clash:
            if bindings(g, part).isEmpty():
                return None
            continue
        rows = image(g, part, list(clash)).persist()
        try:
            found = representatives(rows, k)
        finally:
            rows.unpersist()
        if found == []:
            return None
        if found is not None:
            few[clash] = sorted(found)
    return few


def bind_few(rows: DataFrame, p: Pattern, bound: list[str], few: Few) -> tuple[DataFrame, list[str]]:
    """Rows with a column for each node of few, one row for each of a part's few matches."""
    for names, matches in few.items():
        rows = rows.withColumn("_few", F.explode(F.array(*[F.struct(*[F.lit(i).cast("long").alias(n) for n, i in zip(names, ids, strict=True)]) for ids in matches]))).select("*", "_few.*").drop("_few")
        for name in names:
            for other in bound:
                if p.node(name).coincides(p.node(other)):
                    rows = rows.where(F.col(name) != F.col(other))
        bound = [*bound, *names]
    return rows, bound


def step_join(g: PropertyGraph, rows: DataFrame, p: Pattern, step: Step, bound: list[str]) -> DataFrame:
    """rows (a column for each bound node) after one step."""
    e = step.edge
    relation = g.relation(e.elabel, p.node(e.src).label, p.node(e.dst).label)
    if step.new is None:
        if e.src == e.dst:
            return rows.join(relation.where("src = dst").select(F.col("src").alias(e.src)), e.src, "left_semi")
        return rows.join(relation.select(F.col("src").alias(e.src), F.col("dst").alias(e.dst)), [e.src, e.dst], "left_semi")
    old = e.src if step.new == e.dst else e.dst
    cond = p.node(step.new)
    near = relation.select(F.col("src").alias(e.src), F.col("dst").alias(e.dst))
    if cond.value is not None or cond.predicate is not None:
        near = near.join(g.candidates(cond).withColumnRenamed("id", step.new), step.new, "left_semi")
    out = rows.join(near, old)
    for other in bound:
        if cond.coincides(p.node(other)):
            out = out.where(F.col(step.new) != F.col(other))
    return out


def start_rows(g: PropertyGraph, p: Pattern, start: DataFrame | None) -> DataFrame:
    """Candidates for x, cut to those of start (column id) if given."""
    cond = p.node(p.x)
    if start is not None and cond.value is None and cond.predicate is None:
        return start.select(F.col("id").alias(p.x))
    rows = g.candidates(cond).withColumnRenamed("id", p.x)
    return rows if start is None else rows.join(start.select(F.col("id").alias(p.x)), p.x, "left_semi")


def bindings(g: PropertyGraph, p: Pattern, start: DataFrame | None = None) -> DataFrame:
    """All matches, a column for each node that x reaches (copies expanded)."""
    p = expand_copies(p)
    rows, few = start_rows(g, p, start), apart(g, p)
    if few is None:
        return rows.limit(0)
    rows, bound = bind_few(rows, p, [p.x], few)
    for step in walk(p):
        rows = step_join(g, rows, p, step, bound)
        if step.new:
            bound.append(step.new)
    return rows.select(*bound)


def twin_ready(p: Pattern, name: str) -> bool:
    """A node of several copies can be counted instead of joined k times: its neighbours have one copy, and no later node can be one of the twins."""
    n = p.node(name)
    return n.copies > 1 and all(p.node(o).copies == 1 for e in p.at(name) for o in (e.src, e.dst) if o != name)


def image(g: PropertyGraph, p: Pattern, names: list[str] | None = None, start: DataFrame | None = None, cost=None, twins: bool = True) -> DataFrame:
    """Distinct images of the named nodes (x by default), without ever listing all matches."""
    names = names or [p.x]
    # leaf-like twins are taken last: distinct partners are counted against k
    counted = [n.name for n in p.nodes if twins and n.name not in names and twin_ready(p, n.name)]
    counted = [n for i, n in enumerate(counted) if not any(p.node(n).coincides(p.node(m)) for m in counted[:i])]
    if any(p.node(c).coincides(m) and m.copies > 1 for c in counted for m in p.nodes if m.name not in counted):
        counted = []
    core = expand_copies(Pattern(tuple(n for n in p.nodes if n.name not in counted), frozenset(e for e in p.edges if e.src not in counted and e.dst not in counted), p.x, p.y))
    bridge = None
    if any(e_other not in reachable(core) for c in counted for e in p.at(c) for e_other in (e.src, e.dst) if e_other != c):
        # twins that lead on to other nodes: one of them is walked, and for every choice of all others the distinct ones are counted
        if len(counted) == 1 and all(m.copies == 1 for m in p.nodes if m.name != counted[0]):
            bridge = counted[0]
            core, counted = Pattern(tuple(replace(m, copies=1) for m in p.nodes), p.edges, p.x, p.y), []
        else:
            core, counted = expand_copies(p), []
    few = apart(g, p)
    if few is None:
        return start_rows(g, p, start).limit(0).select(*[F.col(p.x).alias(n) for n in names])
    if few and (counted or bridge):  # a node bound row by row may be one of the twins: join them one by one
        core, counted, bridge = expand_copies(p), [], None
    rows, bound = bind_few(start_rows(g, core, start), core, [core.x], few)
    steps = walk(core, cost)
    needs_later = {o for c in counted for e in p.at(c) for o in (e.src, e.dst)} | {m.name for c in counted for m in core.nodes if p.node(c).coincides(m)}
    for i, step in enumerate(steps):
        rows = step_join(g, rows, core, step, bound)
        if step.new:
            bound.append(step.new)
        later = steps[i + 1 :]
        live = set(names) | needs_later | {o for s in later for o in (s.edge.src, s.edge.dst)}
        live |= {b for b in bound if any(s.new and core.node(s.new).coincides(core.node(b)) for s in later)}
        kept = [b for b in bound if b in live or bridge]
        if not bridge and (len(kept) < len(bound) or step.new):
            rows, bound = rows.select(*kept).distinct(), kept
    if bridge:
        rest = [b for b in bound if b != bridge]
        rows = rows.groupBy(*rest).agg(F.count_distinct(bridge).alias("_k")).where(F.col("_k") >= p.node(bridge).copies).select(*rest)
    for c in counted:
        cond, edges = p.node(c), p.at(c)
        if len(edges) == 2 and len({o for e in edges for o in (e.src, e.dst)}) == 3 and not any(cond.coincides(core.node(b)) for b in bound):
            rows = common(g, rows, p, c, bound)
            continue
        rows = counted_twins(g, rows, p, c, bound)
    return rows.select(*names).distinct()


#: Nodes with more partners than this are not compared by their lists.
MAX_LIST = 1000


def common(g: PropertyGraph, rows: DataFrame, p: Pattern, c: str, bound: list[str]) -> DataFrame:
    """Rows whose two neighbours of c have enough partners in common, by the lists of both: a row travels once for each end, not once for each partner.  Ends with long lists are joined."""
    cond, out = p.node(c), rows
    for i, e in enumerate(p.at(c)):
        other = e.dst if e.src == c else e.src
        relation = g.relation(e.elabel, p.node(e.src).label, p.node(e.dst).label).select(F.col("src").alias(e.src), F.col("dst").alias(e.dst))
        if cond.value is not None or cond.predicate is not None:
            relation = relation.join(g.candidates(cond).withColumnRenamed("id", c), c, "left_semi")
        lists = relation.groupBy(other).agg(F.count("*").alias("_n"), F.collect_list(c).alias(f"_l{i}"))
        out = out.join(lists.where(F.col("_n") >= cond.copies).select(other, F.when(F.col("_n") <= MAX_LIST, F.col(f"_l{i}")).alias(f"_l{i}")), other)
    short = out.where(F.size(F.array_intersect("_l0", "_l1")) >= cond.copies).select(*bound)
    long = out.where(F.col("_l0").isNull() | F.col("_l1").isNull()).select(*bound)
    return short.unionByName(counted_twins(g, long, p, c, bound))


def counted_twins(g: PropertyGraph, rows: DataFrame, p: Pattern, c: str, bound: list[str]) -> DataFrame:
    """Rows with enough different nodes for c, counted."""
    cond, near = p.node(c), None
    for e in p.at(c):
        other = e.dst if e.src == c else e.src
        relation = g.relation(e.elabel, p.node(e.src).label, p.node(e.dst).label).select(F.col("src").alias(e.src), F.col("dst").alias(e.dst))
        if near is None:
            if cond.value is not None or cond.predicate is not None:
                relation = relation.join(g.candidates(cond).withColumnRenamed("id", c), c, "left_semi")
            near = rows.join(relation, other)
        else:
            near = near.join(relation, [e.src, e.dst], "left_semi")
    for b in bound:
        if cond.coincides(p.node(b)):
            near = near.where(F.col(c) != F.col(b))
    return near.groupBy(*bound).agg(F.count_distinct(c).alias("_k")).where(F.col("_k") >= cond.copies).select(*bound)


def exists_match(g: PropertyGraph, p: Pattern, candidates: DataFrame | None = None) -> DataFrame:
    """(id) of the candidates with at least one match.

    Hanging trees are folded away from the leaves by semi joins before the rest is joined; a fold
    is used only where injectivity cannot matter (no other node's condition coincides)."""
    p = expand_copies(p)
    allowed: dict[str, DataFrame] = {}
    folded = True
    while folded:
        folded = False
        for n in p.nodes:
            edges = p.at(n.name)
            if n.name in (p.x, p.y) or len(edges) != 1 or any(m.coincides(n) for m in p.nodes if m.name != n.name):
                continue
            e = edges[0]
            other = e.dst if e.src == n.name else e.src
            if other == n.name:
                continue
            relation = g.relation(e.elabel, p.node(e.src).label, p.node(e.dst).label)
            ends = relation.select(F.col("src" if e.src == n.name else "dst").alias("id"), F.col("dst" if e.src == n.name else "src").alias("_o"))
            if n.value is not None or n.predicate is not None:
                ends = ends.join(g.candidates(n), "id", "left_semi")
            if n.name in allowed:
                ends = ends.join(allowed.pop(n.name), "id", "left_semi")
            good = ends.select(F.col("_o").alias("id")).distinct()
            allowed[other] = allowed[other].join(good, "id", "left_semi") if other in allowed else good
            p = Pattern(tuple(m for m in p.nodes if m.name != n.name), p.edges - {e}, p.x, p.y)
            folded = True
            break
    start = candidates
    if p.x in allowed:
        own = allowed.pop(p.x)
        start = own if start is None else start.select("id").join(own, "id", "left_semi")
    if not allowed:
        return image(g, p, start=start).withColumnRenamed(p.x, "id")
    rows, few = start_rows(g, p, start), apart(g, p)
    if few is None:
        return rows.limit(0).withColumnRenamed(p.x, "id")
    rows, bound = bind_few(rows, p, [p.x], few)
    steps = walk(p)
    for i, step in enumerate(steps):
        rows = step_join(g, rows, p, step, bound)
        if step.new:
            bound.append(step.new)
            if step.new in allowed:
                rows = rows.join(allowed[step.new].withColumnRenamed("id", step.new), step.new, "left_semi")
        live = {p.x} | {o for s in steps[i + 1 :] for o in (s.edge.src, s.edge.dst)} | {b for b in bound if any(s.new and p.node(s.new).coincides(p.node(b)) for s in steps[i + 1 :])}
        bound = [b for b in bound if b in live]
        rows = rows.select(*bound).distinct()
    return rows.select(F.col(p.x).alias("id")).distinct()


def selective_cost(g: PropertyGraph) -> Callable[[Pattern, EdgeCond], float]:
    """Cost of an edge: how many of its kind the graph has; rarest kinds are walked first."""
    counts = {(r["src_label"], r["elabel"], r["dst_label"]): r["n"] for r in g.edges.groupBy("src_label", "elabel", "dst_label").agg(F.count("*").alias("n")).collect()}
    return lambda p, e: counts.get((p.node(e.src).label, e.elabel, p.node(e.dst).label), 0)


def simulation(g: PropertyGraph, p: Pattern, max_rounds: int | None = None) -> dict[str, DataFrame]:
    """Dual simulation: for each node the largest set of graph nodes whose links, both ways, lead into the sets of the pattern's neighbours.

    Rounds of semi joins until the counts stay; each round is checkpointed."""
    from .topology import checkpoint_folder

    checkpoint_folder(g.spark)
    sets = {n.name: g.candidates(n) for n in p.nodes}
    counts, rounds = None, 0
    while max_rounds is None or rounds < max_rounds:
        rounds += 1
        for n in p.nodes:
            out = sets[n.name]
            for e in p.at(n.name):
                relation = g.relation(e.elabel, p.node(e.src).label, p.node(e.dst).label)
                for end, far, other in (("src", "dst", e.dst),) * (e.src == n.name) + (("dst", "src", e.src),) * (e.dst == n.name):
                    good = relation.join(sets[other].withColumnRenamed("id", far), far, "left_semi").select(F.col(end).alias("id"))
                    out = out.join(good, "id", "left_semi")
            sets[n.name] = out
        sets = {k: v.checkpoint() for k, v in sets.items()}
        now = {k: v.count() for k, v in sets.items()}
        if now == counts:
            break
        counts = now
    if 0 in (counts or {}).values():
        sets = {k: v.limit(0) for k, v in sets.items()}
    return sets
