"""Shared plans: the common beginnings of several patterns are joined once."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.patterns import NodeCond, Pattern, expand_copies
from ..operators.matching import walk
from ..sources.graph import PropertyGraph


@dataclass
class TrieNode:
    """A step after its parent's; conds: conditions of the bound places; leaves: (rule, place of y or None)."""

    key: tuple = ()
    conds: list[NodeCond] = field(default_factory=list)
    children: dict[tuple, TrieNode] = field(default_factory=dict)
    leaves: list[tuple[str, int | None]] = field(default_factory=list)

    def live(self) -> set[int]:
        """Places that this node's subtree still reads."""
        out = {0} | {y for _, y in self.leaves if y is not None}
        for c in self.children.values():
            out |= {c.key[1], c.key[2]} if c.key[0] == "test" else {c.key[1]}
            if c.key[0] == "bind":
                out |= {i for i, n in enumerate(c.conds[:-1]) if n.coincides(c.conds[-1])}
            out |= {i for i in c.live() if i < len(self.conds)}
        return {i for i in out if i < len(self.conds)}


def build_trie(patterns: dict[str, Pattern]) -> TrieNode:
    """Patterns on one kind of x as a prefix tree of join steps; places number the bound nodes."""
    root = TrieNode()
    for name, p in patterns.items():
        p = expand_copies(p)
        root.conds = [p.node(p.x)]
        place, at = {p.x: 0}, root
        for s in walk(p):
            e = s.edge
            if s.new is None:
                key = ("test", place[e.src], place[e.dst], e.elabel)
                conds = at.conds
            else:
                cond = p.node(s.new)
                old, way = (e.src, "out") if s.new == e.dst else (e.dst, "in")
                key = ("bind", place[old], e.elabel, way, cond.condition, id(cond.predicate) if cond.predicate else None)
                place[s.new] = len(place)
                conds = [*at.conds, cond]
            at = at.children.setdefault(key, TrieNode(key, conds))
        at.leaves.append((name, place.get(p.y)))
    return root


def size(node: TrieNode) -> int:
    """Join steps of the shared plan."""
    return sum(1 + size(c) for c in node.children.values())


def evaluate(g: PropertyGraph, trie: TrieNode, start: DataFrame, held: list[DataFrame]) -> dict[str, tuple[DataFrame, bool]]:
    """For every rule rows (id) or (id, y), whether y is there; start: (id). Frames with several readers are persisted and listed in held."""
    out: dict[str, tuple[DataFrame, bool]] = {}

    def visit(node: TrieNode, rows: DataFrame, names: list[int]) -> None:
        for name, y in node.leaves:
            columns = [F.col("c0").alias("id")] + ([F.col(f"c{y}").alias("y")] if y is not None else [])
            out[name] = (rows.select(*columns).distinct(), y is not None)
        if len(node.children) + len(node.leaves) > 1 and node.key:
            rows = rows.persist()
            held.append(rows)
        for key, child in node.children.items():
            if key[0] == "test":
                _, a, b, elabel = key
                relation = g.relation(elabel, child.conds[a].label, child.conds[b].label)
                if a == b:
                    step = rows.join(relation.where("src = dst").select(F.col("src").alias(f"c{a}")), f"c{a}", "left_semi")
                else:
                    step = rows.join(relation.select(F.col("src").alias(f"c{a}"), F.col("dst").alias(f"c{b}")), [f"c{a}", f"c{b}"], "left_semi")
                bound = names
            else:
                _, old, elabel, way, _, _ = key
                cond, new = child.conds[-1], len(child.conds) - 1
                ends = (child.conds[old].label, cond.label) if way == "out" else (cond.label, child.conds[old].label)
                relation = g.relation(elabel, *ends)
                near = relation.select(F.col("src" if way == "out" else "dst").alias(f"c{old}"), F.col("dst" if way == "out" else "src").alias(f"c{new}"))
                if cond.value is not None or cond.predicate is not None:
                    near = near.join(g.candidates(cond).withColumnRenamed("id", f"c{new}"), f"c{new}", "left_semi")
                step = rows.join(near, f"c{old}")
                for i in names:
                    if cond.coincides(child.conds[i]):
                        step = step.where(F.col(f"c{new}") != F.col(f"c{i}"))
                bound = [*names, new]
            keep = [i for i in bound if i in child.live()]
            step = step.select(*[f"c{i}" for i in keep])
            visit(child, step.distinct() if len(keep) < len(bound) or key[0] == "bind" else step, keep)

    visit(trie, start.select(F.col("id").alias("c0")), [0])
    return out
