"""Graph patterns and rules: small driver-side objects, their topology, and their equality up to renaming."""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field, replace
from itertools import permutations

from pyspark.sql import Column


class PatternError(ValueError):
    """A pattern or rule that breaks a rule of its making."""


@dataclass(frozen=True)
class NodeCond:
    """Condition of a pattern node: label, value (None: any) and, if given, a test on the columns of the graph's nodes.

    ``copies`` = k stands for k different nodes with the same condition and the same links."""

    name: str
    label: str
    value: str | None = None
    predicate: Callable[[Callable[[str], Column]], Column] | None = field(default=None, compare=False)
    copies: int = 1

    @property
    def condition(self) -> tuple[str, str]:
        return self.label, "" if self.value is None else f"={self.value}"

    def coincides(self, other: NodeCond) -> bool:
        """One graph node may satisfy both conditions."""
        return self.label == other.label and (self.value is None or other.value is None or self.value == other.value)


@dataclass(frozen=True, order=True)
class EdgeCond:
    src: str
    elabel: str
    dst: str


@dataclass(frozen=True)
class Pattern:
    """Nodes, edges and the two designated nodes; equality is literal, see canonical_code for equality up to names."""

    nodes: tuple[NodeCond, ...]
    edges: frozenset[EdgeCond]
    x: str = "x"
    y: str = "y"

    @classmethod
    def of(cls, nodes: Iterable[NodeCond], edges: Iterable[tuple[str, str, str]], x: str = "x", y: str = "y") -> Pattern:
        return cls(tuple(nodes), frozenset(EdgeCond(*e) for e in edges), x, y)

    def node(self, name: str) -> NodeCond:
        return next(n for n in self.nodes if n.name == name)

    @property
    def names(self) -> list[str]:
        return [n.name for n in self.nodes]

    def at(self, name: str) -> list[EdgeCond]:
        return sorted(e for e in self.edges if name in (e.src, e.dst))

    def with_edge(self, edge: EdgeCond) -> Pattern:
        return replace(self, edges=self.edges | {edge})

    def validate(self) -> Pattern:
        names = self.names
        if len(set(names)) != len(names):
            raise PatternError("node names repeat")
        if self.x not in names or self.y not in names or self.x == self.y:
            raise PatternError("x and y must be two nodes of the pattern")
        if any(n.copies < 1 for n in self.nodes):
            raise PatternError("copies must be positive")
        if self.node(self.x).copies > 1 or self.node(self.y).copies > 1:
            raise PatternError("designated nodes stand for one node each")
        for e in self.edges:
            if e.src not in names or e.dst not in names:
                raise PatternError(f"edge {e} has an end that is no node")
            if e.src == e.dst and self.node(e.src).copies > 1:
                raise PatternError("a node of several copies has a self loop")
        return self


@dataclass(frozen=True)
class Rule:
    """antecedent => consequent edge from x to y; P_R, the antecedent with the consequent, must be connected."""

    name: str
    antecedent: Pattern
    elabel: str

    @property
    def consequent(self) -> EdgeCond:
        return EdgeCond(self.antecedent.x, self.elabel, self.antecedent.y)

    @property
    def whole(self) -> Pattern:
        return self.antecedent.with_edge(self.consequent)

    def validate(self) -> Rule:
        q = self.antecedent.validate()
        if not q.edges:
            raise PatternError("the antecedent has no edge")
        if self.consequent in q.edges:
            raise PatternError("the consequent stands in the antecedent")
        if not is_connected(self.whole):
            raise PatternError("the rule's pattern is not connected")
        return self


def expand_copies(p: Pattern) -> Pattern:
    """A node of k copies becomes k nodes with the same links; two copied neighbours link pair by pair."""
    twins = {n.name: [n.name if n.copies == 1 else f"{n.name}_{i}" for i in range(1, n.copies + 1)] for n in p.nodes}
    nodes = tuple(replace(n, name=t, copies=1) for n in p.nodes for t in twins[n.name])
    return Pattern(nodes, frozenset(EdgeCond(a, e.elabel, b) for e in p.edges for a in twins[e.src] for b in twins[e.dst]), p.x, p.y)


def distances(p: Pattern, start: str) -> dict[str, int]:
    """Undirected distances from a node to those it reaches."""
    out, frontier = {start: 0}, [start]
    while frontier:
        name = frontier.pop(0)
        for e in p.at(name):
            other = e.dst if e.src == name else e.src
            if other not in out:
                out[other] = out[name] + 1
                frontier.append(other)
    return out


def is_connected(p: Pattern) -> bool:
    return len(distances(p, p.nodes[0].name)) == len(p.nodes)


def radius(p: Pattern, name: str) -> int:
    """Longest undirected distance from the node; PatternError if some node is out of reach."""
    found = distances(p, name)
    if len(found) < len(p.nodes):
        raise PatternError("the pattern is not connected")
    return max(found.values())


def subsumes(small: Pattern, large: Pattern) -> bool:
    """small's nodes and edges are among large's, with the same conditions and copies."""
    own = {n.name: (n.condition, n.copies) for n in large.nodes}
    return all(own.get(n.name) == (n.condition, n.copies) for n in small.nodes) and small.edges <= large.edges


def _digest(x: object) -> str:
    return hashlib.blake2b(repr(x).encode(), digest_size=8).hexdigest()


def refined_colours(p: Pattern) -> dict[str, str]:
    """Stable colours of the nodes: condition, copies and marks of x and y, refined by the colours around."""
    colour = {n.name: _digest((n.condition, n.copies, n.name == p.x, n.name == p.y)) for n in p.nodes}
    kinds = 0
    while len(set(colour.values())) > kinds:
        kinds = len(set(colour.values()))
        colour = {
            n: _digest((colour[n], sorted({(e.elabel, "out", colour[e.dst]) for e in p.edges if e.src == n}), sorted({(e.elabel, "in", colour[e.src]) for e in p.edges if e.dst == n})))
            for n in p.names
        }
    return colour


def bisim_signature(p: Pattern) -> str:
    """Signature of the coarsest bisimulation with x and y marked; automorphic patterns have equal ones, not conversely."""
    return _digest(sorted(set(refined_colours(p).values())))


def canonical_code(p: Pattern) -> str:
    """A readable code that is equal for two patterns exactly if a renaming makes them equal and keeps x and y.

    Only orders that agree with a refinement by counts are tried, so symmetric nodes alone cost permutations."""
    colour = {n.name: _digest((n.condition, n.copies, n.name == p.x, n.name == p.y)) for n in p.nodes}
    for _ in p.nodes:
        colour = {n: _digest((colour[n], sorted((e.elabel, "out", colour[e.dst]) for e in p.edges if e.src == n), sorted((e.elabel, "in", colour[e.src]) for e in p.edges if e.dst == n))) for n in p.names}
    rank = lambda n: (n != p.x, n != p.y, p.node(n).condition, colour[n])
    classes: dict[tuple, list[str]] = {}
    for n in sorted(p.names, key=rank):
        classes.setdefault(rank(n), []).append(n)

    def orders(rest: list[list[str]]) -> Iterable[list[str]]:
        if not rest:
            yield []
            return
        for head in permutations(rest[0]):
            for tail in orders(rest[1:]):
                yield [*head, *tail]

    def code(order: list[str]) -> tuple[str, ...]:
        short = {n: "x" if n == p.x else "y" if n == p.y else f"n{i}" for i, n in enumerate(order)}
        return tuple(sorted(f"{short[e.src]}-{e.elabel}>{short[e.dst]}" for e in p.edges))

    best, first = min((code(o), o) for o in orders(list(classes.values())))
    label = lambda n: p.node(n).label + (f"={p.node(n).value}" if p.node(n).value is not None else "") + (f"*{p.node(n).copies}" if p.node(n).copies > 1 else "")
    return ",".join(label(n) for n in first) + "|" + ",".join(best)


def automorphic(a: Pattern, b: Pattern) -> bool:
    """Equal up to names: the cheap signature first, the exact code only if it agrees."""
    return bisim_signature(a) == bisim_signature(b) and canonical_code(a) == canonical_code(b)


def pattern_to_dict(p: Pattern) -> dict:
    return {"nodes": [[n.name, n.label, n.value, n.copies] for n in p.nodes], "edges": sorted([e.src, e.elabel, e.dst] for e in p.edges), "x": p.x, "y": p.y}


def pattern_from_dict(d: dict) -> Pattern:
    return Pattern.of([NodeCond(n, lab, v, None, c) for n, lab, v, c in d["nodes"]], [tuple(e) for e in d["edges"]], d["x"], d["y"])
