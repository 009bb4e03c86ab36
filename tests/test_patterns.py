import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from rulegrove.functions.patterns import NodeCond, Pattern, PatternError, Rule, automorphic, bisim_signature, canonical_code, expand_copies, is_connected, pattern_from_dict, pattern_to_dict, radius, subsumes
from rulegrove.sources.examples import restaurant_rules, retail_rules, suspect_rule


def renamed(p: Pattern, names: dict[str, str]) -> Pattern:
    from dataclasses import replace

    m = lambda n: names.get(n, n)
    return Pattern.of([replace(n, name=m(n.name)) for n in reversed(p.nodes)], [(m(e.src), e.elabel, m(e.dst)) for e in p.edges], m(p.x), m(p.y))


def test_validation():
    x, y, s = NodeCond("x", "cust"), NodeCond("y", "brand"), NodeCond("s", "segment")
    Rule("ok", Pattern.of([x, y, s], [("x", "in_segment", "s")]), "prefers").validate()
    with pytest.raises(PatternError):
        Rule("empty antecedent", Pattern.of([x, y], []), "prefers").validate()
    with pytest.raises(PatternError):
        Rule("consequent inside", Pattern.of([x, y], [("x", "prefers", "y")]), "prefers").validate()
    with pytest.raises(PatternError):
        Rule("unconnected", Pattern.of([x, y, s, NodeCond("t", "part")], [("t", "typed", "s")]), "prefers").validate()
    with pytest.raises(PatternError):
        Pattern.of([x, NodeCond("x", "cust")], []).validate()
    with pytest.raises(PatternError):
        Pattern.of([x, y], [("x", "a", "z")]).validate()
    for r in [*restaurant_rules().values(), *retail_rules(), suspect_rule()]:
        r.validate()


def test_topology():
    r = restaurant_rules()["R1"]
    assert radius(r.antecedent, "x") == 2 and radius(r.whole, "x") == 1 and is_connected(r.whole) and not is_connected(restaurant_rules()["R5"].antecedent)
    assert len(expand_copies(r.antecedent).nodes) == 7 and len(expand_copies(r.antecedent).edges) == 14
    assert subsumes(restaurant_rules()["R5"].antecedent, restaurant_rules()["R7"].antecedent)
    assert not subsumes(restaurant_rules()["R7"].antecedent, restaurant_rules()["R5"].antecedent)
    assert pattern_from_dict(pattern_to_dict(r.antecedent)) == r.antecedent


def test_equality_up_to_names():
    for r in [*restaurant_rules().values(), *retail_rules()]:
        p = r.whole
        q = renamed(p, {n: f"z{i}" for i, n in enumerate(p.names) if n not in (p.x, p.y)})
        assert automorphic(p, q) and canonical_code(p) == canonical_code(q)
    codes = [canonical_code(r.whole) for r in retail_rules()]
    assert len(set(codes)) == len(codes)


def test_bisimilar_but_different():
    """Directed cycles of three and six nodes: equal signatures, different codes."""
    cycle = lambda n: Pattern.of([NodeCond("x", "a"), NodeCond("y", "b"), *[NodeCond(f"c{i}", "c") for i in range(n)]], [("x", "e", "y"), *[(f"c{i}", "e", f"c{(i + 1) % n}") for i in range(n)]])
    assert bisim_signature(cycle(3)) == bisim_signature(cycle(6)) and not automorphic(cycle(3), cycle(6))


@st.composite
def small(draw):
    n = draw(st.integers(2, 5))
    names = ["x", "y", *[f"n{i}" for i in range(n - 2)]]
    nodes = [NodeCond(k, draw(st.sampled_from("ab"))) for k in names]
    edges = draw(st.sets(st.tuples(st.sampled_from(names), st.sampled_from("ef"), st.sampled_from(names)), max_size=6))
    return Pattern.of(nodes, edges)


@settings(max_examples=80, deadline=None)
@given(small(), st.randoms())
def test_renaming_changes_nothing(p, draw):
    rest = [n for n in p.names if n not in ("x", "y")]
    new = [f"m{i}" for i in range(len(rest))]
    draw.shuffle(new)
    q = renamed(p, dict(zip(rest, new, strict=True)))
    assert bisim_signature(p) == bisim_signature(q) and canonical_code(p) == canonical_code(q)


@settings(max_examples=60, deadline=None)
@given(small(), small())
def test_code_decides_isomorphism(p, q):
    from itertools import permutations

    a, b = [n for n in p.names if n not in "xy"], [n for n in q.names if n not in "xy"]
    equal = len(a) == len(b) and any(
        {n.name: n.condition for n in renamed(p, dict(zip(a, order, strict=True))).nodes} == {n.name: n.condition for n in q.nodes} and renamed(p, dict(zip(a, order, strict=True))).edges == q.edges for order in permutations(b)
    )
    assert automorphic(p, q) == equal
