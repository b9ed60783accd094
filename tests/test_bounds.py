"""Program values, graph classes and guarantees of the workload shapes."""

from __future__ import annotations

import pytest

from nearpattern.plans import workloads as W
from nearpattern.plans.bounds import ConstraintGraph, cover_bound, guarantee, simplex, size_bound
from nearpattern.plans.model import Edge, Mutual, Near, Pattern, PatternError, Var, pattern
from nearpattern.plans.normalize import add_domain, dedupe, normalize, orient
from nearpattern.plans.ordering import eligible, order_topological, trace_fraction

N, K, D = 2.0**20, 32, 2.0**22
X, Y, Z, V = map(Var, "xyzv")


@pytest.mark.parametrize(
    "shape,rho",
    [
        (W.triangle(), 30),
        (W.diamond_plain(), 40),
        (W.closing_clause(K), 25),
        (pattern(*W.closing_clause(K).items[:2], Mutual(X, K, Z)), 25),
        (W.two_hop(K), 25),
        (W.q1(K), 40),
        (W.q1(K, mutual=True), 40),
        (W.q2(K), 45),
        (W.q2(K, mutual=True), 45),
        (W.q2(K, closed=True), 45),
        (W.q3(K), 45),
        (W.q4(K), 40),
        (W.q5(K), 45),
        (W.diamond_similar(K), 30),
    ],
)
def test_size_bounds(shape, rho):
    assert size_bound(shape, N).rho == pytest.approx(rho, abs=1e-6)
    assert size_bound(shape, N, D).rho == pytest.approx(rho, abs=1e-6)  # domain weights don't help safe patterns


def test_unsafe_source_needs_the_domain():
    assert size_bound(W.unsafe_source(K), N, D).rho == pytest.approx(42)
    with pytest.raises(ValueError):
        size_bound(W.unsafe_source(K), N)


def test_clause_as_ordinary_relation_is_a_triangle():
    e = [Edge(X, 13, Y), Edge(Y, 13, Z), Edge(X, 13, Z)]
    assert cover_bound(pattern(*e), {i: N for i in e}).rho == pytest.approx(30)


def test_simplex_on_a_small_program():
    value, weights = simplex([3.0, 2.0], [([1, 1], 4.0), ([1, 0], 1.0)])
    assert value == pytest.approx(9) and weights == pytest.approx([1, 3])


def test_guarantees():
    assert guarantee(W.triangle(), "free") == "plain"
    assert guarantee(W.q1(), "guarded") == "acyclic" and guarantee(W.q1(), "free") is None
    assert guarantee(W.two_hop(5), "guarded") == "single_two_cycle"
    assert guarantee(W.q2(mutual=True), "guarded") in ("targeted_two_cycles", None)
    assert guarantee(W.q2(closed=True), "guarded") is None
    e = (Edge(X, 13, Y), Edge(Y, 13, Z))
    assert guarantee(pattern(*e, Mutual(X, 3, Y), Near(Z, 3, X)), "guarded") == "single_two_cycle"
    assert guarantee(pattern(*e, Mutual(X, 3, Y), Near(X, 3, Z)), "guarded") != "single_two_cycle"  # a clause leaves the cycle


def test_graph():
    g = ConstraintGraph(pattern(Near(X, 1, Y), Near(Y, 1, Z), Near(Z, 1, Y), Near(V, 1, V and Var("w"))))
    assert not g.is_acyclic() and set(g.cyclic_arcs()) == {("y", "z"), ("z", "y")}
    assert g.sources() == ["x", "v"] and g.single_two_cycle()
    assert {frozenset(c) for c in g.source_components()} == {frozenset("x"), frozenset("v")}


def test_orders():
    p = W.closing_clause()
    assert order_topological(p).index("x") < order_topological(p).index("z")
    assert eligible(p, [], "guarded") == ["x", "y"] and set(eligible(p, [], "free")) == {"x", "y", "z"}
    assert eligible(p, ["x"], "guarded") == ["y", "z"]
    cyc = pattern(Edge(X, 13, Y), Near(X, 1, Y), Near(Y, 1, X), Near(Y, 1, Z), Edge(Z, 13, Var("t")))
    assert set(eligible(cyc, [], "component")) == {"x", "y"}
    assert W.q5(5).lonely() == ("c", "l1", "l2")
    assert trace_fraction(W.q1(), ["p", "u", "x", "y"]) == 0.5
    with pytest.raises(PatternError):
        order_topological(W.two_hop(5))


def test_rewrites():
    p = dedupe(pattern(Near(X, 5, Y), Near(X, 3, Y), Edge(X, 1, Y), Edge(X, 1, Y)))
    assert p.items == (Near(X, 3, Y), Edge(X, 1, Y))
    assert len(add_domain(W.unsafe_source()).items) == 3 and len(add_domain(W.q1()).items) == 4
    from nearpattern.plans.model import Either

    chosen = orient(Pattern((Edge(X, 1, Y), Near(X, 2, Z), Either(Z, 2, X), Edge(Z, 1, Z))))
    assert Near(X, 2, Z) in chosen.items and ConstraintGraph(chosen).is_acyclic()
    for bad in (pattern(Edge(X, 1, Y), Near(X, 0, Y)), pattern(Edge(X, 1, Y), Near(X, 99, Y)), Pattern((Edge(X, 1, Y),), ("q",)), Pattern(())):
        with pytest.raises(PatternError):
            normalize(bad, {"vec": 50})


def test_instance_counts():
    assert {g: sum(1 for _ in W.instances(g)) for g in ("q1", "q1b", "q2", "q2b", "q2t", "q3", "q4", "q5")} == {"q1": 100, "q1b": 100, "q2": 14, "q2b": 14, "q2t": 14, "q3": 307, "q4": 20, "q5": 307}
    for g in W.GROUPS:
        made = list(W.instances(g))
        assert len({i.pattern for i in made}) == len(made), g
        assert sorted(v[0] for f in W.families(g) for v in f.values) == [i.number for i in made]
