"""All strategies against brute force on random relations, and the degenerate cases."""

from __future__ import annotations

import random

import pytest

from nearpattern.plans import baselines as B
from nearpattern.plans import levels as L
from nearpattern.plans.model import Edge, Either, Mutual, Near, Pattern, PatternError, UnsupportedPattern, Var, Within, pattern
from nearpattern.plans.normalize import normalize
from nearpattern.plans.parse import parse_pattern
from nearpattern.plans.store import Store

X, Y, Z, W = map(Var, "xyzw")


def make_store(spark, edges, lists, numbers=None):
    e = spark.createDataFrame(sorted(edges) or [(-1, -1, -1)], "s bigint, p bigint, o bigint").where("s >= 0")
    near = {}
    for rel, by in lists.items():
        rows = [(u, r, v, float(r)) for u, vs in by.items() for r, v in enumerate(vs, 1)]
        near[rel] = spark.createDataFrame(rows, "u bigint, rank int, v bigint, dist double")
    nums = {k: spark.createDataFrame(list(v.items()), "u bigint, x double") for k, v in (numbers or {}).items()}
    return Store(e, near, nums)


def answers(df) -> set[tuple]:
    rows = [tuple(r) for r in df.collect()]
    assert len(rows) == len(set(rows)), "repeated answers"
    return set(rows)


def random_case(seed: int):
    rng = random.Random(seed)
    nodes = list(range(1, rng.randint(5, 8)))
    edges = {(rng.choice(nodes), rng.choice([20, 21]), rng.choice(nodes)) for _ in range(rng.randint(8, 24))}
    lists = {"vec": {u: rng.sample([v for v in nodes if v != u], rng.randint(1, 3)) for u in nodes if rng.random() < 0.9}}
    terms = lambda: rng.choice([X, Y, Z, X, Y, Z, rng.choice(nodes)])
    items = [Edge(terms(), rng.choice([20, 21, 20, W]) if rng.random() < 0.3 else rng.choice([20, 21]), terms()) for _ in range(rng.randint(1, 3))]
    for _ in range(rng.randint(1, 2)):
        a, b = rng.sample([X, Y, Z], 2)
        items.append(rng.choice([Near, Mutual])(a, rng.randint(1, 3), b))
    return edges, lists, Pattern(tuple(items))


@pytest.mark.parametrize("seed", range(4))
def test_strategies_equal_brute_force(spark, seed):
    edges, lists, p = random_case(seed)
    store = make_store(spark, edges, lists)
    want = B.reference_answers(edges, lists, p)
    for options in (L.Options(), L.Options(strategy="free"), L.Options(strategy="component", adapt="level"), L.Options(adapt="row", counts="distinct"), L.Options(strategy="free", adapt="row"), L.Options(merge_mutual=True, lonely="eager")):
        assert answers(L.evaluate(store, p, options)) == want, options
    assert answers(B.eval_pairwise(store, p)) == want
    assert answers(B.eval_materialized(store, p)) == want
    try:
        assert answers(B.eval_postpone(store, p)) == want
    except UnsupportedPattern:
        pass


def test_head_hides_lonely_variables(spark):
    edges = {(1, 20, 2), (1, 20, 3), (2, 20, 3)}
    store = make_store(spark, edges, {"vec": {1: [2], 2: [3], 3: [1]}})
    p = pattern(Edge(X, 20, Y), Near(X, 1, Z), select=("x", "z"))
    assert answers(L.evaluate(store, p)) == B.reference_answers(edges, {"vec": {1: [2], 2: [3], 3: [1]}}, p) == {(1, 2), (2, 3)}


def test_degenerate(spark):
    edges = {(1, 20, 2), (2, 20, 1), (3, 20, 3)}
    lists = {"vec": {1: [2, 3], 2: [1], 3: [2, 1]}}
    store = make_store(spark, edges, lists, {"price": {1: 0.0, 2: 0.5, 3: 2.0}})
    assert answers(L.evaluate(store, pattern(Edge(X, 20, X)))) == {(3,)}
    assert answers(L.evaluate(store, pattern(Edge(X, 20, Y), Near(1, 1, 2)))) == {(1, 2), (2, 1), (3, 3)}
    assert answers(L.evaluate(store, pattern(Edge(X, 20, Y), Near(2, 2, 3)))) == set()
    assert answers(L.evaluate(store, pattern(Edge(X, 20, Y), Near(1, 2, 1)))) == set()
    assert answers(L.evaluate(store, pattern(Edge(X, 20, Y), Edge(9, 20, 9)))) == set()
    assert answers(L.evaluate(store, pattern(Edge(X, 20, Y), Within(X, 0.5, Y)))) == {(1, 2), (2, 1)}
    assert answers(L.evaluate(store, pattern(Near(X, 5, 2), Edge(X, W, Y)))) == {(1, 20, 2), (3, 20, 3)}
    with pytest.raises(PatternError):
        normalize(pattern(Edge(X, 20, Y), Near(X, 1, X)))
    with pytest.raises(UnsupportedPattern):
        B.eval_postpone(store, pattern(Edge(X, 20, Y), Near(Z, 1, W)))
    assert len(answers(L.evaluate(store, pattern(Edge(X, 20, Y), Near(Z, 1, W))))) == 9


def test_timeout_and_limit(spark):
    store = make_store(spark, {(1, 20, 2), (2, 20, 3)}, {"vec": {1: [2]}})
    p = pattern(Edge(X, 20, Y))
    assert L.run(store, p, limit=1) == 1
    seen: list = []
    assert L.run(store, p, consume=seen.append) == 2 and {tuple(r) for r in seen} == {(1, 2), (2, 3)}
    many = spark.range(3000).selectExpr("id AS s", "20L AS p", "pmod(id, 2) AS o")
    slow = Store(many)
    with pytest.raises(TimeoutError):
        L.run(slow, pattern(Edge(X, 20, Y), Edge(Z, 20, Y), Edge(W, 20, Y), Edge(Var("t"), 20, Y)), timeout_s=2)


def test_limits_of_the_store(spark):
    store = make_store(spark, {(1, 20, 2)}, {"vec": {1: [2, 3]}}, {"price": {1: 0.0, 2: 0.5}})
    store.lengths["vec"] = 2
    store.reach["price"] = 1.0
    assert answers(L.evaluate(store, pattern(Edge(X, 20, Y), Near(X, 2, Y)))) == {(1, 2)}
    for clause in (Near(X, 3, Y), Mutual(X, 3, Y), Within(X, 1.5, Y)):
        p = pattern(Edge(X, 20, Y), clause)
        for run in (L.evaluate, B.eval_postpone, B.eval_pairwise):
            with pytest.raises(PatternError):
                run(store, p)


def test_undirected_clauses(spark):
    """The direction comes from the counted atoms; answers are those of the directed clause."""
    edges = {(1, 20, 9), (2, 20, 9), (3, 20, 9), (4, 21, 9)}
    lists = {"vec": {1: [4], 2: [1], 3: [4], 4: [2]}}
    store = make_store(spark, edges, lists)
    p = pattern(Edge(X, 20, Z), Edge(Y, 21, Z), Either(X, 1, Y))
    from_x, from_y = (B.reference_answers(edges, lists, pattern(*p.items[:2], c)) for c in (Near(X, 1, Y), Near(Y, 1, X)))
    assert from_x != from_y and answers(L.evaluate(store, p)) == from_y  # y has one candidate, x three


def test_row_choice_of_many_variables(spark):
    edges = {(i, 20, i + 1) for i in range(1, 10)}
    store = make_store(spark, edges, {"vec": {1: [2]}})
    p = pattern(*(Edge(Var(f"a{i}"), 20, Var(f"a{i + 1}")) for i in range(9)), Near(Var("a0"), 1, Var("a1")))
    assert answers(L.evaluate(store, p, L.Options(adapt="row"))) == {tuple(range(1, 11))}


def test_parse_round_trip():
    p = parse_pattern("select ?x ?y where (?x, 13, ?y) near(?y,10,?z) mutual(?x, 5, ?z) within(?x, 0.5, ?z, price) either(?x,2,?y,doc)")
    assert p.select == ("x", "y") and p.items[0] == Edge(X, 13, Y) and p.items[1] == Near(Y, 10, Z) and p.items[3] == Within(X, 0.5, Z, "price")
    for bad in ("(?x, 13)", "near(?x, a, ?y)", "nope(?x, 1, ?y)", "(?x, 13, y)"):
        with pytest.raises(PatternError):
            parse_pattern(bad)


def test_best_reports_shortfall(spark):
    lists = {"vec": {1: [2, 3, 4, 5], 2: [1], 3: [1], 4: [1], 5: [1]}}
    store = make_store(spark, {(3, 20, 9), (5, 20, 9)}, lists)
    p = pattern(Near(1, 1, Y), Edge(Y, 20, 9))
    rows, k, enough = L.best(store, p, 3, 1, 4)
    assert [tuple(r) for r in rows.collect()] == [(3, 2), (5, 4)] and k == 4 and not enough
