"""Sequences, cyclic columns and the ranked transpose against their definitions, and worked examples."""

from __future__ import annotations

import random

import numpy as np
import pytest

from nearpattern.plans import baselines as B
from nearpattern.plans.cells import eval_cells
from nearpattern.plans.kernel import BitSeq, CyclicColumns, RankedTranspose, SymbolSeq, leapfrog
from nearpattern.plans.levels import Options, evaluate
from nearpattern.plans.model import Edge, Mutual, Var, pattern
from test_engine import answers, make_store, random_case

X, Y, Z = map(Var, "xyz")


def test_bits_and_symbols():
    rng = random.Random(1)
    bits = [rng.random() < 0.4 for _ in range(50)]
    b = BitSeq(bits)
    assert [b.rank(i) for i in range(51)] == [sum(bits[:i]) for i in range(51)]
    assert [b.select(j + 1) for j in range(sum(bits))] == [i for i, x in enumerate(bits) if x]
    s = [rng.randint(0, 20) for _ in range(60)]
    q = SymbolSeq(s)
    assert [q.access(i) for i in range(60)] == s
    for c in range(23):
        assert [q.rank(c, i) for i in (0, 13, 60)] == [s[:i].count(c) for i in (0, 13, 60)]
        for a, e in ((0, 60), (7, 30), (5, 5)):
            assert q.next_at_least(a, e, c) == min((x for x in s[a:e] if x >= c), default=None)
            assert q.distinct_in(a, e) == len(set(s[a:e]))
    assert q.select(s[10], s[:11].count(s[10])) == 10


def test_cyclic_columns():
    rng = random.Random(2)
    triples = {(rng.randint(1, 6), rng.randint(1, 3), rng.randint(1, 6)) for _ in range(40)}
    c = CyclicColumns(np.array(sorted(triples)))
    for turn in range(3):
        order = CyclicColumns._TURNS[turn]
        ahead = CyclicColumns._TURNS[(turn + 1) % 3]
        for i in range(c.n):
            j = c.forward_map(turn, i)
            one = {k: v for k, v in zip(order, c.sorted[turn][i])}
            assert one == {k: v for k, v in zip(ahead, c.sorted[(turn + 1) % 3][j])}
            assert c.backward_map((turn + 1) % 3, j) == i
    for bound in ({}, {0: 2}, {1: 1}, {2: 3}, {0: 2, 1: 1}, {0: 2, 2: 3}, {1: 1, 2: 3}):
        match = [t for t in triples if all(t[k] == v for k, v in bound.items())]
        assert c.count(bound) == len(match)
        for free in {0, 1, 2} - set(bound):
            assert c.candidates(bound, free).tolist() == sorted({t[free] for t in match})


def test_leapfrog():
    rng = random.Random(3)
    for _ in range(50):
        sets = [np.array(sorted(rng.sample(range(30), rng.randint(0, 20)))) for _ in range(rng.randint(1, 4))]
        counters = {"leaps": 0, "intersections": 0}
        assert list(leapfrog(sets, counters)) == sorted(set.intersection(*(set(x.tolist()) for x in sets)))


#: Lists of seven nodes. Those of nodes 1 and 2, and the places of node 4 in all lists, are given by the worked
#: example; the other entries are choices of ours.
LISTS = {1: [3, 2, 4], 2: [1, 3, 4], 3: [1, 2, 4], 4: [6, 7, 5], 5: [6, 4, 7], 6: [4, 5, 7], 7: [4, 6, 5]}


def test_ranked_transpose_of_worked_example():
    t = RankedTranspose([[v - 1 for v in LISTS[u]] for u in range(1, 8)], 3)
    assert (t.listers(3, 3) + 1).tolist() == [6, 7, 5, 1, 2, 3]
    assert [len(t.listers(3, k)) for k in (1, 2, 3)] == [2, 3, 6]
    for u in range(7):
        for v in range(7):
            for k in (1, 2, 3):
                a, b = t.span(v, k)
                assert (v in t.forward[u][:k]) == (u in t.backward[a:b].tolist()) == t.near(u, v, k)


def test_cheap_routes_of_worked_example(spark):
    # Cheap edges 2-4, 3-4, 4-5, 4-6 are given; the subject of the one into 1 is a choice of ours.
    edges = {(2, 20, 4), (3, 20, 4), (4, 20, 5), (4, 20, 6), (3, 20, 1)}
    store = make_store(spark, edges, {"vec": LISTS})
    for k, want in ((2, {(2, 4, 6), (3, 4, 6)}), (3, {(2, 4, 6), (3, 4, 6), (2, 4, 5), (3, 4, 5)})):
        p = pattern(Edge(X, 20, Y), Edge(Y, 20, Z), Mutual(Y, k, Z))
        assert answers(evaluate(store, p)) == want == answers(eval_cells(store, p))


@pytest.mark.parametrize("seed", (100, 101, 102))
def test_cells_equal_brute_force(spark, seed):
    edges, lists, p = random_case(seed)
    store = make_store(spark, edges, lists)
    want = B.reference_answers(edges, lists, p)
    assert answers(eval_cells(store, p)) == want
    assert answers(eval_cells(store, p, cells=1, strategy="free")) == want
    counted = eval_cells(store, p, counters=True)
    if counted.columns[0] == "cell":
        assert sum(r["answers"] for r in counted.collect()) == len(answers(evaluate(store, p.__class__(p.items), Options())))
