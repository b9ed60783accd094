"""Work that must not grow with what the answer doesn't need."""

from __future__ import annotations

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from nearpattern.operators import knn as K


def test_price_lists_by_value(spark, monkeypatch):
    """Few values in many rows: no candidate row is ranked by itself, and lists equal brute force."""
    rng = random.Random(3)
    rows = [(i, float(rng.randint(0, 12))) for i in range(300)] + [(1000, 40.0), (1001, 41.5), (1002, 38.5), (1003, None)]
    df = spark.createDataFrame(rows, "id bigint, x double")
    want = set()
    known = [(i, x) for i, x in rows if x is not None]
    for u, x in known:
        nearest = sorted((abs(x - y), v) for v, y in known if v != u)[:7]
        want |= {(u, r, v, d) for r, (d, v) in enumerate(nearest, 1)}
    monkeypatch.setattr(K, "_merged", None)
    for small in (1 << 26, 0):
        monkeypatch.setattr(K, "MAX_BLOCK_BYTES", small)
        assert set(map(tuple, K.knn_1d(df, "id", "x", 7).collect())) == want


def test_shortlisted_lists(monkeypatch):
    """The product of matrices only shortlists: lists are those of differences, ties, copies and large numbers included."""
    rng = np.random.default_rng(1)
    grid = np.floor(rng.random((3000, 9)) * 4)
    grid[500:1500] = grid[0]
    vectors = rng.normal(size=(3000, 64)).astype(np.float32).astype(float)
    far = grid.copy()
    far[0] *= 1e9
    ids = np.repeat(np.arange(1500), 2)  # repeated ids leave each other out
    for block, block_ids in ((vectors, np.arange(3000)), (grid, np.arange(3000)), (grid + 1e6, np.arange(3000)), (far, np.arange(3000)), (grid, ids)):
        for crowd in (1_000_000, 10):
            monkeypatch.setattr(K, "CROWD", crowd)
            for exclude in (True, False):
                got = K._nearest_l2(block_ids[:600], block[:600], block_ids, block, 10, exclude)
                monkeypatch.setattr(K, "SHORTLIST", 1 << 60)
                want = K.nearest(block_ids[:600], block[:600], block_ids, block, 10, "l2", exclude)
                monkeypatch.undo()
                monkeypatch.setattr(K, "CROWD", crowd)
                assert all(np.array_equal(a, b) for a, b in zip(got, want))
    vectors[5, 0] = np.inf
    assert K._nearest_l2(np.arange(9), vectors[:9], np.arange(3000), vectors, 10, True) is None


def test_a_pattern_makes_its_own_edges_only(spark, monkeypatch):
    """A query without atoms makes no edges, one with atoms those of its predicates."""
    from nearpattern.plans import levels as L
    from nearpattern.plans import store as ST
    from nearpattern.plans import workloads as W
    from nearpattern.queries import QUERIES

    tables = "/root/testdata/sf0.001"
    asked = []
    build = ST.build_edges
    monkeypatch.setattr(ST, "build_edges", lambda spark, d, predicates=None: asked.append(predicates) or build(spark, d, predicates))
    monkeypatch.setattr(ST, "_stores", {})
    QUERIES["no_reverse"](spark, tables).count()
    assert asked == []
    L.evaluate(ST.open_store(spark, tables), W.closing_clause()).count()
    assert asked == [{13}]


def _small_store(spark):
    from nearpattern.plans.store import Store

    rng = random.Random(5)
    edges = {(s, p, rng.randrange(30)) for p in (20, 21) for s in range(30) for _ in range(2)}
    lists = {u: rng.sample([v for v in range(30) if v != u], 4) for u in range(30)}
    near = spark.createDataFrame([(u, r, v, float(r)) for u, vs in lists.items() for r, v in enumerate(vs, 1)], "u bigint, rank int, v bigint, dist double")
    return Store(spark.createDataFrame(sorted(edges), "s bigint, p bigint, o bigint"), {"vec": near}), edges, lists


def test_postponing_makes_no_product(spark, monkeypatch):
    """Atoms that only clauses connect, or one variable without clauses, are joined by the clauses; answers equal brute force."""
    from nearpattern.plans import baselines as B
    from nearpattern.plans import workloads as W
    from nearpattern.plans.model import Edge, Near, Unlike, Var, pattern

    x, y, z, n, u = map(Var, "xyznu")
    monkeypatch.setattr(B, "LARGE", 0)
    store, edges, lists = _small_store(spark)
    apart = pattern(Edge(x, 20, 3), Near(x, 3, y), Edge(u, 21, y), Near(y, 3, z), Edge(z, 20, 7), select=("x", "y", "z"))
    hinged = pattern(Edge(x, 20, n), Near(x, 2, y), Edge(y, 21, n), Unlike(x, y))
    both = pattern(Edge(x, 20, n), Edge(y, 21, z), Near(x, 4, y), Near(n, 4, z))
    parts = [set(p.head) for p in B.atom_blocks(W.similar_parts_nation(), lambda g: 4.0 ** len(g))]
    assert {"p", "s", "n", "x"} in parts or {"s", "n", "p2", "s2", "x2"} in parts
    assert [set(p.head) for p in B.atom_blocks(apart)] == [{"x"}, {"y"}, {"z"}]
    assert [set(p.head) for p in B.atom_blocks(hinged)] == [{"x", "n"}, {"y", "n"}]
    for p in (apart, hinged, both):
        out = B.eval_postpone(store, p)
        plan = out._jdf.queryExecution().optimizedPlan().toString()
        assert "Join Cross" not in plan and "Join Inner\n" not in plan
        whole = pattern(*p.items)
        places = [whole.vars.index(v) for v in p.head]
        assert sorted(map(tuple, out.collect())) == sorted({tuple(a[k] for k in places) for a in B.reference_answers(edges, {"vec": lists}, whole)})


def test_profiles_count_bytes_once(spark):
    """Letters of one and two bytes in either case, other characters, empty and null texts: as by replacing; no letter is a scan of its own."""
    texts = ["", "aAbBzZ", "éÉèßß ẞ", "日本語 é", "x\u00c3\u00e3ñÑ", "ÿÀ😀a" * 50, "\u0000a", None]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    out = K.letter_profile(df)
    assert "replace(" not in out._jdf.queryExecution().optimizedPlan().toString().lower()
    want = {}
    for i, text in enumerate(texts):
        if text is not None:
            forms = [{c, c.upper()} if len(c.upper()) == 1 else {c} for c in K.LETTERS]
            want[i] = [float(sum(text.count(f) for f in some) * 10_000 // max(1, len(text))) for some in forms]
    assert {r["doc_id"]: list(r["profile"]) for r in out.collect()} == want


def test_columns_rank_few_pairs(spark):
    """The column form ranks only pairs within a bound, and its lists equal the kernel's."""
    rng = np.random.default_rng(4)
    x = np.floor(rng.random((2200, 3)) * 40)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id bigint, x array<double>")
    out = K.knn_exact_columns(df, "id", "x", 5)
    assert "most" in out._jdf.queryExecution().optimizedPlan().toString()
    assert sorted(map(tuple, out.collect())) == sorted(map(tuple, K.knn_exact(df, "id", "x", 5).collect()))


@pytest.mark.parametrize("dense", [0, 1 << 24])
def test_cells_answer_in_batches(monkeypatch, dense):
    """Batches of a cell hold the answers of the search by depth, and no binding is grown by itself."""
    from nearpattern.plans import kernel as C
    from nearpattern.plans import workloads as W
    from nearpattern.plans.model import Domain, Edge, Near, Unlike, Var, pattern

    monkeypatch.setattr(C, "DENSE", dense)
    monkeypatch.setattr(C, "BATCH", 37)
    rng = np.random.default_rng(2)
    x, y, z, w = map(Var, "xyzw")
    for p in (W.diamond_plain(), W.triangle(), pattern(Edge(x, 13, y), Near(y, 3, z), Domain(z, "vec"), Unlike(x, z)), pattern(Edge(x, 13, y), Edge(z, w, y), Near(x, 2, z)), pattern(Edge(x, 13, y), Edge(z, 13, w))):
        edges = np.unique(rng.integers(0, 12, (60, 2)), axis=0)
        rows = {}
        for k, i in enumerate(p.items):
            if isinstance(i, Edge):
                rows[k] = np.stack([edges[:, 0], np.full(len(edges), 13), edges[:, 1]], axis=1)
            elif isinstance(i, (Near, Domain)):
                rows[k] = np.concatenate([edges, np.zeros((len(edges), 1), np.int64)], axis=1)
        want = sorted(C.make_cell(p, rows).search(p, "guarded"))
        got = [tuple(map(int, r)) for b in C.search_batches(p, rows) for r in b]
        assert sorted(got) == want and len(want) > 0
        assert [len(b) for b in C.search_batches(p, {})] == []


def test_profiles_meet_in_one_packed_block(spark, monkeypatch):
    """Whole numbers are sent in two bytes each, so the block of profiles isn't cut, and leaves out of reach are not looked at."""
    rng = np.random.default_rng(2)
    x = np.floor(np.concatenate([rng.normal(c, 40, size=(1500, 12)) for c in (0, 900, 2500, 6000, -4000, 9000)]))
    x[100:400] = x[100]
    x[:, 3:] *= 0.0  # few axes hold all variance
    ids = np.arange(len(x)) * 3
    df = spark.createDataFrame([(int(u), list(map(float, v))) for u, v in zip(ids, x)], "id bigint, x array<double>")
    block = K.Block(ids, x.astype(np.int16))
    assert len(block.ends) > 6
    places = np.zeros(1, np.int64)
    assert (block.floors(x[places] - block.centre) > 1e6).sum() >= len(block.low) // 2
    monkeypatch.setattr(K, "MAX_BLOCK_BYTES", 2 * x.size)
    monkeypatch.setattr(K, "knn_blocked", None)
    got = {(r["u"], r["rank"]): (r["v"], r["dist"]) for r in K.knn_exact(df, "id", "x", 7).collect()}
    assert len(got) == 7 * len(x)
    for i in rng.choice(len(x), 200, replace=False):
        d = np.sqrt(((x - x[i]) ** 2).sum(axis=1))
        d[i] = np.inf
        best = np.lexsort((ids, d))[:7]
        assert [got[ids[i], r] for r in range(1, 8)] == [(ids[j], d[j]) for j in best]
    assert K._narrow(df.selectExpr("x")) == ("smallint", 2)
    assert K._narrow(df.selectExpr("transform(x, e -> e + 0.5D) AS x"))[1] == 4 and K._narrow(df.selectExpr("transform(x, e -> e + 0.1D) AS x"))[1] == 8


def test_precision_reads_lists_once(spark):
    """Entries are counted by the least k that answers them, not once for each k; unknown classes count as in SQL."""
    from nearpattern.plans import quality as Q

    rng = np.random.default_rng(5)
    lists = [(u, r, int(v)) for u in range(40) for r, v in enumerate(rng.permutation([w for w in range(40) if w != u])[:10], 1)]
    knn = spark.createDataFrame(lists, "u bigint, rank int, v bigint")
    label = {i: None if i % 7 == 0 else str(i % 3) for i in range(40)}
    classes = spark.createDataFrame(list(label.items()), "id bigint, class string")
    asked = Q.paired_precision(knn, classes, (2, 5, 10))
    plan = asked._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Generate explode") == 1 and "FullOuter" not in plan
    got = {(r["k"], r["strategy"]): r for r in asked.collect()}
    for k in (2, 5, 10):
        ahead = {(u, v) for u, r, v in lists if r <= k}
        back = {(v, u) for u, v in ahead}
        share = {}
        for s, pairs in (("forward", ahead), ("reverse", back), ("intersection", ahead & back), ("union", ahead | back)):
            for x in {u for u, _ in pairs}:
                equal = [label[x] == label[v] for u, v in pairs if u == x and None not in (label[x], label[v])]
                share[s, x] = sum(equal) / sum(u == x for u, _ in pairs) if equal else None
        for s in ("reverse", "intersection", "union"):
            both = [x for x in range(40) if (s, x) in share and ("forward", x) in share]
            mean = lambda t: np.mean([share[t, x] for x in both if share[t, x] is not None])  # noqa: B023, E731
            assert (got[k, s]["both"], got[k, s]["precision"], got[k, s]["forward_precision"]) == (len(both), pytest.approx(mean(s), abs=1e-6), pytest.approx(mean("forward"), abs=1e-6))


def test_violations_evaluate_once(spark, monkeypatch):
    """A workload is evaluated once, and subjects are counted without a copy of all edges."""
    from nearpattern.plans import levels as L
    from nearpattern.plans import measures as M
    from nearpattern.plans import workloads as W
    from nearpattern.plans.store import open_store
    from nearpattern.sources.graph import build_edges

    tables = "/root/testdata/sf0.001"
    store = open_store(spark, tables)
    monkeypatch.setattr(store, "all_edges", None)
    store.cache.pop("subjects", None)
    runs, evaluate = [], L.evaluate
    monkeypatch.setattr(L, "evaluate", lambda *a, **b: runs.append(a) or evaluate(*a, **b))
    assert M.violations(store, W.q3()) == {"repeats": 0, "over_bound": 0}
    assert len(runs) == 1 and store.all_edges is None
    assert store.subjects() == build_edges(spark, tables).select("s").distinct().count()


def test_refinement_sends_vectors_once(spark, monkeypatch):
    """Rounds look at vectors that tasks hold and never at a pair that only old entries lead to; copies and ties go by id, started lists grow."""
    rng = np.random.default_rng(6)
    x = rng.normal(size=(700, 12)).astype(np.float32)
    x[100:140] = x[100]
    x[300:] = np.floor(x[300:] * 2) + 20
    ids = 5 * np.arange(len(x)) - 40
    df = spark.createDataFrame([(int(u), list(map(float, v))) for u, v in zip(ids, x)], "id bigint, x array<double>").repartition(3)
    exact = K.knn_exact(df, "id", "x", 6).cache()
    joined, started = K._with_distance, None
    monkeypatch.setattr(K, "_with_distance", None)
    for turn, length in ((0, 12), (1, 24)):
        started = K.knn_refine(df, "id", "x", 6, rounds=5, seed=1 + turn, wide=2, start=started, whole=True)
        rows = started.collect()
        assert len({(r["u"], r["v"]) for r in rows}) == len(rows) == length * len(x) and max(r["rank"] for r in rows) == length
    for r in rows:
        assert r["dist"] == pytest.approx(np.linalg.norm(x[(r["u"] + 40) // 5].astype(float) - x[(r["v"] + 40) // 5]), abs=1e-9) and r["u"] != r["v"]
    assert K.knn_recall(K.cut_ranks(started, 6), exact).first()["recall"] >= 0.95
    copies = {(r["u"], r["rank"]): r["v"] for r in rows if 100 <= (r["u"] + 40) // 5 < 140}
    assert all([copies[ids[i], r] for r in range(1, 7)] == [ids[j] for j in range(100, 140) if j != i][:6] for i in range(100, 140))
    held = K._lists(K._prepared(df, "id", "x"), 12, 12, "l2")
    held.improve(12, 50)
    while held.improve(12):
        pass
    assert held.improve(12) == 0 and (held.near < K.FRESH).all()
    monkeypatch.setattr(K, "_with_distance", joined)
    monkeypatch.setattr(K, "MAX_BLOCK_BYTES", 0)
    few = df.where("id < 500")
    again = K.knn_refine(few, "id", "x", 4, rounds=2, start=K.knn_refine(few, "id", "x", 4, rounds=2, whole=True))
    monkeypatch.undo()
    assert K.knn_recall(again, K.knn_exact(few, "id", "x", 4)).first()["recall"] >= 0.9


def test_violations_of_a_variable_n(spark):
    """A workload may call a variable n, as the counts of answers were."""
    from nearpattern.plans import measures as M
    from nearpattern.plans import workloads as W
    from nearpattern.plans.store import open_store

    store = open_store(spark, "/root/testdata/sf0.001")
    assert "n" in W.nearest_same_nation().head
    assert M.violations(store, W.nearest_same_nation()) == {"repeats": 0, "over_bound": 0}


def test_repeats_are_counted_packed(spark):
    """Equal rows are counted whatever the spans of the columns, null among them, and no rows at all."""
    from nearpattern.plans import measures as M

    rows = [(None, 1, 2), (None, 1, 2), (0, 1, 2), (7 * 10**12, -5, 2), (7 * 10**12, -5, 2), (7 * 10**12, -5, 2), (7 * 10**12, -5, None), (1, 9 * 10**18, 2), (1, 9 * 10**18, 3), (1, 9 * 10**18, 3)]
    df = spark.createDataFrame(rows, "n bigint, x bigint, y bigint")
    assert M.repeated(df) == len(rows) - len(set(rows)) == 4
    assert M.repeated(df.where("y > 100")) == 0


def test_columns_multiply_compiled(spark, monkeypatch):
    """Products of 64 coordinates are made in one compiled plan, few pairs leave it, and lists equal the kernel's: ties, a null id, and numbers too large to square."""
    kept, stage = {}, K.stage
    monkeypatch.setattr(K, "stage", lambda df, tag, *by: kept.setdefault(tag, stage(df, tag, *by)))
    rng = np.random.default_rng(6)
    x = np.floor(rng.random((2100, 64)) * 3)
    x[50:90] = x[50]
    rows = [(i, v.tolist()) for i, v in enumerate(x)]
    fields = spark.conf.get("spark.sql.codegen.maxFields")
    df = spark.createDataFrame(rows, "id bigint, x array<double>")
    want = sorted(map(tuple, K.knn_exact(df, "id", "x", 5).collect()))
    out = K.knn_exact_columns(spark.createDataFrame([*rows, (None, rows[0][1])], "id bigint, x array<double>"), "id", "x", 5)
    assert sorted(map(tuple, out.collect())) == want
    assert kept["pairs"].count() < len(rows) ** 2 / 20 and spark.conf.get("spark.sql.codegen.maxFields") == fields
    kept.clear()
    large = spark.createDataFrame([(i, [c * 1e200 for c in v[:2]]) for i, v in rows[:60]], "id bigint, x array<double>")
    assert K.knn_exact_columns(large, "id", "x", 5).count() == 300 and "pairs" not in kept
