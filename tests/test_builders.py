"""Neighbour builders against numpy, packed forms, formats, quality and streams."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import functions as F

from nearpattern.operators import knn as K
from nearpattern.operators import neighbors as NB
from nearpattern.plans import quality as Q
from nearpattern.sources import formats as FM
from nearpattern.streaming import edges as S


@pytest.fixture(scope="module")
def vectors(spark):
    rng = np.random.default_rng(7)
    x = rng.normal(size=(90, 6)).round(1)
    return x, spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id bigint, x array<double>").repartition(3)


def brute(x: np.ndarray, k: int) -> set[tuple[int, int, int]]:
    out = set()
    for u in range(len(x)):
        order = sorted((v for v in range(len(x)) if v != u), key=lambda v: (((x[u] - x[v]) ** 2).sum(), v))
        out |= {(u, r, v) for r, v in enumerate(order[:k], 1)}
    return out


def ranks(df) -> set[tuple[int, int, int]]:
    return {(r["u"], r["rank"], r["v"]) for r in df.collect()}


def test_exact_builders_agree(vectors):
    x, df = vectors
    want = brute(x, 4)
    rows = K._prepared(df, "id", "x")
    assert ranks(K.knn_exact(df, "id", "x", 4)) == want
    assert ranks(K.knn_exact_columns(df, "id", "x", 4)) == want
    assert ranks(K.knn_blocked(rows, rows, 4, 3)) == want
    assert ranks(K.knn_pivot(df, "id", "x", 4, pivots=5)) == want


def test_approximate_builders(vectors):
    _, df = vectors
    exact = K.knn_exact(df, "id", "x", 5)
    for built, least in ((K.knn_refine(df, "id", "x", 5), 0.9), (K.knn_split(df, "id", "x", 5, leaf=20), 0.7), (K.knn_lsh(df, "id", "x", 5, bands=12, rows_per_band=2, width=2.0), 0.7)):
        r = K.knn_recall(built, exact).first()
        assert r["recall"] >= least and r["distance_ratio"] >= 1 - 1e-9


def test_numbers_with_ties(spark):
    values = [1.0, 1.0, 1.0, 1.0, 2.0, 2.0, 5.0, 5.5, 9.0, 9.0, 9.0, 30.0]
    df = spark.createDataFrame(list(enumerate(values)), "id bigint, x double")
    for k in (1, 3, 20):
        assert ranks(K.knn_1d(df, "id", "x", k)) == brute(np.array(values)[:, None], k)
    assert K.knn_1d(df.limit(0), "id", "x", 2).count() == 0
    pairs = {(r["u"], r["v"]) for r in K.range_join(df, df, "id", "x", 0.5).collect()}
    assert pairs == {(a, b) for a, p in enumerate(values) for b, q in enumerate(values) if abs(p - q) <= 0.5}


def test_packed_forms(spark, vectors, tmp_path):
    x, df = vectors
    knn = K.knn_exact(df, "id", "x", 6)
    forward = {r["u"]: r["nbrs"] for r in NB.forward_lists(knn).collect()}
    assert forward == {u: [v for _, _, v in sorted(t for t in brute(x, 6) if t[0] == u)] for u in range(90)}
    listed = sorted((v, r, u) for u, r, v in brute(x, 6))
    for r in NB.reverse_lists(knn, 6).collect():
        own = [(k, u) for v, k, u in listed if v == r["v"]]
        assert r["srcs"] == [u for _, u in own] and r["cum"] == [sum(k <= j for k, _ in own) for j in range(1, 7)]
    NB.write_neighbors(knn, str(tmp_path / "n"))
    assert ranks(NB.read_prefix(spark, str(tmp_path / "n"), 3)) == brute(x, 3)
    plan = NB.read_prefix(spark, str(tmp_path / "n"), 2)._jdf.queryExecution().toString()
    assert "PartitionFilters: [isnotnull(band" in plan


def test_given_rankings(spark):
    good = spark.createDataFrame([(1, 1, 2), (1, 2, 3), (2, 1, 1)], "u bigint, rank int, v bigint")
    assert K.neighbors_from_table(good, 1).count() == 2
    for bad in ([(1, 1, 1)], [(1, 2, 2)], [(1, 1, 2), (1, 1, 3)], [(1, 1, 2), (1, 2, 2)]):
        with pytest.raises(ValueError):
            K.neighbors_from_table(spark.createDataFrame(bad, "u bigint, rank int, v bigint"))


def test_formats(spark, tmp_path):
    edges = spark.createDataFrame([(1, 2, 3), (4, 5, 6)], "s bigint, p bigint, o bigint")
    for f in FM.FORMATS:
        FM.write_edges(edges, str(tmp_path / f), f)
        assert sorted(map(tuple, FM.read_edges(spark, str(tmp_path / f), f).collect())) == [(1, 2, 3), (4, 5, 6)]
    (tmp_path / "t.nt").write_text('<a> <b> <c> .\n<a> <b> "x y"@en .\nnonsense\n<a> <b> <c> .\n')
    assert sorted(map(tuple, FM.read_triples_text(spark, str(tmp_path / "t.nt")).collect())) == [("<a>", "<b>", '"x y"@en'), ("<a>", "<b>", "<c>")]
    (tmp_path / "e.txt").write_text("1 2 3\n\n7 8 9\nx\n")
    assert FM.read_edge_lines(spark, str(tmp_path / "e.txt")).count() == 2
    assert [FM.access_path(c) for c in ("o", "po", "p", "sp", "spo", "s", "so", "")] == ["p_o", "p_o", "p_s", "p_s", "p_s", "s", "s", "p_s"]


def test_quality_identities(spark, vectors):
    x, df = vectors
    knn = K.knn_exact(df, "id", "x", 10)
    classes = spark.createDataFrame([(i, str(i % 3)) for i in range(90)], "id bigint, class string")
    near = {k: {(u, v) for u, r, v in brute(x, 10) if r <= k} for k in (5, 10)}
    for k, a in near.items():
        b = {(v, u) for u, v in a}
        for s, want in (("forward", a), ("reverse", b), ("intersection", a & b), ("union", a | b)):
            assert {(r["x"], r["y"]) for r in Q.answers(knn, k, s).collect()} == want
    rows = {(r["k"], r["strategy"]): r for r in Q.precision(knn, classes, (5, 10)).collect()}
    for k, a in near.items():
        own = {}
        for u, v in a:
            own.setdefault(u, []).append(u % 3 == v % 3)
        assert rows[k, "forward"]["precision"] == pytest.approx(np.mean([np.mean(v) for v in own.values()]), abs=1e-6)
        assert rows[k, "union"]["mean_answers"] == pytest.approx(2 * k - rows[k, "intersection"]["mean_answers"], abs=1e-5)
    assert 0 <= Q.gap_at_equal_size(list(rows.values()), 5) <= 1


def _events(spark):
    rows = [(i, f"2024-01-01 00:{i:02d}:00", i % 3, ["view", "purchase", "click"][i % 4 % 3], 1.0, f'{{"k": {i * 7 % 5}}}') for i in range(40)]
    return spark.createDataFrame(rows, "event_id bigint, ts string, user_id bigint, event_type string, value double, props string").withColumn("ts", F.to_timestamp("ts"))


def _streamed(spark, df, tmp_path, name, mode="append"):
    query = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / f"c_{name}")).trigger(availableNow=True).start()
    query.awaitTermination(120)
    return spark.table(name)


def test_streams_equal_batch(spark, tmp_path):
    events = _events(spark)
    for part in range(2):
        events.where((F.col("event_id") >= 20) == bool(part)).coalesce(1).write.mode("append").parquet(str(tmp_path / "e"))
    once = _streamed(spark, S.event_edges(S.deduplicated(S.read_event_stream(spark, str(tmp_path / "e"), 10))), tmp_path, "edges_once")
    assert sorted(map(tuple, once.select("s", "p", "o").collect())) == sorted(map(tuple, S.event_edges(events).select("s", "p", "o").collect()))
    counts = _streamed(spark, S.windowed_counts(S.read_event_stream(spark, str(tmp_path / "e"), 10), "10 minutes"), tmp_path, "window_counts", "complete")
    assert sorted(map(tuple, counts.collect())) == sorted(map(tuple, S.windowed_counts(events, "10 minutes").collect()))
    follow = _streamed(spark, S.next_vectors(S.read_event_stream(spark, str(tmp_path / "e"), 10)), tmp_path, "next_vectors")
    want = []
    for u in range(3):
        own = [r["o"] for r in S.event_edges(events).where(F.col("p").isin(8, 10)).orderBy("ts", "event_id").collect() if r["s"] % 10 == u]
        want += [(a, b) for a, b in zip(own, own[1:]) if a != b]
    assert sorted(map(tuple, follow.collect())) == sorted(want)
    near = spark.createDataFrame([(7000000000001, 1, 7000000000002, 0.1)], "u bigint, rank int, v bigint, dist double")
    watched = _streamed(spark, S.watched(S.read_event_stream(spark, str(tmp_path / "e"), 10), near, 5, [7000000000001]), tmp_path, "watched")
    assert watched.count() == S.event_edges(events).where("o = 7000000000002").count() > 0


def test_insertion_equals_rebuild(spark, vectors):
    x, df = vectors
    rows = df.select(F.col("id").alias("u"), "x")
    old, new = rows.where("u < 70"), rows.where("u >= 70")
    before = K.knn_exact(old, "u", "x", 4)
    assert ranks(S.insert_vectors(before, old, new, 4)) == brute(x, 4)


def test_store_copies_and_bands(spark):
    """Constants choose the copy and reach its files; all copies hold the same edges; a small k opens few bands."""
    from nearpattern.plans.model import Edge, Var
    from nearpattern.plans.relations import relation
    from nearpattern.plans.store import open_store

    store = open_store(spark, "/root/testdata/sf0.001")
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    by_object = relation(store, Edge(Var("x"), 14, 12_000_000_000_002))
    assert "edges-p_o" in plan(by_object) and "PushedFilters: [IsNotNull(o)" in plan(by_object)
    assert "edges-s-" in plan(relation(store, Edge(7_000_000_000_001, Var("p"), Var("y"))))
    assert "edges-p_s" in plan(relation(store, Edge(Var("x"), 14, Var("y"))))
    want = sorted(map(tuple, store.edges.collect()))
    assert set(store.copies) == {"p_o", "s"} and all(sorted(map(tuple, c.collect())) == want for c in store.copies.values())
    prefix = store.prefix("vec", 3)
    assert "(band" in plan(prefix) and prefix.count() == store.relation("vec").where("rank <= 3").count()
    assert store.relation("vec").columns == ["u", "rank", "v", "dist"]
    used, raw = store.index_bytes()["edges"]
    assert used > 0 and raw == 12 * len(want)


def test_upkeep_of_a_stream(spark, tmp_path):
    """Batches of new vectors through foreachBatch leave the lists of a rebuild; a repeated batch changes nothing."""
    rng = np.random.default_rng(5)
    x = rng.normal(size=(60, 4))
    for part in range(3):
        rows = [(i, x[i].tolist()) for i in range(20 * part, 20 * part + 20)]
        spark.createDataFrame(rows, "u bigint, x array<double>").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    merge = S.upkeep(str(tmp_path / "out"), 4)

    def twice(batch, number):
        merge(batch, number)
        merge(batch, number)

    stream = spark.readStream.schema("u bigint, x array<double>").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    stream.writeStream.foreachBatch(twice).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start().awaitTermination(240)
    assert ranks(spark.read.parquet(str(tmp_path / "out" / "v2" / "lists"))) == brute(x, 4)
