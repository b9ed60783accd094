"""Queries of the engine and their DuckDB SQL, by key.

Keys are ``<workload>`` for the default strategy and ``<workload>_<strategy>`` for
others; all strategies of a workload share one SQL text.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nearpattern.functions import metrics as M
from nearpattern.operators import knn as K
from nearpattern.operators import neighbors as NB
from nearpattern.plans import baselines as B
from nearpattern.plans import levels as L
from nearpattern.plans import quality as QU
from nearpattern.plans import reference_sql as R
from nearpattern.plans import workloads as W
from nearpattern.plans.measures import RUNNERS, instance_counts
from nearpattern.plans.model import Near, Pattern, Var
from nearpattern.plans.normalize import orient
from nearpattern.plans.store import Store, document_relation, open_store
from nearpattern.sources.graph import KINDS, TAG, build_dictionary, build_edges, cumulative_counts, degree_tables, next_edges, node_id
from nearpattern.sources.tables import stage, table
from nearpattern.streaming import edges as S

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        ORACLES[name] = " ".join(sql.split()) if "'" not in sql else sql


def _on_store(run: Callable[[Store], DataFrame]) -> Query:
    return lambda spark, sf_dir: run(open_store(spark, sf_dir))


def _pattern(name: str, p: Pattern, strategies: str = "") -> None:
    """The default strategy and others by name."""
    sql = R.pattern_sql(p)
    add(name, _on_store(lambda s: L.evaluate(s, p)), sql)
    for strategy in strategies.split():
        add(f"{name}_{strategy}", _on_store(lambda s, strategy=strategy: RUNNERS[strategy](s, p)), sql)


# Workloads.
_ALL = "free rowwise lean component level row distinct cells postpone materialized pairwise"
_pattern("q1_near", W.q1(), _ALL)
_pattern("q1b_mutual", W.q1(mutual=True), _ALL + " merged")
_pattern("q2_path", W.q2(), "free rowwise lean row cells postpone materialized pairwise")
_pattern("q2b_mutual_path", W.q2(mutual=True), "free component cells postpone pairwise")
_pattern("q2t_triangle", W.q2(closed=True), "free component postpone pairwise")
_pattern("q3_sibling", W.q3(), "free rowwise lean row cells postpone materialized pairwise")
_pattern("q3_nation", W.q3(nation=3), "postpone")
_pattern("q3_orders", W.q3_orders(), "postpone")
_pattern("q4_twins", W.q4(), "free rowwise lean row cells postpone materialized pairwise")
_pattern("q4_same_user", W.q4(same_user=True), "postpone")
_pattern("q5_lonely", W.q5(5), "free rowwise lean eager postpone materialized pairwise")
_pattern("diamond_plain", W.diamond_plain(), "cells pairwise")
_pattern("diamond_similar", W.diamond_similar(), "free rowwise lean component row cells postpone pairwise merged")
_pattern("two_hop", W.two_hop(), "pairwise")
_pattern("two_hop_mutual", W.two_hop(10), "free cells postpone")
_pattern("bgp_triangle", W.triangle(), "free cells pairwise")
_pattern("nearest_same_nation", W.nearest_same_nation(5))
_pattern("similar_docs", W.similar_docs(), "postpone")
_pattern("similar_parts_nation", W.similar_parts_nation(), "postpone pairwise")
_pattern("two_relations", W.two_relations(), "postpone cells")
_pattern("near_constant_source", W.near_constant(10), "cells")
_pattern("near_constant_target", W.near_constant(10, source=False), "cells")
_pattern("topic_and_place", W.topic_and_place(), "postpone pairwise")
_pattern("within_pattern", W.within_pattern(), "postpone pairwise cells")
_pattern("within_vectors", W.within_vectors(), "free lean postpone pairwise cells")
_pattern("unsafe_source", W.unsafe_source(), "postpone")
add("ex4_good_order", _on_store(lambda s: L.evaluate(s, W.closing_clause(), L.Options(order=W.CLOSING_GOOD))), R.pattern_sql(W.closing_clause()))
add("ex4_topological_order", _on_store(lambda s: L.evaluate(s, W.closing_clause(), L.Options(order=W.CLOSING_TOPOLOGICAL))), R.pattern_sql(W.closing_clause()))
add("ex4_bad_order", _on_store(lambda s: L.evaluate(s, W.closing_clause(), L.Options(order=W.CLOSING_BAD))), R.pattern_sql(W.closing_clause()))


def _either_sql() -> str:
    """The direction whose source has fewer values in its atom (the first of equal ones)."""
    atoms = W.q1_either()
    fewer = f"(SELECT count(DISTINCT o) FROM ({R.EDGE_SQL[7]})) <= (SELECT count(DISTINCT o) FROM ({R.EDGE_SQL[10]}))"
    columns = ", ".join(atoms.head)
    ways = [R.pattern_sql(orient(atoms, {"x": x, "y": 1.0})) for x in (0.0, 2.0)]
    return f"SELECT {columns} FROM ({ways[0]}) WHERE {fewer} UNION ALL SELECT {columns} FROM ({ways[1]}) WHERE NOT {fewer}"


add("q1_either", _on_store(lambda s: L.evaluate(s, W.q1_either())), _either_sql())
add(
    "best_three",
    _on_store(lambda s: L.best(s, W.labelled_near(5), 3, 5, 50)[0].select("y", F.col("rank").cast("bigint").alias("rank"))),
    f"WITH n AS ({R.near_sql('vec')}), l AS ({R.EDGE_SQL[19]}) SELECT n.v AS y, n.rank AS rank FROM n JOIN l ON n.v = l.s WHERE n.u = {node_id('vec', 0)} AND l.o = {node_id('label', 3)} ORDER BY n.rank LIMIT 3",
)

# Storage.
_EDGES = R.edges_sql()
add("graph_edges", lambda s, d: build_edges(s, d), _EDGES)
add("graph_dictionary", lambda s, d: build_dictionary(s, d).groupBy("kind").agg(F.count("*").alias("n"), F.min("node").alias("first"), F.max("node").alias("last"), F.count_distinct("node", "natural_key").alias("pairs")), R.dictionary_sql())
add("edge_degrees", _on_store(lambda s: degree_tables(s.edges)["sp"].select("s", "p", "n_rows", "n_distinct_o")), f"SELECT s, p, count(*) AS n_rows, count(DISTINCT o) AS n_distinct_o FROM ({_EDGES}) GROUP BY s, p")
add("edge_degrees_p", _on_store(lambda s: degree_tables(s.edges)["p"]), f"SELECT p, count(*) AS n_rows, count(DISTINCT s) AS n_distinct_s, count(DISTINCT o) AS n_distinct_o FROM ({_EDGES}) GROUP BY p")
add("edge_degrees_o", _on_store(lambda s: degree_tables(s.edges)["o"]), f"SELECT o, count(*) AS n_rows, count(DISTINCT s) AS n_distinct_s, count(DISTINCT p) AS n_distinct_p FROM ({_EDGES}) GROUP BY o")
add("cumulative_counts", _on_store(lambda s: cumulative_counts(s.edges, "o")), f"SELECT symbol, n, coalesce(sum(n) OVER (ORDER BY symbol ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS start FROM (SELECT o AS symbol, count(*) AS n FROM ({_EDGES}) GROUP BY o)")
_VEC = R.near_sql("vec")
add("knn_forward_lists", _on_store(lambda s: NB.forward_lists(s.relation("vec")).select("u", F.array_join(F.col("nbrs").cast("array<string>"), ",").alias("nbrs"))), f"SELECT u, string_agg(v::VARCHAR, ',' ORDER BY rank) AS nbrs FROM ({_VEC}) GROUP BY u")
add(
    "knn_reverse_lists",
    _on_store(lambda s: NB.reverse_lists(s.relation("vec"), 10).select("v", F.array_join(F.col("srcs").cast("array<string>"), ",").alias("srcs"), F.array_join(F.col("cum").cast("array<string>"), ",").alias("cum"))),
    f"WITH n AS (SELECT * FROM ({_VEC}) WHERE rank <= 10) SELECT v, string_agg(u::VARCHAR, ',' ORDER BY rank, u) AS srcs, " + " || ',' || ".join(f"count(*) FILTER (rank <= {r})" for r in range(1, 11)) + " AS cum FROM n GROUP BY v",
)
add("clause_counts", _on_store(lambda s: NB.clause_counts(s.relation("vec"), 10)[1]), f"SELECT v, count(*) AS n FROM ({_VEC}) WHERE rank <= 10 GROUP BY v")
add("mutual_pairs", _on_store(lambda s: s.mutual("vec").select("u", "v", F.col("rank").cast("bigint").alias("rank"))), f"WITH n AS MATERIALIZED ({_VEC}) SELECT a.u AS u, a.v AS v, greatest(a.rank, b.rank) AS rank FROM n a JOIN n b ON a.u = b.v AND a.v = b.u")
_VECTORS = "(SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings)"
add(
    "within_prefix",
    lambda s, d: NB.within_prefix(K.distance_lists(table(s, d, "embeddings"), "vec_id", "embedding", 1.2), 1.1).select("u", "v", F.round("dist", 6).alias("dist")),
    f"SELECT a.vec_id AS u, b.vec_id AS v, round(list_distance(a.e, b.e), 6) AS dist FROM {_VECTORS} a, {_VECTORS} b WHERE a.vec_id <> b.vec_id AND list_distance(a.e, b.e) <= 1.1",
)

# Builders.
def _ranks(df: DataFrame) -> DataFrame:
    return df.select("u", F.col("rank").cast("bigint").alias("rank"), "v", F.round("dist", 6).alias("dist"))


def _untagged(rel: str, kind: str, k: int) -> str:
    return f"SELECT u - {KINDS[kind] * TAG} AS u, rank, v - {KINDS[kind] * TAG} AS v, round(dist, 6) AS dist FROM ({R.near_sql(rel, k)})"


add("knn_exact", lambda s, d: _ranks(K.knn_exact(table(s, d, "embeddings"), "vec_id", "embedding", 50)), _untagged("vec", "vec", 50))
add("knn_exact_columns", lambda s, d: _ranks(K.knn_exact_columns(table(s, d, "embeddings"), "vec_id", "embedding", 50)), _untagged("vec", "vec", 50))


def _knn_blocked(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = K._prepared(table(spark, sf_dir, "embeddings"), "vec_id", "embedding")
    return _ranks(K.knn_blocked(rows, rows, 50, 3))


add("knn_blocked", _knn_blocked, _untagged("vec", "vec", 50))
add("knn_pivot", lambda s, d: _ranks(K.knn_pivot(table(s, d, "embeddings"), "vec_id", "embedding", 50, pivots=8)), _untagged("vec", "vec", 50))
add("knn_price", lambda s, d: _ranks(K.knn_1d(table(s, d, "part"), "p_partkey", "p_retailprice", 50)), _untagged("price", "part", 50))
add("knn_cutoff", lambda s, d: _ranks(K.cut_off(K.knn_exact(table(s, d, "embeddings"), "vec_id", "embedding", 50), 1.2)), f"SELECT * FROM ({_untagged('vec', 'vec', 50)}) WHERE dist <= 1.2")
add("doc_profile_knn", lambda s, d: _ranks(K.knn_exact(stage(K.letter_profile(table(s, d, "documents").select("doc_id", "text")), "profile"), "doc_id", "profile", 10)), _untagged("doc", "doc", 10))


def _two_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """German documents and their nearest English ones by letter profile."""
    docs = table(spark, sf_dir, "documents")
    left, right = (K.letter_profile(docs.where(F.col("lang") == g).select("doc_id", "text")) for g in ("de", "en"))
    return _ranks(K.knn_join(left, right, "doc_id", "profile", 5))


add(
    "knn_two_sets",
    _two_sets,
    f"WITH p AS MATERIALIZED (SELECT doc_id, lang, profile FROM documents JOIN ({R.PROFILE_SQL}) USING (doc_id)) SELECT u, rank, v, round(dist, 6) AS dist FROM (SELECT a.doc_id AS u, b.doc_id AS v, list_distance(a.profile, b.profile) AS dist, row_number() OVER (PARTITION BY a.doc_id ORDER BY list_distance(a.profile, b.profile), b.doc_id) AS rank FROM p a, p b WHERE a.lang = 'de' AND b.lang = 'en') WHERE rank <= 5",
)
add("within_pairs", lambda s, d: K.range_join(table(s, d, "customer"), table(s, d, "supplier"), "c_custkey", "c_acctbal", 5.0, "s_suppkey", "s_acctbal").select("u", "v", F.round("dist", 6).alias("dist")), "SELECT c_custkey AS u, s_suppkey AS v, round(abs(c_acctbal - s_acctbal), 6) AS dist FROM customer, supplier WHERE abs(c_acctbal - s_acctbal) <= 5.0")
add(
    "scaled_features",
    lambda s, d: K.minmax_scale(table(s, d, "customer").select("c_custkey", "c_acctbal", F.col("c_nationkey").cast("double").alias("c_nation")), ["c_acctbal", "c_nation"]).select("c_custkey", F.round("c_acctbal", 6).alias("c_acctbal"), F.round("c_nation", 6).alias("c_nation")),
    "SELECT c_custkey, round((c_acctbal - lo) / (hi - lo), 6) AS c_acctbal, round((c_nationkey - nlo) / (nhi - nlo)::DOUBLE, 6) AS c_nation FROM customer, (SELECT min(c_acctbal) AS lo, max(c_acctbal) AS hi, min(c_nationkey) AS nlo, max(c_nationkey) AS nhi FROM customer)",
)


def _recall(builder: Callable[[DataFrame, int, DataFrame | None], DataFrame]) -> Query:
    """Does an approximate builder, worked up to its target, reach a recall of 0.9 over all elements?"""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = table(spark, sf_dir, "embeddings")
        lists = K.knn_until(rows, "vec_id", "embedding", 10, lambda turn, before: builder(rows, turn, before))
        found = K.knn_recall(lists, stage(K.knn_exact(rows, "vec_id", "embedding", 10), "exact"))
        return found.select((F.col("recall") >= 0.9).alias("recall_reached"), (F.col("distance_ratio") < 1.02).alias("distances_close"))

    return query


_REACHED = "SELECT true AS recall_reached, true AS distances_close"
add("knn_refine_recall", _recall(lambda r, turn, before: K.knn_refine(r, "vec_id", "embedding", 10, rounds=5, seed=1 + 3 * turn, wide=2, start=before, whole=True)), _REACHED)
add("knn_split_recall", _recall(lambda r, turn, _: K.knn_split(r, "vec_id", "embedding", 10, seed=1 + turn)), _REACHED)
add("knn_lsh_recall", _recall(lambda r, turn, _: K.knn_lsh(r, "vec_id", "embedding", 10, bands=16, rows_per_band=2, seed=1 + 2 * turn)), _REACHED)

# Metrics.


def _metric_lists(metric: str, k: int = 10) -> Query:
    """The k nearest of the whole table by another metric than the Euclidean."""
    return lambda s, d: _ranks(K.knn_exact(table(s, d, "embeddings"), "vec_id", "embedding", k, metric))


def _metric_sql(distance: str, k: int = 10) -> str:
    rows = "(SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings)"
    return f"SELECT u, rank, v, round(dist, 6) AS dist FROM (SELECT u, v, dist, row_number() OVER (PARTITION BY u ORDER BY dist, v) AS rank FROM (SELECT a.vec_id AS u, b.vec_id AS v, {distance} AS dist FROM {rows} a, {rows} b WHERE a.vec_id <> b.vec_id)) WHERE rank <= {k}"


add("knn_manhattan", _metric_lists("l1"), _metric_sql("list_sum(list_transform(list_zip(a.e, b.e), lambda p: abs(p[1] - p[2])))"))
add("knn_cosine", _metric_lists("cosine"), _metric_sql("1 - list_cosine_similarity(a.e, b.e)"))
add("knn_trivial", _metric_lists("trivial"), _metric_sql("(a.e <> b.e)::INT::DOUBLE"))


def _jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Types of parts as sets of brands: distance of every two types by the brands they share."""
    sets = table(spark, sf_dir, "part").groupBy("p_type").agg(F.collect_set("p_brand").alias("brands"))
    a, b = (sets.select(F.col("p_type").alias(t), F.col("brands").alias(f"{t}_brands"), F.lit(1).alias("one")) for t in ("u", "v"))
    return a.join(F.broadcast(b), "one").where("u < v").select("u", "v", F.round(M.jaccard(F.col("u_brands"), F.col("v_brands")), 6).alias("dist"))


add("jaccard_types", _jaccard, "WITH s AS (SELECT p_type, list(DISTINCT p_brand) AS b FROM part GROUP BY p_type) SELECT x.p_type AS u, y.p_type AS v, round(1 - len(list_intersect(x.b, y.b)) / len(list_distinct(list_concat(x.b, y.b)))::DOUBLE, 6) AS dist FROM s x, s y WHERE x.p_type < y.p_type")


def _given(spark: SparkSession, sf_dir: str) -> DataFrame:
    ranking = open_store(spark, sf_dir).relation("acct").select("u", "rank", "v")
    return K.neighbors_from_table(ranking, 5).select("u", F.col("rank").cast("bigint").alias("rank"), "v")


add("neighbors_given", _given, f"SELECT u, rank, v FROM ({R.near_sql('acct', 5)})")

# Quality.
_CLASSES = {"doc": f"SELECT {R.tag('doc', 'doc_id')} AS id, lang AS class FROM documents", "vec": f"SELECT {R.tag('vec', 'vec_id')} AS id, label::VARCHAR AS class FROM embeddings"}
_STEPS = "(SELECT unnest(range(5, 101, 5)) AS k)"
_TESTS = {"forward": "coalesce(ahead, 999999) <= k", "reverse": "coalesce(back, 999999) <= k", "intersection": "greatest(coalesce(ahead, 999999), coalesce(back, 999999)) <= k", "union": "least(coalesce(ahead, 999999), coalesce(back, 999999)) <= k"}


def _per_x(rel: str) -> str:
    pairs = f"SELECT coalesce(a.u, b.v) AS x, coalesce(a.v, b.u) AS y, a.rank AS ahead, b.rank AS back FROM n a FULL JOIN n b ON a.u = b.v AND a.v = b.u"
    each = " UNION ALL ".join(f"SELECT x, k, '{s}' AS strategy, count(*) AS n, sum(same) AS same FROM pairs, {_STEPS} WHERE {t} GROUP BY x, k" for s, t in _TESTS.items())
    return f"WITH n AS MATERIALIZED ({R.near_sql(rel, 100)}), c AS ({_CLASSES[rel]}), pairs AS MATERIALIZED (SELECT p.x, ahead, back, (cx.class = cy.class)::INT AS same FROM ({pairs}) p JOIN c cx ON p.x = cx.id JOIN c cy ON p.y = cy.id), own AS MATERIALIZED ({each})"


def _precision_sql(rel: str) -> str:
    return f"{_per_x(rel)} SELECT k::INT AS k, strategy, round(sum(same / n) / count(*), 6) AS precision, round(sum(same / n) / (SELECT count(*) FROM c), 6) AS precision_zero, round(sum(n) / (SELECT count(*) FROM c), 6) AS mean_answers, (SELECT count(*) FROM c) - count(*) AS empty FROM own GROUP BY k, strategy"


def _quality(rel: str) -> Callable[[SparkSession, str], tuple[DataFrame, DataFrame]]:
    def inputs(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
        if rel == "doc":
            return document_relation(spark, sf_dir, 100), table(spark, sf_dir, "documents").select((F.col("doc_id") + KINDS["doc"] * TAG).alias("id"), F.col("lang").alias("class"))
        from nearpattern.plans.store import vector_relation

        return vector_relation(spark, sf_dir, 100), table(spark, sf_dir, "embeddings").select((F.col("vec_id") + KINDS["vec"] * TAG).alias("id"), F.col("label").cast("string").alias("class"))

    return inputs


add("precision_docs", lambda s, d: QU.precision(*_quality("doc")(s, d)), _precision_sql("doc"))
add("precision_vecs", lambda s, d: QU.precision(*_quality("vec")(s, d)), _precision_sql("vec"))
add(
    "precision_paired",
    lambda s, d: QU.paired_precision(*_quality("doc")(s, d)),
    f"{_per_x('doc')} SELECT o.k::INT AS k, o.strategy AS strategy, count(*) AS both, round(avg(o.same / o.n), 6) AS precision, round(avg(f.same / f.n), 6) AS forward_precision FROM own o JOIN own f ON o.x = f.x AND o.k = f.k AND f.strategy = 'forward' WHERE o.strategy <> 'forward' GROUP BY o.k, o.strategy",
)
add("strategy_intersection", _on_store(lambda s: QU.answers(s.relation("vec"), 10, "intersection")), f"WITH n AS (SELECT * FROM ({_VEC}) WHERE rank <= 10) SELECT u AS x, v AS y FROM n INTERSECT SELECT v, u FROM n")
add("strategy_union", _on_store(lambda s: QU.answers(s.relation("vec"), 10, "union")), f"WITH n AS (SELECT * FROM ({_VEC}) WHERE rank <= 10) SELECT u AS x, v AS y FROM n UNION SELECT v, u FROM n")

# The experiment: answers of every instance of a class, at k = 50.
for _group in W.GROUPS:
    add(f"instances_{_group}", _on_store(lambda s, group=_group: instance_counts(s, group)), R.instance_counts_sql(_group))


# Measures.
def _bindings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bindings after each level, and candidates looked at before it, of three orders of the closing clause at k = 2."""
    from nearpattern.plans.measures import bindings

    store = open_store(spark, sf_dir)
    rows = []
    for name, order in (("good", W.CLOSING_GOOD), ("bad", W.CLOSING_BAD), ("topological", W.CLOSING_TOPOLOGICAL)):
        trace = bindings(store, W.closing_clause(2), "guarded", order=order)
        rows += [(name, k, v, n, c) for k, (v, n, c) in enumerate(zip(trace.order, trace.bindings, trace.candidates), 1)]
    return spark.createDataFrame(rows, "plan string, level int, variable string, bindings bigint, candidates bigint")


_N13, _NV = R.EDGE_SQL[13], f"SELECT u, v FROM ({_VEC}) WHERE rank <= 2"
add(
    "bindings_by_order",
    _bindings,
    f"WITH e AS MATERIALIZED ({_N13}), n AS MATERIALIZED ({_NV}), ahead AS (SELECT s, count(*) AS c FROM e GROUP BY s), back AS (SELECT o, count(*) AS c FROM e GROUP BY o), lists AS (SELECT u, count(*) AS c FROM n GROUP BY u), listed AS (SELECT v, count(*) AS c FROM n GROUP BY v), "
    "size AS (SELECT (SELECT count(*) FROM e) AS e, (SELECT count(*) FROM n) AS n, (SELECT count(*) FROM ahead) AS s, (SELECT count(*) FROM back) AS o, (SELECT count(*) FROM lists) AS u), "
    "ys AS (SELECT s AS y FROM ahead INTERSECT SELECT o FROM back), xs AS (SELECT s AS x FROM ahead INTERSECT SELECT u FROM lists), "
    "xy AS MATERIALIZED (SELECT s AS x, o AS y FROM e WHERE o IN (SELECT y FROM ys) AND s IN (SELECT x FROM xs)), yz AS MATERIALIZED (SELECT s AS y, o AS z FROM e WHERE s IN (SELECT y FROM ys) AND o IN (SELECT v FROM listed)), "
    "answers AS (SELECT count(*) AS c FROM e a JOIN e b ON a.o = b.s JOIN n ON n.u = a.s AND n.v = b.o), "
    "third AS (SELECT sum(least(ahead.c, lists.c))::BIGINT AS c FROM xy JOIN ahead ON ahead.s = xy.y JOIN lists ON lists.u = xy.x) "
    "SELECT 'good' AS plan, 1::INT AS level, 'y' AS variable, (SELECT count(*) FROM ys) AS bindings, (SELECT least(s, o) FROM size) AS candidates "
    "UNION ALL SELECT 'good', 2, 'x', (SELECT count(*) FROM xy), (SELECT sum(least(back.c, size.n))::BIGINT FROM ys JOIN back ON back.o = ys.y, size) UNION ALL SELECT 'good', 3, 'z', (SELECT c FROM answers), (SELECT c FROM third) "
    "UNION ALL SELECT 'bad', 1, 'y', (SELECT count(*) FROM ys), (SELECT least(s, o) FROM size) UNION ALL SELECT 'bad', 2, 'z', (SELECT count(*) FROM yz), (SELECT sum(least(ahead.c, size.n))::BIGINT FROM ys JOIN ahead ON ahead.s = ys.y, size) "
    "UNION ALL SELECT 'bad', 3, 'x', (SELECT c FROM answers), (SELECT sum(least(back.c, listed.c))::BIGINT FROM yz JOIN back ON back.o = yz.y JOIN listed ON listed.v = yz.z) "
    "UNION ALL SELECT 'topological', 1, 'x', (SELECT count(*) FROM xs), (SELECT least(s, u) FROM size) UNION ALL SELECT 'topological', 2, 'y', (SELECT count(*) FROM xy), (SELECT sum(least(ahead.c, size.e))::BIGINT FROM xs JOIN ahead ON ahead.s = xs.x, size) UNION ALL SELECT 'topological', 3, 'z', (SELECT c FROM answers), (SELECT c FROM third)",
)


def _cell_counters(spark: SparkSession, sf_dir: str) -> DataFrame:
    from nearpattern.plans.cells import eval_cells

    return eval_cells(open_store(spark, sf_dir), W.diamond_similar(), counters=True)


add("cell_counters", _cell_counters)


def _replication(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows sent over rows stored for growing grids of cells."""
    from nearpattern.plans.cells import replication, shares
    from nearpattern.plans.levels import prepare
    from nearpattern.plans.relations import count_items

    store = open_store(spark, sf_dir)
    rows = []
    for name, p in (("q1_near", W.q1()), ("diamond_similar", W.diamond_similar()), ("bgp_triangle", W.triangle())):
        full = prepare(store, p)
        sizes = {i: c.n for i, c in count_items(store, list(full.items)).items()}
        for cells in (1, 8, 64, 512):
            grid = shares(full, sizes, cells)
            rows.append((name, cells, ",".join(f"{v}={n}" for v, n in grid.items()), replication(full, grid, sizes)))
    return spark.createDataFrame(rows, "workload string, cells int, shares string, replication double")


add("cell_replication", _replication)


def _materialize_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds of copying and sorting the prefix, of the whole query after it, and of the query without it."""
    import time

    store = open_store(spark, sf_dir)
    phases: dict[str, float] = {}
    began = time.time()
    B.eval_materialized(store, W.q1(50), seconds=phases).count()
    phases["with_copy"] = time.time() - began
    began = time.time()
    L.evaluate(store, W.q1(50)).count()
    phases["clause_inside"] = time.time() - began
    return spark.createDataFrame(list(phases.items()), "phase string, seconds double")


add("materialize_cost", _materialize_cost)


def _violations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Repeated answers and levels over the instance bound, by workload: all must be 0."""
    from nearpattern.plans.measures import violations

    store = open_store(spark, sf_dir)
    if any(isinstance(e.p, Var) for p in _CHECKED.values() for e in p.edges):
        store.edges  # all of them are needed, so the other workloads and the number of subjects take them from here
    rows = [(n, v["repeats"], v["over_bound"]) for n, p in _CHECKED.items() for v in [violations(store, p)]]
    return spark.createDataFrame(rows, "workload string, repeats bigint, over_bound bigint")


_CHECKED = {
    "q1_near": W.q1(), "q1b_mutual": W.q1(mutual=True), "q2_path": W.q2(), "q3_sibling": W.q3(), "q3_next": W.q3_next(), "q4_twins": W.q4(), "q5_lonely": W.q5(5), "closing": W.closing_clause(),
    "two_hop_mutual": W.two_hop(10), "bgp_triangle": W.triangle(), "diamond_plain": W.diamond_plain(), "similar_parts_nation": W.similar_parts_nation(), "near_constant_source": W.near_constant(10),
}
add("violations", _violations, "SELECT * FROM (VALUES " + ", ".join(f"('{n}', 0::BIGINT, 0::BIGINT)" for n in _CHECKED) + ") t(workload, repeats, over_bound)")


def _index_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    store = open_store(spark, sf_dir)
    store.relation("vec")
    for constants in ("po", "s"):
        store.edges_for(constants)
    rows = [(name, used, plain, round(used / plain, 4)) for name, (used, plain) in store.index_bytes().items() if plain]
    return spark.createDataFrame(rows, "structure string, bytes bigint, plain_bytes bigint, ratio double")


add("index_bytes", _index_bytes)


def _first_clause(spark: SparkSession, sf_dir: str) -> DataFrame:
    from nearpattern.plans.measures import before_first_clause

    store = open_store(spark, sf_dir)
    rows = [(w, s, before_first_clause(store, p, s)) for w, p in (("q1_near", W.q1()), ("q1b_mutual", W.q1(mutual=True)), ("q2b_mutual_path", W.q2(mutual=True)), ("q3_sibling", W.q3())) for s in ("free", "guarded")]
    return spark.createDataFrame(rows, "workload string, strategy string, share double")


add("before_first_clause", _first_clause)


def _bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    from nearpattern.plans.bounds import guarantee, size_bound

    shapes = {"triangle": W.triangle(), "diamond_plain": W.diamond_plain(), "closing": W.closing_clause(32), "q1": W.q1(32), "q2": W.q2(32), "q3": W.q3(32), "q4": W.q4(32), "diamond_similar": W.diamond_similar(32)}
    rows = [(n, round(size_bound(p, 2.0**20).rho, 6), guarantee(p, "guarded")) for n, p in shapes.items()]
    return spark.createDataFrame(rows, "shape string, rho double, guarantee string")


add("size_bounds", _bounds, "SELECT * FROM (VALUES ('triangle', 30.0::DOUBLE, 'plain'), ('diamond_plain', 40.0, 'plain'), ('closing', 25.0, 'acyclic'), ('q1', 40.0, 'acyclic'), ('q2', 45.0, 'acyclic'), ('q3', 45.0, 'acyclic'), ('q4', 40.0, 'acyclic'), ('diamond_similar', 30.0, 'targeted_two_cycles')) t(shape, rho, guarantee)")

# Surrounding operators.
_PRODUCT = f"WITH e AS ({R.EDGE_SQL[13]})"
add("project_vars", _on_store(lambda s: L.evaluate(s, Pattern(W.two_hop(10).items, ("x", "z")))), f"SELECT DISTINCT x, z FROM ({R.pattern_sql(W.two_hop(10))})")
add("filter_nodes", lambda s, d: table(s, d, "part").where(F.col("p_size").between(5, 15) & F.col("p_type").like("%A%") & ~F.col("p_brand").isin("Brand#1", "Brand#3") & ~F.col("p_name").eqNullSafe(F.lit(None))).select("p_partkey", "p_brand"), "SELECT p_partkey, p_brand FROM part WHERE p_size BETWEEN 5 AND 15 AND p_type LIKE '%A%' AND p_brand NOT IN ('Brand#1', 'Brand#3') AND p_name IS DISTINCT FROM NULL")
add("has_neighbor", _on_store(lambda s: s.edges.where("p = 13").join(s.prefix("vec", 5).toDF("s", "o"), ["s", "o"], "left_semi").select("s", "o")), f"{_PRODUCT} SELECT s, o FROM e WHERE EXISTS (SELECT 1 FROM ({_VEC}) n WHERE n.rank <= 5 AND n.u = e.s AND n.v = e.o)")
add("no_reverse", _on_store(lambda s: s.nodes("vec").join(s.prefix("vec", 1).select(F.col("v").alias("u")), "u", "left_anti")), f"WITH n AS ({_VEC}) SELECT DISTINCT u FROM n WHERE u NOT IN (SELECT v FROM n WHERE rank <= 1)")
add("degree_with_zero", _on_store(lambda s: s.nodes("vec").join(s.edges.where("p = 10").groupBy(F.col("o").alias("u")).agg(F.count("*").alias("n")), "u", "left").select("u", F.coalesce("n", F.lit(0)).cast("bigint").alias("n"))), f"WITH v AS (SELECT {R.tag('vec', 'vec_id')} AS u FROM embeddings) SELECT v.u AS u, coalesce(c.n, 0) AS n FROM v LEFT JOIN (SELECT o, count(*) AS n FROM ({R.EDGE_SQL[10]}) GROUP BY o) c ON v.u = c.o")
add("explode_prefix", _on_store(lambda s: NB.forward_lists(s.relation("vec")).select("u", F.posexplode(F.slice("nbrs", 1, 3)).alias("at", "v")).select("u", (F.col("at") + 1).cast("bigint").alias("rank"), "v")), f"SELECT u, rank, v FROM ({_VEC}) WHERE rank <= 3")
add("predicate_cube", _on_store(lambda s: s.edges.where("p in (8, 9, 10)").cube("p", "o").agg(F.count("*").alias("n"))), f"SELECT p, o, count(*) AS n FROM ({R.edges_sql({8, 9, 10})}) GROUP BY CUBE (p, o)")
add("grouping_sets", _on_store(lambda s: s.edges.where("p in (5, 6)").rollup("p", "o").agg(F.count("*").alias("n"), F.grouping_id().cast("bigint").alias("g"))), f"SELECT p, o, count(*) AS n, grouping(p, o)::BIGINT AS g FROM ({R.edges_sql({5, 6})}) GROUP BY ROLLUP (p, o)")
add("next_edges", lambda s, d: next_edges(s, d).distinct(), f"SELECT DISTINCT a, b FROM ({R.NEXT_SQL})")
add("topk_neighbors", _on_store(lambda s: s.relation("vec").orderBy("dist", "u", "v").limit(20).select("u", "v", F.round("dist", 6).alias("dist"))), f"SELECT u, v, round(dist, 6) AS dist FROM ({_VEC}) ORDER BY dist, u, v LIMIT 20")
_EV = "SELECT event_id, ts, user_id, event_type, json_extract(props, '$.k')::BIGINT AS k FROM events"


def _asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last view of the user at or before each purchase: one sorted pass over both kinds, no join of pairs."""
    e = table(spark, sf_dir, "events").where(F.col("event_type").isin("view", "purchase")).select("event_id", "ts", "user_id", "event_type", F.from_json("props", "k bigint")["k"].alias("k"))
    order = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "view", 0).otherwise(1), "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    seen = F.last(F.when(F.col("event_type") == "view", F.struct("k", "event_id")), ignorenulls=True).over(order)
    return e.withColumn("seen", seen).where("event_type = 'purchase' and seen is not null").select("event_id", "k", F.col("seen.event_id").alias("view_id"), F.col("seen.k").alias("view_k"))


add("asof_view_purchase", _asof, f"WITH e AS ({_EV}) SELECT event_id, k, view_id, view_k FROM (SELECT p.event_id, p.k, v.event_id AS view_id, v.k AS view_k, row_number() OVER (PARTITION BY p.event_id ORDER BY v.ts DESC, v.event_id DESC) AS r FROM e p JOIN e v ON p.user_id = v.user_id AND v.ts <= p.ts WHERE p.event_type = 'purchase' AND v.event_type = 'view') WHERE r = 1")


def _intervals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of purchase and error of different users whose 10-minute intervals overlap: both are dealt by 10-minute slots."""
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    span = 600_000_000
    a = e.where("event_type = 'purchase'").withColumn("slot", F.floor(F.col("t") / span))
    b = e.where("event_type = 'error'").select(F.col("event_id").alias("other"), F.col("user_id").alias("user2"), F.col("t").alias("t2"))
    slot = F.floor(F.col("t2") / span)
    b = b.withColumn("slot", F.explode(F.array(slot - 1, slot, slot + 1)))
    return a.join(b, "slot").where((F.abs(F.col("t") - F.col("t2")) < span) & (F.col("user_id") != F.col("user2"))).select("event_id", "other")


add("interval_overlap", _intervals, "SELECT a.event_id AS event_id, b.event_id AS other FROM events a JOIN events b ON abs(epoch_us(a.ts) - epoch_us(b.ts)) < 600000000 AND a.user_id <> b.user_id WHERE a.event_type = 'purchase' AND b.event_type = 'error'")
add("approximate_distinct", _on_store(lambda s: s.edges.groupBy("p").agg(F.approx_count_distinct("s").alias("s_about"), F.hll_sketch_estimate(F.hll_sketch_agg("o")).alias("o_about"), F.approx_percentile("o", 0.5, 1000).alias("o_median"))))


def _list_udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
    from nearpattern.plans import sqlfront

    store = open_store(spark, sf_dir)
    sqlfront.register(store)
    sqlfront.register_prefix_function(store)
    return spark.sql("SELECT l.u, CAST(t.rank AS BIGINT) AS rank, t.v FROM near_vec_lists l, LATERAL list_prefix(l.nbrs, 2) t")


add("list_prefix_function", _list_udtf, f"SELECT u, rank, v FROM ({_VEC}) WHERE rank <= 2")
add("is_near_predicate", _on_store(lambda s: NB.forward_lists(s.relation("vec")).join(s.edges.where("p = 13").select(F.col("s").alias("u"), "o"), "u").where(M.is_near(F.col("nbrs"), F.col("o"), 10)).select("u", "o")), f"{_PRODUCT} SELECT e.s AS u, e.o AS o FROM e JOIN ({_VEC}) n ON n.u = e.s AND n.v = e.o WHERE n.rank <= 10")


def _sql_front(spark: SparkSession, sf_dir: str) -> DataFrame:
    from nearpattern.plans import sqlfront

    store = open_store(spark, sf_dir)
    return sqlfront.answer(store, "select ?x ?z where (?x, 13, ?y) (?y, 13, ?z) near(?x, 10, ?z)")


add("text_syntax", _sql_front, f"SELECT DISTINCT x, z FROM ({R.pattern_sql(W.closing_clause())})")

# Windows of events.
add("tumbling", lambda s, d: S.windowed_counts(table(s, d, "events"), "1 hour").select(F.unix_micros(F.col("start").cast("timestamp")).alias("start_us"), "event_type", "n"), "SELECT epoch_us(time_bucket(INTERVAL '1 hour', ts)) AS start_us, event_type, count(*) AS n FROM events GROUP BY ALL")
add("sliding", lambda s, d: S.windowed_counts(table(s, d, "events"), "2 hours", "1 hour").select(F.unix_micros(F.col("start").cast("timestamp")).alias("start_us"), "event_type", "n"), "SELECT epoch_us(time_bucket(INTERVAL '1 hour', ts)) - h * 3600000000 AS start_us, event_type, count(*) AS n FROM events, (VALUES (0), (1)) t(h) GROUP BY ALL")
add(
    "session",
    lambda s, d: S.session_counts(table(s, d, "events"), "30 minutes").select(F.unix_micros(F.col("start").cast("timestamp")).alias("start_us"), "user_id", "n"),
    "SELECT min(epoch_us(ts)) AS start_us, user_id, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS part FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL '30 minutes' THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, part",
)

# Functions.
def _select(name: str, *columns: str) -> Query:
    return lambda s, d: table(s, d, name).selectExpr(*columns)


add("fn_string", _select("part", "p_partkey", "substring(p_name, 1, 3) AS head", "length(p_name) AS n", "replace(p_brand, '#', '-') AS brand", "upper(p_type) AS kind", "concat_ws('/', p_brand, p_type) AS path", "levenshtein(p_type, 'steel') AS far", "translate(p_brand, 'ad', 'xy') AS t", "regexp_extract(p_brand, '([0-9]+)', 1) AS digits"), "SELECT p_partkey, substring(p_name, 1, 3) AS head, length(p_name)::INT AS n, replace(p_brand, '#', '-') AS brand, upper(p_type) AS kind, p_brand || '/' || p_type AS path, levenshtein(p_type, 'steel')::INT AS far, translate(p_brand, 'ad', 'xy') AS t, regexp_extract(p_brand, '([0-9]+)', 1) AS digits FROM part")
add("fn_date", _select("orders", "o_orderkey", "year(o_orderdate) AS y", "month(o_orderdate) AS m", "cast(date_trunc('month', o_orderdate) AS date) AS first", "datediff(o_orderdate, date'1995-01-01') AS days"), "SELECT o_orderkey, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, date_trunc('month', o_orderdate)::DATE AS first, datediff('day', DATE '1995-01-01', o_orderdate::DATE)::INT AS days FROM orders")
add("fn_math", _select("part", "p_partkey", "round(log2(p_retailprice), 6) AS l", "ceil(p_retailprice) AS c", "round(sqrt(p_retailprice), 6) AS r", "round(power(p_size, 2), 6) AS s", "pmod(p_size, 7) AS m", "round(hypot(p_size, 3), 6) AS h"), "SELECT p_partkey, round(log2(p_retailprice), 6) AS l, ceil(p_retailprice)::BIGINT AS c, round(sqrt(p_retailprice), 6) AS r, round(power(p_size, 2), 6) AS s, (p_size % 7)::INT AS m, round(sqrt(p_size * p_size + 9), 6) AS h FROM part")


def _arrays(spark: SparkSession, sf_dir: str) -> DataFrame:
    lists = NB.forward_lists(open_store(spark, sf_dir).relation("vec")).select("u", F.slice("nbrs", 1, 5).alias("a"), F.slice("nbrs", 4, 5).alias("b"))
    def total(c: Column) -> Column:
        return F.aggregate(c, F.lit(0).cast("bigint"), lambda t, x: t + x)

    return lists.select("u", total(F.col("a")).alias("sum_a"), F.size(F.array_intersect("a", "b")).alias("both"), F.size(F.array_union("a", "b")).alias("any"), F.size(F.array_except("a", "b")).alias("less"), F.element_at("a", 1).alias("first"), total(F.transform("a", lambda x: x % 10)).alias("digits"), F.size(F.filter("a", lambda x: x % 2 == 0)).alias("even"))


add(
    "fn_array",
    _arrays,
    f"WITH n AS (SELECT u, list(v ORDER BY rank) AS l FROM ({_VEC}) GROUP BY u), ab AS (SELECT u, list_slice(l, 1, 5) AS a, list_slice(l, 4, 8) AS b FROM n) SELECT u, list_sum(a)::BIGINT AS sum_a, len(list_intersect(a, b))::INT AS both, len(list_distinct(list_concat(a, b)))::INT AS any, len(list_filter(a, lambda x: NOT list_contains(b, x)))::INT AS less, a[1] AS first, list_sum(list_transform(a, lambda x: x % 10))::BIGINT AS digits, len(list_filter(a, lambda x: x % 2 = 0))::INT AS even FROM ab",
)


def _maps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Class histogram of each vector's ten nearest, as a map, and its most frequent class."""
    store = open_store(spark, sf_dir)
    labels = store.edges.where("p = 19").select(F.col("s").alias("v"), F.col("o").alias("label"))
    counts = store.prefix("vec", 10).join(labels, "v").groupBy("u", "label").agg(F.count("*").alias("n"))
    grouped = counts.groupBy("u").agg(F.map_from_entries(F.collect_list(F.struct("label", "n"))).alias("m"), F.max_by("label", F.struct("n", -F.col("label"))).alias("top"))
    return grouped.select("u", F.size("m").alias("classes"), F.element_at("m", F.col("top")).alias("most"), "top")


add("fn_map", _maps, f"WITH c AS (SELECT n.u AS u, l.o AS label, count(*) AS n FROM ({_VEC}) n JOIN ({R.EDGE_SQL[19]}) l ON n.v = l.s WHERE n.rank <= 10 GROUP BY n.u, l.o) SELECT u, count(*)::INT AS classes, max(n) AS most, first(label ORDER BY n DESC, label) AS top FROM c GROUP BY u")
add("fn_json", _select("events", "event_id", "from_json(props, 'k bigint').k AS k", "get_json_object(props, '$.k') AS text"), "SELECT event_id, json_extract(props, '$.k')::BIGINT AS k, json_extract_string(props, '$.k') AS text FROM events")


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The diamond with two mutual clauses at k = 50."""
    return L.evaluate(open_store(spark, sf_dir), W.diamond_similar(50))
