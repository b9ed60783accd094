"""The edge relation built on the given tables.

Node ids are ``kind * 10^12 + key``. Every predicate is a branch of one union with
a literal p, so a filter on p leaves only its branch's scan. Branches that can
repeat an edge are made distinct by themselves; no two branches share a p.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nearpattern.sources.tables import table

TAG = 1_000_000_000_000
KINDS = {"customer": 1, "order": 2, "part": 3, "supplier": 4, "nation": 5, "region": 6, "vec": 7, "user": 8, "doc": 9, "lang": 10, "source": 11, "brand": 12, "type": 13, "label": 14}
PREDICATES = {
    "placed": 1, "contains": 2, "shipped_by": 3, "sold_by": 4, "in_nation": 5, "in_region": 6, "pictured": 7, "view": 8, "click": 9, "purchase": 10,
    "signup": 11, "error": 12, "next": 13, "has_brand": 14, "has_type": 15, "doc_lang": 16, "doc_source": 17, "account": 18, "has_label": 19, "doc_vec": 20,
}


def node(kind: str, key: Column | int) -> Column:
    value = F.lit(key) if isinstance(key, int) else key
    return F.lit(KINDS[kind] * TAG) + value.cast("bigint")


def node_id(kind: str, key: int) -> int:
    return KINDS[kind] * TAG + key


def _vec_of_event() -> Column:
    return F.from_json("props", "k bigint")["k"]


def _suffix(column: str) -> Column:
    return F.regexp_extract(column, r"(\d+)$", 1).cast("bigint")


#: Strings up to which a dictionary is ranked in one range and broadcast.
MAX_RANKED = 1_000_000


def _bucket(value: Column, edges: list) -> Column:
    """How many of the edges are at most the value."""
    return F.size(F.filter(F.array(*map(F.lit, edges)), lambda e: e <= value)) if edges else F.lit(0)


def ranked(values: DataFrame, column: str, most: int = MAX_RANKED, buckets: int = 256) -> DataFrame:
    """Distinct strings with key, their dense rank from 1.

    More than ``most`` strings are ranked by ranges between sampled ones, with offsets from the ranges' counts.
    The result is marked for a broadcast only when it was counted small.
    """
    strings = values.select(column).where(F.col(column).isNotNull()).distinct()
    n = strings.count()
    edges: list[str] = []
    if n > most:
        drawn = sorted(r[0] for r in strings.sample(min(1.0, 40 * buckets / n), 1).limit(80 * buckets).collect())
        edges = drawn[:: max(1, len(drawn) // buckets)]
    dealt = strings.withColumn("bucket", _bucket(F.col(column), edges))
    before = Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = dealt.groupBy("bucket").count().select("bucket", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("before"))
    nth = F.row_number().over(Window.partitionBy("bucket").orderBy(column))
    out = dealt.withColumn("nth", nth).join(F.broadcast(offsets), "bucket").select(column, (F.col("before") + F.col("nth")).alias("key"))
    return out if n > most else F.broadcast(out)


def next_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Consecutive view or purchase vectors of a user: a, b (vec keys), repeats included."""
    rows = table(spark, sf_dir, "events").where(F.col("event_type").isin("view", "purchase")).select("user_id", "ts", "event_id", _vec_of_event().alias("a"))
    ahead = F.lead("a").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return rows.select("a", ahead.alias("b")).where("b is not null and a <> b")


def build_edges(spark: SparkSession, sf_dir: str, predicates: set[int] | None = None, repeats: bool = False) -> DataFrame:
    """All edges s, p, o of the tables, without duplicates (or with them, for what they don't matter to)."""
    once = (lambda df: df) if repeats else DataFrame.distinct
    t = lambda name: table(spark, sf_dir, name)
    c = F.col
    vectors = t("embeddings").agg(F.count("*").alias("vectors"))

    def events(kind: str) -> DataFrame:
        return once(t("events").where(c("event_type") == kind).select(node("user", c("user_id")), node("vec", _vec_of_event())))

    def spread(name: str, kind: str, key: str) -> DataFrame:
        return t(name).crossJoin(F.broadcast(vectors)).select(node(kind, c(key)), node("vec", c(key) % c("vectors")))

    made = {
        1: lambda: t("orders").select(node("customer", c("o_custkey")), node("order", c("o_orderkey"))),
        2: lambda: once(t("lineitem").select(node("order", c("l_orderkey")), node("part", c("l_partkey")))),
        3: lambda: once(t("lineitem").select(node("order", c("l_orderkey")), node("supplier", c("l_suppkey")))),
        4: lambda: once(t("lineitem").select(node("part", c("l_partkey")), node("supplier", c("l_suppkey")))),
        5: lambda: t("customer").select(node("customer", c("c_custkey")), node("nation", c("c_nationkey"))).union(t("supplier").select(node("supplier", c("s_suppkey")), node("nation", c("s_nationkey")))),
        6: lambda: t("nation").select(node("nation", c("n_nationkey")), node("region", c("n_regionkey"))),
        7: lambda: spread("part", "part", "p_partkey"),
        **{PREDICATES[k]: (lambda k=k: events(k)) for k in ("view", "click", "purchase", "signup", "error")},
        13: lambda: once(next_edges(spark, sf_dir).select(node("vec", c("a")), node("vec", c("b")))),
        14: lambda: t("part").select(node("part", c("p_partkey")), node("brand", _suffix("p_brand"))),
        15: lambda: t("part").join(ranked(t("part"), "p_type"), "p_type").select(node("part", c("p_partkey")), node("type", c("key"))),
        16: lambda: t("documents").join(ranked(t("documents"), "lang"), "lang").select(node("doc", c("doc_id")), node("lang", c("key"))),
        17: lambda: t("documents").select(node("doc", c("doc_id")), node("source", _suffix("source"))),
        18: lambda: t("events").select("user_id").distinct().join(t("customer").select("c_custkey"), c("user_id") == c("c_custkey")).select(node("user", c("user_id")), node("customer", c("user_id"))),
        19: lambda: t("embeddings").select(node("vec", c("vec_id")), node("label", c("label"))),
        20: lambda: spread("documents", "doc", "doc_id"),
    }
    frames = [make().toDF("s", "o").select("s", F.lit(p).cast("bigint").alias("p"), "o") for p, make in made.items() if predicates is None or p in predicates]
    edges = frames[0]
    for f in frames[1:]:
        edges = edges.union(f)
    return edges


def build_dictionary(spark: SparkSession, sf_dir: str) -> DataFrame:
    """node, kind, natural_key of every constant. Tags are arithmetic, so numeric keys need no shuffle."""
    t = lambda name: table(spark, sf_dir, name)
    plain = {"customer": ("customer", "c_custkey"), "order": ("orders", "o_orderkey"), "part": ("part", "p_partkey"), "supplier": ("supplier", "s_suppkey"), "nation": ("nation", "n_nationkey"), "region": ("region", "r_regionkey"), "vec": ("embeddings", "vec_id"), "doc": ("documents", "doc_id")}
    frames = [t(name).select(node(kind, F.col(key)).alias("node"), F.lit(kind).alias("kind"), F.col(key).cast("string").alias("natural_key")) for kind, (name, key) in plain.items()]
    frames.append(t("events").select("user_id").distinct().select(node("user", F.col("user_id")).alias("node"), F.lit("user").alias("kind"), F.col("user_id").cast("string").alias("natural_key")))
    for kind, name, column in (("brand", "part", "p_brand"), ("source", "documents", "source")):
        frames.append(t(name).select(column).distinct().select(node(kind, _suffix(column)).alias("node"), F.lit(kind).alias("kind"), F.col(column).alias("natural_key")))
    for kind, name, column in (("lang", "documents", "lang"), ("type", "part", "p_type")):
        frames.append(ranked(t(name), column).select(node(kind, F.col("key")).alias("node"), F.lit(kind).alias("kind"), F.col(column).alias("natural_key")))
    frames.append(t("embeddings").select("label").distinct().select(node("label", F.col("label")).alias("node"), F.lit("label").alias("kind"), F.col("label").cast("string").alias("natural_key")))
    out = frames[0]
    for f in frames[1:]:
        out = out.union(f)
    return out


def degree_tables(edges: DataFrame) -> dict[str, DataFrame]:
    """For each bound prefix its rows and the distinct values of each free position."""
    out = {}
    for bound in ("s", "p", "o", "sp", "so", "po"):
        free = [c for c in "spo" if c not in bound]
        if len(free) == 1:  # edges are distinct, so rows are distinct values
            out[bound] = edges.groupBy(*bound).agg(F.count("*").alias("n_rows")).withColumn(f"n_distinct_{free[0]}", F.col("n_rows"))
        else:
            out[bound] = edges.groupBy(*bound).agg(F.count("*").alias("n_rows"), *(F.count_distinct(c).alias(f"n_distinct_{c}") for c in free))
    return out


def cumulative_counts(edges: DataFrame, column: str, buckets: int = 256) -> DataFrame:
    """symbol, n, start: where the block of each symbol of a column begins in sorted order.

    Two levels: symbols are dealt into ranges between quantiles, so that each has about as many, each range is
    summed by itself, and the ranges' totals (one row a range) give the offsets.
    """
    counts = edges.groupBy(F.col(column).alias("symbol")).agg(F.count("*").alias("n"))
    shares = F.array(*(F.lit(i / buckets) for i in range(1, buckets)))
    found = counts.agg(F.percentile_approx("symbol", shares, 20 * buckets).alias("q")).first()["q"]
    span = counts.withColumn("block", _bucket(F.col("symbol"), sorted(set(found or []))))
    inside = Window.partitionBy("block").orderBy("symbol").rowsBetween(Window.unboundedPreceding, -1)
    totals = span.groupBy("block").agg(F.sum("n").alias("total"))
    before = Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    offsets = totals.select("block", F.coalesce(F.sum("total").over(before), F.lit(0)).alias("offset"))
    return span.withColumn("own", F.coalesce(F.sum("n").over(inside), F.lit(0))).join(F.broadcast(offsets), "block").select("symbol", "n", (F.col("offset") + F.col("own")).alias("start"))
