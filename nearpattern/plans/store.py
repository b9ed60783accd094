"""The indexed relations that patterns are answered from: edges and neighbour relations.

Both are kept as Parquet in the shared folder. Edges have three copies: by predicate and
sorted by subject, by predicate and sorted by object, and sorted by subject over all
predicates; constants of an atom choose the one whose files they prune. What an atom asks
for first is made then, and where its predicate is constant only that predicate's edges. Neighbours lie in folders by rank band (1, 2, 3-4, 5-8, ...), so
that a small k opens few.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearpattern.operators import knn as K
from nearpattern.sources.formats import access_path
from nearpattern.sources.graph import KINDS, PREDICATES, TAG, build_edges
from nearpattern.sources.tables import stage, table

#: Neighbours kept for each relation (those of the quality experiment are built with their own k).
LIST_LENGTH = 50


def _tagged(knn: DataFrame, kind: str) -> DataFrame:
    tag = KINDS[kind] * TAG
    return knn.select((F.col("u") + tag).alias("u"), "rank", (F.col("v") + tag).alias("v"), "dist")


def vector_relation(spark: SparkSession, sf_dir: str, k: int = LIST_LENGTH) -> DataFrame:
    return _tagged(K.knn_exact(table(spark, sf_dir, "embeddings"), "vec_id", "embedding", k), "vec")


def document_relation(spark: SparkSession, sf_dir: str, k: int = LIST_LENGTH) -> DataFrame:
    profile = stage(K.letter_profile(table(spark, sf_dir, "documents").select("doc_id", "text")), "profile")
    return _tagged(K.knn_exact(profile, "doc_id", "profile", k), "doc")


def price_relation(spark: SparkSession, sf_dir: str, k: int = LIST_LENGTH) -> DataFrame:
    return _tagged(K.knn_1d(table(spark, sf_dir, "part"), "p_partkey", "p_retailprice", k), "part")


def balance_relation(spark: SparkSession, sf_dir: str, k: int = LIST_LENGTH) -> DataFrame:
    return _tagged(K.knn_1d(table(spark, sf_dir, "supplier"), "s_suppkey", "s_acctbal", k), "supplier")


BUILDERS: dict[str, Callable[[SparkSession, str], DataFrame]] = {"vec": vector_relation, "doc": document_relation, "price": price_relation, "acct": balance_relation}

#: Numeric attribute behind each relation that answers within clauses: table, key, value, kind.
NUMBERS = {"price": ("part", "p_partkey", "p_retailprice", "part"), "acct": ("supplier", "s_suppkey", "s_acctbal", "supplier"), "balance": ("customer", "c_custkey", "c_acctbal", "customer")}


@dataclass
class Store:
    """edges (s, p, o), neighbour relations (u, rank, v, dist) by name, and number columns (u, x) by name.

    ``lengths`` and ``reach`` say how many neighbours and which distances relations hold; clauses beyond are errors.
    """

    all_edges: DataFrame | None
    near: dict[str, DataFrame] = field(default_factory=dict)
    numbers: dict[str, DataFrame] = field(default_factory=dict)
    lists: dict[str, DataFrame] = field(default_factory=dict)
    make: Callable[[str], DataFrame] | None = None
    make_lists: Callable[[str], DataFrame] | None = None
    cache: dict[object, object] = field(default_factory=dict)
    lengths: dict[str, int] = field(default_factory=dict)
    reach: dict[str, float] = field(default_factory=dict)
    whole: dict[str, DataFrame] = field(default_factory=dict)
    make_copy: Callable[[DataFrame, str], DataFrame] | None = None
    make_edges: Callable[[set[int] | None], DataFrame] | None = None
    make_repeated: Callable[[], DataFrame] | None = None
    parts: dict[tuple[str, int], DataFrame] = field(default_factory=dict)
    session: SparkSession | None = None
    asked: set[str] = field(default_factory=set)

    @property
    def edges(self) -> DataFrame:
        """The edges of all predicates."""
        if self.all_edges is None:
            self.all_edges = self.make_copy(self.make_edges(None), "p_s")
        return self.all_edges

    def edges_for(self, constants: str, p: int | None = None) -> DataFrame:
        """The copy of the edges that serves constants at these positions (a string over s, p, o); with p, of one predicate where they are made one by one."""
        name = access_path(constants)
        if self.make_copy is not None and name != "p_s":
            self.asked.add(name)
        if p is not None and self.make_edges is not None and name != "s" and not (name == "p_s" and self.all_edges is not None):
            if (name, p) not in self.parts:
                self.parts[name, p] = self.make_copy(self.make_edges({p}), name)
            return self.parts[name, p]
        return self._copy(name)

    def _copy(self, name: str) -> DataFrame:
        if self.make_copy is None or name == "p_s":
            return self.edges
        if name not in self.whole:
            self.whole[name] = self.make_copy(self.edges, name)
        return self.whole[name]

    @property
    def copies(self) -> dict[str, DataFrame]:
        """Other copies of all edges, of those orders that atoms have asked for."""
        return {name: self._copy(name) for name in sorted(self.asked)}

    @property
    def spark(self) -> SparkSession:
        return self.session or self.edges.sparkSession

    def relation(self, rel: str) -> DataFrame:
        """A neighbour relation, built at its first use."""
        if rel not in self.near:
            if self.make is None:
                raise KeyError(f"no neighbour relation {rel!r}")
            self.near[rel] = self.make(rel)
        return self.near[rel].drop("band")

    def prefix(self, rel: str, k: int) -> DataFrame:
        """u, v of the first k ranks: never copied, the filters of band and rank reach the files."""
        rows = self.relation(rel)
        if "band" in self.near[rel].columns:
            rows = self.near[rel].where(F.col("band") <= max(0, (k - 1).bit_length()))
        return rows.where(F.col("rank") <= k).select("u", "v")

    def mutual(self, rel: str) -> DataFrame:
        """u, v, rank with the least k at which both list each other; made once for all k."""
        from nearpattern.operators.neighbors import mutual_pairs

        key = ("mutual", rel)
        if key not in self.cache:
            self.cache[key] = stage(mutual_pairs(self.relation(rel)), "mutual")
        return self.cache[key]  # type: ignore[return-value]

    def within(self, rel: str, d: float) -> DataFrame:
        """u, v at most d apart: distance lists where they are stored, a band join on numbers otherwise."""
        if rel not in self.lists and rel not in self.numbers and self.make_lists is not None:
            self.lists[rel] = self.make_lists(rel)
        if rel in self.lists:
            return self.lists[rel].where(F.col("dist") <= d).select("u", "v")
        rows = self.numbers[rel]
        return K.range_join(rows, rows, "u", "x", d).where("u <> v").select("u", "v")

    def subjects(self) -> int:
        """Number of nodes with an edge; counted once, without a copy of all edges where there is none yet."""
        if "subjects" not in self.cache:
            rows = self.make_repeated() if self.all_edges is None and self.make_repeated is not None else self.edges
            self.cache["subjects"] = rows.select("s").distinct().count()
        return self.cache["subjects"]  # type: ignore[return-value]

    def nodes(self, rel: str) -> DataFrame:
        """Nodes that have a list (u)."""
        return self.relation(rel).select("u").distinct()

    def index_bytes(self) -> dict[str, tuple[int, int]]:
        """Of each stored structure its bytes, from the file system that holds it, and the bytes of its plain data as 32-bit numbers."""
        spark = self.spark
        out = {}
        copies = self.copies
        plain = {"edges": 3, **{f"edges_{k}": 3 for k in copies}}
        for name, df in {"edges": self.edges, **{f"edges_{k}": v for k, v in copies.items()}, **{f"near_{k}": v for k, v in self.near.items()}}.items():
            total = 0
            for f in df.inputFiles():
                path = spark._jvm.org.apache.hadoop.fs.Path(f)
                total += path.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(path).getLen()
            out[name] = total, 4 * plain.get(name, 1) * df.count()
        return out


#: Largest distance of the stored distance lists of vectors.
D_MAX = 1.2


def vector_distances(spark: SparkSession, sf_dir: str, d_max: float = D_MAX) -> DataFrame:
    """u, v, dist of all vectors at most d_max apart."""
    tag = KINDS["vec"] * TAG
    return K.distance_lists(table(spark, sf_dir, "embeddings"), "vec_id", "embedding", d_max).select((F.col("u") + tag).alias("u"), (F.col("v") + tag).alias("v"), "dist")


def edge_copy(edges: DataFrame, name: str) -> DataFrame:
    """A sorted copy: ``p_s``, ``p_o`` (in folders by predicate) or ``s``."""
    if name == "s":
        return stage(edges.repartitionByRange("s", "p").sortWithinPartitions("s", "p", "o"), "edges-s").select("s", "p", "o")
    order = ("p", "s", "o") if name == "p_s" else ("p", "o", "s")
    edges = stage(edges, "made")  # dealing by ranges reads its input twice
    return stage(edges.repartitionByRange(*order[:2]).sortWithinPartitions(*order), f"edges-{name}", "p").select("s", "p", "o")


def banded(knn: DataFrame, tag: str) -> DataFrame:
    """A neighbour relation in folders by rank band, sorted by u and rank within."""
    band = F.ceil(F.log2("rank")).cast("int")
    knn = stage(knn, "lists")  # dealing by ranges reads its input twice
    return stage(knn.withColumn("band", band).repartitionByRange("band", "u").sortWithinPartitions("band", "u", "rank"), tag, "band")


def _known(spark: SparkSession, sf_dir: str, predicates: set[int] | None) -> DataFrame:
    """Edges of some predicates (of all, if None); none of predicates that don't exist."""
    if predicates is not None and not predicates & set(PREDICATES.values()):
        return spark.createDataFrame([], "s bigint, p bigint, o bigint")
    return build_edges(spark, sf_dir, predicates)


_stores: dict[tuple[str, str], Store] = {}


def open_store(spark: SparkSession, sf_dir: str) -> Store:
    """The store of a folder of tables, indexed once in an application."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _stores:
        numbers = {rel: table(spark, sf_dir, name).select((F.col(key_col) + KINDS[kind] * TAG).alias("u"), F.col(x).alias("x")) for rel, (name, key_col, x, kind) in NUMBERS.items()}
        make = lambda rel: banded(BUILDERS[rel](spark, sf_dir), f"near_{rel}")
        make_lists = lambda rel: stage(vector_distances(spark, sf_dir).repartitionByRange("u").sortWithinPartitions("u", "dist"), "distances")
        _stores[key] = Store(
            None, {}, numbers, {}, make, make_lists, lengths={rel: LIST_LENGTH for rel in BUILDERS}, reach={"vec": D_MAX},
            make_copy=edge_copy, make_edges=lambda predicates: _known(spark, sf_dir, predicates), make_repeated=lambda: build_edges(spark, sf_dir, repeats=True), session=spark,
        )
    return _stores[key]
