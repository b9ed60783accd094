"""SQL views of a store, so that SQL and similarity clauses mix."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql.functions import udtf

from nearpattern.operators.neighbors import forward_lists
from nearpattern.plans.levels import Options, evaluate
from nearpattern.plans.parse import parse_pattern
from nearpattern.plans.store import Store


def register(store: Store, rels: tuple[str, ...] = ("vec",)) -> None:
    """Views edges, near_<rel> (u, rank, v, dist), near_<rel>_rev (v, rank, u) and near_<rel>_lists (u, nbrs)."""
    store.edges.createOrReplaceTempView("edges")
    for rel in rels:
        near = store.relation(rel)
        near.createOrReplaceTempView(f"near_{rel}")
        near.select("v", "rank", "u").createOrReplaceTempView(f"near_{rel}_rev")
        forward_lists(near).createOrReplaceTempView(f"near_{rel}_lists")


def answer(store: Store, text: str, options: Options = Options()) -> DataFrame:
    """The answers of a pattern in text syntax."""
    return evaluate(store, parse_pattern(text), options)


def register_prefix_function(store: Store, name: str = "list_prefix") -> None:
    """A table function list_prefix(nbrs, k): rank and neighbour of a packed list, for lateral joins."""

    @udtf(returnType="rank: int, v: bigint")
    class Prefix:
        def eval(self, nbrs, k):
            for r, v in enumerate((nbrs or [])[:k], 1):
                yield r, v

    store.spark.udtf.register(name, Prefix)
