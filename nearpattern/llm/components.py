"""Connected components by hooking and pointer jumping on staged tables.

Every round hooks each node to its smallest neighbour, flattens the chains and
contracts the edges; the number of nodes that still have edges at least halves.
Nothing is collected to the driver but whether a table is empty.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearpattern.llm.common import stage


def _flatten(parents: DataFrame) -> DataFrame:
    """Every node to the root of its chain (node, label)."""
    while True:
        up = parents.select(F.col("node").alias("label"), F.col("label").alias("next"))
        parents = stage(parents.join(up, "label").select("node", F.col("next").alias("label"), (F.col("next") != F.col("label")).alias("moved")), "roots", small=True)
        if parents.where("moved").isEmpty():
            return parents.select("node", "label")
        parents = parents.select("node", "label")


def components(edges: DataFrame) -> DataFrame:
    """(node, label) of every node with an edge; label is the smallest node of its component. edges: (a, b)."""
    edges = stage(edges.where("a <> b").select("a", "b").distinct(), "edges", small=True)
    labels: DataFrame | None = None
    while not edges.isEmpty():
        both = edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        parents = stage(both.groupBy("a").agg(F.min("b").alias("b")).select(F.col("a").alias("node"), F.least("a", "b").alias("label")), "parents", small=True)
        roots = _flatten(parents)
        if labels is None:
            labels = roots
        else:
            labels = stage(labels.join(roots.select(F.col("node").alias("label"), F.col("label").alias("root")), "label", "left").select("node", F.coalesce("root", "label").alias("label")), "labels", small=True)
        ra = roots.select(F.col("node").alias("a"), F.col("label").alias("ra"))
        rb = roots.select(F.col("node").alias("b"), F.col("label").alias("rb"))
        edges = stage(edges.join(ra, "a").join(rb, "b").where("ra <> rb").select(F.least("ra", "rb").alias("a"), F.greatest("ra", "rb").alias("b")).distinct(), "edges", small=True)
    if labels is None:
        return edges.select(F.col("a").alias("node"), F.col("b").alias("label"))
    return labels
