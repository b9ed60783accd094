"""The answer-quality experiment: how often answers of a strategy share the class of what they answer.

A full outer join gives each pair its rank both ways; a strategy answers a pair from some k on.
Lists are read once: each entry goes to both its elements, which count their answers by the least k.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

STEPS = tuple(range(5, 101, 5))
STRATEGIES = ("forward", "reverse", "intersection", "union")


def ranked_pairs(knn: DataFrame) -> DataFrame:
    """x, y, ahead (rank of y in x's list, or null) and back (rank of x in y's list, or null)."""
    ahead = knn.select(F.col("u").alias("x"), F.col("v").alias("y"), F.col("rank").alias("ahead"))
    back = knn.select(F.col("v").alias("x"), F.col("u").alias("y"), F.col("rank").alias("back"))
    return ahead.join(back, ["x", "y"], "full")


def _answered(strategy: str, k: Column) -> Column:
    a, b = F.coalesce(F.col("ahead"), F.lit(1 << 30)), F.coalesce(F.col("back"), F.lit(1 << 30))
    return {"forward": a <= k, "reverse": b <= k, "intersection": F.greatest(a, b) <= k, "union": F.least(a, b) <= k}[strategy]


def answers(knn: DataFrame, k: int, strategy: str) -> DataFrame:
    """The pairs x, y that a strategy answers."""
    return ranked_pairs(knn).where(_answered(strategy, F.lit(k))).select("x", "y")


#: Classes up to which they are broadcast.
FEW_CLASSES = 2_000_000


def _counted(group: pa.Table, steps: tuple[int, ...]) -> dict[str, tuple[np.ndarray, np.ndarray]]:
    """Of entries (x, y, rank, back, equal), all of some elements: by strategy n (answers) and the share of x's class among them, by x and k.

    The share is not a number where no class is known.
    """
    own = group.select(["x", "y", "rank", "equal"])
    ahead, back = own.filter(pc.invert(group["back"])), own.filter(group["back"])
    pairs = ahead.join(back, ["x", "y"], join_type="full outer", right_suffix="_back", use_threads=False)
    a, b = (pairs[c].fill_null(1 << 30).to_numpy() for c in ("rank", "rank_back"))
    equal = pc.coalesce(pairs["equal"], pairs["equal_back"])
    known, same = equal.is_valid().to_numpy(), equal.fill_null(0).to_numpy()
    x, at = np.unique(pairs["x"].to_numpy(), return_inverse=True)
    ends = np.sort(np.array(steps))
    out = {}
    for s, rank in zip(STRATEGIES, (a, b, np.maximum(a, b), np.minimum(a, b))):
        first = np.searchsorted(ends, rank)  # the least k that answers the pair
        hit = first < len(ends)
        code = at[hit] * len(ends) + first[hit]
        n, some, alike = (np.bincount(code, w, len(x) * len(ends)).reshape(-1, len(ends)).cumsum(axis=1) for w in (None, known[hit], same[hit]))
        out[s] = n, np.where(some > 0, alike / np.maximum(n, 1), np.nan)
    return out


SUMS = ("some", "answers", "known", "share", "both", "known_both", "share_both", "known_forward", "share_forward")


def _sums(counted: dict[str, tuple[np.ndarray, np.ndarray]], steps: tuple[int, ...]) -> pa.RecordBatch:
    """k, strategy and sums over the elements: of those with answers, and of those that forward answers too."""
    add = lambda where, share: ((where & ~np.isnan(share)).sum(axis=0), np.where(where & ~np.isnan(share), share, 0).sum(axis=0))
    ahead, forward = counted["forward"]
    parts = []
    for s, (n, share) in counted.items():
        both = (n > 0) & (ahead > 0)
        parts.append(((n > 0).sum(axis=0), n.sum(axis=0), *add(n > 0, share), both.sum(axis=0), *add(both, share), *add(both, forward)))
    columns = [np.concatenate(c) for c in zip(*parts)]
    columns = [c if name.startswith("share") else c.astype(np.int64) for name, c in zip(SUMS, columns)]
    k = np.tile(np.sort(np.array(steps, np.int32)), len(counted))
    return pa.RecordBatch.from_arrays([pa.array(k), pa.array(np.repeat(list(counted), len(steps)).tolist()), *map(pa.array, columns)], names=["k", "strategy", *SUMS])


def summed(knn: DataFrame, classes: DataFrame, steps: tuple[int, ...] = STEPS) -> DataFrame:
    """k, strategy and ``SUMS`` over all elements. classes: (id, class)."""
    few = classes.count() <= FEW_CLASSES
    small = lambda df: F.broadcast(df) if few else df
    mine = small(classes.select(F.col("id").alias("u"), F.col("class").alias("class_u")))
    theirs = small(classes.select(F.col("id").alias("v"), F.col("class").alias("class_v")))
    known = knn.where(F.col("rank") <= max(steps)).join(mine, "u").join(theirs, "v")
    entry = lambda x, y, back: F.struct(F.col(x).alias("x"), F.col(y).alias("y"), F.col("rank").cast("int").alias("rank"), F.lit(back).alias("back"), (F.col("class_u") == F.col("class_v")).cast("int").alias("equal"))
    entries = known.select(F.explode(F.array(entry("u", "v", False), entry("v", "u", True))).alias("e")).select("e.*")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if got := [b for b in batches if b.num_rows]:
            yield _sums(_counted(pa.Table.from_batches(got), steps), steps)

    fields = ", ".join(f"{c} {'double' if c.startswith('share') else 'bigint'}" for c in SUMS)
    parts = entries.repartition("x").mapInArrow(kernel, f"k int, strategy string, {fields}")
    return parts.groupBy("k", "strategy").agg(*(F.sum(c).alias(c) for c in SUMS))


def precision(knn: DataFrame, classes: DataFrame, steps: tuple[int, ...] = STEPS) -> DataFrame:
    """k, strategy, precision (mean over x with answers), precision_zero (the others count 0), mean_answers, empty."""
    total = classes.agg(F.count_distinct("id").alias("all"))
    rows = summed(knn, classes, steps).where("some > 0").withColumn("share", F.when(F.col("known") > 0, F.col("share")))
    r = lambda c, name: F.round(c, 6).alias(name)
    return rows.crossJoin(F.broadcast(total)).select("k", "strategy", r(F.col("share") / F.col("some"), "precision"), r(F.col("share") / F.col("all"), "precision_zero"), r(F.col("answers") / F.col("all"), "mean_answers"), (F.col("all") - F.col("some")).alias("empty"))


def paired_precision(knn: DataFrame, classes: DataFrame, steps: tuple[int, ...] = STEPS) -> DataFrame:
    """k, strategy, both (x that it and forward answer), precision and forward_precision on those."""
    mean = lambda part: F.round(F.when(F.col(f"known_{part}") > 0, F.col(f"share_{part}") / F.col(f"known_{part}")), 6)
    rows = summed(knn, classes, steps).where("strategy <> 'forward' and both > 0")
    return rows.select("k", "strategy", "both", mean("both").alias("precision"), mean("forward").alias("forward_precision"))


def gap_at_equal_size(rows: list, least_k: int = 10) -> float:
    """Largest difference of forward and intersection precision at equal mean answers (linear between the steps)."""
    curves = {s: sorted((r["mean_answers"], r["precision"]) for r in rows if r["strategy"] == s and r["k"] >= least_k) for s in ("forward", "intersection")}
    worst = 0.0
    for size, p in curves["intersection"]:
        below = [c for c in curves["forward"] if c[0] <= size]
        above = [c for c in curves["forward"] if c[0] >= size]
        if below and above:
            (x0, y0), (x1, y1) = below[-1], above[0]
            q = y0 if x0 == x1 else y0 + (y1 - y0) * (size - x0) / (x1 - x0)
            worst = max(worst, abs(p - q))
    return worst
