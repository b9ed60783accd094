"""Builders of nearest-neighbour relations: (u, rank, v, dist), ranks from 1, ties to the smaller id, no self."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame, GroupedData, SparkSession, Window
from pyspark.sql import functions as F

from nearpattern.functions.metrics import METRICS, l2
from nearpattern.sources.tables import stage

#: Most bytes of vectors that are broadcast as one block.
MAX_BLOCK_BYTES = 64 << 20

#: Rows of a cell or leaf up to which it is one group; larger ones are dealt into pairs of blocks.
MAX_GROUP = 20_000

#: Recall that the approximate builders work up to, measured on so many of the elements against all.
TARGET, PROBES = 0.92, 200
RESULT = "u bigint, rank int, v bigint, dist double"


def _matrix(column: pa.Array | pa.ChunkedArray, dim: int, kind: type = np.float64) -> np.ndarray:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return np.asarray(column.flatten(), kind).reshape(-1, dim) if len(column) else np.zeros((0, dim), kind)


def _prepared(df: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    return df.select(F.col(id_col).cast("bigint").alias("u"), F.col(vec_col).cast("array<double>").alias("x"))


def nearest(ids: np.ndarray, x: np.ndarray, block_ids: np.ndarray, block: np.ndarray, k: int, metric: str, exclude_self: bool, asked: Block | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Exact k nearest of each row in a block whose ids ascend: u, rank, v, dist. ``asked`` is that block, where it is already dealt into leaves."""
    if metric == "l2" and len(block) >= SHORTLIST and (found := _nearest_l2(ids, x, block_ids, block, k, exclude_self, asked)):
        return found
    function, squared = METRICS[metric]
    us, ranks, vs, ds = [], [], [], []
    step = max(1, 2_000_000 // max(1, len(block)))
    for a in range(0, len(ids), step):
        d_all = function(x[a : a + step], block)
        for i, d in enumerate(d_all):
            u = ids[a + i]
            if exclude_self:
                d = np.where(block_ids == u, np.inf, d)
            if len(d) > k:
                some = np.flatnonzero(d <= np.partition(d, k - 1)[k - 1])
            else:
                some = np.arange(len(d))
            some = some[np.argsort(d[some], kind="stable")][:k]
            some = some[np.isfinite(d[some])]
            us.append(np.full(len(some), u))
            ranks.append(np.arange(1, len(some) + 1, dtype=np.int32))
            vs.append(block_ids[some])
            ds.append(np.sqrt(d[some]) if squared else d[some])
    if not us:
        return np.zeros(0, np.int64), np.zeros(0, np.int32), np.zeros(0, np.int64), np.zeros(0)
    return np.concatenate(us), np.concatenate(ranks), np.concatenate(vs), np.concatenate(ds)


#: Block from which a matrix product shortlists, rows and columns of a tile of it.
SHORTLIST, TILE_ROWS, TILE = 1_000, 512, 8_192

#: Shortlisted pairs that a tile's rows may hold before differences decide.
CROWD = 1_000_000


def _kth(rows: np.ndarray, high: np.ndarray, count: int, k: int) -> np.ndarray:
    """Of each row its k-th least ``high``, rounded up; infinite where it has fewer. Rows run from 0 to count - 1, nothing is below 0."""
    bits = np.nextafter(np.maximum(high, 0).astype(np.float32), np.float32(np.inf)).view(np.uint32)
    keys = rows.astype(np.uint64) << np.uint64(32) | bits
    keys.sort()
    held = np.bincount(rows, minlength=count)
    out = np.full(count, np.inf)
    full = held >= k
    out[full] = (keys[(np.cumsum(held) - held)[full] + k - 1] & np.uint64(0xFFFFFFFF)).astype(np.uint32).view(np.float32)
    return out


def _ranked(x: np.ndarray, block: np.ndarray, at: np.ndarray, to: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of pairs of a row and a block place, the k nearest of each row in order: at, to, squared distance, rank."""
    d = np.zeros(len(at))
    for p in range(0, len(at), 8_192):
        step = x[at[p : p + 8_192]] - block[to[p : p + 8_192]]
        step *= step
        for c in range(x.shape[1]):  # in the order of the block function
            d[p : p + 8_192] += step[:, c]
    order = np.lexsort((to, d, at))
    at, to, d = at[order], to[order], d[order]
    rank = np.arange(1, len(at) + 1) - np.searchsorted(at, np.arange(len(x)))[at]
    best = rank <= k
    return at[best], to[best], d[best], rank[best]


#: Rows of a leaf of a block, and of a leaf of what is asked for at once.
LEAF, TREE = 1_024, 8_192


def _leaves(x: np.ndarray, most: int) -> list[np.ndarray]:
    """Places of the rows, halved at the median of the widest coordinate until a leaf has up to ``most``."""
    todo, done = [np.arange(len(x))], []
    while todo:
        own = todo.pop()
        if len(own) <= most:
            done.append(own)
            continue
        wide = x[own]
        values = wide[:, wide.var(axis=0).argmax()]
        order = np.argpartition(values, len(own) // 2)
        todo += [own[order[: len(own) // 2]], own[order[len(own) // 2 :]]]
    return done


class Block:
    """Rows that are asked, by ascending id: moved to their mean, dealt into leaves with boxes, and written as one side of a product in single precision.

    Boxes lie along the axes of most variance, where half of the axes have most of it. ``order`` has the places of the rows, ``ends`` where
    leaves begin and end; ``fits`` is false where numbers are too large or not finite. Rows may be whole or single-precision numbers.
    """

    def __init__(self, ids: np.ndarray, x: np.ndarray) -> None:
        self.ids, self.x = ids, x
        self.order = np.arange(len(x))
        self.ends = np.unique([*range(0, len(x), TILE), len(x)])
        with np.errstate(invalid="ignore", over="ignore"):
            self.centre = x.mean(axis=0, dtype=np.float64)
            squares = self._each(lambda b: (b * b).sum(axis=1))
        self.fits = bool(np.isfinite(squares).all()) and squares.max(initial=0) <= 1e30
        if not self.fits:
            return
        dim = x.shape[1]
        self.axes = np.zeros((dim, 0))
        if len(x) > TREE:
            share, turned = np.linalg.eigh(sum(b.T @ b for b in self._steps()))
            some = 1 + int(np.searchsorted(np.cumsum(share[::-1]), 0.97 * share.sum()))
            if 2 * some <= dim:
                self.axes = turned[:, ::-1][:, :some]
                where = self._each(lambda b: b @ self.axes)
                leaves = _leaves(where, LEAF)
                self.order, self.ends = np.concatenate(leaves), np.cumsum([0, *map(len, leaves)])
                self.low, self.high = (np.array([end(where[p], axis=0) for p in leaves]) for end in (np.min, np.max))
        if not self.axes.shape[1]:
            self.low = self.high = np.zeros((len(self.ends) - 1, 0))
        self.squares = squares[self.order]
        self.most = np.array([self.squares[p:q].max() for p, q in zip(self.ends, self.ends[1:])])
        self._right: np.ndarray | None = None

    def _steps(self) -> Iterator[np.ndarray]:
        """The rows less the centre, a part at a time."""
        for p in range(0, len(self.x), 65_536):
            yield self.x[p : p + 65_536] - self.centre

    def _each(self, f: Callable[[np.ndarray], np.ndarray]) -> np.ndarray:
        return np.concatenate([f(b) for b in self._steps()])

    @property
    def right(self) -> np.ndarray:
        """Columns (row less centre, its squared norm) in the order of leaves; made where it is used, not sent."""
        if self._right is None:
            self._right = np.empty((self.x.shape[1] + 1, len(self.x)), np.float32)
            for p in range(0, len(self.x), 65_536):
                self._right[:-1, p : p + 65_536] = (self.x[self.order[p : p + 65_536]] - self.centre).T
            self._right[-1] = self.squares
        return self._right

    def floors(self, a: np.ndarray) -> np.ndarray:
        """At least the squared distance of each row (less the centre) from each leaf's box."""
        where = a @ self.axes
        out = np.zeros((len(a), len(self.low)))
        for c in range(where.shape[1]):
            away = np.maximum(self.low[None, :, c] - where[:, c, None], where[:, c, None] - self.high[None, :, c])
            np.maximum(away, 0, out=away)
            away *= away
            out += away
        return out


def _nearest_l2(ids: np.ndarray, x: np.ndarray, block_ids: np.ndarray, block: np.ndarray, k: int, exclude_self: bool, asked: Block | None = None) -> tuple[np.ndarray, ...] | None:
    """``nearest`` by a product of matrices in single precision, whose error is bounded: it shortlists, and differences decide.

    Leaves whose box is further than a row's k-th distance so far are left out for that row. None where numbers are too large or not finite.
    """
    asked = asked or Block(block_ids, block)
    dim = block.shape[1]
    with np.errstate(invalid="ignore", over="ignore"):
        a = x - asked.centre
        a2 = (a * a).sum(axis=1)
    if not asked.fits or not np.isfinite(a2).all() or a2.max(initial=0) > 1e30:
        return None
    share = 8 * (dim + 8) * 2.0**-24  # of both squared norms, more than any product's error, plus what vanishes below the smallest numbers
    tiny = 1e-30
    left = np.concatenate([-2 * a, np.ones((len(a), 1))], axis=1).astype(np.float32)
    lo, hi = np.searchsorted(block_ids, ids), np.searchsorted(block_ids, ids, "right")
    own = int((hi - lo).max(initial=0)) if exclude_self else 0
    groups = _leaves(a @ asked.axes, TILE_ROWS) if asked.axes.shape[1] else [np.arange(s, min(s + TILE_ROWS, len(ids))) for s in range(0, len(ids), TILE_ROWS)]
    parts = []
    for rows in groups:
        m = len(rows)
        if not m:
            continue
        g2, ahead = a2[rows], left[rows]
        floors = asked.floors(a[rows])
        floors -= share * (g2[:, None] + asked.most) + tiny
        leaves = np.argsort(floors.mean(axis=0), kind="stable")
        top = np.full(m, np.inf)
        at, to, low, high = (np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0), np.zeros(0))
        fresh: list[tuple[np.ndarray, ...]] = []
        held = 0
        for n, leaf in enumerate(leaves):
            p, q = asked.ends[leaf], asked.ends[leaf + 1]
            near = np.flatnonzero(floors[:, leaf] <= top)
            if not len(near):
                continue
            d = ahead[near] @ asked.right[:, p:q]
            error = share * (g2[near] + asked.most[leaf]) + tiny
            if not n and q - p > k + own:
                top = np.partition(d, k + own - 1, axis=1)[:, k + own - 1] + g2 + 2 * error
            # d is the squared distance less the own squared norm; a limit rounded up keeps all that the bound allows.
            limit = (top[near] - g2[near] + error).astype(np.float32)
            i, j = np.divmod(np.flatnonzero(d <= np.nextafter(limit, np.float32(np.inf))[:, None]), q - p)
            about, i, j = d[i, j].astype(np.float64), near[i], j + p
            about += g2[i]
            error = share * (g2[i] + asked.squares[j]) + tiny
            j = asked.order[j]
            if exclude_self:
                other = (j < lo[rows[i]]) | (j >= hi[rows[i]])
                i, j, about, error = i[other], j[other], about[other], error[other]
            fresh.append((i, j, about - error, about + error))
            held += len(i)
            if held < m * k and n + 1 < len(leaves) and np.isfinite(top).all():
                continue
            at, to, low, high = map(np.concatenate, zip((at, to, low, high), *fresh))
            fresh, held = [], 0
            top = np.minimum(top, _kth(at, high, m, k))
            some = low <= top[at]
            at, to, low, high = at[some], to[some], low[some], high[some]
            if len(at) > max(4 * m * k, CROWD):  # many at one distance: the smaller ids win
                at, to, low, _ = _ranked(x[rows], block, at, to, k)
                high = low
        at, to, low, high = map(np.concatenate, zip((at, to, low, high), *fresh))
        top = np.minimum(top, _kth(at, high, m, k))
        some = low <= top[at]
        at, to, d, rank = _ranked(x[rows], block, at[some], to[some], k)
        parts.append((ids[rows[at]], rank.astype(np.int32), block_ids[to], np.sqrt(d)))
    if not parts:
        return np.zeros(0, np.int64), np.zeros(0, np.int32), np.zeros(0, np.int64), np.zeros(0)
    return tuple(map(np.concatenate, zip(*parts)))


def _result(parts: tuple[np.ndarray, ...]) -> pa.RecordBatch:
    u, rank, v, dist = parts
    return pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(rank, pa.int32()), pa.array(v, pa.int64()), pa.array(dist, pa.float64())], names=["u", "rank", "v", "dist"])


def _dimension(rows: DataFrame) -> int:
    first = rows.select(F.size("x").alias("n")).first()
    return first["n"] if first else 0


def _narrow(rows: DataFrame) -> tuple[str, int]:
    """The narrowest type that holds all numbers exactly, and its bytes."""
    short = F.forall("x", lambda e: (F.abs(e) <= 32_767) & (F.floor(e) == e))
    single = F.forall("x", lambda e: e.cast("float").cast("double") == e)
    no = F.lit(False)
    short, single = rows.agg(F.bool_and(F.coalesce(short, no)), F.bool_and(F.coalesce(single, no))).first()
    return ("smallint", 2) if short else ("float", 4) if single else ("double", 8)


def knn_join(left: DataFrame, right: DataFrame, id_col: str, vec_col: str, k: int, metric: str = "l2", exclude_self: bool = False, right_id: str | None = None, right_vec: str | None = None) -> DataFrame:
    """The k nearest elements of ``right`` for each element of ``left``.

    ``right`` is broadcast as one numpy block only when its counted size, in the narrowest type that holds
    its numbers, allows; otherwise blocks of both sides are paired in a shuffle.
    """
    mine, theirs = _prepared(left, id_col, vec_col), _prepared(right, right_id or id_col, right_vec or vec_col)
    dim = _dimension(theirs)
    kind, width = _narrow(theirs) if metric == "l2" else ("double", 8)
    n = theirs.count()
    if n * max(1, dim) * width > MAX_BLOCK_BYTES:
        return knn_blocked(mine, theirs, k, 1 + n * dim * 8 // MAX_BLOCK_BYTES, metric, exclude_self)
    got = theirs.select("u", F.col("x").cast(f"array<{kind}>")).toArrow()
    order = np.argsort(got["u"].to_numpy(), kind="stable")
    block_ids, block = got["u"].to_numpy()[order], _matrix(got["x"], dim, {2: np.int16, 4: np.float32, 8: np.float64}[width])[order]
    dealt = metric == "l2" and n >= SHORTLIST
    spark = left.sparkSession
    sent = spark.sparkContext.broadcast(Block(block_ids, block) if dealt else (block_ids, block))

    def found(ids: np.ndarray, x: np.ndarray) -> pa.RecordBatch:
        asked = sent.value if dealt else None
        block_ids, block = (asked.ids, asked.x) if dealt else sent.value
        return _result(nearest(ids, x, block_ids, block, k, metric, exclude_self, asked))

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield found(batch.column(0).to_numpy(), _matrix(batch.column(1), dim))

    def own(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows of the block itself, those of a leaf together."""
        asked = sent.value
        for batch in batches:
            for start in batch.column(0).to_pylist():
                rows = np.sort(asked.order[start : start + TILE_ROWS])
                yield found(asked.ids[rows], asked.x[rows].astype(np.float64))

    parts = 4 * spark.sparkContext.defaultParallelism
    if dealt and left is right and (right_id or id_col, right_vec or vec_col) == (id_col, vec_col):
        return spark.range(0, n, TILE_ROWS, max(1, min(2 * parts, n // TILE_ROWS))).mapInArrow(own, RESULT)
    if n > MAX_GROUP // 4:  # files may be few and large
        mine = mine.repartition(parts, "u")
    return mine.mapInArrow(kernel, RESULT)


def knn_exact(df: DataFrame, id_col: str, vec_col: str, k: int, metric: str = "l2", exclude_self: bool = True) -> DataFrame:
    """All pairs, k nearest of each."""
    return knn_join(df, df, id_col, vec_col, k, metric, exclude_self)


def knn_exact_columns(df: DataFrame, id_col: str, vec_col: str, k: int) -> DataFrame:
    """All pairs in DataFrame functions only (the slow form that the kernel is measured against).

    Each coordinate is a column, so that products are compiled. All rows are compared with parts of the others first, each larger than the
    last, whose k-th distance bounds the true one. Of all pairs only those within it are ranked, by products and a bound of their
    error; differences decide among those that may be of the k nearest.
    """
    rows = _prepared(df, id_col, vec_col)
    dim, n = _dimension(rows), rows.count()
    held = stage(rows.where("u is not null").select(F.monotonically_increasing_id().alias("a"), "u", "x", F.aggregate("x", F.lit(0.0), lambda t, e: t + e * e).alias("q")), "rows")
    ragged = F.exists("x", lambda e: e.isNull()) | F.col("x").isNull() | (F.size("x") != dim) | ~(F.col("q") < 1e300)
    if n < max(16 * k, 2_000) or not 0 < dim <= 256 or not held.where(ragged).isEmpty():
        other = held.select(F.col("u").alias("v"), F.col("x").alias("y"))
        return _merged(held.crossJoin(other).where("u <> v").select("u", "v", l2(F.col("x"), F.col("y")).alias("dist")), k)
    # Columns that can't be null keep the compiled method short: the virtual machine interprets methods above 8,000 bytes.
    whole = lambda c: F.coalesce(c, F.lit(0.0))
    wide = lambda a, u, q, x: [F.coalesce(F.col(c), F.lit(0).cast("bigint")).alias(to) for c, to in (("a", a), ("u", u))] + [whole(F.col("q")).alias(q), *(whole(F.get("x", F.lit(j))).alias(f"{x}{j}") for j in range(dim))]
    mine, theirs = held.select(*wide("a", "u", "q", "x")), held.select(*wide("b", "v", "r", "y"))
    fits = n * (dim + 3) * 8 <= MAX_BLOCK_BYTES
    spark = df.sparkSession
    # A nondeterministic nothing: the filter stays above, so that the products are made once a pair.
    products = [F.col(f"x{j}") * F.col(f"y{j}") for j in range(dim)]
    while len(products) > 1:  # as a tree, whose additions needn't wait for each other
        products = [reduce(lambda t, p: t + p, products[j : j + 2]) for j in range(0, len(products), 2)]
    about = F.col("q") + F.col("r") - 2 * products[0] + F.spark_partition_id() * F.lit(0.0)
    error = (F.col("q") + F.col("r")) * F.lit((dim + 8) * 2.0**-48)

    def within(some: DataFrame, bound: DataFrame | None) -> DataFrame:
        """u, a, v, b and bounds (low, high) of the squared distance of the pairs that may lie within u's bound so far."""
        most = F.lit(float("inf")) if bound is None else whole(F.coalesce("most", F.lit(float("inf"))))
        asked = (mine if bound is None else mine.join(bound, "u", "left")).withColumn("most", most).repartition(4 * spark.sparkContext.defaultParallelism, "u")
        pairs = asked.crossJoin(F.broadcast(some) if fits else some).where("u <> v")
        pairs = pairs.select("u", "a", "v", "b", "most", about.alias("about"), error.alias("error")).where(F.col("about") - F.col("error") <= F.col("most"))
        return pairs.select("u", "a", "v", "b", (F.col("about") - F.col("error")).alias("low"), (F.col("about") + F.col("error")).alias("high"))

    best = Window.partitionBy("u").orderBy("high")
    fields = "spark.sql.codegen.maxFields"
    before = spark.conf.get(fields)
    spark.conf.set(fields, str(max(int(before), 2 * dim + 16)))  # wider plans aren't compiled; all that needs it is made here
    try:
        bound, size = None, max(4 * k, 500)
        while 4 * size < n:
            some = theirs.where(F.pmod(F.xxhash64("v"), F.lit(n // size)) == 0)
            ranked = within(some, bound).withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k)
            bound = stage(ranked.where(F.col("rank") == k).select("u", F.col("high").alias("most")), "bounds")
            size *= 4
        found = stage(within(theirs, bound), "pairs")
    finally:
        spark.conf.set(fields, before)
    most = F.nth_value("high", k).over(best.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    few = found.withColumn("most", most).where(F.col("most").isNull() | (F.col("low") <= F.col("most"))).select("u", "a", "v", "b")
    ends = few.join(held.select("a", "x"), "a").join(held.select(F.col("a").alias("b"), F.col("x").alias("y")), "b")
    return _merged(ends.select("u", "v", l2(F.col("x"), F.col("y")).alias("dist")), k)


def _merged(candidates: DataFrame, k: int) -> DataFrame:
    """The k best of (u, v, dist) for each u; Spark limits groups before the shuffle too."""
    order = Window.partitionBy("u").orderBy("dist", "v")
    return candidates.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("u", F.col("rank").cast("int").alias("rank"), "v", "dist")


def _in_group(k: int, dim: int, metric: str, exclude_self: bool) -> Callable[[pa.Table], pa.Table]:
    """Kernel for a group of rows (side, u, x): side 0 asks, side 1 is asked; side 2 is both."""

    def kernel(group: pa.Table) -> pa.Table:
        side = group["side"].to_numpy()
        ids, x = group["u"].to_numpy(), _matrix(group["x"], dim)
        asks, asked = side != 1, side != 0
        order = np.argsort(ids[asked], kind="stable")
        return pa.Table.from_batches([_result(nearest(ids[asks], x[asks], ids[asked][order], x[asked][order], k, metric, exclude_self))])

    return kernel


def knn_blocked(left: DataFrame, right: DataFrame, k: int, blocks: int, metric: str = "l2", exclude_self: bool = True) -> DataFrame:
    """Exact for any size: every pair of blocks is one group, partial lists are merged. left, right: (u, x)."""
    dim = _dimension(right)
    # So many groups that all cores have some: the asking side is dealt finer.
    finer = max(blocks, -(-4 * left.sparkSession.sparkContext.defaultParallelism // blocks))
    block = lambda n: F.pmod(F.xxhash64("u"), F.lit(n))
    every = lambda n: F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(n - 1).cast("bigint")))
    asks = left.select(block(finer).alias("i"), every(blocks).alias("j"), F.lit(0).alias("side"), "u", "x")
    asked = right.select(every(finer).alias("i"), block(blocks).alias("j"), F.lit(1).alias("side"), "u", "x")
    partial = asks.union(asked.select("i", "j", "side", "u", "x")).groupBy("i", "j").applyInArrow(_in_group(k, dim, metric, exclude_self), RESULT)
    return _merged(partial.drop("rank"), k)


def knn_pivot(df: DataFrame, id_col: str, vec_col: str, k: int, pivots: int = 16, metric: str = "l2") -> DataFrame:
    """Exact by the triangle inequality (metrics only).

    Elements go to the cell of their nearest pivot. Lists from the own cell bound
    the k-th distance; only cells whose ball can hold something nearer are asked next.
    """
    rows = stage(_prepared(df, id_col, vec_col), "vectors")
    dim = _dimension(rows)
    function, squared = METRICS[metric]
    chosen = rows.orderBy(F.xxhash64("u"), "u").limit(pivots).toArrow()
    centre = _matrix(chosen["x"], dim)

    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            d = function(_matrix(batch.column(1), dim), centre)
            d = np.sqrt(d) if squared else d
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, d.size + 1, len(centre), dtype=np.int32)), pa.array(d.ravel()))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(d.argmin(axis=1).astype(np.int32)), lists], names=["u", "x", "cell", "far"])

    placed = stage(rows.mapInArrow(assign, "u bigint, x array<double>, cell int, far array<double>"), "cells")
    kernel = _in_group(k, dim, metric, True)
    own = stage(_merged(_dealt(placed.select("cell", "u", "x"), ["cell"]).applyInArrow(kernel, RESULT).drop("rank"), k), "own")
    radius = {r["cell"]: r["r"] for r in placed.groupBy("cell").agg(F.max(F.element_at("far", F.col("cell") + 1)).alias("r")).collect()}
    radii = F.array(*(F.lit(float(radius.get(c, -np.inf))) for c in range(len(centre))))
    bound = own.groupBy("u").agg(F.max("dist").alias("worst"), F.count("*").alias("held"))
    reach = F.when(F.col("held") >= k, F.col("worst")).otherwise(F.lit(float("inf")))
    open_cells = F.filter(F.sequence(F.lit(0), F.lit(len(centre) - 1)), lambda c: (c != F.col("cell")) & (F.get(F.col("far"), c) - F.get(radii, c) <= reach + 1e-9))
    asks = stage(placed.join(bound, "u", "left").withColumn("held", F.coalesce("held", F.lit(0))).select(F.explode(open_cells).alias("cell"), "u", "x"), "asks")
    sizes = asks.union(placed.select("cell", "u", "x")).groupBy("cell").count().select("cell", F.ceil(F.col("count") / MAX_GROUP).alias("blocks"))  # a row a cell
    block = F.pmod(F.xxhash64("u"), F.col("blocks"))
    every = F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("blocks") - 1))
    mine = asks.join(F.broadcast(sizes), "cell").select("cell", block.alias("i"), every.alias("j"), F.lit(0).alias("side"), "u", "x")
    theirs = placed.join(F.broadcast(sizes), "cell").select("cell", every.alias("i"), block.alias("j"), F.lit(1).alias("side"), "u", "x")
    more = mine.union(theirs).groupBy("cell", "i", "j").applyInArrow(kernel, RESULT)
    return _merged(own.drop("rank").union(more.drop("rank")), k)


def _dealt(coded: DataFrame, keys: list[str], most: int | None = None) -> GroupedData:
    """Rows (keys, u, x) grouped by keys; of groups above ``most`` rows every pair of blocks is a group of its own."""
    sizes = coded.groupBy(*keys).count().where(F.col("count") > (most or MAX_GROUP)).select(*keys, F.ceil(F.col("count") / (most or MAX_GROUP)).alias("blocks"))
    rows = coded.join(sizes, keys, "left").withColumn("blocks", F.coalesce("blocks", F.lit(1).cast("bigint")))
    block = F.pmod(F.xxhash64("u"), F.col("blocks"))
    every = F.sequence(F.lit(0).cast("bigint"), F.col("blocks") - 1)
    ask = F.transform(every, lambda j: F.struct(block.alias("i"), j.alias("j"), F.when(j == block, 2).otherwise(0).alias("side")))
    asked = F.transform(F.filter(every, lambda j: j != block), lambda j: F.struct(j.alias("i"), block.alias("j"), F.lit(1).alias("side")))
    return rows.withColumn("at", F.explode(F.concat(ask, asked))).select(*keys, "at.*", "u", "x").groupBy(*keys, "i", "j")


def _leaf_lists(coded: DataFrame, keys: list[str], k: int, dim: int, metric: str) -> DataFrame:
    """Exact lists inside each leaf, merged over leaves without repeats."""
    lists = _dealt(coded.select(*keys, "u", "x"), keys).applyInArrow(_in_group(k, dim, metric, True), RESULT)
    return _merged(lists.select("u", "v", "dist").distinct(), k)


def knn_until(df: DataFrame, id_col: str, vec_col: str, k: int, build: Callable[[int, DataFrame | None], DataFrame], target: float = TARGET, probes: int = PROBES, turns: int = 12, metric: str = "l2") -> DataFrame:
    """Merges the lists of build(0, None), build(1, those of turn 0), ... until the recall of ``probes`` elements, against exact lists, is ``target``.

    The probes are those with the smallest hashes; every element is in every turn. After ``turns`` the lists are returned as they are.
    """
    probe = stage(df.orderBy(F.xxhash64(id_col), id_col).limit(probes), "probes")
    exact = stage(knn_join(probe, df, id_col, vec_col, k, metric, exclude_self=True), "exact")
    lists: DataFrame | None = None
    before: DataFrame | None = None
    for turn in range(turns):
        before = build(turn, before)
        fresh = before.where(F.col("rank") <= k).select("u", "v", "dist")
        lists = stage(_merged((fresh if lists is None else lists.select("u", "v", "dist").union(fresh)).dropDuplicates(["u", "v"]), k), "lists")
        hit = exact.join(lists.select("u", "v"), ["u", "v"], "left_semi").count()
        if hit >= target * exact.count():
            break
    return lists


def _with_distance(pairs: DataFrame, rows: DataFrame, dim: int, metric: str) -> DataFrame:
    """(u, v) with their distance, in Arrow batches."""
    function, squared = METRICS[metric]

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, y = _matrix(batch.column(2), dim), _matrix(batch.column(3), dim)
            d = ((x - y) ** 2).sum(axis=1) if metric == "l2" else np.array([function(a[None], b[None])[0, 0] for a, b in zip(x, y)])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(np.sqrt(d) if squared else d)], names=["u", "v", "dist"])

    joined = pairs.join(rows, "u").join(rows.select(F.col("u").alias("v"), F.col("x").alias("y")), "v").select("u", "v", "x", "y")
    return joined.mapInArrow(kernel, "u bigint, v bigint, dist double")


def _propagate(lists: DataFrame, rows: DataFrame, k: int, dim: int, metric: str, sample: int) -> DataFrame:
    """One round of neighbours of neighbours, in both directions (reverse lists cut to ``sample`` by hash)."""
    ahead = lists.select("u", "v")
    back = Window.partitionBy("v").orderBy(F.xxhash64("u", "v"))
    behind = lists.withColumn("n", F.row_number().over(back)).where(F.col("n") <= sample).select(F.col("v").alias("u"), F.col("u").alias("v"))
    near = ahead.union(behind).distinct()
    two = near.alias("a").join(near.alias("b"), F.col("a.v") == F.col("b.u")).select(F.col("a.u").alias("u"), F.col("b.v").alias("v"))
    fresh = two.union(behind).where("u <> v").distinct().join(ahead, ["u", "v"], "left_anti")
    return _merged(lists.select("u", "v", "dist").union(_with_distance(fresh, rows, dim, metric)), k)


#: Lists that a task makes at once; the bit of an entry that its last round made, and those of its place.
LISTED, FRESH = 256, 1 << 30
PLACE = FRESH - 1

#: Error of a number by its bytes.
EPS = {4: 2.0**-24, 8: 2.0**-53}


def _shortlist(x: np.ndarray, squares: np.ndarray, u: int, some: np.ndarray, k: int) -> np.ndarray:
    """Of some places those that may be among the k nearest to place u, itself counted, by a product with a bound on its error."""
    if len(some) <= k + 1:
        return some
    about = squares.take(some)
    error = 16 * (x.shape[1] + 8) * (EPS[x.itemsize] * (about.max() + squares[u]))
    about -= 2 * (x.take(some, axis=0) @ x[u])
    return some[~(about > np.partition(about, k)[k] + error)]


def _by_distance(x: np.ndarray, at: np.ndarray, to: np.ndarray, metric: str) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Pairs of places by distance in double precision, ties to the smaller place, without self: at, to, distance, rank."""
    function, squared = METRICS[metric]
    other = at != to
    at, to = at[other], to[other]
    d = np.empty(len(at))
    for p in range(0, len(at), 8_192):
        a, b = x.take(at[p : p + 8_192], axis=0).astype(np.float64), x.take(to[p : p + 8_192], axis=0)
        if metric == "l2":
            a -= b
            a *= a
            d[p : p + 8_192] = reduce(np.add, a.T)  # in the order of the block function
        else:
            d[p : p + 8_192] = [function(i[None], j[None])[0, 0] for i, j in zip(a, b.astype(np.float64))]
    order = np.lexsort((to, d, at))
    at, to, d = at[order], to[order], d[order]
    return at, to, np.sqrt(d) if squared else d, np.arange(1, len(at) + 1) - np.searchsorted(at, at)


class Lists:
    """Lists of places in a block of vectors, improved by tasks that have the block and all lists.

    ``near`` has a row for each place: places of its neighbours, with ``FRESH`` where the last round found them; ``len(x)`` stands for none.
    """

    def __init__(self, spark: SparkSession, ids: np.ndarray, x: np.ndarray, metric: str, long: int) -> None:
        self.spark, self.metric, self.long, self.n, self.ids = spark, metric, long, len(ids), ids
        self.near = np.full((self.n, long), self.n, np.int32)
        self.block = spark.sparkContext.broadcast((ids, x, np.einsum("ij,ij->i", x, x)))

    def begin(self, lists: DataFrame, held: int) -> None:
        """Lists (u, rank, v), of up to ``held`` entries, to go on with; read some ranks at a time."""
        step = max(1, 1_000_000 // max(1, self.n))
        for first in range(1, held + 1, step):
            got = lists.where(F.col("rank").between(first, first + step - 1)).select("u", "rank", "v").toArrow()
            u, v = (np.searchsorted(self.ids, got[c].to_numpy()) for c in ("u", "v"))
            self.near[u, got["rank"].to_numpy() - 1] = v | FRESH
            del got
        pa.default_memory_pool().release_unused()

    def _tasks(self, kernel: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
        parts = max(1, min(4 * self.spark.sparkContext.defaultParallelism, self.n // LISTED))
        return self.spark.range(0, self.n, LISTED, parts).mapInArrow(kernel, schema)

    def _both_ways(self, sample: int) -> np.ndarray:
        """Lists and, beside them, who lists a place: up to ``sample``, fresh ones first, then by a hash."""
        n = self.n
        keys, held = np.empty(int((self.near != n).sum()), np.uint64), 0
        for p in range(0, n, 65_536):
            at, j = np.nonzero(self.near[p : p + 65_536] != n)
            entry = self.near[p + at, j]
            u, v = (p + at).astype(np.uint64), (entry & PLACE).astype(np.uint64)
            mixed = (u * np.uint64(0x9E3779B97F4A7C15) ^ v * np.uint64(0xC2B2AE3D27D4EB4F)) * np.uint64(0xD6E8FEB86659FD93)
            keys[held : held + len(u)] = v << np.uint64(40) | (entry < FRESH).astype(np.uint64) << np.uint64(39) | mixed >> np.uint64(57) << np.uint64(32) | u
            held += len(u)
        keys.sort()
        out = np.full((n + 1, self.long + sample), n, np.int32)
        out[:n, : self.long] = self.near
        for p in range(0, n, 65_536):
            ends = np.searchsorted(keys, np.arange(p, min(p + 65_536, n) + 1, dtype=np.uint64) << np.uint64(40))
            own, held = keys[ends[0] : ends[-1]], np.diff(ends)
            nth = np.arange(len(own)) - np.repeat(ends[:-1] - ends[0], held)
            some = nth < sample
            own, nth, v = own[some], nth[some], np.repeat(np.arange(p, p + len(held)), held)[some]
            out[v, self.long + nth] = (own & np.uint64(PLACE)).astype(np.int32) | np.where(own >> np.uint64(39) & np.uint64(1), 0, FRESH).astype(np.int32)
        return out

    def improve(self, sample: int, strangers: int = 0, seed: int = 1) -> int:
        """One round of neighbours of neighbours in both directions, and of the members of three random groups of ``strangers``; how many entries are new.

        A pair that only entries of earlier rounds lead to was looked at before.
        """
        spark, block, n, long, metric = self.spark, self.block, self.n, self.long, self.metric
        orders = [np.random.default_rng((seed, t)).permutation(n).astype(np.int32) for t in range(3 if strangers else 0)]
        sent = spark.sparkContext.broadcast((self._both_ways(sample), [(o, np.argsort(o).astype(np.int32)) for o in orders]))

        def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            (_, x, squares), (near, groups) = block.value, sent.value
            for batch in batches:
                for start in batch.column(0).to_pylist():
                    rows = near[start : min(start + LISTED, n)]
                    met = []
                    for u, row in enumerate(rows, start):
                        mine = row[row != n]
                        own = mine & PLACE
                        two = near.take(own, axis=0)
                        parts = [own, two[(two | mine[:, None]) >= FRESH] & PLACE]
                        for order, place in groups:
                            first = min(place[u] // strangers * strangers, max(0, n - strangers))
                            parts.append(order[first : first + strangers])
                        some = np.concatenate(parts)
                        some.sort()
                        some = np.concatenate([some[:1], some[1:][some[1:] != some[:-1]]])
                        some = some[:-1] if len(some) and some[-1] == n else some
                        met.append(_shortlist(x, squares, u, some, long) if metric == "l2" else some)
                    at, to, _, rank = _by_distance(x, np.repeat(np.arange(start, start + len(rows)), list(map(len, met))), np.concatenate(met), metric)
                    top = rank <= long
                    best = np.full((len(rows), long), n, np.int32)
                    best[at[top] - start, rank[top] - 1] = to[top]
                    listed = rows[:, :long] & PLACE
                    for p in range(0, len(rows), 16):
                        fresh = ~(best[p : p + 16, :, None] == listed[p : p + 16, None, :]).any(axis=2)
                        best[p : p + 16][fresh] |= FRESH
                    best[best & PLACE == n] = n
                    yield pa.RecordBatch.from_arrays([pa.array([start]), pa.array([best.tobytes()], pa.binary())], names=["start", "best"])

        got = self._tasks(kernel, "start bigint, best binary").toArrow()
        sent.destroy()
        for start, best in zip(got["start"], got["best"]):
            rows = np.frombuffer(best.as_buffer(), np.int32).reshape(-1, long)
            self.near[start.as_py() : start.as_py() + len(rows)] = rows
        return int((self.near >= FRESH).sum())

    def table(self) -> DataFrame:
        """The lists by distances in double precision, ties to the smaller id."""
        block, n, long, metric = self.block, self.n, self.long, self.metric
        sent = self.spark.sparkContext.broadcast(self.near & PLACE)

        def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            (ids, x, _), near = block.value, sent.value
            for batch in batches:
                for start in batch.column(0).to_pylist():
                    rows = near[start : start + LISTED]
                    at, j = np.nonzero(rows != n)
                    at, to, d, rank = _by_distance(x, start + at, rows[at, j], metric)
                    real = np.isfinite(d)
                    yield _result((ids[at[real]], rank[real].astype(np.int32), ids[to[real]], d[real]))

        return self._tasks(kernel, RESULT)


def _lists(rows: DataFrame, long: int, sample: int, metric: str) -> Lists | None:
    """Empty lists on (u, x), where the vectors and the lists can be sent to all tasks; else, or where ids repeat or something is null, None."""
    dim, n = _dimension(rows), rows.count()
    width = _narrow(rows)[1] if metric == "l2" else 8
    width = 4 if width < 8 else 8
    if n * max(1, dim) * width > MAX_BLOCK_BYTES or n * (long + sample) * 4 > 4 * MAX_BLOCK_BYTES or n >= 1 << 24:
        return None
    got = rows.select("u", F.col("x").cast("array<float>" if width == 4 else "array<double>")).toArrow()
    if got["u"].null_count or got["x"].null_count:
        return None
    ids, x = got["u"].to_numpy(), _matrix(got["x"], dim, np.float32 if width == 4 else np.float64)
    order = np.argsort(ids, kind="stable")
    ids, x = ids[order], x[order]
    if (ids[1:] == ids[:-1]).any():
        return None
    if width == 4 and np.abs(x).max(initial=0) > 1e15:  # squares could overflow
        x = x.astype(np.float64)
    return Lists(rows.sparkSession, ids, x, metric, long)


def knn_refine(df: DataFrame, id_col: str, vec_col: str, k: int, rounds: int = 8, sample: int | None = None, delta: float = 0.01, seed: int = 1, metric: str = "l2", wide: int = 1, start: DataFrame | None = None, whole: bool = False) -> DataFrame:
    """Approximate: random lists improved by neighbours of neighbours until few entries change.

    With ``wide`` the lists are that many times longer while they are improved; ``whole`` returns them so. ``start`` are whole lists of
    another run: they are improved further, twice as long. Vectors and lists are sent to all tasks only when their counted sizes allow;
    otherwise rounds are joins.
    """
    rows = stage(_prepared(df, id_col, vec_col), "vectors")
    long = max(wide * k, 2 * (start.agg(F.max("rank")).first()[0] or 0) if start is not None else 0)
    sample = sample or long
    held = _lists(rows, long, sample, metric)
    lists = _refined(rows, long, rounds, sample, delta, seed, metric, start) if held is None else _refined_block(held, rounds, sample, delta, seed, start)
    return lists if whole else cut_ranks(lists, k)


def _refined_block(held: Lists, rounds: int, sample: int, delta: float, seed: int, start: DataFrame | None) -> DataFrame:
    # Random ones are as many as neighbours of neighbours at first; lists that go on meet few.
    strangers = 1 + held.long * held.long // 3
    if start is None:
        held.improve(sample, strangers, seed)
    else:
        held.begin(start, held.long // 2)
        strangers = held.long
    for turn in range(rounds):
        if held.improve(sample, strangers if start is not None and turn == 0 else 0, seed) <= delta * held.long * held.n:
            break
    lists = stage(held.table(), "lists")
    held.block.destroy()
    return lists


def _refined(rows: DataFrame, k: int, rounds: int, sample: int, delta: float, seed: int, metric: str, start: DataFrame | None) -> DataFrame:
    dim, n = _dimension(rows), rows.count()
    groups = max(1, n // (k + 1))
    # Several random groupings, so that no group's members list only each other.
    coded = rows.withColumn("turn", F.explode(F.array(*(F.lit(seed + t) for t in range(3)))))
    coded = coded.withColumn("leaf", F.pmod(F.xxhash64("u", "turn"), F.lit(groups)))
    lists = _leaf_lists(coded, ["turn", "leaf"], k, dim, metric)
    if start is not None:
        lists = _merged(lists.select("u", "v", "dist").union(start.select("u", "v", "dist")).dropDuplicates(["u", "v"]), k)
    lists = stage(lists, "lists")
    for _ in range(rounds):
        better = stage(_propagate(lists, rows, k, dim, metric, sample), "lists")
        changed = better.join(lists.select("u", "v"), ["u", "v"], "left_anti").count()
        lists = better
        if changed <= delta * k * n:
            break
    return lists


def _planes(count: int, dim: int, seed: int) -> np.ndarray:
    return np.random.default_rng(seed).normal(size=(dim, count))


def knn_split(df: DataFrame, id_col: str, vec_col: str, k: int, leaf: int = 64, trees: int = 6, seed: int = 1, metric: str = "l2") -> DataFrame:
    """Approximate: random hyperplanes split the data into leaves, exact lists inside, then one propagation."""
    rows = stage(_prepared(df, id_col, vec_col), "vectors")
    dim, n = _dimension(rows), rows.count()
    depth = max(1, int(np.ceil(np.log2(max(2, n / leaf)))))
    planes = _planes(trees * depth, dim, seed)
    middle = np.zeros(dim) if n == 0 else np.mean(_matrix(rows.orderBy(F.xxhash64("u")).limit(1000).toArrow()["x"], dim), axis=0)

    def code(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            bits = ((_matrix(batch.column(1), dim) - middle) @ planes > 0).astype(np.int64)
            for t in range(trees):
                codes = bits[:, t * depth : (t + 1) * depth] @ (1 << np.arange(depth))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(codes), t, np.int32)), pa.array(codes), batch.column(0), batch.column(1)], names=["tree", "code", "u", "x"])

    coded = rows.mapInArrow(code, "tree int, code bigint, u bigint, x array<double>")
    lists = stage(_leaf_lists(coded, ["tree", "code"], k, dim, metric), "lists")
    return _propagate(lists, rows, k, dim, metric, k)


def knn_lsh(df: DataFrame, id_col: str, vec_col: str, k: int, bands: int = 12, rows_per_band: int = 2, width: float | None = None, seed: int = 1, metric: str = "l2") -> DataFrame:
    """Approximate: random projections cut into steps of ``width`` (of the k-th neighbour's distance, if None); exact lists among those that share a band."""
    rows = stage(_prepared(df, id_col, vec_col), "vectors")
    dim = _dimension(rows)
    if width is None:
        # The typical distance of the k-th neighbour, from a bounded sample.
        some = rows.orderBy(F.xxhash64("u"), "u").limit(PROBES)
        width = knn_join(some, rows, "u", "x", k, metric, exclude_self=True).groupBy("u").agg(F.max("dist").alias("d")).agg(F.median("d")).first()[0] or 1.0
    planes = _planes(bands * rows_per_band, dim, seed)
    shift = np.random.default_rng(seed + 1).uniform(0, width, bands * rows_per_band)

    def code(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            steps = np.floor((_matrix(batch.column(1), dim) @ planes + shift) / width).astype(np.int64)
            for b in range(bands):
                own = steps[:, b * rows_per_band : (b + 1) * rows_per_band]
                lists = pa.ListArray.from_arrays(pa.array(np.arange(0, own.size + 1, rows_per_band, dtype=np.int32)), pa.array(own.ravel()))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(own), b, np.int32)), lists, batch.column(0), batch.column(1)], names=["band", "step", "u", "x"])

    coded = rows.mapInArrow(code, "band int, step array<bigint>, u bigint, x array<double>")
    return _leaf_lists(coded, ["band", "step"], k, dim, metric)


def positions(values: DataFrame, buckets: int = 64) -> DataFrame:
    """x and its place among the distinct values, without one task sorting all: buckets by quantiles, then offsets."""
    found = values.agg(F.expr(f"percentile_approx(x, array({', '.join(str(i / buckets) for i in range(1, buckets))}))").alias("q")).first()["q"]
    edges = sorted(set(found or []))
    bucket = F.size(F.filter(F.array(*map(F.lit, edges)), lambda e: e <= F.col("x"))) if edges else F.lit(0)
    dealt = values.withColumn("bucket", bucket)
    before = Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = dealt.groupBy("bucket").count().select("bucket", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("before"))
    nth = F.row_number().over(Window.partitionBy("bucket").orderBy("x"))
    return dealt.withColumn("nth", nth).join(F.broadcast(offsets), "bucket").select("x", (F.col("before") + F.col("nth")).alias("at"))


def knn_1d(df: DataFrame, id_col: str, x_col: str, k: int) -> DataFrame:
    """Exact on one number: a list for each distinct value, whose ids have it less themselves.

    Only the k distinct values on either side can matter, of them those with at most k ids nearer, and k + 1 ids of each.
    """
    rows = df.select(F.col(id_col).cast("bigint").alias("u"), F.col(x_col).cast("double").alias("x")).where("x is not null")
    few = rows.withColumn("n", F.row_number().over(Window.partitionBy("x").orderBy("u"))).where(F.col("n") <= k + 1).groupBy("x").agg(F.collect_list("u").alias("ids"))
    values = rows.select("x").distinct()
    small = 32 * (k + 1) * values.count() <= MAX_BLOCK_BYTES
    placed = few.join(positions(values), "x")
    block = F.floor(F.col("at") / (k + 1)).cast("bigint")
    own = placed.select(F.col("x"), "at", block.alias("block"))
    other = placed.select(F.col("x").alias("y"), F.col("at").alias("y_at"), "ids", F.explode(F.array(block - 1, block, block + 1)).alias("block"))
    near = own.join(other, "block").where(F.abs(F.col("at") - F.col("y_at")) <= k).select("x", F.abs(F.col("x") - F.col("y")).alias("dist"), "ids")
    # All values at one distance count together, as their ids compete.
    seen = F.sum(F.size("ids")).over(Window.partitionBy("x").orderBy("dist").rangeBetween(Window.unboundedPreceding, Window.currentRow))
    same = F.sum(F.size("ids")).over(Window.partitionBy("x", "dist"))
    enough = near.withColumn("nearer", seen - same).where(F.col("nearer") <= k)
    each = F.sort_array(F.flatten(F.collect_list(F.transform("ids", lambda v: F.struct("dist", v.alias("v"))))))
    lists = enough.groupBy("x").agg(F.slice(each, 1, k + 1).alias("list"))
    dealt = rows.repartition(4 * df.sparkSession.sparkContext.defaultParallelism, "u")  # few values may stand in many rows
    mine = dealt.join(F.broadcast(lists) if small else lists.hint("merge"), "x").select("u", F.posexplode(F.slice(F.filter("list", lambda e: e["v"] != F.col("u")), 1, k)).alias("at", "e"))
    return mine.select("u", (F.col("at") + 1).cast("int").alias("rank"), F.col("e.v").alias("v"), F.col("e.dist").alias("dist"))


def range_join(left: DataFrame, right: DataFrame, id_col: str, x_col: str, d: float, right_id: str | None = None, right_x: str | None = None) -> DataFrame:
    """Pairs (u, v, dist) with |x - y| <= d: buckets of width d, neighbours in three of them."""
    mine = left.select(F.col(id_col).cast("bigint").alias("u"), F.col(x_col).cast("double").alias("x"))
    theirs = right.select(F.col(right_id or id_col).cast("bigint").alias("v"), F.col(right_x or x_col).cast("double").alias("y"))
    step = d if d > 0 else 1.0
    mine = mine.withColumn("b", F.floor(F.col("x") / step))
    b = F.floor(F.col("y") / step)
    theirs = theirs.select("v", "y", F.explode(F.array(b - 1, b, b + 1)).alias("b"))
    return mine.join(theirs, "b").where(F.abs(F.col("x") - F.col("y")) <= d).select("u", "v", F.abs(F.col("x") - F.col("y")).alias("dist"))


def distance_lists(df: DataFrame, id_col: str, vec_col: str, d_max: float, metric: str = "l2") -> DataFrame:
    """(u, v, dist) of all pairs of vectors within d_max, by pairs of blocks of bounded size."""
    rows = _prepared(df, id_col, vec_col)
    dim, n = _dimension(rows), rows.count()
    function, squared = METRICS[metric]
    blocks = 1 + n * max(1, dim) * 8 // MAX_BLOCK_BYTES

    def kernel(group: pa.Table) -> pa.Table:
        side, ids, x = group["side"].to_numpy(), group["u"].to_numpy(), _matrix(group["x"], dim)
        a, b = side == 0, side == 1
        us, vs, ds = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0)]
        step = max(1, 2_000_000 // max(1, b.sum()))
        for s in range(0, int(a.sum()), step):
            d = function(x[a][s : s + step], x[b])
            d = np.sqrt(d) if squared else d
            i, j = np.nonzero((d <= d_max) & (ids[a][s : s + step, None] != ids[b][None, :]))
            us.append(ids[a][s + i]), vs.append(ids[b][j]), ds.append(d[i, j])
        return pa.table({"u": np.concatenate(us), "v": np.concatenate(vs), "dist": np.concatenate(ds)})

    block = F.pmod(F.xxhash64("u"), F.lit(blocks))
    every = F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(blocks - 1).cast("bigint")))
    asks = rows.select(block.alias("i"), every.alias("j"), F.lit(0).alias("side"), "u", "x")
    asked = rows.select(every.alias("i"), block.alias("j"), F.lit(1).alias("side"), "u", "x")
    return asks.union(asked).groupBy("i", "j").applyInArrow(kernel, "u bigint, v bigint, dist double")


def neighbors_from_table(ranking: DataFrame, k: int | None = None) -> DataFrame:
    """A given ranking (u, rank, v): ranks must run 1, 2, ... in each list, without self or repeats."""
    rows = ranking.select(F.col("u").cast("bigint"), F.col("rank").cast("int"), F.col("v").cast("bigint"))
    bad = rows.groupBy("u").agg(F.count("*").alias("n"), F.max("rank").alias("high"), F.count_distinct("rank").alias("ranks"), F.count_distinct("v").alias("vs"), F.min("rank").alias("low"), F.count_if(F.col("u") == F.col("v")).alias("selves"))
    if not bad.where("n <> high or n <> ranks or n <> vs or low <> 1 or selves > 0").isEmpty():
        raise ValueError("ranks must run from 1 in each list, without self or repeats")
    if k is not None:
        rows = rows.where(F.col("rank") <= k)
    return rows.withColumn("dist", F.lit(None).cast("double"))


def cut_ranks(knn: DataFrame, k: int) -> DataFrame:
    return knn.where(F.col("rank") <= k)


def cut_off(knn: DataFrame, distance: float) -> DataFrame:
    """Lists cut at a distance: fewer than k neighbours for some."""
    return knn.where(F.col("dist") <= distance)


def knn_recall(approximate: DataFrame, exact: DataFrame) -> DataFrame:
    """recall and distance_ratio (mean of approximate over mean of exact distances)."""
    hit = exact.join(approximate.select("u", "v").withColumn("hit", F.lit(1)), ["u", "v"], "left")
    ratio = approximate.agg(F.avg("dist").alias("a")).crossJoin(exact.agg(F.avg("dist").alias("e")))
    return hit.agg(F.avg(F.coalesce("hit", F.lit(0))).alias("recall")).crossJoin(ratio.select((F.col("a") / F.col("e")).alias("distance_ratio")))


def minmax_scale(df: DataFrame, columns: list[str]) -> DataFrame:
    """Each column scaled to [0, 1]; a constant column becomes 0."""
    ends = df.agg(*(F.min(c).alias(f"low_{c}") for c in columns), *(F.max(c).alias(f"high_{c}") for c in columns))
    scaled = {c: F.when(F.col(f"high_{c}") > F.col(f"low_{c}"), (F.col(c) - F.col(f"low_{c}")) / (F.col(f"high_{c}") - F.col(f"low_{c}"))).otherwise(0.0) for c in columns}
    joined = df.crossJoin(F.broadcast(ends))
    return joined.select(*((scaled[c].alias(c) if c in scaled else F.col(c)) for c in df.columns))


#: The letters of the document profile.
LETTERS = "abcdefghijklmnopqrstuvwxyzéèçàùüöäßñóíáú"


def letter_profile(documents: DataFrame) -> DataFrame:
    """doc_id and how often each letter occurs in either case, per 10,000 characters, as whole numbers. The bytes of a text are counted once."""
    forms = [{c, c.upper()} if len(c.upper()) == 1 else {c} for c in LETTERS]
    plain = np.zeros((256, len(LETTERS)))
    pairs = np.zeros((256, len(LETTERS)))  # second bytes after C3
    for j, some in enumerate(forms):
        for code in (f.encode() for f in some):
            if len(code) == 1:
                plain[code[0], j] = 1
            else:
                assert len(code) == 2 and code[0] == 0xC3, "letters up to U+00FF"
                pairs[code[1], j] = 1

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(1).cast(pa.large_binary())
            ones, twos, lengths = np.zeros((len(texts), 256)), np.zeros((len(texts), 256)), np.zeros(len(texts))
            for i, text in enumerate(texts):
                b = np.frombuffer(text.as_buffer(), np.uint8)
                ones[i] = np.bincount(b, minlength=256)
                lengths[i] = len(b) - ones[i, 0x80:0xC0].sum()
                if ones[i, 0xC3]:
                    after = np.flatnonzero(b[:-1] == 0xC3) + 1
                    twos[i] = np.bincount(b[after], minlength=256)
            counts = ones @ plain + twos @ pairs
            profile = np.floor(counts * 10_000 / np.maximum(lengths, 1)[:, None])
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, profile.size + 1, len(LETTERS), dtype=np.int32)), pa.array(profile.ravel()))
            yield pa.RecordBatch.from_arrays([batch.column(0), lists], names=["doc_id", "profile"])

    texts = documents.where("text is not null").select("doc_id", F.col("text").cast("binary"))
    return texts.mapInArrow(kernel, f"doc_id {documents.schema['doc_id'].dataType.simpleString()}, profile array<double>")
