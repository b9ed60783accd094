"""Operator 1, near-duplicates: fast similarity sketching, banding, exact verification.

A document is the set of its distinct five-word shingles (64-bit hashes). The
sketch has ``SKETCH`` coordinates. Round i hashes every shingle to a bin and a
value; a bin keeps its smallest (round, value). The first ``SKETCH`` rounds choose
bins by hash, the next ``SKETCH`` rounds fill bin i, so every coordinate fills; a
long document is done after one round.

Candidates share a band of ``ROWS`` coordinates. All links are confirmed on the
whole sets. A bucket isn't expanded into pairs. First each member is compared with
the hub of its bucket, and links are contracted to components. The hub is the member
that shares buckets with the most others, so that in a large group of near copies it
is what they have in common, and all but a few link with it. What then remains are
pairs of different components in one bucket. Those are found by rare shingles:
similar sets must share one near the front when each is sorted from its rarest
shingle on, and the places there bound the intersection. So no link between
different components is left out, and members of a large group of near copies meet
only those that may still join them.

Equal sets are one node from the start, known by a 64-bit hash of the set, so rows
that repeat an id with another text are documents of their own. Null, empty and
blank texts have no shingles and link with nothing. A null id is never linked. Rows
that repeat id and text get equal rows. An empty table gives an empty result; other
columns are not read. ``keep_one`` leaves one row of each group, also of repeated
rows, and every row without shingles or id.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nearpattern.llm import text as T
from nearpattern.llm.common import MAX_BROADCAST_IDS, narrow, semi_join, small_batches, stage, temporary
from nearpattern.llm.components import components

SHINGLE, ROWS, BANDS = 5, 5, 40
SKETCH = ROWS * BANDS

def shingle_sets(raw: np.ndarray, off: np.ndarray, k: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of each text, one after the other, and their offsets."""
    words, woff = T.words_of(raw, off)
    windows = T.window_hashes(words, k)
    at, before = T.window_starts(woff, k)
    windows = windows[at]
    counts = np.diff(woff)
    sets: list[np.ndarray] = []
    for d, n in enumerate(counts):
        if n >= k:
            sets.append(np.unique(windows[before[d] : before[d + 1]]))
        elif n:
            whole = words[woff[d] : woff[d + 1]]
            sets.append(T.window_hashes(np.concatenate((whole, np.array([n], T.U64))), int(n) + 1))
        else:
            sets.append(np.zeros(0, T.U64))
    soff = np.concatenate(([0], np.cumsum([len(s) for s in sets]))).astype(np.int64)
    return (np.concatenate(sets) if sets else np.zeros(0, T.U64)), soff


def sketches(members: np.ndarray, soff: np.ndarray, size: int = SKETCH) -> np.ndarray:
    """The sketch of each set as a row of ``size`` numbers; rows of empty sets are undefined."""
    docs = len(soff) - 1
    owner = np.repeat(np.arange(docs), np.diff(soff))
    free = T.U64(0xFFFFFFFFFFFFFFFF)
    table = np.full(docs * size, free, T.U64)
    for i in range(2 * size):
        if not len(owner):
            break
        drawn = T.mix(members + T.U64((0x632BE59BD9B4E019 * (i + 1)) & 0xFFFFFFFFFFFFFFFF))
        bins = (drawn >> T.U64(32)) % T.U64(size) if i < size else np.full(len(drawn), i - size, T.U64)
        value = (T.U64(i) << T.U64(48)) | (T.mix(drawn) >> T.U64(16))
        np.minimum.at(table, owner * size + bins.astype(np.int64), value)
        if i % 4 == 0 or i >= size:
            open_ = (table.reshape(docs, size) == free).any(axis=1)
            more = open_[owner]
            owner, members = owner[more], members[more]
    return table.reshape(docs, size)


def band_keys(table: np.ndarray, rows: int = ROWS) -> np.ndarray:
    """One 64-bit key per band of a sketch."""
    docs, size = table.shape
    parts = table.reshape(docs, size // rows, rows)
    keys = np.tile(np.arange(size // rows, dtype=T.U64) + T.U64(1), (docs, 1))
    for j in range(rows):
        keys = T.mix(keys) + parts[:, :, j] * T.U64(2 * j + 3)
    return T.mix(keys)


def set_ids(members: np.ndarray, soff: np.ndarray) -> np.ndarray:
    """A hash of each whole set."""
    out = np.diff(soff).astype(T.U64)
    for salt in (0x51ED270B, 0xA24BAED4):
        sums = np.zeros(len(members) + 1, T.U64)
        np.cumsum(T.mix(members ^ T.U64(salt)), out=sums[1:])
        out = T.mix(out) + sums[soff[1:]] - sums[soff[:-1]]
    return T.mix(out).astype(np.int64)


def _sketch_kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        raw, off = T.flatten(batch.column(1))
        for i, j in T.slices(off, 1 << 20):
            members, soff = shingle_sets(raw[off[i] : off[j]], off[i : j + 1] - off[i])
            keys = band_keys(sketches(members, soff)).astype(np.int64)
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, keys.size + 1, BANDS, dtype=np.int32)), pa.array(keys.ravel()))
            yield pa.RecordBatch.from_arrays([batch.column(0)[i:j], batch.column(2)[i:j], pa.array(np.diff(soff)), pa.array(set_ids(members, soff)), lists], names=["doc_id", "seal", "n_shingles", "node", "bands"])


def _set_kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        raw, off = T.flatten(batch.column(0))
        for i, j in T.slices(off, 1 << 20):
            members, soff = shingle_sets(raw[off[i] : off[j]], off[i : j + 1] - off[i])
            lists = pa.ListArray.from_arrays(pa.array(soff.astype(np.int32)), pa.array(members.astype(np.int64)))
            yield pa.RecordBatch.from_arrays([pa.array(set_ids(members, soff)), lists], names=["node", "members"])


def _similar(sizes: tuple[str, str], percent: int) -> Column:
    """Sizes that can reach the similarity at all."""
    a, b = map(F.col, sizes)
    return 100 * F.least(a, b) >= percent * F.greatest(a, b)


def _verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) whose whole sets are similar enough."""
    one = sets.select(F.col("node").alias("a"), F.col("members").alias("set_a"))
    two = sets.select(F.col("node").alias("b"), F.col("members").alias("set_b"))
    both = F.size(F.array_intersect("set_a", "set_b"))
    sized = pairs.join(one, "a").join(two, "b").select("a", "b", both.alias("both"), (F.size("set_a") + F.size("set_b")).alias("total"))
    return sized.where(100 * F.col("both") >= percent * (F.col("total") - F.col("both"))).select("a", "b")


def _merge(labels: DataFrame | None, links: DataFrame) -> DataFrame:
    """Labels (node, label) after more links between labels."""
    new = components(links)
    if labels is None:
        return new
    moved = new.select(F.col("node").alias("label"), F.col("label").alias("root"))
    old = labels.join(moved, "label", "left").select("node", F.coalesce("root", "label").alias("label"))
    return stage(old.union(new.join(labels.select("node"), "node", "left_anti")), "labels", small=True)


def _hub_links(met: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Links of nodes with the hub of their bucket; met: (node, n, hub, hub_n), a row or more for each pair."""
    pairs = met.where((F.col("node") != F.col("hub")) & _similar(("n", "hub_n"), percent))
    return stage(_verified(pairs.select(F.least("node", "hub").alias("a"), F.greatest("node", "hub").alias("b")).distinct(), sets, percent), "links", small=True)


def _prefix_links(live: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """All links between nodes (node, label) of different labels, found through shared rare shingles."""
    own = sets.select("node", "members").join(live, "node")
    shingles = own.select("node", "label", F.size("members").alias("n"), F.explode("members").alias("shingle"))
    often = shingles.groupBy("shingle").agg(F.count("*").alias("often")).where("often > 1")
    ordered = Window.partitionBy("node").orderBy("often", "shingle")
    placed = shingles.join(often, "shingle", "left").withColumn("often", F.coalesce("often", F.lit(1))).withColumn("at", F.row_number().over(ordered) - 1)
    front = placed.where((100 * (F.col("n") - F.col("at")) >= percent * F.col("n")) & (F.col("often") > 1))
    prefix = stage(front.select("node", "label", "n", "shingle", "at"), "prefixes")
    by_label = prefix.groupBy("shingle", "label").agg(F.count("*").alias("k"))
    mixed = by_label.groupBy("shingle").agg(F.max_by("label", "k").alias("main"), F.count("*").alias("labels")).where("labels > 1").select("shingle", "main")
    rows = stage(prefix.join(mixed, "shingle"), "mixed", small=True)
    # Only rows outside a shingle's main label start a pair, so a large component isn't paired with itself.
    few = rows.where("label <> main").select("shingle", *(F.col(c).alias(f"x_{c}") for c in ("node", "label", "n", "at")))
    least = F.least(F.col("n") - F.col("at"), F.col("x_n") - F.col("x_at"))
    can = (F.col("label") != F.col("x_label")) & ((F.col("label") == F.col("main")) | (F.col("node") < F.col("x_node"))) & ((100 + percent) * least >= percent * (F.col("n") + F.col("x_n")))
    pairs = few.join(rows, "shingle").where(can).select(F.least("node", "x_node").alias("a"), F.greatest("node", "x_node").alias("b")).distinct()
    return _verified(pairs, sets, percent)


def _link_labels(members: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Component labels (node, label) of the nodes in buckets; members: (key, node, n, hub, hub_n)."""
    labels = _merge(None, _hub_links(members.select("node", "n", "hub", "hub_n"), sets, percent))
    known = members.select("key", "node").join(labels, "node", "left").withColumn("label", F.coalesce("label", "node"))
    apart = known.groupBy("key").agg(F.min("label").alias("least"), F.max("label").alias("most")).where("least <> most").select("key")
    live = stage(known.join(apart, "key").select("node", "label").distinct(), "live", small=True)
    if live.isEmpty():
        return labels
    return _merge(labels, _labelled(_prefix_links(live, sets, percent), labels))


def _labelled(links: DataFrame, labels: DataFrame) -> DataFrame:
    """Links between the labels of the linked nodes."""
    out = links
    for end in ("a", "b"):
        out = out.join(labels.select(F.col("node").alias(end), F.col("label").alias(f"of_{end}")), end, "left").withColumn(f"of_{end}", F.coalesce(f"of_{end}", end))
    return stage(out.select(F.col("of_a").alias("a"), F.col("of_b").alias("b")).distinct(), "links", small=True)


def _grouped(docs: DataFrame, percent: int, id_col: str, text_col: str) -> DataFrame:
    """doc_id, seal (hash of the text), n_shingles of each row, and first: the least doc_id and seal of its group if it has company."""
    small_batches(docs.sparkSession)
    texts = narrow(docs, id_col, text_col).toDF("doc_id", "text")
    kind = texts.schema["doc_id"].dataType.simpleString()
    sealed = texts.select("doc_id", "text", F.xxhash64("text").alias("seal"))
    sketched = stage(sealed.mapInArrow(_sketch_kernel, f"doc_id {kind}, seal bigint, n_shingles bigint, node bigint, bands array<bigint>"), "sketches")
    linked = sketched.where("n_shingles > 0 and doc_id is not null")
    nodes = stage(linked.groupBy("node").agg(F.min(F.struct("doc_id", "seal")).alias("first"), F.count("*").alias("rows"), F.first("n_shingles").alias("n"), F.first("bands").alias("bands")), "nodes")

    with temporary(docs.sparkSession) as scratch:
        spread = nodes.select(F.explode("bands").alias("key"), "node", "n")
        shared = spread.groupBy("key").agg(F.count("*").alias("count")).where("count > 1")
        met = stage(spread.join(shared, "key"), "buckets")
        company = met.groupBy("node").agg(F.sum("count").alias("company"))
        ranked = met.select("key", "node", "n").join(company, "node")
        hubs = ranked.groupBy("key").agg(F.max(F.struct("company", "node", "n")).alias("hub")).select("key", F.col("hub.node").alias("hub"), F.col("hub.n").alias("hub_n"))
        members = stage(met.select("key", "node", "n").join(hubs, "key"), "members")
        wanted = members.select("node").distinct().join(nodes, "node").select("first.doc_id").distinct()
        sets = stage(semi_join(texts, wanted, "doc_id").select("text").mapInArrow(_set_kernel, "node bigint, members array<bigint>"), "sets")
        if sets.count() > sets.agg(F.count_distinct("node")).first()[0]:  # rows that repeat
            sets = stage(sets.dropDuplicates(["node"]), "sets")
        labels = scratch.keep(_link_labels(members, sets, percent))
    company = nodes.select("node", "first", "rows").join(labels, "node", "left").where("rows > 1 or label is not null").select("node", F.coalesce("label", "node").alias("label"), "first")
    company = stage(company, "company", small=True)
    heads = company.groupBy("label").agg(F.min("first").alias("first"))
    placed = stage(company.select("node", "label").join(heads, "label").select("node", "first"), "groups", small=True)
    if placed.count() <= MAX_BROADCAST_IDS // 4:
        placed = F.broadcast(placed)
    alone = F.when((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull(), F.col("node"))
    return sketched.select("doc_id", "seal", "n_shingles", alone.alias("node")).join(placed, "node", "left").drop("node")


def near_duplicates(docs: DataFrame, percent: int = 85, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id (smallest linked doc_id) and kept (doc_id is the component's) of each document.

    Documents link when 100 * intersection >= percent * union of their shingle sets.
    """
    found = _grouped(docs, percent, id_col, text_col).select("doc_id", "n_shingles", F.coalesce("first.doc_id", "doc_id").alias("component_id"))
    return found.withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def keep_one(docs: DataFrame, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row of each group of near-duplicates (similarity 0.8 or more), with all its columns."""
    plain = [f"c{i}" for i in range(len(docs.columns))]
    ident, body = (plain[docs.columns.index(c)] for c in (id_col, text_col))
    rows = docs.toDF(*plain).withColumn("seal", F.xxhash64(body))
    grouped = stage(_grouped(docs, percent, id_col, text_col).where("first is not null").select(F.col("doc_id").alias(ident), "seal", F.expr("first = struct(doc_id, seal)").alias("stays")), "grouped")
    key = [ident, "seal"]
    gone = stage(grouped.where("not stays").select(*key).distinct(), "gone", small=True)
    again = stage(grouped.where("stays").groupBy(*key).count().where("count > 1").select(*key), "again", small=True)
    left = rows.join(gone, key, "left_anti")
    if not again.isEmpty():  # rows that repeat id and text
        left = left.join(again, key, "left_anti").select(*plain).union(left.join(again, key, "left_semi").dropDuplicates(key).select(*plain))
    return left.select(*plain).toDF(*docs.columns)
