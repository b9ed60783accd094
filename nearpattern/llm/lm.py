"""Operator 10, language-model scoring with a log-frequency Bloom filter.

Counts of words, pairs and triples of all training documents go into one Bloom
filter: an n-gram of count c sets the bits of levels 1 to 1 + floor(log2 c). A lookup
probes level after level until one is missing, and so returns the count within a
factor of two; no level above the highest real count is probed. The filter is built
by segments of the key space, as many as the text needs (``segment_bits``), each in
one task and with at least ``BITS_PER_ENTRY`` bits for each of its level entries. So
it grows with the corpus and is never more than about a quarter full.

Of up to ``MAX_BROADCAST_TEXT`` bytes of training text the filter is broadcast (it
can't hold more than 4 bytes for each byte of text). Beyond that every slice of
texts sends its different n-grams, with their counts in training documents, to the
segments once, in about 3 bytes each; a segment's task sums them, builds the filter's bits and returns the
levels that it probes for each slice. Both ways give the same scores.

Probabilities are smoothed towards the shorter context's, with a weight that grows
with the context's count c as its number of different successors does:
    P(w | h) = (c(h w) + m(h) P(w | shorter h)) / (c(h) + m(h)),  m(h) = W c(h)^0.75

The base score needs exact counts. Words of the highest counts, at most
``FREQUENT`` of them, are broadcast; other words' occurrences go to a join.

Null texts are empty: their one token is the end. A null id is a training document.
Repeated rows are counted and scored each. Very long texts are read whole. Other
columns are not read. An empty table gives an empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nearpattern.llm import text as T
from nearpattern.llm.common import small_batches, stage

BITS_PER_ENTRY, LEAST_BITS, PROBES = 10, 1 << 20, 3
MAX_BROADCAST_TEXT = 1 << 26
FREQUENT = 1 << 20

#: Text of a slice and, on average, of a segment: at least so many bytes, and so many times the root of all bytes.
LEAST_SHARE, ROOT_SHARE = 1 << 22, 8

#: Weight W of the shorter context, for pairs and for triples.
WEIGHTS = (2.0, 2.0)

#: Tokens that a task combines before it emits counts, and rows of a batch that it emits.
COMBINED = 1 << 20
EMITTED = 1 << 15

_END = T.mix(np.array([0xE0D], T.U64))
_CLEAR = T.U64(0xFFFFFFFFFFFFFFFE)
_PAIR, _TRIPLE = T.U64(0x9FB21C651E98DF25), T.U64(0xD1342543DE82EF95)


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(5)) == 1, F.lit(False))


def share_bytes(size: int) -> int:
    """Bytes of text for a slice and for a segment."""
    return max(LEAST_SHARE, int(ROOT_SHARE * size**0.5))


def segment_bits(size: int) -> int:
    """Binary logarithm of the number of segments for so many bytes of text."""
    return min(31, max(4, (size // share_bytes(size)).bit_length()))


@dataclass
class Grams:
    """Keys of the tokens (words with an end after each text), of the pairs and triples that end there; tokens before each text."""

    tokens: np.ndarray
    pairs: np.ndarray
    triples: np.ndarray
    toff: np.ndarray


def _grams(raw: np.ndarray, off: np.ndarray) -> Grams:
    words, woff = T.words_of(raw, off)
    tokens = np.insert(words, woff[1:], _END[0])
    toff = woff + np.arange(len(woff))

    def shifted(keys: np.ndarray, first: np.ndarray) -> np.ndarray:
        out = np.empty_like(keys)
        out[1:] = keys[:-1]
        out[toff[:-1]] = first[0]
        return out

    pairs = T.mix(shifted(tokens, _END) * _PAIR + tokens) | T.U64(1)
    contexts = shifted(pairs, T.mix(_END * _PAIR + _END) | T.U64(1))
    return Grams(tokens & _CLEAR, pairs, T.mix(contexts * _TRIPLE + tokens) | T.U64(1), toff)


def _word_kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: list[np.ndarray] = []

    def combined() -> Iterator[pa.RecordBatch]:
        key, n = np.unique(np.concatenate(held), return_counts=True)
        for a in range(0, len(key), EMITTED):
            yield pa.RecordBatch.from_arrays([pa.array(key[a : a + EMITTED].astype(np.int64)), pa.array(n[a : a + EMITTED])], names=["key", "n"])

    for batch in batches:
        raw, off = T.flatten(batch.column(0))
        for i, j in T.slices(off):
            words, _ = T.words_of(raw[off[i] : off[j]], off[i : j + 1] - off[i])
            held += [words & _CLEAR, np.full(j - i, _END[0] & _CLEAR)]
        if sum(map(len, held)) >= COMBINED:
            yield from combined()
            held = []
    if held:
        yield from combined()


def _short(keys: np.ndarray, bits: int) -> np.ndarray:
    """The leading bits that say the segment and 32 more."""
    return keys >> T.U64(32 - bits)


def _packed(values: np.ndarray, edges: np.ndarray) -> pa.Array:
    """Whole numbers between edges as one binary each: the bytes of a number, then the numbers in so many bytes, little-endian."""
    out = []
    raw = values.astype("<u4").view(np.uint8).reshape(-1, 4)
    most = np.maximum.reduceat(values, edges[:-1]) if len(edges) > 1 else np.zeros(0, np.int64)
    for a, b, top in zip(edges[:-1].tolist(), edges[1:].tolist(), most.tolist()):
        width = max(1, (int(top).bit_length() + 7) // 8)
        out.append(bytes([width]) + raw[a:b, :width].tobytes())
    return pa.array(out, pa.binary())


def _unpacked(data: bytes) -> np.ndarray:
    width = data[0]
    raw = np.zeros(((len(data) - 1) // width, 4), np.uint8)
    raw[:, :width] = np.frombuffer(data, np.uint8, offset=1).reshape(-1, width)
    return raw.view("<u4").ravel()


def _blobs(keys: np.ndarray, n: np.ndarray, number: int) -> pa.RecordBatch:
    """Sorted short keys and their counts, a row for each segment: the differences of the keys inside it, and the counts."""
    segment = (keys >> T.U64(32)).astype(np.int32)
    edges = np.concatenate(([0], 1 + np.flatnonzero(np.diff(segment)), [len(keys)])) if len(keys) else np.zeros(1, np.int64)
    inside = (keys & T.U64(0xFFFFFFFF)).astype(np.int64)
    steps = np.diff(inside, prepend=0)
    steps[edges[:-1]] = inside[edges[:-1]]
    return pa.RecordBatch.from_arrays([pa.array(segment[edges[:-1]]), pa.array(np.full(len(edges) - 1, number)), _packed(steps, edges), _packed(np.minimum(n.astype(np.int64), 0xFFFFFFFF), edges)], names=["segment", "slice", "keys", "n"])


_BLOBS = "segment int, slice bigint, keys binary, n binary"


def _inside(keys: np.ndarray, level: np.ndarray | int, probe: int, mask: np.ndarray | np.uint64) -> np.ndarray:
    """Bit of a key in its segment: a hash of key, level and probe."""
    turn = np.asarray(level).astype(T.U64) * np.array([0x9E3779B97F4A7C15], T.U64) + T.U64(probe * 0xC2B2AE3D27D4EB4F % (1 << 64))
    return T.mix(keys + turn) & mask


def _levels(keys: np.ndarray, at: np.ndarray, table: np.ndarray, start: np.ndarray, size: np.ndarray, top: np.ndarray) -> np.ndarray:
    """The level each key reaches. ``at`` is its segment's place in start (first byte), size (bits) and top (highest level)."""
    out = np.zeros(len(keys), np.int16)
    first, mask, most = (start.astype(T.U64) * T.U64(8))[at], (size.astype(T.U64) - T.U64(1))[at], top[at]
    live, level = np.arange(len(keys)), 1
    while len(live := live[most[live] >= level]):
        for probe in range(PROBES):
            bit = first[live] + _inside(keys[live], level, probe, mask[live])
            live = live[(table[(bit >> T.U64(3)).astype(np.int64)] >> (bit & T.U64(7)).astype(np.uint8)) & 1 == 1]
        out[live] = level
        level += 1
    return out


def _counts(levels: np.ndarray) -> np.ndarray:
    """Level j stands for counts from 2^(j-1) to 2^j - 1."""
    return np.where(levels > 1, 2.0 ** (levels.astype(float) - 1) * 1.36, levels)


def _top(n: np.ndarray) -> np.ndarray:
    """1 + floor(log2 n)"""
    return np.frexp(n.astype(float))[1].astype(np.int64)


def _segment(keys: np.ndarray, n: np.ndarray) -> np.ndarray:
    """The bytes of one segment, as many as its entries need."""
    levels = _top(n)
    size = max(LEAST_BITS, 1 << (BITS_PER_ENTRY * int(levels.sum()) - 1).bit_length())
    bits = np.zeros(size, bool)
    keys = np.repeat(keys, levels)
    level = 1 + np.arange(len(keys)) - np.repeat(np.cumsum(levels) - levels, levels)
    for probe in range(PROBES):
        bits[_inside(keys, level, probe, T.U64(size - 1))] = True
    return np.packbits(bits, bitorder="little")


def _summed(blobs: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[int]]:
    """Different keys of a segment's blobs, their counts, the place of each blob's keys among them, keys of each blob."""
    each = [np.cumsum(_unpacked(b), dtype=np.int64) for b in blobs["keys"].to_pylist()]
    keys, place = np.unique(np.concatenate(each), return_inverse=True)
    n = np.bincount(place, np.concatenate([_unpacked(b) for b in blobs["n"].to_pylist()]), len(keys)).astype(np.int64)
    return keys.astype(T.U64), n, place, [len(e) for e in each]


def _build(blobs: pa.Table) -> pa.Table:
    """The bits of one segment and the highest count in it."""
    keys, n, _, _ = _summed(blobs)
    return pa.table({"segment": blobs["segment"].slice(0, 1), "n": pa.array([int(n.max())]), "bits": pa.array([_segment(keys, n).tobytes()], pa.binary())})


def _build_and_probe(blobs: pa.Table) -> pa.Table:
    """Builds the bits of one segment and returns the levels, found by probing them, of the keys of each slice."""
    keys, n, place, sizes = _summed(blobs)
    seen = n > 0
    if seen.any():
        table = _segment(keys[seen], n[seen])
        level = _levels(keys, np.zeros(len(keys), np.int64), table, np.zeros(1), np.array([8 * len(table)]), _top(n.max(keepdims=True)))
    else:
        level = np.zeros(len(keys), np.int16)
    own = np.split(level.astype(np.int8)[place], np.cumsum(sizes)[:-1])
    return pa.table({"slice": blobs["slice"], "segment": blobs["segment"], "levels": pa.array([zlib.compress(x.tobytes(), 1) for x in own], pa.binary())})


@dataclass
class Model:
    """The filter (empty where it isn't broadcast), the exact counts of the most frequent words, and the corpus totals."""

    bits: int
    table: bytes
    start: np.ndarray
    size: np.ndarray
    top: np.ndarray
    keys: np.ndarray
    counts: np.ndarray
    total: int
    distinct: int

    def count(self, keys: np.ndarray) -> np.ndarray:
        """Counts by repeated membership probes."""
        return self.count_short(_short(keys, self.bits))

    def count_short(self, short: np.ndarray) -> np.ndarray:
        return _counts(_levels(short & T.U64(0xFFFFFFFF), (short >> T.U64(32)).astype(np.int64), np.frombuffer(self.table, np.uint8), self.start, self.size, self.top))

    def exact(self, keys: np.ndarray) -> np.ndarray:
        """Exact counts of frequent words, 0 of others."""
        if not len(self.keys):
            return np.zeros(len(keys), np.int64)
        at = np.minimum(np.searchsorted(self.keys, keys), len(self.keys) - 1)
        return np.where(self.keys[at] == keys, self.counts[at], 0)

    @property
    def norm(self) -> float:
        return float(self.total + 0.5 * (self.distinct + 1))

    def fill(self) -> float:
        return float(np.unpackbits(np.frombuffer(self.table, np.uint8)).mean())


def _words(docs: DataFrame, bits: int, text_col: str) -> tuple[DataFrame, Model]:
    """Exact word counts: rare words (key, n), and a model without a filter that knows the frequent ones."""
    partial = docs.select(F.col(f"`{text_col}`").alias("text")).mapInArrow(_word_kernel, "key bigint, n bigint")
    words = stage(partial.groupBy("key").agg(F.sum("n").alias("n")), "words")
    scale = words.groupBy(F.floor(F.log2("n") * 8).cast("int").alias("size")).agg(F.min("n").alias("least"), F.count("*").alias("words"), F.sum("n").alias("total"))
    sizes = sorted(scale.collect(), key=lambda r: -r["size"])  # at most 8 rows for each power of two
    least, taken = 1 << 62, 0
    for r in sizes:
        if taken + r["words"] > FREQUENT:
            break
        least, taken = r["least"], taken + r["words"]
    frequent = words.where(F.col("n") >= least).toArrow()
    keys = frequent["key"].to_numpy().astype(np.uint64)
    order = np.argsort(keys)
    none = np.zeros(1 << bits if bits < 16 else 0, np.int64)
    model = Model(bits, b"", none, none + 1, none, keys[order], frequent["n"].to_numpy()[order], sum(r["total"] for r in sizes), sum(r["words"] for r in sizes))
    return words.where(F.col("n") < least), model


def text_bytes(docs: DataFrame, text_col: str = "text") -> int:
    return docs.agg(F.coalesce(F.sum(F.octet_length(F.col(f"`{text_col}`"))), F.lit(0))).first()[0]


def train(docs: DataFrame, text_col: str = "text", bits: int | None = None) -> tuple[DataFrame, Model]:
    """Counts all given documents: rare words with exact counts, and the model with its whole filter."""
    bits = segment_bits(text_bytes(docs, text_col)) if bits is None else bits
    rare, model = _words(docs, bits, text_col)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, off = T.flatten(batch.column(0))
            for i, j in T.slices(off, LEAST_SHARE):
                g = _grams(raw[off[i] : off[j]], off[i : j + 1] - off[i])
                yield _blobs(*np.unique(_short(np.concatenate((g.tokens, g.pairs, g.triples)), bits), return_counts=True), 0)

    segments = stage(docs.select(F.col(f"`{text_col}`").alias("text")).mapInArrow(kernel, _BLOBS).groupBy("segment").applyInArrow(_build, "segment int, n bigint, bits binary"), "filter", small=True)
    length = np.zeros(1 << bits, np.int64)
    held: dict[int, bytes] = {}
    for r in segments.toLocalIterator():
        held[r["segment"]] = bytes(r["bits"])
        length[r["segment"]], model.top[r["segment"]] = len(r["bits"]), _top(np.array([r["n"]]))[0]
    model.start = np.cumsum(length) - length
    model.size, model.table = np.maximum(8 * length, 1), b"".join(held[k] for k in sorted(held))
    return rare, model


_DOC = pa.struct([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("n_tokens", pa.int64()), ("known", pa.int64()), ("base", pa.float64()), ("score", pa.float64())])
_PARTS = "row bigint, key bigint, times int, doc struct<doc_id:bigint,held_out:boolean,n_tokens:bigint,known:bigint,base:double,score:double>"


def _smoothed(count: np.ndarray, context: np.ndarray, shorter: np.ndarray, weight: float) -> np.ndarray:
    """Probabilities from the counts of n-gram and context, and the probabilities in the shorter context."""
    own = weight * context**0.75
    return np.where(context > 0, (np.minimum(count, context) + own * shorter) / np.maximum(context + own, 1e-300), shorter)


def _judged(m: Model, g: Grams, count: Callable[[np.ndarray], np.ndarray], first: int, docs: list[pa.Array]) -> Iterator[pa.RecordBatch]:
    """A row with the sums of each text (ids and held_out in ``docs``), then one for each of its words that the model has no exact count of.

    ``count`` returns the counts of sorted different short keys.
    """
    tokens, toff = g.tokens, g.toff
    docs_n = len(toff) - 1
    owner = np.repeat(np.arange(docs_n), np.diff(toff))
    keys, place = np.unique(_short(np.concatenate((tokens, g.pairs, g.triples)), m.bits), return_inverse=True)
    rough, pair, triple = np.split(count(keys)[place], 3)
    different, at, which = np.unique(tokens, return_index=True, return_inverse=True)
    exact = m.exact(different)
    log_base = np.log10((exact + 0.5) / m.norm)
    prior = (np.where(exact > 0, exact, rough[at]) + 0.5) / m.norm

    def before(counts: np.ndarray, start: float) -> np.ndarray:
        out = np.empty(len(counts))
        out[1:] = counts[:-1]
        out[toff[:-1]] = start
        return out

    ends = rough[toff[1] - 1] if docs_n else 0.0
    chance = _smoothed(triple, before(pair, 0.0), _smoothed(pair, before(rough, ends), prior[which], WEIGHTS[0]), WEIGHTS[1])
    known = exact[which] > 0
    base = np.bincount(owner[known], log_base[which[known]], docs_n)
    total = np.bincount(owner, np.log10(chance), docs_n)
    n_known = np.bincount(owner[known], minlength=docs_n)
    doc = pa.StructArray.from_arrays([*docs, pa.array(np.diff(toff)), pa.array(n_known), pa.array(base), pa.array(total)], fields=list(_DOC))
    mine = first + np.arange(docs_n)
    yield pa.RecordBatch.from_arrays([pa.array(mine), pa.array((T.mix(mine.astype(T.U64)) | T.U64(1)).astype(np.int64)), pa.nulls(docs_n, pa.int32()), doc], names=["row", "key", "times", "doc"])
    others = np.flatnonzero(~known)
    if len(others):
        both, times = np.unique(owner[others] * len(different) + which[others], return_counts=True)
        yield pa.RecordBatch.from_arrays([pa.array(mine[both // len(different)]), pa.array(different[both % len(different)].astype(np.int64)), pa.array(times.astype(np.int32)), pa.nulls(len(both), _DOC)], names=["row", "key", "times", "doc"])


def _by_broadcast(rows: DataFrame, model: Model) -> DataFrame:
    sent = rows.sparkSession.sparkContext.broadcast(model)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        row = TaskContext.get().partitionId() << 40
        for batch in batches:
            raw, off = T.flatten(batch.column(2))
            for i, j in T.slices(off):
                yield from _judged(sent.value, _grams(raw[off[i] : off[j]], off[i : j + 1] - off[i]), sent.value.count_short, row, [batch.column(0)[i:j], batch.column(1)[i:j]])
                row += j - i

    return rows.mapInArrow(kernel, _PARTS)


def _whole(texts: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    return T.flatten(texts["text"].combine_chunks() if isinstance(texts["text"], pa.ChunkedArray) else texts["text"])


def _by_segments(rows: DataFrame, model: Model, size: int) -> DataFrame:
    """Slices of texts send their n-grams to the segments and get their levels back. The texts are dealt once, for both."""
    sent = rows.sparkSession.sparkContext.broadcast(model)
    bits, slices = model.bits, 1 + size // share_bytes(size)
    dealt = rows.withColumn("slice", F.pmod(F.xxhash64("doc_id", "text", F.spark_partition_id()), F.lit(slices)))

    def ask(texts: pa.Table) -> pa.Table:
        g = _grams(*_whole(texts))
        learnt = np.repeat(~np.array(texts["held_out"].to_pylist(), bool), np.diff(g.toff))
        keys, place = np.unique(_short(np.concatenate((g.tokens, g.pairs, g.triples)), bits), return_inverse=True)
        return pa.Table.from_batches([_blobs(keys, np.bincount(place, np.tile(learnt, 3), len(keys)), texts["slice"][0].as_py())])

    def judge(texts: pa.Table, found: pa.Table) -> pa.Table:
        order = np.argsort(found["segment"].to_numpy())
        levels = np.frombuffer(b"".join(map(zlib.decompress, found["levels"].take(pa.array(order)).to_pylist())), np.int8)

        def looked_up(keys: np.ndarray) -> np.ndarray:
            if len(levels) != len(keys):
                raise ValueError("a slice has other n-grams than were looked up")
            return _counts(levels)

        docs = [texts[c].combine_chunks() for c in ("doc_id", "held_out")]
        return pa.Table.from_batches(_judged(sent.value, _grams(*_whole(texts)), looked_up, texts["slice"][0].as_py() << 32, docs))

    levels = dealt.groupBy("slice").applyInArrow(ask, _BLOBS).groupBy("segment").applyInArrow(_build_and_probe, "slice bigint, segment int, levels binary")
    return dealt.groupBy("slice").cogroup(levels.groupBy("slice")).applyInArrow(judge, _PARTS)


def score(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score and score of each document.

    The model learns from the documents that ``held_out`` leaves.
    """
    small_batches(docs.sparkSession)
    rows = docs.select(F.col(f"`{id_col}`").cast("bigint").alias("doc_id"), held_out(F.col(f"`{id_col}`")).alias("held_out"), F.col(f"`{text_col}`").alias("text"))
    learnt = rows.where(~F.col("held_out"))
    size = text_bytes(rows)
    if size <= MAX_BROADCAST_TEXT:
        rare, model = train(learnt, bits=segment_bits(size))
        parts = _by_broadcast(rows, model)
    else:
        rare, model = _words(learnt, segment_bits(size), "text")
        parts = _by_segments(rows, model, size)
    scored = parts.join(rare, "key", "left")
    found = F.coalesce("n", F.lit(0))
    summed = scored.groupBy("row").agg(
        F.sum(F.col("times") * F.log10((found + 0.5) / F.lit(model.norm))).alias("rare_base"),
        F.sum(F.when(found > 0, F.col("times")).otherwise(0)).alias("rare_known"),
        F.first("doc", ignorenulls=True).alias("doc"),
    )
    return summed.select(
        "doc.doc_id",
        "doc.held_out",
        "doc.n_tokens",
        (F.col("doc.known") + F.coalesce("rare_known", F.lit(0))).alias("n_known"),
        F.lit(model.total).cast("bigint").alias("train_tokens"),
        (F.col("doc.base") + F.coalesce("rare_base", F.lit(0.0))).alias("base_score"),
        "doc.score",
    )
