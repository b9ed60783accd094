"""Operator 8, benchmark decontamination with training suffix arrays.

Training texts are cut into shards of about ``SHARD_WORDS`` words (whole texts).
A shard gets a suffix array over its words by prefix doubling, sorted to
``DEPTH`` words; every benchmark suffix is found in it by binary search, which
gives all places of its first 13 words and the neighbours that hold the longest
verbatim match. Matches never cross the border of a text.

The benchmark is read to the driver in blocks of at most ``BLOCK_WORDS`` words,
each broadcast by itself and searched one after the other; equal windows are searched
once. A benchmark of more than ``MAX_BENCHMARK_BYTES`` is refused before it is read,
as its blocks stay on the executors together.

Null or empty texts have no words: such documents are clean and such items occur
nowhere. Every different text of an id is searched, and the id counts once. Texts
without an id are searched too; all together they count as one item, which
``items_sha256`` leaves out. Repeated rows get equal rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearpattern.llm import text as T
from nearpattern.llm.common import narrow, small_batches

WINDOW = 13
DEPTH = 16
SHARD_WORDS = 1 << 19
BLOCK_WORDS = 1 << 20
MAX_BENCHMARK_BYTES = 1 << 30


@dataclass
class Block:
    """Benchmark items: word hashes, words before each item, and the items' ids as text."""

    words: np.ndarray
    woff: np.ndarray
    ids: list[str | None]

    def suffixes(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Start, words to match and item of every suffix that begins a window."""
        start, depth, item = [], [], []
        for k, (a, b) in enumerate(zip(self.woff[:-1], self.woff[1:])):
            n = int(b - a)
            if n:
                count = max(1, n - WINDOW + 1)
                start.append(np.arange(a, a + count))
                depth.append(np.full(count, min(n, WINDOW)))
                item.append(np.full(count, k))
        if not start:
            none = np.zeros(0, np.int64)
            return none, none, none
        return np.concatenate(start), np.concatenate(depth), np.concatenate(item)


    @cached_property
    def windows(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Start and words of every different window, and the items that hold it: the end of each window's run in the last array."""
        start, depth, item = self.suffixes()
        whole = T.window_hashes(self.words, WINDOW)
        key = np.zeros(len(start), T.U64)
        key[depth == WINDOW] = whole[start[depth == WINDOW]]
        for i in np.flatnonzero(depth < WINDOW).tolist():
            n = int(depth[i])
            key[i] = T.window_hashes(np.append(self.words[start[i] : start[i] + n], T.U64(n)), n + 1)[0]
        _, first, window = np.unique(key, return_index=True, return_inverse=True)
        held = np.unique(window * len(self.ids) + item) if len(window) else np.zeros(0, np.int64)
        ends = np.searchsorted(held, (np.arange(len(first)) + 1) * len(self.ids))
        return start[first], depth[first], ends, held % max(1, len(self.ids))


class Shard:
    """Suffix array over the words of whole texts."""

    def __init__(self, words: np.ndarray, woff: np.ndarray) -> None:
        n = len(words)
        self.words, self.woff = words, woff
        self.left = np.repeat(woff[1:], np.diff(woff)) - np.arange(n)  # words from here to the text's end
        order = np.argsort(words)
        rank = np.empty(n, np.int64)
        rank[order] = np.concatenate(([1], 1 + np.cumsum(np.diff(words[order]) != 0)))[:n]
        step = 1
        while step < DEPTH:
            ahead = np.zeros(n, np.int64)
            if n > step:
                inside = self.left[:-step] > step
                ahead[:-step][inside] = rank[step:][inside]
            key = rank * (n + 1) + ahead
            order = np.argsort(key)
            rank[order] = np.concatenate(([1], 1 + np.cumsum(np.diff(key[order]) != 0)))[:n]
            step *= 2
        self.order = order

    def _below(self, at: np.ndarray, block: Block, start: np.ndarray, depth: np.ndarray, or_equal: bool) -> np.ndarray:
        """Is the suffix at each place below the first ``depth`` words of its query (or equal to them)?"""
        below = np.full(len(at), or_equal)
        live = np.arange(len(at))
        for d in range(WINDOW):
            live = live[depth[live] > d]
            if not len(live):
                break
            ended = self.left[at[live]] <= d
            below[live[ended]] = True
            live = live[~ended]
            mine, theirs = self.words[at[live] + d], block.words[start[live] + d]
            differ = mine != theirs
            below[live[differ]] = mine[differ] < theirs[differ]
            live = live[~differ]
        return below

    def ranges(self, block: Block, start: np.ndarray, depth: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """First place, and the one after the last, in the suffix array of each query's words."""
        found = []
        for or_equal in (False, True):
            low, high = np.zeros(len(start), np.int64), np.full(len(start), len(self.order))
            while True:
                live = np.flatnonzero(low < high)
                if not len(live):
                    break
                middle = (low[live] + high[live]) // 2
                below = self._below(self.order[middle], block, start[live], depth[live], or_equal)
                low[live[below]] = middle[below] + 1
                high[live[~below]] = middle[~below]
            found.append(low)
        return found[0], found[1]

    def common(self, at: np.ndarray, block: Block, start: np.ndarray, most: np.ndarray) -> np.ndarray:
        """Words that the suffix at each place shares with its query, up to ``most``."""
        length = np.zeros(len(at), np.int64)
        live = np.arange(len(at))
        while len(live):
            n = length[live]
            live = live[(n < most[live]) & (n < self.left[at[live]])]
            n = length[live]
            live = live[self.words[at[live] + n] == block.words[start[live] + n]]
            length[live] += 1
        return length


def _present(words: np.ndarray, block: Block, start: np.ndarray) -> np.ndarray:
    """Queries whose first word occurs in the shard at all."""
    return np.flatnonzero(np.isin(block.words[start], words))


def _places(shard: Shard, block: Block, start: np.ndarray, depth: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Every occurrence of the given windows: its place, and which window it is."""
    some = _present(shard.words, block, start)
    low, high = shard.ranges(block, start[some], depth[some])
    count = high - low
    hit = np.repeat(np.arange(len(some)), count)
    nth = np.arange(len(hit)) - np.repeat(np.cumsum(count) - count, count)
    return shard.order[low[hit] + nth], some[hit]


def _shards(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[list[pa.Array], Shard]]:
    """Whole texts (last column) gathered into shards, with the rest of their columns."""
    columns: list[list[pa.Array]] = []
    words: list[np.ndarray] = []
    counts: list[np.ndarray] = []

    def build() -> tuple[list[pa.Array], Shard]:
        out = [pa.concat_arrays(c) for c in zip(*columns)], Shard(np.concatenate(words), np.concatenate(([0], np.cumsum(np.concatenate(counts)))).astype(np.int64))
        columns.clear(), words.clear(), counts.clear()
        return out

    for batch in batches:
        *rest, texts = batch.columns
        raw, off = T.flatten(texts)
        for i, j in T.slices(off, 1 << 20):
            h, woff = T.words_of(raw[off[i] : off[j]], off[i : j + 1] - off[i], T.ALNUM)
            columns.append([c[i:j] for c in rest])
            words.append(h)
            counts.append(np.diff(woff))
            if sum(map(len, words)) >= SHARD_WORDS:
                yield build()
    if columns:
        yield build()


def _judge(shard: Shard, blocks: list[Block]) -> tuple[np.ndarray, list[set[str | None]]]:
    """Hit words, and the ids of the items found, of each text."""
    n, docs = len(shard.words), len(shard.woff) - 1
    edges = np.zeros(n + 1, np.int64)
    items: list[set[str | None]] = [set() for _ in range(docs)]
    for block in blocks:
        start, depth, ends, held = block.windows
        at, window = _places(shard, block, start, depth)
        np.add.at(edges, at, 1)
        np.add.at(edges, at + depth[window], -1)
        doc = np.searchsorted(shard.woff, at, "right") - 1
        for pair in np.unique(doc * len(start) + window).tolist() if len(at) else ():
            own = pair % len(start)
            items[pair // len(start)].update(block.ids[i] for i in held[ends[own - 1] if own else 0 : ends[own]])
    covered = np.concatenate(([0], np.cumsum(np.cumsum(edges[:-1]) > 0)))
    return covered[shard.woff[1:]] - covered[shard.woff[:-1]], items


def read_blocks(bench: DataFrame, id_col: str = "item_id", text_col: str = "text") -> list[Block]:
    """The benchmark in blocks of bounded size. One aggregate sizes the blocks before anything is collected."""
    rows = narrow(bench, id_col, text_col).toDF("item_id", "text").where("text is not null").distinct()
    size = rows.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0)).alias("n")).first()["n"]
    if size > MAX_BENCHMARK_BYTES:
        raise ValueError(f"a benchmark of {size} bytes: search it in tables of at most {MAX_BENCHMARK_BYTES}")
    parts = 1 + size // (2 * BLOCK_WORDS)
    out = []
    for part in range(parts):
        some = rows.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(parts)) == part).select(F.col("item_id").cast("string").alias("item_id"), "text").toArrow().combine_chunks()
        texts = some["text"].combine_chunks() if some.num_rows else pa.array([], pa.string())
        texts = texts.chunk(0) if isinstance(texts, pa.ChunkedArray) else texts
        raw, off = T.flatten(texts)
        words, woff = T.words_of(raw, off, T.ALNUM)
        out.append(Block(words, woff, some["item_id"].to_pylist()))
    return out


def contamination(docs: DataFrame, bench: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256 and contaminated of each document.

    A window is 13 words of an item, or a shorter item whole. Words inside an
    occurrence are hit; a document is contaminated from a twentieth of its words on.
    """
    spark = docs.sparkSession
    small_batches(spark)
    sent = [spark.sparkContext.broadcast(b) for b in read_blocks(bench)]

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for (ids,), shard in _shards(batches):
            hit, items = _judge(shard, [b.value for b in sent])
            n = np.diff(shard.woff)
            sums = [hashlib.sha256(",".join(sorted(i for i in x if i is not None)).encode()).hexdigest() for x in items]
            counts = np.array([len(x) for x in items], np.int64)
            yield pa.RecordBatch.from_arrays([ids, pa.array(n), pa.array(hit), pa.array(counts), pa.array(sums, pa.string()), pa.array((hit > 0) & (20 * hit >= n))], names=["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"])

    kind = docs.schema[id_col].dataType.simpleString()
    return narrow(docs, id_col, text_col).mapInArrow(kernel, f"doc_id {kind}, n_words bigint, n_hit bigint, n_items bigint, items_sha256 string, contaminated boolean")


def longest_matches(docs: DataFrame, bench: DataFrame, least: int = WINDOW, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """item_id, item_word, doc_id, doc_word, n_words: for every benchmark suffix the longest verbatim match of each shard.

    Searched at the neighbours of the suffix's place in the suffix array; matches below ``least`` words are left out.
    """
    spark = docs.sparkSession
    small_batches(spark)
    sent = [spark.sparkContext.broadcast(b) for b in read_blocks(bench)]

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for (ids,), shard in _shards(batches):
            for block in (b.value for b in sent):
                starts, depth, of = block.suffixes()
                at, hit = _places(shard, block, starts, depth)
                if not len(at):
                    continue
                item, start = of[hit], starts[hit]
                length = shard.common(at, block, start, block.woff[item + 1] - start)
                best = pd.DataFrame({"at": at, "item": item, "start": start, "n": length}).sort_values(["start", "n", "at"], ascending=[True, False, True]).drop_duplicates("start")
                best = best[best["n"] >= least]
                doc = np.searchsorted(shard.woff, best["at"].to_numpy(), "right") - 1
                yield pa.RecordBatch.from_arrays([pa.array([block.ids[i] for i in best["item"]], pa.string()), pa.array(best["start"].to_numpy() - block.woff[best["item"].to_numpy()]), ids.take(pa.array(doc)), pa.array(best["at"].to_numpy() - shard.woff[doc]), pa.array(best["n"].to_numpy())], names=["item_id", "item_word", "doc_id", "doc_word", "n_words"])

    kind = docs.schema[id_col].dataType.simpleString()
    return narrow(docs, id_col, text_col).mapInArrow(kernel, f"item_id string, item_word bigint, doc_id {kind}, doc_word bigint, n_words bigint")


def drop_contaminated(docs: DataFrame, bench: DataFrame, text_col: str = "text") -> DataFrame:
    """The documents that aren't contaminated, with all their columns, in one pass without a shuffle."""
    spark = docs.sparkSession
    small_batches(spark)
    sent = [spark.sparkContext.broadcast(b) for b in read_blocks(bench)]
    plain = [f"c{i}" for i in range(len(docs.columns))]

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for columns, shard in _shards(batches):
            hit, _ = _judge(shard, [b.value for b in sent])
            n = np.diff(shard.woff)
            clean = pa.array(~((hit > 0) & (20 * hit >= n)))
            yield pa.RecordBatch.from_arrays([c.filter(clean) for c in columns], names=plain)

    packed = docs.toDF(*plain).withColumn("searched", F.col(plain[docs.columns.index(text_col)]))
    kinds = ", ".join(f"{p} {f.dataType.simpleString()}" for p, f in zip(plain, docs.schema.fields))
    return packed.mapInArrow(kernel, kinds).toDF(*docs.columns)
