"""Operator 6, line dedup by content-defined chunks. DataFrame functions only.

A text is split at line feeds. A rolling hash over the hashes of two lines in a
row ends a chunk wherever it is 0 modulo ``EVERY``, so inserted or removed lines
shift no boundary beyond their neighbours. A line of ``ALONE`` characters or more is
a chunk of its own. A chunk is compared if it has two lines, or over ``LONG_LINE``
words or ``ALONE`` characters in its one line. Chunks whose hash occurs again
anywhere are compared byte by byte; of equal ones the first (by document id, then
place) stays and the others are removed.

Documents are known by id and text: rows that repeat both are one document, and
none of their chunks repeats because of that. A null text stays null; a null id
sorts before all others. A document whose lines all go stays with an empty text.
Texts of any length are read whole; other columns pass through. An empty table gives
an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nearpattern.llm.common import narrow, stage, temporary

EVERY = 3
LONG_LINE, ALONE = 50, 300
_MODULUS = 1 << 20

#: Spans in all lists up to which the lists are broadcast (two numbers each, at most a row for each span).
MAX_BROADCAST_SPANS = 1_000_000


def _line_hash(line: Column) -> Column:
    return F.conv(F.substring(F.md5(line.cast("binary")), 1, 5), 16, 10).cast("int")


def _chunk_starts(lines: Column) -> Column:
    """0-based first lines of the chunks of an array of lines."""
    hashes = F.transform(lines, _line_hash)
    pairs = F.zip_with(F.concat(F.array(F.lit(0)), F.slice(hashes, F.lit(1), F.size(hashes) - 1)), hashes, lambda a, b: F.pmod(a * 31 + b, F.lit(_MODULUS)))
    alone = F.transform(lines, lambda x: F.length(x) >= ALONE)
    ahead = F.concat(F.slice(alone, F.lit(2), F.size(alone)), F.array(F.lit(False)))
    stops = F.zip_with(F.zip_with(pairs, alone, lambda x, own: (x % EVERY == 0) | own), ahead, lambda x, following: x | following)
    ended = F.filter(F.transform(stops, lambda x, i: F.when(x, i + 1)), lambda x: x.isNotNull() & (x < F.size(lines)))
    return F.concat(F.array(F.lit(0)), ended)


def _identified(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """doc_id, seal (hash of the text) and the text of documents that have one."""
    texts = narrow(docs, id_col, text_col).toDF("doc_id", "text").where("text is not null")
    return texts.select(F.coalesce(F.col("doc_id").cast("bigint"), F.lit(-(1 << 63))).alias("doc_id"), F.xxhash64("text").alias("seal"), "text")


def _chunked(rows: DataFrame, *keep: str) -> DataFrame:
    """One row per chunk: the kept columns, nth chunk, first line, number of lines, text of the chunk."""
    split = rows.select(*keep, F.split("text", "\n", -1).alias("lines"))
    cut = split.select(*keep, "lines", _chunk_starts(F.col("lines")).alias("starts"))
    spans = F.zip_with("starts", F.concat(F.slice("starts", F.lit(2), F.size("starts")), F.array(F.size("lines"))), lambda a, b: F.struct(a.alias("first"), (b - a).alias("n")))
    texts = F.transform(spans, lambda s: F.struct(s["first"].alias("first"), s["n"].alias("n"), F.array_join(F.slice(F.col("lines"), s["first"] + 1, s["n"]), "\n").alias("body")))
    return cut.select(*keep, F.posexplode(texts).alias("nth", "chunk")).select(*keep, "nth", "chunk.*")


def _compared(body: Column, lines: Column) -> Column:
    return (lines >= 2) | (F.length(body) >= ALONE) | (F.regexp_count(body, F.lit("[^\\x20\\x09-\\x0D]+")) > LONG_LINE)


def repeated_chunks(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, seal, first, n: the chunks to remove.

    Hashes of all chunks are counted (map-side first); only texts of chunks whose
    hash repeats are shuffled, for the byte comparison and to find the first.
    """
    rows = _identified(docs, id_col, text_col)
    hashed = _chunked(rows, "doc_id", "seal").where(_compared(F.col("body"), F.col("n"))).select("doc_id", "seal", "nth", "first", "n", F.xxhash64("body").alias("key"))
    chunks = stage(hashed.distinct(), "chunks")
    shared = chunks.groupBy("key").agg(F.count("*").alias("places")).where("places > 1").select("key")
    doubtful = stage(chunks.join(shared, "key"), "doubtful", small=True)
    of = stage(doubtful.groupBy("doc_id", "seal").agg(F.collect_list(F.struct("nth", "first", "n", "key")).alias("spans")), "lists", small=True)
    found = _join_rows(rows, of, "inner")
    lines = found.select("doc_id", "seal", F.split("text", "\n", -1).alias("lines"), F.explode("spans").alias("s"))
    bodies = stage(lines.select("doc_id", "seal", "s.*", F.array_join(F.slice("lines", F.col("s.first") + 1, F.col("s.n")), "\n").alias("body")), "bodies")
    # Staged, so that the join has a shuffle of its own, in which a chunk of very many places is split.
    kept = stage(bodies.groupBy("key", "body").agg(F.min(F.struct("doc_id", "seal", "nth")).alias("kept"), F.count("*").alias("places")).where("places > 1"), "kept", small=True)
    later = bodies.join(kept, ["key", "body"]).where(F.col("kept") != F.struct("doc_id", "seal", "nth"))
    return later.select("doc_id", "seal", "first", "n")


def _join_rows(rows: DataFrame, lists: DataFrame, how: str) -> DataFrame:
    """Texts with the staged lists of spans made for them; the lists are broadcast only when their spans are counted few."""
    if lists.agg(F.coalesce(F.sum(F.size("spans")), F.lit(0))).first()[0] <= MAX_BROADCAST_SPANS:
        lists = F.broadcast(lists)
    return rows.join(lists, ["doc_id", "seal"], how)


def _without(lines: Column, spans: Column) -> Column:
    """The lines outside the removed spans, joined again: one slice for each gap between spans."""
    ordered = F.array_sort(spans)
    starts = F.concat(F.array(F.lit(0)), F.transform(ordered, lambda s: s["first"] + s["n"]))
    ends = F.concat(F.transform(ordered, lambda s: s["first"]), F.array(F.size(lines)))
    gaps = F.filter(F.zip_with(starts, ends, lambda a, b: F.struct(a.alias("a"), (b - a).alias("n"))), lambda g: g["n"] > 0)
    return F.array_join(F.transform(gaps, lambda g: F.array_join(F.slice(lines, g["a"] + 1, g["n"]), "\n")), "\n")


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", report: bool = False) -> DataFrame:
    """The documents with repeated chunks removed from their texts, all columns kept.

    With ``report``: doc_id, text, n_lines and n_removed instead of the columns.
    """
    with temporary(docs.sparkSession) as scratch:
        gone = repeated_chunks(docs, id_col, text_col)
        spans = scratch.keep(stage(gone.groupBy("doc_id", "seal").agg(F.collect_set(F.struct("first", "n")).alias("spans")), "spans", small=True))
    plain = [f"c{i}" for i in range(len(docs.columns))]
    ident, body = (F.col(plain[docs.columns.index(c)]) for c in (id_col, text_col))
    rows = docs.toDF(*plain).select("*", F.coalesce(ident.cast("bigint"), F.lit(-(1 << 63))).alias("doc_id"), F.xxhash64(body).alias("seal"))
    joined = _join_rows(rows, spans, "left")
    lines = F.split(body, "\n", -1)
    text = F.when(F.col("spans").isNull(), body).otherwise(_without(lines, F.col("spans")))
    if report:
        removed = F.coalesce(F.aggregate("spans", F.lit(0), lambda t, s: t + s["n"]), F.lit(0))
        return joined.select(ident.alias("doc_id"), text.alias("text"), F.coalesce(F.size(lines), F.lit(0)).cast("bigint").alias("n_lines"), removed.cast("bigint").alias("n_removed"))
    return joined.select(*((text if c == text_col else F.col(p)).alias(c) for p, c in zip(plain, docs.columns)))
