"""Operator 4, quality rules: a ledger of rule bits and measurements, and policies over it.

Every rule is evaluated once per document. The ledger keeps the measurements and
one bit for each rule that failed. A policy is a named, versioned set of bits; a
verdict is one bitwise AND, so that policies can change and ablations can be
counted without reading a text again.

Null or empty texts have no words and fail ``few_words``. Documents are judged
one by one: repeated rows get equal rows, an empty table gives an empty ledger.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nearpattern.llm import text as T
from nearpattern.llm.common import narrow, small_batches

SYMBOLS = "#*$%&|<>"

#: Rule name to its bit. Bits are never reused for another rule.
RULES = {"few_words": 1, "repeated_words": 2, "word_length": 4, "symbols": 8, "repeated_lines": 16, "many_words": 32}

#: Policy versions: the bits that reject a document.
POLICIES = {"base-1": 1 | 2, "full-1": 1 | 2 | 4 | 8 | 16, "full-2": 1 | 2 | 4 | 8 | 16 | 32}

DEFAULT_POLICY = "full-1"

MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines")

_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(SYMBOLS.encode())] = True
_LEAD = np.ones(256, bool)
_LEAD[0x80:0xC0] = False


def _sums(values: np.ndarray, off: np.ndarray) -> np.ndarray:
    total = np.concatenate(([0], np.cumsum(values, dtype=np.int64)))
    return total[off[1:]] - total[off[:-1]]


def _measure(raw: np.ndarray, off: np.ndarray) -> list[np.ndarray]:
    docs = len(off) - 1
    words, woff = T.words_of(raw, off, lower=False)
    in_word = T.SPACED[raw]
    starts, ends, loff = T.word_bounds(raw, off, T.NOT_NEWLINE)
    filled = np.concatenate(([0], np.cumsum(in_word)))
    real = filled[ends] > filled[starts]
    owner = np.repeat(np.arange(docs), np.diff(loff))[real]
    lines = T.run_hashes(raw, starts, ends)[real]
    n_lines = np.bincount(owner, minlength=docs)
    salt = T.mix(np.arange(docs, dtype=T.U64) + T.U64(1))
    _, first = np.unique(lines ^ salt[owner], return_index=True)
    n_dup = n_lines - np.bincount(owner[first], minlength=docs)

    at, before = T.window_starts(woff, 3)
    repeated = np.zeros(len(words) + 2, bool)
    if len(at):
        keys = T.window_hashes(words, 3)[at] ^ np.repeat(salt, np.diff(before))
        order = np.argsort(keys)
        same = np.diff(keys[order]) == 0
        twice = np.zeros(len(at), bool)
        twice[order[1:][same]] = True
        twice[order[:-1][same]] = True
        p = at[twice]
        for j in range(3):
            repeated[p + j] = True
    return [np.diff(woff), _sums(in_word & _LEAD[raw], off), _sums(_SYMBOL[raw], off), n_dup, _sums(repeated[: len(words)], woff), n_lines]


def _ledger_kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The last column is the text to measure; the others pass through."""
    for batch in batches:
        *rest, texts = batch.columns
        raw, off = T.flatten(texts)
        for i, j in T.slices(off):
            columns = _measure(raw[off[i] : off[j]], off[i : j + 1] - off[i])
            yield pa.RecordBatch.from_arrays([*(c[i:j] for c in rest), *(pa.array(c.astype(np.int64)) for c in columns)], names=[*batch.schema.names[:-1], *MEASURES])


def rule_mask() -> Column:
    """The bits of the failed rules, from integer comparisons of the measurements."""
    c = F.col
    failed = {
        "few_words": c("n_words") < 50,
        "repeated_words": 100 * c("n_repeat_words") > 50 * c("n_words"),
        "word_length": (c("word_chars") < 2 * c("n_words")) | (c("word_chars") > 15 * c("n_words")),
        "symbols": 2 * c("n_symbols") > c("n_words"),
        "repeated_lines": 100 * c("n_dup_lines") > 50 * c("n_lines"),
        "many_words": c("n_words") > 1_000_000,
    }
    mask = F.lit(0).cast("bigint")
    for name, bit in RULES.items():
        mask = mask.bitwiseOR(F.when(failed[name], F.lit(bit)).otherwise(F.lit(0)).cast("bigint"))
    return mask


def ledger(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: doc_id, the measurements and ``mask``, the bits of the failed rules."""
    small_batches(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()
    rows = narrow(docs, id_col, text_col).mapInArrow(_ledger_kernel, f"doc_id {kind}, " + ", ".join(f"{m} bigint" for m in MEASURES))
    return rows.withColumn("mask", rule_mask())


def rejected(policy: str = DEFAULT_POLICY, mask: str = "mask") -> Column:
    return F.col(mask).bitwiseAND(F.lit(POLICIES[policy]).cast("bigint")) != 0


def ablations(book: DataFrame, policy: str = DEFAULT_POLICY) -> DataFrame:
    """Per rule of a policy: documents that fail it, and documents that only it rejects. One pass over the masks."""
    bits = F.lit(POLICIES[policy]).cast("bigint")
    counted = book.groupBy(F.col("mask").bitwiseAND(bits).alias("mask")).agg(F.count("*").alias("n"))
    rules = F.array(*(F.struct(F.lit(n).alias("rule"), F.lit(b).cast("bigint").alias("bit")) for n, b in RULES.items() if POLICIES[policy] & b))
    wide = counted.select("mask", "n", F.explode(rules).alias("r")).select("mask", "n", "r.*")
    hit = F.col("mask").bitwiseAND(F.col("bit")) != 0
    return wide.groupBy("rule", "bit").agg(
        F.sum(F.when(hit, F.col("n")).otherwise(0)).alias("failed"),
        F.sum(F.when(F.col("mask") == F.col("bit"), F.col("n")).otherwise(0)).alias("only_this_rule"),
    )


def verdicts(docs: DataFrame, policy: str = DEFAULT_POLICY) -> DataFrame:
    """The ledger with ``base_failed`` (the base policy) and ``kept`` (not base_failed, and the policy keeps it)."""
    book = ledger(docs)
    return book.withColumn("base_failed", rejected("base-1")).withColumn("kept", ~(rejected("base-1") | rejected(policy)))


def keep_good(docs: DataFrame, policy: str = DEFAULT_POLICY, text_col: str = "text") -> DataFrame:
    """The documents that a policy keeps, with all their columns, in one pass without a shuffle."""
    small_batches(docs.sparkSession)
    plain = [f"c{i}" for i in range(len(docs.columns))]
    packed = docs.toDF(*plain).withColumn("measured", F.col(plain[docs.columns.index(text_col)]))
    kinds = ", ".join([*(f"{p} {f.dataType.simpleString()}" for p, f in zip(plain, docs.schema.fields)), *(f"{m} bigint" for m in MEASURES)])
    judged = packed.mapInArrow(_ledger_kernel, kinds).withColumn("mask", rule_mask())
    return judged.where(~(rejected("base-1") | rejected(policy))).select(*(F.col(p).alias(c) for p, c in zip(plain, docs.columns)))
