"""Operator 7, packing by cutting-stock column generation.

Documents are cut into pieces of the sequence length and one remainder. Full
pieces are sequences by themselves; the remainders are packed whole. Their lengths
form a histogram of at most ``CLASSES`` classes of neighbouring lengths, whatever the
input. A linear program over patterns (how many pieces of each class a sequence
holds) is solved by column generation: a knapsack dynamic program over the program's
prices, blended with the prices that lengths have when nothing is lost, gives the
best pattern through each class, and the simplex takes them in. It ends when the
program is within ``GAP`` of its dual (Farley) bound, or gains nothing more.

Counts are rounded down, then fractions up, as long as the pieces remain; each place
of a class takes a length of that class so that the sum fits exactly if it can. The
program is solved again for what is left, until it places nothing more (a few
pieces, which are filled greedily). Ranked pieces of each length then take the
places of that length in the patterns.

A null text is empty and has its end id only. Repeated rows, null ids and long texts
are packed as any others; other columns are not read. An empty table gives an empty
result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nearpattern.llm import tokens as K
from nearpattern.llm.common import narrow, small_batches, stage

SIZE = 1024

#: Classes of lengths, gap to the dual bound at which the program ends, and passes without a gain of a tenth of that gap.
CLASSES, GAP, PATIENCE = 256, 0.002, 60

#: Patterns taken in by a pass and pivots made with them, weight of the natural prices, share of noise in the blend.
TAKEN, PIVOTS, NATURAL, NOISE, SEED = 100, 200, 0.7, 0.01, 1

#: The share of a program's sequences whose fractions are rounded up before it is solved again is one in so many.
RAISED = 10

#: Parts into which the pieces of a length are dealt so that they are ranked in parallel: of remainders, of full pieces.
PARTS, FULL_PARTS = 32, 4096

Pattern = dict[int, int]


def knapsack(lengths: np.ndarray, most: np.ndarray, prices: np.ndarray, size: int) -> tuple[float, np.ndarray]:
    """The value of the best pattern, that pattern, and for each length one through it (columns of piece counts).

    No pattern holds a length more often than ``most``: pieces go in as lots of 1, 2, 4 and so on.
    """
    lots = [(i, k) for i, b in enumerate(most.tolist()) for k in (*(1 << j for j in range((b + 1).bit_length() - 1)), b + 1 - (1 << (b + 1).bit_length() - 1)) if k]
    value = np.zeros(size + 1)
    taken = np.zeros((len(lots), size + 1), bool)
    for j, (i, k) in enumerate(lots):
        width = k * int(lengths[i])
        if width <= size:
            gain = value[: size + 1 - width] + k * prices[i]
            np.greater(gain, value[width:] + 1e-12, out=taken[j, width:])
            np.maximum(value[width:], gain, out=value[width:])
    patterns = np.eye(len(lengths), len(lengths) + 1, dtype=np.int64)
    room = size - np.append(lengths, 0)
    for j in range(len(lots) - 1, -1, -1):
        i, k = lots[j]
        own = taken[j, room]
        patterns[i, own] += k
        room = room - own * k * lengths[i]
    return float(value[size]), np.minimum(patterns, most[:, None])


class Program:
    """Fewest sequences that cover the need, over the patterns known so far: a revised simplex with surplus columns."""

    def __init__(self, most: np.ndarray, need: np.ndarray) -> None:
        m = len(need)
        self.patterns: list[Pattern] = [{i: int(k)} for i, k in enumerate(most)]
        self.known = {((i, int(k)),) for i, k in enumerate(most)}
        self.rows, self.amounts, self.start = np.arange(m), most.astype(float), np.arange(m)
        self.basis = np.arange(m)  # numbers of patterns; -1 - i is the surplus of row i
        self.inverse = np.diag(1.0 / most)
        self.counts = need / most

    def objective(self) -> float:
        return float(self.counts[self.basis >= 0].sum())

    def prices(self) -> np.ndarray:
        return (self.basis >= 0).astype(float) @ self.inverse

    def add(self, patterns: list[Pattern]) -> None:
        sizes = np.array([len(p) for p in patterns], np.int64)
        self.start = np.concatenate((self.start, len(self.rows) + np.cumsum(sizes) - sizes))
        self.rows = np.concatenate((self.rows, np.array([i for p in patterns for i in p], np.int64)))
        self.amounts = np.concatenate((self.amounts, np.array([k for p in patterns for k in p.values()], float)))
        self.patterns += patterns

    def improve(self, pivots: int) -> None:
        """At most so many pivots towards the optimum over the known patterns."""
        prices = self.prices()
        for _ in range(pivots):
            gain = np.add.reduceat(prices[self.rows] * self.amounts, self.start) - 1
            gain[self.basis[self.basis >= 0]] = -1
            enters, row = int(gain.argmax()), int(prices.argmin())
            if max(gain[enters], -prices[row]) <= 1e-7:
                return
            if gain[enters] >= -prices[row]:
                own = slice(self.start[enters], self.start[enters + 1] if enters + 1 < len(self.start) else None)
                step, reduced = self.inverse[:, self.rows[own]] @ self.amounts[own], gain[enters]
            else:
                enters, step, reduced = -1 - row, -self.inverse[:, row], -prices[row]
            able = step > 1e-7
            if not able.any():
                return
            ratio = np.where(able, self.counts / np.where(able, step, 1), np.inf)
            tied = np.flatnonzero(ratio <= ratio.min() + 1e-9)
            leaves = int(tied[step[tied].argmax()])
            amount = self.counts[leaves] / step[leaves]
            self.counts = np.maximum(self.counts - amount * step, 0)
            self.counts[leaves] = amount
            pivot = self.inverse[leaves] / step[leaves]
            prices = prices - reduced * pivot
            moved = np.flatnonzero(np.abs(step) > 1e-12)
            self.inverse[moved] -= np.outer(step[moved], pivot)
            self.inverse[leaves], self.basis[leaves] = pivot, enters


def column_generation(lengths: np.ndarray, need: np.ndarray, size: int) -> tuple[list[tuple[Pattern, float]], float]:
    """Patterns (by length) with fractional counts that cover the need, and the dual bound on sequences."""
    rng = np.random.default_rng(SEED)
    most = np.minimum(size // lengths, need)
    program = Program(most, need + rng.uniform(0, 1e-3, len(need)))  # uneven needs keep the simplex from standing still
    natural = lengths / size
    bound = max(float(natural @ need), float(need[2 * lengths > size].sum()))
    weight, noise, best, waited = NATURAL, NOISE, program.objective(), 0
    while best > bound * (1 + GAP) and waited < PATIENCE:
        prices = program.prices()
        blend = (weight * natural + (1 - weight) * np.maximum(prices, 0)) * (1 + rng.uniform(-noise, noise, len(need)))
        value, through = knapsack(lengths, most, blend, size)
        bound = max(bound, float(blend @ need) / value)
        able = np.flatnonzero(prices @ through > 1 + 1e-7)
        fresh: list[Pattern] = []
        for j in able[np.argsort(-(blend @ through[:, able]), kind="stable")].tolist():
            pattern = {i: int(through[i, j]) for i in np.flatnonzero(through[:, j]).tolist()}
            if (key := tuple(pattern.items())) not in program.known:
                program.known.add(key)
                fresh.append(pattern)
                if len(fresh) == TAKEN:
                    break
        if fresh:
            program.add(fresh)
        elif weight or noise:
            weight, noise = (weight / 2, noise / 2) if weight > 0.05 else (0.0, 0.0)
        else:
            break
        program.improve(PIVOTS)
        waited = 0 if program.objective() < best * (1 - GAP / 10) else waited + 1
        best = min(best, program.objective()) if waited else program.objective()
    found = [(program.patterns[b], float(c)) for b, c in zip(program.basis.tolist(), program.counts) if b >= 0 and c > 0]
    return [({int(lengths[i]): k for i, k in p.items()}, c) for p, c in found], bound


def _fill(left: dict[int, int], size: int) -> Pattern:
    """The longest piece left, and the subset of the others that fills its sequence best (subset sums as bits)."""
    first = max(left)
    room = size - first
    reach, mask, steps = 1, (1 << (room + 1)) - 1, []
    for n in sorted(left, reverse=True):
        for _ in range(min(left[n] - (n == first), room // n)):
            steps.append((n, reach))
            reach |= reach << n & mask
        if reach >> room & 1:
            break
    pattern: Pattern = {first: 1}
    c = reach.bit_length() - 1
    for n, before in reversed(steps):
        if not before >> c & 1:
            pattern[n] = pattern.get(n, 0) + 1
            c -= n
    return pattern


def class_of(n: int, grain: int) -> int:
    """The class of a length: the multiple of the grain from half a grain less a token below it to half a grain above."""
    return max(grain, -(-(n - grain // 4) // grain) * grain)


def _drawn(pattern: Pattern, own: dict[int, list[int]], left: Pattern, size: int) -> Pattern | None:
    """Lengths that are left, one for each place of a class in the pattern, with the largest sum that fits."""
    sums: dict[int, Pattern] = {0: {}}
    for c, k in sorted(pattern.items(), reverse=True):
        lengths = sorted((n for n in own[c] if left[n]), key=lambda n: -left[n])
        if k == sum(left[n] for n in lengths):
            whole = sum(n * left[n] for n in lengths)
            sums = {total + whole: real | {n: left[n] for n in lengths} for total, real in sums.items() if total + whole <= size}
            continue
        for _ in range(k):
            ahead: dict[int, Pattern] = {}
            for total, real in sums.items():
                for n in lengths:
                    if total + n not in ahead and total + n <= size and real.get(n, 0) < left[n]:
                        ahead[total + n] = real | {n: real.get(n, 0) + 1}
            sums = ahead
    return sums[max(sums)] if sums else None


def _rounded(solved: list[tuple[Pattern, float]], left: Pattern, size: int, grain: int) -> list[tuple[Pattern, int]]:
    """Counts rounded down, then fractions up, the largest first, with real lengths; the pieces are taken from ``left``.

    A place of a class may take a length a little longer than the class if another makes up for it.
    """
    own: dict[int, list[int]] = {}
    for n in left:
        own.setdefault(class_of(n, grain), []).append(n)
    out: list[tuple[Pattern, int]] = []

    def place(pattern: Pattern, times: int) -> None:
        share = -(-times // 8)
        while times and (real := _drawn(pattern, own, left, size)):
            most = min(share, times, *(left[n] // k for n, k in real.items()))
            out.append((real, most))
            times -= most
            for n, k in real.items():
                left[n] -= k * most

    for pattern, count in solved:
        place(pattern, int(count + 1e-2))
    fractions = sorted(((count + 1e-2) % 1, sorted(pattern.items())) for pattern, count in solved)[::-1]
    for part, pattern in fractions[: 1 + int(sum(count for _, count in solved)) // RAISED]:
        if part < 0.5 and out:
            break
        place(dict(pattern), 1)
    return out


def plan(histogram: dict[int, int], size: int = SIZE) -> list[tuple[Pattern, int]]:
    """Patterns and whole counts that hold every piece of the histogram exactly once."""
    return planned(histogram, size)[0]


def planned(histogram: dict[int, int], size: int = SIZE) -> tuple[list[tuple[Pattern, int]], int, float]:
    """The plan, how many pieces patterns of the program place, and the first program's sequences."""
    grain = max(1, size // CLASSES)
    left = {n: k for n, k in histogram.items() if k}
    out: list[tuple[Pattern, int]] = []
    first: float | None = None
    while left:
        before = sum(left.values())
        classes: Pattern = {}
        for n, k in left.items():
            c = class_of(n, grain)
            classes[c] = classes.get(c, 0) + k
        lengths = np.array(sorted(classes), np.int64)
        solved, _ = column_generation(lengths, np.array([classes[c] for c in lengths.tolist()], np.int64), size)
        first = sum(count for _, count in solved) if first is None else first
        out += _rounded(solved, left, size, grain)
        left = {n: k for n, k in left.items() if k}
        if sum(left.values()) == before:
            break
    placed = sum(sum(pattern.values()) * times for pattern, times in out)
    while left:
        pattern = _fill(left, size)
        times = min(left[n] // k for n, k in pattern.items())
        out.append((pattern, times))
        for n, k in pattern.items():
            left[n] -= k * times
            if not left[n]:
                del left[n]
    return out, placed, first or 0.0


def places(patterns: list[tuple[Pattern, int]]) -> tuple[dict[int, np.ndarray], int]:
    """For each length its places as rows (first rank, pieces a sequence, first sequence, offset), and the sequences."""
    rows: dict[int, list[tuple[int, int, int, int]]] = {}
    taken: dict[int, int] = {}
    sequence = 0
    for pattern, times in patterns:
        offset = 0
        for n in sorted(pattern, reverse=True):
            rows.setdefault(n, []).append((taken.get(n, 0), pattern[n], sequence, offset))
            taken[n] = taken.get(n, 0) + pattern[n] * times
            offset += n * pattern[n]
        sequence += times
    return {n: np.array(r, np.int64) for n, r in rows.items()}, sequence


def cut(docs: DataFrame, size: int = SIZE, vocabulary: str | None = None, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, start, length, ids_crc32 and doc_tokens of every piece."""
    small_batches(docs.sparkSession, 500)
    vocabulary = vocabulary or K.vocabulary()

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = K.encoder(vocabulary)
        for batch in batches:
            keys, texts = batch.column(0), batch.column(1).fill_null("").to_pylist()
            for a, b in K.text_runs(texts):
                rows: list[tuple[int, int, int, int, int]] = []
                for k, ids in enumerate(encoder.encode(texts[a:b])):
                    ids = np.append(ids, end_id).astype("<u4")
                    rows += [(a + k, s, len(p := ids[s : s + size]), zlib.crc32(p.tobytes()), len(ids)) for s in range(0, len(ids), size)]
                columns = list(zip(*rows))
                yield pa.RecordBatch.from_arrays([keys.take(pa.array(columns[0])), *(pa.array(c, pa.int64()) for c in columns[1:])], names=["doc_id", "start", "length", "ids_crc32", "doc_tokens"])

    kind = docs.schema[id_col].dataType.simpleString()
    return narrow(docs, id_col, text_col).mapInArrow(kernel, f"doc_id {kind}, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint")


def pack(docs: DataFrame, size: int = SIZE, vocabulary: str | None = None, end_id: int = 0) -> DataFrame:
    """The pieces with sequence_id and offset in the sequence."""
    pieces = stage(cut(docs, size, vocabulary, end_id), "pieces")
    parts = F.when(F.col("length") == size, F.lit(FULL_PARTS)).otherwise(F.lit(PARTS))
    part = F.pmod(F.xxhash64("doc_id", "start"), parts).cast("int").alias("part")
    counts = pieces.groupBy("length", part).count()
    before = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("length", "part", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("before"))
    histogram = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most ``size`` rows
    full = histogram.pop(size, 0)
    where, _ = places(plan(histogram, size))

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length, rank = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("length", "rank"))
            sequence, offset = rank.copy(), np.zeros(len(rank), np.int64)
            for n in np.unique(length):
                if n == size:
                    continue
                own, table = np.flatnonzero(length == n), where[int(n)]
                row = table[np.searchsorted(table[:, 0], rank[own], "right") - 1]
                nth = rank[own] - row[:, 0]
                sequence[own] = full + row[:, 2] + nth // row[:, 1]
                offset[own] = row[:, 3] + nth % row[:, 1] * n
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(sequence), pa.array(offset)], names=[*batch.schema.names[:5], "sequence_id", "offset"])

    nth = F.row_number().over(Window.partitionBy("length", "part").orderBy("doc_id", "start", "ids_crc32"))
    ranked = pieces.withColumn("part", part).withColumn("nth", nth).join(F.broadcast(offsets), ["length", "part"])
    kind = docs.schema["doc_id"].dataType.simpleString()
    columns = ("doc_id", "start", "length", "ids_crc32", "doc_tokens")
    return ranked.select(*columns, (F.col("before") + F.col("nth") - 1).cast("bigint").alias("rank")).mapInArrow(kernel, f"doc_id {kind}, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, offset bigint")
