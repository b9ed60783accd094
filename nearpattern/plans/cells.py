"""The cell engine: one shuffle replicates every item's rows to the cells of a grid, each cell is searched by itself.

Every variable has a share of the grid; a row goes to all cells that agree with the
hashes of its variables. An assignment belongs to exactly one cell, so answers are
unique. The grid has as many cells as the counted rows need. Cells stream through
their tasks one after the other, and answers leave in batches.
"""

from __future__ import annotations

import math
from collections.abc import Iterator, Mapping
from functools import reduce
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearpattern.plans import levels as L
from nearpattern.plans import normalize as N
from nearpattern.plans.kernel import make_cell, search_batches
from nearpattern.plans.model import Domain, Edge, Item, Near, Pattern, Unlike, Var
from nearpattern.plans.relations import count_items
from nearpattern.plans.store import Store


#: Rows of a cell, on average, that the grid is made for, fewest and most cells, and answers of a batch.
CELL_ROWS, FEWEST, MOST, BATCH = 200_000, 8, 1 << 20, 1 << 16


def cells_for(pattern: Pattern, sizes: Mapping[Item, int]) -> int:
    """Cells, a power of two, of a grid that sends each about ``CELL_ROWS`` rows at most."""
    cells = FEWEST
    while cells < MOST:
        of = shares(pattern, sizes, cells)
        if sum(n / math.prod(of[v] for v in i.vars) for i, n in sizes.items()) <= CELL_ROWS:
            break
        cells *= 2
    return cells


def shares(pattern: Pattern, sizes: Mapping[Item, int], cells: int) -> dict[str, int]:
    """Whole shares of each variable, at most ``cells`` together, that keep the replicated rows few (greedy doubling)."""
    out = {v: 1 for v in pattern.vars}
    single = set(pattern.lonely())

    def sent(of: Mapping[str, int]) -> float:
        total = math.prod(of.values())
        return max(sizes[i] / math.prod(of[v] for v in i.vars) for i in sizes) + 1e-6 * sum(n * total / math.prod(of[v] for v in i.vars) for i, n in sizes.items())

    while math.prod(out.values()) * 2 <= cells:
        options = [{**out, v: out[v] * 2} for v in out if v not in single] or [{**out, v: out[v] * 2} for v in out]
        out = min(options, key=sent)
    return out


def replication(pattern: Pattern, of: Mapping[str, int], sizes: Mapping[Item, int]) -> float:
    """Rows sent over rows stored."""
    total = math.prod(of.values())
    return sum(n * total / math.prod(of[v] for v in i.vars) for i, n in sizes.items()) / max(1, sum(sizes.values()))


def _rows(store: Store, item: Item, k: int) -> DataFrame:
    """item, a, b, c: the rows of an item with constants applied (three columns for atoms, two for clauses)."""
    none = F.lit(0).cast("bigint")
    if isinstance(item, Edge):
        constants = "".join(c for c, t in zip("spo", item.terms) if not isinstance(t, Var))
        df, columns = store.edges_for(constants, None if isinstance(item.p, Var) else item.p), ["s", "p", "o"]
    elif isinstance(item, Near):
        df, columns = store.prefix(item.rel, item.k), ["u", "v"]
    elif isinstance(item, Domain):
        df, columns = store.nodes(item.rel), ["u"]
    else:
        df, columns = store.within(item.rel, item.d), ["u", "v"]
    seen: dict[str, str] = {}
    for c, t in zip(columns, item.terms):
        if isinstance(t, Var):
            if t.name in seen:
                df = df.where(F.col(c) == F.col(seen[t.name]))
            seen.setdefault(t.name, c)
        else:
            df = df.where(F.col(c) == F.lit(t))
    return df.select(F.lit(k).alias("item"), *(F.col(c).cast("bigint").alias(n) if c else none.alias(n) for c, n in zip(columns + [""] * (3 - len(columns)), "abc")))


def eval_cells(store: Store, pattern: Pattern, cells: int | None = None, strategy: str = "guarded", order: tuple[str, ...] = (), counters: bool = False) -> DataFrame:
    """The answers, or with ``counters`` one row a cell: leaps, intersections, bindings, clause_at, answers."""
    if N.never(pattern):
        return L._empty(store, pattern)
    full = N.normalize(pattern)
    items = [i for i in full.items if not isinstance(i, Unlike)]
    if not L._ground(store, full):
        return L._empty(store, pattern)
    sizes = {i: c.n for i, c in count_items(store, [i for i in items if i.vars]).items()}
    grid = shares(full, sizes, cells or cells_for(full, sizes))
    stride, step = {}, 1
    for v in full.vars:
        stride[v], step = step, step * grid[v]
    frames = []
    for k, i in enumerate(full.items):
        if isinstance(i, Unlike) or not i.vars:
            continue
        df = _rows(store, i, k)
        spots = {t.name: c for c, t in zip("abc", i.terms) if isinstance(t, Var)}
        own = reduce(lambda x, y: x + y, [F.pmod(F.xxhash64(F.col(c), F.lit(full.vars.index(v))), F.lit(grid[v])) * stride[v] for v, c in spots.items()])
        others = [0]
        for v in full.vars:
            if v not in spots:
                others = [o + s * stride[v] for o in others for s in range(grid[v])]
        frames.append(df.withColumn("cell", F.explode(F.transform(F.array(*map(F.lit, others)), lambda o: o.cast("bigint") + own))))
    tagged = reduce(DataFrame.union, frames)
    head = full.vars
    names = ("leaps", "intersections", "bindings", "clause_at", "answers")

    def solved(cell_id: int, rows: np.ndarray) -> Iterator[pa.RecordBatch]:
        searched = full if all(i.vars or isinstance(i, Unlike) for i in full.items) else Pattern(tuple(i for i in full.items if i.vars))
        places = {i: k for k, i in enumerate(full.items)}
        own = {k: rows[rows[:, 0] == places[i], 1:] for k, i in enumerate(searched.items)}
        if not counters and (made := search_batches(searched, own, strategy, order)) is not None:
            for answers in made:
                yield pa.RecordBatch.from_arrays([pa.array(answers[:, k]) for k in range(len(head))], names=list(head))
            return
        cell = make_cell(searched, own)
        found = cell.search(searched, strategy, order)
        if counters:
            n = sum(1 for _ in found)
            assert n == cell.counters["answers"]
            yield pa.RecordBatch.from_arrays([pa.array([cell_id], pa.int64()), *(pa.array([cell.counters[c]], pa.int64()) for c in names)], names=["cell", *names])
            return
        while some := list(islice(found, BATCH)):
            answers = np.array(some, np.int64).reshape(-1, len(head))
            yield pa.RecordBatch.from_arrays([pa.array(answers[:, k]) for k in range(len(head))], names=list(head))

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows come sorted by cell."""
        held: list[np.ndarray] = []
        current = -1
        for batch in batches:
            cell = batch.column(0).to_numpy()
            rows = np.stack([batch.column(c).to_numpy().astype(np.int64) for c in range(1, 5)], axis=1)
            edges = [0, *(1 + np.flatnonzero(np.diff(cell))).tolist(), len(cell)]
            for a, b in zip(edges[:-1], edges[1:]):
                if a == b:
                    continue
                if cell[a] != current and held:
                    yield from solved(current, np.concatenate(held))
                    held = []
                current = int(cell[a])
                held.append(rows[a:b])
        if held:
            yield from solved(current, np.concatenate(held))

    schema = "cell bigint, " + ", ".join(f"{c} bigint" for c in names) if counters else ", ".join(f"{v} bigint" for v in head)
    out = tagged.select("cell", "item", "a", "b", "c").repartition("cell").sortWithinPartitions("cell").mapInArrow(kernel, schema)
    return out if counters else L._finish(out, pattern)
