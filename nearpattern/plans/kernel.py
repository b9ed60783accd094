"""In-memory structures of one cell: bit and symbol sequences, cyclic columns, ranked transpose, and the search.

Everything is numpy; the search binds one variable at a time by intersecting sorted
candidate sets with leaps.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Mapping, Sequence
from dataclasses import dataclass, field

import numpy as np

from nearpattern.plans import ordering as O
from nearpattern.plans.model import Domain, Edge, Item, Near, Pattern, Term, Unlike, Var


class BitSeq:
    """rank counts ones before a place; select finds the j-th one (from 1)."""

    def __init__(self, bits: Sequence[bool] | np.ndarray) -> None:
        self.bits = np.asarray(bits, bool)
        self._before = np.concatenate(([0], np.cumsum(self.bits)))
        self._ones = np.flatnonzero(self.bits)

    def rank(self, i: int) -> int:
        return int(self._before[i])

    def select(self, j: int) -> int:
        return int(self._ones[j - 1])

    def __len__(self) -> int:
        return len(self.bits)

    @property
    def nbytes(self) -> int:
        return self.bits.nbytes + self._before.nbytes + self._ones.nbytes


class SymbolSeq:
    """A sequence of whole numbers as one bit sequence for each binary digit, high digits first (wavelet matrix)."""

    def __init__(self, symbols: Sequence[int] | np.ndarray) -> None:
        now = np.asarray(symbols, np.int64)
        self.n = len(now)
        self.digits = max(1, int(now.max(initial=0)).bit_length())
        self.levels: list[BitSeq] = []
        self.zeros: list[int] = []
        for d in range(self.digits - 1, -1, -1):
            bits = (now >> d) & 1 == 1
            self.levels.append(BitSeq(bits))
            self.zeros.append(int((~bits).sum()))
            now = np.concatenate((now[~bits], now[bits]))

    def _down(self, level: int, i: int, bit: int) -> int:
        ones = self.levels[level].rank(i)
        return self.zeros[level] + ones if bit else i - ones

    def access(self, i: int) -> int:
        out = 0
        for level in range(self.digits):
            bit = int(self.levels[level].bits[i])
            out = out << 1 | bit
            i = self._down(level, i, bit)
        return out

    def rank(self, c: int, i: int) -> int:
        """Occurrences of c before place i."""
        if c < 0 or c >> self.digits:
            return 0
        start = 0
        for level in range(self.digits):
            bit = c >> (self.digits - 1 - level) & 1
            start, i = self._down(level, start, bit), self._down(level, i, bit)
        return i - start

    def select(self, c: int, j: int) -> int:
        """Place of the j-th c (from 1)."""
        low, high = 0, self.n
        while low < high:
            middle = (low + high) // 2
            if self.rank(c, middle + 1) >= j:
                high = middle
            else:
                low = middle + 1
        return low

    def next_at_least(self, a: int, b: int, c: int) -> int | None:
        """Least symbol of places a to b - 1 that is c or more."""

        def walk(level: int, a: int, b: int, prefix: int, tight: bool) -> int | None:
            if a >= b:
                return None
            if level == self.digits:
                return prefix
            want = c >> (self.digits - 1 - level) & 1 if tight else 0
            for bit in (0, 1):
                if bit < want:
                    continue
                found = walk(level + 1, self._down(level, a, bit), self._down(level, b, bit), prefix << 1 | bit, tight and bit == want)
                if found is not None:
                    return found
            return None

        return None if c >> self.digits else walk(0, a, b, 0, c > 0)

    def distinct_in(self, a: int, b: int) -> int:
        """Different symbols in places a to b - 1."""
        ranges = [(a, b)]
        for level in range(self.digits):
            ranges = [r for x, y in ranges for bit in (0, 1) if (r := (self._down(level, x, bit), self._down(level, y, bit)))[0] < r[1]]
        return len(ranges)

    @property
    def nbytes(self) -> int:
        return sum(level.nbytes for level in self.levels)


class CyclicColumns:
    """Distinct triples in three rotations; each keeps its last column and block starts, so rows map between rotations.

    Rotation 0 is sorted by (s, p, o), 1 by (o, s, p), 2 by (p, o, s): each moves the
    last column of the one before to the front.
    """

    _TURNS = ((0, 1, 2), (2, 0, 1), (1, 2, 0))

    def __init__(self, triples: np.ndarray) -> None:
        rows = np.unique(np.asarray(triples, np.int64).reshape(-1, 3), axis=0)
        self.sorted: list[np.ndarray] = []
        self.last: list[np.ndarray] = []
        for turn in self._TURNS:
            own = rows[:, turn]
            own = own[np.lexsort((own[:, 2], own[:, 1], own[:, 0]))] if len(own) else own
            self.sorted.append(own)
            self.last.append(own[:, 2])
        self.n = len(rows)

    def starts(self, turn: int, symbol: int) -> int:
        """Rows of a rotation whose first column is below a symbol."""
        return int(np.searchsorted(self.sorted[turn][:, 0], symbol))

    def forward_map(self, turn: int, i: int) -> int:
        """The row of the next rotation that holds the same triple."""
        c = self.last[turn][i]
        return self.starts((turn + 1) % 3, c) + int((self.last[turn][:i] == c).sum())

    def backward_map(self, turn: int, i: int) -> int:
        """The row of the rotation before that holds the same triple."""
        c = self.sorted[turn][i, 0]
        nth = i - self.starts(turn, c)
        return int(np.flatnonzero(self.last[(turn - 1) % 3] == c)[nth])

    def range_for(self, bound: Mapping[int, int]) -> tuple[int, int, int]:
        """Rotation, first row and end of the rows that agree with bound positions (0 s, 1 p, 2 o)."""
        for turn, columns in enumerate(self._TURNS):
            if set(columns[: len(bound)]) == set(bound):
                own, a, b = self.sorted[turn], 0, self.n
                for level in range(len(bound)):
                    v = bound[columns[level]]
                    part = own[a:b, level]
                    a, b = a + int(np.searchsorted(part, v)), a + int(np.searchsorted(part, v, "right"))
                return turn, a, b
        raise AssertionError(bound)

    def candidates(self, bound: Mapping[int, int], position: int) -> np.ndarray:
        """Sorted distinct values of a free position under bound ones."""
        turn, a, b = self.range_for(bound)
        return np.unique(self.sorted[turn][a:b, self._TURNS[turn].index(position)])

    def count(self, bound: Mapping[int, int]) -> int:
        _, a, b = self.range_for(bound)
        return b - a

    @property
    def nbytes(self) -> int:
        return sum(c.nbytes for c in self.last)


class RankedTranspose:
    """Fixed-length lists of n nodes (numbered from 0) and who lists each node, by rank, with unary boundaries.

    For each node and rank the bit sequence has a one, followed by a zero for each
    lister at that rank; a one past the end closes the last node.
    """

    def __init__(self, lists: Sequence[Sequence[int]], k: int) -> None:
        self.k, self.n = k, len(lists)
        self.forward = [np.asarray(x, np.int64) for x in lists]
        at: list[list[list[int]]] = [[[] for _ in range(k)] for _ in range(self.n)]
        for u, own in enumerate(lists):
            for r, v in enumerate(own[:k]):
                at[v][r].append(u)
        self.backward = np.array([u for v in at for r in v for u in r], np.int64)
        self.bounds = BitSeq([b for v in at for r in v for b in (True, *(False for _ in r))] + [True])

    def _edge(self, node: int, rank: int) -> int:
        """Listers stored before the block of a node's rank (rank from 0; rank k is the next node's first)."""
        j = node * self.k + rank + 1
        return self.bounds.select(j) - (j - 1)

    def span(self, node: int, k: int) -> tuple[int, int]:
        """Where those who list a node at rank k or less are stored."""
        return self._edge(node, 0), self._edge(node, k)

    def listers(self, node: int, k: int) -> np.ndarray:
        a, b = self.span(node, k)
        return self.backward[a:b]

    def near(self, u: int, v: int, k: int) -> bool:
        return v in self.forward[u][:k]


def leap(values: np.ndarray, start: int, c: int) -> int:
    """Place of the first value from ``start`` on that is c or more."""
    return start + int(np.searchsorted(values[start:], c))


def leapfrog(sets: list[np.ndarray], counters: dict[str, int]) -> Iterator[int]:
    """Values in all sorted sets: whichever lags leaps to the largest value seen."""
    sets = sorted(sets, key=len)
    counters["intersections"] += 1
    if not len(sets[0]):
        return
    if len(sets) == 1:
        yield from sets[0].tolist()
        return
    at = [0] * len(sets)
    top, agree, k = int(sets[0][0]), 1, 1 % len(sets)
    while True:
        counters["leaps"] += 1
        at[k] = leap(sets[k], at[k], top)
        if at[k] == len(sets[k]):
            return
        v = int(sets[k][at[k]])
        agree = agree + 1 if v == top else 1
        top = v
        if agree == len(sets):
            yield v
            at[k] += 1
            if at[k] == len(sets[k]):
                return
            top, agree = int(sets[k][at[k]]), 1
        k = (k + 1) % len(sets)


@dataclass
class Cell:
    """The data of a cell: cyclic columns for each atom, forward and reverse lists for each clause."""

    atoms: dict[Edge, CyclicColumns]
    forward: dict[Item, dict[int, np.ndarray]]
    reverse: dict[Item, dict[int, np.ndarray]]
    counters: dict[str, int] = field(default_factory=lambda: {"leaps": 0, "intersections": 0, "bindings": 0, "clause_at": 0, "answers": 0})

    def ends(self, item: Item, x: str, binding: Mapping[str, int]) -> tuple[Callable[[], np.ndarray], int] | None:
        """Sorted candidates of an item for x (made when asked for) and how many rows they come from."""

        def value(t: Term) -> int | None:
            return binding.get(t.name) if isinstance(t, Var) else t

        if isinstance(item, Edge):
            columns = self.atoms[item]
            where = [k for k, t in enumerate(item.terms) if isinstance(t, Var) and t.name == x]
            bound = {k: v for k, t in enumerate(item.terms) if (v := value(t)) is not None}
            if len(where) == 1:
                return lambda: columns.candidates(bound, where[0]), columns.count(bound)
            turn, a, b = columns.range_for(bound)
            own = columns.sorted[turn][a:b]
            spots = [CyclicColumns._TURNS[turn].index(k) for k in where]
            same = own[np.all(own[:, spots] == own[:, spots[:1]], axis=1)]
            return lambda: np.unique(same[:, spots[0]]), len(same)
        if isinstance(item, Domain):
            own = np.array(sorted(self.forward[item]), np.int64)
            return lambda: own, len(own)
        source = isinstance(item.terms[0], Var) and item.terms[0].name == x
        other = value(item.terms[1] if source else item.terms[0])
        by = self.reverse[item] if source else self.forward[item]
        if other is None:
            own = np.array(sorted(self.forward[item] if source else self.reverse[item]), np.int64)
            return lambda: own, len(own)
        own = by.get(other, np.zeros(0, np.int64))
        return lambda: own, len(own)

    def search(self, pattern: Pattern, strategy: str, fixed: Sequence[str] = (), lonely: str = "last") -> Iterator[tuple[int, ...]]:
        """All answers by depth-first search; each partial binding chooses its next variable."""
        items = [i for i in pattern.items if not isinstance(i, Unlike)]
        unlike = [i.vars for i in pattern.items if isinstance(i, Unlike)]
        clause_vars = {v for c in pattern.clauses for v in c.vars}

        def grow(binding: dict[str, int]) -> Iterator[tuple[int, ...]]:
            if len(binding) == len(pattern.vars):
                self.counters["answers"] += 1
                yield tuple(binding[v] for v in pattern.vars)
                return
            able = [next(v for v in fixed if v not in binding)] if fixed else O.eligible(pattern, tuple(binding), strategy, lonely)
            options = {}
            for v in able:
                options[v] = [self.ends(i, v, binding) for i in items if v in i.vars]
            x = min(able, key=lambda v: (min(n for _, n in options[v]), pattern.vars.index(v)))
            if min(n for _, n in options[x]) == 0:
                return
            if x in clause_vars and not any(v in clause_vars for v in binding):
                self.counters["clause_at"] += len(binding)
            for value in leapfrog([make() for make, _ in options[x]], self.counters):
                binding[x] = value
                if all(binding[a] != binding[b] for a, b in unlike if a in binding and b in binding):
                    self.counters["bindings"] += 1
                    yield from grow(binding)
                del binding[x]

        yield from grow({})


def make_cell(pattern: Pattern, rows: Mapping[int, np.ndarray]) -> Cell:
    """A cell from the rows of each item (by its place in the pattern); constants are kept in the rows."""
    atoms: dict[Edge, CyclicColumns] = {}
    forward: dict[Item, dict[int, np.ndarray]] = {}
    reverse: dict[Item, dict[int, np.ndarray]] = {}

    def grouped(keys: np.ndarray, values: np.ndarray) -> dict[int, np.ndarray]:
        order = np.lexsort((values, keys))
        keys, values = keys[order], values[order]
        cut = np.flatnonzero(np.diff(keys)) + 1
        return {int(k[0]): v for k, v in zip(np.split(keys, cut), np.split(values, cut))} if len(keys) else {}

    for k, i in enumerate(pattern.items):
        own = rows.get(k, np.zeros((0, 3), np.int64))
        if isinstance(i, Edge):
            atoms[i] = CyclicColumns(own)
        elif isinstance(i, (Near, Domain)) or not isinstance(i, Unlike):
            forward[i] = grouped(own[:, 0], own[:, 1])
            reverse[i] = grouped(own[:, 1], own[:, 0])
    return Cell(atoms, forward, reverse)


#: Bindings of a batch, and keys up to which membership is looked up in a table of bits.
BATCH, DENSE = 1 << 18, 1 << 24


def search_batches(pattern: Pattern, rows: Mapping[int, np.ndarray], strategy: str = "guarded", fixed: Sequence[str] = ()) -> Iterator[np.ndarray] | None:
    """All answers of a cell in batches, a column for each variable: whole batches of bindings grow by one variable at a time.

    The order is chosen once for the cell, and for each variable the item with the fewest candidates on average
    proposes. None where a cell has too many values for keys of 64 bits.
    """
    tables: list[tuple[list[str], np.ndarray]] = []
    for k, i in enumerate(pattern.items):
        if not isinstance(i, Unlike):
            spots = {t.name: c for c, t in reversed(list(enumerate(i.terms))) if isinstance(t, Var)}
            own = rows.get(k, np.zeros((0, 3), np.int64))
            tables.append((list(spots), own[:, list(spots.values())]))
    values = np.unique(np.concatenate([t.ravel() for _, t in tables]))
    if (n := len(values) + 1) ** 3 >= 1 << 63:
        return None
    tables = [(names, np.searchsorted(values, t)) for names, t in tables]

    def keys(columns: Sequence[np.ndarray], size: int) -> np.ndarray:
        out = np.zeros(size, np.int64)
        for c in columns:
            out = out * n + c
        return out

    def project(table: tuple[list[str], np.ndarray], names: Sequence[str]) -> np.ndarray:
        return np.unique(keys([table[1][:, table[0].index(v)] for v in names], len(table[1])))

    bound: list[str] = []
    steps = []
    while len(bound) < len(pattern.vars):
        able = [next(v for v in fixed if v not in bound)] if fixed else O.eligible(pattern, tuple(bound), strategy, "last")
        ways = {}
        for x in able:
            for t in tables:
                if x in t[0]:
                    b = [v for v in t[0] if v in bound]
                    pairs = project(t, [*b, x])
                    ways.setdefault(x, []).append((len(pairs) / max(1, len(np.unique(pairs // n))), b, pairs))
        x = min(able, key=lambda v: (min(w[0] for w in ways[v]), pattern.vars.index(v)))
        first, *others = sorted(ways[x], key=lambda w: w[0])
        tests = [(b, np.bincount(p, minlength=n ** (len(b) + 1)) > 0 if n ** (len(b) + 1) <= DENSE else p) for _, b, p in others]
        unlike = [next(v for v in i.vars if v != x) for i in pattern.items if isinstance(i, Unlike) and x in i.vars and len(set(i.vars) - {x} - set(bound)) == 0]
        steps.append((x, first[1], first[2] // n, first[2] % n, tests, unlike))
        bound.append(x)

    def grow(level: int, held: dict[str, np.ndarray], size: int) -> Iterator[np.ndarray]:
        if level == len(steps):
            yield np.stack([values[held[v]] for v in pattern.vars], axis=1)
            return
        x, b, heads, tails, tests, unlike = steps[level]
        asked = keys([held[v] for v in b], size)
        start = np.searchsorted(heads, asked)
        count = np.searchsorted(heads, asked, "right") - start
        total = np.concatenate([[0], np.cumsum(count)])
        a = 0
        while a < size:
            e = max(a + 1, int(np.searchsorted(total, total[a] + BATCH, "right")) - 1)
            of = np.repeat(np.arange(a, e), count[a:e])
            new = tails[start[of] + np.arange(len(of)) - (total[of] - total[a])]
            a = e
            keep = np.ones(len(of), bool)
            for v in unlike:
                keep &= held[v][of] != new
            for names, known in tests:
                key = keys([*(held[v][of] for v in names), new], len(of))
                if known.dtype == bool:
                    keep &= known[key]
                elif len(known):
                    keep &= known[np.minimum(np.searchsorted(known, key), len(known) - 1)] == key
                else:
                    keep[:] = False
            if keep.any():
                of, new = of[keep], new[keep]
                yield from grow(level + 1, {**{v: c[of] for v, c in held.items()}, x: new}, len(new))

    return grow(0, {}, 1)
