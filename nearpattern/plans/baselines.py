"""The strategies that the clause-inside-join strategies are compared with."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearpattern.plans import levels as L
from nearpattern.plans import normalize as N
from nearpattern.plans.model import Domain, Edge, Item, Near, Pattern, Unlike, UnsupportedPattern, Within
from nearpattern.plans.relations import count_items, relation
from nearpattern.plans.store import Store
from nearpattern.sources.tables import stage


def classify(clauses: list[Item], bound: set[str]) -> tuple[list[Item], list[Item], list[Item]]:
    """Clauses with both ends bound, with one, with none (constants count as bound)."""
    groups: tuple[list[Item], list[Item], list[Item]] = ([], [], [])
    for c in clauses:
        groups[min(2, sum(v not in bound for v in c.vars))].append(c)
    return groups


def postpone_order(pattern: Pattern) -> list[tuple[str, Item]]:
    """What the postponed phase does, in order: ('filter' or 'extend', clause)."""
    bound = {v for e in pattern.edges for v in e.vars}
    weight = lambda c: -max((sum(v in e.vars for e in pattern.edges) for v in c.vars), default=0)
    left = sorted((i for i in pattern.items if isinstance(i, (Near, Within))), key=weight)
    steps: list[tuple[str, Item]] = []
    while left:
        both, one, none = classify(left, bound)
        if both:
            steps += [("filter", c) for c in both]
            left = [c for c in left if c not in both]
        elif one:
            steps.append(("extend", one[0]))
            bound |= set(one[0].vars)
            left.remove(one[0])
        else:
            raise UnsupportedPattern(f"a clause isn't connected to the atoms: {none[0]}")
    return steps


#: Answers of a component of atoms, estimated, from which it is divided.
LARGE = 10_000_000


def atom_blocks(pattern: Pattern, size: Callable[[list[Edge]], float] = len, most: float = 0) -> list[Pattern]:
    """The atoms in blocks that are answered apart: components, and of a component above ``most`` the parts that hang together by one variable only.

    Only a variable that no clause mentions divides, and only where clauses mention both sides; of several, the one
    that leaves the smallest largest side. A block keeps the variables of the head, of clauses and of other blocks.
    """
    ends = {v for i in pattern.items if not isinstance(i, Edge) for v in i.vars}

    def parts(edges: list[Edge], cut: str = "") -> list[list[Edge]]:
        groups: list[list[Edge]] = []
        for e in edges:
            own = set(e.vars) - {cut}
            joined = [g for g in groups if own & {v for f in g for v in f.vars}]
            groups = [g for g in groups if g not in joined] + [[*(f for g in joined for f in g), e]]
        return groups

    found: list[list[Edge]] = []
    for component in parts(list(pattern.edges)):
        ways = [[component]]
        if size(component) > most:
            for v in dict.fromkeys(v for e in component for v in e.vars if v not in ends):
                sides = parts(component, v)
                if sum(any(w in ends for e in g for w in e.vars) for g in sides) > 1:
                    ways.append(sides)
        split = min(ways, key=lambda sides: max(map(size, sides)))
        found += split
    out = []
    for k, g in enumerate(found):
        names = dict.fromkeys(v for e in g for v in e.vars)
        used = ends | set(pattern.head) | {v for j, o in enumerate(found) if j != k for e in o for v in e.vars}
        kept = tuple(v for v in names if v in used)
        out.append(Pattern(tuple(g), kept if kept and len(kept) < len(names) else ()))
    return out


def eval_postpone(store: Store, pattern: Pattern, options: L.Options = L.Options(strategy="free")) -> DataFrame:
    """Answers the atoms to the end, then filters and extends with the clauses.

    The atoms' answers stay in blocks (their product is never made): a clause between two blocks joins them.
    A pattern without atoms, or with a clause that they don't reach, is unsupported.
    """
    if N.never(pattern):
        return L._empty(store, pattern)
    full = N.dedupe(N.expand_mutual(N.orient(N.validate(pattern, store.lengths, store.reach))))
    if not full.edges:
        raise UnsupportedPattern("no atoms")
    left = [c for _, c in postpone_order(full)]
    counts = count_items(store, list(full.edges))

    def size(edges: list[Edge]) -> float:
        """Answers of connected atoms, by average rows."""
        rest = [e for e in edges if e.vars]
        if not rest:
            return 0
        first = min(rest, key=lambda e: counts[e].n)
        rows, bound = float(counts[first].n), set(first.vars)
        rest.remove(first)
        while rest:
            each = lambda e: counts[e].n / max(1, counts[e].distinct.get(frozenset(e.vars) & bound, 1))
            e = min(rest, key=lambda e: (not bound & set(e.vars), each(e)))
            rows, bound = rows * each(e), bound | set(e.vars)
            rest.remove(e)
        return rows

    frames = [L.evaluate(store, p, replace(options, order=())) for p in atom_blocks(full, size, LARGE)]

    def together(some: list[DataFrame]) -> None:
        """Some of the frames become one."""
        rest = [f for f in frames if all(f is not g for g in some)]
        out, some = some[0], some[1:]
        while some:
            f = next((g for g in some if set(g.columns) & set(out.columns)), some[0])
            some = [g for g in some if g is not f]
            shared = [v for v in f.columns if v in out.columns]
            out = out.join(f, shared) if shared else out.crossJoin(f)
        frames[:] = [*rest, out]

    while left:
        # Filters of a block come first; each clause between blocks may make others filters.
        c = min(left, key=lambda c: not any(set(c.vars) <= set(f.columns) for f in frames))
        left.remove(c)
        rows = relation(store, c)
        own = [f for f in frames if set(c.vars) & set(f.columns)]
        inside = next((f for f in own if set(c.vars) <= set(f.columns)), None)
        if not c.vars:
            frames[0] = frames[0].where(F.lit(not rows.isEmpty()))
        elif inside is not None:
            frames = [f.join(rows, list(c.vars), "left_semi") if f is inside else f for f in frames]
        else:
            frames = [f.join(rows, [v for v in c.vars if v in f.columns]) if f is own[0] else f for f in frames]
            together([f for f in frames if set(c.vars) & set(f.columns)])
    together(list(frames))
    out = frames[0]
    for i in full.items:
        if isinstance(i, Unlike):
            out = out.where(F.col(i.vars[0]) != F.col(i.vars[1]))
    return L._finish(out, pattern)


def eval_materialized(store: Store, pattern: Pattern, options: L.Options = L.Options(strategy="free"), seconds: dict[str, float] | None = None) -> DataFrame:
    """Copies each clause's k-prefix and sorts it both ways first, then joins it like any other relation."""
    began = time.time()
    full = N.dedupe(N.expand_mutual(N.orient(N.validate(pattern, store.lengths, store.reach))))
    near = dict(store.near)
    items: list[Item] = []
    for j, i in enumerate(full.items):
        if isinstance(i, Near):
            prefix = store.relation(i.rel).where(F.col("rank") <= i.k)
            for order in (("u", "v"), ("v", "u")):
                near[f"{i.rel}#{j}{order[0]}"] = stage(prefix.repartitionByRange(*order).sortWithinPartitions(*order), "prefix")
            items.append(replace(i, rel=f"{i.rel}#{j}u"))
        else:
            items.append(i)
    if seconds is not None:
        seconds["materialize"] = time.time() - began
    copy = replace(store, near=near, cache={}, lengths={}, reach={})
    return L.evaluate(copy, Pattern(tuple(items), pattern.head), options)


def eval_pairwise(store: Store, pattern: Pattern) -> DataFrame:
    """A tree of two-way joins over atoms and clauses, each next the one with the fewest counted rows for a row so far; Catalyst decides the rest."""
    if N.never(pattern):
        return L._empty(store, pattern)
    full = N.normalize(pattern, store.lengths, reach=store.reach)
    if not L._ground(store, full):
        return L._empty(store, pattern)
    left = [i for i in full.items if i.vars and not isinstance(i, Unlike)]
    left.sort(key=lambda i: not isinstance(i, Edge))
    first = left.pop(0)
    out = relation(store, first)
    counts = count_items(store, [first, *left]) if len(left) > 2 else {}

    def rows_each(i: Item) -> float:
        shared = frozenset(i.vars) & frozenset(out.columns)
        if not shared:
            return float("inf")
        return counts[i].n / max(1, counts[i].distinct[shared]) * (len(shared) < len(i.vars)) if counts else 0

    while left:
        near = min(left, key=rows_each)
        left.remove(near)
        shared = [v for v in near.vars if v in out.columns]
        rows = relation(store, near)
        out = out.join(rows, shared) if shared else out.crossJoin(rows)
    for i in full.items:
        if isinstance(i, Unlike):
            out = out.where(F.col(i.vars[0]) != F.col(i.vars[1]))
    return L._finish(out, pattern)


def reference_answers(edges: set[tuple[int, int, int]], lists: dict[str, dict[int, list[int]]], pattern: Pattern, numbers: dict[str, dict[int, float]] | None = None) -> set[tuple[int, ...]]:
    """Brute force over all assignments of the pattern's nodes, for small tests. Undirected clauses hold in the direction chosen without counts."""
    from nearpattern.plans.model import Mutual, Var

    pattern = N.orient(pattern)

    def value(t, a):
        return a[t.name] if isinstance(t, Var) else t

    def near(c, x, y) -> bool:
        return y in lists.get(c.rel, {}).get(x, [])[: c.k]

    def holds(i, a) -> bool:
        if isinstance(i, Edge):
            return tuple(value(t, a) for t in i.terms) in edges
        if isinstance(i, Domain):
            return value(i.x, a) in lists.get(i.rel, {})
        x, y = (value(t, a) for t in i.terms)
        if isinstance(i, Near):
            return near(i, x, y)
        if isinstance(i, Mutual):
            return near(i, x, y) and near(i, y, x)
        if isinstance(i, Within):
            n = (numbers or {})[i.rel]
            return x != y and x in n and y in n and abs(n[x] - n[y]) <= i.d
        return x != y

    nodes = {v for e in edges for v in e} | {n for by in lists.values() for u, vs in by.items() for n in (u, *vs)} | {n for by in (numbers or {}).values() for n in by}
    found = [{}]
    for v in pattern.vars:
        grown = [{**a, v: n} for a in found for n in nodes]
        found = [a for a in grown if all(holds(i, a) for i in pattern.items if v in i.vars and all(w in a for w in i.vars))]
    found = [a for a in found if all(holds(i, a) for i in pattern.items if not i.vars)]
    return {tuple(a[v] for v in pattern.head) for a in found}
