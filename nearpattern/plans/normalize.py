"""Rewrites of a pattern before planning."""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import replace

from nearpattern.plans.bounds import ConstraintGraph
from nearpattern.plans.model import Domain, Edge, Either, Item, Mutual, Near, Pattern, PatternError, Var, Within


def validate(pattern: Pattern, limits: Mapping[str, int] | None = None, reach: Mapping[str, float] | None = None) -> Pattern:
    """Checks ends, k, d and the head; equal constants are legal and have no answer.

    ``limits`` are the neighbours that relations hold, ``reach`` the largest distances that distance lists hold.
    """
    if not pattern.items:
        raise PatternError("an empty pattern")
    for c in pattern.clauses:
        if isinstance(c.x, Var) and c.x == c.y:
            raise PatternError(f"a clause needs two different variables: {c}")
        if isinstance(c, Within):
            if c.d < 0:
                raise PatternError(f"a distance can't be negative: {c}")
            if reach and c.d > reach.get(c.rel, c.d):
                raise PatternError(f"{c.rel} holds distances up to {reach[c.rel]}: {c}")
            continue
        if c.k < 1:
            raise PatternError(f"k must be 1 or more: {c}")
        if limits and c.rel in limits and c.k > limits[c.rel]:
            raise PatternError(f"{c.rel} holds {limits[c.rel]} neighbours: {c}")
    if unknown := [v for v in pattern.select if v not in pattern.vars]:
        raise PatternError(f"the head names variables that don't occur: {unknown}")
    return pattern


def never(pattern: Pattern) -> bool:
    """Does a clause ask a constant to be near itself?"""
    return any(not isinstance(c.x, Var) and c.x == c.y for c in pattern.clauses)


def expand_mutual(pattern: Pattern) -> Pattern:
    out: list[Item] = []
    for i in pattern.items:
        out += [Near(i.x, i.k, i.y, i.rel), Near(i.y, i.k, i.x, i.rel)] if isinstance(i, Mutual) else [i]
    return replace(pattern, items=tuple(out))


def dedupe(pattern: Pattern) -> Pattern:
    """Equal items once; of clauses on the same ends only the strictest."""
    best: dict[object, Item] = {}
    for i in pattern.items:
        if isinstance(i, (Near, Mutual, Within)):
            key: object = (type(i), i.x, i.y, i.rel)
            old = best.get(key)
            strict = "d" if isinstance(i, Within) else "k"
            if old is None or getattr(i, strict) < getattr(old, strict):
                best[key] = i
        else:
            best.setdefault(i, i)
    return replace(pattern, items=tuple(best.values()))


def orient(pattern: Pattern, sizes: Mapping[str, float] | None = None) -> Pattern:
    """Each undirected clause gets the direction that closes no cycle; of two such, from the variable with fewer candidates.

    Approximate: the other direction can have other answers.
    """
    items = [i for i in pattern.items if not isinstance(i, Either)]
    for c in (i for i in pattern.items if isinstance(i, Either)):
        ways = [Near(c.x, c.k, c.y, c.rel), Near(c.y, c.k, c.x, c.rel)]

        def cost(way: Near) -> tuple[bool, bool, float]:
            trial = Pattern((*items, way))
            anchored = any(isinstance(i, Edge) and isinstance(way.x, Var) and way.x.name in i.vars for i in items) or not isinstance(way.x, Var)
            size = (sizes or {}).get(way.x.name, 0.0) if isinstance(way.x, Var) else 0.0
            return not ConstraintGraph(trial).is_acyclic(), not anchored, size

        items.append(min(ways, key=cost))
    return replace(pattern, items=tuple(items))


def add_domain(pattern: Pattern) -> Pattern:
    """A domain item for each clause source that no atom mentions."""
    anchored = {v for i in pattern.items if isinstance(i, (Edge, Domain)) for v in i.vars}
    extra: dict[str, Domain] = {}
    for c in pattern.clauses:
        if isinstance(c, (Near, Within)) and isinstance(c.x, Var) and c.x.name not in anchored:
            extra.setdefault(c.x.name, Domain(c.x, c.rel))
    return replace(pattern, items=(*pattern.items, *extra.values()))


def normalize(pattern: Pattern, limits: Mapping[str, int] | None = None, sizes: Mapping[str, float] | None = None, reach: Mapping[str, float] | None = None) -> Pattern:
    return add_domain(dedupe(expand_mutual(orient(validate(pattern, limits, reach), sizes))))
