"""Constraint graphs, size bounds by linear programs, and guarantees."""

from __future__ import annotations

import math
from collections.abc import Mapping, Sequence
from dataclasses import dataclass

from nearpattern.plans.model import Domain, Edge, Item, Mutual, Near, Pattern, Var


class ConstraintGraph:
    """One arc x -> y for each clause near(x, k, y) with two variables; mutual clauses give both arcs."""

    def __init__(self, pattern: Pattern) -> None:
        self.nodes = pattern.vars
        self.arcs: list[tuple[str, str]] = []
        for i in pattern.items:
            if isinstance(i, (Near, Mutual)) and isinstance(i.x, Var) and isinstance(i.y, Var):
                self.arcs.append((i.x.name, i.y.name))
                if isinstance(i, Mutual):
                    self.arcs.append((i.y.name, i.x.name))

    def reachable(self, start: str) -> set[str]:
        """Nodes at the end of a path of one arc or more."""
        found: set[str] = set()
        todo = [start]
        while todo:
            at = todo.pop()
            for a, b in self.arcs:
                if a == at and b not in found:
                    found.add(b)
                    todo.append(b)
        return found

    def is_acyclic(self) -> bool:
        return all(n not in self.reachable(n) for n in self.nodes)

    def cyclic_arcs(self) -> list[tuple[str, str]]:
        return [(a, b) for a, b in self.arcs if a in self.reachable(b)]

    def sources(self) -> list[str]:
        """Nodes that no other node reaches."""
        ahead = {n: self.reachable(n) for n in self.nodes}
        return [n for n in self.nodes if not any(n in ahead[m] for m in self.nodes if m != n)]

    def components(self) -> list[set[str]]:
        """Strongly connected components, sources first."""
        ahead = {n: self.reachable(n) for n in self.nodes}
        parts: list[set[str]] = []
        for n in self.nodes:
            if not any(n in p for p in parts):
                parts.append({n} | {m for m in ahead[n] if n in ahead[m]})
        before = lambda p: sum(any(n in ahead[m] for n in p) for q in parts if q is not p for m in q)
        return sorted(parts, key=before)

    def source_components(self) -> list[set[str]]:
        ahead = {n: self.reachable(n) for n in self.nodes}
        return [p for p in self.components() if not any(n in ahead[m] for n in p for m in self.nodes if m not in p)]

    def two_cycles(self) -> set[frozenset[str]]:
        return {frozenset((a, b)) for a, b in self.arcs if (b, a) in self.arcs}

    def single_two_cycle(self) -> bool:
        """All arcs on cycles belong to one cycle of two nodes, and no arc leaves that cycle."""
        pairs = {frozenset(arc) for arc in self.cyclic_arcs()}
        if len(pairs) != 1 or not pairs <= self.two_cycles():
            return False
        (cycle,) = pairs
        return not any(a in cycle and b not in cycle for a, b in self.arcs)

    def each_two_cycle_targeted(self) -> bool:
        """All cycles have length two, and each has a node that a clause from outside it targets, but for one at most."""
        if {frozenset(arc) for arc in self.cyclic_arcs()} - self.two_cycles():
            return False
        free = [c for c in self.two_cycles() if not any(b in c and a not in c for a, b in self.arcs)]
        return bool(self.two_cycles()) and len(free) <= 1


def simplex(cost: Sequence[float], rows: Sequence[tuple[Sequence[float], float]]) -> tuple[float, list[float]]:
    """Minimum of cost * w over w >= 0 with row * w >= bound for each row; costs are not negative.

    Solved through the dual, whose start (all zero) is feasible, by Bland's rule.
    """
    n, m = len(cost), len(rows)
    width = m + n + 1
    table = [[rows[j][0][i] for j in range(m)] + [1.0 if i == k else 0.0 for k in range(n)] + [float(cost[i])] for i in range(n)]
    goal = [-float(b) for _, b in rows] + [0.0] * (n + 1)
    basis = [m + i for i in range(n)]
    while True:
        enter = next((j for j in range(width - 1) if goal[j] < -1e-10), None)
        if enter is None:
            break
        ratios = [(table[i][-1] / table[i][enter], basis[i], i) for i in range(n) if table[i][enter] > 1e-10]
        if not ratios:
            raise ValueError("no weights satisfy the rows")
        least = min(r[0] for r in ratios)
        _, _, leave = min((b, b, i) for r, b, i in ratios if r <= least + 1e-12)
        p = table[leave][enter]
        table[leave] = [x / p for x in table[leave]]
        for i in range(n):
            if i != leave and abs(table[i][enter]) > 1e-14:
                f = table[i][enter]
                table[i] = [x - f * y for x, y in zip(table[i], table[leave])]
        f = goal[enter]
        goal = [x - f * y for x, y in zip(goal, table[leave])]
        basis[leave] = enter
    return goal[-1], [goal[m + i] for i in range(n)]


@dataclass(frozen=True)
class Bound:
    """log2 of the bound, the bound, and the weight of each item (domain weights last)."""

    rho: float
    size: float
    weights: dict[str, float]


def _solve(pattern: Pattern, atom_log: Mapping[Item, float], clause_log: Mapping[Item, float], domain_log: float | None) -> Bound:
    atoms = list(pattern.edges)
    clauses = [i for i in pattern.items if isinstance(i, Near)]
    graph = ConstraintGraph(pattern)
    cyclic = set(graph.cyclic_arcs())
    domains = [c for c in clauses if isinstance(c.x, Var)] if domain_log is not None else []
    columns: list[tuple[str, Item]] = [("atom", a) for a in atoms] + [("clause", c) for c in clauses] + [("domain", c) for c in domains]
    cost = [atom_log[i] if kind == "atom" else clause_log[i] if kind == "clause" else float(domain_log or 0) for kind, i in columns]
    anchors = lambda kind, i, x: (kind == "atom" and x in i.vars) or (kind == "domain" and i.x.name == x)
    rows = []
    for x in pattern.vars:
        covers = [float(anchors(kind, i, x) or (kind == "clause" and isinstance(i.y, Var) and i.y.name == x)) for kind, i in columns]
        rows.append((covers, 1.0))
    for c in clauses:
        if isinstance(c.x, Var) and isinstance(c.y, Var) and (c.x.name, c.y.name) in cyclic:
            rows.append(([float(anchors(kind, i, c.x.name)) - float(kind == "clause" and i == c) for kind, i in columns], 0.0))
    rho, weights = simplex(cost, rows)
    return Bound(rho, 2.0**rho, {f"{kind} {i}": w for (kind, i), w in zip(columns, weights)})


def _expanded(pattern: Pattern) -> Pattern:
    from nearpattern.plans.normalize import dedupe, expand_mutual

    kept = tuple(i for i in expand_mutual(pattern).items if not isinstance(i, Domain))
    return dedupe(Pattern(kept))


def size_bound(pattern: Pattern, n: float, d: float | None = None) -> Bound:
    """Largest number of answers over graphs with n edges; with d, also for clauses whose source no atom mentions."""
    p = _expanded(pattern)
    return _solve(p, {a: math.log2(n) for a in p.edges}, {c: math.log2(c.k) for c in p.items if isinstance(c, Near)}, None if d is None else math.log2(d))


def cover_bound(pattern: Pattern, sizes: Mapping[Edge, float]) -> Bound:
    """The fractional edge cover bound of the atoms alone."""
    p = Pattern(pattern.edges)
    return _solve(p, {a: math.log2(max(1.0, sizes[a])) for a in p.edges}, {}, None)


def instance_bound(pattern: Pattern, sizes: Mapping[Edge, float], d: float | None = None) -> Bound:
    """The bound with the true number of edges that match each atom."""
    p = _expanded(pattern)
    return _solve(p, {a: math.log2(max(1.0, sizes[a])) for a in p.edges}, {c: math.log2(c.k) for c in p.items if isinstance(c, Near)}, None if d is None else math.log2(d))


def guarantee(pattern: Pattern, strategy: str) -> str | None:
    """The class of patterns for which a strategy is worst-case optimal: 'plain', 'acyclic', 'single_two_cycle', 'targeted_two_cycles' (unproved), or None."""
    p = _expanded(pattern)
    if not p.clauses:
        return "plain"
    if strategy not in ("guarded", "component"):
        return None
    graph = ConstraintGraph(p)
    if graph.is_acyclic():
        return "acyclic"
    if graph.single_two_cycle():
        return "single_two_cycle"
    return "targeted_two_cycles" if graph.each_two_cycle_targeted() else None
