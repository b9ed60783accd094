"""Which variable to bind next."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from nearpattern.plans.bounds import ConstraintGraph
from nearpattern.plans.model import Near, Pattern, PatternError, Var

STRATEGIES = ("free", "guarded", "component")


def live_pattern(pattern: Pattern, bound: Sequence[str]) -> Pattern:
    """The items that still relate two unbound variables, which make the current constraint graph."""
    return Pattern(tuple(i for i in pattern.items if not any(v in bound for v in i.vars) or not isinstance(i, Near)))


def eligible(pattern: Pattern, bound: Sequence[str], strategy: str, lonely: str = "last") -> list[str]:
    """Variables that a strategy allows next.

    free: all. guarded: targets of clauses with both ends unbound wait. component:
    when every variable is such a target, only source components may go. Lonely
    variables wait for all others unless ``lonely`` is 'eager'.
    """
    if strategy not in STRATEGIES:
        raise PatternError(f"unknown strategy: {strategy}")
    single = set(pattern.lonely()) if lonely == "last" else set()
    left = [v for v in pattern.vars if v not in bound and v not in single] or [v for v in pattern.vars if v not in bound]
    if strategy == "free":
        return left
    arcs = [(i.x.name, i.y.name) for i in pattern.items if isinstance(i, Near) and isinstance(i.x, Var) and isinstance(i.y, Var) and i.x.name not in bound and i.y.name not in bound]
    held = {b for _, b in arcs}
    ready = [v for v in left if v not in held]
    if ready or strategy == "guarded":
        return ready or left
    graph = ConstraintGraph(Pattern(tuple(i for i in pattern.items if isinstance(i, Near) and not any(v in bound for v in i.vars))))
    first = {v for c in graph.source_components() for v in c}
    return [v for v in left if v in first] or left


def order_topological(pattern: Pattern) -> list[str]:
    """A fixed order that puts the source of each clause before its target (acyclic clauses)."""
    graph = ConstraintGraph(pattern)
    if not graph.is_acyclic():
        raise PatternError("the clauses form a cycle")
    order: list[str] = []
    while len(order) < len(pattern.vars):
        ready = [v for v in pattern.vars if v not in order and not any(b == v and a not in order for a, b in graph.arcs)]
        order.append(ready[0])
    return order


def trace_fraction(pattern: Pattern, order: Sequence[str]) -> float:
    """Share of the variables bound by the time the first variable of a clause is."""
    in_clause = {v for c in pattern.clauses for v in c.vars}
    first = next((k for k, v in enumerate(order) if v in in_clause), len(order))
    return first / len(order)


def least(costs: Mapping[str, float], order: Sequence[str]) -> str:
    """The cheapest; of equal ones the first in the pattern."""
    return min(costs, key=lambda v: (costs[v], order.index(v)))
