"""Patterns: edge atoms and similarity clauses over variables and constants."""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass(frozen=True, order=True)
class Var:
    name: str

    def __repr__(self) -> str:
        return f"?{self.name}"


Term = Var | int


class PatternError(ValueError):
    """A pattern that no strategy may answer."""


class UnsupportedPattern(PatternError):
    """A pattern that one strategy can't answer."""


class Item:
    """An atom or a clause: a relation over its terms."""

    @property
    def terms(self) -> tuple[Term, ...]:
        raise NotImplementedError

    @property
    def vars(self) -> tuple[str, ...]:
        """Names of its variables, each once, in order."""
        return tuple(dict.fromkeys(t.name for t in self.terms if isinstance(t, Var)))


@dataclass(frozen=True)
class Edge(Item):
    s: Term
    p: Term
    o: Term

    @property
    def terms(self) -> tuple[Term, ...]:
        return self.s, self.p, self.o


@dataclass(frozen=True)
class Near(Item):
    """y is among the k nearest of x."""

    x: Term
    k: int
    y: Term
    rel: str = "vec"

    @property
    def terms(self) -> tuple[Term, ...]:
        return self.x, self.y


@dataclass(frozen=True)
class Mutual(Item):
    """Near both ways."""

    x: Term
    k: int
    y: Term
    rel: str = "vec"

    @property
    def terms(self) -> tuple[Term, ...]:
        return self.x, self.y


@dataclass(frozen=True)
class Either(Item):
    """Near in the direction that the planner chooses; the answers may depend on it."""

    x: Term
    k: int
    y: Term
    rel: str = "vec"

    @property
    def terms(self) -> tuple[Term, ...]:
        return self.x, self.y


@dataclass(frozen=True)
class Within(Item):
    """x and y differ and lie at most d apart."""

    x: Term
    d: float
    y: Term
    rel: str = "price"

    @property
    def terms(self) -> tuple[Term, ...]:
        return self.x, self.y


@dataclass(frozen=True)
class Domain(Item):
    """x is a node that has a list in a neighbour relation."""

    x: Term
    rel: str = "vec"

    @property
    def terms(self) -> tuple[Term, ...]:
        return (self.x,)


@dataclass(frozen=True)
class Unlike(Item):
    """x and y are different nodes; only a filter."""

    x: Var
    y: Var

    @property
    def terms(self) -> tuple[Term, ...]:
        return self.x, self.y


@dataclass(frozen=True)
class Pattern:
    items: tuple[Item, ...]
    select: tuple[str, ...] = field(default=())

    @property
    def vars(self) -> tuple[str, ...]:
        return tuple(dict.fromkeys(v for i in self.items for v in i.vars))

    @property
    def head(self) -> tuple[str, ...]:
        return self.select or self.vars

    @property
    def edges(self) -> tuple[Edge, ...]:
        return tuple(i for i in self.items if isinstance(i, Edge))

    @property
    def clauses(self) -> tuple[Item, ...]:
        return tuple(i for i in self.items if isinstance(i, (Near, Mutual, Either, Within)))

    def lonely(self) -> tuple[str, ...]:
        """Variables that occur exactly once."""
        seen = [t.name for i in self.items for t in i.terms if isinstance(t, Var)]
        return tuple(v for v in self.vars if seen.count(v) == 1)


def pattern(*items: Item, select: tuple[str, ...] = ()) -> Pattern:
    return Pattern(tuple(items), select)
