"""The experiments' patterns on the given tables."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

from nearpattern.plans.model import Edge, Either, Mutual, Near, Pattern, Unlike, Var, Within, pattern
from nearpattern.plans.ordering import order_topological
from nearpattern.sources.graph import PREDICATES as P
from nearpattern.sources.graph import node_id

Q = Var
DEFAULT_K = 10


def q1(k: int = DEFAULT_K, brand: int = 2, event: str = "purchase", mutual: bool = False) -> Pattern:
    """Two patterns linked by a clause: pictures of a brand's parts, and what users did."""
    clause = Mutual if mutual else Near
    return pattern(Edge(Q("p"), P["pictured"], Q("x")), Edge(Q("p"), P["has_brand"], node_id("brand", brand)), clause(Q("x"), k, Q("y")), Edge(Q("u"), P[event], Q("y")))


def q1_either(k: int = DEFAULT_K, brand: int = 2, event: str = "purchase") -> Pattern:
    a, b, c, d = q1(k, brand, event).items
    return pattern(a, b, Either(Q("x"), k, Q("y")), d)


def q2(k: int = DEFAULT_K, brand: int = 2, event: str = "purchase", label: int = 3, mutual: bool = False, closed: bool = False) -> Pattern:
    """A path of three patterns, with one-way or mutual clauses, or closed to a triangle. The user is projected away."""
    clause = Mutual if mutual else Near
    items = [Edge(Q("p"), P["pictured"], Q("x")), Edge(Q("p"), P["has_brand"], node_id("brand", brand)), clause(Q("x"), k, Q("y")), Edge(Q("u"), P[event], Q("y")), clause(Q("y"), k, Q("z")), Edge(Q("z"), P["has_label"], node_id("label", label))]
    if closed:
        items.append(Near(Q("z"), k, Q("x")))
    return pattern(*items, select=("p", "x", "y", "z"))


def q3(k: int = DEFAULT_K, event: str = "purchase", nation: int | None = None, region: int | None = None, label: int | None = None) -> Pattern:
    """Two like vectors of one user by one predicate; optionally users of a nation or region, or a first vector with a label."""
    items = [Edge(Q("u"), P["account"], Q("c")), Edge(Q("u"), P[event], Q("y")), Edge(Q("u"), P[event], Q("y2")), Near(Q("y"), k, Q("y2"))]
    if nation is not None:
        items.append(Edge(Q("c"), P["in_nation"], node_id("nation", nation)))
    if region is not None:
        items += [Edge(Q("c"), P["in_nation"], Q("n")), Edge(Q("n"), P["in_region"], node_id("region", region))]
    if label is not None:
        items.append(Edge(Q("y"), P["has_label"], node_id("label", label)))
    return pattern(*items)


def q3_orders(k: int = DEFAULT_K, brand: int | None = None, nation: int | None = None) -> Pattern:
    """The same shape over orders: two parts of an order with like pictures; optionally a brand's parts, or customers of a nation."""
    items = [Edge(Q("o"), P["contains"], Q("p")), Edge(Q("o"), P["contains"], Q("p2")), Edge(Q("p"), P["pictured"], Q("y")), Edge(Q("p2"), P["pictured"], Q("y2")), Near(Q("y"), k, Q("y2"))]
    if brand is not None:
        items.append(Edge(Q("p"), P["has_brand"], node_id("brand", brand)))
    if nation is not None:
        items += [Edge(Q("c"), P["placed"], Q("o")), Edge(Q("c"), P["in_nation"], node_id("nation", nation))]
    return pattern(*items)


def q3_next(k: int = DEFAULT_K, label: int | None = None, source: bool = True) -> Pattern:
    """The same shape over successors: like vectors that follow one vector; optionally with a label on the one or the first."""
    items = [_next("x", "y"), _next("x", "y2"), Near(Q("y"), k, Q("y2"))]
    if label is not None:
        items.append(Edge(Q("x" if source else "y"), P["has_label"], node_id("label", label)))
    return pattern(*items)


def with_lonely(p: Pattern) -> Pattern:
    """The same with an atom of two lonely variables about y."""
    return pattern(*p.items, Edge(Q("y"), Q("l1"), Q("l2")))


def q4(k: int = DEFAULT_K, event: str = "purchase", event2: str = "view", same_user: bool = False) -> Pattern:
    """Like vectors that share all atoms."""
    u2 = Q("u") if same_user else Q("u2")
    return pattern(Edge(Q("u"), P[event], Q("y")), Edge(u2, P[event2], Q("y")), Edge(Q("u"), P[event], Q("y2")), Edge(u2, P[event2], Q("y2")), Near(Q("y"), k, Q("y2")))


def q5(k: int = DEFAULT_K, event: str = "purchase", nation: int | None = None) -> Pattern:
    """Q3 with an atom of two lonely variables."""
    return with_lonely(q3(k, event, nation))


def _next(a: str, b: str) -> Edge:
    return Edge(Q(a), P["next"], Q(b))


def diamond_plain() -> Pattern:
    return pattern(_next("x", "y"), _next("x", "z"), _next("y", "z"), _next("y", "w"), _next("z", "w"))


def diamond_similar(k: int = DEFAULT_K) -> Pattern:
    return pattern(_next("x", "y"), _next("x", "z"), Mutual(Q("y"), k, Q("z")), _next("y", "w"), Mutual(Q("z"), k, Q("w")))


def two_hop(k: int | None = None) -> Pattern:
    return pattern(_next("x", "y"), _next("y", "z"), *([Mutual(Q("y"), k, Q("z"))] if k else []))


def closing_clause(k: int = DEFAULT_K) -> Pattern:
    """Two hops whose ends are near. Binding x before z leaves k candidates for z; z before x leaves any number for x."""
    return pattern(_next("x", "y"), _next("y", "z"), Near(Q("x"), k, Q("z")))


CLOSING_GOOD, CLOSING_BAD = ("y", "x", "z"), ("y", "z", "x")
CLOSING_TOPOLOGICAL = tuple(order_topological(closing_clause()))


def triangle() -> Pattern:
    return pattern(_next("x", "y"), _next("y", "z"), _next("z", "x"))


def nearest_same_nation(k: int = 1) -> Pattern:
    return pattern(Near(Q("s"), k, Q("s2"), "acct"), Edge(Q("s"), P["in_nation"], Q("n")), Edge(Q("s2"), P["in_nation"], Q("n")))


def similar_docs(k: int = 5, lang: int = 4) -> Pattern:
    """Like documents of one language from different sources (languages by dense rank: de, en, es, fr)."""
    g = node_id("lang", lang)
    return pattern(Near(Q("d"), k, Q("d2"), "doc"), Edge(Q("d"), P["doc_lang"], g), Edge(Q("d2"), P["doc_lang"], g), Edge(Q("d"), P["doc_source"], Q("r")), Edge(Q("d2"), P["doc_source"], Q("r2")), Unlike(Q("r"), Q("r2")))


def similar_parts_nation(k: int = 1, brand: int = 2) -> Pattern:
    e = lambda a, p, b: Edge(Q(a), P[p], Q(b))
    return pattern(Edge(Q("p"), P["has_brand"], node_id("brand", brand)), e("p", "sold_by", "s"), e("s", "in_nation", "n"), e("p", "pictured", "x"), Near(Q("x"), k, Q("x2")), e("p2", "pictured", "x2"), e("p2", "sold_by", "s2"), e("s2", "in_nation", "n"))


def two_relations(k: int = 5) -> Pattern:
    return pattern(Edge(Q("p"), P["pictured"], Q("x")), Near(Q("x"), k, Q("x2")), Edge(Q("p2"), P["pictured"], Q("x2")), Near(Q("p"), 5 * k, Q("p2"), "price"))


def near_constant(k: int = 10, source: bool = True, event: str = "purchase") -> Pattern:
    v = node_id("vec", 0)
    return pattern(Near(v, k, Q("x")) if source else Near(Q("x"), k, v), Edge(Q("u"), P[event], Q("x")))


def topic_and_place(k: int = 25) -> Pattern:
    return pattern(Near(Q("d"), k, Q("d2"), "doc"), Edge(Q("d"), P["doc_vec"], Q("x")), Edge(Q("d2"), P["doc_vec"], Q("x2")), Near(Q("x"), k, Q("x2")))


def labelled_near(k: int = 50, label: int = 3) -> Pattern:
    return pattern(Near(node_id("vec", 0), k, Q("y")), Edge(Q("y"), P["has_label"], node_id("label", label)))


def within_pattern(d: float = 0.5, brand: int = 2, brand2: int = 3) -> Pattern:
    return pattern(Edge(Q("p"), P["has_brand"], node_id("brand", brand)), Within(Q("p"), d, Q("p2"), "price"), Edge(Q("p2"), P["has_brand"], node_id("brand", brand2)))


def within_vectors(d: float = 1.1, brand: int = 2, event: str = "purchase") -> Pattern:
    """Q1 with a distance instead of a number of neighbours."""
    a, b, _, e = q1(1, brand, event).items
    return pattern(a, b, Within(Q("x"), d, Q("y"), "vec"), e)


def unsafe_source(k: int = 5, event: str = "purchase") -> Pattern:
    return pattern(Edge(Q("u"), P[event], Q("y")), Near(Q("x"), k, Q("y")))


EVENTS = ("view", "click", "purchase", "signup", "error")


@dataclass(frozen=True)
class Instance:
    """One query of an experiment class."""

    group: str
    number: int
    pattern: Pattern


@dataclass(frozen=True)
class Family:
    """Instances that differ in constants only: the pattern with variables in their place, and their values by instance number."""

    pattern: Pattern
    parameters: tuple[str, ...]
    values: tuple[tuple[int, ...], ...]


def _siblings(k: int) -> list[Pattern]:
    """307 different patterns of two like nodes about one: users (by event, nation, region, label), orders and successors."""
    made = [q3(k, e, nation=n) for e in EVENTS for n in range(25)] + [q3(k, e) for e in EVENTS]
    made += [q3(k, e, label=v) for e in EVENTS for v in range(10)] + [q3(k, e, region=r) for e in EVENTS for r in range(5)]
    made += [q3_orders(k), *(q3_orders(k, brand=b) for b in range(1, 26)), *(q3_orders(k, nation=n) for n in range(25))]
    made += [q3_next(k), *(q3_next(k, v, source) for source in (True, False) for v in range(10))]
    return made + [q3(k, "purchase", region=r, label=v) for r in range(3) for v in range(10)]


GROUPS = ("q1", "q1b", "q2", "q2b", "q2t", "q3", "q4", "q5")


def instances(group: str, k: int = 50) -> Iterator[Instance]:
    """All instances of a class, all different, with the sizes of the experiment: 100, 100, 14, 14, 14, 307, 20, 307."""
    made: list[Pattern]
    if group in ("q1", "q1b"):
        made = [q1(k, b, e, group == "q1b") for b in range(1, 26) for e in EVENTS[:4]]
    elif group in ("q2", "q2b", "q2t"):
        made = [q2(k, b, label=b % 10, mutual=group == "q2b", closed=group == "q2t") for b in range(1, 15)]
    elif group == "q3":
        made = _siblings(k)
    elif group == "q5":
        made = [with_lonely(p) for p in _siblings(k)]
    elif group == "q4":
        made = [q4(k, a, b) for a in EVENTS for b in EVENTS if a != b]
    else:
        raise KeyError(group)
    yield from (Instance(group, i, p) for i, p in enumerate(made))


def families(group: str, k: int = 50) -> list[Family]:
    """The instances of a class by what they have in common, so that a class is answered by few patterns.

    An atom with a constant object becomes one with a variable (v0, v1, ...); a row of ``values`` has the
    instance's number and its constants.
    """
    found: dict[Pattern, list[tuple[int, ...]]] = {}
    for instance in instances(group, k):
        constants: list[int] = []
        items = []
        for i in instance.pattern.items:
            if isinstance(i, Edge) and isinstance(i.o, int):
                i = Edge(i.s, i.p, Q(f"v{len(constants)}"))
                constants.append(instance.pattern.items[len(items)].o)
            items.append(i)
        general = Pattern(tuple(items), (*instance.pattern.select, *(f"v{j}" for j in range(len(constants)))) if instance.pattern.select else ())
        found.setdefault(general, []).append((instance.number, *constants))
    return [Family(p, tuple(f"v{j}" for j in range(len(rows[0]) - 1)), tuple(rows)) for p, rows in found.items()]
