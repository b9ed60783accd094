"""Items of a pattern as relations: DataFrames with one column for each variable, without repeated rows."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nearpattern.plans.model import Domain, Edge, Item, Mutual, Near, PatternError, Term, Var, Within
from nearpattern.plans.store import Store


def _bind(df: DataFrame, columns: tuple[str, ...], terms: tuple[Term, ...]) -> DataFrame:
    """Constants become filters, repeated variables become equalities, variables become column names."""
    tests: list[Column] = []
    names: dict[str, str] = {}
    for c, t in zip(columns, terms):
        if not isinstance(t, Var):
            tests.append(F.col(c) == F.lit(t))
        elif t.name in names:
            tests.append(F.col(c) == F.col(names[t.name]))
        else:
            names[t.name] = c
    if tests:
        df = df.where(reduce(lambda a, b: a & b, tests))
    return df.select(*(F.col(c).alias(v) for v, c in names.items())) if names else df.select(F.lit(1).alias("_found")).limit(1)


def relation(store: Store, item: Item) -> DataFrame:
    """All rows of an item. Edges and neighbour lists hold no row twice, and constants keep it so."""
    if isinstance(item, Edge):
        constants = "".join(c for c, t in zip("spo", item.terms) if not isinstance(t, Var))
        return _bind(store.edges_for(constants, None if isinstance(item.p, Var) else item.p), ("s", "p", "o"), item.terms)
    if isinstance(item, Near):
        return _bind(store.prefix(item.rel, item.k), ("u", "v"), item.terms)
    if isinstance(item, Mutual):
        return _bind(store.mutual(item.rel).where(F.col("rank") <= item.k), ("u", "v"), item.terms)
    if isinstance(item, Within):
        return _bind(store.within(item.rel, item.d), ("u", "v"), item.terms)
    if isinstance(item, Domain):
        return _bind(store.nodes(item.rel), ("u",), item.terms)
    raise PatternError(f"not a relation: {item}")


@dataclass(frozen=True)
class Counts:
    """Rows of an item, the distinct values of every set of its variables, and the most rows of one value."""

    n: int
    distinct: dict[frozenset[str], int]
    most: dict[frozenset[str], int]

    def even(self, bound: frozenset[str], skew: float) -> bool:
        """Has no value of ``bound`` more than ``skew`` times the average rows?"""
        return self.most.get(bound, self.n) * max(1, self.distinct.get(bound, 1)) <= skew * self.n if bound else True

    def candidates(self, x: str, bound: frozenset[str], mode: str) -> float:
        """Average number of candidates for x once ``bound`` is: distinct values, or the length of the range."""
        groups = max(1, self.distinct.get(bound, 1)) if bound else 1
        top = self.distinct[bound | {x}] if mode == "distinct" else self.n
        return top / groups


def _subsets(names: tuple[str, ...]) -> list[frozenset[str]]:
    out = [frozenset()]
    for v in names:
        out += [s | {v} for s in out]
    return [s for s in out if s]


def count_items(store: Store, items: list[Item]) -> dict[Item, Counts]:
    """Counts of items in one job, a grouping for each set of variables; kept in the store for other patterns."""
    known: dict[Item, Counts] = store.cache.setdefault("counts", {})  # type: ignore[assignment]
    missing = [i for i in items if i not in known and i.vars]
    frames = []
    for k, i in enumerate(missing):
        df = relation(store, i)
        for j, s in enumerate(_parts(i)):
            grouped = df.groupBy(*sorted(s)).agg(F.count("*").alias("_rows"))
            frames.append(grouped.agg(F.lit(k).alias("k"), F.lit(j).alias("j"), F.coalesce(F.sum("_rows"), F.lit(0)).alias("n"), F.count("*").alias("d"), F.coalesce(F.max("_rows"), F.lit(0)).alias("most")))
    if frames:
        rows = reduce(DataFrame.union, frames).collect()  # one row for each set of variables of each item
        for k, i in enumerate(missing):
            own = {_parts(i)[r["j"]]: r for r in rows if r["k"] == k}
            n = next(iter(own.values()))["n"]
            known[i] = Counts(n, {**{s: r["d"] for s, r in own.items()}, frozenset(i.vars): n}, {s: r["most"] for s, r in own.items()})
    return {i: known[i] for i in items if i.vars}


def _parts(item: Item) -> list[frozenset[str]]:
    """The sets of variables that an item's rows are grouped by: all but the whole, unless there is one variable only."""
    return [s for s in _subsets(item.vars) if len(s) < max(2, len(item.vars))]
