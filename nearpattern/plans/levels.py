"""The level engine: one variable at a time, similarity clauses inside the join, DataFrames only.

For each binding the item with the fewest candidates proposes values for the next
variable, and the other items that mention it verify them by semi-joins. With
``generator='row'`` the item is chosen row by row from joined candidate counts; all
items' proposals form one keyed relation, so that a level is one join whatever the
rows chose. With ``generator='average'`` the item with the fewest candidates on
average proposes for all rows: fewer joins, but without the bound on skewed data.
'auto' takes the average where counted statistics say that no binding has more than
``SKEW`` times its candidates, which keeps the bound up to that factor, and chooses
by row elsewhere. It also joins a mutual clause as one relation, while the order
still sees both directions.

The variable is chosen by an ordering policy, once for the pattern ('static'), once
a level from the counts of the current bindings ('level'), or row by row ('row').
"""

from __future__ import annotations

import threading
from collections.abc import Callable, Sequence
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, Row
from pyspark.sql import functions as F

from nearpattern.plans import normalize as N
from nearpattern.plans import ordering as O
from nearpattern.plans.model import Either, Item, Mutual, Pattern, Unlike
from nearpattern.plans.relations import count_items, relation
from nearpattern.plans.store import Store
from nearpattern.sources.tables import stage


@dataclass
class Trace:
    """What a run did: the order of variables and, where measured, of each level the bindings after it and the least candidates before it."""

    order: list[str] = field(default_factory=list)
    orders: list[tuple[tuple[str, ...], int]] = field(default_factory=list)
    bindings: list[int] = field(default_factory=list)
    candidates: list[int] = field(default_factory=list)

    @property
    def total(self) -> int:
        return sum(self.bindings)


@dataclass(frozen=True)
class Options:
    strategy: str = "guarded"
    adapt: str = "static"
    counts: str = "range"
    lonely: str = "last"
    order: tuple[str, ...] = ()
    merge_mutual: bool = False
    generator: str = "auto"
    measure: bool = False
    candidates: bool = True  # measured too, where levels are


#: Counted bindings from which a level deals them to all tasks: their files may be few, and a level makes many of each.
SPREAD = 10_000

#: Most candidates of one binding, over the average, up to which one item proposes for all bindings.
SKEW = 16


def _touching(items: Sequence[Item], x: str) -> list[Item]:
    return [i for i in items if x in i.vars and not isinstance(i, Unlike)]


def _project(store: Store, item: Item, columns: list[str]) -> DataFrame:
    df = relation(store, item)
    return df.select(*columns).distinct() if len(columns) < len(item.vars) else df.select(*columns)


def propose(store: Store, bindings: DataFrame, items: Sequence[Item], x: str, bound: Sequence[str], generator: str = "row") -> DataFrame:
    """The bindings extended by every value of x that all items allow."""
    own = [(i, [v for v in i.vars if v in bound]) for i in _touching(items, x)]
    frames = [_project(store, i, [*b, x]) for i, b in own]
    if len(own) == 1:
        (_, b), f = own[0], frames[0]
        return bindings.join(f, b) if b else bindings.crossJoin(f) if bound else f
    totals = count_items(store, [i for i, b in own if not b])
    if not any(b for _, b in own):
        # Nothing is bound here: the smallest item proposes for all rows alike.
        k = min(range(len(own)), key=lambda j: totals[own[j][0]].n)
        values = reduce(lambda a, f: a.join(f, x, "left_semi"), [f for j, f in enumerate(frames) if j != k], frames[k])
        return bindings.crossJoin(values) if bound else values
    counts = count_items(store, [i for i, _ in own]) if generator != "row" else {}
    k = min(range(len(own)), key=lambda j: (counts[own[j][0]].candidates(x, frozenset(own[j][1]), "range"), not own[j][1])) if counts else 0
    if generator == "average" or generator == "auto" and counts[own[k][0]].even(frozenset(own[k][1]), SKEW):
        out = bindings.join(frames[k], own[k][1]) if own[k][1] else bindings.crossJoin(frames[k])
        for j, ((_, b), f) in enumerate(zip(own, frames)):
            if j != k:
                out = out.join(f, [*b, x], "left_semi")
        return out
    sizes: list[Column] = []
    for k, ((i, b), f) in enumerate(zip(own, frames)):
        if b:
            bindings = bindings.join(f.groupBy(*b).agg(F.count("*").alias(f"_n{k}")), b)  # no candidates: the row goes
            sizes.append(F.col(f"_n{k}"))
        else:
            sizes.append(F.lit(totals[i].n).cast("bigint"))
    width = max(len(b) for _, b in own)
    chosen = F.array_min(F.array(*(F.struct(n.alias("n"), F.lit(k).alias("k")) for k, n in enumerate(sizes))))["k"]
    keys = []
    for w in range(width):
        choice = F.lit(0).cast("bigint")
        for k, (_, b) in enumerate(own):
            if w < len(b):
                choice = F.when(F.col("_by") == k, F.col(b[w])).otherwise(choice)
        keys.append(choice.alias(f"_k{w}"))
    asked = bindings.withColumn("_by", chosen).select(*bound, "_by", *keys)
    offered = reduce(DataFrame.union, [f.select(F.lit(k).alias("_by"), *((F.col(b[w]) if w < len(b) else F.lit(0).cast("bigint")).alias(f"_k{w}") for w in range(width)), x) for k, ((_, b), f) in enumerate(zip(own, frames))])
    out = asked.join(offered, ["_by", *(f"_k{w}" for w in range(width))]).select(*bound, x)
    for (_, b), f in zip(own, frames):
        out = out.join(f, [*b, x], "left_semi")
    return out


def _filters(df: DataFrame, pattern: Pattern, bound: Sequence[str], x: str) -> DataFrame:
    for i in pattern.items:
        if isinstance(i, Unlike) and x in i.vars and all(v in bound for v in i.vars):
            df = df.where(F.col(i.vars[0]) != F.col(i.vars[1]))
    return df


def _estimate(counts: dict, items: Sequence[Item], x: str, bound: Sequence[str], mode: str) -> float:
    own = [counts[i].candidates(x, frozenset(v for v in i.vars if v in bound), mode) for i in _touching(items, x)]
    return min(own) if own else float("inf")


def static_order(store: Store, pattern: Pattern, options: Options) -> list[str]:
    """One order for the whole pattern, from average candidate counts."""
    counts = count_items(store, [i for i in pattern.items if not isinstance(i, Unlike)])
    order: list[str] = []
    while len(order) < len(pattern.vars):
        able = O.eligible(pattern, order, options.strategy, options.lonely)
        order.append(O.least({x: _estimate(counts, pattern.items, x, order, options.counts) for x in able}, pattern.vars))
    return order


def _row_counts(store: Store, bindings: DataFrame, pattern: Pattern, able: list[str], bound: Sequence[str], options: Options) -> tuple[DataFrame, dict[str, Column]]:
    """Bindings with the candidate counts of every item that has a bound end, and the least count of each variable.

    A row without candidates for some item has no answer and goes.
    """
    columns: dict[str, list[Column]] = {x: [] for x in able}
    free = count_items(store, [i for x in able for i in _touching(pattern.items, x) if not any(v in bound for v in i.vars)])
    done: dict[tuple, Column] = {}
    for x in able:
        for i in _touching(pattern.items, x):
            b = [v for v in i.vars if v in bound]
            if not b:
                columns[x].append(F.lit(free[i].candidates(x, frozenset(), options.counts)))
                continue
            key = (i, x if options.counts == "distinct" else None)
            if key not in done:
                df = relation(store, i) if options.counts == "range" else _project(store, i, [*b, x])
                name = f"_c{len(done)}"
                bindings = bindings.join(df.groupBy(*b).agg(F.count("*").cast("double").alias(name)), b)
                done[key] = F.col(name)
            columns[x].append(done[key])
    return bindings, {x: (F.least(*c) if len(c) > 1 else c[0]) for x, c in columns.items()}


def _candidates(store: Store, bindings: DataFrame | None, pattern: Pattern, x: str, bound: list[str]) -> int:
    """Sum over the bindings of the least candidates that an item has for x: what a level must look at."""
    if bindings is None:
        counts = count_items(store, _touching(pattern.items, x))
        return int(_estimate(counts, pattern.items, x, bound, "distinct"))
    counted, least = _row_counts(store, bindings, pattern, [x], bound, Options())
    return int(counted.agg(F.coalesce(F.sum(least[x]), F.lit(0.0))).first()[0])


def prepare(store: Store, pattern: Pattern, merge_mutual: bool = False) -> Pattern:
    """Normalises, and checks k and d against what the store holds; undirected clauses start at the end with fewer candidates.

    With ``merge_mutual`` mutual clauses stay one relation each, for plans that need no direction.
    """
    sizes: dict[str, float] = {}
    if any(isinstance(i, Either) for i in pattern.items):
        atoms = Pattern(pattern.edges)
        counts = count_items(store, list(atoms.items)) if atoms.items else {}
        sizes = {v: min(counts[i].candidates(v, frozenset(), "distinct") for i in atoms.items if v in i.vars) for v in atoms.vars}
    p = N.orient(N.validate(pattern, store.lengths, store.reach), sizes)
    return N.add_domain(N.dedupe(p if merge_mutual else N.expand_mutual(p)))


def _empty(store: Store, pattern: Pattern) -> DataFrame:
    return store.spark.createDataFrame([], ", ".join(f"{v} bigint" for v in pattern.head))


def _ground(store: Store, pattern: Pattern) -> bool:
    """Do all items without variables hold? Probed first, so that a false one costs nothing more."""
    return all(not relation(store, i).isEmpty() for i in pattern.items if not i.vars and not isinstance(i, Unlike))


def _finish(df: DataFrame, pattern: Pattern) -> DataFrame:
    out = df.select(*pattern.head)
    return out if set(pattern.head) == set(pattern.vars) else out.distinct()


def evaluate(store: Store, pattern: Pattern, options: Options = Options(), trace: Trace | None = None) -> DataFrame:
    """The set of answers, one BIGINT column for each variable of the head."""
    trace = trace if trace is not None else Trace()
    if N.never(pattern):
        return _empty(store, pattern)
    full = prepare(store, pattern, options.merge_mutual)
    if not _ground(store, full):
        return _empty(store, pattern)
    items = prepare(store, pattern, True).items if options.generator == "auto" else full.items
    if options.adapt == "row" and not options.order:
        return _finish(_by_row(store, full, items, options, trace), pattern)
    order = list(options.order)
    if not order and options.adapt == "static":
        order = static_order(store, full, options)
    bindings: DataFrame | None = None
    bound: list[str] = []
    hidden = [v for v in full.lonely() if v not in pattern.head] if pattern.select and options.lonely == "last" else []
    while len(bound) < len(full.vars):
        able = [v for v in O.eligible(full, bound, options.strategy, options.lonely) if v not in hidden]
        if order:
            x = next(v for v in order if v not in bound)
            if x in hidden:
                x = next((v for v in order if v not in bound and v not in hidden), "")
        elif not able:
            x = ""
        elif bindings is None:
            counts = count_items(store, [i for i in full.items if not isinstance(i, Unlike)])
            x = O.least({v: _estimate(counts, full.items, v, bound, options.counts) for v in able}, full.vars)
        else:
            bindings = stage(bindings, "bindings")
            counted, least = _row_counts(store, bindings, full, able, bound, options)
            sums = counted.agg(*(F.coalesce(F.sum(c), F.lit(0.0)).alias(v) for v, c in least.items())).first()
            x = O.least({v: sums[v] for v in able}, full.vars)
        if not x:
            break  # the rest are lonely variables outside the head: every binding has a value for them
        seed = store.spark.range(1).select() if bindings is None else bindings
        if options.measure and options.candidates:
            trace.candidates.append(_candidates(store, bindings, full, x, bound))
        bindings = _filters(propose(store, seed, items, x, bound, options.generator), full, [*bound, x], x).select(*bound, x)
        bound.append(x)
        if options.measure:
            bindings = stage(bindings, "bindings")
            trace.bindings.append(bindings.count())
            if trace.bindings[-1] > SPREAD and len(bound) < len(full.vars):
                bindings = bindings.repartition(4 * store.spark.sparkContext.defaultParallelism, *bound)
    trace.order = bound
    if bindings is None:
        return _empty(store, pattern)
    return _finish(bindings, pattern)


def _by_row(store: Store, pattern: Pattern, items: Sequence[Item], options: Options, trace: Trace) -> DataFrame:
    """Every binding chooses its own next variable. Bindings are kept by the set of their bound variables: as many frames as sets that rows reach."""
    frames: dict[frozenset[str], DataFrame] = {frozenset(): store.spark.range(1).select()}
    done: list[DataFrame] = []
    everything = frozenset(pattern.vars)
    while frames:
        known = min(frames, key=lambda s: (len(s), sorted(s)))
        df = frames.pop(known)
        bound = [v for v in pattern.vars if v in known]
        if known == everything:
            done.append(df.select(*pattern.vars))
            continue
        able = O.eligible(pattern, bound, options.strategy, options.lonely)
        if not bound or len(able) == 1:
            counts = count_items(store, [i for i in pattern.items if not isinstance(i, Unlike)])
            chosen = {O.least({v: _estimate(counts, pattern.items, v, bound, options.counts) for v in able}, pattern.vars): df}
        else:
            df, least = _row_counts(store, df, pattern, able, bound, options)
            pick = F.array_min(F.array(*(F.struct(least[v].alias("n"), F.lit(pattern.vars.index(v)).alias("k")) for v in able)))["k"]
            df = stage(df.select(*bound, pick.alias("_pick")), "rows")
            tally = {r["_pick"]: r["count"] for r in df.groupBy("_pick").count().collect()}  # one row a variable
            chosen = {pattern.vars[k]: df.where(F.col("_pick") == k).select(*bound) for k in tally}
            trace.orders += [((*bound, pattern.vars[k]), n) for k, n in tally.items()]
        for x, part in chosen.items():
            grown = _filters(propose(store, part, items, x, bound, options.generator), pattern, [*bound, x], x)
            key = known | {x}
            names = [v for v in pattern.vars if v in key]
            grown = stage(grown.select(*names), "rows")
            if options.measure:
                trace.bindings.append(grown.count())
            frames[key] = frames[key].union(grown) if key in frames else grown
    return reduce(DataFrame.union, done) if done else _empty(store, Pattern(pattern.items))


def run(store: Store, pattern: Pattern, options: Options = Options(), timeout_s: float = 600, limit: int | None = None, consume: Callable[[Row], None] | None = None) -> int:
    """Makes all answers, or those of ``limit``, and returns their number. Spark's jobs are cancelled at the timeout, which raises.

    With ``consume`` each answer is handed over, a partition at a time; they never stand on the driver together.
    """
    context = store.spark.sparkContext
    group = f"pattern-{id(pattern)}-{threading.get_ident()}"
    context.setJobGroup(group, "pattern", interruptOnCancel=True)
    late = threading.Event()

    def stop() -> None:
        late.set()
        context.cancelJobGroup(group)

    timer = threading.Timer(timeout_s, stop)
    timer.start()
    try:
        df = evaluate(store, pattern, options)
        df = df if limit is None else df.limit(limit)
        if consume is None:
            return df.count()
        n = 0
        for row in df.toLocalIterator():
            consume(row)
            n += 1
        return n
    except Exception as e:
        if late.is_set():
            raise TimeoutError(f"more than {timeout_s} s") from e
        raise
    finally:
        timer.cancel()


def best(store: Store, pattern: Pattern, k_star: int, k0: int, k_max: int, options: Options = Options()) -> tuple[DataFrame, int, bool]:
    """Grows k (doubling) until k_star answers exist or k_max is reached.

    Returns the answers ordered by their worst clause rank, the k used, and whether
    enough were found.
    """
    from dataclasses import replace

    from nearpattern.plans.model import Near

    k = k0
    while True:
        widened = replace(pattern, items=tuple(replace(i, k=k) if isinstance(i, (Near, Mutual)) else i for i in pattern.items))
        found = stage(evaluate(store, widened, options), "answers")
        n = found.count()
        if n >= k_star or k >= k_max:
            break
        k = min(2 * k, k_max)
    ranked = found
    ranks = []
    for j, c in enumerate(i for i in N.expand_mutual(pattern).items if isinstance(i, Near)):
        lists = store.relation(c.rel).select(F.col("u").alias(f"_u{j}"), F.col("v").alias(f"_v{j}"), F.col("rank").alias(f"_r{j}"))
        ends = [F.col(t.name) if not isinstance(t, int) else F.lit(t) for t in (c.x, c.y)]
        ranked = ranked.join(lists, (ends[0] == F.col(f"_u{j}")) & (ends[1] == F.col(f"_v{j}")))
        ranks.append(F.col(f"_r{j}"))
    worst = F.greatest(*ranks) if len(ranks) > 1 else ranks[0]
    top = ranked.withColumn("rank", worst).orderBy("rank", *pattern.head).limit(k_star)
    return top.select(*pattern.head, "rank"), k, n >= k_star
