"""Cost measures of strategies over workload instances."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearpattern.plans import baselines as B
from nearpattern.plans import levels as L
from nearpattern.plans.cells import eval_cells
from nearpattern.plans.levels import SPREAD
from nearpattern.plans.model import Pattern, UnsupportedPattern
from nearpattern.plans.ordering import trace_fraction
from nearpattern.plans.store import Store
from nearpattern.plans.workloads import Instance, families, instances

TIMEOUT_S = 600.0

#: Strategy name to its evaluation.
RUNNERS: dict[str, Callable[[Store, Pattern], DataFrame]] = {
    "guarded": lambda s, p: L.evaluate(s, p, L.Options(strategy="guarded")),
    "free": lambda s, p: L.evaluate(s, p, L.Options(strategy="free")),
    "component": lambda s, p: L.evaluate(s, p, L.Options(strategy="component")),
    "level": lambda s, p: L.evaluate(s, p, L.Options(adapt="level")),
    "row": lambda s, p: L.evaluate(s, p, L.Options(adapt="row")),
    "distinct": lambda s, p: L.evaluate(s, p, L.Options(counts="distinct")),
    "eager": lambda s, p: L.evaluate(s, p, L.Options(lonely="eager")),
    "rowwise": lambda s, p: L.evaluate(s, p, L.Options(generator="row")),
    "merged": lambda s, p: L.evaluate(s, p, L.Options(generator="row", merge_mutual=True)),
    "lean": lambda s, p: L.evaluate(s, p, L.Options(generator="average", merge_mutual=True)),
    "cells": lambda s, p: eval_cells(s, p),
    "postpone": lambda s, p: B.eval_postpone(s, p),
    "materialized": lambda s, p: B.eval_materialized(s, p),
    "pairwise": lambda s, p: B.eval_pairwise(s, p),
}


@dataclass(frozen=True)
class Timing:
    group: str
    strategy: str
    number: int
    seconds: float
    answers: int
    timed_out: bool = False


def time_instances(store: Store, instances: Iterable[Instance], strategies: Iterable[str], timeout_s: float = TIMEOUT_S) -> list[Timing]:
    """Counts the answers of every instance by every strategy; a timeout counts as ``timeout_s``."""
    import threading

    out = []
    context = store.spark.sparkContext
    for instance in instances:
        for name in strategies:
            late = threading.Event()
            group = f"{instance.group}-{instance.number}-{name}"
            context.setJobGroup(group, group, interruptOnCancel=True)
            timer = threading.Timer(timeout_s, lambda: (late.set(), context.cancelJobGroup(group)))
            timer.start()
            began = time.time()
            try:
                n = RUNNERS[name](store, instance.pattern).count()
                out.append(Timing(instance.group, name, instance.number, time.time() - began, n))
            except UnsupportedPattern:
                continue
            except Exception:
                if not late.is_set():
                    raise
                out.append(Timing(instance.group, name, instance.number, timeout_s, 0, True))
            finally:
                timer.cancel()
    return out


def instance_counts(store: Store, group: str, k: int = 50, strategy: str = "guarded") -> DataFrame:
    """number and answers of every instance of a class. Instances that differ in constants only are answered together."""
    frames = []
    for f in families(group, k):
        found = RUNNERS[strategy](store, f.pattern)
        schema = ", ".join(f"{c} bigint" for c in ("number", *f.parameters))
        values = store.spark.createDataFrame([tuple(map(int, v)) for v in f.values], schema)
        if f.parameters:
            counts = found.join(F.broadcast(values), list(f.parameters)).groupBy("number").agg(F.count("*").alias("n"))  # at most 307 rows
        else:
            counts = found.groupBy().agg(F.count("*").alias("n")).select(F.lit(int(f.values[0][0])).cast("bigint").alias("number"), "n")
        frames.append(values.select("number").join(F.broadcast(counts), "number", "left").select("number", F.coalesce("n", F.lit(0)).cast("bigint").alias("answers")))
    return reduce(DataFrame.union, frames)


def experiment(store: Store, groups: Iterable[str], strategies: Iterable[str], k: int = 50, timeout_s: float = TIMEOUT_S, every: int = 1) -> list[Timing]:
    """Times the instances of classes (each ``every``-th of them) by strategies; a first instance of a class warms up."""
    out: list[Timing] = []
    for group in groups:
        chosen = list(instances(group, k))[::every]
        time_instances(store, chosen[:1], strategies, timeout_s)
        out += time_instances(store, chosen, strategies, timeout_s)
    return out


def time_report(spark: SparkSession, timings: list[Timing]) -> DataFrame:
    """Per class and strategy: instances, timeouts, mean, median, quartiles, answers, empty ones, seconds per answer."""
    rows = spark.createDataFrame([(t.group, t.strategy, t.number, t.seconds, t.answers, t.timed_out) for t in timings], "workload string, strategy string, number int, seconds double, answers bigint, timed_out boolean")
    return rows.groupBy("workload", "strategy").agg(
        F.count("*").alias("instances"), F.count_if("timed_out").alias("timeouts"), F.avg("seconds").alias("mean_s"), F.percentile("seconds", 0.5).alias("median_s"),
        F.percentile("seconds", F.array(F.lit(0.25), F.lit(0.75))).alias("quartiles_s"), F.histogram_numeric("seconds", F.lit(10)).alias("distribution"),
        F.sum("answers").alias("answers"), F.count_if(F.col("answers") == 0).alias("empty"), (F.sum("seconds") / F.sum("answers")).alias("s_per_answer"),
    )


def relative_speed(timings: list[Timing], a: str, b: str) -> dict[str, tuple[float, float]]:
    """Per class how many times faster strategy a is than b: ratio of the means, ratio of the medians."""
    out = {}
    for g in {t.group for t in timings}:
        x, y = ([t.seconds for t in timings if t.group == g and t.strategy == s] for s in (a, b))
        if x and y:
            out[g] = (statistics.mean(y) / statistics.mean(x), statistics.median(y) / statistics.median(x))
    return out


def bindings(store: Store, p: Pattern, strategy: str, counts: str = "range", order: tuple[str, ...] = ()) -> L.Trace:
    """Bindings after each level of a strategy."""
    trace = L.Trace()
    L.evaluate(store, p, L.Options(strategy=strategy, counts=counts, order=order, measure=True), trace)
    return trace


def before_first_clause(store: Store, p: Pattern, strategy: str) -> float:
    """Share of the variables bound before the first variable of a clause, by the static order."""
    from nearpattern.plans.levels import Options, prepare, static_order

    full = prepare(store, p)
    return trace_fraction(full, static_order(store, full, Options(strategy=strategy)))


#: Rows that one task sorts to find equal ones.
SORTED = 2_000_000


def repeated(answers: DataFrame) -> int:
    """Rows that equal another before them. Columns are packed into as few numbers as tell their values apart; tasks sort those."""
    ends = [F.count("*").alias("rows"), *(end(c).alias(f"{name}_{k}") for k, c in enumerate(answers.columns) for name, end in (("low", F.min), ("high", F.max)))]
    found = answers.agg(*ends).first()
    packed, room = [F.lit(0).cast("bigint")], [1]
    for k, c in enumerate(answers.columns):
        low = found[f"low_{k}"] or 0
        span = (found[f"high_{k}"] or 0) - low + 2  # 0 is for null
        if room[-1] * span >= 1 << 63:
            packed.append(F.lit(0).cast("bigint"))
            room.append(1)
        packed[-1] = packed[-1] * F.lit(span).cast("bigint") + F.coalesce(F.col(c) - F.lit(low) + 1, F.lit(0))
        room[-1] *= span
    names = [f"_{j}" for j in range(len(packed))]

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if got := [b for b in batches if b.num_rows]:
            rows = pa.Table.from_batches(got)
            codes = [rows[c].to_numpy() for c in names]
            order = np.lexsort(codes) if len(codes) > 1 else codes[0].argsort()
            equal = np.logical_and.reduce([np.diff(c[order]) == 0 for c in codes])
            yield pa.RecordBatch.from_arrays([pa.array([int(equal.sum())])], names=["n"])

    parts = max(4 * answers.sparkSession.sparkContext.defaultParallelism, found["rows"] // SORTED) if found["rows"] > SPREAD else 1
    dealt = answers.select(*(code.alias(name) for code, name in zip(packed, names))).repartition(parts, *names)
    return dealt.mapInArrow(kernel, "n bigint").agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]


def violations(store: Store, p: Pattern, strategy: str = "guarded") -> dict[str, int]:
    """Invariants that must hold: no answer twice, and bindings within the instance bound times the items (covered classes)."""
    from nearpattern.plans.bounds import guarantee, instance_bound
    from nearpattern.plans.relations import count_items

    trace = L.Trace()
    answers = L.evaluate(store, p, L.Options(strategy=strategy, measure=True, candidates=False), trace)
    repeats = repeated(answers)
    sizes = {e: c.n for e, c in count_items(store, list(p.edges)).items()}
    covered = guarantee(p, strategy) in ("plain", "acyclic", "single_two_cycle")
    bound = instance_bound(p, {e: sizes.get(e, 1) for e in p.edges}, d=max(2, store.subjects())).size if covered else float("inf")
    return {"repeats": repeats, "over_bound": int(max(trace.bindings, default=0) > bound * len(p.items) + 1e-6)}
