"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one JSON line.

Index building (edges and the vector relation) is timed by itself, as queries run
on a built index. ``ratios`` holds how many times faster the strategies with
clauses inside the join are than the others, by workload. ``value`` sums the index, the guarded strategy and
the operators; the other strategies are listed but not summed.
"""

from __future__ import annotations

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"

from pyspark.sql import DataFrame, SparkSession  # noqa: E402

from nearpattern.plans import quality  # noqa: E402
from nearpattern.plans import workloads as W  # noqa: E402
from nearpattern.plans.levels import prepare  # noqa: E402
from nearpattern.plans.measures import RUNNERS  # noqa: E402
from nearpattern.plans.relations import count_items  # noqa: E402
from nearpattern.plans.store import open_store, vector_relation  # noqa: E402

K = 50

#: Workload to its pattern and the strategies to time.
WORKLOADS = {
    "q1": (W.q1(K), ("guarded", "free", "rowwise", "lean", "postpone", "materialized", "pairwise")),
    "q1b": (W.q1(K, mutual=True), ("guarded", "free", "lean", "postpone", "merged")),
    "q2": (W.q2(10), ("guarded", "free", "lean", "postpone", "pairwise")),
    "q2b": (W.q2(K, mutual=True), ("guarded", "free", "lean")),
    "q3": (W.q3(K), ("guarded", "free", "lean", "postpone", "pairwise")),
    "q4": (W.q4(10), ("guarded", "free", "lean", "postpone", "pairwise")),
    "q5": (W.q5(10), ("guarded", "free", "rowwise", "lean", "postpone", "pairwise")),
    "diamond": (W.diamond_similar(K), ("guarded", "rowwise", "lean", "merged", "postpone", "pairwise")),
    "closing": (W.closing_clause(K), ("guarded", "free")),
    "triangle": (W.triangle(), ("guarded", "pairwise")),
}


def drain(df: DataFrame) -> int:
    """All rows are made; their number comes back."""
    return df.groupBy().count().first()[0] if df.columns else df.count()


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    rows: dict[str, int] = {}

    def timed(name: str, run) -> None:
        began = time.time()
        rows[name] = run()
        seconds[name] = round(time.time() - began, 3)

    store = []
    timed("index_edges", lambda: drain((store.append(open_store(spark, sf_dir)) or store[0]).edges))
    timed("index_neighbours", lambda: drain(store[0].relation("vec")))
    timed("index_copies", lambda: drain(store[0].edges_for("po")) + drain(store[0].mutual("vec")))
    RUNNERS["guarded"](store[0], W.q1(5)).count()  # code is compiled before anything is compared
    timed("index_statistics", lambda: sum(len(count_items(store[0], list(prepare(store[0], p, merged).items))) for p, _ in WORKLOADS.values() for merged in (False, True)))
    for name, (pattern, strategies) in WORKLOADS.items():
        RUNNERS[strategies[0]](store[0], pattern).count()  # the first plan of a shape also compiles its code
        for strategy in strategies:
            timed(f"{name}_{strategy}", lambda: drain(RUNNERS[strategy](store[0], pattern)))
        found = {rows[f"{name}_{s}"] for s in strategies}
        assert len(found) == 1, (name, found)
    classes = spark.read.parquet(f"{sf_dir}/embeddings.parquet").selectExpr("vec_id + 7000000000000 AS id", "cast(label AS string) AS class")
    timed("quality_vectors", lambda: drain(quality.precision(vector_relation(spark, sf_dir, 100), classes)))
    try:
        from nearpattern.llm.queries import QUERIES
    except ImportError:
        QUERIES = {}
    for name in ("op4_quality_rules", "op8_decontamination", "op1_near_duplicates"):
        if name in QUERIES:
            timed(name, lambda: drain(QUERIES[name](spark, sf_dir)))
    ratios = {f"{w}_{b}_over_guarded": round(seconds[f"{w}_{b}"] / seconds[f"{w}_guarded"], 2) for w, (_, s) in WORKLOADS.items() for b in s if b != "guarded"}
    others = {f"{w}_{b}" for w, (_, s) in WORKLOADS.items() for b in s if b != "guarded"}
    total = round(sum(v for k, v in seconds.items() if k not in others), 3)
    print(json.dumps({"metric": "guarded_and_index_seconds", "value": total, "unit": "sec", "queries": seconds, "rows": rows, "ratios": ratios, "sf": sf_dir.rpartition("sf")[2]}))
    spark.stop()


if __name__ == "__main__":
    main()
