"""The driver contract on the smallest tables, where they are present."""

from __future__ import annotations

import os

import pytest

import __spark_entry__ as E

TABLES = "/root/testdata/sf0.001"
present = pytest.mark.skipif(not os.path.isdir(TABLES), reason="no tables")


def test_names_and_oracles():
    assert set(E.oracle_sql()) <= set(E.queries())
    assert len(E.queries()) > 100


@present
def test_flagship(spark):
    assert E.entry(spark).count() == 45


@present
@pytest.mark.parametrize("name", ["q1_near", "q2b_mutual_path", "q4_twins_postpone", "best_three", "precision_docs", "session", "knn_price", "edge_degrees_p"])
def test_queries_equal_sql(spark, name):
    duckdb = pytest.importorskip("duckdb")
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings labels".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{TABLES}/{t}.parquet'")
    df = E.queries()[name](spark, TABLES)
    columns = sorted(df.columns)
    got = sorted(tuple(str(r[c]) for c in columns) for r in df.collect())
    cursor = con.execute(f"SELECT {', '.join(columns)} FROM ({E.oracle_sql()[name]})")
    assert got == sorted(tuple(map(str, r)) for r in cursor.fetchall())


@present
def test_plans_prune_and_push_down(spark):
    from nearpattern.plans.relations import relation
    from nearpattern.plans.store import open_store
    from nearpattern.plans.workloads import q1

    store = open_store(spark, TABLES)
    atom, _, clause, _ = q1(5).items
    plan = relation(store, atom)._jdf.queryExecution().toString()
    assert "PartitionFilters: [isnotnull(p" in plan
    assert "LessThanOrEqual(rank,5)" in relation(store, clause)._jdf.queryExecution().toString()
