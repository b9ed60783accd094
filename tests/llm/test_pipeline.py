"""The pipeline against the brute-force versions of its stages, each on its own input."""

from __future__ import annotations

import brute
from pyspark.sql import functions as F

import corpus_pipeline


def test_stages(spark, rows, tmp_path):
    table = [(d, t, "en", "src1", len(t or "")) for d, t in rows]
    spark.createDataFrame(table, "doc_id bigint, text string, lang string, source string, n_chars bigint").write.parquet(f"{tmp_path}/documents.parquet")
    items = [(i, (t or "")[:300]) for i, t in rows[10:40:10]]
    spark.createDataFrame(items, "item_id bigint, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    columns = docs.columns
    before = dict(rows)
    for k, (name, function) in enumerate(corpus_pipeline.STAGES):
        out = function(spark, docs, str(tmp_path))
        out.write.parquet(f"{tmp_path}/{k}")
        docs = spark.read.parquet(f"{tmp_path}/{k}")
        if name == "packing":
            brute.check_packing(list(before.items()), [tuple(r) for r in docs.collect()])
            break
        assert docs.columns == columns, name
        now = {r["doc_id"]: r["text"] for r in docs.collect()}
        own = list(before.items())
        if name == "quality rules":
            assert set(now) <= {d for d, t in own if not brute.quality(t)[5]} and all(now[d] == before[d] for d in now)
            assert len(now) > 10
        elif name == "line dedup":
            assert now == {d: v[0] for d, v in brute.line_dedup(own).items()}
            assert docs.where(F.col("n_chars") != F.length("text")).count() == 0
        elif name == "near-dedup":
            assert set(now) == {d for d, _, _, kept in brute.near_duplicates(own, 80) if kept}
        else:
            assert set(now) == {r[0] for r in brute.contamination(own, items) if not r[5]}
        before = now
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == docs.count()
