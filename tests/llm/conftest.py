from __future__ import annotations

import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(__file__))

from corpus_rows import CLASHING, sample_rows  # noqa: E402


@pytest.fixture(scope="session")
def rows() -> list[tuple]:
    return sample_rows()


@pytest.fixture(scope="session")
def docs(spark, rows):
    schema = "doc_id bigint, text string, " + ", ".join(f"{c} int" for c in CLASHING)
    return spark.createDataFrame([(*r, *range(len(CLASHING))) for r in rows], schema).repartition(3)


@pytest.fixture(scope="session")
def empty(docs):
    return docs.limit(0)


@pytest.fixture(scope="session")
def odd(spark):
    """Null ids, repeated rows, repeated ids with other texts, only short or null texts."""
    data = [(None, "null id with a few words"), (None, None), (1, "twice the same row here now"), (1, "twice the same row here now"), (2, None), (2, ""), (3, "twice the same row here now")]
    return spark.createDataFrame(data, "doc_id bigint, text string")
