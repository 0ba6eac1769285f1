from __future__ import annotations

import pytest
from pyspark.sql import Row

TEXTS = ["the quick brown fox jumps over the lazy dog again and again today", "", None, "one", "Line A\nLine B\n\nline a", "ééé ñ 中文 😀 <|endoftext|> x", "word " * 30000]


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls in every column, empty and very long texts, ties and repeated rows, and extra columns with clashing names."""
    rows = [Row(doc_id=i, text=t, lang="en", source=["a", "b", None][i % 3], n_chars=i, count="x", shard=9, slot="s", __id="q", n=1, score="t", node=5, pos=0) for i, t in enumerate(TEXTS)]
    rows += [rows[0], rows[0], rows[4], Row(**(rows[0].asDict() | {"doc_id": None})), Row(**(rows[1].asDict() | {"doc_id": None}))]
    schema = "doc_id long, text string, lang string, source string, n_chars long, count string, shard int, slot string, __id string, n int, score string, node int, pos int"
    return spark.createDataFrame(rows, schema)


@pytest.fixture(scope="session")
def empty(odd):
    return odd.limit(0)


SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")
