"""run() against brute force: the scores of the learned model, all pairs of shingle sets and all alignments, on the small tables."""

from __future__ import annotations

from itertools import groupby

import corpus_pipeline
from tests.llm.test_operators import brute_classes, brute_pairs
from treematch.llm import queries, toxicity

SF, SMALL = "/root/testdata/sf0.01", "/root/testdata/sf0.001"


def test_run_keeps_what_brute_force_keeps(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    model = toxicity.train(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    matcher = model.matcher()
    rows = [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect() if model.score(toxicity.fold(r.text), matcher) < 0.5]
    assert len(rows) < docs.count()
    heads = {a for a, b, _ in brute_classes(rows) if a == b}
    first = [(d, t) for d, t in rows if str(d) in heads]
    assert len(first) < len(rows)
    bench = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    leaked = {d for d, _ in brute_pairs(first, bench)}
    out = corpus_pipeline.run(spark, SF)
    assert sorted(r.doc_id for r in out.collect()) == sorted(d for d, _ in first if d not in leaked)
    assert set(docs.columns) | {"shard", "slot"} == set(out.columns)


def test_stages_take_odd_and_empty_tables(spark, odd, empty):
    for rows in (odd, empty):
        for name, stage in corpus_pipeline.STAGES:
            out = stage(spark, rows, SMALL)
            assert out.count() <= rows.count()
            if name != "sharding":
                assert out.columns == rows.columns


def test_mixing_stage_orders_rows(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    out = [r.source for r in corpus_pipeline.mix_sources(spark, docs, SMALL).select("source").collect()]
    assert sorted(out) == sorted(r.source for r in docs.select("source").collect())
    sizes = {s: out.count(s) for s in out}
    assert len(list(groupby(out))) <= sum(-(-n // 32) for n in sizes.values())  # sources come in whole blocks


def test_every_operator_has_one_query():
    assert sorted(int(n[2:].split("_")[0]) for n in queries.QUERIES) == list(range(1, 11))
    assert set(queries.ORACLES) <= set(queries.QUERIES)
