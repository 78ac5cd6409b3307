"""The pipeline's stages on the small tables, and registered statements of the training-data queries."""

from __future__ import annotations

import collections
import sys
from pathlib import Path

sys.path[:0] = [str(Path(__file__).parents[1]), str(Path(__file__).parents[2])]

import corpus_pipeline  # noqa: E402
import oracle  # noqa: E402

from bestpick.llm import ngram_join  # noqa: E402
from bestpick.llm.queries import ORACLES, QUERIES  # noqa: E402


def test_statements(spark, sf):
    c = oracle.connection(sf)
    assert {n: d for n in ORACLES if (d := oracle.difference(spark, c, QUERIES[n], ORACLES[n], sf))} == {}


def test_stages(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, counts = docs.columns, [docs.count()]
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, sf).write.parquet(f"file://{tmp_path}/{k}")
        docs = spark.read.parquet(f"file://{tmp_path}/{k}")
        if k < 4:
            assert docs.columns == columns
            counts.append(docs.count())
    assert counts[0] > counts[1] > counts[2] == counts[3] > counts[4]
    left = spark.read.parquet(f"file://{tmp_path}/3")
    bench = [r.text for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    assert not any(b in r.text for r in left.select("text").collect() for b in bench)
    assert ngram_join.components(spark.read.parquet(f"file://{tmp_path}/1"), 5, 80).filter("component_id <> doc_id").count() == 0
    bins = collections.Counter()
    for r in docs.collect():
        bins[r.sequence_id] += r.length
    assert max(bins.values()) <= 1024 and len(bins) <= -(-sum(bins.values()) // 1024) * 1.02 + 1
