"""The registered queries on the small tables, and the pipeline against its stages' rules."""

import os
import sys

import pytest
from pyspark.sql import functions as F

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
from helpers import same  # noqa: E402

from relinfer.llm import registry  # noqa: E402


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_query_equals_its_sql(spark, sf, name):
    same(registry.queries()[name](spark, sf), registry.oracle_sql()[name], sf)


def test_captures_reach_every_outcome(spark, sf):
    """The records that pages stand for hold competing responses of one URL, all outcomes, and both validators."""
    from relinfer.llm import revisits

    records = revisits.captures(spark.read.parquet(f"{sf}/pages.parquet"))
    out = {r.record_id: r for r in revisits.resolve(records, 3).collect()}
    assert {r.outcome for r in out.values()} >= {"resolved", "mismatch", "unverifiable"}
    assert any(r.source_id % 8 == 4 and r.outcome == "resolved" for r in out.values() if r.source_id is not None)
    assert any(r.record_id % 8 == 2 and r.outcome == "resolved" for r in out.values())


def test_one_query_an_operator():
    assert sorted(int(n[2:].split("_")[0]) for n in registry.queries()) == list(range(1, 11))


def test_pipeline(spark, sf):
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    from relinfer.llm import decontaminate, mixing, near_duplicates
    from relinfer.llm.shared import cut

    docs, seen = spark.read.parquet(f"{sf}/documents.parquet"), []
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        out = cut(stage(spark, docs, sf), "test-stage")
        seen.append((docs, out))
        if k < 4:
            assert out.columns == docs.columns
        docs = out
    ids = lambda df: {r.doc_id for r in df.select("doc_id").collect()}
    a, b = seen[0]
    assert ids(b) == ids(a.where(F.col("text").rlike("[A-Za-zÀ-ſ]")))
    a, b = seen[1]
    assert ids(b) == ids(near_duplicates.groups(a).where("kept"))
    a, b = seen[2]
    bench = spark.read.parquet(f"{sf}/benchmark.parquet")
    assert ids(b) == ids(decontaminate.report(a, bench).where("not contaminated"))
    a, b = seen[3]
    taken = {r.doc_id: r.taken for r in mixing.mix(a).collect() if r.taken}
    assert {r.doc_id: r.n for r in b.groupBy("doc_id").agg(F.sum(mixing.word_count(F.col("text"))).alias("n")).collect()} == taken
    a, b = seen[4]
    assert b.count() == a.count() and b.agg(F.max(F.col("start") + F.col("n_tokens"))).first()[0] == b.agg(F.sum("n_tokens")).first()[0]
    assert corpus_pipeline.run(spark, sf).exceptAll(b).count() == 0
