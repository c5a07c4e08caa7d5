"""The pipeline's stages on a small table, and its contract."""

import corpus_pipeline
import pytest
from pyspark.sql import functions as F

from tests.conftest import TINY


@pytest.fixture(scope="module")
def stages(spark):
    docs = spark.read.parquet(f"{TINY}/documents.parquet")
    out = [docs]
    for _, stage in corpus_pipeline.STAGES:
        out.append(stage(spark, out[-1], TINY).cache())
    return out


def test_contract(stages):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality", "near_duplicates", "decontamination", "personal_data", "encoding"]
    names = stages[0].columns
    assert all(s.columns == names for s in stages[:-1]) and stages[-1].columns == [*names, "piece_ids"]


def test_nulls_empty_and_long_texts_and_clashing_columns(spark):
    docs = spark.read.parquet(f"{TINY}/documents.parquet")
    long = " ".join(f"word{k}" for k in range(60_000))
    odd = spark.createDataFrame([(None, None, None, None, None), (9001, None, "en", "s", 0), (9002, "", None, None, 0), (9003, long, "en", "s", len(long)), (9003, long, "en", "s", len(long))], docs.schema)
    for rows in (docs.limit(30).union(odd), docs.limit(0)):
        now = rows.withColumn("score", F.lit("x")).withColumn("key", F.lit(1)).withColumn("c0", F.lit(2))
        for _, stage in corpus_pipeline.STAGES[1:]:
            now = stage(spark, now, TINY)
        kept = now.select("doc_id", "text", "score", "key", "c0", "piece_ids").collect()
        assert {(r.score, r.key, r.c0) for r in kept} <= {("x", 1, 2)}
        if kept:
            by = {r.doc_id: r for r in kept}
            assert by[9001].text is None and by[9001].piece_ids == [] and by[9002].text == "" and len(by[9003].piece_ids) > 60_000 and None in by
        else:
            assert rows.count() == 0
    judged = corpus_pipeline.STAGES[0][1](spark, docs.limit(40).union(odd).withColumn("score", F.lit("x")), TINY)
    assert judged.columns == [*docs.columns, "score"] and judged.count() > 0


def test_decisions_take_effect(spark, stages):
    from latticegraph.llm import decontam, minhash, pii

    _, good, unique, clean, safe, coded = stages
    n = unique.count()
    assert 0 < n < good.count() < stages[0].count() and {clean.count(), safe.count(), coded.count()} == {n}
    assert minhash.near_duplicates(unique).where("not kept").isEmpty()
    bench = spark.read.parquet(f"{TINY}/benchmark.parquet")
    hits = decontam.contamination(unique, bench).where("contaminated").count()
    changed = unique.join(clean.select("doc_id", F.col("text").alias("new")), "doc_id").where("text <> new").count()
    assert hits == changed
    left = pii.spans(safe).agg(F.sum("n_email"), F.sum("n_ip"), F.sum("n_phone")).first()
    assert max(left) == 0
