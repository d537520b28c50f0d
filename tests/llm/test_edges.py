"""Every query over folders with odd tables: nulls everywhere, repeats, clashing extra columns, and no rows at all."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from cohortfrag.llm import registry

TABLES = ("documents", "embeddings", "benchmark", "labels", "conversations", "pages")
SOURCE = "/root/testdata/sf0.001"
CLASHES = ["fp", "node", "dim", "score", "held_out", "component_id", "n_links", "matches", "slot", "record", "label", "turns", "chosen", "_mentions", "_mark", "pattern", "filters", "n_tokens", "term", "m"]


@pytest.fixture(scope="module")
def odd(spark, tmp_path_factory):
    folder = tmp_path_factory.mktemp("odd")
    for name in TABLES:
        df = spark.read.parquet(f"{SOURCE}/{name}.parquet").limit(60)
        nulls = df.limit(2).select(*[F.lit(None).cast(t).alias(c) for c, t in df.dtypes])
        blank = df.limit(2).select(*[(F.lit("") if t == "string" else F.col(c)).alias(c) for c, t in df.dtypes])
        df = df.unionByName(nulls).unionByName(blank).unionByName(df.limit(3)).unionByName(df.limit(3))
        for c in CLASHES:
            if c not in df.columns:
                df = df.withColumn(c, F.lit("x"))
        df.write.parquet(f"{folder}/{name}.parquet")
    return str(folder)


@pytest.fixture(scope="module")
def empty(spark, tmp_path_factory):
    folder = tmp_path_factory.mktemp("empty")
    for name in TABLES:
        spark.read.parquet(f"{SOURCE}/{name}.parquet").limit(0).write.parquet(f"{folder}/{name}.parquet")
    return str(folder)


@pytest.mark.parametrize("name", registry.QUERIES)
def test_odd_tables(spark, odd, name):
    rows = registry.QUERIES[name](spark, odd).collect()
    key = {"op2_preference_pairs": "rejected_id", "op9_embedding_cap_filters": "vec_id"}.get(name, "doc_id")
    assert any(r[key] is None for r in rows)
    if name not in ("op2_preference_pairs", "op3_training_order"):
        table = "embeddings" if key == "vec_id" else "documents"
        assert len(rows) == spark.read.parquet(f"{odd}/{table}.parquet").count()


@pytest.mark.parametrize("name", registry.QUERIES)
def test_empty_tables(spark, empty, name):
    assert registry.QUERIES[name](spark, empty).count() == 0


def test_pipeline(spark, odd, empty):
    assert corpus_pipeline.run(spark, odd).count() > 10
    assert corpus_pipeline.run(spark, empty).count() == 0
