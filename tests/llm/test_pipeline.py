"""The pipeline's stages on planted cases, and the SQL of the operators that have one."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from synopsis_engine.llm import pipeline_stages as stages
from synopsis_engine.llm import queries

from ..conftest import SMALL
from ..oracle_check import connect, difference


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_sql(spark, name):
    assert difference(spark, connect(SMALL), SMALL, queries.queries()[name], queries.oracle_sql()[name]) == ""


def test_stages(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    item = spark.read.parquet(f"{SMALL}/benchmark.parquet").orderBy("item_id").head()["text"]
    prose = " ".join(f"plain{i} words{i % 7} of prose{i % 13}" for i in range(60))
    near = prose.replace("plain9 ", "other9 ")
    planted = [
        (800_001, prose, "en", "s", 1),
        (800_002, prose, "en", "s", 1),
        (800_003, near, "en", "s", 1),
        (800_004, f"before that {item} and after", "en", "s", 1),
        (800_005, "some text with token = 'abcdef0123456789' inside of it and more words to follow here", None, None, None),
        (None, prose + " null id", "en", "s", None),
    ]
    both = docs.union(spark.createDataFrame(planted, docs.schema))
    ids = lambda df: {r["doc_id"] for r in df.select("doc_id").collect()}
    kept = ids(stages.near_duplicates(spark, both, SMALL))
    assert 800_001 in kept and not {800_002, 800_003} & kept
    clean = ids(stages.decontaminated(spark, both, SMALL))
    assert 800_004 not in clean and {800_001, 800_005, None} <= clean
    safe = stages.secrets(spark, both, SMALL)
    assert safe.count() == both.count() and safe.where("text like '%abcdef0123456789%'").count() == 0
    coded = stages.tokens(spark, both, SMALL)
    assert coded.where(~F.col("round_trip")).count() == 0 and coded.count() == both.count()
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, both.where("false"), SMALL).columns == docs.columns


def test_run(spark):
    out = corpus_pipeline.run(spark, SMALL)
    n = spark.read.parquet(f"{SMALL}/documents.parquet").count()
    assert 0.3 * n < out.count() < n and out.where(~F.col("round_trip")).count() == 0
