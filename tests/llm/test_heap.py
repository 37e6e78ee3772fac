"""Executors that earlier work has made large begin each pipeline stage, and token files, with a small heap."""

from __future__ import annotations

import corpus_pipeline
import pytest
from conftest import SMALL

from starpass.llm import token_files
from starpass.llm.tokens import tokenizer_path
from starpass.session import trim_executors


def full_collections(spark) -> int:
    """Whole collections so far of the heap, which in local mode is that of the only executor; each returns what is not needed."""
    beans = spark._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans()
    return next(b.getCollectionCount() for b in beans if "Old" in b.getName())


def test_trim_executors(spark):
    before = full_collections(spark)
    trim_executors(spark)
    assert full_collections(spark) > before


@pytest.mark.parametrize("name, stage", corpus_pipeline.STAGES)
def test_stages_begin_with_a_small_heap(spark, name, stage):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    before = full_collections(spark)
    stage(spark, docs, SMALL)
    assert full_collections(spark) > before


def test_token_files_begin_and_end_with_a_small_heap(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    before = full_collections(spark)
    token_files.token_digests(docs, tokenizer_path())
    assert full_collections(spark) >= before + 2
