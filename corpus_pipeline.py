"""From raw documents to packed pieces: quality rules, line dedup, near copies, mixture, packing.

Each stage gets its predecessor's rows, written as Parquet and read again. All but the last return the columns of documents. A stage begins by
trimming the executors: they would else keep the largest heap of any stage before, beside the Python workers of this one.

Edge cases, in every stage: rows with nulls in any column, empty and very long texts, repeated rows and ids, empty tables and further columns, whatever
their names, are passed on or judged as the stage's docstring says; without labels the base rules alone decide on quality.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starpass.llm import line_dedup, mixing, packing, quality
from starpass.llm import near_copies as near_copies_of
from starpass.llm.tokens import tokenizer_path
from starpass.session import materialise, trim_executors


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rules and the classifier keep. A null or empty text has too few words and goes; repeated rows are judged each."""
    trim_executors(spark)
    return quality.keep_good(docs, quality.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document, without lines that three or more hold; n_chars follows the text, null with it. A text that loses nothing stays as it is."""
    trim_executors(spark)
    cleaned = line_dedup.strip_documents(docs)
    return cleaned.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else cleaned


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, the smallest id, of each group of near copies: five-word shingles, Jaccard similarity of 0.8 or more.

    The SimHash search's links over these shingles are verified, and shared shingles complete what no searchable radius reaches. Null, empty and
    blank texts are copies of each other; rows with one id and text stay or go together; a null id stands for others only if all are null.
    """
    trim_executors(spark)
    return near_copies_of.keep_first(docs, width=5)


def source_mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mixture takes them. Those without words are never taken; a null source is a source."""
    trim_executors(spark)
    return mixing.mixed_documents(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of power-of-two lengths, with their ids. A null or empty text is one piece, its end id."""
    trim_executors(spark)
    # A smaller cache than alone: the executors' heaps still grow beside it.
    return packing.pack_documents(docs, tokenizer_path(), with_ids=True, cache_segments=200_000)


STAGES = [("quality", quality_rules), ("lines", repeated_lines), ("near copies", near_copies), ("mixture", source_mixture), ("packing", packed)]

#: The classifier and the tokenizer are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the table documents."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs, _ = materialise(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
