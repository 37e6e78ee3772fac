"""One feature off at a time; each gives the rows of the full plan."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starpass.model import StarQuery, StarSchema
from starpass.operators.staged import one_by_one, staged_star_join
from starpass.operators.star_join import star_join
from starpass.operators.vector_probe import vector_star_join
from starpass.sources.scan import child_session

FEATURES = ("block", "columnar", "sharing", "early_out", "order", "combine", "single_pass", "codegen")


def read_all_columns(fact: DataFrame) -> DataFrame:
    """A filter that is always true and that only a read of every column can decide."""
    return fact.where(F.xxhash64(*fact.columns) >= F.lit(-(1 << 63)))


def ablate(spark: SparkSession, star: Callable[[SparkSession], StarSchema], q: StarQuery, feature: str) -> DataFrame:
    """star makes the schema in a given session: settings differ by child session, never in the caller's."""
    if feature == "block":
        return star_join(star(child_session(spark, spark__sql__parquet__enableVectorizedReader=False)), q)
    if feature == "codegen":
        return star_join(star(child_session(spark, spark__sql__codegen__wholeStage=False)), q)
    schema = star(spark)
    if feature == "columnar":
        facts = schema.facts | {q.fact: read_all_columns(schema.facts[q.fact])}
        return star_join(StarSchema(facts, schema.dims, schema.unique, schema.snapshot, schema.stats), q)
    if feature == "sharing":
        return vector_star_join(schema, q, sharing="task")
    if feature == "early_out":
        return star_join(schema, q, early_out=False)
    if feature == "order":
        return star_join(schema, q, order="given")
    if feature == "combine":
        return star_join(schema, q, combine=False)
    if feature == "single_pass":
        return staged_star_join(schema, q, one_by_one(schema, q))
    raise ValueError(f"a feature is one of {FEATURES}")
