"""Connected components of a link table, in rounds of joins and minima."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from starpass.session import materialise, release


def connected_components(links: DataFrame) -> DataFrame:
    """(id, component) of every id in links (a, b): component is the smallest id that can be reached.

    Each vertex points to a smaller one. A round takes, for every vertex, the least grandparent among its neighbours, and gives it
    to the vertex, to its parent and to itself by way of its own grandparent; depth falls about by half each round. Rounds are
    written to the shared folder, so lineage stays short and a lost executor costs one round.
    No links: no rows. Links with a null end are left out, repeated ones and loops do no harm.
    """
    spark = links.sparkSession
    pairs = links.select("a", "b").where("a is not null and b is not null")
    edges, edges_at = materialise(pairs.unionAll(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "edges")
    state, state_at = materialise(edges.groupBy(F.col("a").alias("v")).agg(F.least(F.min("b"), F.first("a")).alias("f")), "labels")
    before = None
    while True:
        now = state.agg(F.sum(F.col("f").cast("decimal(38,0)"))).first()[0]
        if now == before:
            break
        before = now
        parent = state.select(F.col("v").alias("p"), F.col("f").alias("g"))
        far = state.join(parent, F.col("f") == F.col("p")).select("v", "f", "g")
        near = edges.join(far.select(F.col("v").alias("u"), "g"), F.col("b") == F.col("u")).groupBy(F.col("a").alias("w")).agg(F.min("g").alias("m"))
        told = far.join(near, F.col("v") == F.col("w")).select(
            F.inline(F.array(F.struct(F.col("v").alias("v"), F.least("f", "g", "m").alias("f")), F.struct(F.col("f").alias("v"), F.least("g", "m").alias("f"))))
        )
        state, new_at = materialise(told.groupBy("v").agg(F.min("f").alias("f")), "labels")
        release(spark, state_at)
        state_at = new_at
    release(spark, edges_at)
    return state.select(F.col("v").alias("id"), F.col("f").alias("component"))
