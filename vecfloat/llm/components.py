"""Connected components by alternating large-star and small-star steps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vecfloat.llm._stage import discard, stage


def _large_star(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Each node's larger neighbours move to the least of its neighbourhood. Also the written minima."""
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = stage(both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")), "components-least")
    return both.where("v > u").hint("merge").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct(), least


def _small_star(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Each node and its smaller neighbours move to the least of them; edges come with u > v and leave so. Also the written minima."""
    least = stage(edges.groupBy("u").agg(F.min("v").alias("m")), "components-least")
    moved = edges.hint("merge").join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.unionByName(least.select("u", F.col("m").alias("v"))).distinct(), least


def _state(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())


def components(edges: DataFrame) -> DataFrame:
    """u, v (long, no nulls) -> node, root: the least node reachable, for all nodes but the roots.

    The minima are aggregated and written before they meet the edges again, so a node with very many
    neighbours costs one row per task, and its edges are joined by a sort-merge join that Spark can
    split. Every round is written to the shared folder.
    """
    now = stage(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "components")
    before = _state(now)
    while before[0]:
        large, least = _large_star(now)
        large = stage(large, "components")
        small, least2 = _small_star(large)
        after = stage(small, "components")
        state = _state(after)
        discard(now, large, least, least2)
        now = after
        if state == before:
            break
        before = state
    return now.select(F.col("u").alias("node"), F.col("v").alias("root"))
