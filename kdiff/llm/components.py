"""Connected components by alternating large-star and small-star steps on DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kdiff.llm.common import cut


def _large(edges: DataFrame) -> DataFrame:
    both = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
    return both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b")


def _small(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = down.groupBy("a").agg(F.min("b").alias("m"))
    moved = down.join(least, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.union(least.select("a", F.col("m").alias("b"))).where("a <> b")


def components(edges: DataFrame) -> DataFrame:
    """(id, component_id) for every id in ``edges(a, b)`` that is not the least of its component.

    The component's id is the least id in it. Ids without an edge do not occur. An
    edge's direction and repetition do not matter; nulls and loops are ignored. The
    number of rounds is logarithmic for chains and two for stars; each round is
    checkpointed.
    """
    now = cut(edges.select("a", "b").where("a <> b").distinct())
    mark = lambda e: tuple(e.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
    seen = mark(now)
    while seen[0]:
        now = cut(_small(_large(now)).distinct())
        new = mark(now)
        if new == seen:
            break
        seen = new
    return now.select(F.col("a").alias("id"), F.col("b").alias("component_id"))
