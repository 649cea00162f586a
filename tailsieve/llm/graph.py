"""Connected components of an edge table by alternating large and small stars."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tailsieve.llm.common import saved


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """Hangs neighbours on the least one: the larger neighbours (large star) or the smaller ones and the node itself (small star)."""
    if large:
        both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        pairs = both.where("v > u")
    else:
        both = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
        least = both.groupBy("u").agg(F.min("v").alias("m"))
        pairs = both.select("u", "v").union(least.select("u", F.col("u").alias("v")))
    return pairs.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()


def components(edges: DataFrame) -> DataFrame:
    """(id, comp) for every end of an edge (u, v); comp is the smallest id that links reach.

    A hub with very many neighbours costs a partial aggregation and a join that
    Spark may split, never one task with all its neighbours. Each round is written
    to the shared folder, so a lost executor repeats one round only.
    """
    now = saved(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "edges")
    before = None
    while True:
        mark = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if mark == before or not mark[0]:
            break
        before = mark
        now = saved(_star(_star(now, True), False), "edges")
    return now.select(F.col("u").alias("id"), F.col("v").alias("comp")).union(now.select("v", "v").distinct())
