"""Scores of sources from tail loadings, and localisation by a cut-off."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def raw_scores(loading: DataFrame, k: int, keys: list[str], norm: str = "l1") -> DataFrame:
    """(keys, source_id, raw): length of a source's tail row (components k and up) over its entries."""
    tail = loading.where(F.col("component") >= k)
    length = F.sum(F.abs("weight")) if norm == "l1" else F.sqrt(F.sum(F.col("weight") * F.col("weight")))
    return tail.groupBy(*keys, "source_id").agg((length / F.count("*")).alias("raw"))


def normalize(scores: DataFrame, keys: list[str]) -> DataFrame:
    """Adds norm, the share of the largest raw score of the group, and all_clear where that is 0 (then norm is 0)."""
    top = F.max("raw").over(Window.partitionBy(*keys))
    return scores.withColumn("norm", F.when(top > 1e-12, F.col("raw") / top).otherwise(0.0)).withColumn("all_clear", top <= 1e-12)


def of_solution(solution: DataFrame) -> DataFrame:
    """(window_id, param_id, method, source_id, raw, norm, all_clear) as the kernel computed them."""
    z = F.arrays_zip("raw", "norm")
    rows = solution.select("window_id", "param_id", "method", "all_clear", F.posexplode(z).alias("source_id", "z"))
    return rows.select("window_id", "param_id", "method", F.col("source_id").cast("long"), F.col("z.raw").alias("raw"), F.col("z.norm").alias("norm"), "all_clear")


def localize(scores: DataFrame, cut: float) -> DataFrame:
    return scores.withColumn("flag", (F.col("norm") > cut).cast("int"))
