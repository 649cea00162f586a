"""Source graphs: thresholded correlations or a given structure; Laplacians as rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def threshold_edges(corr: DataFrame, delta: float, corr_mode: str = "signed", weighting: str = "binary") -> DataFrame:
    """(window_id, i, j, w), i < j: pairs whose correlation is greater than delta; w is 1 or the correlation."""
    c = F.abs("corr") if corr_mode == "absolute" else F.col("corr")
    return corr.where(c > delta).select("window_id", "i", "j", (F.lit(1.0) if weighting == "binary" else c).alias("w"))


def region_edges(nation: DataFrame) -> DataFrame:
    """Given graph: nations of the same region, every pair with weight 1."""
    a = nation.select(F.col("n_nationkey").cast("long").alias("i"), "n_regionkey")
    b = nation.select(F.col("n_nationkey").cast("long").alias("j"), "n_regionkey")
    return a.join(b, "n_regionkey").where("i < j").select("i", "j", F.lit(1.0).alias("w"))


def laplacian(edges: DataFrame, keys: list[str], kind: str = "combinatorial") -> DataFrame:
    """(keys, i, j, l): degree on the diagonal, minus the weight beside it, both triangles; only sources with edges.

    "normalized" divides by the roots of both degrees.
    """
    both = edges.select(*keys, "i", "j", "w").union(edges.select(*keys, F.col("j"), F.col("i"), "w"))
    degree = both.groupBy(*keys, "i").agg(F.sum("w").alias("d"))
    if kind == "normalized":
        di, dj = degree.withColumnRenamed("d", "di"), degree.select(*keys, F.col("i").alias("j"), F.col("d").alias("dj"))
        off = both.join(di, [*keys, "i"]).join(dj, [*keys, "j"]).select(*keys, "i", "j", (-F.col("w") / F.sqrt(F.col("di") * F.col("dj"))).alias("l"))
        return off.union(degree.select(*keys, "i", F.col("i"), F.lit(1.0)))
    return both.select(*keys, "i", "j", (-F.col("w")).alias("l")).union(degree.select(*keys, "i", F.col("i"), "d"))


def smoothness(scores: DataFrame, edges: DataFrame) -> DataFrame:
    """(window_id, spread): half the weighted squared differences of scores over linked sources; 0 without edges."""
    a = scores.select("window_id", F.col("source_id").alias("i"), F.col("norm").alias("a"))
    b = scores.select("window_id", F.col("source_id").alias("j"), F.col("norm").alias("b"))
    linked = edges.join(a, ["window_id", "i"]).join(b, ["window_id", "j"])
    spread = linked.groupBy("window_id").agg((F.sum(F.col("w") * (F.col("a") - F.col("b")) * (F.col("a") - F.col("b"))) / 2).alias("spread"))
    return scores.select("window_id").distinct().join(spread, "window_id", "left").select("window_id", F.coalesce("spread", F.lit(0.0)).alias("spread"))
