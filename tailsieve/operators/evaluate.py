"""Confusion, ROC curve and area, sparsity; all as aggregations and one ordered running sum of distinct scores."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def confusion(flags: DataFrame, keys: list[str]) -> DataFrame:
    """flags (keys, flag, is_abnormal) to tp, fp, fn, tn, tpr, fpr."""
    c = lambda f, a: F.sum(((F.col("flag") == f) & (F.col("is_abnormal") == a)).cast("long"))
    out = flags.groupBy(*keys).agg(c(1, 1).alias("tp"), c(1, 0).alias("fp"), c(0, 1).alias("fn"), c(0, 0).alias("tn"))
    return out.withColumn("tpr", F.try_divide(F.col("tp").cast("double"), F.col("tp") + F.col("fn"))).withColumn("fpr", F.try_divide(F.col("fp").cast("double"), F.col("fp") + F.col("tn")))


def abnormal(moved: DataFrame) -> DataFrame:
    """Windowed moves of cells (window_id, source_id, x) to (window_id, source_id, is_abnormal): whether any cell of the source moved."""
    return moved.groupBy("window_id", "source_id").agg((F.max("x") > 1e-6).cast("int").alias("is_abnormal"))


def roc(scored: DataFrame, keys: list[str]) -> DataFrame:
    """scored (keys, score, is_abnormal) to (keys, cut, tp, fp, tpr, fpr): flagged is score >= cut, a cut at each distinct score."""
    cells = scored.groupBy(*keys, F.col("score").alias("cut")).agg(F.sum("is_abnormal").cast("long").alias("pos"), (F.count("*") - F.sum("is_abnormal")).cast("long").alias("neg"))
    down = Window.partitionBy(*keys).orderBy(F.desc("cut")).rowsBetween(Window.unboundedPreceding, 0)
    all_ = Window.partitionBy(*keys)
    out = cells.select(*keys, "cut", F.sum("pos").over(down).alias("tp"), F.sum("neg").over(down).alias("fp"), F.sum("pos").over(all_).alias("p"), F.sum("neg").over(all_).alias("n"))
    return out.select(*keys, "cut", "tp", "fp", F.try_divide(F.col("tp").cast("double"), F.col("p")).alias("tpr"), F.try_divide(F.col("fp").cast("double"), F.col("n")).alias("fpr"))


def auc(scored: DataFrame, keys: list[str], how: str = "trapezoid") -> DataFrame:
    """(keys, auc); null if one of the classes is empty. "rank" counts ordered pairs, ties half."""
    if how == "rank":
        cells = scored.groupBy(*keys, "score").agg(F.sum("is_abnormal").cast("double").alias("pos"), (F.count("*") - F.sum("is_abnormal")).cast("double").alias("neg"))
        below = Window.partitionBy(*keys).orderBy("score").rowsBetween(Window.unboundedPreceding, -1)
        wins = F.col("pos") * (F.coalesce(F.sum("neg").over(below), F.lit(0.0)) + F.col("neg") / 2)
        return cells.withColumn("wins", wins).groupBy(*keys).agg(F.try_divide(F.sum("wins"), F.sum("pos") * F.sum("neg")).alias("auc"))
    curve = roc(scored, keys)
    before = Window.partitionBy(*keys).orderBy(F.desc("cut"))
    step = (F.col("fpr") - F.coalesce(F.lag("fpr").over(before), F.lit(0.0))) * (F.col("tpr") + F.coalesce(F.lag("tpr").over(before), F.lit(0.0))) / 2
    return curve.withColumn("step", step).groupBy(*keys).agg(F.sum("step").alias("auc"))


def sparsity(loading: DataFrame, k: int, keys: list[str], tol: float = 1e-9) -> DataFrame:
    """(keys, zero_rows, kept, zero_entries): sources whose whole tail row is 0, the others, and zeros in the tail."""
    rows = loading.where(F.col("component") >= k).groupBy(*keys, "source_id").agg(F.max(F.abs("weight")).alias("top"), F.sum((F.abs("weight") <= tol).cast("long")).alias("zeros"))
    return rows.groupBy(*keys).agg(F.sum((F.col("top") <= tol).cast("long")).alias("zero_rows"), F.sum((F.col("top") > tol).cast("long")).alias("kept"), F.sum("zeros").alias("zero_entries"))
