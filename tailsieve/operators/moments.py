"""Gram matrices and correlations as DataFrames: by pairs, or by panes that merge exactly."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tailsieve.operators.windows import panes
from tailsieve.sources.workloads import Layout


def pair_sums(panel: DataFrame, keys: list[str]) -> DataFrame:
    """Per group of keys and pair i <= j: n, means and the centred co-moment c.

    One row per tick with its sources side by side replaces the self-join: the pairs are
    exploded from it, so a reading is shuffled once.
    """
    ticks = panel.groupBy(*keys, "tick").agg(F.array_sort(F.collect_list(F.struct("source_id", "x"))).alias("row"))
    pairs = ticks.select(*keys, F.explode(F.flatten(F.transform("row", lambda a: F.transform(F.filter("row", lambda b: b["source_id"] >= a["source_id"]), lambda b: F.struct(a["source_id"].alias("i"), b["source_id"].alias("j"), a["x"].alias("xi"), b["x"].alias("xj")))))).alias("q"))
    q = pairs.select(*keys, "q.*")
    return q.groupBy(*keys, "i", "j").agg(F.count("*").alias("n"), F.avg("xi").alias("mi"), F.avg("xj").alias("mj"), (F.covar_pop("xi", "xj") * F.count("*")).alias("c"))


def pair_sums_by_join(panel: DataFrame, keys: list[str]) -> DataFrame:
    """The same by an equi self-join on group and tick."""
    a = panel.select(*keys, "tick", F.col("source_id").alias("i"), F.col("x").alias("xi"))
    b = panel.select(*keys, "tick", F.col("source_id").alias("j"), F.col("x").alias("xj"))
    q = a.join(b, [*keys, "tick"]).where("i <= j")
    return q.groupBy(*keys, "i", "j").agg(F.count("*").alias("n"), F.avg("xi").alias("mi"), F.avg("xj").alias("mj"), (F.covar_pop("xi", "xj") * F.count("*")).alias("c"))


def merge(a: DataFrame, b: DataFrame, keys: list[str]) -> DataFrame:
    """Exact merge of the moments of two disjoint sets of ticks."""
    b = b.select(*keys, "i", "j", *[F.col(c).alias(c + "2") for c in ("n", "mi", "mj", "c")])
    n = F.col("n") + F.col("n2")
    both = a.join(b, [*keys, "i", "j"])
    part = F.col("n") * F.col("n2") / n
    return both.select(*keys, "i", "j", n.alias("n"), ((F.col("mi") * F.col("n") + F.col("mi2") * F.col("n2")) / n).alias("mi"), ((F.col("mj") * F.col("n") + F.col("mj2") * F.col("n2")) / n).alias("mj"), (F.col("c") + F.col("c2") + (F.col("mi") - F.col("mi2")) * (F.col("mj") - F.col("mj2")) * part).alias("c"))


def pane_gram(panel: DataFrame, layout: Layout) -> DataFrame:
    """(window_id, i, j, n, g): centred Gram of half-overlapping windows; every reading is aggregated once, in its pane."""
    pane = pair_sums(panes(panel, layout), ["interval_id", "first_window", "n_windows", "pane"])
    left = pane.where("pane < n_windows").withColumn("window_id", F.col("first_window") + F.col("pane")).select("window_id", "i", "j", "n", "mi", "mj", "c")
    right = pane.where("pane > 0").withColumn("window_id", F.col("first_window") + F.col("pane") - 1).select("window_id", "i", "j", "n", "mi", "mj", "c")
    return merge(left, right, ["window_id"]).select("window_id", "i", "j", "n", F.col("c").alias("g"))


def gram(windowed: DataFrame, strategy: str = "packed") -> DataFrame:
    """(window_id, i, j, n, g) of centred sources, i <= j."""
    sums = (pair_sums if strategy == "packed" else pair_sums_by_join)(windowed, ["window_id"])
    return sums.select("window_id", "i", "j", "n", F.col("c").alias("g"))


def correlation(gram: DataFrame) -> DataFrame:
    """(window_id, i, j, corr) for i < j; null with a constant source."""
    own = gram.where("i = j").select("window_id", F.col("i").alias("s"), F.col("g").alias("v"))
    a = own.select("window_id", F.col("s").alias("i"), F.col("v").alias("vi"))
    b = own.select("window_id", F.col("s").alias("j"), F.col("v").alias("vj"))
    pair = gram.where("i < j").join(a, ["window_id", "i"]).join(b, ["window_id", "j"])
    return pair.select("window_id", "i", "j", F.when((F.col("vi") > 1e-12) & (F.col("vj") > 1e-12), F.col("g") / F.sqrt(F.col("vi") * F.col("vj"))).alias("corr"))
