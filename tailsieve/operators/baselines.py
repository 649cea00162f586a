"""Baselines: neighbour tightness between windows (relational) and compressed eigen equations.

Both are rebuilt from public knowledge of the methods; each has one parameter.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def neighbor_scores(corr: DataFrame, previous: DataFrame, neighbors: int) -> DataFrame:
    """(window_id, source_id, raw): change of the tightness of a source's neighbourhood since the window before.

    corr (window_id, i, j, corr), i < j; previous (window_id, ref_id), ref null for the first
    of an interval, which scores 0. Distance is -log |corr|; the neighbours nearest by it (ties by id)
    share a coupling exp(-(d / mean distance)^2), the source itself counting 1.
    """
    both = corr.union(corr.select("window_id", F.col("j"), F.col("i"), "corr"))
    d = -F.log(F.greatest(F.least(F.abs(F.coalesce("corr", F.lit(0.0))), F.lit(1 - 1e-9)), F.lit(1e-9)))
    near = both.select("window_id", "i", "j", d.alias("d"))
    rank = F.row_number().over(Window.partitionBy("window_id", "i").orderBy("d", "j"))
    near = near.withColumn("in_set", rank <= neighbors)
    own = Window.partitionBy("window_id", "i")
    near = near.withColumn("s", F.avg(F.when(F.col("in_set"), F.col("d"))).over(own)).withColumn("e", F.exp(-(F.col("d") / F.col("s")) * (F.col("d") / F.col("s"))))
    near = near.withColumn("c", F.col("e") / (1 + F.sum(F.when(F.col("in_set"), F.col("e")).otherwise(0.0)).over(own))).select("window_id", "i", "j", "in_set", "c")
    ref = near.select(F.col("window_id").alias("ref_id"), "i", "j", F.col("in_set").alias("in_ref"), F.col("c").alias("c_ref"))
    pair = near.join(F.broadcast(previous.where("ref_id is not null")), "window_id").join(ref, ["ref_id", "i", "j"])
    change = lambda s: F.abs(F.sum(F.when(F.col(s), F.col("c") - F.col("c_ref")).otherwise(0.0)))
    scored = pair.groupBy("window_id", "i").agg(F.greatest(change("in_ref"), change("in_set")).alias("raw"))
    every = both.select("window_id", "i").distinct()
    return every.join(scored, ["window_id", "i"], "left").select("window_id", F.col("i").alias("source_id"), F.coalesce("raw", F.lit(0.0)).alias("raw"))


def neighbor_scores_clean(corr: DataFrame, clean: DataFrame, neighbors: int) -> DataFrame:
    """(window_id, source_id, raw): change of tightness against one reference, the median correlation of each pair over clean windows.

    corr and clean are (window_id, i, j, corr), i < j; the reference is p * p / 2 rows.
    """
    ref = clean.groupBy("i", "j").agg(F.percentile("corr", F.lit(0.5)).alias("corr"))
    both = corr.unionByName(ref.withColumn("window_id", F.lit(-1).cast("long")))
    previous = corr.select("window_id").distinct().withColumn("ref_id", F.lit(-1).cast("long"))
    return neighbor_scores(both, previous, neighbors).where("window_id >= 0")


def _compress(c: int, label):
    def run(batches):
        import numpy as np
        import pyarrow as pa

        from tailsieve.functions import linalg as L

        for batch in batches:
            w, s, q, v, u = [], [], [], [], []
            for window, p, xs in zip(batch.column("window_id").to_pylist(), batch.column("p").to_pylist(), batch.column("xs")):
                corr = L.correlation(np.asarray(xs.values.to_numpy(zero_copy_only=False)).reshape(-1, p))
                part = L.compressed_eigen(corr, np.array(label), c)
                _, vec = L.eigen(np.abs(corr))
                for i in range(p):
                    for j in range(c):
                        w.append(window), s.append(i), q.append(j), v.append(float(part[i, j])), u.append(float(abs(vec[i, 0])))
            yield pa.record_batch([pa.array(w, pa.int64()), pa.array(s, pa.int64()), pa.array(q, pa.int32()), pa.array(v, pa.float64()), pa.array(u, pa.float64())], ["window_id", "source_id", "cluster", "part", "u"])

    return run


def eigen_parts(rows: DataFrame, n_clusters: int) -> DataFrame:
    """(window_id, source_id, cluster, part, u): sources are clustered on the first window (p labels on the driver)."""
    import numpy as np

    from tailsieve.functions import linalg as L

    first = rows.orderBy("window_id").first()
    if first is None:
        return rows.sparkSession.createDataFrame([], "window_id long, source_id long, cluster int, part double, u double")
    corr = L.correlation(np.array(first["xs"]).reshape(-1, first["p"]))
    label = [int(x) for x in L.clusters(np.abs(corr), n_clusters)]
    return rows.select("window_id", "p", "xs").mapInArrow(_compress(n_clusters, label), "window_id long, source_id long, cluster int, part double, u double")


def eigen_scores(parts: DataFrame) -> DataFrame:
    """(window_id, source_id, raw): squared standardised distance of a source's compressed equation from its mean over windows."""
    stat = parts.groupBy("source_id", "cluster").agg(F.avg("part").alias("m"), F.stddev_pop("part").alias("sd"))
    z = F.when(F.col("sd") > 1e-12, (F.col("part") - F.col("m")) / F.col("sd")).otherwise(0.0)
    return parts.join(stat, ["source_id", "cluster"]).groupBy("window_id", "source_id").agg(F.sum(z * z).alias("raw"))
