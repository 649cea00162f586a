"""Head and tail subspaces: projections, squared prediction error, detection, sources that contribute."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

_SPE = "window_id long, p int, k int, n int, eigenvalues array<double>, spe double, spe_projected double, spe_quadratic double, spe_restricted double, kept int, limit double, flagged boolean, head_tail_sum_ok boolean, cross_ok boolean, eigen_ok boolean, trace_ok boolean"


def q_limit(tail, alpha_z: float) -> float:
    """Limit of the squared prediction error under the normal model (the classic three-moment approximation)."""
    t1, t2, t3 = (float((tail**i).sum()) for i in (1, 2, 3))
    if t1 <= 1e-12 or t2 <= 1e-12:
        return 0.0
    h = 1 - 2 * t1 * t3 / (3 * t2 * t2)
    if abs(h) < 1e-9:
        return t1
    base = alpha_z * (2 * t2 * h * h) ** 0.5 / t1 + 1 + t2 * h * (h - 1) / (t1 * t1)
    return t1 * max(base, 0.0) ** (1 / h)


def _split(k: int, normalize: str, alpha_z: float):
    def run(batches):
        import numpy as np
        import pyarrow as pa

        from tailsieve.functions import linalg as L

        for batch in batches:
            rows = []
            for window, p, xs in zip(batch.column("window_id").to_pylist(), batch.column("p").to_pylist(), batch.column("xs")):
                x = L.normalise(np.asarray(xs.values.to_numpy(zero_copy_only=False)).reshape(-1, p), normalize)
                g = x.T @ x
                w, v = L.eigen(g)
                tail = v[:, k:]
                head, rest = x @ v[:, :k] @ v[:, :k].T, x @ tail @ tail.T
                spe = float(np.clip(w[k:], 0, None).sum())
                zero = np.abs(tail).max(axis=1) <= 1e-9
                limit = q_limit(np.clip(w[k:], 0, None) / len(x), alpha_z) * len(x)
                rows.append((window, p, k, len(x), w, spe, float((rest * rest).sum()), float(np.trace(tail.T @ g @ tail)), float(((x[:, ~zero] @ tail[~zero]) ** 2).sum()), int((~zero).sum()), limit, spe > limit, bool(np.allclose(head + rest, x)), bool(abs((head * rest).sum()) < 1e-6), bool(np.allclose(g @ v, v * w) and np.allclose(v.T @ v, np.eye(p))), bool(np.isclose(np.trace(g), w.sum()))))
            kinds = [pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.list_(pa.float64()), *[pa.float64()] * 4, pa.int32(), pa.float64(), *[pa.bool_()] * 5]
            names = [c.split()[0] for c in _SPE.split(", ")]
            yield pa.record_batch([pa.array(list(c), t) for c, t in zip(zip(*rows), kinds)] if rows else [pa.array([], t) for t in kinds], names)

    return run


def split(rows: DataFrame, k: int = 1, normalize: str = "zscore", alpha_z: float = 1.6448536269514722) -> DataFrame:
    """PCA per window: spectrum, squared prediction error in four equal forms, limit and flag, and checks of the algebra."""
    return rows.select("window_id", "p", "xs").mapInArrow(_split(k, normalize, alpha_z), _SPE)


def quantile_detect(spe: DataFrame, alpha: float = 0.9) -> DataFrame:
    """Flags windows whose error is above the exact quantile over all windows (one scalar)."""
    limit = spe.agg(F.percentile("spe", F.lit(alpha)).alias("cut"))
    return spe.join(F.broadcast(limit)).select("window_id", "spe", "cut", (F.col("spe") > F.col("cut")).cast("int").alias("flag"))


def project(panel: DataFrame, loading: DataFrame, k: int, keys: list[str]) -> DataFrame:
    """(keys, tick, source_id, x, x_head, x_tail): each cell split by orthonormal loadings (keys, source_id, component, weight)."""
    part = panel.join(loading, [*keys, "source_id"]).groupBy(*keys, "tick", "component").agg(F.sum(F.col("x") * F.col("weight")).alias("y"))
    back = part.join(loading, [*keys, "component"]).groupBy(*keys, "tick", "source_id").agg(F.sum(F.when(F.col("component") < k, F.col("y") * F.col("weight")).otherwise(0.0)).alias("x_head"), F.sum(F.when(F.col("component") >= k, F.col("y") * F.col("weight")).otherwise(0.0)).alias("x_tail"))
    return panel.join(back, [*keys, "tick", "source_id"])


def tick_spe(projected: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, tick, spe): squared tail length of every tick."""
    return projected.groupBy(*keys, "tick").agg(F.sum(F.col("x_tail") * F.col("x_tail")).alias("spe"))


def explained_variance(spectrum: DataFrame) -> DataFrame:
    """(window_id, component, share): running share of the spectrum, a help for choosing k."""
    total = F.aggregate("eigenvalues", F.lit(0.0), lambda a, v: a + v)
    rows = spectrum.select("window_id", total.alias("total"), F.posexplode("eigenvalues").alias("component", "value"), "eigenvalues")
    run = F.aggregate(F.slice("eigenvalues", 1, F.col("component") + 1), F.lit(0.0), lambda a, v: a + v)
    return rows.select("window_id", "component", F.try_divide(run, F.col("total")).alias("share"))
