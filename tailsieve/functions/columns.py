"""Vector functions as column expressions, and their SQL registration (scalar, aggregate and table functions)."""

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def row_shrink(array, k: int, tau: float):
    """Proximal map of one loading row as an expression: the head passes, the tail shortens by tau or vanishes."""
    tail = F.slice(array, k + 1, F.size(array))
    norm = F.sqrt(F.aggregate(tail, F.lit(0.0), lambda a, x: a + x * x))
    factor = F.when(norm > tau, 1 - tau / norm).otherwise(0.0)
    return F.transform(array, lambda x, i: F.when(i < k, x).otherwise(x * factor))


def tail_norm(array, k: int, norm: str = "l1"):
    """Length of a loading row behind its first k entries."""
    tail = F.slice(array, k + 1, F.size(array))
    if norm == "l1":
        return F.aggregate(tail, F.lit(0.0), lambda a, x: a + F.abs(x))
    return F.sqrt(F.aggregate(tail, F.lit(0.0), lambda a, x: a + x * x))


def doubles(column: str):
    return F.col(column).cast("array<double>")


def register(spark: SparkSession) -> None:
    """row_shrink(), l2_tail(), gram_agg() and the table function localize_window() for SQL."""
    @F.pandas_udf("array<double>")
    def shrink(rows: pd.Series, k: pd.Series, tau: pd.Series) -> pd.Series:
        from tailsieve.functions.linalg import row_shrink as one

        return pd.Series([None if r is None else one(np.array([r], float), int(a), float(t))[0] for r, a, t in zip(rows, k, tau)])

    @F.pandas_udf("double")
    def l2_tail(rows: pd.Series, k: pd.Series) -> pd.Series:
        return pd.Series([None if r is None else float(np.linalg.norm(np.array(r, float)[int(a) :])) for r, a in zip(rows, k)])

    @F.pandas_udf("double")
    def dot_agg(x: pd.Series, y: pd.Series) -> float:
        return float((x * y).sum())

    @F.udtf(returnType="source_id int, raw double, norm double")
    class LocalizeWindow:
        """Scores of one window given as p and its values tick by tick."""

        def eval(self, p: int, xs: list, k: int, lam1: float):
            from tailsieve.functions import linalg as L

            g = L.gram(np.array(xs, float).reshape(-1, p))
            raw, norm, _ = L.scores(L.alternate(g, L.Spec(k=k, lam1=lam1)).b, k)
            for i in range(p):
                yield i, float(raw[i]), float(norm[i])

    spark.udf.register("row_shrink", shrink)
    spark.udf.register("l2_tail", l2_tail)
    spark.udf.register("gram_agg", dot_agg)
    spark.udtf.register("localize_window", LocalizeWindow)

