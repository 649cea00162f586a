"""Parameter grids, best combinations and sensitivity to one parameter."""

from __future__ import annotations

from itertools import product

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tailsieve.functions.linalg import Spec
from tailsieve.operators import baselines, evaluate, scoring, solvers

#: The ranges of the printed experiments (fixed values): powers of two for both penalties, thresholds, head sizes by set.
LAMBDAS = [2.0**e for e in range(-8, 9)]
DELTAS = [i / 10 for i in range(1, 10)]
HEADS = {"w5": [1, 2, 3, 4], "w6": [1, 2, 3, 4], "w7": [2, 3, 4, 5, 6, 7]}
NEIGHBORS = {"w5": [2, 3, 4, 5, 6], "w6": [2, 3, 4, 5, 6], "w7": list(range(2, 11))}
CLUSTERS = [2, 3, 4]
#: The printed best combinations (fixed values): (lam1, k) of the joint, (lam1, lam2, delta, k) of the graph method.
PRESETS = {
    "w5": {"joint_sparse": (2.0**-3, 1), "graph_joint_sparse": (2.0**-4, 2.0**-4, 0.6, 1)},
    "w6": {"joint_sparse": (2.0**-7, 1), "graph_joint_sparse": (2.0**-5, 2.0**-6, 0.6, 1)},
    "w7": {"joint_sparse": (2.0**-2, 5), "graph_joint_sparse": (2.0**-2, 2.0**-8, 0.5, 5)},
}
#: Steps of the searches that the queries run for the graph method; the whole grid is grid().
COARSE_LAMBDAS = [2.0**e for e in (-3, 0, 1, 2)]
COARSE_DELTAS = [0.3, 0.6]
#: How precisely a search solves; its best combinations are then solved as all others.
SEARCH = {"tol": 1e-3, "max_inner": 100, "max_outer": 40, "step": "fixed", "polish": False}
#: Values of the sensitivity curves.
AXES = {"lam1": [2.0**e for e in range(-8, 9, 2)], "lam2": [2.0**e for e in range(-8, 9, 2)], "delta": [0.0, 0.15, 0.3, 0.45, 0.6, 0.8, 1.0], "k": [1, 2, 3, 4]}


def grid(spark: SparkSession, name: str) -> DataFrame:
    """(k, lam1, lam2, delta): the full grid of a workload, made on the cluster."""
    axes = [("k", HEADS[name], "int"), ("lam1", LAMBDAS, "double"), ("lam2", LAMBDAS, "double"), ("delta", DELTAS, "double")]
    out = spark.range(1)
    for column, values, kind in axes:
        out = out.withColumn(column, F.explode(F.array(*[F.lit(v) for v in values]).cast(f"array<{kind}>")))
    return out.drop("id")


def window_grid(corr: DataFrame, name: str) -> DataFrame:
    """(window_id, k, lam1, lam2, delta, n_edges): the tasks of a full search, every combination for each window that the data fill.

    n_edges counts the pairs of sources above the threshold, so equal counts of a window mean the same graph and the same solution.
    """
    deltas = F.explode(F.array(*[F.lit(x) for x in DELTAS])).alias("delta")
    edges = corr.select("window_id", "corr", deltas).groupBy("window_id", "delta").agg(F.count_if(F.col("corr") > F.col("delta")).alias("n_edges"))
    # windows times thresholds meet the broadcast combinations
    return edges.join(F.broadcast(grid(corr.sparkSession, name)), "delta").select("window_id", "k", "lam1", "lam2", "delta", "n_edges")


def combinations(axes: dict[str, list], base: Spec = Spec()) -> list[tuple[int, str, Spec]]:
    keys = list(axes)
    method = "graph_joint_sparse" if "lam2" in axes or base.lam2 else "joint_sparse"
    return [(i, method, solvers.at_param(base, **dict(zip(keys, v)))) for i, v in enumerate(product(*axes.values()))]


def joint_grid(name: str, first: int = 0) -> list[tuple[int, str, Spec]]:
    """Every penalty and head size of the joint method."""
    return [(first + i, "joint_sparse", Spec(k=k, lam1=lam, **SEARCH)) for i, (k, lam) in enumerate(product(HEADS[name], LAMBDAS))]


def graph_grid(name: str, first: int = 0, lambdas=COARSE_LAMBDAS, deltas=COARSE_DELTAS) -> list[tuple[int, str, Spec]]:
    """Combinations of the graph method; with LAMBDAS and DELTAS the whole grid."""
    heads = HEADS[name][:2]
    if lambdas is LAMBDAS:
        heads = HEADS[name]
    return [(first + i, "graph_joint_sparse", Spec(k=k, lam1=a, lam2=b, delta=d, **SEARCH)) for i, (k, a, b, d) in enumerate(product(heads, lambdas, lambdas, deltas))]


_TABLE = "param_id int, method string, k int, lam1 double, lam2 double, delta double, neighbors int, clusters int"


def param_auc(rows: DataFrame, truth: DataFrame, specs: list[tuple[int, str, Spec]], parts: int = 1) -> DataFrame:
    """(param_id, method, k, lam1, lam2, delta, neighbors, clusters, auc) pooled over all windows.

    Windows times parameters are the tasks: parts deals the parameters of each window, so a
    search spreads over the cluster and a lost executor repeats its share alone.
    """
    spark = rows.sparkSession
    scores = scoring.of_solution(solvers.solve(rows, specs, parts=parts)).join(F.broadcast(truth), ["window_id", "source_id"])
    auc = evaluate.auc(scores.withColumn("score", F.round("norm", 9)), ["param_id", "method"])
    graph = lambda m, v: v if m.startswith("graph") else None
    table = spark.createDataFrame([(i, m, s.k, s.lam1, graph(m, s.lam2), graph(m, s.delta), None, None) for i, m, s in specs], _TABLE)
    return table.join(auc, ["param_id", "method"], "left")


def baseline_auc(rows: DataFrame, corr: DataFrame, clean: DataFrame, truth: DataFrame, name: str) -> DataFrame:
    """(method, k, lam1, lam2, delta, neighbors, clusters, auc) of both baselines over their ranges."""
    out = None
    runs = [("neighbor_score", "neighbors", n, baselines.neighbor_scores_clean(corr, clean, n)) for n in NEIGHBORS[name]]
    runs += [("eigen_compress", "clusters", c, baselines.eigen_scores(baselines.eigen_parts(rows, c))) for c in CLUSTERS]
    for method, column, value, raw in runs:
        one = raw.select(F.lit(method).alias("method"), F.lit(value).alias("value"), "window_id", "source_id", F.round("raw", 9).alias("score"))
        out = one if out is None else out.union(one)
    auc = evaluate.auc(out.join(F.broadcast(truth), ["window_id", "source_id"]), ["method", "value"])
    empty = [F.lit(None).cast(t).alias(c) for c, t in (("k", "int"), ("lam1", "double"), ("lam2", "double"), ("delta", "double"))]
    value = lambda m: F.when(F.col("method") == m, F.col("value")).cast("int")
    return auc.select("method", *empty, value("neighbor_score").alias("neighbors"), value("eigen_compress").alias("clusters"), "auc")


def best_params(auc: DataFrame, keys: list[str]) -> DataFrame:
    """The combination of highest AUC per group; ties go to the smaller parameters."""
    more = [c for c in ("neighbors", "clusters") if c in auc.columns]
    order = Window.partitionBy(*keys).orderBy(F.desc("auc"), "k", "lam1", "lam2", "delta", *more)
    return auc.withColumn("r", F.row_number().over(order)).where("r = 1").drop("r")


def sensitivity(rows: DataFrame, truth: DataFrame, base: Spec, parameter: str, values: list) -> DataFrame:
    """AUC as a function of one parameter, the others fixed."""
    return param_auc(rows, truth, combinations({parameter: values}, base)).select(F.lit(parameter).alias("parameter"), F.col(parameter).cast("double").alias("value"), "auc")


def sensitivity_at_best(rows: DataFrame, truth: DataFrame, name: str, parameter: str, values: list) -> DataFrame:
    """(parameter, value, auc): one parameter varies, the others stay at the best of the graph method's coarse grid (one row on the driver)."""
    found = best_params(param_auc(rows, truth, graph_grid(name), parts=16).withColumn("auc", F.round("auc", 3)), ["method"]).first()
    base = Spec(k=found["k"], lam1=found["lam1"], lam2=found["lam2"], delta=found["delta"])
    specs = [(i, "graph_joint_sparse", solvers.at_param(base, **{parameter: v})) for i, v in enumerate(values)]
    return param_auc(rows, truth, specs, parts=len(specs)).select(F.lit(parameter).alias("parameter"), F.col(parameter).cast("double").alias("value"), "auc")
