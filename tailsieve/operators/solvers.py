"""The solvers over all windows: one Arrow pass, many windows per batch, all parameters of a window in its task."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tailsieve.functions.linalg import Spec

#: One row per window and parameter set: name and type of every column.
FIELDS = {
    "window_id": "long", "param_id": "int", "method": "string", "status": "string", "p": "int", "k": "int",
    "converged": "boolean", "rounds": "int", "inner": "int", "doublings": "int", "head_cosine": "double",
    "objective": "double", "strict_objective": "double", "all_clear": "boolean", "kept": "int", "spe": "double", "spe_kept": "double",
    "a": "array<double>", "b": "array<double>", "raw": "array<double>", "norm": "array<double>", "trace": "array<double>",
    "ok_orthonormal": "boolean", "ok_rows": "boolean", "ok_rotation": "boolean", "ok_monotone": "boolean", "ok_converged": "boolean",
}
SOLUTION = ", ".join(f"{name} {kind}" for name, kind in FIELDS.items())
#: Certificate flags of the alternating methods.
FLAGS = [name for name in FIELDS if name.startswith("ok_")]


def _arrow_schema():
    import pyarrow as pa

    kinds = {"long": pa.int64(), "int": pa.int32(), "string": pa.string(), "boolean": pa.bool_(), "double": pa.float64(), "array<double>": pa.list_(pa.float64())}
    return pa.schema([(name, kinds[kind]) for name, kind in FIELDS.items()])


def _one(L, x, g, method: str, spec: Spec, lap, certify: bool) -> dict:
    """Columns of one window and parameter set."""
    import numpy as np

    if method == "pca":
        _, v = L.eigen(g)
        sol = L.Solution(v, v.copy(), [L.objective(g, v, v, spec.k, 0)], converged=True)
    elif method == "entry_sparse":
        sol = L.entry_sparse(g, spec.k, spec.lam1, spec.lam2, spec.tol, spec.max_inner, spec.max_outer)
    else:
        sol = L.alternate(g, spec, lap)
    raw, norm, clear = L.scores(sol.b, spec.k, spec.norm)
    tail = sol.b[:, spec.k :]
    kept = np.abs(tail).max(axis=1) > 0
    z = L.normalise(x, spec.normalize)
    return {
        "status": "ok", "converged": sol.converged, "rounds": len(sol.trace), "inner": sol.inner, "doublings": sol.doublings,
        "head_cosine": sol.head_cosine, "objective": float(sol.trace[-1]), "strict_objective": L.strict_objective(g, sol.b, spec.k, spec.lam1, spec.lam2 if lap is not None else 0.0, lap),
        "all_clear": clear, "kept": int(kept.sum()), "spe": float(np.sum((z @ tail) ** 2)), "spe_kept": float(np.sum((z[:, kept] @ tail[kept]) ** 2)),
        "a": sol.a.ravel(), "b": sol.b.ravel(), "raw": raw, "norm": norm, "trace": [float(t) for t in sol.trace],
        **(L.certificate(g, sol, spec, lap) if certify and method.endswith("joint_sparse") else {}),
    }


def _solve(specs, given, certify, parts):
    def run(batches):
        import numpy as np
        import pyarrow as pa

        from tailsieve.functions import linalg as L

        schema = _arrow_schema()
        one_graph = None if given is None or isinstance(given, dict) else np.array(given)
        empty = dict.fromkeys(FIELDS)
        for batch in batches:
            share = batch.column("part").to_pylist()
            for window, p, xs, part in zip(batch.column("window_id").to_pylist(), batch.column("p").to_pylist(), batch.column("xs"), share):
                x = np.asarray(xs.values.to_numpy(zero_copy_only=False), float).reshape(-1, p)
                finite, cached, rows = bool(np.isfinite(x).all()), {}, []
                for param, method, spec in specs[part::parts]:
                    head = empty | {"window_id": window, "param_id": param, "method": method, "p": p, "k": spec.k}
                    if not finite:
                        rows.append(head | {"status": "not finite", "converged": False})
                        continue
                    key = (spec.normalize, spec.gram_scale)
                    if key not in cached:
                        cached[key] = L.gram(x, *key)
                    lap = None
                    if method == "graph_joint_sparse":
                        lap = np.array(given[window]) if isinstance(given, dict) and window in given else one_graph
                        if lap is None:
                            lap = L.laplacian(L.correlation(x), spec.delta, spec.corr_mode, spec.weighting, spec.kind)
                    rows.append(head | _one(L, x, cached[key], method, spec, lap, certify))
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, schema)

    return run


def solve(rows: DataFrame, specs: list[tuple[int, str, Spec]], laplacian=None, certify: bool = False, parts: int = 1) -> DataFrame:
    """Solutions of every window and parameter: rows (window_id, p, xs) of windows.window_rows().

    specs: (param_id, method, Spec) with method pca, entry_sparse, joint_sparse or
    graph_joint_sparse; the last takes its graph from the window's correlations or a given
    Laplacian (one for all windows, or a dict by window, other windows by correlation).
    Windows are independent, so a lost executor repeats its own; parts deals the parameters
    of a window to so many rows of different tasks, for searches. A source that is constant
    in a window has no edges and score 0. A window with a value that is not finite comes
    back with status "not finite" and no solution; the others are solved.
    """
    some = rows.select("window_id", "p", "xs")
    if parts > 1:
        some = some.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(parts - 1)))).repartition("window_id", "part")
    else:
        some = some.withColumn("part", F.lit(0))
    return some.mapInArrow(_solve(specs, laplacian, certify, parts), SOLUTION)


def _bound(k: int, normalize: str):
    def run(batches):
        import numpy as np
        import pyarrow as pa

        from tailsieve.functions import linalg as L

        for batch in batches:
            found = [L.bound_holds(L.gram(np.asarray(xs.values.to_numpy(zero_copy_only=False), float).reshape(-1, p), normalize), k) for p, xs in zip(batch.column("p").to_pylist(), batch.column("xs"))]
            top, below, above = zip(*found) if found else ((), (), ())
            yield pa.record_batch([batch.column("window_id"), pa.array(top, pa.float64()), pa.array(below, pa.bool_()), pa.array(above, pa.bool_())], ["window_id", "bound", "survives_below", "vanishes_above"])

    return run


def penalty_bound(rows: DataFrame, k: int = 1, normalize: str = "zscore") -> DataFrame:
    """(window_id, bound, survives_below, vanishes_above): the all-clear penalty, tried at 0.98 and 1.02 of it."""
    return rows.select("window_id", "p", "xs").mapInArrow(_bound(k, normalize), "window_id long, bound double, survives_below boolean, vanishes_above boolean")


def joint_sparse(rows: DataFrame, k: int = 1, lam1: float = 4.0, **more) -> DataFrame:
    return solve(rows, [(0, "joint_sparse", Spec(k=k, lam1=lam1, **more))])


def graph_joint_sparse(rows: DataFrame, k: int = 1, lam1: float = 4.0, lam2: float = 2.0, delta: float = 0.6, laplacian=None, **more) -> DataFrame:
    return solve(rows, [(0, "graph_joint_sparse", Spec(k=k, lam1=lam1, lam2=lam2, delta=delta, **more))], laplacian)


def loadings(solution: DataFrame) -> DataFrame:
    """(window_id, param_id, method, source_id, component, weight) of B."""
    at = solution.select("window_id", "param_id", "method", "p", F.posexplode("b").alias("at", "weight"))
    return at.select("window_id", "param_id", "method", F.floor(F.col("at") / F.col("p")).alias("source_id"), (F.col("at") % F.col("p")).alias("component"), "weight")


def at_param(spec: Spec, **change) -> Spec:
    return replace(spec, **change)
