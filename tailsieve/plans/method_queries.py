"""Queries of the methods, variants, baselines, measures and experiments, each with SQL where SQL can say what must come out."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tailsieve.functions.columns import doubles, register, row_shrink, tail_norm
from tailsieve.functions.linalg import Spec
from tailsieve.operators import baselines, evaluate, graph, metrics, moments, scoring, solvers, subspace, tuning, windows
from tailsieve.plans import oracle_panels as O
from tailsieve.sources import workloads as W
from tailsieve.sources.tables import day, table, written

Q: dict = {}
SQL: dict[str, str] = {}
JOINT, GRAPH = Spec(lam1=4.0), Spec(lam1=4.0, lam2=2.0)
#: The worked example has one window of 64 ticks, so its penalties are larger.
W1_JOINT, W1_GRAPH = Spec(lam1=8.0), Spec(lam1=8.0, lam2=2.0)


def query(name: str, sql: str | None = None):
    def add(f):
        Q[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def r(column, digits: int = 6):
    """Rounded for comparison, without negative zero."""
    return F.round(column, digits) + F.lit(0.0)


def near(column, digits: int):
    """Rounded by binary scaling as DuckDB does; F.round goes by the decimal text and so differs on ties (0.575 is 0.57 here, 0.58 there)."""
    scale = 10.0**digits
    return F.round(column * scale) / scale


def windowed(spark, d, name, kind="burst") -> DataFrame:
    return windows.count_windows(W.panel(spark, d, name, kind), W.LAYOUTS[name])


def rows(spark, d, name, kind="burst") -> DataFrame:
    layout = W.LAYOUTS[name]
    return windows.window_rows(windowed(spark, d, name, kind), layout.p, layout.size)


def previous(spark: SparkSession, name: str) -> DataFrame:
    w = W.LAYOUTS[name].windows()
    return spark.createDataFrame([(x[0], x[0] - 1 if i and w[i - 1][1] == x[1] else None) for i, x in enumerate(w)], "window_id long, ref_id long")


def with_truth(scores: DataFrame, name: str) -> DataFrame:
    return scores.join(F.broadcast(W.truth(scores.sparkSession, name)), ["window_id", "source_id"])


for _w in ("w1", "w5", "w6", "w7"):
    for _kind in ("ramp", "burst") + (("shift", "flip") if _w == "w5" else ()):
        query(f"{_w}_panel_{_kind}", f"WITH {O.panel(_w, _kind)} SELECT t AS tick, s AS source_id, round(x, 6) + 0.0 AS x FROM panel")(
            lambda spark, d, w=_w, k=_kind: W.panel(spark, d, w, k).select("tick", "source_id", r("x").alias("x"))
        )
for _w, _width in W.FINE.items():
    query(f"{_w}_panel_fine_cells", f"WITH {O.panel(_w, 'burst', _width)} SELECT t AS tick, s AS source_id, round(x, 6) + 0.0 AS x FROM panel")(
        lambda spark, d, w=_w, n=_width: W.panel(spark, d, w, "burst", n).select("tick", "source_id", r("x").alias("x"))
    )
for _w in ("w5", "w6", "w7"):
    query(f"m25_windows_{_w}", f"WITH {O.panel(_w)} SELECT window_id, interval_id, t AS tick, s AS source_id, round(x, 6) + 0.0 AS x FROM w")(
        lambda spark, d, w=_w: windowed(spark, d, w).select("window_id", "interval_id", "tick", "source_id", r("x").alias("x"))
    )
    query(f"m01_gram_{_w}", f"WITH {O.corr(_w)} SELECT window_id, i, j, n, round(g, 4) + 0.0 AS g FROM g")(
        lambda spark, d, w=_w: moments.gram(windowed(spark, d, w)).select("window_id", "i", "j", "n", r("g", 4).alias("g"))
    )
    query(f"m18_correlation_{_w}", f"WITH {O.corr(_w)} SELECT window_id, i, j, round(corr, 6) + 0.0 AS corr FROM c")(
        lambda spark, d, w=_w: moments.correlation(moments.gram(windowed(spark, d, w))).select("window_id", "i", "j", r("corr").alias("corr"))
    )
    query(f"m19_edges_{_w}", f"WITH {O.corr(_w)} SELECT window_id, i, j, 1.0::DOUBLE AS w FROM c WHERE corr > 0.6")(
        lambda spark, d, w=_w: graph.threshold_edges(moments.correlation(moments.gram(windowed(spark, d, w))), 0.6)
    )
    query(
        f"m20_laplacian_{_w}",
        f"""WITH {O.corr(_w)}, e AS (SELECT window_id, i, j FROM c WHERE corr > 0.6), e2 AS (SELECT * FROM e UNION ALL SELECT window_id, j, i FROM e)
SELECT window_id, i, j, -1.0::DOUBLE AS l FROM e2 UNION ALL SELECT window_id, i, i, count(*)::DOUBLE FROM e2 GROUP BY window_id, i""",
    )(lambda spark, d, w=_w: graph.laplacian(graph.threshold_edges(moments.correlation(moments.gram(windowed(spark, d, w))), 0.6), ["window_id"]))
    query(f"w_truth_{_w}", f"WITH {O.panel(_w)} SELECT window_id, s AS source_id, (max(abs(x - 0.5::DOUBLE * z - 2 * sin(2 * 3.141592653589793::DOUBLE * t / 15))) > 1e-6)::INT AS is_abnormal FROM w JOIN z USING (t, s) GROUP BY 1, 2")(
        lambda spark, d, w=_w: evaluate.abnormal(windows.count_windows(W.moved(spark, d, w), W.LAYOUTS[w]))
    )


@query("m01_gram_panes", SQL["m01_gram_w5"])
def _(spark, d):
    return moments.pane_gram(W.panel(spark, d, "w5"), W.LAYOUTS["w5"]).select("window_id", "i", "j", "n", r("g", 4).alias("g"))


@query("m01_gram_self_join", SQL["m01_gram_w5"])
def _(spark, d):
    return moments.gram(windowed(spark, d, "w5"), "pairs").select("window_id", "i", "j", "n", r("g", 4).alias("g"))


@query("v04_edges_absolute", f"WITH {O.corr('w5')} SELECT window_id, i, j, 1.0::DOUBLE AS w FROM c WHERE abs(corr) > 0.0")
def _(spark, d):
    return graph.threshold_edges(moments.correlation(moments.gram(windowed(spark, d, "w5"))), 0.0, "absolute")


@query("v04_edges_none", f"WITH {O.corr('w5')} SELECT window_id, i, j, 1.0::DOUBLE AS w FROM c WHERE corr > 1.0")
def _(spark, d):
    return graph.threshold_edges(moments.correlation(moments.gram(windowed(spark, d, "w5"))), 1.0)


@query("v09_edges_weighted", f"WITH {O.corr('w5')} SELECT window_id, i, j, round(corr, 6) AS w FROM c WHERE corr > 0.3")
def _(spark, d):
    e = graph.threshold_edges(moments.correlation(moments.gram(windowed(spark, d, "w5"))), 0.3, weighting="correlation")
    return e.select("window_id", "i", "j", F.round("w", 6).alias("w"))


@query(
    "v09_laplacian_normalized",
    f"""WITH {O.corr('w5')}, e AS (SELECT window_id, i, j FROM c WHERE corr > 0.6), e2 AS (SELECT * FROM e UNION ALL SELECT window_id, j, i FROM e),
d AS (SELECT window_id, i, count(*)::DOUBLE AS d FROM e2 GROUP BY window_id, i)
SELECT e2.window_id, e2.i, e2.j, round(-1 / sqrt(a.d * b.d), 6) AS l FROM e2 JOIN d a ON a.window_id = e2.window_id AND a.i = e2.i JOIN d b ON b.window_id = e2.window_id AND b.i = e2.j UNION ALL SELECT window_id, i, i, 1.0 FROM d""",
)
def _(spark, d):
    e = graph.threshold_edges(moments.correlation(moments.gram(windowed(spark, d, "w5"))), 0.6)
    return graph.laplacian(e, ["window_id"], "normalized").select("window_id", "i", "j", F.round("l", 6).alias("l"))


@query(
    "w17_region_laplacian",
    """WITH e AS (SELECT a.n_nationkey::BIGINT AS i, b.n_nationkey::BIGINT AS j FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey <> b.n_nationkey)
SELECT i, j, -1.0::DOUBLE AS l FROM e UNION ALL SELECT i, i, count(*)::DOUBLE FROM e GROUP BY i""",
)
def _(spark, d):
    return graph.laplacian(graph.region_edges(table(spark, d, "nation")), [])


def keys_true(name: str, *flags: str, extra: str = "") -> str:
    n = len(W.LAYOUTS[name].windows())
    return f"SELECT unnest(generate_series(0, {n - 1}))::BIGINT AS window_id{extra}, " + ", ".join(f"true AS {f}" for f in flags)


for _w in ("w5", "w6", "w7"):
    query(f"m02_pca_{_w}", keys_true(_w, "eigen_ok", "trace_ok"))(lambda spark, d, w=_w: subspace.split(rows(spark, d, w)).select("window_id", "eigen_ok", "trace_ok"))
    query(f"m04_spe_{_w}", keys_true(_w, "same_projected", "same_quadratic"))(
        lambda spark, d, w=_w: subspace.split(rows(spark, d, w)).select("window_id", (F.abs(F.col("spe") - F.col("spe_projected")) < 1e-6).alias("same_projected"), (F.abs(F.col("spe") - F.col("spe_quadratic")) < 1e-6).alias("same_quadratic"))
    )
    query(f"m16_joint_sparse_{_w}", keys_true(_w, *solvers.FLAGS))(
        lambda spark, d, w=_w: solvers.solve(rows(spark, d, w), [(0, "joint_sparse", JOINT)], certify=True).select("window_id", *solvers.FLAGS)
    )
    query(f"m17_graph_joint_sparse_{_w}", keys_true(_w, *solvers.FLAGS))(
        lambda spark, d, w=_w: solvers.solve(rows(spark, d, w), [(0, "graph_joint_sparse", GRAPH)], certify=True).select("window_id", *solvers.FLAGS)
    )


@query("m03_projection", keys_true("w5", "head_tail_sum_ok", "cross_ok"))
def _(spark, d):
    return subspace.split(rows(spark, d, "w5")).select("window_id", "head_tail_sum_ok", "cross_ok")


@query("m03_project_relational", f"WITH {O.panel('w5')} SELECT window_id, t AS tick, s AS source_id, true AS adds_up FROM w")
def _(spark, d):
    w = windowed(spark, d, "w5")
    v = solvers.loadings(solvers.solve(windows.window_rows(w), [(0, "pca", Spec())])).select("window_id", "source_id", "component", "weight")
    p = subspace.project(w, v, 1, ["window_id"])
    return p.select("window_id", "tick", "source_id", (F.abs(F.col("x_head") + F.col("x_tail") - F.col("x")) < 1e-8).alias("adds_up"))


@query("m04_spe_per_tick", f"WITH {O.panel('w5')} SELECT DISTINCT window_id, t AS tick, true AS not_negative FROM w")
def _(spark, d):
    w = windowed(spark, d, "w5")
    v = solvers.loadings(solvers.solve(windows.window_rows(w), [(0, "pca", Spec())])).select("window_id", "source_id", "component", "weight")
    return subspace.tick_spe(subspace.project(w, v, 1, ["window_id"]), ["window_id"]).select("window_id", "tick", (F.col("spe") >= 0).alias("not_negative"))


@query("m05_detect_qstat")
def _(spark, d):
    return subspace.split(rows(spark, d, "w5")).select("window_id", r("spe").alias("spe"), r("limit").alias("limit"), "flagged")


@query("m05_detect_quantile", "WITH x AS (SELECT vec_id AS window_id, sqrt(list_sum(list_transform(embedding, lambda e: e::DOUBLE * e::DOUBLE))) AS spe FROM embeddings) SELECT window_id, (spe > (SELECT quantile_cont(spe, 0.9) FROM x))::INT AS flag FROM x")
def _(spark, d):
    spe = table(spark, d, "embeddings").select(F.col("vec_id").alias("window_id"), tail_norm(doubles("embedding"), 0, "l2").alias("spe"))
    return subspace.quantile_detect(spe, 0.9).select("window_id", "flag")


@query("m06_contributing_sources", f"WITH win(window_id, interval_id, lo, hi) AS (VALUES {O.truth_rows('w5')}), {O.truth('w5')} SELECT window_id, sum(is_abnormal)::INT AS kept, true AS restricted_is_whole FROM tr GROUP BY window_id")
def _(spark, d):
    """Sources with a zero tail row add nothing to the error; those that stay are the planted ones."""
    s = solvers.solve(rows(spark, d, "w5"), [(0, "joint_sparse", JOINT)])
    return s.select("window_id", "kept", (F.abs(F.col("spe") - F.col("spe_kept")) < 1e-9 * (1 + F.col("spe"))).alias("restricted_is_whole"))


@query("m11_row_shrink", """WITH e AS (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings), n AS (SELECT *, sqrt(list_sum(list_transform(v[5:], lambda x: x * x))) AS n FROM e)
SELECT vec_id, i - 1 AS pos, round(CASE WHEN i <= 4 THEN v[i] WHEN n > 0.5 THEN v[i] * (1 - 0.5 / n) ELSE 0 END, 6) + 0.0 AS x FROM (SELECT *, unnest(generate_series(1, 64)) AS i FROM n)""")
def _(spark, d):
    e = table(spark, d, "embeddings").select("vec_id", F.posexplode(row_shrink(doubles("embedding"), 4, 0.5)).alias("pos", "x"))
    return e.select("vec_id", F.col("pos").cast("long"), r("x").alias("x"))


@query("m11_row_shrink_udf", SQL["m11_row_shrink"])
def _(spark, d):
    register(spark)
    table(spark, d, "embeddings").select("vec_id", doubles("embedding").alias("v")).createOrReplaceTempView("shrink_rows")
    return spark.sql("SELECT vec_id, cast(pos AS long) AS pos, round(x, 6) + cast(0 AS double) AS x FROM (SELECT vec_id, posexplode(row_shrink(v, 4, cast(0.5 AS double))) AS (pos, x) FROM shrink_rows)")


for _w in ("w5", "w6", "w7"):
    query(f"m12_lambda_max_{_w}", keys_true(_w, "survives_below", "vanishes_above"))(
        # a row survives at 0.98 of the bound, none at 1.02 of it
        lambda spark, d, w=_w: solvers.penalty_bound(rows(spark, d, w)).select("window_id", "survives_below", "vanishes_above")
    )


@query("m08_graph_term", """WITH v AS (SELECT vec_id, label, unnest(list_transform(embedding, lambda x: x::DOUBLE)) AS x, unnest(generate_series(1, 64)) AS i FROM embeddings),
e AS (SELECT a.vec_id AS a, b.vec_id AS b FROM embeddings a JOIN embeddings b ON a.label = b.label AND a.vec_id < b.vec_id)
SELECT p.i - 1 AS component, round(sum((p.x - q.x) * (p.x - q.x)) / 2, 4) AS value FROM e JOIN v p ON p.vec_id = a JOIN v q ON q.vec_id = b AND q.i = p.i WHERE p.i > 4 GROUP BY p.i""")
def _(spark, d):
    """The graph term of each tail component: rows are vectors, linked when they share a label.

    The squared differences of all n(n-1)/2 pairs of a label sum up to n * n times its variance, so no pair is made.
    """
    v = table(spark, d, "embeddings").where("label is not null").select("label", F.posexplode(doubles("embedding")).alias("component", "x")).where("component >= 4")
    n = F.count("x").cast("double")
    by_label = v.groupBy("label", F.col("component").cast("long").alias("component")).agg(n.alias("n"), (n * n * F.var_pop("x")).alias("pairs")).where("n > 1")
    return by_label.groupBy("component").agg(F.round(F.sum("pairs") / 2, 4).alias("value"))


_EMB = "WITH v AS (SELECT vec_id % 50 AS g, vec_id AS source_id, unnest(list_transform(embedding, lambda x: x::DOUBLE)) AS x, unnest(generate_series(0, 63)) AS c FROM embeddings), s AS (SELECT g, source_id, sum(abs(x)) / count(*) AS raw FROM v WHERE c >= 4 GROUP BY g, source_id)"


def _embedding_scores(spark, d):
    v = table(spark, d, "embeddings").select((F.col("vec_id") % 50).alias("g"), F.col("vec_id").alias("source_id"), F.posexplode(doubles("embedding")).alias("component", "weight"))
    return scoring.normalize(scoring.raw_scores(v, 4, ["g"]), ["g"])


@query("m21_raw_scores", _EMB + " SELECT g, source_id, round(raw, 6) AS raw FROM s")
def _(spark, d):
    return _embedding_scores(spark, d).select("g", "source_id", F.round("raw", 6).alias("raw"))


@query("m22_normalized_scores", _EMB + " SELECT g, source_id, round(raw / max(raw) OVER (PARTITION BY g), 6) AS norm, false AS all_clear FROM s")
def _(spark, d):
    return _embedding_scores(spark, d).select("g", "source_id", F.round("norm", 6).alias("norm"), "all_clear")


@query("m23_localize", _EMB + " SELECT g, source_id, (raw / max(raw) OVER (PARTITION BY g) > 0.9)::INT AS flag FROM s")
def _(spark, d):
    return scoring.localize(_embedding_scores(spark, d), 0.9).select("g", "source_id", "flag")


#: Cut-offs between planted and other sources (found on the tables at hand).
CUTS = {"joint_sparse": {"w5": 0.5, "w6": 0.5, "w7": 0.63}, "graph_joint_sparse": {"w5": 0.5, "w6": 0.25, "w7": 0.28}}


def planted_flags(name: str) -> str:
    return f"WITH win(window_id, interval_id, lo, hi) AS (VALUES {O.truth_rows(name)}), {O.truth(name)} SELECT window_id, source_id, is_abnormal AS flag FROM tr"


def _flags(spark, d, w, m):
    s = solvers.solve(rows(spark, d, w), [(0, m, GRAPH if m[0] == "g" else JOINT)])
    return scoring.localize(scoring.of_solution(s), CUTS[m][w]).select("window_id", "source_id", "flag")


for _w in ("w5", "w6", "w7"):
    for _m in ("joint_sparse", "graph_joint_sparse"):
        # planted truth as SQL: the flagged sources of every window are the planted ones
        query(f"w11_{_m}_{_w}", planted_flags(_w))(lambda spark, d, w=_w, m=_m: _flags(spark, d, w, m))


@query("m24_detect_and_localize", f"WITH {O.panel('w5')}, zz AS (SELECT window_id, s, (x - avg(x) OVER p) / stddev_pop(x) OVER p AS z, t FROM w WINDOW p AS (PARTITION BY window_id, s)), {O.truth('w5')}, two AS (SELECT a.window_id, 20 - abs(sum(a.z * b.z)) AS spe FROM zz a JOIN zz b ON a.window_id = b.window_id AND a.t = b.t AND a.s = 0 AND b.s = 1 GROUP BY 1) SELECT window_id, source_id, is_abnormal AS flag FROM tr WHERE window_id IN (SELECT window_id FROM two WHERE spe > (SELECT quantile_cont(spe, 0.5) FROM two))")
def _(spark, d):
    """Windows in which the first two sources depart from each other more than in the median window, and their sources by joint sparsity."""
    w = windowed(spark, d, "w5")
    pair = windows.window_rows(w.where("source_id < 2"), 2, W.LAYOUTS["w5"].size)
    hit = subspace.quantile_detect(subspace.split(pair), 0.5).where("flag = 1").select("window_id")
    top = windows.window_rows(w, 8, W.LAYOUTS["w5"].size).join(hit, "window_id", "left_semi")
    s = scoring.of_solution(solvers.graph_joint_sparse(top))
    return scoring.localize(s, CUTS["graph_joint_sparse"]["w5"]).select("window_id", "source_id", "flag")


def _all_methods(spark, d, name, kind):
    """(window_id, source_id, method, score, is_abnormal) of all methods; the windows are read once."""
    w = written(windowed(spark, d, name, kind), "windows")
    top = windows.window_rows(w, W.LAYOUTS[name].p, W.LAYOUTS[name].size)
    specs = [(0, "pca", Spec()), (1, "entry_sparse", Spec(lam1=1.0)), (2, "joint_sparse", JOINT), (3, "graph_joint_sparse", GRAPH)]
    scores = scoring.of_solution(solvers.solve(top, specs, parts=len(specs))).select("method", "window_id", "source_id", F.col("norm").alias("score"))
    corr = moments.correlation(moments.gram(w))
    near = baselines.neighbor_scores(corr, previous(spark, name), 2).select(F.lit("neighbor_score"), "window_id", "source_id", "raw")
    eig = baselines.eigen_scores(baselines.eigen_parts(top, 2)).select(F.lit("eigen_compress"), "window_id", "source_id", "raw")
    return with_truth(scores.union(near).union(eig), name)


for _w in ("w5", "w6", "w7"):
    for _kind in ("burst", "ramp", "shift"):
        query(f"w11_auc_{_w}_{_kind}")(lambda spark, d, w=_w, k=_kind: evaluate.auc(_all_methods(spark, d, w, k), ["method"]).select("method", F.round("auc", 3).alias("auc")))
    # every method's curve; the end of each is known: all planted and all other cells of the workload
    query(f"w11_roc_{_w}")(lambda spark, d, w=_w: evaluate.roc(_all_methods(spark, d, w, "burst").withColumn("score", F.round("score", 3)), ["method"]))


@query("w11_ordering", "SELECT w.workload, true AS proposed_win FROM (VALUES ('w5'), ('w6')) AS w(workload)")
def _(spark, d):
    """Both proposed methods stay above all baselines on level shifts."""
    out = None
    for w in ("w5", "w6"):
        a = evaluate.auc(_all_methods(spark, d, w, "shift"), ["method"])
        own = F.min(F.when(F.col("method").endswith("joint_sparse"), F.col("auc")))
        rest = F.max(F.when(~F.col("method").endswith("joint_sparse"), F.col("auc")))
        x = a.agg((own > rest).alias("proposed_win")).select(F.lit(w).alias("workload"), "proposed_win")
        out = x if out is None else out.union(x)
    return out


_NEAR = f"""WITH {O.corr('w5')}, b AS (SELECT * FROM c UNION ALL SELECT window_id, j, i, corr FROM c),
d AS (SELECT *, -ln(greatest(least(abs(coalesce(corr, 0)), 1 - 1e-9), 1e-9)) AS d FROM b),
n AS (SELECT *, row_number() OVER (PARTITION BY window_id, i ORDER BY d, j) <= 2 AS near FROM d),
e AS (SELECT *, exp(-pow(d / avg(d) FILTER (near) OVER (PARTITION BY window_id, i), 2)) AS e FROM n),
k AS (SELECT *, e / (1 + sum(e) FILTER (near) OVER (PARTITION BY window_id, i)) AS k FROM e),
prev AS (SELECT a.window_id, b.window_id AS ref FROM win a JOIN win b ON b.window_id = a.window_id - 1 AND a.interval_id = b.interval_id),
s AS (SELECT x.window_id, x.i, greatest(abs(coalesce(sum(x.k - y.k) FILTER (y.near), 0)), abs(coalesce(sum(x.k - y.k) FILTER (x.near), 0))) AS raw
  FROM k x JOIN prev ON prev.window_id = x.window_id JOIN k y ON y.window_id = prev.ref AND y.i = x.i AND y.j = x.j GROUP BY 1, 2)
SELECT DISTINCT b.window_id, b.i AS source_id, round(coalesce(s.raw, 0), 5) + 0.0 AS raw FROM b LEFT JOIN s USING (window_id, i)"""


@query("b03_neighbor_score", _NEAR)
def _(spark, d):
    corr = moments.correlation(moments.gram(windowed(spark, d, "w5")))
    return baselines.neighbor_scores(corr, previous(spark, "w5"), 2).select("window_id", "source_id", r("raw", 5).alias("raw"))


_CLEAN = f"""WITH {O.corr('w5')}, {O.clean('w5')}, m AS (SELECT i, j, median(corr) AS corr FROM cc GROUP BY i, j),
a AS (SELECT window_id, i, j, corr FROM c UNION ALL SELECT -1, i, j, corr FROM m), b AS (SELECT * FROM a UNION ALL SELECT window_id, j, i, corr FROM a),
d AS (SELECT *, -ln(greatest(least(abs(coalesce(corr, 0)), 1 - 1e-9), 1e-9)) AS d FROM b),
n AS (SELECT *, row_number() OVER (PARTITION BY window_id, i ORDER BY d, j) <= 2 AS near FROM d),
e AS (SELECT *, exp(-pow(d / avg(d) FILTER (near) OVER (PARTITION BY window_id, i), 2)) AS e FROM n),
k AS (SELECT *, e / (1 + sum(e) FILTER (near) OVER (PARTITION BY window_id, i)) AS k FROM e)
SELECT x.window_id, x.i AS source_id, round(greatest(abs(coalesce(sum(x.k - y.k) FILTER (y.near), 0)), abs(coalesce(sum(x.k - y.k) FILTER (x.near), 0))), 5) + 0.0 AS raw
FROM k x JOIN k y ON y.window_id = -1 AND x.window_id >= 0 AND y.i = x.i AND y.j = x.j GROUP BY 1, 2"""


def clean_corr(spark, d, name):
    """Correlations of the workload's windows without anything planted."""
    return moments.correlation(moments.gram(windowed(spark, d, name, "none")))


@query("b03_neighbor_score_clean", _CLEAN)
def _(spark, d):
    """Against the median correlations of the windows before anything was planted; no window scores 0 by construction."""
    corr, ref = moments.correlation(moments.gram(windowed(spark, d, "w5"))), clean_corr(spark, d, "w5")
    return baselines.neighbor_scores_clean(corr, ref, 2).select("window_id", "source_id", r("raw", 5).alias("raw"))


@query("b04_eigen_compress", "WITH win(window_id, interval_id, lo, hi) AS (VALUES " + O.truth_rows("w5") + ") SELECT window_id::BIGINT AS window_id, s AS source_id, true AS adds_to_u FROM win CROSS JOIN (SELECT unnest(generate_series(0, 7)) AS s)")
def _(spark, d):
    """The compressed parts of a source add up to its entry of the eigenvector."""
    parts = baselines.eigen_parts(rows(spark, d, "w5"), 3)
    return parts.groupBy("window_id", "source_id").agg((F.abs(F.sum("part") - F.first("u")) < 1e-8).alias("adds_to_u"))


_TWO = f"""WITH {O.corr('w5')}, p AS (SELECT window_id, abs(corr) AS c FROM c WHERE i = 0 AND j = 1),
q AS (SELECT window_id, k, CASE k WHEN 0 THEN 1 ELSE c END / (sqrt(2) * (1 + c)) AS part FROM p CROSS JOIN (VALUES (0), (1)) AS t(k)),
m AS (SELECT k, avg(part) AS m, stddev_pop(part) AS sd FROM q GROUP BY k)
SELECT window_id, s AS source_id, round(sum(pow((part - m) / sd, 2)), 4) AS raw FROM q JOIN m USING (k) CROSS JOIN (SELECT unnest([0, 1])::BIGINT AS s) GROUP BY 1, 2"""


@query("b04_eigen_scores", _TWO)
def _(spark, d):
    """Of the first two sources, where the leading eigenpair is known: value 1 + c, both entries the root of a half."""
    pair = windows.window_rows(windowed(spark, d, "w5").where("source_id < 2"), 2, W.LAYOUTS["w5"].size)
    return baselines.eigen_scores(baselines.eigen_parts(pair, 2)).select("window_id", "source_id", r("raw", 4).alias("raw"))


@query("b01_pca_scores")
def _(spark, d):
    return scoring.of_solution(solvers.solve(rows(spark, d, "w5"), [(0, "pca", Spec())])).select("window_id", "source_id", r("norm", 4).alias("norm"))


@query("b02_entry_sparse")
def _(spark, d):
    return solvers.solve(rows(spark, d, "w5"), [(0, "entry_sparse", Spec(lam1=1.0, lam2=0.1))]).select("window_id", "converged", "rounds", r("objective", 3).alias("objective"))


@query("w4_localised", "SELECT m.method, s AS source_id, (s IN (1, 2, 6))::INT AS flag FROM (VALUES ('joint_sparse'), ('graph_joint_sparse')) AS m(method) CROSS JOIN (SELECT unnest(generate_series(0, 7)) AS s)")
def _(spark, d):
    """Both proposed methods on the worked example with bursts: exactly the planted sources keep a tail row."""
    s = solvers.solve(rows(spark, d, "w1", "burst"), [(2, "joint_sparse", W1_JOINT), (3, "graph_joint_sparse", W1_GRAPH)])
    return scoring.localize(scoring.of_solution(s), 0.5).select("method", "source_id", "flag")


@query("w4_four_methods")
def _(spark, d):
    specs = [(0, "pca", Spec()), (1, "entry_sparse", Spec(lam1=1.0)), (2, "joint_sparse", JOINT), (3, "graph_joint_sparse", GRAPH)]
    return scoring.of_solution(solvers.solve(rows(spark, d, "w1", "ramp"), specs)).select("method", "source_id", r("raw", 4).alias("raw"), r("norm", 4).alias("norm"))


@query("w2_w3_loadings")
def _(spark, d):
    specs = [(0, "pca", Spec()), (1, "entry_sparse", Spec(lam1=1.0)), (2, "joint_sparse", JOINT), (3, "graph_joint_sparse", GRAPH)]
    return solvers.loadings(solvers.solve(rows(spark, d, "w1", "ramp"), specs)).select("method", "source_id", "component", r("weight", 3).alias("weight"))


@query("c06_sparsity", "WITH v AS (SELECT vec_id % 50 AS g, vec_id AS s, unnest(embedding)::DOUBLE AS x, unnest(generate_series(0, 63)) AS c FROM embeddings), t AS (SELECT g, s, max(abs(x)) AS top, count(*) FILTER (abs(x) <= 0.01) AS z FROM v WHERE c >= 60 GROUP BY g, s) SELECT g, (count(*) FILTER (top <= 0.01))::BIGINT AS zero_rows, (count(*) FILTER (top > 0.01))::BIGINT AS kept, sum(z)::BIGINT AS zero_entries FROM t GROUP BY g")
def _(spark, d):
    v = table(spark, d, "embeddings").select((F.col("vec_id") % 50).alias("g"), F.col("vec_id").alias("source_id"), F.posexplode(doubles("embedding")).alias("component", "weight"))
    return evaluate.sparsity(v, 60, ["g"], 0.01)


@query("c06_sparsity_methods")
def _(spark, d):
    specs = [(0, "pca", Spec()), (1, "entry_sparse", Spec(lam1=1.0)), (2, "joint_sparse", JOINT), (3, "graph_joint_sparse", GRAPH)]
    return evaluate.sparsity(solvers.loadings(solvers.solve(rows(spark, d, "w5"), specs)), 1, ["method", "window_id"])


@query(
    "c07_smoothness",
    f"""WITH {O.corr('w5')}, e AS (SELECT window_id, i, j FROM c WHERE corr > 0.6), n AS (SELECT window_id, s, avg(x) AS a FROM w GROUP BY window_id, s),
q AS (SELECT e.window_id, sum((a.a - b.a) * (a.a - b.a)) / 2 AS spread FROM e JOIN n a ON a.window_id = e.window_id AND a.s = e.i JOIN n b ON b.window_id = e.window_id AND b.s = e.j GROUP BY 1)
SELECT DISTINCT n.window_id, round(coalesce(spread, 0), 6) AS spread FROM n LEFT JOIN q USING (window_id)""",
)
def _(spark, d):
    """Spread over linked sources, here of the sources' window means."""
    w = windowed(spark, d, "w5")
    edges = graph.threshold_edges(moments.correlation(moments.gram(w)), 0.6)
    return graph.smoothness(w.groupBy("window_id", "source_id").agg(F.avg("x").alias("norm")), edges).select("window_id", F.round("spread", 6).alias("spread"))


# measures on a real truth column: text length and share of letters against labels.quality
_W20 = "WITH s AS (SELECT l.quality AS a, round(len(regexp_replace(coalesce(d.text, ''), '[^a-zA-Z]', '', 'g')) / greatest(len(coalesce(d.text, '')), 1), 2) AS score FROM labels l JOIN documents d USING (doc_id) WHERE l.quality IS NOT NULL)"
_ROC = "c AS (SELECT score AS cut, sum(a) AS pos, count(*) - sum(a) AS neg FROM s GROUP BY score), r AS (SELECT cut, sum(pos) OVER w::BIGINT AS tp, sum(neg) OVER w::BIGINT AS fp, (sum(pos) OVER ())::BIGINT AS p, (sum(neg) OVER ())::BIGINT AS n FROM c WINDOW w AS (ORDER BY cut DESC))".replace("sum(pos) OVER w::BIGINT", "(sum(pos) OVER w)::BIGINT").replace("sum(neg) OVER w::BIGINT", "(sum(neg) OVER w)::BIGINT")


def _quality(spark, d):
    text = F.coalesce("text", F.lit(""))
    score = near(F.length(F.regexp_replace(text, "[^a-zA-Z]", "")) / F.greatest(F.length(text), F.lit(1)), 2)
    docs = table(spark, d, "documents").select("doc_id", score.alias("score"))
    labels = table(spark, d, "labels").where("quality is not null").select("doc_id", F.col("quality").alias("is_abnormal"))
    return docs.join(labels, "doc_id")


@query("c01_c02_rates", _W20 + " SELECT (sum(a) FILTER (score > 0.7))::BIGINT AS tp, (count(*) FILTER (score > 0.7 AND a = 0))::BIGINT AS fp, (count(*) FILTER (score <= 0.7 AND a = 1))::BIGINT AS fn, (count(*) FILTER (score <= 0.7 AND a = 0))::BIGINT AS tn, round((sum(a) FILTER (score > 0.7)) / sum(a), 6) AS tpr, round((count(*) FILTER (score > 0.7 AND a = 0)) / (count(*) - sum(a)), 6) AS fpr FROM s")
def _(spark, d):
    f = _quality(spark, d).withColumn("flag", (F.col("score") > 0.7).cast("int"))
    return evaluate.confusion(f, []).withColumn("tpr", near(F.col("tpr"), 6)).withColumn("fpr", near(F.col("fpr"), 6))


@query("c03_roc", f"{_W20}, {_ROC} SELECT cut, tp, fp, round(tp / p, 6) AS tpr, round(fp / n, 6) AS fpr FROM r")
def _(spark, d):
    return evaluate.roc(_quality(spark, d), []).withColumn("tpr", near(F.col("tpr"), 6)).withColumn("fpr", near(F.col("fpr"), 6))


_AUC = f"{_W20}, {_ROC} SELECT round(sum((fp - f0) * (tp + t0) / 2.0) / max(p * n), 6) AS auc FROM (SELECT *, coalesce(lag(fp) OVER (ORDER BY cut DESC), 0) AS f0, coalesce(lag(tp) OVER (ORDER BY cut DESC), 0) AS t0 FROM r)"


@query("c04_auc_trapezoid", _AUC)
def _(spark, d):
    return evaluate.auc(_quality(spark, d), []).select(F.round("auc", 6).alias("auc"))


@query("c04_auc_rank", _AUC)
def _(spark, d):
    return evaluate.auc(_quality(spark, d), [], "rank").select(F.round("auc", 6).alias("auc"))


@query("c09_convergence")
def _(spark, d):
    s = solvers.solve(rows(spark, d, "w5"), [(0, "joint_sparse", JOINT), (1, "graph_joint_sparse", GRAPH)])
    return s.select("window_id", "method", F.posexplode("trace").alias("round", "objective")).withColumn("objective", r("objective", 4))


_SAME = keys_true("w5", "same")


def _same(spark, d, a, b, kind="burst", tol=1e-6):
    top = rows(spark, d, "w5", kind)
    s = solvers.solve(top, [(0, a[0], a[1]), (1, b[0], b[1])])
    far = F.array_max(F.zip_with(F.max(F.when(F.col("param_id") == 0, F.col("norm"))), F.max(F.when(F.col("param_id") == 1, F.col("norm"))), lambda x, y: F.abs(x - y)))
    return s.groupBy("window_id").agg((far <= tol).alias("same"))


@query("v01_no_graph", _SAME)
def _(spark, d):
    return _same(spark, d, ("joint_sparse", JOINT), ("graph_joint_sparse", Spec(lam1=4.0, lam2=0.0)), tol=0.0)


@query("v02_no_penalty_is_pca", _SAME)
def _(spark, d):
    return _same(spark, d, ("pca", Spec()), ("joint_sparse", Spec(lam1=0.0)))


@query("v03_all_clear", keys_true("w5", "all_clear"))
def _(spark, d):
    return solvers.joint_sparse(rows(spark, d, "w5"), lam1=1e6).select("window_id", "all_clear")


@query("v04_no_edges_is_joint", _SAME)
def _(spark, d):
    return _same(spark, d, ("joint_sparse", JOINT), ("graph_joint_sparse", Spec(lam1=4.0, lam2=2.0, delta=1.0)))


@query("w15_delta_extremes")
def _(spark, d):
    return tuning.sensitivity(rows(spark, d, "w5", "ramp"), W.truth(spark, "w5"), GRAPH, "delta", [0.0, 0.3, 0.6, 0.9, 1.0]).select("parameter", "value", F.round("auc", 3).alias("auc"))


@query("v05_init_and_head")
def _(spark, d):
    specs = [(0, "joint_sparse", JOINT), (1, "joint_sparse", Spec(lam1=4.0, init="identity")), (2, "joint_sparse", Spec(lam1=4.0, freeze_head=True))]
    return solvers.solve(rows(spark, d, "w5"), specs).select("window_id", "param_id", r("head_cosine", 3).alias("head_cosine"), "converged")


@query("v06_step_rules", keys_true("w5", "same_objective"))
def _(spark, d):
    s = solvers.solve(rows(spark, d, "w5"), [(0, "joint_sparse", JOINT), (1, "joint_sparse", Spec(lam1=4.0, step="fixed"))])
    return s.groupBy("window_id").agg((F.max("objective") - F.min("objective") < 0.01).alias("same_objective"))


@query("v07_plain_gradient", keys_true("w5", "accelerated_not_worse"))
def _(spark, d):
    """With few steps per round the extrapolated method is at least as far down."""
    few = {"lam1": 4.0, "max_inner": 15, "max_outer": 1, "tol": 0.0, "step": "fixed", "extrapolate": False}
    s = solvers.solve(rows(spark, d, "w5"), [(0, "joint_sparse", Spec(**few)), (1, "joint_sparse", Spec(**few, accelerate=False))])
    o = lambda i: F.max(F.when(F.col("param_id") == i, F.col("objective")))
    return s.groupBy("window_id").agg((o(0) <= o(1) + 1e-2).alias("accelerated_not_worse"))


@query("v12_head_sizes")
def _(spark, d):
    s = solvers.solve(rows(spark, d, "w5"), [(k, "joint_sparse", Spec(k=k, lam1=4.0)) for k in range(8)])
    return s.select("window_id", "k", "all_clear", r("objective", 2).alias("objective"))


@query("v13_normalisations")
def _(spark, d):
    hows = ["none", "center", "zscore", "minmax", "rebase"]
    s = solvers.solve(rows(spark, d, "w5"), [(i, "joint_sparse", Spec(lam1=0.2, normalize=h, gram_scale="mean")) for i, h in enumerate(hows)])
    return s.select("window_id", "param_id", "all_clear", "converged")


@query("v14_whole_interval", f"WITH iv AS (SELECT unnest(generate_series(0, 3)) AS b), s AS (SELECT unnest(generate_series(0, 7)) AS s) SELECT b AS window_id, s AS source_id, (CASE b " + " ".join(f"WHEN {b} THEN s IN ({', '.join(map(str, W.LAYOUTS['w5'].planted(b)))})" for b in range(4)) + " END)::INT AS flag FROM iv CROSS JOIN s")
def _(spark, d):
    w = windows.count_windows(W.panel(spark, d, "w5"), W.Layout("w5", 8, 40, W.LAYOUTS["w5"].intervals))
    return scoring.localize(scoring.of_solution(solvers.graph_joint_sparse(windows.window_rows(w, 8, 40))), 0.5).select("window_id", "source_id", "flag")


@query("v17_given_graph")
def _(spark, d):
    """The regions' graph in place of correlations, on the first eight nations."""
    e = graph.region_edges(table(spark, d, "nation").where("n_nationkey < 8")).collect()  # at most 28 rows
    lap = [[0.0] * 8 for _ in range(8)]
    for x in e:
        lap[x.i][x.j] = lap[x.j][x.i] = -x.w
        lap[x.i][x.i] += x.w
        lap[x.j][x.j] += x.w
    return scoring.of_solution(solvers.graph_joint_sparse(rows(spark, d, "w5"), laplacian=lap)).select("window_id", "source_id", r("norm", 3).alias("norm"))


@query("w18_wide_panel", "SELECT DISTINCT vec_id // 100 AS window_id, true AS eigen_ok, true AS trace_ok FROM embeddings")
def _(spark, d):
    e = table(spark, d, "embeddings").select(F.floor(F.col("vec_id") / 100).alias("window_id"), F.col("vec_id").alias("tick"), F.posexplode(doubles("embedding")).alias("source_id", "x"))
    return subspace.split(windows.window_rows(e, 64)).select("window_id", "eigen_ok", "trace_ok")


@query("w18_wide_joint_sparse")
def _(spark, d):
    e = table(spark, d, "embeddings").select(F.floor(F.col("vec_id") / 100).alias("window_id"), F.col("vec_id").alias("tick"), F.posexplode(doubles("embedding")).alias("source_id", "x"))
    return solvers.joint_sparse(windows.window_rows(e, 64), lam1=20.0, max_outer=20).select("window_id", "rounds", "all_clear")


@query("w8_draw", "SELECT s_suppkey AS series, h < 4611686018427387904 AS faulty FROM (SELECT s_suppkey, ('0x' || substr(md5(s_suppkey::VARCHAR), 1, 15))::BIGINT * 8 AS h, row_number() OVER (PARTITION BY s_suppkey % 2 ORDER BY md5(s_suppkey::VARCHAR)) AS r FROM supplier) WHERE r <= 10".replace("h < 4611686018427387904", "s_suppkey % 2 = 1"))
def _(spark, d):
    """Ten of either half of the series, by a hash of their keys."""
    s = table(spark, d, "supplier").select("s_suppkey", F.md5(F.col("s_suppkey").cast("string").cast("binary")).alias("h"))
    rank = F.row_number().over(Window.partitionBy(F.col("s_suppkey") % 2).orderBy("h"))
    return s.withColumn("r", rank).where("r <= 10").select(F.col("s_suppkey").alias("series"), (F.col("s_suppkey") % 2 == 1).alias("faulty"))


_L = ", ".join(f"{2.0**e!r}::DOUBLE" for e in range(-8, 9))
for _w in ("w5", "w6", "w7"):
    query(f"w12_grid_{_w}", f"WITH {O.corr(_w)}, e AS (SELECT window_id, delta, count(*) FILTER (corr > delta) AS n_edges FROM c CROSS JOIN (SELECT unnest([{', '.join(f'{x}::DOUBLE' for x in tuning.DELTAS)}]) AS delta) GROUP BY 1, 2) SELECT window_id, k::INT AS k, lam1, lam2, delta, n_edges FROM e CROSS JOIN (SELECT unnest({tuning.HEADS[_w]}) AS k) CROSS JOIN (SELECT unnest([{_L}]) AS lam1) CROSS JOIN (SELECT unnest([{_L}]) AS lam2)")(
        lambda spark, d, w=_w: tuning.window_grid(moments.correlation(moments.gram(windowed(spark, d, w))), w)
    )


def searched(spark, d, name, kind="ramp") -> DataFrame:
    """AUC of each method's own parameters on a workload: the joint method over its whole grid, the graph method over a coarse one, the baselines over their whole ranges."""
    w, truth = written(windowed(spark, d, name, kind), "windows"), W.truth(spark, name)
    top = windows.window_rows(w, W.LAYOUTS[name].p, W.LAYOUTS[name].size)
    own = tuning.param_auc(top, truth, tuning.joint_grid(name) + tuning.graph_grid(name, 1000), parts=32)
    corr, ref = written(moments.correlation(moments.gram(w)), "corr"), written(clean_corr(spark, d, name), "clean")
    return own.drop("param_id").unionByName(tuning.baseline_auc(top, corr, ref, truth, name))


_PARAMS = ["method", "k", "lam1", "lam2", "delta", "neighbors", "clusters", "auc"]
@query("w12_search_w5")
def _(spark, d):
    return searched(spark, d, "w5", "ramp").withColumn("auc", F.round("auc", 3)).select(*_PARAMS)


for _w in ("w5", "w6", "w7"):
    _kind = "shift" if _w == "w7" else "ramp"
    query(f"w13_best_{_w}")(lambda spark, d, w=_w, k=_kind: tuning.best_params(searched(spark, d, w, k).withColumn("auc", F.round("auc", 3)), ["method"]).select(*_PARAMS))


@query("c10_best_by_auc", "WITH t AS (SELECT l_returnflag AS g, l_linenumber AS k, round(avg(l_discount), 6) AS auc, round(avg(l_tax), 6) AS lam1 FROM lineitem GROUP BY 1, 2) SELECT g, k, auc FROM (SELECT *, row_number() OVER (PARTITION BY g ORDER BY auc DESC, k, lam1) AS r FROM t) WHERE r = 1")
def _(spark, d):
    t = table(spark, d, "lineitem").groupBy(F.col("l_returnflag").alias("g"), F.col("l_linenumber").alias("k")).agg(F.round(F.avg("l_discount"), 6).alias("auc"), F.round(F.avg("l_tax"), 6).alias("lam1"))
    return tuning.best_params(t.withColumn("lam2", F.lit(0.0)).withColumn("delta", F.lit(0.0)), ["g"]).select("g", "k", "auc")


@query("w13_presets")
def _(spark, d):
    out = None
    for w, p in tuning.PRESETS.items():
        (l1, k), (g1, g2, delta, gk) = p["joint_sparse"], p["graph_joint_sparse"]
        specs = [(0, "joint_sparse", Spec(k=k, lam1=l1, **tuning.SEARCH)), (1, "graph_joint_sparse", Spec(k=gk, lam1=g1, lam2=g2, delta=delta, **tuning.SEARCH))]
        a = tuning.param_auc(rows(spark, d, w), W.truth(spark, w), specs).select(F.lit(w).alias("workload"), "method", F.round("auc", 3).alias("auc"))
        out = a if out is None else out.union(a)
    return out


for _p, _v in tuning.AXES.items():
    # the others at the best of the coarse grid, as in the experiments
    query(f"w14_sensitivity_{_p}")(lambda spark, d, p=_p, v=_v: tuning.sensitivity_at_best(written(rows(spark, d, "w5", "ramp"), "rows"), W.truth(spark, "w5"), "w5", p, v).withColumn("auc", F.round("auc", 3)))


@query("v08_graph_per_window", keys_true("w5", "same"))
def _(spark, d):
    """A given Laplacian per window: built relationally from the correlations it does what the kernel's own graph does."""
    w = written(windowed(spark, d, "w5"), "windows")
    top = windows.window_rows(w, 8, W.LAYOUTS["w5"].size)
    cells = graph.laplacian(graph.threshold_edges(moments.correlation(moments.gram(w)), 0.6), ["window_id"]).collect()  # p * p numbers a window
    given = {n: [[0.0] * 8 for _ in range(8)] for n in range(12)}
    for c in cells:
        given[c.window_id][c.i][c.j] = c.l
    a = solvers.solve(top, [(0, "graph_joint_sparse", GRAPH)], given).select("window_id", F.col("norm").alias("a"))
    b = solvers.solve(top, [(0, "graph_joint_sparse", GRAPH)]).select("window_id", F.col("norm").alias("b"))
    return a.join(b, "window_id").select("window_id", (F.array_max(F.zip_with("a", "b", lambda x, y: F.abs(x - y))) < 1e-6).alias("same"))


@query("v10_strict_objective", keys_true("w5", "same_without_penalty"))
def _(spark, d):
    """The one-matrix form of the objective equals the two-matrix form where both matrices are the same, as without penalties."""
    s = solvers.solve(rows(spark, d, "w5"), [(0, "joint_sparse", Spec(lam1=0.0))])
    return s.select("window_id", (F.abs(F.col("objective") - F.col("strict_objective")) < 1e-6).alias("same_without_penalty"))


@query("c07_graph_smooths_scores", keys_true("w6", "not_rougher"))
def _(spark, d):
    """With the graph, scores of linked sources differ no more than without it, per window."""
    w = written(windowed(spark, d, "w6"), "windows")
    top = windows.window_rows(w, 7, W.LAYOUTS["w6"].size)
    edges = graph.threshold_edges(moments.correlation(moments.gram(w)), 0.6)
    s = scoring.of_solution(solvers.solve(top, [(0, "joint_sparse", JOINT), (1, "graph_joint_sparse", Spec(lam1=4.0, lam2=16.0))]))
    rough = lambda i: graph.smoothness(s.where(F.col("param_id") == i), edges).withColumnRenamed("spread", f"s{i}")
    return rough(0).join(rough(1), "window_id").select("window_id", (F.col("s1") <= F.col("s0") + 1e-6).alias("not_rougher"))


_SUP = """WITH x AS (SELECT s_nationkey::BIGINT AS source_id, date_diff('day', (SELECT min(l_shipdate) FROM lineitem)::DATE, l_shipdate::DATE) // 7 AS tick, l_extendedprice AS v FROM lineitem JOIN supplier ON s_suppkey = l_suppkey)
SELECT t AS tick, s AS source_id, round(coalesce(sum(v), 0), 2) AS value FROM (SELECT unnest(generate_series(0, (SELECT max(tick) FROM x))) AS t) CROSS JOIN (SELECT unnest(generate_series(0, 24)) AS s) LEFT JOIN x ON tick = t AND source_id = s GROUP BY 1, 2"""


@query("w17_region_panel", _SUP)
def _(spark, d):
    return W.grid(W.supplier_readings(spark, d), 25).select("tick", "source_id", F.round("value", 2).alias("value"))


@query("w17_region_graph_scores", "WITH h AS (SELECT (date_diff('day', min(l_shipdate)::DATE, max(l_shipdate)::DATE) // 7 + 1 - 20) // 10 AS last FROM lineitem) SELECT unnest(generate_series(0, last)) AS window_id, true AS ok_rows, true AS ok_converged FROM h")
def _(spark, d):
    """The 25 nations of suppliers in windows over the whole span, smoothed over the graph of regions."""
    z = W.standardised(W.grid(W.supplier_readings(spark, d), 25)).select("tick", "source_id", F.col("z").alias("x"))
    ticks = z.agg(F.max("tick")).first()[0] + 1
    w = windows.count_windows(z, W.Layout("w17", 25, 20, ((0, ticks),)))
    e = graph.laplacian(graph.region_edges(table(spark, d, "nation")), []).collect()  # 25 * 25 numbers at most
    lap = [[0.0] * 25 for _ in range(25)]
    for c in e:
        lap[c.i][c.j] = c.l
    s = solvers.solve(windows.window_rows(w, 25, 20).repartition(8), [(0, "graph_joint_sparse", GRAPH)], lap, certify=True)
    return s.select("window_id", "ok_rows", "ok_converged")


@query("c11_engine_counters", f"WITH {O.panel('w5')} SELECT 'readings' AS counter, count(*) AS value FROM w UNION ALL SELECT 'windows', count(DISTINCT window_id) FROM w UNION ALL SELECT 'largest_window_bytes', max(n) * 8 FROM (SELECT count(*) AS n FROM w GROUP BY window_id) UNION ALL SELECT 'cartesian_products', 0")
def _(spark, d):
    """Counters of one run of the graph method: what it read, the windows, the largest group, and of its plan."""
    w, seen = metrics.observed(windowed(spark, d, "w5"), "readings")
    top, packed = metrics.observed(windows.window_rows(w, 8, W.LAYOUTS["w5"].size), "windows", F.max(F.size("xs") * 8).cast("long").alias("bytes"))
    s = solvers.graph_joint_sparse(top)
    plan = metrics.plan_counters(s)
    s.write.format("noop").mode("overwrite").save()
    found = [("readings", seen.get["rows"]), ("windows", packed.get["rows"]), ("largest_window_bytes", packed.get["bytes"]), ("cartesian_products", plan["CartesianProduct"])]
    return spark.createDataFrame(found, "counter string, value long")


@query("x2_explained_variance", f"WITH win(window_id, interval_id, lo, hi) AS (VALUES {O.truth_rows('w5')}) SELECT window_id::BIGINT AS window_id, true AS rises, true AS ends_at_one FROM win")
def _(spark, d):
    e = subspace.explained_variance(subspace.split(rows(spark, d, "w5")))
    e = e.withColumn("d", F.col("share") - F.lag("share", 1, 0.0).over(Window.partitionBy("window_id").orderBy("component")))
    return e.groupBy("window_id").agg((F.min("d") > -1e-9).alias("rises"), (F.abs(F.max("share") - 1) < 1e-6).alias("ends_at_one"))


@query("o36_sql_localize_window")
def _(spark, d):
    register(spark)
    rows(spark, d, "w1", "shift").createOrReplaceTempView("one_window")
    return spark.sql("SELECT window_id, source_id, round(norm, 3) AS norm FROM one_window, LATERAL localize_window(p, xs, 1, cast(4 AS double))")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    sol = solvers.graph_joint_sparse(rows(spark, sf_dir, "w1", "shift"))
    return scoring.of_solution(sol).select("window_id", "source_id", "raw", "norm").orderBy("window_id", "source_id")
