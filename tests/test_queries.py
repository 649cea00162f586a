"""Queries against their SQL on the smallest tables that use the same buckets, and the measures' worked values."""

import glob
import os

import duckdb
import pytest

from tailsieve import registry
from tailsieve.operators import evaluate, windows
from tailsieve.sources.workloads import LAYOUTS

SF = "/root/testdata/sf0.01"
SOME = ["w1_panel_ramp", "w5_panel_burst", "w6_panel_burst", "m25_windows_w7", "m01_gram_panes", "m01_gram_self_join", "m18_correlation_w6", "m20_laplacian_w5", "v09_laplacian_normalized", "m11_row_shrink", "m16_joint_sparse_w5", "m16_joint_sparse_w7", "m17_graph_joint_sparse_w6", "b03_neighbor_score", "b04_eigen_compress", "c03_roc", "c04_auc_trapezoid", "c04_auc_rank", "w11_graph_joint_sparse_w5", "w12_grid_w5", "o08_interpolate", "o14_as_of", "o28_stream_tumbling", "o30_stream_sessions", "o31_late_rows", "o34_live_windows", "m06_contributing_sources", "m12_lambda_max_w5", "m24_detect_and_localize", "v08_graph_per_window", "b03_neighbor_score_clean", "b04_eigen_scores", "w5_panel_fine_cells", "w6_panel_fine_cells", "w17_region_graph_scores", "c11_engine_counters"]


def rounded(rows):
    return sorted([tuple(round(x, 4) + 0.0 if isinstance(x, float) else x for x in r) for r in rows], key=str)


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for p in glob.glob(f"{SF}/*.parquet"):
        c.execute(f"create view {os.path.basename(p)[:-8]} as select * from read_parquet('{p}')")
    return c


@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, duck, name):
    out = registry.queries()[name](spark, SF)
    cols = sorted(out.columns)
    got = [tuple(r[c] for c in cols) for r in out.collect()]
    want = duck.execute(f"select {', '.join(chr(34) + c + chr(34) for c in cols)} from ({registry.oracle_sql()[name]})").fetchall()
    assert rounded(got) == rounded(want)


def test_graph_term_links_all_vectors(spark, duck):
    """Against numpy over every pair of the whole table."""
    import numpy as np

    label, v = map(np.array, zip(*duck.execute("select label, embedding::DOUBLE[] from embeddings").fetchall()))
    i, j = np.triu_indices(len(v), 1)
    linked = label[i] == label[j]
    want = np.square(v[i[linked]] - v[j[linked]]).sum(0)[4:] / 2
    got = {r.component: r.value for r in registry.queries()["m08_graph_term"](spark, SF).collect()}
    assert sorted(got) == list(range(4, 64)) and all(abs(got[c] - want[c - 4]) < 1e-3 for c in got)


@pytest.mark.parametrize("sql, name", [("SELECT l_orderkey, l_linenumber, 'l_discount' AS name, l_discount AS value FROM lineitem UNION ALL SELECT l_orderkey, l_linenumber, 'l_tax', l_tax FROM lineitem", "o10_unpivot"), ("SELECT n_nationkey AS k, nullif((SELECT count(*) FROM supplier WHERE s_nationkey = n_nationkey), 0) AS n_sup, nullif((SELECT count(*) FROM customer WHERE c_nationkey = n_nationkey), 0) AS n_cus FROM nation WHERE n_nationkey IN (SELECT s_nationkey FROM supplier UNION SELECT c_nationkey FROM customer)", "o12_full_outer")])
def test_whole_tables(spark, duck, name, sql):
    out = registry.queries()[name](spark, SF)
    got = [tuple(r) for r in out.collect()]
    assert rounded(got) == rounded(duck.execute(f"select {', '.join(out.columns)} from ({sql})").fetchall())


@pytest.mark.parametrize("name", ["c03_roc", "c01_c02_rates"])
def test_rates_round_ties_as_their_sql(spark, tmp_path, name):
    """Shares of 23 letters in 40 and rates of 41 in 640 lie on ties of decimal text that binary scaling sees below."""
    texts = [(i, "a" * 23 + "1" * 17 if i % 2 else "a" * (3 * (i // 8 % 40)) + "1" * 40) for i in range(1280)]
    spark.createDataFrame([(i, t, "en", "x", len(t)) for i, t in texts], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, i // 640, 0) for i, _ in texts], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    c = duckdb.connect()
    for t in ("documents", "labels"):
        c.execute(f"create view {t} as select * from read_parquet('{tmp_path}/{t}.parquet/*.parquet')")
    out = registry.queries()[name](spark, str(tmp_path))
    got = sorted(tuple(r) for r in out.collect())
    assert got == sorted(c.execute(f"select {', '.join(out.columns)} from ({registry.oracle_sql()[name]})").fetchall())


@pytest.mark.parametrize("w, source", [("w5", "orders"), ("w6", "events"), ("w7", "lineitem")])
def test_truth_comes_from_the_readings(spark, duck, w, source):
    """Equal to its SQL and to the planting rule, from a plan that scans the workload's table."""
    out = registry.queries()[f"w_truth_{w}"](spark, SF)
    assert f"{source}.parquet" in out._jdf.queryExecution().executedPlan().toString()
    got = sorted(tuple(r) for r in out.select("window_id", "source_id", "is_abnormal").collect())
    assert got == sorted(duck.execute(f"select window_id, source_id, is_abnormal from ({registry.oracle_sql()[f'w_truth_{w}']})").fetchall())
    layout = LAYOUTS[w]
    assert got == [(i, s, int(s in layout.planted(b))) for i, b, _, _ in layout.windows() for s in range(layout.p)]


@pytest.mark.parametrize("w, source", [("w5", "orders"), ("w6", "events"), ("w7", "lineitem")])
def test_grid_comes_from_the_windows_of_the_readings(spark, duck, w, source):
    """Every window of the data has every combination once, with the edges its correlations leave."""
    from tailsieve.operators import tuning

    out = registry.queries()[f"w12_grid_{w}"](spark, SF).cache()
    assert f"{source}.parquet" in out._jdf.queryExecution().executedPlan().toString()
    whole = tuning.grid(spark, w).count()
    assert out.select("k", "lam1", "lam2", "delta").distinct().count() == whole
    assert sorted(tuple(r) for r in out.groupBy("window_id").count().collect()) == [(x[0], whole) for x in LAYOUTS[w].windows()]
    digest = "window_id, delta, min(n_edges), max(n_edges), count(*), count(distinct (k, lam1, lam2))"
    out.createOrReplaceTempView("found")
    want = duck.execute(f"select {digest} from ({registry.oracle_sql()[f'w12_grid_{w}']}) group by 1, 2").fetchall()
    assert sorted(tuple(r) for r in spark.sql(f"select {digest} from found group by 1, 2".replace("distinct (", "distinct struct(")).collect()) == sorted(want)
    assert all(r[2] == r[3] for r in want) and len({r[2] for r in want}) > 3
    out.unpersist()


def test_every_oracle_has_its_query():
    assert set(registry.oracle_sql()) <= set(registry.queries())


def test_auc_with_ties(spark):
    df = spark.createDataFrame([(1.0, 1), (0.5, 1), (0.5, 0), (0.0, 0)], "score double, is_abnormal int")
    assert evaluate.auc(df, []).first()[0] == 0.875 and evaluate.auc(df, [], "rank").first()[0] == 0.875


def test_window_counts():
    assert [len(LAYOUTS[w].windows()) for w in ("w5", "w6", "w7")] == [12, 37, 29]


def test_broadcasts_and_pushdown(spark):
    from tailsieve.plans import method_queries as M

    plan = M.windowed(spark, SF, "w5")._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan
    scan = registry.queries()["o01_scan"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull" in scan and "props" not in scan


def test_no_window_from_an_empty_panel(spark):
    empty = spark.createDataFrame([], "tick long, source_id long, x double")
    assert windows.count_windows(empty, LAYOUTS["w5"]).count() == 0


def test_flagship(spark):
    rows = registry.flagship(spark, "/root/testdata/sf0.001").collect()
    assert len(rows) == 8 and max(r.norm for r in rows) == 1.0


def test_incomplete_windows(spark):
    """An absent, repeated or foreign cell stops the query; the policies complete a window as defined."""
    cells = [(0, t, s, 10.0 * t + s) for t in range(4) for s in range(3)]
    frame = lambda rows: spark.createDataFrame(rows, "window_id long, tick long, source_id long, x double")
    whole = windows.window_rows(frame(cells), 3, 4).first()
    assert whole.p == 3 and list(whole.xs) == [c[3] for c in cells] and windows.window_rows(frame(cells)).first().xs == whole.xs
    holes = [c for c in cells if c[1:3] not in ((0, 0), (2, 1))]
    for bad in (holes, cells + [cells[5]], cells[:-3] + [(0, 3, s + 1, 0.0) for s in range(3)], [c for c in cells if c[2]]):
        with pytest.raises(Exception, match="not a complete panel"):
            windows.window_rows(frame(bad), 3, 4).collect()
    value = lambda how: {(r.tick, r.source_id): r.x for r in windows.fill_gaps(frame(holes), 3, how).collect()}
    want = {c[1:3]: c[3] for c in cells}
    assert value("zero") == want | {(0, 0): 0.0, (2, 1): 0.0}
    assert value("carry") == want | {(0, 0): 10.0, (2, 1): 11.0}
    assert value("interpolate") == want | {(0, 0): 10.0, (2, 1): 21.0}
    assert value("drop_tick") == {k: v for k, v in want.items() if k[0] in (1, 3)}
    assert len(windows.window_rows(windows.fill_gaps(frame(holes), 3), 3, 4).first().xs) == 12


def test_a_window_that_is_not_finite_does_not_stop_the_others(spark):
    from tailsieve.operators import scoring, solvers

    good = [float((7 * i) % 11 - (i % 3)) for i in range(24)]
    rows = spark.createDataFrame([(0, 3, good), (1, 3, [float("nan"), *good[1:]])], "window_id long, p int, xs array<double>")
    out = {r.window_id: r for r in solvers.joint_sparse(rows, lam1=1.0).collect()}
    assert out[0].status == "ok" and out[0].converged and out[1].status == "not finite" and not out[1].converged
    assert {r.window_id for r in scoring.of_solution(solvers.joint_sparse(rows, lam1=1.0)).collect()} == {0}
    spread = solvers.solve(rows, [(i, "joint_sparse", solvers.Spec(lam1=1.0 + i)) for i in range(5)], parts=3).collect()
    assert sorted((r.window_id, r.param_id) for r in spread) == [(w, i) for w in (0, 1) for i in range(5)]


def test_late_rows_are_counted(spark):
    from tailsieve.streaming import streams

    out, dropped = streams.late_halves(spark, SF, "2024-01-15")
    assert out.count() > 100 and dropped > 100


def test_proposed_methods_win_against_tuned_baselines(spark):
    """Level shifts of the first set; the baselines at the best of their ranges."""
    from tailsieve.operators import tuning
    from tailsieve.plans import method_queries as M

    for kind in ("shift",):
        w = M.windowed(spark, SF, "w5", kind).cache()
        top, truth = windows.window_rows(w, 8, 20), M.W.truth(spark, "w5")
        corr, clean = M.moments.correlation(M.moments.gram(w)), M.clean_corr(spark, SF, "w5")
        best = max(r.auc for r in tuning.baseline_auc(top, corr, clean, truth, "w5").collect())
        own = [r.auc for r in tuning.param_auc(top, truth, [(0, "joint_sparse", M.JOINT), (1, "graph_joint_sparse", M.GRAPH)]).collect()]
        assert min(own) > best
