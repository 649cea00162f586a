"""Queries of the surrounding operators: scans, grids, joins, aggregates, windows, streams, SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from tailsieve.functions.columns import register
from tailsieve.sources.tables import day, table, written
from tailsieve.streaming import streams

Q: dict = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        Q[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def r(column, digits: int = 4):
    return F.round(column, digits) + F.lit(0.0)


@query("o01_scan", "SELECT event_id, user_id, value FROM events WHERE ts >= TIMESTAMP '2024-01-05' AND ts < TIMESTAMP '2024-01-10' AND value > 20")
def _(s, d):
    return table(s, d, "events").where("ts >= timestamp_ntz'2024-01-05' AND ts < timestamp_ntz'2024-01-10' AND value > 20").select("event_id", "user_id", "value")


_SINK = "SELECT event_type, user_id % 7 AS source_id, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2"


def _sink(s, d):
    return table(s, d, "events").groupBy("event_type", (F.col("user_id") % 7).alias("source_id")).agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))


for _f in ("csv", "json", "orc"):
    query(f"o02_{_f}_round_trip", _SINK)(lambda s, d, f=_f: written(_sink(s, d), f"sink-{f}", f))


@query("o02_partitioned_parquet", _SINK + " HAVING event_type = 'click'")
def _(s, d):
    return written(_sink(s, d), "sink", by=["event_type"]).where("event_type = 'click'")


@query("o03_stream_file_source", "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def _(s, d):
    return streams.run(streams.source(s, d).groupBy("event_type").agg(F.count("*").alias("n")), "complete")


@query("o04_reading", "SELECT event_id, user_id % 7 AS source_id, floor(epoch(ts))::BIGINT AS at, value FROM events")
def _(s, d):
    return streams.batch_events(s, d).select("event_id", (F.col("user_id") % 7).alias("source_id"), F.unix_timestamp("ts").alias("at"), "value")


@query("o05_filters", "SELECT o_orderkey FROM orders WHERE o_orderdate BETWEEN TIMESTAMP '1996-01-01' AND TIMESTAMP '1997-01-01' AND o_orderstatus IN ('F', 'O') AND o_orderpriority LIKE '1-%' AND o_totalprice IS NOT NULL")
def _(s, d):
    return table(s, d, "orders").where("o_orderdate BETWEEN timestamp_ntz'1996-01-01' AND timestamp_ntz'1997-01-01' AND o_orderstatus IN ('F', 'O') AND o_orderpriority LIKE '1-%' AND o_totalprice IS NOT NULL").select("o_orderkey")


@query("o06_ticks", "SELECT event_id, dense_rank() OVER (ORDER BY date_trunc('hour', ts)) AS tick, date_diff('day', DATE '1970-01-01', ts::DATE) AS day_no FROM events")
def _(s, d):
    e = table(s, d, "events").withColumn("h", F.date_trunc("hour", F.col("ts").cast("timestamp")))
    # ranks of the few distinct hours, joined back: no global sort of events
    rank = e.select("h").distinct().withColumn("tick", F.dense_rank().over(Window.orderBy("h")).cast("long"))
    return e.join(F.broadcast(rank), "h").select("event_id", "tick", day("ts").alias("day_no"))


_GRID = "h AS (SELECT floor(epoch(ts))::BIGINT // 3600 AS t, user_id % 7 AS s, sum(value) AS v FROM events GROUP BY 1, 2), g AS (SELECT t, s, v FROM (SELECT unnest(generate_series(min(t), max(t))) AS t FROM h) CROSS JOIN (SELECT unnest(generate_series(0, 6)) AS s) LEFT JOIN h USING (t, s))"


def _grid(s, d):
    h = streams.batch_events(s, d).groupBy(F.floor(F.unix_timestamp("ts") / 3600).alias("t"), (F.col("user_id") % 7).alias("s")).agg(F.sum("value").alias("v"))
    t = h.agg(F.min("t").alias("a"), F.max("t").alias("b")).select(F.explode(F.sequence("a", "b")).alias("t"))
    return t.withColumn("s", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(6).cast("long")))).join(h, ["t", "s"], "left")


@query("o07_grid_zero", f"WITH {_GRID} SELECT t, s, round(coalesce(v, 0), 4) AS v FROM g")
def _(s, d):
    return _grid(s, d).select("t", "s", F.round(F.coalesce("v", F.lit(0.0)), 4).alias("v"))


@query("o08_carry_forward", f"WITH {_GRID} SELECT t, s, round(last_value(v IGNORE NULLS) OVER (PARTITION BY s ORDER BY t ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 4) AS v FROM g")
def _(s, d):
    w = Window.partitionBy("s").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    return _grid(s, d).select("t", "s", F.round(F.last("v", ignorenulls=True).over(w), 4).alias("v"))


@query("o08_interpolate", f"""WITH {_GRID}, n AS (SELECT *, last_value(CASE WHEN v IS NOT NULL THEN t END IGNORE NULLS) OVER a AS t0, last_value(v IGNORE NULLS) OVER a AS v0, first_value(CASE WHEN v IS NOT NULL THEN t END IGNORE NULLS) OVER b AS t1, first_value(v IGNORE NULLS) OVER b AS v1
FROM g WINDOW a AS (PARTITION BY s ORDER BY t ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), b AS (PARTITION BY s ORDER BY t ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))
SELECT t, s, round(CASE WHEN v IS NOT NULL THEN v WHEN t0 IS NULL THEN v1 WHEN t1 IS NULL THEN v0 ELSE v0 + (v1 - v0) * (t - t0) / (t1 - t0) END, 4) AS v FROM n""")
def _(s, d):
    by = Window.partitionBy("s").orderBy("t")
    a, b = by.rowsBetween(Window.unboundedPreceding, 0), by.rowsBetween(0, Window.unboundedFollowing)
    at = F.when(F.col("v").isNotNull(), F.col("t"))
    n = _grid(s, d).select("t", "s", "v", F.last(at, True).over(a).alias("t0"), F.last("v", True).over(a).alias("v0"), F.first(at, True).over(b).alias("t1"), F.first("v", True).over(b).alias("v1"))
    line = F.col("v0") + (F.col("v1") - F.col("v0")) * (F.col("t") - F.col("t0")) / (F.col("t1") - F.col("t0"))
    return n.select("t", "s", F.round(F.coalesce("v", F.when(F.col("t0").isNull(), F.col("v1")).when(F.col("t1").isNull(), F.col("v0")).otherwise(line)), 4).alias("v"))


@query("o09_normalisations", f"""WITH {_GRID}, z AS (SELECT t, s, coalesce(v, 0) AS v FROM g)
SELECT t, s, round(v - avg(v) OVER w, 4) + 0.0 AS centred, round((v - avg(v) OVER w) / stddev_samp(v) OVER w, 4) + 0.0 AS z, round((v - min(v) OVER w) / (max(v) OVER w - min(v) OVER w), 4) AS unit, round(v / nullif(first_value(v) OVER (PARTITION BY s ORDER BY t), 0), 4) AS rebased FROM z WINDOW w AS (PARTITION BY s)""")
def _(s, d):
    z = _grid(s, d).select("t", "s", F.coalesce("v", F.lit(0.0)).alias("v"))
    stat = z.groupBy("s").agg(F.avg("v").alias("m"), F.stddev("v").alias("sd"), F.min("v").alias("lo"), F.max("v").alias("hi"), F.min_by("v", "t").alias("v0"))
    j = z.join(F.broadcast(stat), "s")
    return j.select("t", "s", r(F.col("v") - F.col("m")).alias("centred"), r((F.col("v") - F.col("m")) / F.col("sd")).alias("z"), F.round((F.col("v") - F.col("lo")) / (F.col("hi") - F.col("lo")), 4).alias("unit"), F.round(F.try_divide("v", F.nullif(F.col("v0"), F.lit(0.0))), 4).alias("rebased"))


@query("o10_pivot", "SELECT user_id % 7 AS s, round(sum(value) FILTER (event_type = 'click'), 4) AS click, round(sum(value) FILTER (event_type = 'purchase'), 4) AS purchase FROM events GROUP BY 1")
def _(s, d):
    p = table(s, d, "events").groupBy((F.col("user_id") % 7).alias("s")).pivot("event_type", ["click", "purchase"]).sum("value")
    return p.select("s", F.round("click", 4).alias("click"), F.round("purchase", 4).alias("purchase"))


@query("o10_unpivot", "SELECT l_orderkey, l_linenumber, unnest(['l_discount', 'l_tax']) AS name, unnest([l_discount, l_tax]) AS value FROM lineitem")
def _(s, d):
    return table(s, d, "lineitem").unpivot(["l_orderkey", "l_linenumber"], ["l_discount", "l_tax"], "name", "value")


_SALES = "SELECT n_name, r_name, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2"


def _sales(s, d, hint=None):
    o, c = table(s, d, "orders").select("o_custkey", "o_totalprice"), table(s, d, "customer").select("c_custkey", "c_nationkey")
    n, g = table(s, d, "nation"), table(s, d, "region")
    j = o.join(c.hint(hint) if hint else c, F.col("o_custkey") == F.col("c_custkey"))
    # 25 nations and 5 regions by definition
    return j.join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(g), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("n_name", "r_name").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


for _h in ("merge", "shuffle_hash"):
    query(f"o11_join_{_h}", _SALES)(lambda s, d, h=_h: _sales(s, d, h))
query("o11_join_adaptive", _SALES)(lambda s, d: _sales(s, d))


@query("o12_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000)")
def _(s, d):
    return table(s, d, "customer").join(table(s, d, "orders").where("o_totalprice > 300000"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey")


@query("o12_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000)")
def _(s, d):
    return table(s, d, "customer").join(table(s, d, "orders").where("o_totalprice > 300000"), F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey")


@query("o12_full_outer", "SELECT coalesce(a.k, b.k) AS k, a.n AS n_sup, b.n AS n_cus FROM (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY 1) a FULL JOIN (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY 1) b ON a.k = b.k")
def _(s, d):
    a = table(s, d, "supplier").groupBy(F.col("s_nationkey").alias("k")).agg(F.count("*").alias("n_sup"))
    b = table(s, d, "customer").groupBy(F.col("c_nationkey").alias("k")).agg(F.count("*").alias("n_cus"))
    return a.join(b, "k", "full").select("k", "n_sup", "n_cus")


@query("o12_cross", "SELECT n_name, r_name, n_regionkey = r_regionkey AS inside FROM nation CROSS JOIN region")
def _(s, d):
    """A declared product of two dimension tables of fixed size (25 and 5 rows)."""
    n, r = table(s, d, "nation"), table(s, d, "region")
    return n.crossJoin(F.broadcast(r)).select("n_name", "r_name", (F.col("n_regionkey") == F.col("r_regionkey")).alias("inside"))


_BANDS = "(VALUES (0, 0, 10), (1, 10, 50), (2, 50, 200), (3, 200, 100000)) AS b(band, lo, hi)"


@query("o13_range_join", f"SELECT event_id, band::INT AS band FROM events JOIN {_BANDS} ON value >= lo AND value < hi")
def _(s, d):
    b = s.createDataFrame([(0, 0.0, 10.0), (1, 10.0, 50.0), (2, 50.0, 200.0), (3, 200.0, 1e5)], "band int, lo double, hi double")
    return table(s, d, "events").join(F.broadcast(b), F.expr("value >= lo AND value < hi")).select("event_id", "band")


@query("o13_interval_join_bucketed", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR WHERE a.event_type = 'click'")
def _(s, d):
    """The interval becomes an equi join on two-hour buckets: own bucket and the next."""
    e = streams.batch_events(s, d).select("event_id", "user_id", "event_type", F.unix_micros("ts").alias("t"))
    width = 7_200_000_000
    bucket = F.floor(F.col("t") / width)
    a = e.where("event_type = 'click'").select(F.col("event_id").alias("a"), "user_id", F.col("t").alias("ta"), F.explode(F.array(bucket, bucket + 1)).alias("k"))
    b = e.select(F.col("event_id").alias("b"), "user_id", F.col("t").alias("tb"), bucket.alias("k"))
    return a.join(b, ["user_id", "k"]).where(f"tb > ta AND tb <= ta + {width}").select("a", "b")


@query("o14_as_of", "SELECT g.t, g.s, (SELECT arg_max(event_id, (ts, event_id)) FROM events e WHERE e.user_id % 7 = g.s AND epoch(e.ts) <= g.t) AS event_id FROM (SELECT unnest(generate_series(1704153600, 1706572800, 86400)) AS t) CROSS JOIN (SELECT unnest(generate_series(0, 6)) AS s) AS q(s) CROSS JOIN LATERAL (SELECT t, s) g".replace("SELECT g.t, g.s, (SELECT", "SELECT g.t, g.s, (SELECT"))
def _(s, d):
    """Latest event at or before each day's edge: both sides in one stream per source, last seen carried on."""
    e = streams.batch_events(s, d).select((F.col("user_id") % 7).alias("s"), F.unix_micros("ts").alias("t"), "event_id")
    g = s.range(1704153600, 1706572801, 86400).select(F.explode(F.sequence(F.lit(0).cast("long"), F.lit(6).cast("long"))).alias("s"), (F.col("id") * 1_000_000).alias("t"), F.lit(None).cast("long").alias("event_id"))
    both = e.withColumn("edge", F.lit(0)).union(g.withColumn("edge", F.lit(1)))
    w = Window.partitionBy("s").orderBy("t", "edge", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("seen", F.last("event_id", True).over(w)).where("edge = 1").select((F.col("t") / 1_000_000).cast("long").alias("t"), "s", F.col("seen").alias("event_id"))


@query("o15_pair_self_join", "SELECT a.l_linenumber AS i, b.l_linenumber AS j, count(*) AS n, round(sum(a.l_quantity * b.l_quantity), 2) AS dot FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_linenumber < b.l_linenumber GROUP BY 1, 2")
def _(s, d):
    x = table(s, d, "lineitem").select("l_orderkey", "l_linenumber", "l_quantity")
    a, b = x.toDF("k", "i", "x"), x.toDF("k", "j", "y")
    return a.join(b, "k").where("i < j").groupBy("i", "j").agg(F.count("*").alias("n"), F.round(F.sum(F.col("x") * F.col("y")), 2).alias("dot"))


@query("o16_aggregates", "SELECT l_returnflag, l_linestatus, count(*) AS n, count(DISTINCT l_suppkey) AS suppliers, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue, count(*) FILTER (l_quantity > 25) AS large FROM lineitem GROUP BY 1, 2")
def _(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.count_distinct("l_suppkey").alias("suppliers"), F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"), F.count_if(F.col("l_quantity") > 25).alias("large"))


@query("o16_approximate", "SELECT l_returnflag, true AS close_distinct, true AS close_median FROM lineitem GROUP BY 1")
def _(s, d):
    a = table(s, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("a"), F.count_distinct("l_partkey").alias("b"), F.percentile_approx("l_quantity", 0.5).alias("m"), F.percentile("l_quantity", F.lit(0.5)).alias("e"))
    return a.select("l_returnflag", (F.abs(F.col("a") - F.col("b")) <= 0.1 * F.col("b")).alias("close_distinct"), (F.abs(F.col("m") - F.col("e")) <= 1).alias("close_median"))


@query("o17_moments", "SELECT l_returnflag, round(corr(l_quantity, l_extendedprice), 6) AS corr, round(covar_samp(l_quantity, l_discount), 6) + 0.0 AS cs, round(covar_pop(l_quantity, l_tax), 6) + 0.0 AS cp, round(stddev_samp(l_quantity), 6) AS sd, round(regr_slope(l_extendedprice, l_quantity), 4) AS slope FROM lineitem GROUP BY 1")
def _(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("corr"), r(F.covar_samp("l_quantity", "l_discount"), 6).alias("cs"), r(F.covar_pop("l_quantity", "l_tax"), 6).alias("cp"), F.round(F.stddev("l_quantity"), 6).alias("sd"), F.round(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"))


_ROLL = "SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY {}"


def _regions(s, d):
    return table(s, d, "customer").join(F.broadcast(table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))


query("o18_rollup", _ROLL.format("ROLLUP (r_name, n_name)"))(lambda s, d: _regions(s, d).rollup("r_name", "n_name").agg(F.count("*").alias("n")))
query("o18_cube", _ROLL.format("CUBE (r_name, n_name)"))(lambda s, d: _regions(s, d).cube("r_name", "n_name").agg(F.count("*").alias("n")))


@query("o18_grouping_sets", _ROLL.format("GROUPING SETS ((r_name), (n_name), ())"))
def _(s, d):
    _regions(s, d).createOrReplaceTempView("by_region")
    return s.sql("SELECT r_name, n_name, count(*) AS n FROM by_region GROUP BY GROUPING SETS ((r_name), (n_name), ())")


@query("o19_ranking", "SELECT s_suppkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey)")
def _(s, d):
    w = Window.partitionBy("s_nationkey").orderBy("s_acctbal", "s_suppkey")
    return table(s, d, "supplier").select("s_suppkey", *[f().over(w).cast("long").alias(n) for f, n in ((F.row_number, "rn"), (F.rank, "rk"), (F.dense_rank, "dr"))], F.ntile(4).over(w).cast("long").alias("nt"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@query("o20_analytic", "SELECT event_id, coalesce(lag(event_id) OVER w, -1) AS before, coalesce(lead(event_id, 2) OVER w, -1) AS after2, first_value(event_id) OVER w AS first, coalesce(nth_value(event_id, 3) OVER w, -1) AS third FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def _(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(s, d, "events").select("event_id", F.lag("event_id", 1, -1).over(w).alias("before"), F.lead("event_id", 2, -1).over(w).alias("after2"), F.first("event_id").over(w).alias("first"), F.coalesce(F.nth_value("event_id", 3).over(w), F.lit(-1)).alias("third"))


@query("o21_frames", f"WITH {_GRID}, z AS (SELECT t, s, coalesce(v, 0) AS v FROM g) SELECT t, s, round(sum(v) OVER (PARTITION BY s ORDER BY t ROWS UNBOUNDED PRECEDING), 3) AS running, round(avg(v) OVER w, 4) AS mean5, round(var_pop(v) OVER w, 3) + 0.0 AS var5, count(*) OVER (PARTITION BY s ORDER BY t RANGE BETWEEN 10 PRECEDING AND CURRENT ROW) AS near FROM z WINDOW w AS (PARTITION BY s ORDER BY t ROWS BETWEEN 4 PRECEDING AND CURRENT ROW)")
def _(s, d):
    z = _grid(s, d).select("t", "s", F.coalesce("v", F.lit(0.0)).alias("v"))
    by = Window.partitionBy("s").orderBy("t")
    five = by.rowsBetween(-4, 0)
    return z.select("t", "s", F.round(F.sum("v").over(by.rowsBetween(Window.unboundedPreceding, 0)), 3).alias("running"), F.round(F.avg("v").over(five), 4).alias("mean5"), r(F.var_pop("v").over(five), 3).alias("var5"), F.count("*").over(by.rangeBetween(-10, 0)).alias("near"))


@query("o22_top_k", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 5")
def _(s, d):
    return table(s, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(20)


@query("o22_top_per_group", "SELECT c_nationkey, c_custkey FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) WHERE r <= 3")
def _(s, d):
    rank = F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey"))
    return table(s, d, "customer").withColumn("r", rank).where("r <= 3").select("c_nationkey", "c_custkey")


_A, _B = "SELECT c_nationkey AS k FROM customer WHERE c_acctbal > 5000", "SELECT s_nationkey AS k FROM supplier WHERE s_acctbal > 5000"


def _sets(s, d):
    return table(s, d, "customer").where("c_acctbal > 5000").select(F.col("c_nationkey").alias("k")), table(s, d, "supplier").where("s_acctbal > 5000").select(F.col("s_nationkey").alias("k"))


for _n, _sqlop, _op in (("union", "UNION", lambda a, b: a.unionByName(b).distinct()), ("union_all", "UNION ALL", lambda a, b: a.union(b)), ("intersect", "INTERSECT", lambda a, b: a.intersect(b)), ("intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)), ("except", "EXCEPT", lambda a, b: a.subtract(b)), ("except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b))):
    query(f"o23_{_n}", f"{_A} {_sqlop} {_B}")(lambda s, d, op=_op: op(*_sets(s, d)))


@query("o24_scalars", """SELECT event_id, json_extract_string(props, '$.k')::INT AS k, concat_ws('-', event_type, user_id::VARCHAR) AS tag, regexp_extract(event_type, '^([a-z])', 1) AS initial, date_diff('day', DATE '2024-01-01', ts::DATE)::INT AS days,
round(sqrt(value), 5) AS root, round(ln(value + 1), 5) AS log, round(pow(value, 2), 5) AS square, greatest(value, 10) AS most FROM events""")
def _(s, d):
    e = table(s, d, "events")
    return e.select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"), F.concat_ws("-", "event_type", F.col("user_id").cast("string")).alias("tag"), F.regexp_extract("event_type", "^([a-z])", 1).alias("initial"), F.date_diff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")).alias("days"), F.round(F.sqrt("value"), 5).alias("root"), F.round(F.log(F.col("value") + 1), 5).alias("log"), F.round(F.pow("value", F.lit(2)), 5).alias("square"), F.greatest("value", F.lit(10.0)).alias("most"))


@query("o24_arrays", "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE))), 5) AS length, list_max(embedding)::DOUBLE AS top, len(list_filter(embedding, lambda x: x > 0))::INT AS positive FROM embeddings")
def _(s, d):
    e = table(s, d, "embeddings").withColumn("v", F.col("embedding").cast("array<double>"))
    return e.select("vec_id", F.round(F.sqrt(F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x)), 5).alias("length"), F.array_max("v").alias("top"), F.size(F.filter("v", lambda x: x > 0)).alias("positive"))


@query("o25_subqueries", "WITH m AS (SELECT o_custkey, sum(o_totalprice) AS t FROM orders GROUP BY 1) SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM m WHERE t > (SELECT avg(t) FROM m)) AND EXISTS (SELECT 1 FROM nation WHERE n_nationkey = c_nationkey AND n_regionkey < 3)")
def _(s, d):
    for name in ("orders", "customer", "nation"):
        table(s, d, name).createOrReplaceTempView(f"q_{name}")
    return s.sql("WITH m AS (SELECT o_custkey, sum(o_totalprice) AS t FROM q_orders GROUP BY 1) SELECT c_custkey FROM q_customer WHERE c_custkey IN (SELECT o_custkey FROM m WHERE t > (SELECT avg(t) FROM m)) AND EXISTS (SELECT 1 FROM q_nation WHERE n_nationkey = c_nationkey AND n_regionkey < 3)")


@query("o26_sample", "SELECT o_orderkey FROM orders WHERE ('0x' || substr(md5(o_orderkey::VARCHAR), 1, 8))::BIGINT < CASE o_orderstatus WHEN 'F' THEN 429496729 ELSE 214748364 END")
def _(s, d):
    """Sampling at a rate per stratum, by a hash of the key."""
    h = F.conv(F.substring(F.md5(F.col("o_orderkey").cast("string").cast("binary")), 1, 8), 16, 10).cast("long")
    return table(s, d, "orders").where(h < F.when(F.col("o_orderstatus") == "F", 429496729).otherwise(214748364)).select("o_orderkey")


@query("o27_nulls", "SELECT event_id, coalesce(nullif(event_type, 'click'), 'none') AS kind, CASE WHEN user_id % 2 = 0 THEN NULL ELSE value / nullif(user_id % 3, 0) END AS share FROM events")
def _(s, d):
    return table(s, d, "events").select("event_id", F.coalesce(F.nullif(F.col("event_type"), F.lit("click")), F.lit("none")).alias("kind"), F.when(F.col("user_id") % 2 != 0, F.try_divide(F.col("value"), F.col("user_id") % 3)).alias("share"))


@query("o28_stream_tumbling", "SELECT floor(epoch(ts))::BIGINT // 3600 * 3600 AS at, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2")
def _(s, d):
    out = streams.run(streams.tumbling(streams.source(s, d)), "complete")
    return out.select(F.unix_timestamp("window.start").alias("at"), "event_type", "n", F.round("total", 4).alias("total"))


@query("o29_stream_sliding", "SELECT b * 36000 AS at, count(*) AS n, round(sum(value), 4) AS total FROM (SELECT value, unnest([floor(epoch(ts))::BIGINT // 36000, floor(epoch(ts))::BIGINT // 36000 - 1]) AS b FROM events) GROUP BY 1")
def _(s, d):
    out = streams.run(streams.sliding(streams.source(s, d)), "complete")
    return out.select(F.unix_timestamp("window.start").alias("at"), "n", F.round("total", 4).alias("total"))


_SESS = "WITH e AS (SELECT *, CASE WHEN ts - lag(ts) OVER w < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), g AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e) SELECT user_id, floor(epoch(min(ts)))::BIGINT AS at, count(*) AS n FROM g GROUP BY user_id, k"


@query("o30_sessions", _SESS)
def _(s, d):
    return streams.sessions(streams.batch_events(s, d)).select("user_id", F.unix_timestamp("session_window.start").alias("at"), "n")


@query("o30_stream_sessions", _SESS)
def _(s, d):
    return streams.run(streams.sessions(streams.source(s, d)), "complete").select("user_id", F.unix_timestamp("session_window.start").alias("at"), "n")


@query("o32_stream_dedup", "SELECT DISTINCT event_id FROM events")
def _(s, d):
    e = streams.source(s, d)
    return streams.run(streams.deduplicated(e.select("event_id", "ts", F.explode(F.array(F.lit(1), F.lit(2))).alias("copy")))).select("event_id")


@query("o33_stream_static", "SELECT n_name, count(*) AS n FROM events JOIN nation ON n_nationkey = user_id % 25 GROUP BY 1")
def _(s, d):
    j = streams.source(s, d).join(F.broadcast(table(s, d, "nation")), F.expr("n_nationkey = user_id % 25"))
    return streams.run(j.groupBy("n_name").agg(F.count("*").alias("n")), "complete")


@query("o33_stream_stream", "SELECT a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
def _(s, d):
    return streams.run(streams.click_purchases(s, d))


_LIVE = """WITH h AS (SELECT event_type, floor(epoch(ts))::BIGINT // 3600 AS t, user_id, value FROM events), e AS (SELECT event_type, min(t) AS a, max(t) AS b FROM h GROUP BY 1),
w AS (SELECT event_type, unnest(generate_series(a, b - 20, 10)) AS first_tick FROM e)"""


@query("o34_live_windows", _LIVE + " SELECT w.event_type AS stream, first_tick, round(coalesce(sum(value), 0), 4) AS total FROM w LEFT JOIN h ON h.event_type = w.event_type AND t >= first_tick AND t < first_tick + 20 GROUP BY 1, 2")
def _(s, d):
    """Stateful windows of the running panel of each event type against the batch sums of the same hours."""
    out = streams.run(streams.live_windows(streams.source(s, d), 7, "3600", 20, "event_type"))
    return out.select("stream", "first_tick", F.round(F.aggregate("xs", F.lit(0.0), lambda a, x: a + x), 4).alias("total"))


@query("w19_live_localisation", _LIVE + " SELECT event_type AS stream, first_tick, true AS same_as_batch FROM w")
def _(s, d):
    """Scores of live windows equal those of the same windows cut from the whole table."""
    from tailsieve.operators import scoring, solvers

    live = streams.run(streams.live_windows(streams.source(s, d), 7, "3600", 20, "event_type"))
    keyed = live.select("stream", "first_tick", F.xxhash64("stream", "first_tick").alias("window_id"), F.lit(7).alias("p"), "xs")
    batch = streams.batch_windows(streams.batch_events(s, d), keyed.select("stream", "first_tick", "window_id"), 7, 3600, 20)
    score = lambda rows, name: solvers.joint_sparse(rows).select("window_id", F.col("norm").alias(name))
    both = keyed.join(score(keyed, "a"), "window_id").join(score(batch, "b"), "window_id")
    far = F.array_max(F.zip_with("a", "b", lambda x, y: F.abs(x - y)))
    return both.select("stream", "first_tick", (far < 1e-6).alias("same_as_batch"))


@query("o31_late_rows", "WITH h AS (SELECT floor(epoch(ts))::BIGINT // 3600 * 3600 AS h, count(*) AS n FROM events WHERE ts >= TIMESTAMP '2024-01-15' GROUP BY 1) SELECT h AS \"at\", n FROM h WHERE h + 3600 <= (SELECT max(epoch(ts)) - 7200 FROM events)")
def _(s, d):
    """The first half of January arrives a batch too late: the watermark has passed its windows, all its rows are dropped."""
    return streams.late_halves(s, d, "2024-01-15")[0]


@query("o35_aggregate_udf", "SELECT l_returnflag, round(sum(l_quantity * l_discount), 3) AS dot FROM lineitem GROUP BY 1")
def _(s, d):
    register(s)
    table(s, d, "lineitem").createOrReplaceTempView("agg_lines")
    return s.sql("SELECT l_returnflag, round(gram_agg(l_quantity, l_discount), 3) AS dot FROM agg_lines GROUP BY 1")


@query("o35_scalar_udf", "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding[5:], lambda x: x::DOUBLE * x::DOUBLE))), 5) AS tail FROM embeddings")
def _(s, d):
    register(s)
    table(s, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("v")).createOrReplaceTempView("tails")
    return s.sql("SELECT vec_id, round(l2_tail(v, 4), 5) AS tail FROM tails")


@query("o37_salted_aggregate", "SELECT l_returnflag, count(*) AS n, round(sum(l_quantity), 2) AS total FROM lineitem GROUP BY 1")
def _(s, d):
    """A hot key dealt over salts, summed twice; the first result is kept on disk by checkpoint."""
    x = table(s, d, "lineitem").withColumn("salt", F.pmod(F.xxhash64("l_orderkey", "l_linenumber"), F.lit(16)))
    first = written(x.groupBy("l_returnflag", "salt").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("q")), "salted")
    return first.groupBy("l_returnflag").agg(F.sum("n").alias("n"), F.round(F.sum("q"), 2).alias("total"))


@query("o37_repartition_coalesce", "SELECT l_suppkey % 8 AS part, count(*) AS n, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
def _(s, d):
    """One shuffle by key serves two aggregations; kept on disk between them, then brought to fewer partitions."""
    from pyspark import StorageLevel

    x = table(s, d, "lineitem").select("l_suppkey").repartition(8, "l_suppkey").persist(StorageLevel.DISK_ONLY)
    per = x.groupBy("l_suppkey").agg(F.count("*").alias("n"))
    out = written(per.groupBy((F.col("l_suppkey") % 8).alias("part")).agg(F.sum("n").alias("n"), F.count("*").alias("suppliers")).coalesce(1), "parts")
    x.unpersist()
    return out


@query("o35_arrow_udf", "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE))), 5) AS length FROM embeddings")
def _(s, d):
    """A whole Arrow batch a call: lengths of vectors without a row loop."""
    from pyspark.sql.functions import arrow_udf

    @arrow_udf("double")
    def length(v):
        import numpy as np
        import pyarrow as pa

        flat, at = v.values.to_numpy(zero_copy_only=False), np.asarray(v.offsets)
        total = np.concatenate(([0.0], np.cumsum(flat * flat)))
        return pa.array(np.sqrt(total[at[1:]] - total[at[:-1]]))

    return table(s, d, "embeddings").select("vec_id", F.round(length(F.col("embedding").cast("array<double>")), 5).alias("length"))
