"""Mixing sources to target weights by entropy balancing; DataFrame operations only.

Each document carries its tokens. Of all mixes with the wanted tokens of every source,
whose documents are on average as long (in logarithms, over tokens) as those of the
corpus, the one that departs least from the given tokens (relative entropy) tilts the
documents' rates exponentially: rate = exp(lambda of the source + mu * length), at most
the cap. lambda and mu solve the convex dual: every Newton step is one aggregation of
gradient and Hessian over all documents, whose per-source part is eliminated before the
shared one. Rates become copies: everybody gets the whole part; one more copy goes to the
documents whose fractional part lies most above a random but fixed number, up to the
source's remaining words, found by refining a histogram, then filled up greedily.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tailsieve.llm.common import WORD, documents, saved

WEIGHTS = (5, 2, 1)
SHARE, CAP = 1.5, 2.0
#: Newton steps at most, and the relative residual of all constraints that ends them.
STEPS, RESIDUAL = 40, 1e-11
#: Relative residual above which the constraints count as impossible to meet together.
BALANCED = 1e-6
#: Newton steps and documents a source that the SQL below takes and fills up with; mix() fills until none fits.
SQL_STEPS, FILLS = 10, 8
#: Parts in which documents of one size are ranked before the best of all parts are.
RANK_PARTS = 64
#: Sources up to which the table of sources is broadcast (some 20 MB); beyond it is joined.
MOST_BROADCAST = 100_000
_TOP = float(1 << 60)


def source_targets(sources: DataFrame, weights=WEIGHTS, share: float = SHARE, cap: float = CAP) -> DataFrame:
    """sources (source, source_size) with target: words by weight, stopped at cap times the source, the excess reshared by weight.

    Runs over one row per source.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), ((F.row_number().over(by_name) - 1) % len(weights) + 1).cast("int"))
    s = sources.withColumn("w", weight).withColumn("most", cap * F.col("source_size"))
    by_cap = Window.orderBy((F.col("most") / F.col("w")).asc(), F.col("source").asc_nulls_last())
    everything = Window.partitionBy()
    before = by_cap.rowsBetween(Window.unboundedPreceding, -1)
    s = s.withColumn("left", F.sum("source_size").over(everything) * share - F.coalesce(F.sum("most").over(before), F.lit(0.0)))
    s = s.withColumn("open", F.sum("w").over(by_cap.rowsBetween(0, Window.unboundedFollowing)))
    s = s.withColumn("level", F.col("left") / F.col("open"))
    level = F.max(F.when(F.col("most") >= F.col("w") * F.col("level"), F.col("level"))).over(everything)
    return s.select("source", "source_size", F.least("most", F.col("w") * F.coalesce(level, F.lit(float("inf")))).alias("target"))


def fill(docs: DataFrame) -> DataFrame:
    """The rows of docs (source, doc_id, size, gap) that fill each source's gap: the largest that fits, by smallest id, until none fits.

    Sizes are taken in falling order, as many documents of each as fit. Only of a size that is
    not taken whole, at most one per halving of the gap, documents are ranked: first in parts
    by hash of the id, then the best of all parts.
    """
    classes = docs.groupBy("source", "size").agg(F.count("*").alias("n"), F.first("gap").alias("gap"))
    lists = classes.groupBy("source").agg(F.first("gap").alias("gap"), F.sort_array(F.collect_list(F.struct("size", "n")), asc=False).alias("sizes"))
    start = F.struct(F.col("gap").alias("gap"), F.array().cast("array<struct<size: bigint, n: bigint, m: bigint>>").alias("picks"))

    def take(state, c):
        m = F.least(c["n"], F.floor(state["gap"] / c["size"]))
        picks = F.when(m > 0, F.concat(state["picks"], F.array(F.struct(c["size"].alias("size"), c["n"].alias("n"), m.alias("m"))))).otherwise(state["picks"])
        return F.struct((state["gap"] - m * c["size"]).alias("gap"), picks.alias("picks"))

    picks = lists.select("source", F.explode(F.aggregate("sizes", start, take)["picks"]).alias("p"))
    picks = saved(picks.select(F.col("source").alias("_s"), F.col("p.size").alias("_z"), "p.n", "p.m"), "picks")
    small = picks.count() <= MOST_BROADCAST
    found = docs.join(F.broadcast(picks) if small else picks, (F.col("size") == F.col("_z")) & F.col("source").eqNullSafe(F.col("_s")))
    part = F.pmod(F.xxhash64("doc_id"), F.lit(RANK_PARTS))
    ranked = found.where("m < n").withColumn("k", F.row_number().over(Window.partitionBy("source", "size", part).orderBy("doc_id"))).where("k <= m")
    ranked = ranked.withColumn("k", F.row_number().over(Window.partitionBy("source", "size").orderBy("doc_id"))).where("k <= m")
    return found.where("m = n").select("source", "doc_id").unionByName(ranked.select("source", "doc_id"))


def with_source(df: DataFrame, table: DataFrame, small: bool, *cols: str) -> DataFrame:
    """df with columns of its source; a null source is a source like others."""
    t = table.select(F.col("source").alias("_s"), *cols)
    return df.join(F.broadcast(t) if small else t, F.col("source").eqNullSafe(F.col("_s"))).drop("_s")


def length(size, mean: float):
    """The shared feature of a document: the logarithm of its length less the corpus' mean over tokens."""
    return F.log(1.0 + size) - F.lit(mean)


def rate_of(size, mean: float, mu, cap: float):
    """The tilted rate of a document, from columns free, fixed and lam of its source."""
    return F.when(F.col("free"), F.least(F.lit(cap), F.exp(F.col("lam") + mu * length(size, mean)))).otherwise(F.col("fixed"))


def balance(sized: DataFrame, sources: DataFrame, cap: float = CAP, steps: int = STEPS):
    """Newton on the dual for sized (source, size) and sources (source, source_size, target).

    Returns the sources with free, fixed and lam, the mean length, mu, the largest relative
    residual of the constraints and the steps taken. Sources at the cap or without words or
    target are not free: all their documents have one rate. Where no tilt can balance the
    lengths too (too few documents of other lengths), the residual stays large; then sources
    alone are balanced, each document of a source at one rate (mu 0).
    """
    small = sources.count() <= MOST_BROADCAST
    words = F.sum("size").cast("double")
    total = sized.agg(words.alias("n"), F.sum(F.col("size") * F.log(1.0 + F.col("size"))).alias("l")).first()
    mean = total["l"] / total["n"] if total["n"] else 0.0
    share = F.col("target") / F.col("source_size")
    free = F.coalesce((F.col("target") > 0) & (F.col("target") < cap * F.col("source_size") * (1 - 1e-12)), F.lit(False))
    fixed = F.when(F.col("source_size") > 0, F.least(F.lit(cap), share)).otherwise(1.0)
    state = saved(sources.select("source", "source_size", "target", free.alias("free"), fixed.alias("fixed"), F.when(free, F.log(share)).otherwise(0.0).alias("lam")), "dual")
    mu, residual, step = 0.0, 0.0, 0
    for step in range(1, steps + 1):
        rows = with_source(sized.where("size > 0"), state, small, "target", "free", "fixed", "lam")
        rows = rows.withColumn("x", length(F.col("size"), mean)).withColumn("t", F.col("size") * rate_of(F.col("size"), mean, F.lit(mu), cap))
        inner = F.when(F.col("free") & (F.col("t") < cap * F.col("size")), F.col("t")).otherwise(0.0)
        sums = rows.groupBy("source").agg((F.sum("t") - F.first("target")).alias("g"), F.sum(F.col("t") * F.col("x")).alias("h"), F.sum(inner).alias("a"), F.sum(inner * F.col("x")).alias("b"), F.sum(inner * F.col("x") * F.col("x")).alias("c"))
        sums = saved(sums, "newton")
        some = F.col("a") > 0
        m = sums.agg(F.sum("h").alias("h"), F.sum("c").alias("c"), F.sum(F.when(some, F.col("b") * F.col("b") / F.col("a"))).alias("bb"), F.sum(F.when(some, F.col("b") * F.col("g") / F.col("a"))).alias("bg"), F.max(F.when(some, F.abs("g") / (F.abs("g") + F.col("a")))).alias("worst")).first()
        if m["c"] is None or not m["c"] or m["bb"] is None:
            break
        left = m["c"] - m["bb"]  # what of the shared curvature the sources do not explain
        movable = left > 1e-9 * m["c"]
        residual = max(m["worst"], abs(m["h"]) / total["n"])
        if residual <= RESIDUAL:
            break
        d = max(-1.0, min(1.0, -(m["h"] - m["bg"]) / left)) if movable else 0.0
        move = F.when(F.col("a") > 0, F.greatest(F.lit(-1.0), F.least(F.lit(1.0), -(F.col("g") + F.col("b") * d) / F.col("a")))).otherwise(0.0)
        state = saved(_moved(state, sums, move), "dual")
        mu += d
    if residual > BALANCED:
        state, mu = saved(state.withColumn("lam", F.when(F.col("free"), F.log(share)).otherwise(0.0)), "dual"), 0.0
    return state, mean, mu, residual, step


def _moved(state: DataFrame, sums: DataFrame, move) -> DataFrame:
    """Sources after a step; sources without words have no sums and stay."""
    t = sums.select(F.col("source").alias("_s"), move.alias("_m"))
    out = state.join(t, F.col("source").eqNullSafe(F.col("_s")), "left")
    return out.withColumn("lam", F.col("lam") + F.when(F.col("free"), F.coalesce("_m", F.lit(0.0))).otherwise(0.0)).drop("_s", "_m")


def mix(docs: DataFrame, weights=WEIGHTS, share: float = SHARE, cap: float = CAP) -> DataFrame:
    """docs with size, source_size, target, rate, balanced, copies and taken (copies * size).

    docs has doc_id, text and source. A null text has size 0; a null source is a source of
    its own, after all others; sources without words have target 0 and rate 1. No document has
    more copies than the cap. The random numbers of the rounding are the MD5 of the id, so
    reruns agree; rows that repeat an id and a size get the same copies, and rows of one id are filled
    up together. balanced: all constraints, that of the lengths too, hold within 1e-6 before the rounding. Input
    columns with the new names are replaced; other names cannot clash.
    """
    spark = docs.sparkSession
    key = F.col("doc_id").cast("string")
    u = F.conv(F.substring(F.md5(F.coalesce(key, F.lit("")).cast("binary")), 1, 15), 16, 10).cast("long")
    size = F.regexp_count(F.coalesce(F.col("text").cast("string"), F.lit("")), F.lit(WORD)).cast("long")
    made = ("size", "source_size", "target", "rate", "balanced", "copies", "taken")
    keep = [c for c in docs.columns if c not in made]
    narrow = docs.select("doc_id", "source", size.alias("size"), u.alias("u"))
    sized = saved(narrow, "sizes")
    sources = saved(source_targets(sized.groupBy("source").agg(F.sum("size").alias("source_size")), weights, share, cap), "sources")
    state, mean, mu, residual, _ = balance(sized.select("source", "size"), sources, cap)
    small = sources.count() <= MOST_BROADCAST

    def rated(df: DataFrame) -> DataFrame:
        """Adds rate, base (whole copies; a rate within 1e-9 of an integer is that integer), k (what the rounding goes by) and can."""
        out = with_source(df, state, small, "source_size", "target", "free", "fixed", "lam")
        out = out.withColumn("rate", rate_of(F.col("size"), mean, F.lit(mu), cap)).drop("free", "fixed", "lam")
        out = out.withColumn("base", F.floor(F.col("rate") + 1e-9))
        k = F.col("u").cast("double") + _TOP * (1.0 - F.greatest(F.lit(0.0), F.col("rate") - F.col("base")))
        return out.withColumn("k", k.cast("long")).withColumn("can", F.col("base") + 1 <= F.lit(cap))

    ranked = saved(rated(sized).select("doc_id", "source", "size", "k", "base", "can", "target"), "rated")
    rest = ranked.groupBy("source").agg((F.greatest(F.lit(0.0), F.first("target") - F.sum(F.col("base") * F.col("size"))) + 0.001).alias("rest"))
    ranked = ranked.where("can").select("doc_id", "source", "size", "k")
    # the cut in the order of k: two histogram levels of 4096 cells, then the few documents of one cell
    level1, level2 = F.shiftright("k", 49), F.shiftright("k", 37)
    state_of = saved(rest.select("source", "rest", F.lit(0).cast("long").alias("done"), F.lit(None).cast("long").alias("cell")), "cut")
    for level, above in ((level1, None), (level2, level1)):
        inside = with_source(ranked, state_of, small, "rest", "done", "cell")
        if above is not None:
            inside = inside.where(above == F.col("cell"))
        cells = inside.groupBy("source", level.alias("c")).agg(F.sum("size").alias("n"), F.first("rest").alias("rest"), F.first("done").alias("done"))
        upto = F.sum("n").over(Window.partitionBy("source").orderBy("c"))
        cells = cells.withColumn("upto", F.col("done") + upto)
        fits = F.col("upto") <= F.col("rest")
        found = cells.groupBy("source").agg(F.first("rest").alias("rest"), F.coalesce(F.max(F.when(fits, F.col("upto"))), F.first("done")).alias("done"), F.min(F.when(~fits, F.col("c"))).alias("cell"), F.max("c").alias("last"))
        state_of = saved(found.select("source", "rest", "done", F.coalesce("cell", F.col("last") + 1).alias("cell")), "cut")
    inside = with_source(ranked, state_of, small, "rest", "done", "cell").where(level2 == F.col("cell"))
    running = F.col("done") + F.sum("size").over(Window.partitionBy("source").orderBy("k", "doc_id"))
    last = inside.withColumn("upto", running).where("upto <= rest").groupBy("source").agg(F.max(F.struct("k", "doc_id")).alias("until"), F.max("upto").alias("upto"))
    t = last.select(F.col("source").alias("_s"), "until", "upto")
    cut = state_of.join(t, F.col("source").eqNullSafe(F.col("_s")), "left").select("source", "cell", "until", (F.col("rest") - F.coalesce("upto", "done")).alias("gap"))
    cut = saved(cut, "cut")
    prefix = (level2 < F.col("cell")) | ((level2 == F.col("cell")) & F.coalesce(F.struct("k", "doc_id") <= F.col("until"), F.lit(False)))
    # what is still open goes to the largest documents that fit, until none does; rows of one id go together
    open_docs = with_source(ranked.where("doc_id is not null"), cut, small, "cell", "until", "gap").where(~prefix)
    open_docs = open_docs.groupBy("source", "doc_id").agg(F.sum("size").alias("size"), F.first("gap").alias("gap"))
    open_docs = saved(open_docs.where("size > 0 and size <= gap").select("source", "doc_id", "size", "gap"), "open")
    ids = saved(fill(open_docs), "fill").select(F.col("source").alias("_s"), F.col("doc_id").alias("_d"), F.lit(True).alias("filled"))
    few = ids.count() <= MOST_BROADCAST
    rows = rated(docs.select(F.struct(*keep).alias("row"), "doc_id", "source", size.alias("size"), u.alias("u")))
    c = cut.select(F.col("source").alias("_s"), "cell", "until")
    rows = rows.join(F.broadcast(c) if small else c, F.col("source").eqNullSafe(F.col("_s")), "left").drop("_s")
    rows = rows.join(F.broadcast(ids) if few else ids, (F.col("doc_id") == F.col("_d")) & F.col("source").eqNullSafe(F.col("_s")), "left")
    extra = F.col("can") & (F.coalesce(prefix, F.lit(False)) | F.coalesce("filled", F.lit(False)))
    rows = rows.withColumn("copies", (F.col("base") + extra.cast("long")).cast("long"))
    return rows.select("row.*", "size", "source_size", "target", "rate", F.lit(residual <= BALANCED).alias("balanced"), "copies", (F.col("copies") * F.col("size")).alias("taken"))


def op5_mixing(spark, sf_dir: str) -> DataFrame:
    out = mix(documents(spark, sf_dir).select("doc_id", "text", "source"))
    return out.select("doc_id", "size", "source_size", F.round("target", 6).alias("target"), "taken", F.round("rate", 6).alias("rate"), "balanced")


def _sql() -> str:
    """DuckDB text: targets, Newton steps one CTE after the other, rounding and filling."""
    newton = "\nn0 AS (SELECT source, CASE WHEN free THEN ln(target / source_size) ELSE 0 END AS lam, 0.0::DOUBLE AS mu FROM t)"
    for k in range(SQL_STEPS):
        newton += f""",
a{k} AS MATERIALIZED (SELECT source, any_value(lam) AS lam, any_value(mu) AS mu, sum(v) - any_value(target) AS g, sum(v * x) AS h, sum(w) AS a, sum(w * x) AS b, sum(w * x * x) AS c
  FROM (SELECT *, CASE WHEN free AND v < {CAP} * size THEN v ELSE 0 END AS w FROM (SELECT d.*, t.free, t.target, n.lam, n.mu, size * CASE WHEN free THEN least({CAP}::DOUBLE, exp(lam + mu * x)) ELSE fixed END AS v
    FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source JOIN n{k} n ON d.source IS NOT DISTINCT FROM n.source WHERE size > 0)) GROUP BY source),
m{k} AS MATERIALIZED (SELECT CASE WHEN sum(c) - sum(b * b / a) FILTER (a > 0) > 1e-9 * sum(c) THEN greatest(-1, least(1, -(sum(h) - sum(b * g / a) FILTER (a > 0)) / (sum(c) - sum(b * b / a) FILTER (a > 0)))) ELSE 0 END AS step,
  greatest(max(abs(g) / (abs(g) + a)) FILTER (a > 0), abs(sum(h)) / (SELECT sum(size) FROM d)) AS residual FROM a{k}),
n{k + 1} AS MATERIALIZED (SELECT source, lam + CASE WHEN a > 0 THEN greatest(-1, least(1, -(g + b * step) / a)) ELSE 0 END AS lam, mu + step AS mu FROM a{k} CROSS JOIN m{k})"""
    fills = ""
    for k in range(FILLS):
        fills += f""",
f{k + 1} AS (SELECT source, max({{'size': size, 'd': -doc_id}}) AS b FROM g{k} WHERE can AND NOT extra AND size > 0 AND size <= gap GROUP BY source),
g{k + 1} AS (SELECT g{k}.* EXCLUDE (extra, gap), extra OR coalesce(doc_id = -b.d, false) AS extra, gap - coalesce(b.size, 0) AS gap
  FROM g{k} LEFT JOIN f{k + 1} ON g{k}.source IS NOT DISTINCT FROM f{k + 1}.source)"""
    return f"""
WITH z AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))::BIGINT AS size,
  ('0x' || substr(md5(doc_id::VARCHAR), 1, 15))::BIGINT AS u FROM documents),
d AS MATERIALIZED (SELECT *, ln(1.0::DOUBLE + size) - (SELECT sum(size * ln(1.0::DOUBLE + size)) / sum(size) FROM z) AS x FROM z),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
w AS (SELECT *, [5.0, 2.0, 1.0][(row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1]::DOUBLE AS w, 2.0::DOUBLE * source_size AS most FROM s),
l AS (SELECT *, ((sum(source_size) OVER ())::DOUBLE * 1.5::DOUBLE - coalesce(sum(most) OVER (ORDER BY most / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
  / sum(w) OVER (ORDER BY most / w, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM w),
q AS (SELECT source, source_size, least(most, w * (SELECT max(level) FROM l WHERE most >= w * level)) AS target FROM l),
t AS MATERIALIZED (SELECT *, target > 0 AND target < {CAP} * source_size * (1 - 1e-12) AS free, CASE WHEN source_size > 0 THEN least({CAP}::DOUBLE, target / source_size) ELSE 1 END AS fixed FROM q),{newton},
r AS (SELECT d.*, source_size, target, CASE WHEN free THEN CASE WHEN (SELECT residual <= {BALANCED} FROM m{SQL_STEPS - 1}) THEN least({CAP}::DOUBLE, exp(lam + mu * x)) ELSE target / source_size END ELSE fixed END AS rate
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source LEFT JOIN n{SQL_STEPS} n ON d.source IS NOT DISTINCT FROM n.source),
k AS (SELECT *, floor(rate + 1e-9)::BIGINT AS base FROM r),
o AS MATERIALIZED (SELECT *, base + 1 <= {CAP} AS can, u::DOUBLE + {_TOP!r}::DOUBLE * (1.0::DOUBLE - greatest(0, rate - base)) AS k, greatest(0, target - sum(base * size) OVER (PARTITION BY source)) + 0.001 AS rest FROM k),
c AS (SELECT *, sum(CASE WHEN can THEN size ELSE 0 END) OVER (PARTITION BY source ORDER BY k, doc_id) AS cum FROM o),
g0 AS (SELECT *, can AND cum <= rest AS extra, rest - coalesce(max(cum) FILTER (cum <= rest) OVER (PARTITION BY source), 0) AS gap FROM c){fills}
SELECT doc_id, size, source_size, round(target, 6) AS target, ((base + extra::INT) * size)::BIGINT AS taken, round(rate, 6) AS rate, (SELECT residual <= {BALANCED} FROM m{SQL_STEPS - 1}) AS balanced FROM g{FILLS}
"""


SQL = _sql()
