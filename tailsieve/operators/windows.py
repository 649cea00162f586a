"""Half-overlapping count windows inside intervals, and panes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tailsieve.sources.workloads import Layout


def intervals(spark: SparkSession, layout: Layout) -> DataFrame:
    rows, first = [], 0
    for b, (lo, n) in enumerate(layout.intervals):
        count = (n - layout.size) // layout.hop + 1
        rows.append((b, lo, lo + n, first, count))
        first += count
    return spark.createDataFrame(rows, "interval_id int, tick_lo long, tick_hi long, first_window long, n_windows long")


def count_windows(panel: DataFrame, layout: Layout) -> DataFrame:
    """(window_id, interval_id, tick, source_id, x): each tick in the (at most two) windows that hold it.

    Intervals are few and broadcast; the windows of a tick follow by arithmetic, so nothing is shuffled.
    """
    size, hop = layout.size, layout.hop
    q = F.col("tick") - F.col("tick_lo")
    low = F.greatest(F.lit(0).cast("long"), F.ceil((q - size + 1) / hop))
    high = F.least(F.col("n_windows") - 1, F.floor(q / hop))
    inside = panel.join(F.broadcast(intervals(panel.sparkSession, layout)), (F.col("tick") >= F.col("tick_lo")) & (F.col("tick") < F.col("tick_hi")))
    inside = inside.withColumn("low", low).withColumn("high", high).where("low <= high")
    inside = inside.withColumn("j", F.explode(F.sequence("low", "high")))
    return inside.select((F.col("first_window") + F.col("j")).alias("window_id"), "interval_id", "tick", "source_id", "x")


def panes(panel: DataFrame, layout: Layout) -> DataFrame:
    """(interval_id, pane, tick, source_id, x): each tick once, in the half window that holds it (even sizes only)."""
    if layout.size % 2:
        raise ValueError("panes need an even window size")
    inside = panel.join(F.broadcast(intervals(panel.sparkSession, layout)), (F.col("tick") >= F.col("tick_lo")) & (F.col("tick") < F.col("tick_hi")))
    pane = F.floor((F.col("tick") - F.col("tick_lo")) / layout.hop)
    return inside.withColumn("pane", pane).where("pane <= n_windows").select("interval_id", "first_window", "n_windows", "pane", "tick", "source_id", "x")


def fill_gaps(windowed: DataFrame, p: int, how: str = "zero") -> DataFrame:
    """Complete windows: every tick from a window's first to its last, every source from 0 to p - 1.

    how: "zero"; "carry" the last value of the source in the window (before its first value,
    the first); "interpolate" on the line between the neighbouring values (beyond the ends,
    the nearest); "drop_tick" leaves out ticks with a missing cell. A source without any
    value in a window is 0 there. Windows are independent; one window is one group of rows.
    """
    if how not in ("zero", "carry", "interpolate", "drop_tick"):
        raise ValueError(f"unknown policy {how}")
    cells = windowed.select("window_id", "tick", "source_id", "x")
    if how == "drop_tick":
        full = cells.groupBy("window_id", "tick").agg(F.count("x").alias("n")).where(F.col("n") == p).select("window_id", "tick")
        return cells.join(full, ["window_id", "tick"], "left_semi")
    span = cells.groupBy("window_id").agg(F.min("tick").alias("lo"), F.max("tick").alias("hi"))
    grid = span.select("window_id", F.explode(F.sequence("lo", "hi")).alias("tick"))
    grid = grid.withColumn("source_id", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(p - 1).cast("long"))))
    full = grid.join(cells, ["window_id", "tick", "source_id"], "left")
    if how != "zero":
        own = Window.partitionBy("window_id", "source_id").orderBy("tick")
        back, ahead = own.rowsBetween(Window.unboundedPreceding, 0), own.rowsBetween(0, Window.unboundedFollowing)
        at = F.when(F.col("x").isNotNull(), F.struct("tick", "x"))
        full = full.withColumn("b", F.last(at, True).over(back)).withColumn("f", F.first(at, True).over(ahead))
        value = F.coalesce("b.x", "f.x")
        if how == "interpolate":
            part = (F.col("tick") - F.col("b.tick")) / (F.col("f.tick") - F.col("b.tick"))
            value = F.when(F.col("f.tick") > F.col("b.tick"), F.col("b.x") + (F.col("f.x") - F.col("b.x")) * part).otherwise(F.coalesce("b.x", "f.x"))
        full = full.withColumn("x", value)
    return full.select("window_id", "tick", "source_id", F.coalesce("x", F.lit(0.0)).alias("x"))


def window_rows(windowed: DataFrame, p: int | None = None, size: int | None = None) -> DataFrame:
    """One row per window: (window_id, p, xs), xs the panel tick by tick; a window holds size * p numbers.

    p defaults to the largest source_id of all windows plus 1, size to a window's own number of
    ticks. A window with a cell that is absent, repeated or out of range stops the query with
    its number: it would shift all values behind it. fill_gaps() completes windows first.
    """
    cells = F.array_sort(F.collect_list(F.struct("tick", "source_id", "x")))
    rows = windowed.groupBy("window_id").agg(cells.alias("cells"), F.count_distinct("tick").alias("ticks"), F.count_distinct("tick", "source_id").alias("places"), F.min("source_id").alias("low"), F.max("source_id").alias("high"))
    if p is None:
        rows = rows.join(F.broadcast(windowed.agg((F.max("source_id") + 1).cast("int").alias("p"))))  # one row
    else:
        rows = rows.withColumn("p", F.lit(p))
    whole = (F.size("cells") == F.col("ticks") * F.col("p")) & (F.col("places") == F.size("cells")) & (F.col("low") == 0) & (F.col("high") == F.col("p") - 1)
    if size is not None:
        whole &= F.col("ticks") == size
    xs = F.transform("cells", lambda c: c["x"])
    bad = F.raise_error(F.concat(F.lit("window "), F.col("window_id").cast("string"), F.lit(" is not a complete panel"))).cast("array<double>")
    return rows.select("window_id", F.col("p").cast("int").alias("p"), F.when(whole, xs).otherwise(bad).alias("xs"))
