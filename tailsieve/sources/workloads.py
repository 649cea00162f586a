"""The experiment workloads on the given tables: buckets, grids, planted deviations, intervals, truth."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tailsieve.sources.tables import day, table

#: Width of a cell: days of orders and lineitem, seconds of events; a property of the workload, never of the input's size.
CELLS = {"w1": 7, "w5": 7, "w6": 3600, "w7": 1}
#: The finer cells of the printed experiments, for input that fills them.
FINE = {"w5": 1, "w6": 240}


@dataclass(frozen=True)
class Layout:
    name: str
    p: int
    size: int  # ticks of a window
    intervals: tuple[tuple[int, int], ...]  # first tick, ticks

    @property
    def hop(self) -> int:
        return self.size // 2

    def windows(self) -> list[tuple[int, int, int, int]]:
        """(window_id, interval_id, tick_lo, tick_hi), the upper end excluded."""
        out = []
        for b, (lo, n) in enumerate(self.intervals):
            for j in range((n - self.size) // self.hop + 1):
                out.append((len(out), b, lo + j * self.hop, lo + j * self.hop + self.size))
        return out

    def planted(self, interval: int) -> list[int]:
        if self.name == "w1":
            return [1, 2, 6]
        if self.name == "w7":
            return list(range(0, self.p, 2))
        return [(3 * interval + 2 * i) % self.p for i in range(3 if interval % 2 else 2)]


def _chain(size: int, lengths: tuple[int, ...], first: int = 20) -> tuple[tuple[int, int], ...]:
    out, lo = [], first
    for n in lengths:
        out.append((lo, n))
        lo += n + size
    return tuple(out)


LAYOUTS = {
    "w1": Layout("w1", 8, 64, ((0, 64),)),
    "w5": Layout("w5", 8, 20, _chain(20, (40, 40, 40, 40))),
    "w6": Layout("w6", 7, 20, _chain(20, (110, 100, 100, 100))),
    "w7": Layout("w7", 20, 50, _chain(50, (750,))),
}


def readings(spark: SparkSession, sf_dir: str, name: str, width: int | None = None) -> DataFrame:
    """(source_id, cell, value): the raw readings of a workload, cell a running number of time buckets of some width from the first."""
    step = width or CELLS[name]
    if name in ("w1", "w5"):
        orders = table(spark, sf_dir, "orders").select("o_custkey", "o_totalprice", day("o_orderdate").alias("d"))
        customer = table(spark, sf_dir, "customer").where("c_nationkey < 8").select("c_custkey", "c_nationkey")
        first = orders.agg(F.min("d")).first()[0]
        return orders.join(customer, F.col("o_custkey") == F.col("c_custkey")).select(F.col("c_nationkey").cast("long").alias("source_id"), F.floor((F.col("d") - (first or 0)) / step).alias("cell"), F.col("o_totalprice").alias("value"))
    if name == "w6":
        events = table(spark, sf_dir, "events").select("ts", "user_id", "value", "props")
        seconds = F.unix_timestamp(F.col("ts").cast("timestamp"))
        first = events.agg(F.min(seconds)).first()[0]
        k = F.get_json_object("props", "$.k").cast("double")
        size = F.sqrt(F.col("value") * F.col("value") + k * k + F.pow(F.hour("ts"), F.lit(2)))
        start = (first or 0) // step
        return events.select((F.col("user_id") % 7).alias("source_id"), (F.floor(seconds / step) - start).alias("cell"), size.alias("value"))
    line = table(spark, sf_dir, "lineitem").select("l_partkey", "l_quantity", day("l_shipdate").alias("d"))
    first = line.agg(F.min("d")).first()[0] or 0
    part = table(spark, sf_dir, "part").select("p_partkey", "p_brand")
    # brands are numbered by name; there are a few dozen
    brands = [r[0] for r in part.select("p_brand").distinct().orderBy("p_brand").limit(20).collect()]
    number = F.create_map(*[F.lit(x) for i, b in enumerate(brands) for x in (b, i)]) if brands else F.lit(None).cast("map<string,int>")
    part = part.where(F.col("p_brand").isin(brands)).select("p_partkey", number[F.col("p_brand")].cast("long").alias("source_id"))
    line = line.where(F.col("d") < first + 1500 * step).join(part, F.col("l_partkey") == F.col("p_partkey"))
    return line.select("source_id", F.floor((F.col("d") - first) / step).alias("cell"), F.col("l_quantity").alias("value"))


def supplier_readings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(source_id, cell, value): extended prices per nation of the supplier and week of shipping."""
    line = table(spark, sf_dir, "lineitem").select("l_suppkey", "l_extendedprice", day("l_shipdate").alias("d"))
    first = line.agg(F.min("d")).first()[0] or 0
    supplier = table(spark, sf_dir, "supplier").select("s_suppkey", F.col("s_nationkey").cast("long").alias("source_id"))
    joined = line.join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
    return joined.select("source_id", F.floor((F.col("d") - first) / 7).alias("cell"), F.col("l_extendedprice").alias("value"))


def grid(reading: DataFrame, p: int) -> DataFrame:
    """(tick, source_id, value): sums per cell, empty cells 0, every tick up to the last."""
    sums = reading.groupBy(F.col("cell").alias("tick"), "source_id").agg(F.sum("value").alias("value"))
    ticks = sums.agg(F.max("tick").alias("last")).select(F.explode(F.sequence(F.lit(0).cast("long"), F.coalesce("last", F.lit(0).cast("long")))).alias("tick"))
    cells = ticks.select("tick", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(p - 1).cast("long"))).alias("source_id"))
    return cells.join(sums, ["tick", "source_id"], "left").select("tick", "source_id", F.coalesce("value", F.lit(0.0)).alias("value"))


def standardised(cells: DataFrame) -> DataFrame:
    """(tick, source_id, z): per source less its mean over its deviation; 0 for a constant source. One small join of p rows."""
    stat = cells.groupBy("source_id").agg(F.avg("value").alias("m"), F.stddev_pop("value").alias("sd"))
    z = F.when(F.col("sd") > 0, (F.col("value") - F.col("m")) / F.col("sd")).otherwise(0.0)
    return cells.join(F.broadcast(stat), "source_id").select("tick", "source_id", z.alias("z"))


def level(layout: Layout, kind: str):
    """Half the standardised value, the common trend, and the deviation on planted cells; of columns tick, source_id and z."""
    t, s = F.col("tick"), F.col("source_id")
    trend = 2 * F.sin(2 * F.lit(3.141592653589793) * t / 15)
    extra = F.lit(0.0)
    for b, (lo, n) in enumerate(layout.intervals):
        if layout.name == "w1":
            lo, n, size = 24, 18, 18
        else:
            size = layout.size
        q = t - lo
        a = {
            "ramp": 4.0 * (q % size) / (size - 1),
            "shift": 4.0 * (F.floor(q / (size // 4)) % 2),
            "burst": 2.5 * F.col("z"),
            "flip": -2 * trend,
            "none": F.lit(0.0),
        }[kind]
        extra = F.when((q >= 0) & (q < n) & s.isin(layout.planted(b)), a).otherwise(extra)
    return 0.5 * F.col("z") + trend + extra


def planted(z: DataFrame, layout: Layout, kind: str) -> DataFrame:
    """(tick, source_id, x): the level of each cell."""
    return z.select("tick", "source_id", level(layout, kind).alias("x"))


def panel(spark: SparkSession, sf_dir: str, name: str, kind: str = "burst", width: int | None = None) -> DataFrame:
    layout = LAYOUTS[name]
    cells = grid(readings(spark, sf_dir, name, width), layout.p)
    return planted(standardised(cells), layout, kind)


def truth(spark: SparkSession, name: str) -> DataFrame:
    """(window_id, source_id, is_abnormal) from the planting rule alone."""
    layout = LAYOUTS[name]
    rows = [(w, s, int(s in layout.planted(b))) for w, b, _, _ in layout.windows() for s in range(layout.p)]
    return spark.createDataFrame(rows, "window_id long, source_id long, is_abnormal int")


def moved(spark: SparkSession, sf_dir: str, name: str, kind: str = "burst") -> DataFrame:
    """(tick, source_id, x): how far the deviations move each cell of the panel."""
    layout = LAYOUTS[name]
    z = standardised(grid(readings(spark, sf_dir, name), layout.p))
    return z.select("tick", "source_id", F.abs(level(layout, kind) - level(layout, "none")).alias("x"))
