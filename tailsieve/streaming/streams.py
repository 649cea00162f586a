"""Structured Streaming counterparts on the events table: windows, dedup, joins, state."""

from __future__ import annotations

import time
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tailsieve.operators.windows import window_rows
from tailsieve.sources.tables import SCHEMAS, event_time, scratch, table


def source(spark: SparkSession, sf_dir: str, name: str = "events") -> DataFrame:
    # a pattern, as streams take no path of a single file
    return event_time(spark.readStream.schema(SCHEMAS[name]).parquet(f"{sf_dir}/{name}.parque[t]"))


def run(stream: DataFrame, mode: str = "append", with_query: bool = False):
    """All available input through the query; its result as a table in the shared folder.

    Each micro-batch replaces (complete) or adds (append) a folder of its own number, so a
    batch that is repeated after a failure leaves no second copy.
    """
    spark = stream.sparkSession
    path = scratch(spark, "stream")

    def write(batch: DataFrame, n: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/{'all' if mode == 'complete' else f'batch={n}'}")

    q = stream.writeStream.outputMode(mode).option("checkpointLocation", scratch(spark, "progress")).trigger(availableNow=True).foreachBatch(write).queryName(f"q{uuid.uuid4().hex}").start()
    q.awaitTermination()
    out = spark.read.schema(stream.schema).parquet(f"{path}/{'all' if mode == 'complete' else 'batch=*'}")
    return (out, q) if with_query else out


def tumbling(stream: DataFrame, size: str = "1 hour", late: str = "2 hours") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.window("ts", size), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total"))


def sliding(stream: DataFrame, size: str = "20 hours", hop: str = "10 hours") -> DataFrame:
    return stream.withWatermark("ts", size).groupBy(F.window("ts", size, hop)).agg(F.count("*").alias("n"), F.sum("value").alias("total"))


def sessions(stream: DataFrame, gap: str = "6 hours") -> DataFrame:
    return stream.withWatermark("ts", gap).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))


def deduplicated(stream: DataFrame) -> DataFrame:
    return stream.withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"])


def click_purchases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Purchases within an hour of a click of the same user, both sides streams."""
    a = source(spark, sf_dir).where("event_type = 'click'").withWatermark("ts", "1 hour").select(F.col("event_id").alias("click"), "user_id", F.col("ts").alias("at"))
    b = source(spark, sf_dir).where("event_type = 'purchase'").withWatermark("ts", "1 hour").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("u"), F.col("ts").alias("bt"))
    return a.join(b, F.expr("user_id = u AND bt >= at AND bt <= at + interval 1 hour")).select("click", "purchase")


def live_windows(stream: DataFrame, p: int, step: str, size: int, key: str | None = None) -> DataFrame:
    """(stream, first_tick, xs): half-overlapping windows of running panels, closed as soon as their last tick is over.

    Every value of the column key is a stream of its own with p sources and its own state, so
    streams spread over the cluster (without key there is one). Rows are summed per cell
    before they reach the state, which holds the open ticks of a stream, at most size + hop of
    them besides late ones within the watermark. Empty cells are 0, as in the batch panel.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    hop = size // 2

    def advance(group, frames, state: GroupState):
        import json

        held, done = json.loads(state.get[0]) if state.exists else ({}, None)
        held = {int(t): v for t, v in held.items()}
        for f in frames:
            sums = f.groupby(["tick", "source_id"], sort=False)["value"].sum()
            for (t, s), v in sums.items():
                held.setdefault(int(t), [0.0] * p)[int(s)] += float(v)
        out = []
        if held:
            first, last = (min(held) if done is None else done), max(held)
            while first + size <= last:  # the last tick may still grow
                out.append((group[0], first, [x for t in range(first, first + size) for x in held.get(t, [0.0] * p)]))
                first += hop
            held = {t: v for t, v in held.items() if t >= first}
            state.update((json.dumps([held, first]),))
        yield pd.DataFrame(out, columns=["stream", "first_tick", "xs"])

    name = F.col(key).cast("string") if key else F.lit("")
    ticks = stream.withWatermark("ts", "1 hour").select(name.alias("stream"), F.floor(F.unix_timestamp("ts") / F.lit(int(step))).alias("tick"), (F.col("user_id") % p).alias("source_id"), "value")
    return ticks.groupBy("stream").applyInPandasWithState(advance, "stream string, first_tick long, xs array<double>", "held string", "append", GroupStateTimeout.NoTimeout)


def batch_windows(events: DataFrame, wanted: DataFrame, p: int, step: int, size: int) -> DataFrame:
    """(window_id, p, xs) of wanted (stream, first_tick, window_id), cut from a whole table of events by event_type."""
    cells = events.groupBy(F.col("event_type").alias("stream"), F.floor(F.unix_timestamp("ts") / step).alias("tick"), (F.col("user_id") % p).alias("source_id")).agg(F.sum("value").alias("value"))
    grid = wanted.withColumn("tick", F.explode(F.sequence("first_tick", F.col("first_tick") + size - 1)))
    grid = grid.withColumn("source_id", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(p - 1).cast("long"))))
    full = grid.join(cells, ["stream", "tick", "source_id"], "left").select("window_id", "tick", "source_id", F.coalesce("value", F.lit(0.0)).alias("x"))
    return window_rows(full, p, size)


def late_halves(spark: SparkSession, sf_dir: str, cut: str) -> tuple[DataFrame, int]:
    """Hourly counts of a stream that holds the events from cut on in two micro-batches, all before only in a third; and the dropped rows.

    Append mode: windows come out once the watermark (two hours) has passed them; rows of
    windows that the batch before has passed already are dropped and counted by the state operator.
    """
    events = event_time(table(spark, sf_dir, "events")).select("event_id", "ts")
    path, at = scratch(spark, "late"), F.lit(cut).cast("timestamp")
    for part in ((F.col("ts") >= at) & (F.col("event_id") % 2 == 0), (F.col("ts") >= at) & (F.col("event_id") % 2 == 1), F.col("ts") < at):
        events.where(part).coalesce(1).write.mode("append").parquet(path)  # files are read by age
        time.sleep(1.1)
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(path)
    hours = stream.withWatermark("ts", "2 hours").groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n"))
    out, q = run(hours.select(F.unix_timestamp("w.start").alias("at"), "n"), with_query=True)
    dropped = sum(op["numRowsDroppedByWatermark"] for x in q.recentProgress for op in x["stateOperators"])
    return out, dropped


def batch_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return event_time(table(spark, sf_dir, "events"))
