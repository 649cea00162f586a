"""Counters of a run: rows and bytes seen on the way, operators of a plan, seconds."""

from __future__ import annotations

import re
import time
from collections import Counter

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F


def observed(df: DataFrame, name: str, *more) -> tuple[DataFrame, Observation]:
    """df, and what the next action on it counts: rows and further aggregates, without a second pass."""
    seen = Observation(name)
    return df.observe(seen, F.count(F.lit(1)).alias("rows"), *more), seen


def plan_counters(df: DataFrame) -> Counter:
    """How often each physical operator occurs in the plan (before runtime changes); absent ones count 0."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return Counter(re.findall(r"[+-] (?:\*\(\d+\) )?([A-Z]\w+)", plan))


def timed(df: DataFrame) -> tuple[int, float]:
    """Rows and seconds of running df to the end without keeping its result."""
    seen = Observation()
    began = time.time()
    df.observe(seen, F.count(F.lit(1)).alias("rows")).write.format("noop").mode("overwrite").save()
    return seen.get["rows"], time.time() - began
