"""Cost of a plan: run time, rows, and what its physical plan is made of."""

from __future__ import annotations

import re
import time
from collections import Counter

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

_NODES = re.compile(r"^[\s:+|*()\d-]*([A-Z][A-Za-z]+)", re.M)


def plan_nodes(df: DataFrame) -> Counter:
    """Physical operators by name, before adaptive changes."""
    return Counter(_NODES.findall(df._jdf.queryExecution().executedPlan().toString()))


def profile(df: DataFrame) -> dict:
    """Runs ``df`` once into nothing: seconds, rows, rows a second, and the counts of exchanges, joins and Python nodes."""
    seen = Observation()
    watched = df.observe(seen, F.count(F.lit(1)).alias("rows"))
    nodes = plan_nodes(df)
    began = time.perf_counter()
    watched.write.format("noop").mode("overwrite").save()
    took = time.perf_counter() - began
    rows = seen.get["rows"]
    some = lambda p: sum(n for k, n in nodes.items() if re.search(p, k))
    return {"seconds": took, "rows": rows, "rows_per_second": rows / took if took else 0.0, "exchanges": some("^Exchange|ShuffleExchange"), "broadcasts": some("BroadcastExchange"), "joins": some("Join"), "python": some("Arrow|Python|Pandas")}


def skew(df: DataFrame, key: str) -> DataFrame:
    """Rows, keys, and how far the largest key is above the mean: what salting or splitting has to deal with."""
    c = df.groupBy(key).agg(F.count(F.lit(1)).alias("n"))
    return c.agg(F.sum("n").alias("rows"), F.count(F.lit(1)).alias("keys"), F.max("n").alias("largest"), (F.max("n") / F.avg("n")).alias("skew"), (F.max("n") / F.sum("n")).alias("largest_share"))
