"""Measures of runs: speedups, ratios, moved elements, exchanges in a plan, cached bytes."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def geometric_mean(df: DataFrame, column: str, *keys: str) -> DataFrame:
    return df.groupBy(*keys).agg(F.exp(F.avg(F.log(column))).alias(f"{column}_geomean"))


def exchanges(df: DataFrame) -> int:
    """Exchanges in the plan before it runs; broadcasts and what kept frames took to make do not count."""
    found, kept = 0, None
    for line in df._jdf.queryExecution().executedPlan().toString().splitlines():
        depth = len(line) - len(line.lstrip(" +-:*()0123456789"))
        if kept is not None and depth > kept:
            continue
        kept = depth if re.match(r"[ +\-:]*InMemoryRelation", line) else None
        found += bool(re.match(r"[ +\-:*()0-9]*Exchange ", line))
    return found


def largest_difference(a: DataFrame, b: DataFrame) -> float:
    """Of two long forms (vid, fid, val); places that one lacks count as zero."""
    other = b.select(F.col("vid").alias("v"), F.col("fid").alias("f"), F.col("val").alias("x"))
    gap = F.abs(F.coalesce("val", F.lit(0.0)) - F.coalesce("x", F.lit(0.0)))
    return float(a.join(other, (F.col("vid") == F.col("v")) & (F.col("fid") == F.col("f")), "full").agg(F.max(gap)).first()[0] or 0.0)


def order_classes(times: DataFrame) -> DataFrame:
    """(is_pareto, best, worst) of (ord, is_pareto, seconds)."""
    return times.groupBy("is_pareto").agg(F.min("seconds").alias("best"), F.max("seconds").alias("worst"))


def cached_bytes(spark) -> int:
    """Bytes of all kept frames, memory and disk."""
    return sum(i.memSize() + i.diskSize() for i in spark.sparkContext._jsc.sc().getRDDStorageInfo())
