"""Generated value queries and query points."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SWEEP = (0, 10, 20, 40, 60, 80, 100)


def value_queries(spark: SparkSession, w_min: int, w_max: int, interval_pm: int, n: int = 200, seed: int = 0) -> DataFrame:
    """N intervals of interval_pm thousandths of the value range at places from an integer generator
    that any engine can follow: qid, qinterval_pm, lo, hi."""
    span = w_max - w_min
    length = span * interval_pm // 1000
    u = (F.col("id") * 1103515245 + 12345 + 7919 * interval_pm + seed) % (1 << 31)
    lo = F.lit(w_min) + F.shiftright(F.lit(span - length) * u, 31)
    return spark.range(n).select(F.col("id").cast("int").alias("qid"), F.lit(interval_pm).alias("qinterval_pm"), lo.alias("lo"), (lo + length).alias("hi"))


def sweep(spark: SparkSession, w_min: int, w_max: int, n: int = 200, steps: tuple[int, ...] = SWEEP) -> DataFrame:
    """All steps of the interval length; qid counts on over them."""
    out = None
    for i, pm in enumerate(steps):
        own = value_queries(spark, w_min, w_max, pm, n).withColumn("qid", (F.col("qid") + i * n).cast("int"))
        out = own if out is None else out.unionByName(own)
    return out


def literal(lo, hi) -> tuple[Column, Column]:
    return F.lit(lo).cast("long"), F.lit(hi).cast("long")
