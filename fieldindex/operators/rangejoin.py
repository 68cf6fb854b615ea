"""Interval overlap as an equi-join on value bins."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def equi_depth_edges(df: DataFrame, value: str, bins: int) -> list[float]:
    """Inner edges of value bins of about equal counts."""
    return sorted(set(df.approxQuantile(value, [i / bins for i in range(1, bins)], 0.001)))


def bin_of(value: Column, edges: list[float]) -> Column:
    """Number of edges at or below the value."""
    if not edges:
        return F.lit(0)
    return F.aggregate(F.array(*[F.lit(float(e)) for e in edges]), F.lit(0), lambda n, e: n + (e <= value).cast("int"))


def overlap(left: DataFrame, right: DataFrame, edges: list[float], left_ends: tuple[str, str] = ("w_min", "w_max"), right_ends: tuple[str, str] = ("lo", "hi")) -> DataFrame:
    """Pairs whose closed intervals meet. Each side is repeated in every bin it covers; a pair is kept
    in the first bin both cover, so it comes once."""
    (a, b), (c, d) = left_ends, right_ends
    spread = lambda df, lo, hi, first: df.withColumn(first, bin_of(F.col(lo), edges)).withColumn("_bin", F.explode(F.sequence(F.col(first), bin_of(F.col(hi), edges))))
    met = spread(left, a, b, "_first_l").join(spread(right.where(F.col(c) <= F.col(d)), c, d, "_first_r"), "_bin")
    return met.where((F.col("_bin") == F.greatest("_first_l", "_first_r")) & (F.col(a) <= F.col(d)) & (F.col(b) >= F.col(c))).drop("_bin", "_first_l", "_first_r")
