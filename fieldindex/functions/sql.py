"""What plain SQL can call."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from .interp import clip


@udtf(returnType="tri int, corner int, x double, y double")
class ValueRegions:
    """value_regions(x array, y array, w array, lo, hi): the corners of the parts of a cell with values in
    the band, triangle by triangle."""

    def eval(self, x, y, w, lo, hi):
        if x is None or y is None or w is None or any(v is None for v in [*x, *y, *w]):
            return
        v = [(float(a), float(b), float(c)) for a, b, c in zip(x, y, w, strict=True)]
        for i in range(1, len(v) - 1):
            for n, (a, b) in enumerate(clip([v[0], v[i], v[i + 1]], lo, hi)):
                yield i - 1, n, a, b


def register(spark: SparkSession) -> None:
    spark.udtf.register("value_regions", ValueRegions)
