"""Dense positions in a total order, without a task that sees all rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import curves
from ..sources.tables import written

#: Bits of monotonically_increasing_id that number the rows of a partition; the others number partitions.
_OWN = 33


def positions(df: DataFrame, by: list[str], name: str = "rank") -> DataFrame:
    """Df with the place 0..N-1 of each row in the order of the columns `by` (which must tell rows
    apart). One range shuffle: rows are range partitioned, sorted and written with their number inside
    their part, so that a place never depends on a second sampling of the ranges. The parts' sizes (a row
    for each part, so bounded by the number of shuffle partitions) pass through the driver and come back
    as offsets. Places depend on the data alone."""
    laid = written(df.repartitionByRange(*by).sortWithinPartitions(*by).withColumn("_m", F.monotonically_increasing_id()), "ranges")
    part, own = F.shiftright("_m", _OWN), F.col("_m").bitwiseAND((1 << _OWN) - 1)
    tops = sorted((r.p, r.top) for r in laid.groupBy(part.alias("p")).agg(F.max(own).alias("top")).collect())
    ahead, offsets = 0, []
    for p, top in tops:
        offsets.append((p, ahead))
        ahead += top + 1
    known = df.sparkSession.createDataFrame(offsets, "_p long, _ahead long")
    return laid.join(F.broadcast(known), part == F.col("_p")).withColumn(name, F.col("_ahead") + own).drop("_m", "_p", "_ahead")


def along_curve(cells: DataFrame, bits: int, curve: str = "hilbert", x: Column | None = None, y: Column | None = None, tiled: bool = False) -> DataFrame:
    """Cells with hkey (key of their centre) and rank (dense place, ties by cell_id). Lattices that don't
    begin at 0 are shifted by their bounds; one wider than 2**bits is an error, as keys would clash. tiled:
    it is laid out in tiles of 2**bits positions a side instead, places of all tiles with one key side by side."""
    x, y = F.col("ix") if x is None else x, F.col("iy") if y is None else y
    x0, x1, y0, y1 = cells.agg(F.min(x), F.max(x), F.min(y), F.max(y)).first()
    if x0 is not None:
        x, y = (x - x0 if x0 < 0 else x), (y - y0 if y0 < 0 else y)
        widest = max(x1 - min(x0, 0), y1 - min(y0, 0))
        if widest >> bits and not tiled:
            raise ValueError(f"a lattice of {widest + 1} positions a side needs more than {bits} bits")
    if tiled:
        x, y = x.bitwiseAND((1 << bits) - 1), y.bitwiseAND((1 << bits) - 1)
    return positions(cells.withColumn("hkey", curves.planar(curve, x, y, bits)), ["hkey", "cell_id"])


def with_previous(rows: DataFrame, columns: list[str], bits: int, pos: str = "rank") -> DataFrame:
    """rows (with dense places `pos`) and, as _before_<column>, what the row one place earlier has: null at
    the first. Windows run within blocks of 2**bits places, each of which borrows the last row of the one
    before it."""
    from pyspark.sql import Window as W

    b = F.shiftright(pos, bits)
    own = rows.withColumn("_b", b).withColumn("_lent", F.lit(False))
    lent = rows.where(F.col(pos).bitwiseAND((1 << bits) - 1) == (1 << bits) - 1).select(pos, *[c for c in columns if c != pos], (b + 1).alias("_b"), F.lit(True).alias("_lent"))
    line = W.partitionBy("_b").orderBy(pos)
    both = own.unionByName(lent, allowMissingColumns=True)
    return both.select("*", *[F.lag(c).over(line).alias(f"_before_{c}") for c in columns]).where(~F.col("_lent")).drop("_b", "_lent")
