"""Schemas, field metadata and the similarity cost models."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

VERTICES = T.StructType([T.StructField(c, T.LongType()) for c in ("x", "y", "w")])
RUNS = "run_id long, w_min long, w_max long, ptr_start long, ptr_end long, n_cells long, si long"
NODES = "level int, node_id long, w_min long, w_max long, child_lo long, child_hi long"
QUERIES = "qid int, qinterval_pm int, lo long, hi long"
#: Cells of a grid row are this far apart in cell_id, whatever the grid's width; voxels, along each axis.
ROW, DEEP = 1 << 31, 1 << 21


@dataclass(frozen=True)
class FieldMeta:
    """What has to be known of a field besides its cells."""

    bits: int
    w_min: int
    w_max: int
    curve: str = "hilbert"
    interp: str = "split2"


@dataclass(frozen=True)
class CostModel:
    """Sizes of value intervals and the cost of a run: (L + query_len) / (sum of its cells' sizes), where a
    size is (max - min) * scale + unit. All knobs are rationals with a common denominator, so that two costs
    are compared by integers: no division, no rounding."""

    scale: int = 2
    unit: int = 2
    query_len: int = 1
    name: str = "printed"

    def size(self, lo, hi):
        """K1 for integers or Columns, times the denominator."""
        return (hi - lo) * self.scale + self.unit

    def probability(self, lo, hi):
        """K2, times the denominator."""
        return self.size(lo, hi) + self.query_len

    def lowers(self, lo, hi, si, cell_lo, cell_hi) -> bool:
        """K5: whether the run lo..hi of accumulated size si costs strictly less with the cell."""
        a, b = min(lo, cell_lo), max(hi, cell_hi)
        return self.probability(lo, hi) * (si + self.size(cell_lo, cell_hi)) > self.probability(a, b) * si

    def lowers_column(self, lo: Column, hi: Column, si: Column, cell_lo: Column, cell_hi: Column) -> Column:
        """K5 as a Column, in decimals wide enough for any 64-bit heights."""
        wide = lambda c: c.cast("decimal(19,0)")
        a, b = F.least(lo, cell_lo), F.greatest(hi, cell_hi)
        return wide(self.probability(lo, hi)) * wide(si + self.size(cell_lo, cell_hi)) > wide(self.probability(a, b)) * wide(si)


def printed() -> CostModel:
    """unit 1, query length 0.5 on raw values; doubled to stay whole."""
    return CostModel(2, 2, 1, "printed")


def worked_example() -> CostModel:
    """As printed, without the query length."""
    return CostModel(1, 1, 0, "worked_example")


def normalised(value_range: int) -> CostModel:
    """unit 1, query length 0.5 on values scaled to [0, 1]."""
    r = max(1, value_range)
    return CostModel(2, 2 * r, r, "normalised")


def workload(value_range: int, mean_interval_pm: int) -> CostModel:
    """query length is a workload's mean interval in thousandths of the range; the unit nearly vanishes."""
    r = max(1, value_range)
    return CostModel(1000, 1, max(1, r * mean_interval_pm), "workload")
