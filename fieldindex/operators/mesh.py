"""From samples to cells, and cells to value intervals and centres.

A cell is a row cell_id, ix, iy, verts array<struct<x, y, w>> (counter-clockwise), w_min, w_max. Cells are
built by one shuffle: each vertex goes to the cells it belongs to, and a cell is complete when all its
corners have come.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import DEEP, ROW
from .order import positions, with_previous


def grid_id(x: str = "ix", y: str = "iy") -> Column:
    """cell_id of a lattice place; an error where ids would clash."""
    fits = F.col(x).between(-ROW // 2, ROW // 2 - 1) & F.col(y).between(-ROW // 2, ROW // 2 - 1)
    return F.when(fits, F.col(y) * ROW + F.col(x)).otherwise(F.raise_error(F.lit("a lattice reaches beyond 2**30 cells from its origin")).cast("long"))


def _corners(n: int, fields: tuple[str, ...]) -> tuple[list[Column], Column]:
    """(aggregates of the corners 0..n-1, whether all came). Of several samples at one vertex the one with
    the largest value counts; a null value is less than any."""
    pick = [F.max(F.when(F.col("corner") == c, F.struct(*fields))).alias(f"c{c}") for c in range(n)]
    whole = F.lit(True)
    for c in range(n):
        whole = whole & F.col(f"c{c}").isNotNull()
    return pick, whole


def drop_nodata(cells: DataFrame) -> DataFrame:
    """Cells with a vertex without value (null or NaN) go."""
    return cells.where(~_nodata())


def _nodata() -> Column:
    return F.exists("verts", lambda v: v["w"].isNull() | F.isnan(v["w"].cast("double")))


def nodata_counts(cells: DataFrame) -> DataFrame:
    """One row, kept and nodata, of cells made with nodata=True."""
    return cells.agg(F.count_if(~_nodata()).alias("kept"), F.count_if(_nodata()).alias("nodata"))


def with_interval(cells: DataFrame, bounds=None) -> DataFrame:
    """w_min, w_max. Linear and bilinear interpolation take their extremes at vertices; an interpolant
    that leaves their range gives bounds(smallest, largest vertex value) -> (w_min, w_max) of all values."""
    values = F.transform("verts", lambda v: v["w"])
    lo, hi = F.array_min(values), F.array_max(values)
    if bounds is not None:
        lo, hi = bounds(lo, hi)
    return cells.withColumn("w_min", lo).withColumn("w_max", hi)


def grid_cells(vertices: DataFrame, stride: int = 1, nodata: bool = False) -> DataFrame:
    """Rectangular cells of a vertex lattice x, y, w; a cell needs its four vertices. Coordinates may be
    negative. nodata: keep cells with a vertex without value, to be counted."""
    if stride > 1:
        vertices = vertices.where((F.col("x") % stride == 0) & (F.col("y") % stride == 0)).select(F.floor(F.col("x") / stride).alias("x"), F.floor(F.col("y") / stride).alias("y"), "w")
    at = lambda c, dx, dy: F.struct(F.lit(c).alias("corner"), (F.col("x") - dx).alias("ix"), (F.col("y") - dy).alias("iy"))
    spread = vertices.select("x", "y", "w", F.inline(F.array(at(0, 0, 0), at(1, 1, 0), at(2, 1, 1), at(3, 0, 1))))
    pick, whole = _corners(4, ("x", "y", "w"))
    cells = spread.groupBy("ix", "iy").agg(*pick).where(whole)
    made = cells.select(grid_id().alias("cell_id"), "ix", "iy", F.array("c0", "c1", "c2", "c3").alias("verts"))
    return with_interval(made if nodata else drop_nodata(made))


def tin_cells(vertices: DataFrame, triangles: DataFrame) -> DataFrame:
    """Triangles tid, v0, v1, v2 over vertices vid, x, y, w."""
    corner = F.inline(F.array(*[F.struct(F.lit(c).alias("corner"), F.col(f"v{c}").alias("vid")) for c in range(3)]))
    pick, whole = _corners(3, ("x", "y", "w"))
    cells = triangles.select("tid", corner).join(vertices, "vid").groupBy("tid").agg(*pick).where(whole)
    made = cells.select(F.col("tid").alias("cell_id"), F.array("c0", "c1", "c2").alias("verts"))
    return with_interval(drop_nodata(with_centre(made)))


def with_centre(cells: DataFrame) -> DataFrame:
    """Ix, iy of triangles as the sum of their corners (three times the centroid, so whole)."""
    total = lambda f: F.aggregate("verts", F.lit(0).cast("long"), lambda a, v: a + v[f])
    return cells.withColumn("ix", total("x")).withColumn("iy", total("y"))


def binned_tin(points: DataFrame, bins: int, side: int = 65536) -> DataFrame:
    """D3: triangles from scattered points x, y (0..side-1), w: one mean sample for each bin of a lattice,
    2 x 2 neighbouring bins joined to a quad, cut along the diagonal from its reflex corner, or from the
    lower left. A quad with a missing corner is left out."""
    div = lambda a, b: F.call_function("div", a, F.lit(b).cast("long") if isinstance(b, int) else b)
    binned = points.select(div(F.col("x") * bins, side).alias("bx"), div(F.col("y") * bins, side).alias("by"), "x", "y", "w").groupBy("bx", "by").agg(
        *[div(F.sum(c), F.count("*")).alias(c) for c in ("x", "y", "w")])
    at = lambda c, dx, dy: F.struct(F.lit(c).alias("corner"), (F.col("bx") - dx).alias("qx"), (F.col("by") - dy).alias("qy"))
    spread = binned.select("x", "y", "w", F.inline(F.array(at(0, 0, 0), at(1, 1, 0), at(2, 1, 1), at(3, 0, 1))))
    pick, whole = _corners(4, ("x", "y", "w"))
    quads = spread.groupBy("qx", "qy").agg(*pick).where(whole)
    turn = lambda a, b, c: (F.col(f"{b}.x") - F.col(f"{a}.x")) * (F.col(f"{c}.y") - F.col(f"{a}.y")) - (F.col(f"{c}.x") - F.col(f"{a}.x")) * (F.col(f"{b}.y") - F.col(f"{a}.y"))
    reflex = (turn("c0", "c1", "c2") <= 0) | (turn("c2", "c3", "c0") <= 0)  # at c1 or c3: use their diagonal
    tri = lambda i, a, b, c: F.struct(F.lit(i).alias("half"), F.array(a, b, c).alias("verts"))
    halves = F.when(reflex, F.array(tri(0, "c0", "c1", "c3"), tri(1, "c1", "c2", "c3"))).otherwise(F.array(tri(0, "c0", "c1", "c2"), tri(1, "c0", "c2", "c3")))
    made = quads.select("qx", "qy", F.inline(halves)).select(((F.col("qy") * ROW + F.col("qx")) * 2 + F.col("half")).alias("cell_id"), "verts")
    return with_interval(drop_nodata(with_centre(made)))


def voxel_cells(vertices: DataFrame) -> DataFrame:
    """Cells of a lattice x, y, z, w with eight corners; an error beyond 2**20 cells from the origin."""
    at = lambda c: F.struct(F.lit(c).alias("corner"), *[(F.col(d) - (c >> i & 1)).alias(f"i{d}") for i, d in enumerate("xyz")])
    spread = vertices.select("x", "y", "z", "w", F.inline(F.array(*map(at, range(8)))))
    pick, whole = _corners(8, ("x", "y", "z", "w"))
    cells = spread.groupBy("ix", "iy", "iz").agg(*pick).where(whole)
    fits = F.lit(True)
    for c in ("ix", "iy", "iz"):
        fits = fits & F.col(c).between(-DEEP // 2, DEEP // 2 - 1)
    cell = F.when(fits, (F.col("iz") * DEEP + F.col("iy")) * DEEP + F.col("ix")).otherwise(F.raise_error(F.lit("voxels reach beyond 2**20 cells from the origin")).cast("long"))
    made = cells.select(cell.alias("cell_id"), "ix", "iy", "iz", F.array(*[f"c{c}" for c in range(8)]).alias("verts"))
    return with_interval(drop_nodata(made))


def segment_cells(vertices: DataFrame, block_bits: int = 16) -> DataFrame:
    """Segments between the neighbouring samples of a profile x, w (each x once). Samples are numbered
    by one range shuffle; within blocks of places each sees the sample before it."""
    placed = positions(vertices.select("x", "w"), ["x"])
    pairs = with_previous(placed, ["x", "w"], block_bits).where(F.col("_before_x").isNotNull() & F.col("w").isNotNull() & F.col("_before_w").isNotNull())
    return pairs.select(F.col("_before_x").alias("cell_id"), F.col("_before_x").alias("x"), F.col("x").alias("x2"), F.col("_before_w").alias("w1"), F.col("w").alias("w2"), F.least("_before_w", "w").alias("w_min"), F.greatest("_before_w", "w").alias("w_max"))


def smoothed(vertices: DataFrame, passes: int) -> DataFrame:
    """Integer means over the 3 x 3 neighbours that exist, holes of the bounding box filled alike."""
    if not passes:
        return vertices
    x0, x1, y0, y1 = vertices.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
    if x0 is None:
        return vertices
    around = F.array(*[F.struct((F.col("x") + dx).alias("tx"), (F.col("y") + dy).alias("ty")) for dx in (-1, 0, 1) for dy in (-1, 0, 1)])
    for _ in range(passes):
        near = vertices.select("w", F.inline(around)).where(F.col("tx").between(x0, x1) & F.col("ty").between(y0, y1))
        vertices = near.groupBy(F.col("tx").alias("x"), F.col("ty").alias("y")).agg(F.call_function("div", F.sum("w"), F.count("*")).alias("w"))
    return vertices
