"""Value queries by run index, cell index, full scan, value bins or Parquet statistics; position queries.

All methods end in the same estimation: the exact part of each candidate cell.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions import interp
from . import itree, rangejoin

#: Rank ranges that a single query hands to a scan at most; hits of a single query that are collected; rows
#: of a query table that is sent to all tasks; folders that a batch's scan is told to read.
MOST_RANGES, MOST_HITS, MOST_QUERIES, MOST_FOLDERS = 16, 1 << 20, 100_000, 4096
#: Ranks of a run that meet their hits in one task.
PART_BITS = 16
METHODS = ("curve_runs", "cell_index", "full_scan", "value_bins", "zone_map")


def estimate(candidates: DataFrame, kind: str = "split2") -> DataFrame:
    """Candidates (cells with qid, lo, hi) to answers qid, cell_id, area, iso_len; exact queries (lo = hi)
    have lines, others areas. Cells without any part go."""
    asked = candidates.select("qid", "cell_id", "verts", "lo", "hi")
    return interp.with_parts(asked, F.col("lo"), F.col("hi"), kind, "area", None if kind == "bilinear" else "iso_len").drop("verts", "lo", "hi")


def estimate_one(candidates: DataFrame, lo: int | None, hi: int | None, kind: str = "split2") -> DataFrame:
    """estimate() of one query's candidates: cell_id, area, iso_len. The query's ends become columns before a
    break of code generation (a coalesce to more parts than there are), so that the estimation's code is
    compiled once and serves all queries, whatever their literals."""
    end = lambda v: F.lit(None).cast("long") if v is None else F.col("rank") * 0 + v
    asked = candidates.select(F.lit(0).alias("qid"), "cell_id", "verts", end(lo).alias("lo"), end(hi).alias("hi"))
    return estimate(asked.coalesce(1 << 20), kind).drop("qid")


def sent(queries: DataFrame) -> DataFrame:
    """A query table for all tasks, if it has MOST_QUERIES rows at most; else left to Spark's own choice."""
    return F.broadcast(queries) if queries.limit(MOST_QUERIES + 1).count() <= MOST_QUERIES else queries


def full_scan(cells: DataFrame, queries: DataFrame) -> DataFrame:
    """Every cell against every query."""
    return cells.join(sent(queries), interp.is_candidate(F.col("lo"), F.col("hi")))


def unpruned(cells: DataFrame, lo, hi) -> DataFrame:
    """X7 for one query: the overlap test in a form that no statistics can answer, so all cells are read."""
    w_min, w_max = F.col("w_min") + F.col("rank") * 0, F.col("w_max") + F.col("rank") * 0
    return cells.where(interp.is_candidate(F.lit(lo).cast("long"), F.lit(hi).cast("long"), w_min, w_max))


def merged(starts: np.ndarray, ends: np.ndarray, gap: int = 0, most: int = MOST_RANGES) -> list[tuple[int, int]]:
    """Rank ranges that are apart by at most `gap` ranks become one; the gap grows until `most` are left."""
    if not len(starts):
        return []
    o = np.argsort(starts, kind="stable")
    a, z = starts[o], np.maximum.accumulate(ends[o])
    while True:
        cut = np.flatnonzero(a[1:] - z[:-1] - 1 > gap)
        if len(cut) < most:
            return list(zip(a[np.concatenate([[0], cut + 1])].tolist(), z[np.concatenate([cut, [len(z) - 1]])].tolist(), strict=True))
        gap = max(1, 2 * gap)


def merge_ranges(ranges: DataFrame) -> DataFrame:
    """Touching or overlapping rank ranges of a query become one: qid, ptr_start, ptr_end."""
    line = W.partitionBy("qid").orderBy("ptr_start", "ptr_end")
    reach = F.max("ptr_end").over(line.rowsBetween(W.unboundedPreceding, -1))
    island = F.sum(F.when(F.col("ptr_start") <= F.coalesce(F.col("_reach"), F.lit(-2)) + 1, 0).otherwise(1)).over(line)
    return ranges.withColumn("_reach", reach).withColumn("_i", island).groupBy("qid", "_i").agg(F.min("ptr_start").alias("ptr_start"), F.max("ptr_end").alias("ptr_end")).drop("_i")


def fetch(named: DataFrame, hits: DataFrame, queries: DataFrame, block_bits: int | None = None) -> DataFrame:
    """X5 for a batch: the cells (with run_id) of the runs hit (qid, entry_id, ptr_start, ptr_end), held
    against the query again. Cells and hits meet by run and part of it, so that a long run is spread.
    block_bits: named lies in folders rank_block of so many bits; those without a hit aren't read."""
    if block_bits is not None:
        b = lambda c: F.shiftright(c, block_bits)
        due = [r.b for r in hits.select(F.explode(F.sequence(b("ptr_start"), b("ptr_end"))).alias("b")).distinct().limit(MOST_FOLDERS + 1).collect()]
        if len(due) <= MOST_FOLDERS:
            named = named.where(F.col("rank_block").isin(due))
    part = lambda c: F.shiftright(c, PART_BITS)
    spread = hits.select("qid", F.col("entry_id").alias("run_id"), F.explode(F.sequence(part("ptr_start"), part("ptr_end"))).alias("_part"))
    got = spread.join(named.withColumn("_part", part("rank")), ["run_id", "_part"]).drop("_part").join(sent(queries), "qid")
    return got.where(interp.is_candidate(F.col("lo"), F.col("hi")))


def fetch_ranges(cells: DataFrame, ranges: list[tuple[int, int]], lo, hi, by: str = "rank") -> DataFrame:
    """X5 for one query: few merged ranges as literals, which Parquet prunes row groups and pages by."""
    hit = " OR ".join(f"{by} BETWEEN {a} AND {z}" for a, z in ranges) or "false"
    return zone_map(cells.where(hit), lo, hi)


def zone_map(cells: DataFrame, lo, hi) -> DataFrame:
    """The overlap test as literals, pushed to the scan: row groups' statistics act as tree nodes."""
    if lo is not None:
        cells = cells.where(F.col("w_max") >= lo)
    if hi is not None:
        cells = cells.where(F.col("w_min") <= hi)
    return cells


def run_entries(runs: DataFrame) -> DataFrame:
    return runs.withColumn("entry_id", F.col("run_id"))


def cell_entries(cells: DataFrame) -> DataFrame:
    return cells.select(F.col("cell_id").alias("entry_id"), "w_min", "w_max", F.col("rank").alias("ptr_start"), F.col("rank").alias("ptr_end"))


def run_tree(runs: DataFrame, fan: int = 128) -> tuple[DataFrame, DataFrame]:
    """The tree over run intervals: entries and nodes. Built once, it serves any number of batches."""
    return itree.pack(run_entries(runs), fan)


def cell_tree(cells: DataFrame, fan: int = 170) -> tuple[DataFrame, DataFrame]:
    """The tree with an entry for each cell."""
    return itree.pack(cell_entries(cells), fan)


def by_runs(named: DataFrame, runs: DataFrame, queries: DataFrame, fan: int = 128, tree: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """Q1-Q5 through the tree over run intervals, which is built unless given."""
    hits, _ = itree.search(*(tree or run_tree(runs, fan)), queries, fan)
    return fetch(named, hits, queries)


def by_cells(cells: DataFrame, queries: DataFrame, fan: int = 170, tree: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """Through a tree with an entry for each cell, which is built unless given."""
    hits, _ = itree.search(*(tree or cell_tree(cells, fan)), queries, fan)
    return hits.select("qid", F.col("entry_id").alias("cell_id")).join(cells, "cell_id").join(sent(queries), "qid")


def by_value_bins(named: DataFrame, runs: DataFrame, queries: DataFrame, bins: int = 32) -> DataFrame:
    """Run intervals and queries meet in value bins; one-sided queries need their open ends filled."""
    edges = rangejoin.equi_depth_edges(runs, "w_min", bins)
    met = rangejoin.overlap(runs.select("run_id", "ptr_start", "ptr_end", "w_min", "w_max"), queries.select("qid", "lo", "hi"), edges)
    return fetch(named, met.select("qid", F.col("run_id").alias("entry_id"), "ptr_start", "ptr_end"), queries)


def closed(queries: DataFrame, w_min: int, w_max: int) -> DataFrame:
    """Q3: open ends filled with the field's bounds."""
    return queries.withColumn("lo", F.coalesce("lo", F.lit(w_min))).withColumn("hi", F.coalesce("hi", F.lit(w_max)))


def choose(selectivity: float) -> str:
    """A scan when much of the field is answer anyway, else the runs."""
    return "full_scan" if selectivity > 0.3 else "curve_runs"


def estimated_selectivity(runs: DataFrame, lo: int, hi: int) -> float:
    """Share of cells in runs that meet the query: an upper bound from the small run table."""
    r = runs.agg(F.sum(F.when(interp.is_candidate(*map(F.lit, (lo, hi))), F.col("n_cells")).otherwise(0)).alias("a"), F.sum("n_cells").alias("b")).first()
    return float(r.a or 0) / r.b if r.b else 0.0


def value_query(named: DataFrame, runs: DataFrame, lo: int | None, hi: int | None, method: str = "auto", kind: str = "split2") -> DataFrame:
    """Answers of one query: cell_id, area, iso_len. named: cells with rank and run_id; runs: theirs."""
    spark = named.sparkSession
    q = spark.createDataFrame([(0, lo, hi)], "qid int, lo long, hi long")
    if method == "auto":
        method = choose(estimated_selectivity(runs, lo, hi))
    if method in ("curve_runs", "cell_index", "value_bins") and (lo is None or hi is None):
        b = runs.agg(F.min("w_min"), F.max("w_max")).first()
        bounded = closed(q, b[0], b[1])
    else:
        bounded = q
    if method == "full_scan":
        got = full_scan(named, q)
    elif method == "zone_map":
        return estimate_one(zone_map(named, lo, hi), lo, hi, kind)
    elif method == "cell_index":
        got = by_cells(named, bounded)
    elif method == "value_bins":
        got = by_value_bins(named, runs, bounded)
    elif method == "curve_runs":
        hits, _ = itree.search(*run_tree(runs), bounded)
        few = hits.select("ptr_start", "ptr_end").limit(MOST_HITS + 1).toArrow()
        if len(few) > MOST_HITS:
            got = fetch(named, hits, bounded)
        else:  # literal ranges, which a stored field's pages are pruned by
            return estimate_one(fetch_ranges(named, merged(*(c.to_numpy() for c in few.columns)), lo, hi), lo, hi, kind)
    else:
        raise ValueError(method)
    return estimate(got, kind).drop("qid")


def multi_value_query(fields: dict[str, DataFrame], bands: dict[str, tuple[int | None, int | None]], geometry: bool = False) -> DataFrame:
    """Q4: the common region where every field of one mesh lies in its band, by triangles of the split that
    are cut by one band after the other: cell_id, area (of the common part; cells without any go). geometry:
    also tri and poly, a row for each part. Each field's candidates are found first and joined by cell."""
    out = None
    for i, (name, cells) in enumerate(fields.items()):
        own = zone_map(cells, *bands[name]).select("cell_id", F.col("verts").alias(f"_v{i}"))
        out = own if out is None else out.join(own, "cell_id")
    split = interp.triangles(out, tuple(f"_v{i}" for i in range(1, len(fields))), "_v0")
    cut = interp.clipped(split, [tuple(F.lit(v).cast("long") for v in bands[name]) for name in fields]).withColumn("area", interp.polygon_area())
    if geometry:
        return cut.where("area > 0").select("cell_id", "tri", "poly", "area")
    return cut.groupBy("cell_id").agg(F.sum("area").alias("area")).where("area > 0")


def regions_of(candidates: DataFrame, lo: Column, hi: Column) -> DataFrame:
    """The exact parts of candidate cells in [lo, hi] as polygons: cell_id, tri, poly, area."""
    cut = interp.clipped(interp.triangles(candidates.select("cell_id", "verts")), [(lo, hi)])
    return cut.withColumn("area", interp.polygon_area()).where(F.size("poly") >= 3)


def value_at_points(cells: DataFrame, points: DataFrame, method: str = "split2") -> DataFrame:
    """Q6 on a lattice: points pid, x, y to pid, value; a point on the last edge belongs to the last cell."""
    at = points.select("pid", F.col("x").alias("px"), F.col("y").alias("py"), F.floor("x").alias("fx"), F.floor("y").alias("fy"))
    near = at.select("pid", "px", "py", F.inline(F.array(*[F.struct((F.col("fx") - dx).alias("ix"), (F.col("fy") - dy).alias("iy")) for dx in (0, 1) for dy in (0, 1)])))
    inside = (F.col("px") <= F.col("ix") + 1) & (F.col("py") <= F.col("iy") + 1)
    met = near.where(inside).join(cells.select("ix", "iy", "cell_id", "verts"), ["ix", "iy"])
    valued = met.select("pid", "cell_id", interp.value_at(F.col("px"), F.col("py"), method).alias("value"))
    return valued.groupBy("pid").agg(F.max_by("value", "cell_id").alias("value"))


def value_in_triangles(cells: DataFrame, points: DataFrame, tile: int) -> DataFrame:
    """Q6 on triangles: both sides meet in square tiles; on shared edges the lowest cell_id counts."""
    lo = lambda f: F.array_min(F.transform("verts", lambda v: v[f]))
    hi = lambda f: F.array_max(F.transform("verts", lambda v: v[f]))
    d = lambda c: F.call_function("div", c.cast("long"), F.lit(tile).cast("long"))
    covered = cells.select("cell_id", "verts", F.explode(F.sequence(d(lo("x")), d(hi("x")))).alias("tx"), lo("y").alias("y0"), hi("y").alias("y1"))
    covered = covered.select("cell_id", "verts", "tx", F.explode(F.sequence(d(F.col("y0")), d(F.col("y1")))).alias("ty"))
    met = points.select("pid", "x", "y", d(F.floor("x")).alias("tx"), d(F.floor("y")).alias("ty")).join(covered, ["tx", "ty"])
    tri = [F.element_at("verts", i) for i in (1, 2, 3)]
    inside = met.where(interp.inside_triangle(tri, F.col("x"), F.col("y"))).select("pid", "cell_id", interp.triangle_value(tri, F.col("x"), F.col("y")).alias("value"))
    return inside.groupBy("pid").agg(F.min("cell_id").alias("cell_id"), F.min_by("value", "cell_id").alias("value"))


def approx_regions(runs: DataFrame, lo: int, hi: int) -> DataFrame:
    """Q7: from run intervals alone: run_id, n_cells, sure (all its values lie in the band)."""
    sure = (F.col("w_min") >= lo) & (F.col("w_max") <= hi)
    return zone_map(runs, lo, hi).select("run_id", "n_cells", sure.alias("sure"))


def approx_area(runs: DataFrame, lo: int, hi: int) -> DataFrame:
    """Q7: one row, bounds of the answer's area from runs with the extra `area` alone: least (of runs whose
    values all lie in the band), most (of runs that meet it)."""
    sure = (F.col("w_min") >= lo) & (F.col("w_max") <= hi)
    zero = lambda c: F.coalesce(c, F.lit(0.0))
    return zone_map(runs, lo, hi).agg(zero(F.sum(F.when(sure, F.col("area")))).alias("least"), zero(F.sum("area")).alias("most"))
