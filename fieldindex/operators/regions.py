"""Connected answer regions from answer cells."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import ROW
from ..sources.tables import written


def lattice_links(answers: DataFrame) -> DataFrame:
    """Pairs a > b of a query's answer cells that share an edge: qid, a, b."""
    near = answers.select("qid", F.col("cell_id").alias("a"), F.explode(F.array(F.col("cell_id") - 1, F.col("cell_id") - ROW)).alias("b"))
    return near.join(answers.select("qid", F.col("cell_id").alias("b")), ["qid", "b"]).select("qid", "a", "b")


def edge_links(cells: DataFrame) -> DataFrame:
    """Pairs a > b of triangles that share an edge (two corners); where more than two meet at one, each is
    linked with the smallest, so that all are connected."""
    xy = F.transform("verts", lambda v: F.struct(v["x"], v["y"]))
    sides = F.array(*[F.array_sort(F.array(F.element_at(xy, i + 1), F.element_at(xy, (i + 1) % 3 + 1))) for i in range(3)])
    edges = cells.select("cell_id", F.explode(sides).alias("edge"))
    ends = edges.groupBy("edge").agg(F.collect_set("cell_id").alias("met"), F.min("cell_id").alias("b"))  # two in a mesh
    return ends.select(F.explode("met").alias("a"), "b").where("a <> b")


def dissolve(answers: DataFrame, links: DataFrame, rounds: int = 64) -> DataFrame:
    """Qid, cell_id, region_id (smallest cell_id of the connected region). Roots take the smallest root
    next to them, pointers are followed, links are carried over to the roots, until none are left."""
    known = written(answers.select("qid", "cell_id", F.col("cell_id").alias("region_id")), "regions")
    live = written(links, "links")
    for _ in range(rounds):
        if live.isEmpty():
            return known
        both = live.select("qid", "a", "b").union(live.select("qid", "b", "a"))
        step = both.groupBy("qid", "a").agg(F.min("b").alias("b")).select("qid", F.col("a").alias("old"), F.least("a", "b").alias("new"))
        for _ in range(2):
            step = written(step, "step")
            step = step.join(step.select("qid", F.col("old").alias("new"), F.col("new").alias("_n")), ["qid", "new"]).select("qid", "old", F.col("_n").alias("new"))
        step = written(step, "step")
        known = written(known.join(step.withColumnRenamed("old", "region_id"), ["qid", "region_id"], "left").select("qid", "cell_id", F.coalesce("new", "region_id").alias("region_id")), "regions")
        to = lambda c: step.select("qid", F.col("old").alias(c), F.col("new").alias(f"_{c}"))
        live = written(live.join(to("a"), ["qid", "a"]).join(to("b"), ["qid", "b"]).where("_a <> _b").select("qid", F.greatest("_a", "_b").alias("a"), F.least("_a", "_b").alias("b")).distinct(), "links")
    raise RuntimeError("regions didn't settle")


def summary(labelled: DataFrame, answers: DataFrame, cells: DataFrame) -> DataFrame:
    """Qid, region_id, cells, area, bounding box and mean middle value of each region."""
    whole = labelled.join(answers.select("qid", "cell_id", "area"), ["qid", "cell_id"]).join(cells.select("cell_id", "ix", "iy", "w_min", "w_max"), "cell_id")
    return whole.groupBy("qid", "region_id").agg(
        F.count("*").alias("cells"), F.sum("area").alias("area"), F.min("ix").alias("x_min"), F.max("ix").alias("x_max"),
        F.min("iy").alias("y_min"), F.max("iy").alias("y_max"), F.avg((F.col("w_min") + F.col("w_max")) / 2).alias("mid"))


def wkt(poly: str = "poly"):
    """Corners of a region's part as well-known text."""
    pair = F.transform(F.concat(F.col(poly), F.slice(poly, 1, 1)), lambda p: F.concat_ws(" ", F.round(p["x"], 6), F.round(p["y"], 6)))
    return F.when(F.size(poly) >= 3, F.concat(F.lit("POLYGON (("), F.array_join(pair, ", "), F.lit("))")))
