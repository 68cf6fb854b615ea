"""A field kept in curve order: cells, runs, tree nodes and metadata as Parquet and JSON; and value queries
that read only the pages of it that the tree points to."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import CostModel, FieldMeta
from ..operators import itree, order, query, subfields

#: Cells of a Parquet page, the unit that statistics prune by; run entries of one.
PAGE_ROWS, ENTRY_ROWS = 1024, 1024
#: Cells that a query may read entries for at the driver; beyond, statistics of values prune alone.
MOST_HITS = 1 << 20


def _paged(df: DataFrame, rows: int):
    """A writer of pages of so many rows; without the second option the first page has a hundred at least."""
    return df.write.option("parquet.page.row.count.limit", rows).option("parquet.page.size.row.check.min", min(100, rows))


def write_field(cells: DataFrame, path: str, meta: FieldMeta, model: CostModel | None = None, mode: str = "exact", fan: int = 128, block_bits: int | None = None, page_rows: int = PAGE_ROWS, cell_tree: bool = False) -> None:
    """Order the cells along the curve, cut runs, pack their tree, and write all of it. Cells leave the
    assignment of runs grouped by block of ranks and sorted, and are written as that: a folder for each
    block, small pages, so that statistics prune by rank and by value. cell_tree: also the tree with an
    entry for each cell, the baseline's."""
    spark = cells.sparkSession
    ranked = order.along_curve(cells, meta.bits, meta.curve)
    named = subfields.curve_runs(ranked, model, mode, block_bits, block="rank_block")
    _paged(named, page_rows).partitionBy("rank_block").parquet(f"{path}/cells")
    stored = spark.read.parquet(f"{path}/cells")
    subfields.summarise(stored, model).write.parquet(f"{path}/runs")
    trees = {"": query.run_entries(spark.read.parquet(f"{path}/runs"))}
    if cell_tree:
        trees["cell_"] = query.cell_entries(stored)
    for name, entries in trees.items():
        placed, nodes = itree.pack(entries, fan)
        _paged(placed.repartitionByRange("pos").sortWithinPartitions("pos"), ENTRY_ROWS).parquet(f"{path}/{name}entries")
        nodes.write.parquet(f"{path}/{name}nodes")
    n = stored.count()
    text = json.dumps({**meta.__dict__, "fan": fan, "page_rows": page_rows, "cells": n, "block_bits": block_bits or subfields.bits_for(n)})
    spark.createDataFrame([(text,)], "value string").coalesce(1).write.text(f"{path}/meta")


class Field:
    """A stored field."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path
        told = json.loads(spark.read.text(f"{path}/meta").first().value)
        self.fan, self.page_rows, self.size, self.block_bits = (told.pop(k) for k in ("fan", "page_rows", "cells", "block_bits"))
        self.meta = FieldMeta(**told)
        self.cells, self.runs, self.entries, self.nodes = (spark.read.parquet(f"{path}/{n}") for n in ("cells", "runs", "entries", "nodes"))
        self._trees: dict[str, itree.HeldTree] = {}

    def register(self, name: str) -> None:
        """Views <name>_cells, _runs, _entries and _nodes for plain SQL."""
        for part in ("cells", "runs", "entries", "nodes"):
            getattr(self, part).createOrReplaceTempView(f"{name}_{part}")

    def tree(self, method: str = "curve_runs") -> itree.HeldTree:
        """The upper part of a method's tree, loaded once."""
        if method not in self._trees:
            own = "cell_" if method == "cell_index" else ""
            entries, nodes = (self.entries, self.nodes) if not own else (self.spark.read.parquet(f"{self.path}/{own}{n}") for n in ("entries", "nodes"))
            self._trees[method] = itree.HeldTree(entries, nodes, self.fan)
        return self._trees[method]

    def ranges(self, lo: int | None, hi: int | None, method: str = "curve_runs") -> list[tuple[int, int]] | None:
        """Merged rank ranges that the tree gives for a query; None: too many, read by values."""
        found = self.tree(method).search(lo, hi, MOST_HITS)
        return None if found is None else query.merged(*found, gap=self.page_rows - 1)

    def candidates(self, lo: int | None, hi: int | None, method: str = "curve_runs") -> DataFrame:
        """Cells that meet the query. curve_runs, cell_index: only pages of the rank ranges that the tree
        gives are read. zone_map: pages whose values may meet. full_scan: all of them."""
        if method == "full_scan":
            return query.unpruned(self.cells, lo, hi)
        ranges = None if method == "zone_map" else self.ranges(lo, hi, method)
        if ranges is None:
            return query.zone_map(self.cells, lo, hi)
        blocks = sorted({b for x, y in ranges for b in range(x >> self.block_bits, (y >> self.block_bits) + 1)})
        return query.fetch_ranges(self.cells.where(F.col("rank_block").isin(blocks)), ranges, lo, hi)

    def value_query(self, lo: int | None, hi: int | None, method: str = "curve_runs", kind: str = "split2") -> DataFrame:
        """Q1-Q3: cell_id, area, iso_len of one query."""
        return query.estimate_one(self.candidates(lo, hi, method), lo, hi, kind)

    def batch(self, queries: DataFrame) -> DataFrame:
        """Q5: candidates of many queries by joins; folders of blocks that no run hit lies in are not read."""
        hits, _ = itree.search(self.entries, self.nodes, queries, self.fan)
        return query.fetch(self.cells, hits, queries, self.block_bits)


def read_field(spark: SparkSession, path: str) -> Field:
    return Field(spark, path)


def rebuild_blocks(old: DataFrame, changed: DataFrame, block_bits: int, model: CostModel | None = None) -> DataFrame:
    """Block-local runs after new values for some cells (rank, w_min, w_max): only the blocks that
    hold changed ranks are folded again. old: cells with run_id from mode="block"."""
    touched = changed.select(F.shiftright("rank", block_bits).alias("_b")).distinct()
    marked = old.withColumn("_b", F.shiftright("rank", block_bits))
    due = marked.join(touched, "_b", "left_semi").drop("_b", "run_id")
    fresh = due.join(changed.select("rank", F.col("w_min").alias("_lo"), F.col("w_max").alias("_hi")), "rank", "left").withColumn("w_min", F.coalesce("_lo", "w_min")).withColumn("w_max", F.coalesce("_hi", "w_max")).drop("_lo", "_hi")
    kept = marked.join(touched, "_b", "left_anti").drop("_b")
    return kept.unionByName(subfields.curve_runs(fresh, model, mode="block", block_bits=block_bits))

