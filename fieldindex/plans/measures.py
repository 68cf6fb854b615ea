"""Cost and accuracy measures."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..model import CostModel, printed
from ..operators import itree
from ..operators.query import sent

#: Bytes of a stored cell, of a run's leaf entry, of a cell's leaf entry.
CELL_BYTES, RUN_ENTRY, CELL_ENTRY = 64, 32, 24


def time_queries(make, queries: list, warm: bool = True) -> float:
    """M1: mean seconds of make(query) over the queries, each to a sink that keeps nothing."""
    if warm and queries:
        make(queries[0]).write.format("noop").mode("overwrite").save()
    began = time.perf_counter()
    for q in queries:
        make(q).write.format("noop").mode("overwrite").save()
    return (time.perf_counter() - began) / max(1, len(queries))


def selectivity(answers: DataFrame, cells: DataFrame) -> DataFrame:
    """M3: by query, share of cells with an answer, in parts per million."""
    n = cells.count()
    return answers.groupBy("qid").agg(F.count("*").alias("answer_cells")).withColumn("sel_cells_ppm", F.call_function("div", F.col("answer_cells") * 1_000_000, F.lit(max(1, n)).cast("long")))


def area_selectivity(answers: DataFrame, total: float) -> DataFrame:
    """M3: by query, the answer's area over the field's."""
    return answers.groupBy("qid").agg((F.sum("area") / F.lit(total)).alias("sel_area"))


def scans(df: DataFrame) -> tuple[DataFrame, int, int]:
    """Run df; (its rows as an Arrow table, rows that its scans of files gave out, files they read)."""
    rows = df.toArrow()
    read = [0, 0]

    def walk(plan) -> None:
        kind = plan.getClass().getSimpleName()
        if kind == "AdaptiveSparkPlanExec":
            return walk(plan.executedPlan())
        if kind.endswith("QueryStageExec"):
            return walk(plan.plan())
        if kind == "FileSourceScanExec":
            for i, name in enumerate(("numOutputRows", "numFiles")):
                read[i] += plan.metrics().apply(name).value()
        below = plan.children()
        for i in range(below.size()):
            walk(below.apply(i))

    walk(df._jdf.queryExecution().executedPlan())
    return rows, read[0], read[1]


class Meter:
    """Seconds and bytes shuffled (written by stages) between its making and read()."""

    def __init__(self, spark):
        self.spark, self.began, self.before = spark, time.perf_counter(), self._bytes(spark)

    @staticmethod
    def _bytes(spark) -> int:
        store = spark.sparkContext._jsc.sc().statusStore()
        return sum(e.totalShuffleWrite() for e in [store.executorList(False).apply(i) for i in range(store.executorList(False).size())])

    def read(self) -> tuple[float, int]:
        return time.perf_counter() - self.began, self._bytes(self.spark) - self.before


def data_pages(fetched: DataFrame, page_bytes: int = itree.PAGE, layout: str = "rank", buffered: bool = True) -> DataFrame:
    """M4: by query, pages that hold the fetched ranks; unbuffered: one a cell."""
    page = F.call_function("div", F.col(layout), F.lit(page_bytes // CELL_BYTES).cast("long"))
    return fetched.groupBy("qid").agg((F.count_distinct(page) if buffered else F.count("*")).alias("data_pages"))


def run_pages(hits: DataFrame, page_bytes: int = itree.PAGE) -> DataFrame:
    """M4: by query, pages that the hit runs span, each run read on its own."""
    per = F.lit(page_bytes // CELL_BYTES).cast("long")
    return hits.groupBy("qid").agg(F.sum(F.call_function("div", F.col("ptr_end"), per) - F.call_function("div", F.col("ptr_start"), per) + 1).alias("data_pages"))


def pages(fetched: DataFrame, visits: DataFrame, **how) -> DataFrame:
    """M4: qid, node_pages, data_pages, pages."""
    nodes = visits.groupBy("qid").agg(F.sum("n").alias("node_pages"))
    both = nodes.join(data_pages(fetched, **how), "qid", "full")
    both = both.select("qid", F.coalesce("node_pages", F.lit(0)).alias("node_pages"), F.coalesce("data_pages", F.lit(0)).alias("data_pages"))
    return both.withColumn("pages", F.col("node_pages") + F.col("data_pages"))


def interval_sizes(df: DataFrame, model: CostModel | None = None) -> DataFrame:
    """M5: distribution of the interval sizes of cells or runs."""
    m = model or printed()
    s = m.size(F.col("w_min"), F.col("w_max"))
    at = lambda q: F.percentile_approx(s, q, 100_000)
    return df.agg(F.count("*").alias("n"), F.min(s).alias("smallest"), F.max(s).alias("largest"), F.sum(s).alias("total"), F.avg(s).alias("mean"), at(0.5).alias("p50"), at(0.95).alias("p95"))


def run_costs(runs: DataFrame, model: CostModel | None = None) -> DataFrame:
    """M6: access probability (times the model's denominator) and cost of each run."""
    m = model or printed()
    p = m.probability(F.col("w_min"), F.col("w_max"))
    return runs.withColumn("p", p).withColumn("cost", p / F.col("si"))


def index_size(entries: DataFrame, nodes: DataFrame, entry_bytes: int = RUN_ENTRY) -> DataFrame:
    """M7: entries, nodes, levels, bytes."""
    return nodes.agg(F.count("*").alias("nodes"), (F.max("level") + 1).alias("levels")).crossJoin(entries.agg(F.count("*").alias("entries"), (F.count("*") * entry_bytes).alias("bytes")))  # one row each


def precision(candidates: DataFrame, answers: DataFrame) -> DataFrame:
    """M8: by query, candidates, false ones."""
    c = candidates.groupBy("qid").agg(F.count("*").alias("candidates"))
    a = answers.where((F.col("area") > 0) | (F.col("iso_len") > 0)).groupBy("qid").agg(F.count("*").alias("answers"))
    return c.join(a, "qid", "left").select("qid", "candidates", (F.col("candidates") - F.coalesce("answers", F.lit(0))).alias("false_candidates"))


def found_and_missed(scanned: DataFrame, indexed: DataFrame) -> DataFrame:
    """M9: by query, cells that the scan finds, those that the index finds, and those that it misses."""
    both = scanned.select("qid", "cell_id", F.lit(1).alias("s")).join(indexed.select("qid", "cell_id", F.lit(1).alias("i")), ["qid", "cell_id"], "full")
    return both.groupBy("qid").agg(F.count("s").alias("scanned"), F.count("i").alias("indexed"), F.count_if(F.col("i").isNull()).alias("missed"))


def cost_trace(named: DataFrame, model: CostModel | None = None, part_bits: int = 16) -> DataFrame:
    """K1-K4 along each run: rank, run_id, lo, hi, si, p after each cell. A run is followed in parts of
    2**part_bits ranks, each told what the parts before it come to, so that a long run is spread."""
    m = model or printed()
    cells = named.select("rank", "run_id", F.shiftright("rank", part_bits).alias("_part"), "w_min", "w_max", m.size(F.col("w_min"), F.col("w_max")).alias("size"))
    whole = cells.groupBy("run_id", "_part").agg(F.min("w_min").alias("w_min"), F.max("w_max").alias("w_max"), F.sum("size").alias("size"))
    ahead = W.partitionBy("run_id").orderBy("_part").rowsBetween(W.unboundedPreceding, -1)
    before = whole.select("run_id", "_part", F.min("w_min").over(ahead).alias("w_min"), F.max("w_max").over(ahead).alias("w_max"), F.sum("size").over(ahead).alias("size")).where(F.col("size").isNotNull())
    line = W.partitionBy("run_id", "_part").orderBy(F.col("rank").asc_nulls_first()).rowsBetween(W.unboundedPreceding, 0)
    lo, hi = F.min("w_min").over(line), F.max("w_max").over(line)
    both = cells.unionByName(before, allowMissingColumns=True)
    return both.select("rank", "run_id", lo.alias("lo"), hi.alias("hi"), F.sum("size").over(line).alias("si"), m.probability(lo, hi).alias("p")).where(F.col("rank").isNotNull())


def run_lengths(runs: DataFrame) -> DataFrame:
    """Number and mean length of runs."""
    return runs.agg(F.count("*").alias("runs"), F.sum("n_cells").alias("cells"), F.max("n_cells").alias("longest"))


def predicted_hits(runs: DataFrame, queries: DataFrame, value_range: int, interval: int) -> DataFrame:
    """Runs that a query of the given length should touch by the access probabilities, and did."""
    p = F.least(F.lit(1.0), (F.col("w_max") - F.col("w_min") + interval) / F.lit(float(value_range + interval)))
    did = runs.join(sent(queries), (F.col("w_min") <= F.col("hi")) & (F.col("w_max") >= F.col("lo"))).agg((F.count("*") / F.lit(float(max(1, queries.count())))).alias("measured"))
    return runs.agg(F.sum(p).alias("predicted")).crossJoin(did)  # one row each


def curve_clusters(cells: DataFrame, boxes: DataFrame) -> DataFrame:
    """By box (bid, x0, x1, y0, y1), the stretches of consecutive ranks it falls into."""
    met = cells.join(sent(boxes), F.col("ix").between(F.col("x0"), F.col("x1")) & F.col("iy").between(F.col("y0"), F.col("y1")))
    gap = F.col("rank") - F.lag("rank").over(W.partitionBy("bid").orderBy("rank"))
    return met.select("bid", gap.alias("gap")).groupBy("bid").agg(F.sum(F.when(F.col("gap") == 1, 0).otherwise(1)).alias("clusters"))
