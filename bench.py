"""Headline timings: one JSON line. BENCH_SF_DIR (default /root/testdata/sf0.1), BENCH_CPUS (default 8).

Every field of the experiments at its size is built and stored once; then single value queries by runs, cell
index and full scan: seconds to find the candidates, and with the exact areas; rows that the scans gave out;
and pages of 4 KB (the tree's and the cells', each counted once a query) over all seven interval lengths.
"""

import json
import os
import shutil
import sys
import time
import uuid
from itertools import pairwise

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

import numpy as np  # noqa: E402
from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from fieldindex import model  # noqa: E402
from fieldindex.functions import curves  # noqa: E402
from fieldindex.operators import mesh, query  # noqa: E402
from fieldindex.plans import measures, workload  # noqa: E402
from fieldindex.sources import fields, storage  # noqa: E402
from fieldindex.sources.tables import shared_root, written  # noqa: E402

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
FRACTAL_BITS = int(os.environ.get("BENCH_FRACTAL_BITS", "10"))
METHODS, TIMED, CELLS_A_PAGE = ("curve_runs", "cell_index", "full_scan"), (0, 100), 64
#: Single queries timed a point (the first warms up), queries counted in pages a point.
TIMES, PAGED = int(os.environ.get("BENCH_TIMES", "3")), int(os.environ.get("BENCH_PAGED", "10"))
#: Seconds after which no further part is started; parts left out are named in "not_run".
BUDGET, BEGAN, NOT_RUN = float(os.environ.get("BENCH_SECONDS", "480")), time.perf_counter(), []


def late(part: str) -> bool:
    if time.perf_counter() - BEGAN < BUDGET:
        return False
    NOT_RUN.append(part)
    return True


def timed(make) -> float:
    began = time.perf_counter()
    make().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def pages(field: storage.Field, method: str, lo: int, hi: int) -> int:
    """M4, buffered: nodes visited and distinct pages of the cells that the tree points to."""
    if method == "full_scan":
        return -(-field.size // CELLS_A_PAGE)
    tree = field.tree(method)
    first, last = tree.search(lo, hi)
    hit = np.unique(np.concatenate([np.arange(a, b + 1) for a, b in pairwise_pages(first, last)])) if len(first) else first
    return len(hit) + sum(tree.leaves(lo, hi)[2])


def pairwise_pages(first: np.ndarray, last: np.ndarray):
    """Ranges of pages that ranges of ranks touch, overlapping ones made one."""
    order = np.argsort(first, kind="stable")
    a, z = first[order] // CELLS_A_PAGE, np.maximum.accumulate(last[order] // CELLS_A_PAGE)
    cut = np.flatnonzero(a[1:] > z[:-1]) + 1
    ends = [0, *cut.tolist(), len(a)]
    return [(int(a[i]), int(z[j - 1])) for i, j in pairwise(ends)]


def field_bench(spark, name, cells, bits, seconds, detail):
    if late(name):
        return
    path = f"{shared_root(spark)}/bench-{name}-{uuid.uuid4().hex}"
    meter, cells = measures.Meter(spark), written(cells, "cells")
    lo, hi = cells.agg(F.min("w_min"), F.max("w_max")).first()
    storage.write_field(cells, path, model.FieldMeta(bits, lo, hi), page_rows=256, cell_tree=True)
    seconds[f"{name}_build"], shuffled = meter.read()
    field = storage.read_field(spark, path)
    told = detail[name] = {"cells": field.size, "runs": int(field.runs.count()), "shuffled_mb": round(shuffled / 1e6, 1), "points": {}}
    for m in METHODS[:2]:
        field.tree(m)  # loaded once
    told["floor_s"] = round(measures.time_queries(lambda _: field.value_query(hi + 1, hi + 1), [0] * TIMES), 3)  # a query that reads nothing
    for pm in workload.SWEEP:
        asked = [(r.lo, r.hi) for r in workload.value_queries(spark, lo, hi, pm, PAGED).orderBy("qid").collect()]
        point = told["points"][pm] = {m: {"pages": round(float(np.mean([pages(field, m, *q) for q in asked])), 1)} for m in METHODS}
        if pm not in TIMED:
            continue
        for m in METHODS:
            if late(f"{name}_{m}_q{pm}"):
                continue
            few, own = asked[1:1 + TIMES], point[m]  # the generator's first place is nearly the least value
            own["find_s"] = round(measures.time_queries(lambda q, m=m: field.candidates(*q, m).select("cell_id", "verts"), few), 3)
            own["total_s"] = round(measures.time_queries(lambda q, m=m: field.value_query(*q, m), few), 3)
            read = [measures.scans(field.candidates(*q, m).select("cell_id")) for q in few]
            own["rows_read"], own["candidates"] = (round(float(np.mean(x)), 1) for x in ([r[1] for r in read], [len(r[0]) for r in read]))
            seconds[f"{name}_{m}_q{pm}"] = own["total_s"]
    for pm, point in told["points"].items():
        for m in METHODS[:2]:
            own, scan = point[m], point["full_scan"]
            own["x_pages"] = round(scan["pages"] / max(1.0, own["pages"]), 2)
            for k in ("find_s", "total_s", "rows_read"):
                if k in own and k in scan:
                    own[f"x_{k.removesuffix('_s')}"] = round(scan[k] / max(own[k], 1e-9), 2)
            if "total_s" in own and "total_s" in scan:
                own["x_above_floor"] = round((scan["total_s"] - told["floor_s"]) / max(own["total_s"] - told["floor_s"], 1e-3), 2)
    factors = [p["curve_runs"]["x_pages"] for p in told["points"].values()]
    told["spread_pages"] = {m: round(max(f) / min(f), 2) for m in METHODS[:2] for f in [[p[m]["x_pages"] for p in told["points"].values()]]}
    told["range_pages"] = [min(factors), max(factors)]
    shutil.rmtree(path.removeprefix("file://"), ignore_errors=True)


def main():
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("fieldindex-bench").config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds, detail = {}, {}
    grid = lambda v: mesh.grid_cells(v)
    tin = written(fields.event_tin(spark, SF_DIR, 68), "tin")
    side = lambda c: curves.quantise(F.col(c), 0, 3 * 65536 - 1, 12)
    noisy = lambda h: (f"fractal_h0{int(h * 10)}", lambda: grid(fields.from_array(spark, fields.fractal_array(FRACTAL_BITS, h))), FRACTAL_BITS)
    plans = [("terrain", lambda: grid(fields.upsampled(fields.ship_terrain(spark, SF_DIR, 8))), 9), noisy(0.9)]
    plans += [("monotone", lambda: grid(fields.plane(spark, (1 << (FRACTAL_BITS - 1)) + 1)), FRACTAL_BITS - 1)]
    plans += [("tin", lambda: tin.withColumn("ix", side("ix")).withColumn("iy", side("iy")), 12), noisy(0.1), noisy(0.6), noisy(0.3)]
    for name, make, bits in plans:
        field_bench(spark, name, make(), bits, seconds, detail)
    if not late("batch"):  # 200 queries at once on the last field that is small enough to scan for each
        cells = written(grid(fields.plane(spark, 129)), "cells")
        path = f"{shared_root(spark)}/bench-batch-{uuid.uuid4().hex}"
        storage.write_field(cells, path, model.FieldMeta(7, 0, 256))
        field = storage.read_field(spark, path)
        q = written(workload.value_queries(spark, 0, 256, 10, 200), "queries")
        seconds["batch_curve_runs"] = timed(lambda: query.estimate(field.batch(q)))
        seconds["batch_full_scan"] = timed(lambda: query.estimate(query.full_scan(field.cells, q)))
        shutil.rmtree(path.removeprefix("file://"), ignore_errors=True)
    try:
        from fieldindex.llm import catalogue as llm
    except ImportError:
        llm = None
    for name in ("op3_warc", "op8_speculative_bpe", "op9_toxicity") if llm else ():
        if not late(name):
            seconds[name] = timed(lambda n=name: llm.QUERIES[n](spark, SF_DIR))
    print(json.dumps({"metric": "total_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": {k: round(v, 3) for k, v in seconds.items()}, "sf": SF_DIR, "detail": detail, "not_run": NOT_RUN}))


if __name__ == "__main__":
    main()
