"""Named queries of the engine, one for each method, variant, baseline, measure and workload, with the
DuckDB queries that say the same independently."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import model
from ..functions import curves, interp
from ..operators import itree, mesh, order, query, regions, subfields
from ..sources import fields, storage
from ..sources.tables import shared_root, table, written
from ..streaming import stream
from . import measures, workload
from . import oracles as o

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
BITS, FAN_RUNS, FAN_CELLS = 6, 128, 170


def _query(name: str, oracle: str | None = None):
    def put(f):
        QUERIES[name] = f
        if oracle is not None:
            ORACLES[name] = oracle
        return f

    return put


# -- shared steps ---------------------------------------------------------------------------------------


def terrain_cells(spark, d, k: int = BITS, blur: int = 4) -> DataFrame:
    return mesh.grid_cells(fields.ship_terrain(spark, d, k, blur))


def terrain_ranked(spark, d, curve: str = "hilbert", k: int = BITS, blur: int = 4) -> DataFrame:
    return written(order.along_curve(terrain_cells(spark, d, k, blur), k, curve), "ranked")


def terrain_runs(spark, d, m: model.CostModel | None = None, curve: str = "hilbert", **how) -> tuple[DataFrame, DataFrame]:
    """(cells with run_id, runs)."""
    named = written(subfields.curve_runs(terrain_ranked(spark, d, curve), m, **how), "named")
    return named, subfields.summarise(named, m)


def bounds(cells: DataFrame) -> tuple[int, int]:
    return tuple(cells.agg(F.min("w_min"), F.max("w_max")).first())


def sweep_queries(spark, cells: DataFrame, pm: int, n: int = 200) -> DataFrame:
    return workload.value_queries(spark, *bounds(cells), pm, n)


def corners(cells: DataFrame, *more) -> DataFrame:
    return cells.select("cell_id", *[F.element_at("verts", i + 1)["w"].alias(f"w{i}") for i in range(4)], "w_min", "w_max", *more)


def rounded(df: DataFrame, *names: str) -> DataFrame:
    for n in names:
        df = df.withColumn(n, F.round(n, 6))
    return df


RUN_COLUMNS = ["run_id", "w_min", "w_max", "ptr_start", "ptr_end", "n_cells", "si"]
TERRAIN = [o.terrain(), o.cells()]
RANKED = [*TERRAIN, o.hilbert(BITS), o.ranked()]
RUNS = [*RANKED, o.greedy(), o.runs()]


# -- from samples to cells ------------------------------------------------------------------------------


@_query("cells_ship_terrain", o.with_(*TERRAIN, then="SELECT cell_id, w0, w1, w2, w3, w_min, w_max FROM c"))
def cells_ship_terrain(spark, d):
    return corners(terrain_cells(spark, d))


@_query("cells_ship_terrain_stride2", o.with_(o.terrain(), "u AS (SELECT x // 2 AS x, y // 2 AS y, w FROM v WHERE x % 2 = 0 AND y % 2 = 0)", o.cells("u"), then="SELECT cell_id, w0, w1, w2, w3, w_min, w_max FROM c"))
def cells_stride(spark, d):
    return corners(mesh.grid_cells(fields.ship_terrain(spark, d), stride=2))


@_query("cells_qty_plane", o.with_(o.PLANE, o.cells(), then="SELECT cell_id, w0, w1, w2, w3, w_min, w_max FROM c"))
def cells_qty_plane(spark, d):
    return corners(mesh.grid_cells(fields.qty_plane(spark, d)))


@_query("cells_event_tin", o.with_(o.event_triangles(40), then="SELECT cell_id, x0, y0, w0, x1, y1, w1, x2, y2, w2, w_min, w_max, ix, iy FROM c"))
def cells_event_tin(spark, d):
    t = fields.event_tin(spark, d, 40)
    return t.select("cell_id", *[F.element_at("verts", i + 1)[f].alias(f"{f}{i}") for i in range(3) for f in "xyw"], "w_min", "w_max", "ix", "iy")


@_query("cells_given_triangles", o.with_(o.PLANE, """q AS (SELECT a.x AS x, a.y AS y FROM v a JOIN v b ON b.x = a.x + 1 AND b.y = a.y + 1)""", then="SELECT (y * 1000 + x) AS cell_id, x + y AS w_min, x + y + 2 AS w_max, x + x + 1 + x + 1 AS ix, y + y + y + 1 AS iy FROM q"))
def cells_given_triangles(spark, d):
    v = fields.qty_plane(spark, d).withColumn("vid", F.col("y") * 1000 + F.col("x"))
    t = v.select(F.col("vid").alias("tid"), F.col("vid").alias("v0"), (F.col("vid") + 1).alias("v1"), (F.col("vid") + 1001).alias("v2"))
    return mesh.tin_cells(v, t).select("cell_id", "w_min", "w_max", "ix", "iy")


@_query("cells_volume", o.with_("""lb AS (SELECT max(l_partkey) AS p, max(l_suppkey) AS s FROM lineitem),
  g AS (SELECT (date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) * 8) // 2600 AS x, (l_partkey * 8) // (p + 1) AS y, (l_suppkey * 8) // (s + 1) AS z,
    CAST(sum(CAST(round(l_quantity * 100) AS BIGINT)) AS BIGINT) // count(*) AS w FROM lineitem, lb GROUP BY 1, 2, 3)""",
  then="SELECT (iz * 2097152 + iy) * 2097152 + ix AS cell_id, w_min, w_max FROM (SELECT x - dx AS ix, y - dy AS iy, z - dz AS iz, min(w) AS w_min, max(w) AS w_max, count(*) AS n FROM g, (VALUES (0), (1)) a(dx), (VALUES (0), (1)) b(dy), (VALUES (0), (1)) e(dz) GROUP BY 1, 2, 3) WHERE n = 8"))
def cells_volume(spark, d):
    return mesh.voxel_cells(fields.ship_volume(spark, d)).select("cell_id", "w_min", "w_max")


@_query("profile_pages", "SELECT cell_id, x2, w1, w2, least(w1, w2) AS w_min, greatest(w1, w2) AS w_max FROM (SELECT page_id AS cell_id, lead(page_id) OVER (ORDER BY page_id) AS x2, length(html) AS w1, lead(length(html)) OVER (ORDER BY page_id) AS w2 FROM pages) WHERE x2 IS NOT NULL")
def profile_pages(spark, d):
    return mesh.segment_cells(fields.page_profile(spark, d), block_bits=6).select("cell_id", "x2", "w1", "w2", "w_min", "w_max")


for _name, _make, _vertices in (
    ("nation_steps", fields.nation_steps, o.keyed("nation", "n_nationkey", 5, "n_regionkey")),
    ("negative_values_customer", fields.acct_signed, o.keyed("customer", "c_custkey", 32, "round(c_acctbal * 100)")),
    ("retail_ramp", fields.retail_ramp, o.keyed("part", "p_partkey", 32, "round(p_retailprice * 100)")),
    ("supplier_small", fields.supplier_small, o.keyed("supplier", "s_suppkey", 10, "round(s_acctbal * 100)")),
    ("doc_lengths", fields.doc_lengths, o.keyed("documents", "doc_id", 25, "n_chars")),
    ("ragged_conversations", fields.conv_ragged, "v AS (SELECT conv_id AS x, turn AS y, length(text) AS w FROM conversations)"),
    ("nodata_labels", fields.doc_quality_nodata, o.keyed("(SELECT doc_id, quality FROM documents LEFT JOIN labels USING (doc_id))", "doc_id", 25, "quality")),
):
    _query(_name, o.with_(_vertices, o.cells(), then="SELECT cell_id, w0, w1, w2, w3, w_min, w_max FROM c"))(lambda spark, d, f=_make: corners(mesh.grid_cells(f(spark, d))))


@_query("field_around_origin", o.with_("v AS (SELECT CAST(c_custkey % 32 - 16 AS BIGINT) AS x, CAST(c_custkey // 32 - 20 AS BIGINT) AS y, CAST(round(c_acctbal * 100) AS BIGINT) AS w FROM customer)", o.cells(), "sh AS (SELECT * REPLACE (ix - (SELECT min(ix) FROM c) AS ix, iy - (SELECT min(iy) FROM c) AS iy) FROM c)", o.hilbert(BITS, "sh"), o.ranked(), then="SELECT cell_id, w_min, w_max, rank FROM r"))
def field_around_origin(spark, d):
    """A lattice with negative coordinates keeps all of its cells; the curve's square, which the lattice of a
    larger table leaves, is repeated over it from its lower left."""
    v = fields.acct_signed(spark, d).select((F.col("x") - 16).alias("x"), (F.col("y") - 20).alias("y"), "w")
    cells = mesh.grid_cells(v)
    x0, y0 = cells.agg(F.coalesce(F.min("ix"), F.lit(0)), F.coalesce(F.min("iy"), F.lit(0))).first()
    return order.along_curve(cells, BITS, x=F.col("ix") - x0, y=F.col("iy") - y0, tiled=True).select("cell_id", "w_min", "w_max", "rank")


@_query("nodata_counts", o.with_(o.keyed("(SELECT doc_id, quality FROM documents LEFT JOIN labels USING (doc_id))", "doc_id", 25, "quality"), o.cells().replace("WHERE a.w IS NOT NULL AND b.w IS NOT NULL AND c.w IS NOT NULL AND d.w IS NOT NULL", ""),
  then="SELECT CAST(count(*) FILTER (WHERE w0 + w1 + w2 + w3 IS NOT NULL) AS BIGINT) AS kept, CAST(count(*) FILTER (WHERE w0 + w1 + w2 + w3 IS NULL) AS BIGINT) AS nodata FROM c"))
def nodata_counts(spark, d):
    return mesh.nodata_counts(mesh.grid_cells(fields.doc_quality_nodata(spark, d), nodata=True))


@_query("cells_bubble", o.with_(*TERRAIN, then="SELECT cell_id, w_min + least((ix % 7 - 3) * 5000, 0) AS w_min, w_max + greatest((ix % 7 - 3) * 5000, 0) AS w_max, round((w0 + w1 + w2 + w3) / 4.0 + (ix % 7 - 3) * 5000, 4) AS middle FROM c"))
def cells_bubble(spark, d):
    """An interpolant that leaves its vertices' range: intervals hold all its values, here also the middle's."""
    bulge = (F.col("ix") % 7 - 3) * 5000
    cells = mesh.with_interval(terrain_cells(spark, d), interp.bubble_bounds(bulge))
    return cells.select("cell_id", "w_min", "w_max", F.round(interp.value_with_bubble(F.col("ix") + 0.5, F.col("iy") + 0.5, bulge), 4).alias("middle"))


# -- linear orders --------------------------------------------------------------------------------------


@_query("hilbert_keys", o.with_(*TERRAIN, o.hilbert(BITS), then="SELECT cell_id, hkey FROM h"))
def hilbert_keys(spark, d):
    return terrain_cells(spark, d).select("cell_id", curves.hilbert2d(F.col("ix"), F.col("iy"), BITS).alias("hkey"))


@_query("hilbert_nd_keys", o.with_(*TERRAIN, o.hilbert(BITS), then="SELECT cell_id, hkey FROM h"))
def hilbert_nd_keys(spark, d):
    return terrain_cells(spark, d).select("cell_id", curves.hilbert_nd([F.col("ix"), F.col("iy")], BITS).alias("hkey"))


@_query("hilbert_inverse", o.with_(*TERRAIN, o.hilbert(BITS), then="SELECT cell_id, hkey, ix AS x, iy AS y FROM h"))
def hilbert_inverse(spark, d):
    """Positions of the terrain's cells from nothing but their keys."""
    p = curves.hilbert2d_inverse(F.col("hkey"), BITS)
    keys = terrain_ranked(spark, d).select("cell_id", "hkey")
    return keys.select("cell_id", "hkey", p["x"].cast("long").alias("x"), p["y"].cast("long").alias("y"))


for _curve, _key in (("zorder", o.zkey(BITS)), ("gray", o.gray(BITS, "z")), ("rowmajor", f"iy * {1 << BITS} + ix"), ("snake", f"iy * {1 << BITS} + CASE WHEN iy % 2 = 0 THEN ix ELSE {(1 << BITS) - 1} - ix END")):
    _query(f"{_curve}_keys", o.with_(*TERRAIN, f"z AS (SELECT *, {o.zkey(BITS)} AS z FROM c)", then=f"SELECT cell_id, CAST({_key} AS BIGINT) AS hkey FROM z"))(
        lambda spark, d, c=_curve: terrain_cells(spark, d).select("cell_id", curves.planar(c, F.col("ix"), F.col("iy"), BITS).cast("long").alias("hkey")))


@_query("ranks", o.with_(*RANKED, then="SELECT cell_id, hkey, rank FROM r"))
def ranks(spark, d):
    return terrain_ranked(spark, d).select("cell_id", "hkey", "rank")


@_query("embedding_curve3d")
def embedding_curve3d(spark, d):
    """A field in space: the first three components of every vector are a position, the fourth its value."""
    e = table(spark, d, "embeddings").select("vec_id", *[F.round((F.element_at("embedding", i) + 1) * 511.5).cast("long").alias(f"e{i}") for i in (1, 2, 3)], F.round(F.element_at("embedding", 4) * 1000).cast("long").alias("w"))
    return order.positions(e.withColumn("hkey", curves.hilbert_nd([F.col("e1"), F.col("e2"), F.col("e3")], 10)), ["hkey", "vec_id"]).select("vec_id", "hkey", "rank", "w")


# -- cost rule and runs ---------------------------------------------------------------------------------

@_query("runs_worked_example", o.with_(*RANKED, o.greedy(1, 1, 0), o.runs(size="w_max - w_min + 1"), then="SELECT ptr_start, ptr_end, w_min, w_max, si FROM s"))
def runs_worked_example(spark, d):
    """The terrain's runs by the rule as the worked example counts: whole sizes, no query length."""
    return terrain_runs(spark, d, model.worked_example())[1].select("ptr_start", "ptr_end", "w_min", "w_max", "si")


@_query("cost_trace", o.with_(*RUNS, then="""SELECT rank, run_id, min(w_min) OVER w AS lo, max(w_max) OVER w AS hi, CAST(sum((w_max - w_min) * 2 + 2) OVER w AS BIGINT) AS si,
  (max(w_max) OVER w - min(w_min) OVER w) * 2 + 3 AS p FROM g WINDOW w AS (PARTITION BY run_id ORDER BY rank)"""))
def cost_trace(spark, d):
    return measures.cost_trace(terrain_runs(spark, d)[0])


@_query("cost_trace_parts", ORACLES["cost_trace"])
def cost_trace_parts(spark, d):
    """The same with runs followed in parts of four ranks."""
    return measures.cost_trace(terrain_runs(spark, d)[0], part_bits=2)


@_query("runs_printed", o.with_(*RUNS, then="SELECT * FROM s"))
def runs_printed(spark, d):
    return terrain_runs(spark, d)[1].select(RUN_COLUMNS)


@_query("runs_stitched", ORACLES["runs_printed"])
def runs_stitched(spark, d):
    """The exact runs from small blocks: many carries are repaired."""
    return terrain_runs(spark, d, block_bits=5)[1].select(RUN_COLUMNS)


for _curve, _key in (("zorder", o.zkey(BITS)), ("gray", o.gray(BITS, o.zkey(BITS))), ("rowmajor", f"iy * {1 << BITS} + ix")):
    _query(f"runs_{_curve}", o.with_(*TERRAIN, o.keyed_by(o.zkey(BITS), "c", "h1") if _curve == "gray" else o.keyed_by(_key), *(["h AS (SELECT * REPLACE (CAST(" + o.gray(BITS, "hkey") + " AS BIGINT) AS hkey) FROM h1)"] if _curve == "gray" else []), o.ranked(), o.greedy(), o.runs(), then="SELECT * FROM s"))(
        lambda spark, d, c=_curve: terrain_runs(spark, d, curve=c)[1].select(RUN_COLUMNS))


@_query("runs_block", o.with_(*RANKED, o.greedy(block="rank >> 8"), o.runs(), then="SELECT * FROM s"))
def runs_block(spark, d):
    return terrain_runs(spark, d, mode="block", block_bits=8)[1].select(RUN_COLUMNS)


@_query("runs_sql", ORACLES["runs_block"])
def runs_sql(spark, d):
    return subfields.summarise(subfields.sql_runs(terrain_ranked(spark, d), block_bits=8)).select(RUN_COLUMNS)


_R = "(SELECT max(w_max) - min(w_min) FROM r)"


@_query("runs_normalised", o.with_(*RANKED, f"rk AS (SELECT r.*, {_R} AS rg FROM r)", o.greedy(2, "2 * c.k", "c.k", source="rk", carried="rg"), o.runs(size="(w_max - w_min) * 2 + 2 * rg"), then="SELECT * FROM s"))
def runs_normalised(spark, d):
    ranked = terrain_ranked(spark, d)
    lo, hi = bounds(ranked)
    m = model.normalised(hi - lo)
    return subfields.summarise(subfields.curve_runs(ranked, m), m).select(RUN_COLUMNS)


@_query("runs_workload", o.with_(*RANKED, f"rk AS (SELECT r.*, {_R} AS rg FROM r)", o.greedy(1000, 1, "50 * c.k", source="rk", carried="rg"), o.runs(size="(w_max - w_min) * 1000 + 1"), then="SELECT * FROM s"))
def runs_workload(spark, d):
    ranked = terrain_ranked(spark, d)
    lo, hi = bounds(ranked)
    m = model.workload(hi - lo, 50)
    return subfields.summarise(subfields.curve_runs(ranked, m), m).select(RUN_COLUMNS)


@_query("runs_threshold", o.with_(*RANKED, """f AS (SELECT unnest(list_reduce(list({'r': rank, 'a': w_min, 'b': w_max} ORDER BY rank), lambda s, c:
  CASE WHEN s.n > 0 AND greatest(s.b, c.b) - least(s.a, c.a) < 600000 THEN {'n': s.n, 'a': least(s.a, c.a), 'b': greatest(s.b, c.b), 'starts': s.starts}
  ELSE {'n': s.n + 1, 'a': c.a, 'b': c.b, 'starts': list_append(s.starts, c.r)} END, {'n': CAST(0 AS BIGINT), 'a': CAST(0 AS BIGINT), 'b': CAST(0 AS BIGINT), 'starts': CAST([] AS BIGINT[])}).starts) AS start FROM r),
  g AS (SELECT r.*, max(CASE WHEN start IS NOT NULL THEN rank END) OVER (ORDER BY rank) AS run_id FROM r LEFT JOIN f ON rank = start)""", o.runs(), then="SELECT * FROM s"))
def runs_threshold(spark, d):
    return subfields.summarise(subfields.threshold_runs(terrain_ranked(spark, d), 600_000)).select(RUN_COLUMNS)


@_query("threshold_stitched", ORACLES["runs_threshold"])
def threshold_stitched(spark, d):
    """The same from blocks of 32 ranks."""
    return subfields.summarise(subfields.threshold_runs(terrain_ranked(spark, d), 600_000, block_bits=5)).select(RUN_COLUMNS)


@_query("runs_fixed", o.with_(*RANKED, "g AS (SELECT *, rank // 16 * 16 AS run_id FROM r)", o.runs(), then="SELECT * FROM s"))
def runs_fixed(spark, d):
    return subfields.summarise(subfields.fixed_runs(terrain_ranked(spark, d), 16)).select(RUN_COLUMNS)


@_query("runs_singletons_and_whole", o.with_(*RANKED, then="SELECT 'single' AS kind, count(*) AS runs, min(w_min) AS w_min, max(w_max) AS w_max FROM r UNION ALL SELECT 'whole', 1, min(w_min), max(w_max) FROM r"))
def runs_ends(spark, d):
    ranked = terrain_ranked(spark, d)
    of = lambda kind, named: subfields.summarise(named).agg(F.lit(kind).alias("kind"), F.count("*").alias("runs"), F.min("w_min").alias("w_min"), F.max("w_max").alias("w_max"))
    return of("single", subfields.singletons(ranked)).unionByName(of("whole", subfields.whole(ranked)))


@_query("runs_adjacent", o.with_(*RUNS, """j AS (SELECT *, coalesce(abs(ix - lag(ix) OVER w) + abs(iy - lag(iy) OVER w) <> 1, true) AS cut FROM g WINDOW w AS (PARTITION BY run_id ORDER BY rank)),
  k AS (SELECT * REPLACE (max(CASE WHEN cut THEN rank END) OVER (ORDER BY rank) AS run_id) FROM j)""", o.runs("k", "s2"), then="SELECT * FROM s2"))
def runs_adjacent(spark, d):
    return subfields.summarise(subfields.adjacent_only(terrain_runs(spark, d)[0])).select(RUN_COLUMNS)


@_query("runs_extras", o.with_(*RUNS, then="SELECT run_id, round(avg((w_min + w_max) / 2.0), 6) AS w_avg, CAST(sum(w_max - w_min) AS BIGINT) AS w_sum, count(*) AS w_count, CAST(count(*) AS DOUBLE) AS area FROM g GROUP BY run_id"))
def runs_extras(spark, d):
    return rounded(subfields.summarise(terrain_runs(spark, d)[0], extra=("avg", "sum", "count", "area"), area=interp.cell_area()).select("run_id", "w_avg", "w_sum", "w_count", "area"), "w_avg", "area")


@_query("run_map", o.with_(*RUNS, then="SELECT ix, iy, run_id FROM g"))
def run_map(spark, d):
    return terrain_runs(spark, d)[0].select("ix", "iy", "run_id")


@_query("super_runs", o.with_(*RUNS, """f AS (SELECT unnest(list_reduce(list({'r': ptr_start, 'a': w_min, 'b': w_max, 'z': s.si} ORDER BY ptr_start), lambda t, c:
  CASE WHEN t.n > 0 AND CAST((t.b - t.a) * 2 + 3 AS HUGEINT) * (t.q + c.z) > CAST((greatest(t.b, c.b) - least(t.a, c.a)) * 2 + 3 AS HUGEINT) * t.q
  THEN {'n': t.n, 'a': least(t.a, c.a), 'b': greatest(t.b, c.b), 'q': t.q + c.z, 'starts': t.starts}
  ELSE {'n': t.n + 1, 'a': c.a, 'b': c.b, 'q': c.z, 'starts': list_append(t.starts, c.r)} END,
  {'n': CAST(0 AS BIGINT), 'a': CAST(0 AS BIGINT), 'b': CAST(0 AS BIGINT), 'q': CAST(0 AS BIGINT), 'starts': CAST([] AS BIGINT[])}).starts) AS start FROM s)""",
  then="SELECT run_id, max(CASE WHEN start IS NOT NULL THEN ptr_start END) OVER (ORDER BY ptr_start) AS super_id FROM s LEFT JOIN f ON ptr_start = start"))
def super_runs(spark, d):
    return subfields.super_runs(terrain_runs(spark, d)[1]).select("run_id", "super_id")


@_query("super_stitched", ORACLES["super_runs"])
def super_stitched(spark, d):
    """The same from blocks of 32 runs."""
    return subfields.super_runs(terrain_runs(spark, d)[1], block_bits=5).select("run_id", "super_id")


def _quad_oracle(limit: int, bits: int) -> str:
    hulls = " UNION ALL ".join(f"SELECT {l} AS level, ix >> {l} AS qx, iy >> {l} AS qy, min(w_min) AS w_min, max(w_max) AS w_max, count(*) AS n_cells FROM c GROUP BY 2, 3" for l in range(bits + 1))
    return o.with_(*TERRAIN, f"hu AS ({hulls})", then=f"""SELECT level, qx, qy, w_min, w_max, n_cells FROM hu a WHERE (w_max - w_min < {limit} OR level = 0)
      AND NOT EXISTS (SELECT 1 FROM hu b WHERE b.level > a.level AND b.qx = a.qx >> (b.level - a.level) AND b.qy = a.qy >> (b.level - a.level) AND b.w_max - b.w_min < {limit})""")


@_query("quad_split", _quad_oracle(600_000, BITS))
def quad_split(spark, d):
    return subfields.quad_split(terrain_cells(spark, d), 600_000, BITS)


# -- index structures -----------------------------------------------------------------------------------

RUN_TREE = o.tree("(SELECT run_id AS entry_id, w_min, w_max FROM s)", FAN_RUNS)
SMALL_RUN_TREE = o.tree("(SELECT run_id AS entry_id, w_min, w_max FROM s)", 8)


run_entries, cell_entries = query.run_entries, query.cell_entries


@_query("tree_nodes_runs", o.with_(*RUNS, RUN_TREE, then="SELECT * FROM n"))
def tree_nodes_runs(spark, d):
    return itree.pack(run_entries(terrain_runs(spark, d)[1]), FAN_RUNS)[1]


@_query("tree_nodes_deep", o.with_(*RUNS, SMALL_RUN_TREE, then="SELECT * FROM n"))
def tree_nodes_deep(spark, d):
    return itree.pack(run_entries(terrain_runs(spark, d)[1]), 8)[1]


@_query("tree_nodes_cells", o.with_(*RANKED, o.tree("(SELECT cell_id AS entry_id, w_min, w_max FROM r)", FAN_CELLS), then="SELECT * FROM n"))
def tree_nodes_cells(spark, d):
    return itree.pack(cell_entries(terrain_ranked(spark, d)), FAN_CELLS)[1]


@_query("tree_visits", o.with_(*RUNS, SMALL_RUN_TREE, o.queries(40, 200), then="SELECT qid, level, count(*) AS n FROM q JOIN n ON w_min <= hi AND w_max >= lo GROUP BY qid, level"))
def tree_visits(spark, d):
    named, runs = terrain_runs(spark, d)
    placed, nodes = itree.pack(run_entries(runs), 8)
    return itree.search(placed, nodes, sweep_queries(spark, named, 40), 8)[1]


@_query("rstar_answer", o.with_(*RUNS, o.queries(40, 40), then="SELECT qid, count(*) AS entries, CAST(sum(run_id) AS BIGINT) AS ids FROM q JOIN s ON w_min <= hi AND w_max >= lo GROUP BY qid"))
def rstar_answer(spark, d):
    """Runs found by the dynamic R*-tree that the runs were inserted into, one by one."""
    named, runs = terrain_runs(spark, d)
    tree = itree.RStar1D.over(run_entries(runs), 16)
    found = [(q.qid, tree.search(q.lo, q.hi)[0]) for q in sweep_queries(spark, named, 40, 40).collect()]
    return spark.createDataFrame([(i, len(f), sum(f)) for i, f in found if f], "qid int, entries long, ids long")


@_query("tree_comparison")
def tree_comparison(spark, d):
    """Nodes that each of 40 queries visits in the dynamic R*-tree and in the packed one, at equal fan-out."""
    named, runs = terrain_runs(spark, d)
    entries = run_entries(runs)
    tree, held = itree.RStar1D.over(entries, 16), itree.HeldTree(*itree.pack(entries, 16), 16)
    rows = [(q.qid, tree.search(q.lo, q.hi)[1], sum(held.leaves(q.lo, q.hi)[2])) for q in sweep_queries(spark, named, 40, 40).collect()]
    return spark.createDataFrame(rows, "qid int, dynamic_visits long, packed_visits long")


@_query("index_size", o.with_(*RUNS, RUN_TREE, o.tree("(SELECT cell_id AS entry_id, w_min, w_max FROM r)", FAN_CELLS, "m"),
  then="SELECT 'curve_runs' AS method, (SELECT count(*) FROM s) AS entries, (SELECT count(*) FROM s) * 32 AS bytes, count(*) AS nodes, max(level) + 1 AS levels FROM n UNION ALL SELECT 'cell_index', (SELECT count(*) FROM r), (SELECT count(*) FROM r) * 24, count(*), max(level) + 1 FROM m"))
def index_size(spark, d):
    named, runs = terrain_runs(spark, d)
    a = measures.index_size(*itree.pack(run_entries(runs), FAN_RUNS)).withColumn("method", F.lit("curve_runs"))
    b = measures.index_size(*itree.pack(cell_entries(named), FAN_CELLS), entry_bytes=measures.CELL_ENTRY).withColumn("method", F.lit("cell_index"))
    return a.unionByName(b)


# -- value queries --------------------------------------------------------------------------------------

BAND = 60


def _answer_oracle(pm: int, n: int = 200) -> str:
    return o.with_(*TERRAIN, o.queries(pm, n), then=f"SELECT qid, count(*) AS cells, round(sum({o.area()}), 6) AS area FROM q JOIN c ON w_min <= hi AND w_max >= lo GROUP BY qid")


def totals(answers: DataFrame) -> DataFrame:
    return rounded(answers.groupBy("qid").agg(F.count("*").alias("cells"), F.sum("area").alias("area")), "area")


@_query("scan_answer", _answer_oracle(BAND))
def scan_answer(spark, d):
    cells = terrain_cells(spark, d)
    return totals(query.estimate(query.full_scan(cells, sweep_queries(spark, cells, BAND))))


@_query("cellindex_answer", _answer_oracle(BAND))
def cellindex_answer(spark, d):
    ranked = terrain_ranked(spark, d)
    return totals(query.estimate(query.by_cells(ranked, sweep_queries(spark, ranked, BAND))))


@_query("runindex_answer", _answer_oracle(BAND))
def runindex_answer(spark, d):
    named, runs = terrain_runs(spark, d)
    return totals(query.estimate(query.by_runs(named, runs, sweep_queries(spark, named, BAND))))


@_query("value_bins_join", _answer_oracle(BAND))
def value_bins_answer(spark, d):
    named, runs = terrain_runs(spark, d)
    return totals(query.estimate(query.by_value_bins(named, runs, sweep_queries(spark, named, BAND))))


def flagship(spark, d):
    named, runs = terrain_runs(spark, d)
    return totals(query.estimate(query.by_runs(named, runs, sweep_queries(spark, named, BAND))))


def _single(lo: str, hi: str) -> str:
    return o.with_(*TERRAIN, "b AS (SELECT min(w_min) AS a, max(w_max) - min(w_min) AS r FROM c)", f"q AS (SELECT {lo} AS lo, {hi} AS hi FROM b)", then=f"SELECT cell_id, round({o.area('coalesce(lo, -1e30)', 'coalesce(hi, 1e30)')}, 6) AS area FROM c, q WHERE w_min <= coalesce(hi, w_min) AND w_max >= coalesce(lo, w_max)")


def _ask(spark, d, share_lo, share_hi, method):
    named, runs = terrain_runs(spark, d)
    lo, hi = bounds(named)
    at = lambda pm: None if pm is None else lo + (hi - lo) * pm // 1000
    return rounded(query.value_query(named, runs, at(share_lo), at(share_hi), method).select("cell_id", "area"), "area")


for _name, _lo, _hi, _method in (("above_query", 600, None, "curve_runs"), ("below_query", None, 400, "cell_index"), ("band_zone_map", 450, 550, "zone_map"), ("band_auto", 480, 500, "auto"), ("band_scan", 450, 550, "full_scan")):
    _sql_end = lambda pm: "NULL" if pm is None else f"a + r * {pm} // 1000"
    _query(_name, _single(_sql_end(_lo), _sql_end(_hi)))(lambda spark, d, a=_lo, b=_hi, m=_method: _ask(spark, d, a, b, m))


def _corner_structs(names: tuple[str, str, str]) -> tuple[str, str, str]:
    at = {"w0": ("ix", "iy"), "w1": ("ix + 1", "iy"), "w2": ("ix + 1", "iy + 1"), "w3": ("ix", "iy + 1")}
    return tuple(f"{{'w': CAST({n} AS DOUBLE), 'x': CAST({at[n][0]} AS DOUBLE), 'y': CAST({at[n][1]} AS DOUBLE)}}" for n in names)


@_query("exact_query", o.with_(*TERRAIN, o.queries(0, 200), then=f"SELECT qid, count(*) AS cells, round(sum({o.isoline('CAST(lo AS DOUBLE)', _corner_structs(('w0', 'w1', 'w2')))} + {o.isoline('CAST(lo AS DOUBLE)', _corner_structs(('w0', 'w2', 'w3')))}), 6) AS iso_len FROM q JOIN c ON w_min <= hi AND w_max >= lo GROUP BY qid"))
def exact_query(spark, d):
    named, runs = terrain_runs(spark, d)
    got = query.estimate(query.by_runs(named, runs, sweep_queries(spark, named, 0)))
    return rounded(got.groupBy("qid").agg(F.count("*").alias("cells"), F.sum("iso_len").alias("iso_len")), "iso_len")


def _two_fifths(lo, hi):
    return lo + (hi - lo) * 400 // 1000, lo + (hi - lo) * 600 // 1000


@_query("two_field_query", o.with_(o.terrain(), o.cells("v", "c1"), "lim AS (SELECT min(w_min) AS a, max(w_max) - min(w_min) AS r FROM c1)",
  then=f"SELECT * FROM (SELECT cell_id, round({o.area('a + r * 400 // 1000', 'a + r * 600 // 1000')}, 5) AS area FROM c1, lim WHERE w_min <= a + r * 600 // 1000 AND w_max >= a + r * 400 // 1000 AND ix % 2 = 0) WHERE area > 0"))
def two_field_query(spark, d):
    """Price band and a checkerboard field on one mesh: the common part is the price's in even columns."""
    price = terrain_cells(spark, d)
    even = mesh.with_interval(price.select("cell_id", "ix", "iy", F.transform("verts", lambda v: F.struct(v["x"], v["y"], (F.col("ix") % 2).alias("w"))).alias("verts")))
    got = query.multi_value_query({"price": price, "even": even}, {"price": _two_fifths(*bounds(price)), "even": (0, 0)})
    return got.select("cell_id", F.round("area", 5).alias("area")).where("area > 0")


@_query("two_field_fishing", o.with_(
    o.terrain(), o.cells("v", "c1"), o.terrain(measure="l_quantity").replace("t0", "s0").replace("t1", "s1").replace("t2", "s2").replace("t3", "s3").replace("t4", "s4").replace("box", "box2").replace("v AS", "u AS"), o.cells("u", "c2"),
    "l1 AS (SELECT min(w_min) AS a, max(w_max) - min(w_min) AS r FROM c1)", "l2 AS (SELECT min(w_min) AS a, max(w_max) - min(w_min) AS r FROM c2)",
    "tf AS (SELECT c1.*, c2.w0 AS w0b, c2.w1 AS w1b, c2.w2 AS w2b, c2.w3 AS w3b, l1.a + l1.r * 400 // 1000 AS lo1, l1.a + l1.r * 600 // 1000 AS hi1, l2.a + l2.r * 400 // 1000 AS lo2, l2.a + l2.r * 600 // 1000 AS hi2 FROM c1 JOIN c2 USING (cell_id), l1, l2)",
    o.split_polygons("tf", ("", "b")), o.clipped([("lo1", "hi1"), ("lo2", "hi2")], 2), then="SELECT cell_id, round(sum(area), 5) AS area FROM po GROUP BY cell_id HAVING round(sum(area), 5) > 0"))
def two_field_fishing(spark, d):
    """The common region of a price band and a quantity band."""
    both = {"price": terrain_cells(spark, d), "quantity": mesh.grid_cells(fields.ship_terrain_qty(spark, d))}
    got = query.multi_value_query(both, {k: _two_fifths(*bounds(c)) for k, c in both.items()})
    return got.select("cell_id", F.round("area", 5).alias("area")).where("area > 0")


@_query("batch_counts", o.with_(*TERRAIN, *[o.queries(pm, 200, name=f"q{i}", first=200 * i) for i, pm in enumerate(workload.SWEEP)], then="SELECT qid, qinterval_pm, count(*) AS candidates FROM (" + " UNION ALL ".join(f"SELECT * FROM q{i}" for i in range(len(workload.SWEEP))) + ") JOIN c ON w_min <= hi AND w_max >= lo GROUP BY 1, 2"))
def batch_counts(spark, d):
    named, runs = terrain_runs(spark, d)
    q = workload.sweep(spark, *bounds(named))
    return query.by_runs(named, runs, q).groupBy("qid", "qinterval_pm").agg(F.count("*").alias("candidates"))


@_query("query_workload", o.with_(*TERRAIN, o.queries(20, 200), then="SELECT qid, qinterval_pm, lo, hi FROM q"))
def query_workload(spark, d):
    return sweep_queries(spark, terrain_cells(spark, d), 20, 200)


@_query("area_split4", o.with_(*TERRAIN, "lim AS (SELECT min(w_min) AS a, max(w_max) - min(w_min) AS r FROM c)", "m AS (SELECT *, (CAST(w0 AS DOUBLE) + w1 + w2 + w3) / 4 AS wc, a + r * 45 // 100 AS lo, a + r * 55 // 100 AS hi FROM c, lim)",
  then="SELECT cell_id, round(" + " + ".join(o.triangle((f"w{i}", f"w{(i + 1) % 4}", "wc"), "lo", "hi", "0.25") for i in range(4)) + ", 6) AS area FROM m WHERE w_min <= hi AND w_max >= lo"))
def area_split4(spark, d):
    cells = terrain_cells(spark, d)
    lo, hi = bounds(cells)
    a, b = lo + (hi - lo) * 45 // 100, lo + (hi - lo) * 55 // 100
    return rounded(interp.with_parts(query.zone_map(cells, a, b).select("cell_id", "verts"), *workload.literal(a, b), "split4").select("cell_id", "area"), "area")


_LOW, _TOP = "(w0 + (CAST(w1 AS DOUBLE) - w0) * ((i + 0.5) / 64))", "(w3 + (CAST(w2 AS DOUBLE) - w3) * ((i + 0.5) / 64))"
_STRIPS = f"list_sum(list_transform(range(64), lambda i: CASE WHEN {_LOW} = {_TOP} THEN CASE WHEN {_LOW} BETWEEN lo AND hi THEN 1.0 ELSE 0.0 END ELSE greatest(least(greatest({_LOW}, {_TOP}), hi) - greatest(least({_LOW}, {_TOP}), lo), 0.0) / abs({_TOP} - {_LOW}) END)) / 64"


@_query("area_bilinear", o.with_(*TERRAIN, "lim AS (SELECT min(w_min) AS a, max(w_max) - min(w_min) AS r FROM c)", "m AS (SELECT *, a + r * 45 // 100 AS lo, a + r * 55 // 100 AS hi FROM c, lim)", then=f"SELECT cell_id, round({_STRIPS}, 5) AS area FROM m WHERE w_min <= hi AND w_max >= lo"))
def area_bilinear(spark, d):
    cells = terrain_cells(spark, d)
    lo, hi = bounds(cells)
    a, b = lo + (hi - lo) * 45 // 100, lo + (hi - lo) * 55 // 100
    return query.zone_map(cells, a, b).select("cell_id", F.round(interp.area_in_band(*workload.literal(a, b), "bilinear"), 5).alias("area"))


def _band(lo, hi):
    return lo + (hi - lo) * 2 // 5, lo + (hi - lo) * 3 // 5


_CORNER = "{{'x': CAST(x{0} AS DOUBLE), 'y': CAST(y{0} AS DOUBLE), 'v0': CAST(w{0} AS DOUBLE)}}"


@_query("region_polygons", o.with_(o.event_triangles(40), "lim AS (SELECT min(w_min) AS a, max(w_max) - min(w_min) AS r FROM c)", "m AS (SELECT *, a + r * 2 // 5 AS lo, a + r * 3 // 5 AS hi FROM c, lim)",
  f"po0 AS (SELECT cell_id, lo, hi, [{', '.join(_CORNER.format(i) for i in range(3))}] AS poly FROM m WHERE w_min <= hi AND w_max >= lo)", o.clipped([("lo", "hi")]), then="SELECT cell_id, CAST(len(poly) AS INTEGER) AS corners, round(area, 2) AS area FROM po WHERE len(poly) >= 3"))
def region_polygons(spark, d):
    """Corners and area of the band's part of each triangle of the events."""
    tin = fields.event_tin(spark, d, 40)
    a, b = _band(*bounds(tin))
    return query.regions_of(query.zone_map(tin, a, b), *workload.literal(a, b)).select("cell_id", F.size("poly").alias("corners"), F.round("area", 2).alias("area"))


@_query("region_text")
def region_text(spark, d):
    """The same parts as well-known text."""
    tin = fields.event_tin(spark, d, 40)
    a, b = _band(*bounds(tin))
    return query.regions_of(query.zone_map(tin, a, b), *workload.literal(a, b)).select("cell_id", regions.wkt().alias("wkt"))


@_query("rectangle_polygons", o.with_(*TERRAIN, "lim AS (SELECT min(w_min) AS a, max(w_max) - min(w_min) AS r FROM c)", "m AS (SELECT *, a + r * 2 // 5 AS lo, a + r * 3 // 5 AS hi FROM c, lim WHERE w_min <= a + r * 3 // 5 AND w_max >= a + r * 2 // 5)",
  o.split_polygons("m"), o.clipped([("lo", "hi")]), then="SELECT cell_id, tri, CAST(len(poly) AS INTEGER) AS corners, round(area, 5) AS area FROM po WHERE len(poly) >= 3"))
def rectangle_polygons(spark, d):
    """Corners and area of the band's parts of each rectangle's two triangles."""
    cells = terrain_cells(spark, d)
    a, b = _band(*bounds(cells))
    return query.regions_of(query.zone_map(cells, a, b), *workload.literal(a, b)).select("cell_id", "tri", F.size("poly").alias("corners"), F.round("area", 5).alias("area"))


def _line_oracle(tri: int, names: tuple[str, str, str]) -> str:
    sorted_ = f"list_sort([{', '.join(_corner_structs(names))}])"
    return f"SELECT cell_id, {tri} AS tri, t, ({sorted_})[1] AS a, ({sorted_})[2] AS b, ({sorted_})[3] AS c FROM m"


_MIX = "CASE WHEN {q}.w > {p}.w THEN {p}.{f} + ({q}.{f} - {p}.{f}) * ((t - {p}.w) / nullif({q}.w - {p}.w, 0)) ELSE {q}.{f} END"
_ENDS = ", ".join(f"round({_MIX.format(p='a', q='c', f=f)}, 5) AS {f}0, round(CASE WHEN t <= b.w THEN {_MIX.format(p='a', q='b', f=f)} ELSE {_MIX.format(p='b', q='c', f=f)} END, 5) AS {f}1" for f in "xy")


@_query("isoline_segments", o.with_(*TERRAIN, "m AS (SELECT *, CAST((SELECT min(w_min) + (max(w_max) - min(w_min)) // 2 FROM c) AS DOUBLE) AS t FROM c WHERE (SELECT min(w_min) + (max(w_max) - min(w_min)) // 2 FROM c) BETWEEN w_min AND w_max)",
  f"li AS ({_line_oracle(0, ('w0', 'w1', 'w2'))} UNION ALL {_line_oracle(1, ('w0', 'w2', 'w3'))})", then=f"SELECT * FROM (SELECT cell_id, tri, {_ENDS} FROM li WHERE t >= a.w AND t <= c.w AND a.w < c.w) WHERE x0 <> x1 OR y0 <> y1"))
def isoline_segments(spark, d):
    """The lines of the middle value."""
    cells = terrain_cells(spark, d)
    lo, hi = bounds(cells)
    t = lo + (hi - lo) // 2
    got = interp.isoline_segments(query.zone_map(cells, t, t).select("cell_id", "verts"), F.lit(t))
    return got.select("cell_id", "tri", *[F.round(c, 5).alias(c) for c in ("x0", "y0", "x1", "y1")]).where("x0 <> x1 OR y0 <> y1")


@_query("tin_band", o.with_(o.event_triangles(40), "lim AS (SELECT min(w_min) AS a, max(w_max) - min(w_min) AS r FROM c)", "m AS (SELECT *, a + r * 2 // 5 AS lo, a + r * 3 // 5 AS hi FROM c, lim)",
  then="SELECT cell_id, round(" + o.triangle(("w0", "w1", "w2"), "lo", "hi", "(abs((x1 - x0) * (y2 - y0) - (x2 - x0) * (y1 - y0)) / 2.0)") + ", 3) AS area FROM m WHERE w_min <= hi AND w_max >= lo"))
def tin_band(spark, d):
    tin = fields.event_tin(spark, d, 40)
    lo, hi = bounds(tin)
    a, b = lo + (hi - lo) * 2 // 5, lo + (hi - lo) * 3 // 5
    return query.zone_map(tin, a, b).select("cell_id", F.round(interp.area_in_band(*workload.literal(a, b)), 3).alias("area"))


@_query("tin_runs_answer", o.with_(o.event_triangles(40), o.queries(BAND, 200), then="SELECT qid, count(*) AS cells FROM q JOIN c ON w_min <= hi AND w_max >= lo GROUP BY qid"))
def tin_runs_answer(spark, d):
    named, runs = tin_runs(spark, d)
    return query.by_runs(named, runs, sweep_queries(spark, named, BAND)).groupBy("qid").agg(F.count("*").alias("cells"))


def _points(step: float):
    return lambda spark: spark.range(400).select(F.col("id").alias("pid"), ((F.col("id") * 37 % 600) / 10.0).alias("x"), ((F.col("id") * 53 % 610) / 10.0).alias("y"))


@_query("position_query_grid", o.with_(*TERRAIN, "p AS (SELECT i AS pid, (i * 37 % 600) / 10.0 AS px, (i * 53 % 610) / 10.0 AS py FROM range(400) t(i))",
  "m AS (SELECT pid, cell_id, px - ix AS u, py - iy AS t, w0, w1, w2, w3 FROM p JOIN c ON px BETWEEN ix AND ix + 1 AND py BETWEEN iy AND iy + 1)",
  then="SELECT pid, round(max_by(CASE WHEN t <= u THEN w0 + u * (w1 - w0) + t * (w2 - w1) ELSE w0 + u * (w2 - w3) + t * (w3 - w0) END, cell_id), 4) AS value FROM m GROUP BY pid"))
def position_query_grid(spark, d):
    return query.value_at_points(terrain_cells(spark, d), _points(0.1)(spark)).select("pid", F.round("value", 4).alias("value"))


@_query("position_query_bilinear", ORACLES["position_query_grid"].replace("CASE WHEN t <= u THEN w0 + u * (w1 - w0) + t * (w2 - w1) ELSE w0 + u * (w2 - w3) + t * (w3 - w0) END", "w0 * (1 - u) * (1 - t) + w1 * u * (1 - t) + w2 * u * t + w3 * (1 - u) * t"))
def position_query_bilinear(spark, d):
    return query.value_at_points(terrain_cells(spark, d), _points(0.1)(spark), "bilinear").select("pid", F.round("value", 4).alias("value"))


for _kind, _value in (("split4", "CASE WHEN t <= u AND t <= 1 - u THEN w0 + u * (w1 - w0) + t * (2 * wc - w0 - w1) WHEN t <= u THEN w1 + t * (w2 - w1) + (1 - u) * (2 * wc - w1 - w2) WHEN t >= 1 - u THEN w3 + u * (w2 - w3) + (1 - t) * (2 * wc - w2 - w3) ELSE w0 + t * (w3 - w0) + u * (2 * wc - w0 - w3) END"),
                      ("nearest", "CASE WHEN u < 0.5 AND t < 0.5 THEN w0 WHEN t < 0.5 THEN w1 WHEN u < 0.5 THEN w3 ELSE w2 END")):
    _query(f"position_query_{_kind}", ORACLES["position_query_grid"].replace("CASE WHEN t <= u THEN w0 + u * (w1 - w0) + t * (w2 - w1) ELSE w0 + u * (w2 - w3) + t * (w3 - w0) END", f"CAST({_value} AS DOUBLE)").replace("w0, w1, w2, w3 FROM p JOIN", "w0, w1, w2, w3, (w0 + w1 + w2 + w3) / 4.0 AS wc FROM p JOIN"))(
        lambda spark, d, k=_kind: query.value_at_points(terrain_cells(spark, d), _points(0.1)(spark), k).select("pid", F.round(F.col("value").cast("double"), 4).alias("value")))


_SIDE = "((x{b} - x{a}) * (py - y{a}) - (px - x{a}) * (y{b} - y{a}))"
_S = [_SIDE.format(a=a, b=b) for a, b in ((0, 1), (1, 2), (2, 0))]


@_query("position_query_tin", o.with_(o.event_triangles(40), "p AS (SELECT i AS pid, (i * 7919 % 60000) + 2000 AS px, (i * 104729 % 60000) + 2000 AS py FROM range(300) t(i))",
  then=f"SELECT pid, min(cell_id) AS cell_id FROM p JOIN c ON (({_S[0]} >= 0 AND {_S[1]} >= 0 AND {_S[2]} >= 0) OR ({_S[0]} <= 0 AND {_S[1]} <= 0 AND {_S[2]} <= 0)) GROUP BY pid"))
def position_query_tin(spark, d):
    p = spark.range(300).select(F.col("id").alias("pid"), (F.col("id") * 7919 % 60000 + 2000).alias("x"), (F.col("id") * 104729 % 60000 + 2000).alias("y"))
    return query.value_in_triangles(fields.event_tin(spark, d, 40), p, 4096).select("pid", "cell_id")


@_query("approx_bounds", o.with_(*RUNS, "lim AS (SELECT min(w_min) AS a, max(w_max) - min(w_min) AS r FROM s)", then="SELECT run_id, n_cells, w_min >= a + r * 4 // 10 AND w_max <= a + r * 6 // 10 AS sure FROM s, lim WHERE w_min <= a + r * 6 // 10 AND w_max >= a + r * 4 // 10"))
def approx_bounds(spark, d):
    _, runs = terrain_runs(spark, d)
    lo, hi = bounds(runs)
    return query.approx_regions(runs, lo + (hi - lo) * 4 // 10, lo + (hi - lo) * 6 // 10)


@_query("approx_area", o.with_(*RUNS, "lim AS (SELECT min(w_min) AS a, max(w_max) - min(w_min) AS r FROM s)", then="SELECT CAST(sum(CASE WHEN w_min >= a + r * 4 // 10 AND w_max <= a + r * 6 // 10 THEN n_cells ELSE 0 END) AS DOUBLE) AS least, CAST(sum(n_cells) AS DOUBLE) AS most FROM s, lim WHERE w_min <= a + r * 6 // 10 AND w_max >= a + r * 4 // 10"))
def approx_area(spark, d):
    """Bounds of the answer's area from runs alone."""
    runs = subfields.summarise(terrain_runs(spark, d)[0], extra=("area",), area=interp.cell_area())
    lo, hi = bounds(runs)
    return query.approx_area(runs, lo + (hi - lo) * 4 // 10, lo + (hi - lo) * 6 // 10)


_REGION = [*TERRAIN, "lim AS (SELECT min(w_min) AS a, max(w_max) - min(w_min) AS r FROM c)", f"an AS (SELECT cell_id, ix, iy, w_min, w_max, {o.area('a + r * 60 // 100', '1e30')} AS area FROM c, lim WHERE w_max >= a + r * 60 // 100)",
           f"re(cell_id, region_id) AS (SELECT cell_id, cell_id FROM an UNION SELECT an.cell_id, re.region_id FROM re JOIN an ON an.cell_id IN (re.cell_id + 1, re.cell_id - 1, re.cell_id + {o.ROW}, re.cell_id - {o.ROW}))",
           "lb AS (SELECT cell_id, min(region_id) AS region_id FROM re GROUP BY cell_id)"]


def _regions(spark, d):
    cells = terrain_cells(spark, d)
    lo, hi = bounds(cells)
    a = lo + (hi - lo) * 60 // 100
    answers = written(interp.with_parts(query.zone_map(cells, a, None).select(F.lit(0).alias("qid"), "cell_id", "verts"), *workload.literal(a, None)).drop("verts"), "answers")
    return cells, answers, regions.dissolve(answers, regions.lattice_links(answers))


@_query("region_components", o.with_(*_REGION, then="SELECT cell_id, region_id FROM lb"))
def region_components(spark, d):
    return _regions(spark, d)[2].select("cell_id", "region_id")


@_query("region_summary", o.with_(*_REGION, then="SELECT region_id, count(*) AS cells, round(sum(area), 5) AS area, min(ix) AS x_min, max(ix) AS x_max, min(iy) AS y_min, max(iy) AS y_max, round(avg((w_min + w_max) / 2.0), 4) AS mid FROM lb JOIN an USING (cell_id) GROUP BY region_id"))
def region_summary(spark, d):
    cells, answers, labelled = _regions(spark, d)
    return regions.summary(labelled, answers, cells).select("region_id", "cells", F.round("area", 5).alias("area"), "x_min", "x_max", "y_min", "y_max", F.round("mid", 4).alias("mid"))


# -- measures -------------------------------------------------------------------------------------------


@_query("selectivity", o.with_(*TERRAIN, o.queries(BAND, 200), then="SELECT qid, count(*) AS answer_cells, count(*) * 1000000 // (SELECT count(*) FROM c) AS sel_cells_ppm FROM q JOIN c ON w_min <= hi AND w_max >= lo GROUP BY qid"))
def selectivity(spark, d):
    cells = terrain_cells(spark, d)
    return measures.selectivity(query.full_scan(cells, sweep_queries(spark, cells, BAND)), cells)


@_query("selectivity_area", o.with_(*TERRAIN, o.queries(BAND, 200), then=f"SELECT qid, round(sum({o.area()}) / (SELECT count(*) FROM c), 6) AS sel_area FROM q JOIN c ON w_min <= hi AND w_max >= lo GROUP BY qid"))
def selectivity_area(spark, d):
    cells = terrain_cells(spark, d)
    total = cells.agg(F.sum(interp.cell_area())).first()[0]
    return rounded(measures.area_selectivity(query.estimate(query.full_scan(cells, sweep_queries(spark, cells, BAND))), total), "sel_area")


def _pages_oracle(pm: int = 20, n: int = 200, steps: tuple[int, ...] | None = None, before: list[str] | None = None) -> str:
    trees = [RUN_TREE, o.tree("(SELECT cell_id AS entry_id, w_min, w_max FROM r)", FAN_CELLS, "m")]
    visit = lambda t: f"(SELECT qid, count(*) AS node_pages FROM q JOIN {t} ON w_min <= hi AND w_max >= lo GROUP BY qid)"
    meets = "w_min <= hi AND w_max >= lo"
    return o.with_(*(before or RUNS), *trees, o.many_queries(steps, n, "r") if steps else o.queries(pm, n, "r"), then=f"""
      SELECT 'curve_runs' AS method, qid, node_pages + pages AS pages FROM {visit('n')} JOIN (SELECT qid, count(DISTINCT g.rank // 64) AS pages FROM q JOIN s ON {meets} JOIN g USING (run_id) GROUP BY qid) USING (qid)
      UNION ALL SELECT 'curve_runs_unbuffered', qid, node_pages + pages FROM {visit('n')} JOIN (SELECT qid, CAST(sum(ptr_end // 64 - ptr_start // 64 + 1) AS BIGINT) AS pages FROM q JOIN s ON {meets} GROUP BY qid) USING (qid)
      UNION ALL SELECT 'cell_index', qid, node_pages + pages FROM {visit('m')} JOIN (SELECT qid, count(DISTINCT rank // 64) AS pages FROM q JOIN r ON {meets} GROUP BY qid) USING (qid)
      UNION ALL SELECT 'cell_index_unbuffered', qid, node_pages + pages FROM {visit('m')} JOIN (SELECT qid, count(*) AS pages FROM q JOIN r ON {meets} GROUP BY qid) USING (qid)
      UNION ALL SELECT 'full_scan', qid, (SELECT (count(*) + 63) // 64 FROM r) FROM q""")


def page_table(spark, named: DataFrame, runs: DataFrame, queries: DataFrame) -> DataFrame:
    """M4 of the methods: method, qid, pages; queries that touch nothing but the root have no data pages."""
    placed, nodes = (written(x, "tree") for x in itree.pack(run_entries(runs), FAN_RUNS))
    hits, visits = itree.search(placed, nodes, queries, FAN_RUNS)
    hits = written(hits, "hits")
    span = hits.select("qid", F.col("entry_id").alias("run_id")).join(named.select("run_id", "rank"), "run_id")
    entries, tree = (written(x, "tree") for x in itree.pack(cell_entries(named), FAN_CELLS))
    cell_hits, cell_visits = itree.search(entries, tree, queries, FAN_CELLS)
    single = written(cell_hits.select("qid", F.col("ptr_start").alias("rank")), "hits")
    unbuffered = visits.groupBy("qid").agg(F.sum("n").alias("k")).join(measures.run_pages(hits), "qid").select("qid", (F.col("k") + F.col("data_pages")).alias("pages"))
    out = [("curve_runs", measures.pages(span, visits)), ("curve_runs_unbuffered", unbuffered), ("cell_index", measures.pages(single, cell_visits)), ("cell_index_unbuffered", measures.pages(single, cell_visits, buffered=False)),
           ("full_scan", queries.select("qid", F.lit((named.count() + 63) // 64).cast("long").alias("pages")))]
    total = None
    for name, t in out:
        t = t.select(F.lit(name).alias("method"), "qid", "pages")
        total = t if total is None else total.unionByName(t)
    return total


@_query("pages_by_method", _pages_oracle())
def pages_by_method(spark, d):
    named, runs = terrain_runs(spark, d)
    return page_table(spark, named, runs, sweep_queries(spark, named, 20))


def page_points(spark, named: DataFrame, runs: DataFrame, steps: tuple[int, ...], n: int) -> DataFrame:
    """M4 by interval length and method: qinterval_pm, method, pages of n queries together."""
    q = workload.sweep(spark, *bounds(named), n, steps)
    return page_table(spark, named, runs, q).join(q.select("qid", "qinterval_pm"), "qid").groupBy("qinterval_pm", "method").agg(F.sum("pages").alias("pages"))


def speedups(points: DataFrame, *keys: str) -> DataFrame:
    """M2 on pages: by keys and method, pages of the scan over the method's."""
    scan = points.where("method = 'full_scan'").select(*keys, F.col("pages").alias("_scan"))
    return points.where("method <> 'full_scan'").join(scan, list(keys)).select(*keys, "method", F.round(F.col("_scan") / F.col("pages"), 4).alias("factor"))


def _points_oracle(steps: tuple[int, ...], n: int, before: list[str] | None = None) -> str:
    """SELECT of qinterval_pm, method, pages."""
    body = _pages_oracle(steps=steps, n=n, before=before)
    head, rest = body.rsplit("\n      SELECT 'curve_runs' AS method", 1)
    return f"{head},\n pt AS (SELECT 'curve_runs' AS method{rest})\n SELECT qinterval_pm, method, CAST(sum(pages) AS BIGINT) AS pages FROM pt JOIN q USING (qid) GROUP BY 1, 2"


_SPEED = "SELECT {k}, p.method, round(s.pages / CAST(p.pages AS DOUBLE), 4) AS factor FROM pts p JOIN pts s USING ({k}) WHERE s.method = 'full_scan' AND p.method <> 'full_scan'"


@_query("speedup_pages", f"WITH pts AS ({_points_oracle(workload.SWEEP, 20)}) " + _SPEED.format(k="qinterval_pm"))
def speedup_pages(spark, d):
    """Terrain, all seven interval lengths, by method."""
    return speedups(page_points(spark, *terrain_runs(spark, d), workload.SWEEP, 20), "qinterval_pm")


ROUGH, LENGTHS = (0.2, 0.8), (0, 20, 100)
_FRACTAL_POINTS = " UNION ALL ".join(f"SELECT {int(h * 10)} AS h10, * FROM ({_points_oracle(LENGTHS, 10, [o.fractal(5, h), o.cells(), o.hilbert(5), o.ranked(), o.greedy(), o.runs()])})" for h in ROUGH)


def _fractal_points(spark, d) -> DataFrame:
    total = None
    for h in ROUGH:
        named = written(subfields.curve_runs(written(order.along_curve(fractal_cells(spark, d, h), 5), "ranked")), "named")
        own = page_points(spark, named, subfields.summarise(named), LENGTHS, 10).withColumn("h10", F.lit(int(h * 10)))
        total = own if total is None else total.unionByName(own)
    return total.select("h10", "qinterval_pm", "method", "pages")


@_query("fractal_pages", _FRACTAL_POINTS)
def fractal_pages(spark, d):
    """A rough and a smooth fractal of 1,024 cells from the same corners: pages by method and interval length."""
    return _fractal_points(spark, d)


@_query("stability", f"WITH pts AS ({_FRACTAL_POINTS}), sp AS ({_SPEED.format(k='h10, qinterval_pm')}) SELECT method, round(max(factor) / min(factor), 3) AS spread FROM sp GROUP BY method")
def stability(spark, d):
    """Largest over smallest factor of each method over roughness and interval length."""
    return speedups(_fractal_points(spark, d), "h10", "qinterval_pm").groupBy("method").agg(F.round(F.max("factor") / F.min("factor"), 3).alias("spread"))


@_query("crossover", f"WITH pts AS ({_FRACTAL_POINTS}), sp AS ({_SPEED.format(k='h10, qinterval_pm')}) SELECT h10, qinterval_pm, method, factor < 1 AS loses FROM sp")
def crossover(spark, d):
    """Where a method reads more pages than the scan."""
    return speedups(_fractal_points(spark, d), "h10", "qinterval_pm").select("h10", "qinterval_pm", "method", (F.col("factor") < 1).alias("loses"))


PAGE, BLOCK = 64, 10
_READ = (0, 20, 100)
_MEETS = "w_min <= hi AND w_max >= lo"
_PAGED = f"pg AS (SELECT rank // {PAGE} AS page, min(rank) AS r0, max(rank) AS r1, min(w_min) AS w_min, max(w_max) AS w_max, count(*) AS n FROM r GROUP BY 1)"


@_query("rows_read_by_method", o.with_(*RUNS, _PAGED, o.many_queries(_READ, 4, "r"), f"an AS (SELECT qid, count(*) AS answers FROM q JOIN r ON {_MEETS} GROUP BY qid)", then=f"""
  SELECT qid, qinterval_pm, method, answers, CAST(coalesce(rows_read, 0) AS BIGINT) AS rows_read FROM q JOIN an USING (qid) JOIN (
    SELECT 'curve_runs' AS method, qid, (SELECT sum(n) FROM pg WHERE {_MEETS} AND EXISTS (SELECT 1 FROM s WHERE s.w_min <= q.hi AND s.w_max >= q.lo AND s.ptr_start <= pg.r1 AND s.ptr_end >= pg.r0)) AS rows_read FROM q
    UNION ALL SELECT 'cell_index', qid, (SELECT sum(n) FROM pg WHERE EXISTS (SELECT 1 FROM r WHERE r.w_min <= q.hi AND r.w_max >= q.lo AND r.rank // {PAGE} = pg.page)) FROM q
    UNION ALL SELECT 'full_scan', qid, (SELECT count(*) FROM r) FROM q) USING (qid)"""))
def rows_read_by_method(spark, d):
    """Rows that Spark's scans of the stored terrain give out for single queries by each method (pages of
    64 cells), and cells found."""
    stored = stored_terrain(spark, d, cell_tree=True)
    out = []
    for q in workload.sweep(spark, *bounds(stored.runs), 4, _READ).orderBy("qid").collect():
        for method in ("curve_runs", "cell_index", "full_scan"):
            got, rows, _ = measures.scans(stored.candidates(q.lo, q.hi, method).select("cell_id"))
            if len(got):
                out.append((q.qid, q.qinterval_pm, method, len(got), rows))
    return spark.createDataFrame(out, "qid int, qinterval_pm int, method string, answers long, rows_read long")


@_query("candidates", o.with_(*TERRAIN, o.queries(BAND, 200), then=f"SELECT qid, count(*) AS candidates, count(*) - count(*) FILTER (WHERE {o.area()} > 0) AS false_candidates FROM q JOIN c ON w_min <= hi AND w_max >= lo GROUP BY qid"))
def candidates(spark, d):
    cells = terrain_cells(spark, d)
    got = query.full_scan(cells, sweep_queries(spark, cells, BAND))
    return measures.precision(got, query.estimate(got))


@_query("missed_cells", o.with_(*TERRAIN, o.queries(BAND, 200), then="SELECT qid, count(*) AS scanned, count(*) AS indexed, CAST(0 AS BIGINT) AS missed FROM q JOIN c ON w_min <= hi AND w_max >= lo GROUP BY qid"))
def missed_cells(spark, d):
    named, runs = terrain_runs(spark, d)
    q = sweep_queries(spark, named, BAND)
    return measures.found_and_missed(query.full_scan(named, q), query.by_runs(named, runs, q))


@_query("interval_stats", o.with_(*RUNS, then="SELECT 'cells' AS what, count(*) AS n, min((w_max - w_min) * 2 + 2) AS smallest, max((w_max - w_min) * 2 + 2) AS largest, CAST(sum((w_max - w_min) * 2 + 2) AS BIGINT) AS total, round(avg((w_max - w_min) * 2 + 2), 4) AS mean, quantile_disc((w_max - w_min) * 2 + 2, 0.5) AS p50, quantile_disc((w_max - w_min) * 2 + 2, 0.95) AS p95 FROM r UNION ALL SELECT 'runs', count(*), min((w_max - w_min) * 2 + 2), max((w_max - w_min) * 2 + 2), CAST(sum((w_max - w_min) * 2 + 2) AS BIGINT), round(avg((w_max - w_min) * 2 + 2), 4), quantile_disc((w_max - w_min) * 2 + 2, 0.5), quantile_disc((w_max - w_min) * 2 + 2, 0.95) FROM s"))
def interval_stats(spark, d):
    named, runs = terrain_runs(spark, d)
    return measures.interval_sizes(named).withColumn("what", F.lit("cells")).unionByName(measures.interval_sizes(runs).withColumn("what", F.lit("runs"))).withColumn("mean", F.round("mean", 4))


@_query("run_costs", o.with_(*RUNS, then="SELECT run_id, (w_max - w_min) * 2 + 3 AS p, round(((w_max - w_min) * 2 + 3) / CAST(si AS DOUBLE), 6) AS cost FROM s"))
def run_costs(spark, d):
    return rounded(measures.run_costs(terrain_runs(spark, d)[1]).select("run_id", "p", "cost"), "cost")


@_query("run_lengths", o.with_(*RUNS, then="SELECT count(*) AS runs, CAST(sum(n_cells) AS BIGINT) AS cells, max(n_cells) AS longest FROM s"))
def run_lengths(spark, d):
    return measures.run_lengths(terrain_runs(spark, d)[1])


@_query("predicted_hits", o.with_(*RUNS, o.queries(BAND, 200, "r"), then="SELECT round((SELECT sum(least(1.0, (w_max - w_min + l) / CAST(r + l AS DOUBLE))) FROM s, qb), 6) AS predicted, round((SELECT count(*) FROM q JOIN s ON w_min <= hi AND w_max >= lo) / 200.0, 6) AS measured"))
def predicted_hits(spark, d):
    named, runs = terrain_runs(spark, d)
    lo, hi = bounds(named)
    return rounded(measures.predicted_hits(runs, sweep_queries(spark, named, BAND), hi - lo, (hi - lo) * BAND // 1000), "predicted", "measured")


@_query("curve_clusters", o.with_(*RANKED, "bx AS (SELECT CAST(i AS INTEGER) AS bid, (i * 17) % 50 AS x0, (i * 17) % 50 + 7 AS x1, (i * 29) % 50 AS y0, (i * 29) % 50 + 7 AS y1 FROM range(60) t(i))",
  "ga AS (SELECT bid, rank - lag(rank) OVER (PARTITION BY bid ORDER BY rank) AS gap FROM bx JOIN r ON ix BETWEEN x0 AND x1 AND iy BETWEEN y0 AND y1)", then="SELECT bid, CAST(sum(CASE WHEN gap = 1 THEN 0 ELSE 1 END) AS BIGINT) AS clusters FROM ga GROUP BY bid"))
def curve_clusters(spark, d, curve="hilbert"):
    i = F.col("id")
    boxes = spark.range(60).select(i.cast("int").alias("bid"), (i * 17 % 50).alias("x0"), (i * 17 % 50 + 7).alias("x1"), (i * 29 % 50).alias("y0"), (i * 29 % 50 + 7).alias("y1"))
    return measures.curve_clusters(terrain_ranked(spark, d, curve), boxes)


_BOXES = "bx AS (SELECT CAST(i AS INTEGER) AS bid, (i * 17) % 50 AS x0, (i * 17) % 50 + 7 AS x1, (i * 29) % 50 AS y0, (i * 29) % 50 + 7 AS y1 FROM range(60) t(i))"
for _curve, _key in (("zorder", o.zkey(BITS)), ("rowmajor", f"iy * {1 << BITS} + ix")):
    _query(f"curve_clusters_{_curve}", o.with_(*TERRAIN, o.keyed_by(_key), o.ranked(), _BOXES, "ga AS (SELECT bid, rank - lag(rank) OVER (PARTITION BY bid ORDER BY rank) AS gap FROM bx JOIN r ON ix BETWEEN x0 AND x1 AND iy BETWEEN y0 AND y1)", then="SELECT bid, CAST(sum(CASE WHEN gap = 1 THEN 0 ELSE 1 END) AS BIGINT) AS clusters FROM ga GROUP BY bid"))(
        lambda spark, d, c=_curve: curve_clusters(spark, d, c))


@_query("method_cube", o.with_(_pages_oracle()[len("WITH RECURSIVE "):].rsplit("\n      SELECT 'curve_runs' AS method", 1)[0].rstrip(), "pt AS (SELECT 'curve_runs' AS method" + _pages_oracle().rsplit("\n      SELECT 'curve_runs' AS method", 1)[1] + ")", then="SELECT method, qid // 10 AS part, CAST(sum(pages) AS BIGINT) AS pages, count(*) AS queries FROM pt GROUP BY CUBE (method, qid // 10)"))
def method_cube(spark, d):
    return pages_by_method(spark, d).withColumn("part", F.call_function("div", F.col("qid"), F.lit(10)).cast("int")).cube("method", "part").agg(F.sum("pages").alias("pages"), F.count("*").alias("queries"))


# -- generated fields -----------------------------------------------------------------------------------


def fractal_cells(spark, d, roughness: float, k: int = 5) -> DataFrame:
    return mesh.grid_cells(fields.fractal(spark, k, roughness, fields.order_noise(spark, d)))


for _h in (0.2, 0.8):
    _query(f"fractal_h0{int(_h * 10)}", o.with_(o.fractal(5, _h), o.cells(), then="SELECT cell_id, w0, w1, w2, w3, w_min, w_max FROM c"))(lambda spark, d, h=_h: corners(fractal_cells(spark, d, h)))


@_query("fractal_interval_sizes", "WITH " + ", ".join(f"z{i} AS ({o.with_(o.fractal(5, h), o.cells(), then=f'SELECT {int(h * 10)} AS h10, CAST(sum(w_max - w_min) AS BIGINT) AS total FROM c')})" for i, h in enumerate((0.2, 0.8))) + " SELECT * FROM z0 UNION ALL SELECT * FROM z1")
def fractal_interval_sizes(spark, d):
    one = lambda h: fractal_cells(spark, d, h).agg(F.lit(int(h * 10)).alias("h10"), F.sum(F.col("w_max") - F.col("w_min")).alias("total"))
    return one(0.2).unionByName(one(0.8))


@_query("monotone_query", o.with_(o.PLANE, o.cells(), o.queries(BAND, 200), then=f"SELECT qid, count(*) AS cells, round(sum({o.area()}), 6) AS area FROM q JOIN c ON w_min <= hi AND w_max >= lo GROUP BY qid"))
def monotone_query(spark, d):
    ranked = written(order.along_curve(mesh.grid_cells(fields.qty_plane(spark, d)), BITS), "ranked")
    named = written(subfields.curve_runs(ranked), "named")
    return totals(query.estimate(query.by_runs(named, subfields.summarise(named), sweep_queries(spark, named, BAND))))


@_query("monotone_picture", o.with_(o.PLANE, "u AS (SELECT * FROM v WHERE x <= 33 AND y <= 33)", o.cells("u"), o.hilbert(BITS), o.ranked(), o.greedy(), then="SELECT ix, iy, w_min, w_max, run_id FROM g"))
def monotone_picture(spark, d):
    """32 x 32 cells of the monotone field with their runs."""
    v = fields.qty_plane(spark, d).where("x <= 33 AND y <= 33")
    return subfields.curve_runs(written(order.along_curve(mesh.grid_cells(v), BITS), "ranked")).select("ix", "iy", "w_min", "w_max", "run_id")


_TIN_RUNS = [o.event_triangles(40), "cq AS (SELECT * REPLACE ((ix * 4096) // 196608 AS ix, (iy * 4096) // 196608 AS iy) FROM c)", o.hilbert(12, "cq"), o.ranked(), o.greedy(), o.runs()]


def tin_runs(spark, d, bins: int = 40) -> tuple[DataFrame, DataFrame]:
    """(triangles with run_id, runs) of the events."""
    side = lambda c: curves.quantise(F.col(c), 0, 3 * 65536 - 1, 12)
    named = written(subfields.curve_runs(written(order.along_curve(fields.event_tin(spark, d, bins), 12, "hilbert", side("ix"), side("iy")), "ranked")), "tin")
    return named, subfields.summarise(named)


@_query("tin_by_method", _points_oracle(LENGTHS, 20, _TIN_RUNS))
def tin_by_method(spark, d):
    """Pages of every method on the triangles of the events."""
    return page_points(spark, *tin_runs(spark, d), LENGTHS, 20)


@_query("noise_above", o.with_(o.event_triangles(40), "lim AS (SELECT min(w_min) + (max(w_max) - min(w_min)) * 7 // 10 AS lo FROM c)",
  then="SELECT cell_id, round(" + o.triangle(("w0", "w1", "w2"), "lo", "1e30", "(abs((x1 - x0) * (y2 - y0) - (x2 - x0) * (y1 - y0)) / 2.0)") + ", 2) AS area FROM c, lim WHERE w_max >= lo"))
def noise_above(spark, d):
    """Where the events' value is above a threshold, by runs."""
    named, runs = tin_runs(spark, d)
    lo, hi = bounds(named)
    return query.value_query(named, runs, lo + (hi - lo) * 7 // 10, None, "curve_runs").select("cell_id", F.round("area", 2).alias("area"))


# -- streams and storage --------------------------------------------------------------------------------


@_query("stream_snapshot", """SELECT date_trunc('day', ts) AS snapshot_ts, user_id % 16 AS x, count(*) AS n,
  CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) // count(*) AS value FROM events GROUP BY 1, 2""")
def stream_snapshot(spark, d):
    """The snapshot rule on the table; tests hold the stream against it."""
    return stream.snapshots(table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))).withColumn("snapshot_ts", F.col("snapshot_ts").cast("timestamp_ntz"))


@_query("standing_queries", "SELECT qid, event_id, user_id, ts, CAST(round(value * 100) AS BIGINT) AS w FROM events, (VALUES (1, 0, 500), (2, 9000, 20000)) q(qid, lo, hi) WHERE CAST(round(value * 100) AS BIGINT) BETWEEN lo AND hi")
def standing_queries(spark, d):
    q = spark.createDataFrame([(1, 0, 500), (2, 9000, 20000)], "qid int, lo long, hi long")
    return stream.watch(table(spark, d, "events"), q)


@_query("stream_bursts", """SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS "end", count(*) AS n FROM (
  SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM (
    SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s""")
def stream_bursts(spark, d):
    """The session rule on the table; samples exactly a gap apart belong together."""
    got = stream.bursts(table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp")))
    return got.select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), F.col("end").cast("timestamp_ntz").alias("end"), "n")


def stored_terrain(spark, d, **how) -> storage.Field:
    """The terrain written in pages of 64 cells and folders of 1,024, and opened."""
    cells = written(terrain_cells(spark, d), "cells")
    path = f"{shared_root(spark)}/fieldindex/field-{uuid.uuid4().hex}"
    storage.write_field(cells, path, model.FieldMeta(BITS, *bounds(cells)), block_bits=BLOCK, page_rows=PAGE, **how)
    return storage.read_field(spark, path)


@_query("stored_field_answer", _single("a + r * 450 // 1000", "a + r * 550 // 1000"))
def stored_field_answer(spark, d):
    """One query on the stored field, which reads the pages of the runs hit."""
    stored = stored_terrain(spark, d)
    lo, hi = bounds(stored.runs)
    return rounded(stored.value_query(lo + (hi - lo) * 450 // 1000, lo + (hi - lo) * 550 // 1000).select("cell_id", "area"), "area")


@_query("stored_field_batch", _answer_oracle(BAND))
def stored_field_batch(spark, d):
    """A batch on the stored field: folders without a hit are left out."""
    stored = stored_terrain(spark, d)
    return totals(query.estimate(stored.batch(sweep_queries(spark, stored.runs, BAND))))


@_query("rebuilt_blocks", o.with_(*RANKED, "r2 AS (SELECT * REPLACE (CASE WHEN rank % 997 = 5 THEN w_min - 300000 ELSE w_min END AS w_min, CASE WHEN rank % 997 = 5 THEN w_max + 300000 ELSE w_max END AS w_max) FROM r)", o.greedy(source="r2", block="rank >> 6"), o.runs(), then="SELECT * FROM s"))
def rebuilt_blocks(spark, d):
    """New values for some cells; only their blocks are folded again."""
    old = written(subfields.curve_runs(terrain_ranked(spark, d), mode="block", block_bits=6), "named")
    changed = old.where("rank % 997 = 5").select("rank", (F.col("w_min") - 300000).alias("w_min"), (F.col("w_max") + 300000).alias("w_max"))
    return subfields.summarise(storage.rebuild_blocks(old, changed, 6)).select(RUN_COLUMNS)
