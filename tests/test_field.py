"""The paper's arguments as tests: worked example, invariants, equal answers of all methods."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from fieldindex import model
from fieldindex.functions import curves, interp
from fieldindex.functions.sql import register
from fieldindex.operators import itree, mesh, order, query, rangejoin, regions, subfields
from fieldindex.plans import catalogue, measures, workload
from fieldindex.sources import fields, storage, tables
from fieldindex.streaming import stream


def plain_runs(lo, hi, m):
    """The greedy rule with fractions, sequentially."""
    from fractions import Fraction as Q

    starts, a, b, si = [], None, None, 0
    for i, (x, y) in enumerate(zip(lo, hi)):
        size = m.size(x, y)
        if a is not None:
            na, nb = min(a, x), max(b, y)
            if Q(m.probability(a, b), si) > Q(m.probability(na, nb), si + size):
                a, b, si = na, nb, si + size
                continue
        a, b, si = x, y, size
        starts.append(i)
    return starts


def ranked(spark, lo, hi):
    return spark.createDataFrame([(i, i, int(a), int(b)) for i, (a, b) in enumerate(zip(lo, hi))], "cell_id long, rank long, w_min long, w_max long")


@pytest.fixture(scope="module")
def named(spark):
    rng = np.random.default_rng(1)
    n = 17
    h = np.add.outer(np.arange(n), np.arange(n)) * 10 + rng.integers(0, 25, (n, n))
    v = spark.createDataFrame([(x, y, int(h[x, y])) for x in range(n) for y in range(n)], "x long, y long, w long")
    cells = tables.written(order.along_curve(mesh.grid_cells(v), 4), "t")
    return tables.written(subfields.curve_runs(cells), "t")


def test_worked_example_and_ties():
    m = model.worked_example()
    lo, hi = [20, 21, 25, 28, 38], [30, 30, 35, 40, 50]
    assert all(subfields.fold(lo, hi, subfields.CostRule(x))[0] == [0, 4] for x in (m, model.printed()))
    assert not m.lowers(0, 0, 1, 1, 1)  # 1/1 and 2/2 tie: a tie cuts
    assert m.size(7, 7) == 1


@pytest.mark.parametrize("kind", ["walk", "noise", "constant", "steps"])
def test_exact_runs_do_not_depend_on_blocks(spark, kind):
    rng = np.random.default_rng(3)
    n = 700
    lo = {"walk": np.cumsum(rng.integers(-3, 4, n)), "noise": rng.integers(0, 900, n), "constant": np.zeros(n, int), "steps": np.arange(n) // 90 * 50}[kind]
    hi = lo + (0 if kind == "constant" else rng.integers(0, 6, n))
    m = model.printed()
    want = plain_runs(lo.tolist(), hi.tolist(), m)
    for bits in (3, 6, 20):
        got = subfields.curve_runs(ranked(spark, lo, hi).repartition(5), m, block_bits=bits)
        assert sorted(r.run_id for r in got.select("run_id").distinct().collect()) == want
        limited = subfields.threshold_runs(ranked(spark, lo, hi), 25, block_bits=bits)
        assert sorted(r.run_id for r in limited.select("run_id").distinct().collect()) == subfields.fold(lo.tolist(), hi.tolist(), subfields.ThresholdRule(25))[0]
        assert limited.count() == n
    if kind == "constant":
        assert want == [0]


def test_super_runs_do_not_depend_on_blocks(spark):
    rng = np.random.default_rng(9)
    lo = np.cumsum(rng.integers(-3, 4, 900))
    m = model.printed()
    runs = tables.written(subfields.summarise(subfields.curve_runs(ranked(spark, lo, lo + rng.integers(0, 6, 900)))), "t")
    rows = sorted(runs.collect(), key=lambda r: r.ptr_start)
    cuts = subfields.fold([r.w_min for r in rows], [r.w_max for r in rows], subfields.CostRule(m), [r.si for r in rows])[0]
    want = {r.run_id: rows[max(c for c in cuts if c <= i)].ptr_start for i, r in enumerate(rows)}
    for bits in (2, 4, 20):
        assert {r.run_id: r.super_id for r in subfields.super_runs(runs, m, block_bits=bits).collect()} == want
    two = subfields.super_runs(runs, m, levels=2, block_bits=3)
    assert two.count() == len(rows) and {r.super_id for r in two.collect()} < set(want.values())


def test_huge_heights_stay_exact():
    m, big = model.printed(), 1 << 61
    lo, hi = [0, 1, big, 5], [3, big, big + 9, 7]
    assert subfields.fold(lo, hi, subfields.CostRule(m))[0] == plain_runs(lo, hi, m)
    many = np.array(lo * 400, np.int64), np.array(hi * 400, np.int64)  # products pass 64 bits: no lanes
    assert subfields.lanes(*many, subfields.CostRule(m))[0].tolist() == plain_runs(lo * 400, hi * 400, m)


@pytest.mark.parametrize("kind", ["walk", "noise", "constant", "steps"])
def test_lanes_equal_one_pass(kind):
    rng = np.random.default_rng(13)
    n = 5003
    lo = {"walk": np.cumsum(rng.integers(-3, 4, n)), "noise": rng.integers(0, 900, n), "constant": np.zeros(n, int), "steps": np.arange(n) // 900 * 50}[kind]
    hi = lo + (0 if kind == "constant" else rng.integers(0, 6, n))
    for rule in (subfields.CostRule(model.printed()), subfields.ThresholdRule(25)):
        for lane in (16, 256):
            cuts, end = subfields.lanes(lo, hi, rule, None, lane)
            want, state, _ = subfields.fold(lo.tolist(), hi.tolist(), rule)
            assert cuts.tolist() == want and end == state
    assert subfields.lanes(lo, hi, subfields.CostRule(model.printed()))[0].tolist() == plain_runs(lo.tolist(), hi.tolist(), model.printed())


def test_block_and_sql_runs_agree(spark):
    rng = np.random.default_rng(4)
    lo = np.cumsum(rng.integers(-5, 6, 400))
    cells = ranked(spark, lo, lo + rng.integers(0, 9, 400))
    a = subfields.curve_runs(cells, mode="block", block_bits=5).select("rank", "run_id")
    b = subfields.sql_runs(cells, block_bits=5).select("rank", "run_id")
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_runs_partition_ranks_and_hulls_hold(named):
    runs = sorted(subfields.summarise(named).collect(), key=lambda r: r.ptr_start)
    at = 0
    for r in runs:
        assert r.ptr_start == at and r.ptr_end - r.ptr_start + 1 == r.n_cells
        at = r.ptr_end + 1
    assert at == named.count()
    assert named.join(subfields.summarise(named).select("run_id", F.col("w_min").alias("a"), F.col("w_max").alias("b")), "run_id").where("w_min < a or w_max > b").isEmpty()


@pytest.mark.parametrize("bits", [1, 3, 5])
def test_curves_visit_each_point_once(spark, bits):
    n = 1 << bits
    p = spark.range(n * n).select((F.col("id") % n).alias("x"), F.floor(F.col("id") / n).cast("long").alias("y"))
    x, y = F.col("x"), F.col("y")
    keys = {c: curves.planar(c, x, y, bits).alias(c) for c in ("hilbert", "zorder", "gray", "rowmajor", "snake", "random")}
    t = p.select("x", "y", *keys.values(), curves.hilbert_nd([x, y], bits).alias("nd"), curves.hilbert2d_inverse(keys["hilbert"], bits).alias("back")).toPandas()
    for c in ("hilbert", "zorder", "gray", "rowmajor", "snake", "nd"):
        assert sorted(t[c]) == list(range(n * n))
    walk = t.sort_values("hilbert")
    assert ((walk.x.diff().abs() + walk.y.diff().abs()).dropna() == 1).all() and (t.hilbert == t.nd).all()
    assert all((b["x"], b["y"]) == (x, y) for b, x, y in zip(t.back, t.x, t.y))


def test_hilbert_in_three_dimensions_steps_by_one():
    g = np.stack(np.meshgrid(*[np.arange(8)] * 3), -1).reshape(-1, 3)
    o = g[np.argsort(curves.hilbert_keys(g, 3))]
    assert (np.abs(np.diff(o, axis=0)).sum(1) == 1).all()


def test_methods_give_the_same_answers(spark, named):
    runs = tables.written(subfields.summarise(named), "t")
    lo, hi = named.agg(F.min("w_min"), F.max("w_max")).first()
    q = workload.value_queries(spark, lo, hi, 60, 25).unionByName(spark.createDataFrame([(90, 0, hi + 5, hi + 9), (91, 0, lo, hi), (92, 0, hi, hi), (93, 0, 9, 3)], "qid int, qinterval_pm int, lo long, hi long"))
    want = {tuple(r) for r in query.full_scan(named, q).where("lo <= hi").select("qid", "cell_id").collect()}
    for got in (query.by_runs(named, runs, q, 4), query.by_cells(named, q, 4), query.by_value_bins(named, runs, q, 7)):
        assert {tuple(r) for r in got.where("lo <= hi").select("qid", "cell_id").collect()} == want
    told = measures.found_and_missed(query.full_scan(named, q), query.by_runs(named, runs, q)).collect()
    assert len(told) > 20 and all(r.missed == 0 and r.scanned == r.indexed > 0 for r in told)
    for a, b in ((lo + 30, lo + 60), (None, lo + 50), (hi - 40, None)):
        sets = [{(r.cell_id, round(r.area, 9)) for r in query.value_query(named, runs, a, b, m).collect()} for m in (*query.METHODS, "auto")]
        assert all(s == sets[0] for s in sets)


def test_bands_tile_a_cell(spark, named):
    lo, hi = named.agg(F.min("w_min"), F.max("w_max")).first()
    cuts = sorted({lo, hi, *range(lo, hi, 23)})
    for kind, tol in (("split2", 1e-9), ("split4", 1e-9), ("bilinear", 1e-6)):
        total = None
        for a, b in zip(cuts, cuts[1:]):
            part = interp.with_parts(named.select("cell_id", "verts"), *workload.literal(a, b), kind).select("cell_id", "area")
            total = part if total is None else total.unionByName(part)
        off = total.groupBy("cell_id").agg(F.sum("area").alias("a")).where(F.abs(F.col("a") - 1) > tol)
        assert off.isEmpty(), kind


def test_columns_equal_staged_parts(named):
    lo, hi = named.agg(F.min("w_min"), F.max("w_max")).first()
    a = (lo + hi) // 2
    got = interp.with_parts(named.select("cell_id", "verts"), *workload.literal(a, a), "split2", "area", "len")
    both = got.withColumn("b", interp.isoline_length(F.lit(a))).withColumn("c", interp.area_in_band(*workload.literal(a, a + 20)))
    assert both.where(F.abs(F.col("len") - F.col("b")) > 1e-9).isEmpty() and both.where("len > 0").count() > 0


def test_clipped_polygons_have_the_closed_forms_area():
    rng = random.Random(5)

    def share(t, below):
        a, b, c = sorted(t)
        if below <= a:
            return 0.0
        if below >= c:
            return 1.0
        return (below - a) ** 2 / ((b - a) * (c - a)) if below <= b else 1 - (c - below) ** 2 / ((c - a) * (c - b))

    for _ in range(200):
        p = [(rng.random(), rng.random(), rng.randint(0, 9) + rng.random()) for _ in range(3)]
        lo, hi = sorted((rng.uniform(-1, 11), rng.uniform(-1, 11)))
        poly = interp.clip(p, lo, hi)
        shoelace = lambda q: abs(sum(x0 * y1 - x1 * y0 for (x0, y0), (x1, y1) in zip(q, q[1:] + q[:1]))) / 2
        w = [v[2] for v in p]
        assert abs(shoelace(poly) - shoelace([v[:2] for v in p]) * (share(w, hi) - share(w, lo))) < 1e-9


def test_tree_and_dynamic_tree_find_the_same(spark, named):
    runs = subfields.summarise(named)
    placed, nodes = itree.pack(runs.withColumn("entry_id", F.col("run_id")), 4)
    rows = runs.collect()
    tree = itree.RStar1D(5)
    for r in rows:
        tree.insert(r.w_min, r.w_max, r.run_id)
    lo, hi = min(r.w_min for r in rows), max(r.w_max for r in rows)
    q = workload.value_queries(spark, lo, hi, 40, 15)
    hits, visits = itree.search(placed, nodes, q, 4)
    got = {}
    for h in hits.collect():
        got.setdefault(h.qid, set()).add(h.entry_id)
    for r in q.collect():
        want = {x.run_id for x in rows if x.w_min <= r.hi and x.w_max >= r.lo}
        assert got.get(r.qid, set()) == want == set(tree.search(r.lo, r.hi)[0])
        held = itree.HeldTree(placed, nodes, 4)
        assert {int(a) for a in held.search(r.lo, r.hi)[0]} == {x.ptr_start for x in rows if x.run_id in want}
        assert sum(held.leaves(r.lo, r.hi)[2]) == sum(v.n for v in visits.collect() if v.qid == r.qid) or not want
        held.kept = None  # as for a tree whose entries aren't held
        assert {int(a) for a in held.search(r.lo, r.hi)[0]} == {x.ptr_start for x in rows if x.run_id in want}
    assert held.search(lo, hi, most=1) is None
    top = nodes.agg(F.max("level")).first()[0]
    assert 4 ** top < len(rows) <= 4 ** (top + 1) and visits.count() > 0
    assert tree.height > 1


def test_overlap_join_has_each_pair_once(spark):
    rng = random.Random(6)
    make = lambda n, cols: spark.createDataFrame([(i, a, a + rng.randint(0, 30)) for i in range(n) for a in [rng.randint(0, 100)]], cols)
    left, right = make(60, "l long, w_min long, w_max long"), make(40, "r long, lo long, hi long")
    got = sorted(tuple(r) for r in rangejoin.overlap(left, right, [20.0, 21.0, 50.0, 90.0]).select("l", "r").collect())
    want = sorted((a.l, b.r) for a in left.collect() for b in right.collect() if a.w_min <= b.hi and a.w_max >= b.lo)
    assert got == want


def test_quad_split_covers_and_fits(named):
    q = subfields.quad_split(named, 60, 4).collect()
    assert sum(r.n_cells for r in q) == 256 and all(r.w_max - r.w_min < 60 or r.level == 0 for r in q)


def test_nodata_and_empty_fields(spark):
    v = spark.createDataFrame([(x, y, None if (x, y) == (1, 1) else x) for x in range(4) for y in range(3)], "x long, y long, w long")
    assert mesh.grid_cells(v).count() == 2
    none = mesh.grid_cells(v.limit(0))
    assert none.count() == 0 and subfields.curve_runs(order.along_curve(none, 3)).count() == 0


def test_triangles_share_edges_and_dissolve(spark):
    pts = spark.createDataFrame([(x * 8192 + 1000 * ((x + y) % 3), y * 8192 + 500 * (x % 2), (x * y) % 7) for x in range(8) for y in range(8)], "x long, y long, w long")
    tin = tables.written(mesh.binned_tin(pts, 8), "t")
    assert tin.count() == 98
    area = tin.agg(F.sum(interp.cell_area())).first()[0]
    links = regions.edge_links(tin)
    answers = tin.select(F.lit(0).alias("qid"), "cell_id")
    labelled = regions.dissolve(answers, links.select(F.lit(0).alias("qid"), "a", "b"))
    assert labelled.select("region_id").distinct().count() == 1 and area > 0
    p = spark.createDataFrame([(0, 20000, 20000), (1, -5, 3)], "pid long, x long, y long")
    assert [r.pid for r in query.value_in_triangles(tin, p, 4096).collect()] == [0]


def test_fractal_range_follows_roughness(spark):
    spread = {}
    for h in (0.2, 0.8):
        v = fields.fractal(spark, 4, h, seed=3)
        assert v.count() == 17 * 17 == v.select("x", "y").distinct().count()
        spread[h] = mesh.grid_cells(v).agg(F.avg(F.col("w_max") - F.col("w_min"))).first()[0]
    assert spread[0.2] > 1.5 * spread[0.8]
    corners = [{(r.x, r.y): r.w for r in fields.fractal(spark, 2, h, seed=3).where("x % 4 = 0 and y % 4 = 0").collect()} for h in (0.2, 0.8)]
    assert corners[0] == corners[1]


def test_stored_field(spark, named, tmp_path):
    cells = named.select("cell_id", "ix", "iy", "verts", "w_min", "w_max")
    path = f"file://{tmp_path}/field"
    storage.write_field(cells, path, model.FieldMeta(4, 0, 400), block_bits=6, page_rows=16, cell_tree=True)
    f = storage.read_field(spark, path)
    lo, hi = named.agg(F.min("w_min"), F.max("w_max")).first()
    for a, b in ((lo, lo), (lo + 90, lo + 90), (lo + 40, lo + 70), (None, lo + 20), (hi - 9, None), (hi + 5, hi + 9)):
        sets = {m: {(r.cell_id, round(r.area, 9), round(r.iso_len, 9)) for r in f.value_query(a, b, m).collect()} for m in ("curve_runs", "cell_index", "zone_map", "full_scan")}
        assert all(v == sets["full_scan"] for v in sets.values())
    rows = {m: measures.scans(f.candidates(lo + 5, lo + 5, m))[1] for m in ("curve_runs", "full_scan")}
    assert rows["full_scan"] == 256 and 0 < rows["curve_runs"] <= 64  # a few pages of sixteen cells
    q = workload.value_queries(spark, lo, hi, 30, 10)
    want = {tuple(r) for r in query.full_scan(named, q).select("qid", "cell_id").collect()}
    assert {tuple(r) for r in f.batch(q).select("qid", "cell_id").collect()} == want
    few = f.batch(q.where(f"lo < {lo + 12}").limit(1))._jdf.queryExecution().optimizedPlan().toString()
    assert "rank_block" in few
    f.register("hill")
    assert f.meta.bits == 4 and spark.sql("select count(*) n from hill_cells").first().n == 256
    assert sorted(r.run_id for r in f.runs.collect()) == sorted(r.run_id for r in named.select("run_id").distinct().collect())
    plan = query.zone_map(f.cells, 50, 60)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters" in plan and "GreaterThanOrEqual(w_max,50)" in plan
    assert query.fetch_ranges(f.cells, [(0, 9), (40, 60)], None, None).count() == 31


def test_rebuilt_blocks_equal_a_new_build(spark):
    rng = np.random.default_rng(8)
    lo = np.cumsum(rng.integers(-4, 5, 256))
    cells = ranked(spark, lo, lo + 3)
    old = subfields.curve_runs(cells, mode="block", block_bits=5)
    changed = spark.createDataFrame([(70, -900, 900), (71, 3, 4)], "rank long, w_min long, w_max long")
    new = {70: (-900, 900), 71: (3, 4)}
    fresh = ranked(spark, [new.get(i, (v, 0))[0] for i, v in enumerate(lo.tolist())], [new[i][1] if i in new else v + 3 for i, v in enumerate(lo.tolist())])
    a = storage.rebuild_blocks(old, changed, 5).select("rank", "run_id", "w_min", "w_max")
    b = subfields.curve_runs(fresh, mode="block", block_bits=5).select("rank", "run_id", "w_min", "w_max")
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_table_function(spark):
    register(spark)
    got = spark.sql("select * from value_regions(array(0,1,1,0), array(0,0,1,1), array(0,1,2,1), 0.5D, 1.5D)").collect()
    assert {r.tri for r in got} == {0, 1} and len(got) >= 8


def test_text_sources(spark, tmp_path):
    (tmp_path / "g.asc").write_text("ncols 2\nnrows 2\nxllcorner 0\nyllcorner 0\ncellsize 1\nNODATA_value -9\n1 2\n3 -9\n")
    assert [tuple(r) for r in tables.ascii_grid(spark, f"{tmp_path}/g.asc").select("x", "y", "w").orderBy("x", "y").collect()] == [(0, 0, 3), (0, 1, 1), (1, 0, None), (1, 1, 2)]
    (tmp_path / "v.csv").write_text("x,y,w\n1,2,3\n")
    assert [tuple(r) for r in tables.vertex_file(spark, f"{tmp_path}/v.csv", "csv").collect()] == [(1, 2, 3)]


def test_streams_equal_batches(spark, tmp_path):
    events = spark.read.parquet("/root/testdata/sf0.001/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    events.orderBy("ts").coalesce(1).write.parquet(f"file://{tmp_path}/e")
    source = stream.read_events(spark, f"file://{tmp_path}/e")
    got = {tuple(r) for r in stream.drain(stream.snapshots(source), "snap", "complete").collect()}
    assert got == {tuple(r) for r in stream.snapshots(events).collect()}
    last = {r.user_id: (r.micros, r.value) for r in stream.drain(stream.last_values(source), "last", "update").collect()}
    want = {r.user_id: (r.m, r.value) for r in events.groupBy("user_id").agg(F.max_by("value", F.struct("ts", "event_id")).alias("value"), F.unix_micros(F.max("ts")).alias("m")).collect()}
    assert last == want


def test_common_region_by_sampling(spark, named):
    """The area where two fields lie in their bands, against a fine grid of points in each triangle."""
    rng = np.random.default_rng(21)
    other = spark.createDataFrame([(x, y, int(rng.integers(0, 60))) for x in range(17) for y in range(17)], "x long, y long, w long")
    fields_ = {"a": named, "b": mesh.grid_cells(other)}
    bands = {"a": (60, 140), "b": (None, 30)}
    got = {r.cell_id: r.area for r in query.multi_value_query(fields_, bands).collect()}
    verts = {k: {r.cell_id: [v.w for v in r.verts] for r in c.collect()} for k, c in fields_.items()}
    n = 60
    u, t = np.meshgrid((np.arange(n) + 0.5) / n, (np.arange(n) + 0.37) / n)

    def at(w):
        return np.where(t <= u, w[0] + u * (w[1] - w[0]) + t * (w[2] - w[1]), w[0] + u * (w[2] - w[3]) + t * (w[3] - w[0]))

    for c in verts["a"]:
        a, b = at(verts["a"][c]), at(verts["b"][c])
        share = ((a >= 60) & (a <= 140) & (b <= 30)).mean()
        assert abs(share - got.get(c, 0.0)) < 0.04
    parts = query.multi_value_query(fields_, bands, geometry=True).groupBy("cell_id").agg(F.sum("area").alias("area")).collect()
    assert {r.cell_id: round(r.area, 9) for r in parts} == {c: round(a, 9) for c, a in got.items()}


def test_polygons_lines_and_closed_forms_agree(named):
    lo, hi = named.agg(F.min("w_min"), F.max("w_max")).first()
    a = (lo + hi) // 2
    parts = query.regions_of(named, *workload.literal(a - 20, a + 20)).groupBy("cell_id").agg(F.sum("area").alias("got"))
    both = named.select("cell_id", interp.area_in_band(*workload.literal(a - 20, a + 20)).alias("want")).join(parts, "cell_id", "left")
    assert both.where(F.abs(F.col("want") - F.coalesce("got", F.lit(0.0))) > 1e-9).isEmpty()
    lines = interp.isoline_segments(named.select("cell_id", "verts"), F.lit(a)).groupBy("cell_id").agg(F.sum(F.hypot(F.col("x1") - F.col("x0"), F.col("y1") - F.col("y0"))).alias("got"))
    both = named.select("cell_id", interp.isoline_length(F.lit(a)).alias("want")).join(lines, "cell_id", "left")
    assert both.where(F.abs(F.col("want") - F.coalesce("got", F.lit(0.0))) > 1e-9).isEmpty()


def test_lattices_at_their_limits(spark):
    v = lambda x0: spark.createDataFrame([(x0 + i, j, i + j) for i in range(3) for j in (-1, 0, 1)], "x long, y long, w long")
    assert mesh.grid_cells(v(-2)).count() == 4 and order.along_curve(mesh.grid_cells(v(-2)), 2).select("hkey").distinct().count() == 4
    with pytest.raises(Exception, match="beyond"):
        mesh.grid_cells(v((1 << 30) - 1)).collect()
    with pytest.raises(ValueError, match="bits"):
        order.along_curve(mesh.grid_cells(v(9)), 3)


def test_segments_meet_across_blocks(spark):
    v = spark.createDataFrame([(i * i, i % 5) for i in range(100)], "x long, w long")
    got = sorted((r.x, r.x2) for r in mesh.segment_cells(v, block_bits=3).collect())
    assert got == [(i * i, (i + 1) ** 2) for i in range(99)]


def test_triangle_files_and_updates(spark, tmp_path):
    (tmp_path / "t.csv").write_text("tid,v0,v1,v2\n5,0,1,2\n")
    v = spark.createDataFrame([(0, 0, 0, 1), (1, 4, 0, 2), (2, 0, 4, 9)], "vid long, x long, y long, w long")
    cell = mesh.tin_cells(v, tables.triangle_file(spark, f"{tmp_path}/t.csv")).first()
    assert (cell.cell_id, cell.w_min, cell.w_max) == (5, 1, 9)
    at = interp.value_at(F.lit(1.0), F.lit(1.0), "linear")
    assert mesh.tin_cells(v, tables.triangle_file(spark, f"{tmp_path}/t.csv")).select(at.alias("w")).first().w == 3.25
    spark.createDataFrame([(1, "2024-01-01 00:00:00", 3, "a", 2.5, "{}"), (1, "2024-01-01 00:00:00", 3, "a", 2.5, "{}")], "event_id long, ts string, user_id long, event_type string, value double, props string").selectExpr("event_id", "cast(ts as timestamp) ts", "user_id", "event_type", "value", "props").write.parquet(f"file://{tmp_path}/e")
    seen = []
    stream.apply_updates(stream.once(stream.read_events(spark, f"file://{tmp_path}/e")), lambda batch, epoch: seen.append(batch.count()), f"file://{tmp_path}/c").awaitTermination()
    assert sum(seen) == 1


def test_a_tiled_lattice_keeps_its_cells(spark):
    v = spark.createDataFrame([(x, y, x * y) for x in range(-3, 4) for y in range(-2, 21)], "x long, y long, w long")
    cells = mesh.grid_cells(v)
    got = order.along_curve(cells, 2, x=F.col("ix") + 3, y=F.col("iy") + 2, tiled=True).orderBy("rank").collect()
    keys = {(x, y): int(curves.hilbert_keys(np.array([[x, y]]), 2)[0]) for x in range(4) for y in range(4)}
    want = sorted((keys[(x + 3) % 4, (y + 2) % 4], y * model.ROW + x) for x in range(-3, 3) for y in range(-2, 20))
    assert [(r.hkey, r.cell_id) for r in got] == want and [r.rank for r in got] == list(range(132))


def test_inverse_gives_back_a_tables_cells(spark):
    rows = catalogue.QUERIES["hilbert_inverse"](spark, "/root/testdata/sf0.001").collect()
    assert len(rows) == 3843 and all(r.cell_id == r.y * model.ROW + r.x for r in rows)


def test_worked_examples_rule_on_a_table(spark):
    cells = catalogue.terrain_ranked(spark, "/root/testdata/sf0.001").orderBy("rank").collect()
    got = [r.ptr_start for r in catalogue.QUERIES["runs_worked_example"](spark, "/root/testdata/sf0.001").orderBy("ptr_start").collect()]
    assert got == plain_runs([r.w_min for r in cells], [r.w_max for r in cells], model.worked_example())
