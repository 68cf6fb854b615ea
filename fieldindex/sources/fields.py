"""Fields over the given tables and generated ones: vertices, meshes, displacement fractals."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import mesh
from .tables import table, written

#: Columns of fractal heights are kept non-negative by this base.
BASE = 1 << 32


def div(a: Column, b) -> Column:
    return F.call_function("div", a.cast("long"), (b if isinstance(b, Column) else F.lit(b)).cast("long"))


def cents(c: str) -> Column:
    return F.round(F.col(c) * 100).cast("long")


def _lattice(spark: SparkSession, folder: str, k: int, measure: Column) -> DataFrame:
    lines = table(spark, folder, "lineitem").select("l_shipdate", F.col("l_partkey").cast("long").alias("p"), measure.alias("m"))
    top = lines.agg(F.max("p")).first()[0]
    x = div(F.datediff("l_shipdate", F.lit("1995-01-01").cast("date")) * (1 << k), 2600)
    return lines.groupBy(x.alias("x"), div(F.col("p") * (1 << k), (top or 0) + 1).alias("y")).agg(div(F.sum("m"), F.count("*")).alias("w"))


def ship_terrain(spark: SparkSession, folder: str, k: int = 6, blur: int = 4) -> DataFrame:
    """Mean price over ship day and part, smoothed: the terrain."""
    return mesh.smoothed(_lattice(spark, folder, k, cents("l_extendedprice")), blur)


def ship_terrain_qty(spark: SparkSession, folder: str, k: int = 6, blur: int = 4) -> DataFrame:
    """Mean quantity on the terrain's lattice: a second field."""
    return mesh.smoothed(_lattice(spark, folder, k, cents("l_quantity")), blur)


def qty_plane(spark: SparkSession, folder: str) -> DataFrame:
    """Monotone: quantity + size."""
    q = table(spark, folder, "lineitem").select(F.col("l_quantity").cast("long").alias("x")).distinct()
    s = table(spark, folder, "part").select(F.col("p_size").cast("long").alias("y")).distinct()
    return q.crossJoin(F.broadcast(s)).select("x", "y", (F.col("x") + F.col("y")).alias("w"))  # 50 sizes at any scale


def event_points(spark: SparkSession, folder: str) -> DataFrame:
    """Events as scattered samples: time and user on 65536 positions each, value in cents."""
    e = table(spark, folder, "events").select(F.unix_micros(F.col("ts").cast("timestamp")).alias("t"), F.col("user_id").cast("long").alias("u"), cents("value").alias("w"))
    lo, hi, top = e.agg(F.min("t"), F.max("t"), F.max("u")).first()
    return e.select(div((F.col("t") - lo) * 65536, hi - lo + 1).alias("x"), div(F.col("u") * 65536, top + 1).alias("y"), "w")


def event_tin(spark: SparkSession, folder: str, bins: int = 40) -> DataFrame:
    """Triangles over the events' mean samples."""
    return mesh.binned_tin(event_points(spark, folder), bins)


def ship_volume(spark: SparkSession, folder: str, k: int = 3) -> DataFrame:
    """Day, part, supplier and mean quantity: a lattice of voxels."""
    n, t = 1 << k, table(spark, folder, "lineitem")
    p, s = t.agg(F.max("l_partkey"), F.max("l_suppkey")).first()
    return t.groupBy(div(F.datediff("l_shipdate", F.lit("1995-01-01").cast("date")) * n, 2600).alias("x"), div(F.col("l_partkey") * n, p + 1).alias("y"), div(F.col("l_suppkey") * n, s + 1).alias("z")).agg(div(F.sum(cents("l_quantity")), F.count("*")).alias("w"))


def keyed(spark: SparkSession, folder: str, name: str, key: str, columns: int, value: Column) -> DataFrame:
    """A table laid out row by row: key % columns, key div columns."""
    k = F.col(key).cast("long")
    return table(spark, folder, name).select((k % columns).alias("x"), div(k, columns).alias("y"), value.cast("long").alias("w"))


def nation_steps(spark, folder):
    return keyed(spark, folder, "nation", "n_nationkey", 5, F.col("n_regionkey"))


def retail_ramp(spark, folder):
    return keyed(spark, folder, "part", "p_partkey", 32, cents("p_retailprice"))


def acct_signed(spark, folder):
    return keyed(spark, folder, "customer", "c_custkey", 32, cents("c_acctbal"))


def supplier_small(spark, folder):
    return keyed(spark, folder, "supplier", "s_suppkey", 10, cents("s_acctbal"))


def doc_lengths(spark, folder):
    return keyed(spark, folder, "documents", "doc_id", 25, F.col("n_chars"))


def doc_quality_nodata(spark, folder):
    d = table(spark, folder, "documents").select("doc_id").join(table(spark, folder, "labels").select("doc_id", "quality"), "doc_id", "left")
    return d.select((F.col("doc_id") % 25).alias("x"), div(F.col("doc_id"), 25).alias("y"), F.col("quality").cast("long").alias("w"))


def conv_ragged(spark, folder):
    return table(spark, folder, "conversations").select(F.col("conv_id").cast("long").alias("x"), F.col("turn").cast("long").alias("y"), F.length("text").cast("long").alias("w"))


def page_profile(spark, folder):
    return table(spark, folder, "pages").select(F.col("page_id").cast("long").alias("x"), F.length("html").cast("long").alias("w"))


def plane(spark: SparkSession, n: int) -> DataFrame:
    """Monotone x + y on n x n vertices."""
    v = spark.range(n * n)
    return v.select((F.col("id") % n).alias("x"), div(F.col("id"), n).alias("y")).withColumn("w", F.col("x") + F.col("y"))


def upsampled(vertices: DataFrame) -> DataFrame:
    """A lattice of twice the density: points between neighbours take their mean (whole division)."""
    to = F.array(*[F.struct((F.col("x") * 2 + dx).alias("tx"), (F.col("y") * 2 + dy).alias("ty"), F.lit((2 - abs(dx)) * (2 - abs(dy))).alias("share")) for dx in (-1, 0, 1) for dy in (-1, 0, 1)])
    x0, x1, y0, y1 = vertices.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
    near = vertices.select("w", F.inline(to)).where(F.col("tx").between(2 * (x0 or 0), 2 * (x1 or 0)) & F.col("ty").between(2 * (y0 or 0), 2 * (y1 or 0)))
    return near.groupBy(F.col("tx").alias("x"), F.col("ty").alias("y")).agg(div(F.sum(F.col("w") * F.col("share")), F.sum("share")).alias("w"))


def fractal_array(k: int, roughness: float, seed: int = 1):
    """The rule of fractal() on an array of the driver, with noise from a seeded generator, for fields that
    fit there: (2**k + 1)**2 whole heights."""
    import numpy as np

    side, rng = (1 << k) + 1, np.random.default_rng(seed)
    h = np.zeros((side, side), np.int64)
    h[::side - 1, ::side - 1] = BASE + rng.integers(-1000, 1001, (2, 2)) * 1000
    amp, step, ratio = 10**6, side - 1, round(10**6 * 2**-roughness)
    noise = lambda shape: (rng.integers(0, 2001, shape) * amp) // 1000 - amp
    while step > 1:
        half = step // 2
        corners = h[::step, ::step]
        mid = (corners[:-1, :-1] + corners[1:, :-1] + corners[:-1, 1:] + corners[1:, 1:]) // 4
        h[half::step, half::step] = mid + noise(mid.shape)
        known = np.zeros((side, side), bool)
        known[::step, ::step] = known[half::step, half::step] = True
        grid, seen = (np.pad(np.where(a, b, 0)[::half, ::half], 1) for a, b in ((known, h), (known, known)))
        total, count = (g[:-2, 1:-1] + g[2:, 1:-1] + g[1:-1, :-2] + g[1:-1, 2:] for g in (grid, seen.astype(np.int64)))
        fresh = ~seen[1:-1, 1:-1].astype(bool)
        coarse = h[::half, ::half]
        coarse[fresh] = total[fresh] // count[fresh] + noise(int(fresh.sum()))
        amp, step = amp * ratio // 10**6, half
    return h


def from_array(spark: SparkSession, heights) -> DataFrame:
    """Vertices of an array of heights."""
    import numpy as np
    import pyarrow as pa

    x, y = np.indices(heights.shape)
    return spark.createDataFrame(pa.table({"x": x.ravel(), "y": y.ravel(), "w": heights.ravel()}))


def order_noise(spark: SparkSession, folder: str) -> DataFrame:
    """v (0..n-1), u (-1000..1000): orders' prices as noise."""
    o = table(spark, folder, "orders").select(F.col("o_orderkey").cast("long").alias("v"), cents("o_totalprice").alias("c"))
    lo, hi = o.agg(F.min("c"), F.max("c")).first()
    return o.select("v", (div((F.col("c") - lo) * 2000, hi - lo) - 1000).alias("u"))


def hash_noise(seed: int):
    """Noise of a vertex number from a stateless hash: the same however rows are dealt."""
    return lambda v: F.pmod(F.xxhash64(v, F.lit(seed)), F.lit(2001)) - 1000


def fractal(spark: SparkSession, k: int, roughness: float, noise: DataFrame | None = None, seed: int = 1) -> DataFrame:
    """Diamond-square on (2**k + 1)**2 vertices: midpoints take the mean of their neighbours (on borders of
    those that exist) plus noise whose range falls by 2**-roughness each pass. Each pass makes only the new
    vertices, from the known ones sent to their new neighbours. noise: a table v, u; else hashed."""
    side, n = (1 << k) + 1, None
    if noise is not None:
        n = noise.count()

    def noisy(df: DataFrame) -> DataFrame:
        v = F.col("x") * side + F.col("y")
        if noise is None:
            return df.withColumn("u", hash_noise(seed)(v))
        return df.withColumn("v", v % n).join(noise, "v").drop("v")

    ratio, amp = round(10**6 * 2**-roughness), 10**6
    corners = spark.range(4).select(((F.col("id") % 2) * (side - 1)).alias("x"), (div(F.col("id"), 2) * (side - 1)).alias("y"))
    known = noisy(corners).select("x", "y", (F.lit(BASE) + F.col("u") * 1000).alias("w"))
    step = side - 1
    while step > 1:
        half = step // 2

        def fresh(source: DataFrame, offsets, fits: Column) -> DataFrame:
            to = F.array(*[F.struct((F.col("x") + dx).alias("tx"), (F.col("y") + dy).alias("ty")) for dx, dy in offsets])
            sent = source.select("w", F.inline(to)).where(F.col("tx").between(0, side - 1) & F.col("ty").between(0, side - 1) & fits)
            mean = sent.groupBy(F.col("tx").alias("x"), F.col("ty").alias("y")).agg(div(F.sum("w"), F.count("*")).alias("m"))
            return noisy(mean).select("x", "y", (F.col("m") + div((F.col("u") + 1000) * amp, 1000) - amp).alias("w"))

        centres = fresh(known, [(a, b) for a in (-half, half) for b in (-half, half)], F.lit(True))
        known = known.unionByName(centres)
        edges = fresh(known, [(-half, 0), (half, 0), (0, -half), (0, half)], (div(F.col("tx"), half) + div(F.col("ty"), half)) % 2 == 1)
        known = known.unionByName(edges)
        if step % 8 == 0 or half == 1:
            known = written(known, "fractal")  # a pass reads the one before twice
        amp, step = amp * ratio // 10**6, half
    return known
