"""Interpolation and the exact part of a cell whose values lie in a band, as Column expressions.

A rectangle is two triangles (split2, along the diagonal from its first corner), four with the corners'
mean at the centre (split4), or bilinear. Within a triangle values are linear.
"""

from __future__ import annotations

from functools import cache, reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


def is_candidate(lo: Column, hi: Column, w_min: Column | None = None, w_max: Column | None = None) -> Column:
    """Closed intervals meet; a null end of the query is open."""
    a, b = F.col("w_min") if w_min is None else w_min, F.col("w_max") if w_max is None else w_max
    return (hi.isNull() | (a <= hi)) & (lo.isNull() | (b >= lo))


def share_below(a: Column, b: Column, c: Column, t: Column) -> Column:
    """Share of a triangle's area with values under t; a <= b <= c are its corner values."""
    first = (t - a) * (t - a) / F.nullif((b - a) * (c - a), F.lit(0.0))
    second = 1 - (c - t) * (c - t) / F.nullif((c - a) * (c - b), F.lit(0.0))
    return F.when(t <= a, 0.0).when(t >= c, 1.0).when(t <= b, first).otherwise(second)


def _values(tri: list[Column]) -> tuple[Column, Column, Column]:
    w = [v["w"].cast("double") for v in tri]
    a, c = F.least(*w), F.greatest(*w)
    return a, F.greatest(F.least(w[0], w[1]), F.least(F.greatest(w[0], w[1]), w[2])), c


def triangle_area(tri: list[Column]) -> Column:
    x, y = [v["x"].cast("double") for v in tri], [v["y"].cast("double") for v in tri]
    return F.abs((x[1] - x[0]) * (y[2] - y[0]) - (x[2] - x[0]) * (y[1] - y[0])) / 2


def triangle_band(tri: list[Column], lo: Column, hi: Column) -> Column:
    """Area of a triangle with values in [lo, hi]; null ends are open."""
    a, b, c = _values(tri)
    flat = F.when((lo.isNull() | (a >= lo)) & (hi.isNull() | (a <= hi)), 1.0).otherwise(0.0)
    top = F.when(hi.isNull(), 1.0).otherwise(share_below(a, b, c, hi.cast("double")))
    low = F.when(lo.isNull(), 0.0).otherwise(share_below(a, b, c, lo.cast("double")))
    return triangle_area(tri) * F.when(a == c, flat).otherwise(F.greatest(top - low, F.lit(0.0)))


def _corner(i: int) -> Column:
    return F.element_at("verts", i + 1)


def split(kind: str = "split2") -> list[list[Column]]:
    """The triangles of a rectangle."""
    v = [_corner(i) for i in range(4)]
    if kind == "split2":
        return [[v[0], v[1], v[2]], [v[0], v[2], v[3]]]
    mean = lambda f: reduce(lambda p, q: p + q, [x[f].cast("double") for x in v]) / 4
    centre = F.struct(mean("x").alias("x"), mean("y").alias("y"), mean("w").alias("w"))
    return [[v[i], v[(i + 1) % 4], centre] for i in range(4)]


def bilinear_band(lo: Column, hi: Column, strips: int = 64) -> Column:
    """Area of the unit-lattice rectangle with bilinear values in [lo, hi]: exact along y, midpoint rule
    along x in so many strips."""
    w = [_corner(i)["w"].cast("double") for i in range(4)]
    area = F.abs((_corner(1)["x"] - _corner(0)["x"]) * (_corner(3)["y"] - _corner(0)["y"])).cast("double")

    def strip(i):
        u = (i + 0.5) / strips
        a, b = w[0] + (w[1] - w[0]) * u, w[3] + (w[2] - w[3]) * u
        p, q = F.least(a, b), F.greatest(a, b)
        over = F.greatest(F.least(q, F.coalesce(hi.cast("double"), q)) - F.greatest(p, F.coalesce(lo.cast("double"), p)), F.lit(0.0))
        inside = (lo.isNull() | (p >= lo)) & (hi.isNull() | (p <= hi))
        return F.when(p == q, inside.cast("double")).otherwise(over / F.nullif(q - p, F.lit(0.0)))

    total = F.aggregate(F.sequence(F.lit(0), F.lit(strips - 1)), F.lit(0.0), lambda s, i: s + strip(i))
    return area * total / strips


def area_in_band(lo: Column, hi: Column, kind: str = "split2") -> Column:
    """Area of a cell (triangle or rectangle) with values in [lo, hi]."""
    if kind == "bilinear":
        return bilinear_band(lo, hi)
    whole = reduce(lambda p, q: p + q, [triangle_band(t, lo, hi) for t in split(kind)])
    return F.when(F.size("verts") == 3, triangle_band([_corner(i) for i in range(3)], lo, hi)).otherwise(whole)


def cell_area() -> Column:
    two = reduce(lambda p, q: p + q, [triangle_area(t) for t in split("split2")])
    return F.when(F.size("verts") == 3, triangle_area([_corner(i) for i in range(3)])).otherwise(two)


def isoline_ends(tri: list[Column], t: Column) -> tuple[Column, Column]:
    """E5: the two ends of the line of value t in a triangle, as structs x, y; null where there is none."""
    by = F.array_sort(F.array(*[F.struct(v["w"].cast("double").alias("w"), v["x"].cast("double").alias("x"), v["y"].cast("double").alias("y")) for v in tri]))
    a, b, c = (F.element_at(by, i) for i in (1, 2, 3))
    t = t.cast("double")

    def between(p, q):
        f = F.when(q["w"] > p["w"], (t - p["w"]) / F.nullif(q["w"] - p["w"], F.lit(0.0))).otherwise(1.0)
        return F.struct((p["x"] + (q["x"] - p["x"]) * f).alias("x"), (p["y"] + (q["y"] - p["y"]) * f).alias("y"))

    there = (t >= a["w"]) & (t <= c["w"]) & (a["w"] < c["w"])
    return F.when(there, between(a, c)), F.when(there & (t <= b["w"]), between(a, b)).when(there, between(b, c))


def isoline_length(t: Column) -> Column:
    """E5: length of the line of value t in a cell (split2). The area under t grows by length over slope,
    so the length is the slope times the derivative of E4."""
    t = t.cast("double")

    def of(tri):
        a, b, c = _values(tri)
        (x0, y0, w0), (x1, y1, w1), (x2, y2, w2) = [[v[f].cast("double") for f in ("x", "y", "w")] for v in tri]
        gx, gy = (w1 - w0) * (y2 - y0) - (w2 - w0) * (y1 - y0), (w2 - w0) * (x1 - x0) - (w1 - w0) * (x2 - x0)
        rise = F.when((t <= b) & (b > a), (t - a) / F.nullif((b - a) * (c - a), F.lit(0.0))).otherwise((c - t) / F.nullif((c - a) * (c - b), F.lit(0.0)))
        return F.when((t >= a) & (t <= c) & (a < c), F.sqrt(gx * gx + gy * gy) * rise).otherwise(0.0)

    return F.when(F.size("verts") == 3, of([_corner(i) for i in range(3)])).otherwise(reduce(lambda p, q: p + q, map(of, split())))


def _share_sql(n: int, t: str) -> str:
    """share_below of triangle n at t, over its columns _a, _b, _c."""
    a, b, c = (f"_{k}{n}" for k in "abc")
    return f"CASE WHEN {t} <= {a} THEN 0D WHEN {t} >= {c} THEN 1D WHEN {t} <= {b} THEN ({t} - {a}) * ({t} - {a}) / nullif(({b} - {a}) * ({c} - {a}), 0D) ELSE 1 - ({c} - {t}) * ({c} - {t}) / nullif(({c} - {a}) * ({c} - {b}), 0D) END"


@cache
def _part_stages(kind: str, line: bool) -> tuple[list[list[str]], int]:
    """(projections, one after the other, as SQL; number of triangles). Each stage's columns are used more
    than once by the next, so that they aren't inlined again."""
    stages = [[f"CAST(get(verts, {i}).{f} AS DOUBLE) AS _{f}{i}" for i in range(4) for f in "xyw"]]
    tris = [(0, 1, 2), (0, 2, 3)]
    if kind == "split4":
        stages.append([f"(_{f}0 + _{f}1 + _{f}2 + _{f}3) / 4 AS _{f}4" for f in "xyw"])
        tris = [(0, 1, 4), (1, 2, 4), (2, 3, 4), (3, 0, 4)]
    shape, share = [], []
    for n, (i, j, k) in enumerate(tris):
        u, v, w = f"_w{i}", f"_w{j}", f"_w{k}"
        shape += [f"least({u}, {v}, {w}) AS _a{n}", f"greatest(least({u}, {v}), least(greatest({u}, {v}), {w})) AS _b{n}", f"greatest({u}, {v}, {w}) AS _c{n}",
                  f"abs((_x{j} - _x{i}) * (_y{k} - _y{i}) - (_x{k} - _x{i}) * (_y{j} - _y{i})) / 2 AS _s{n}"]  # null where a corner is missing
        if line:
            gx = f"(({v} - {u}) * (_y{k} - _y{i}) - ({w} - {u}) * (_y{j} - _y{i}))"
            gy = f"(({w} - {u}) * (_x{j} - _x{i}) - ({v} - {u}) * (_x{k} - _x{i}))"
            shape.append(f"sqrt({gx} * {gx} + {gy} * {gy}) AS _g{n}")
        a, b, c = f"_a{n}", f"_b{n}", f"_c{n}"
        flat = f"CASE WHEN (_lo IS NULL OR {a} >= _lo) AND (_hi IS NULL OR {a} <= _hi) THEN 1D ELSE 0D END"
        top, under = f"CASE WHEN _hi IS NULL THEN 1D ELSE {_share_sql(n, '_hi')} END", f"CASE WHEN _lo IS NULL THEN 0D ELSE {_share_sql(n, '_lo')} END"
        share.append(f"coalesce(_s{n} * CASE WHEN {a} = {c} THEN {flat} ELSE greatest(({top}) - ({under}), 0D) END, 0D) AS _p{n}")
        if line:
            rise = f"CASE WHEN _lo <= {b} AND {b} > {a} THEN (_lo - {a}) / nullif(({b} - {a}) * ({c} - {a}), 0D) ELSE ({c} - _lo) / nullif(({c} - {a}) * ({c} - {b}), 0D) END"
            share.append(f"coalesce(CASE WHEN _lo >= {a} AND _lo <= {c} AND {a} < {c} THEN _g{n} * ({rise}) END, 0D) AS _l{n}")
    return [*stages, shape, share], len(tris)


def with_parts(df, lo: Column, hi: Column, kind: str = "split2", area: str = "area", line: str | None = None):
    """df with the area of each cell in [lo, hi] and, if asked for, the length of the line of value lo: the
    same as area_in_band and isoline_length, in steps that keep generated code small. The steps are SQL
    texts made once, as a query's planning time counts too."""
    if kind == "bilinear":
        return df.withColumn(area, bilinear_band(lo, hi))
    stages, n = _part_stages(kind, line is not None)
    out = df.select("*", lo.cast("double").alias("_lo"), hi.cast("double").alias("_hi"))
    for stage in stages:
        out = out.selectExpr("*", *stage)
    total = lambda k: " + ".join(f"_{k}{i}" for i in range(n))
    return out.selectExpr(*[f"`{c}`" for c in df.columns], f"{total('p')} AS `{area}`", *([f"CASE WHEN _lo = _hi THEN {total('l')} ELSE 0D END AS `{line}`"] if line else []))


def triangle_value(tri: list[Column], x: Column, y: Column) -> Column:
    """D8, linear: value at a point by its barycentric weights."""
    (x0, y0, w0), (x1, y1, w1), (x2, y2, w2) = [[v[f].cast("double") for f in ("x", "y", "w")] for v in tri]
    d = (x1 - x0) * (y2 - y0) - (x2 - x0) * (y1 - y0)
    p = ((x - x0) * (y2 - y0) - (x2 - x0) * (y - y0)) / F.nullif(d, F.lit(0.0))
    q = ((x1 - x0) * (y - y0) - (x - x0) * (y1 - y0)) / F.nullif(d, F.lit(0.0))
    return w0 + p * (w1 - w0) + q * (w2 - w0)


def inside_triangle(tri: list[Column], x: Column, y: Column) -> Column:
    """Whether a point lies in a triangle, its edges included."""
    side = lambda a, b: (b["x"] - a["x"]) * (y - a["y"]) - (x - a["x"]) * (b["y"] - a["y"])
    s = [side(tri[i], tri[(i + 1) % 3]) for i in range(3)]
    return ((s[0] >= 0) & (s[1] >= 0) & (s[2] >= 0)) | ((s[0] <= 0) & (s[1] <= 0) & (s[2] <= 0))


def value_at(x: Column, y: Column, method: str = "split2") -> Column:
    """Value of a cell at a point in it."""
    v = [_corner(i) for i in range(4)]
    w = [c["w"].cast("double") for c in v]
    u = (x - v[0]["x"]).cast("double") / (v[1]["x"] - v[0]["x"])
    t = (y - v[0]["y"]).cast("double") / (v[3]["y"] - v[0]["y"])
    if method == "linear":
        return triangle_value([_corner(i) for i in range(3)], x, y)
    if method == "split2":
        one, two = split()
        return F.when(t <= u, triangle_value(one, x, y)).otherwise(triangle_value(two, x, y))
    if method == "split4":
        s, r, n, h = (triangle_value(tri, x, y) for tri in split("split4"))
        return F.when((t <= u) & (t <= 1 - u), s).when((t <= u) & (t > 1 - u), r).when((t > u) & (t >= 1 - u), n).otherwise(h)
    if method == "bilinear":
        return w[0] * (1 - u) * (1 - t) + w[1] * u * (1 - t) + w[2] * u * t + w[3] * (1 - u) * t
    if method == "nearest":
        return F.when((u < 0.5) & (t < 0.5), w[0]).when(t < 0.5, w[1]).when(u < 0.5, w[3]).otherwise(w[2])
    raise ValueError(method)


def clip(points: list[tuple[float, float, float]], lo: float | None, hi: float | None) -> list[tuple[float, float]]:
    """The part of a convex polygon of (x, y, w) whose values lie in [lo, hi], corner by corner."""
    for bound, sign in ((lo, 1), (hi, -1)):
        if bound is None or not points:
            continue
        kept = []
        for p, q in zip(points, points[1:] + points[:1], strict=True):
            dp, dq = sign * (p[2] - bound), sign * (q[2] - bound)
            if dp >= 0:
                kept.append(p)
            if (dp > 0 > dq) or (dp < 0 < dq):
                f = dp / (dp - dq)
                kept.append(tuple(a + (b - a) * f for a, b in zip(p, q, strict=True)))
        points = kept
    return [(x, y) for x, y, _ in points]


#: A polygon's type: corners with the values of one or more fields.
POLYGON = "array<struct<x:double,y:double,w:array<double>>>"


def triangles(df, others: tuple[str, ...] = (), verts: str = "verts"):
    """df's cells as rows of triangles: the columns of df but the corners, tri, poly (POLYGON): the cell
    itself, or the two of its split. others: more vertex columns of the same mesh, whose values follow."""
    at = lambda i: f"named_struct('x', CAST({verts}[{i}].x AS DOUBLE), 'y', CAST({verts}[{i}].y AS DOUBLE), 'w', array({', '.join(f'CAST({v}[{i}].w AS DOUBLE)' for v in (verts, *others))}))"
    tri = lambda *k: f"array({', '.join(map(at, k))})"
    keep = [f"`{c}`" for c in df.columns if c not in (verts, *others)]
    return df.selectExpr(*keep, f"posexplode(CASE WHEN size({verts}) = 3 THEN array({tri(0, 1, 2)}) ELSE array({tri(0, 1, 2)}, {tri(0, 2, 3)}) END) AS (tri, poly)")


def clipped(df, bands: list[tuple[Column, Column]], poly: str = "poly"):
    """df's convex polygons cut to where field i's values lie in bands[i] (null ends are open), by
    half-planes of value, one after the other; corners on a border stay. All in columns."""
    keep = df.columns
    for i, band in enumerate(bands):
        for end, sign in zip(band, ("", "-"), strict=True):
            over = lambda p: f"({sign}({p}.w[{i}] - _end))"  # noqa: E731, B023
            nxt = f"{poly}[(i + 1) % size({poly})]"
            share = f"({over('p')} / ({over('p')} - {over(nxt)}))"
            mix = f"named_struct('x', p.x + ({nxt}.x - p.x) * {share}, 'y', p.y + ({nxt}.y - p.y) * {share}, 'w', zip_with(p.w, {nxt}.w, (a, b) -> a + (b - a) * {share}))"
            none = f"CAST(array() AS {POLYGON})"
            own = f"CASE WHEN {over('p')} >= 0 THEN array(p) ELSE {none} END"
            between = f"CASE WHEN {over('p')} * {over(nxt)} < 0 THEN array({mix}) ELSE {none} END"
            cut = f"CASE WHEN _end IS NULL THEN {poly} ELSE flatten(transform({poly}, (p, i) -> concat({own}, {between}))) END AS {poly}"
            df = df.withColumn("_end", end.cast("double")).selectExpr(*[f"`{c}`" for c in keep if c != poly], cut)
            keep = df.columns
    return df


def polygon_area(poly: str = "poly") -> Column:
    """Area of a polygon of struct corners."""
    nxt = f"{poly}[(i + 1) % size({poly})]"
    return F.expr(f"CASE WHEN size({poly}) >= 3 THEN abs(aggregate(transform({poly}, (p, i) -> p.x * {nxt}.y - {nxt}.x * p.y), 0D, (s, v) -> s + v)) / 2 ELSE 0D END")


def isoline_segments(df, t: Column):
    """E5: the lines of value t as rows: the columns of df but verts, tri, x0, y0, x1, y1; a line that only
    touches a corner is none."""
    ends = [isoline_ends(tri, t) for tri in split()]
    alone = isoline_ends([_corner(i) for i in range(3)], t)
    pair = lambda n, e: F.struct(F.lit(n).alias("tri"), e[0].alias("p"), e[1].alias("q"))
    lines = F.when(F.size("verts") == 3, F.array(pair(0, alone))).otherwise(F.array(pair(0, ends[0]), pair(1, ends[1])))
    out = df.select(*[c for c in df.columns if c != "verts"], F.inline(lines))
    return out.where(F.col("p").isNotNull() & (F.col("p") != F.col("q"))).select(*[c for c in df.columns if c != "verts"], "tri", F.col("p.x").alias("x0"), F.col("p.y").alias("y0"), F.col("q.x").alias("x1"), F.col("q.y").alias("y1"))


def bubble_bounds(bulge: Column):
    """D6 for an interpolant that leaves its vertices' range: bilinear + bulge * 16 * u(1-u)t(1-t), which
    rises by `bulge` at most, in the middle (of whole numbers: at least that)."""
    return lambda lo, hi: (lo + F.least(bulge, F.lit(0)), hi + F.greatest(bulge, F.lit(0)))


def value_with_bubble(x: Column, y: Column, bulge: Column) -> Column:
    """D8 of that interpolant."""
    u, t = x - _corner(0)["x"], y - _corner(0)["y"]
    return value_at(x, y, "bilinear") + bulge * 16 * u * (1 - u) * t * (1 - t)
