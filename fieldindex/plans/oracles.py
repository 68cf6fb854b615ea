"""Parts of DuckDB queries that say independently what the engine's methods return."""

from __future__ import annotations

ROW = 1 << 31


def terrain(k: int = 6, blur: int = 4, measure: str = "l_extendedprice") -> str:
    n = 1 << k
    out = f"""t0 AS (SELECT (date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) * {n}) // 2600 AS x,
      (l_partkey * {n}) // (1 + (SELECT max(l_partkey) FROM lineitem)) AS y,
      CAST(sum(CAST(round({measure} * 100) AS BIGINT)) AS BIGINT) // count(*) AS w FROM lineitem GROUP BY 1, 2),
      box AS (SELECT min(x) AS x0, max(x) AS x1, min(y) AS y0, max(y) AS y1 FROM t0)"""
    for i in range(blur):
        out += f""",
      t{i + 1} AS (SELECT x + dx AS x, y + dy AS y, CAST(sum(w) AS BIGINT) // count(*) AS w
        FROM t{i}, (VALUES (-1), (0), (1)) a(dx), (VALUES (-1), (0), (1)) b(dy), box
        WHERE x + dx BETWEEN x0 AND x1 AND y + dy BETWEEN y0 AND y1 GROUP BY 1, 2)"""
    return out + f",\n v AS (SELECT * FROM t{blur})"


PLANE = "v AS (SELECT x, y, x + y AS w FROM (SELECT DISTINCT CAST(l_quantity AS BIGINT) AS x FROM lineitem), (SELECT DISTINCT CAST(p_size AS BIGINT) AS y FROM part))"


def keyed(table: str, key: str, columns: int, value: str) -> str:
    return f"v AS (SELECT CAST({key} % {columns} AS BIGINT) AS x, CAST({key} // {columns} AS BIGINT) AS y, CAST({value} AS BIGINT) AS w FROM {table})"


def cells(v: str = "v", name: str = "c") -> str:
    """Rectangles by a four-way self-join."""
    return f"""{name} AS (SELECT a.y * {ROW} + a.x AS cell_id, a.x AS ix, a.y AS iy, a.w AS w0, b.w AS w1, c.w AS w2, d.w AS w3,
      least(a.w, b.w, c.w, d.w) AS w_min, greatest(a.w, b.w, c.w, d.w) AS w_max
      FROM {v} a JOIN {v} b ON b.x = a.x + 1 AND b.y = a.y JOIN {v} c ON c.x = a.x + 1 AND c.y = a.y + 1 JOIN {v} d ON d.x = a.x AND d.y = a.y + 1
      WHERE a.w IS NOT NULL AND b.w IS NOT NULL AND c.w IS NOT NULL AND d.w IS NOT NULL)"""


def hilbert(bits: int, source: str = "c", name: str = "h") -> str:
    n = 1 << bits
    out = f"{name}0 AS (SELECT *, CAST(ix AS BIGINT) AS hx, CAST(iy AS BIGINT) AS hy, CAST(0 AS BIGINT) AS hkey FROM {source})"
    for i in range(bits):
        s = 1 << (bits - 1 - i)
        rx, ry = f"CAST((hx & {s}) > 0 AS BIGINT)", f"CAST((hy & {s}) > 0 AS BIGINT)"
        out += f""",
      {name}{i + 1} AS (SELECT * EXCLUDE (hx, hy, hkey), CASE WHEN {ry} = 0 THEN CASE WHEN {rx} = 1 THEN {n - 1} - hy ELSE hy END ELSE hx END AS hx,
        CASE WHEN {ry} = 0 THEN CASE WHEN {rx} = 1 THEN {n - 1} - hx ELSE hx END ELSE hy END AS hy, hkey + {s * s} * xor(3 * {rx}, {ry}) AS hkey FROM {name}{i})"""
    return out + f",\n {name} AS (SELECT * EXCLUDE (hx, hy) FROM {name}{bits})"


def zkey(bits: int, x: str = "ix", y: str = "iy") -> str:
    return " + ".join(f"((({x} >> {b}) & 1) << {2 * b + 1}) + ((({y} >> {b}) & 1) << {2 * b})" for b in range(bits))


def gray(bits: int, z: str) -> str:
    out, shift = z, 1
    steps = []
    while shift < 2 * bits:
        steps.append(shift)
        shift *= 2
    for s in steps:
        out = f"xor({out}, ({out}) >> {s})"
    return out


def keyed_by(key: str, source: str = "c", name: str = "h") -> str:
    return f"{name} AS (SELECT *, CAST({key} AS BIGINT) AS hkey FROM {source})"


def ranked(source: str = "h", name: str = "r") -> str:
    return f"{name} AS (SELECT *, row_number() OVER (ORDER BY hkey, cell_id) - 1 AS rank FROM {source})"


def greedy(scale: int | str = 2, unit: int | str = 2, query_len: int | str = 1, source: str = "r", name: str = "g", block: str = "rank * 0", carried: str = "0") -> str:
    """Runs by a fold over the cells in order; a block starts anew."""
    size = f"((c.b - c.a) * {scale} + {unit})"
    p = lambda a, b: f"CAST(({b} - {a}) * {scale} + {unit} + {query_len} AS HUGEINT)"
    # unit and query_len may name c.k, the value range that each row carries
    return f"""{name}f AS (SELECT unnest(list_reduce(list({{'r': rank, 'a': w_min, 'b': w_max, 'k': {carried}}} ORDER BY rank), lambda s, c:
        CASE WHEN s.n > 0 AND {p('s.a', 's.b')} * (s.si + {size}) > {p('least(s.a, c.a)', 'greatest(s.b, c.b)')} * s.si
        THEN {{'n': s.n, 'a': least(s.a, c.a), 'b': greatest(s.b, c.b), 'si': CAST(s.si + {size} AS HUGEINT), 'starts': s.starts}}
        ELSE {{'n': s.n + 1, 'a': c.a, 'b': c.b, 'si': CAST({size} AS HUGEINT), 'starts': list_append(s.starts, c.r)}} END,
        {{'n': CAST(0 AS BIGINT), 'a': CAST(0 AS BIGINT), 'b': CAST(0 AS BIGINT), 'si': CAST(0 AS HUGEINT), 'starts': CAST([] AS BIGINT[])}}).starts) AS start FROM {source} GROUP BY {block}),
      {name} AS (SELECT {source}.*, max(CASE WHEN start IS NOT NULL THEN rank END) OVER (ORDER BY rank) AS run_id FROM {source} LEFT JOIN {name}f ON rank = start)"""


def runs(source: str = "g", name: str = "s", size: str = "(w_max - w_min) * 2 + 2") -> str:
    return f"""{name} AS (SELECT run_id, min(w_min) AS w_min, max(w_max) AS w_max, min(rank) AS ptr_start, max(rank) AS ptr_end, count(*) AS n_cells,
      CAST(sum({size}) AS BIGINT) AS si FROM {source} GROUP BY run_id)"""


def share(a: str, b: str, c: str, t: str) -> str:
    return f"CASE WHEN {t} <= {a} THEN 0.0 WHEN {t} >= {c} THEN 1.0 WHEN {t} <= {b} THEN ({t} - {a}) * ({t} - {a}) / nullif(({b} - {a}) * ({c} - {a}), 0) ELSE 1 - ({c} - {t}) * ({c} - {t}) / nullif(({c} - {a}) * ({c} - {b}), 0) END"


def triangle(w: tuple[str, str, str], lo: str, hi: str, area: str = "0.5") -> str:
    w = tuple(f"CAST({x} AS DOUBLE)" for x in w)
    a, c = f"least({', '.join(w)})", f"greatest({', '.join(w)})"
    b = f"greatest(least({w[0]}, {w[1]}), least(greatest({w[0]}, {w[1]}), {w[2]}))"
    lo, hi = f"CAST({lo} AS DOUBLE)", f"CAST({hi} AS DOUBLE)"
    return f"{area} * (CASE WHEN {a} = {c} THEN CASE WHEN {a} >= {lo} AND {a} <= {hi} THEN 1.0 ELSE 0.0 END ELSE greatest(({share(a, b, c, hi)}) - ({share(a, b, c, lo)}), 0.0) END)"


def area(lo: str = "lo", hi: str = "hi") -> str:
    """Area of a unit rectangle's two triangles in the band."""
    return f"({triangle(('w0', 'w1', 'w2'), lo, hi)}) + ({triangle(('w0', 'w2', 'w3'), lo, hi)})"


def queries(pm: int, n: int = 200, source: str = "c", name: str = "q", first: int = 0) -> str:
    return f"""{name}b AS (SELECT min(w_min) AS a, max(w_max) - min(w_min) AS r, ((max(w_max) - min(w_min)) * {pm}) // 1000 AS l FROM {source}),
      {name} AS (SELECT CAST(i + {first} AS INTEGER) AS qid, {pm} AS qinterval_pm, a + (((r - l) * ((i * 1103515245 + 12345 + 7919 * {pm}) % 2147483648)) >> 31) AS lo,
        a + (((r - l) * ((i * 1103515245 + 12345 + 7919 * {pm}) % 2147483648)) >> 31) + l AS hi FROM range({n}) t(i), {name}b)"""


def tree(entries: str, fan: int, name: str = "n", levels: int = 4) -> str:
    """Levels of a packed tree over entries (entry_id, w_min, w_max), until a level is one node."""
    out = f"""{name}p AS (SELECT *, row_number() OVER (ORDER BY w_min + w_max, w_min, entry_id) - 1 AS pos FROM {entries}),
      {name}0 AS (SELECT 0 AS level, pos // {fan} AS node_id, min(w_min) AS w_min, max(w_max) AS w_max, min(pos) AS child_lo, max(pos) AS child_hi FROM {name}p GROUP BY pos // {fan})"""
    for i in range(1, levels):
        out += f""",
      {name}{i} AS (SELECT {i} AS level, node_id // {fan} AS node_id, min(w_min) AS w_min, max(w_max) AS w_max, min(node_id) AS child_lo, max(node_id) AS child_hi
        FROM {name}{i - 1} WHERE (SELECT count(*) FROM {name}{i - 1}) > 1 GROUP BY node_id // {fan})"""
    return out + f",\n {name} AS (" + " UNION ALL ".join(f"SELECT * FROM {name}{i}" for i in range(levels)) + ")"


def noise() -> str:
    return "ob AS (SELECT min(CAST(round(o_totalprice * 100) AS BIGINT)) AS a, max(CAST(round(o_totalprice * 100) AS BIGINT)) AS b, count(*) AS n FROM orders), noise AS (SELECT o_orderkey AS vv, ((CAST(round(o_totalprice * 100) AS BIGINT) - a) * 2000) // (b - a) - 1000 AS u FROM orders, ob)"


def fractal(k: int, roughness: float) -> str:
    side, ratio, amp, base = (1 << k) + 1, round(10**6 * 2**-roughness), 10**6, 1 << 32
    out = noise() + f", f0 AS (SELECT x, y, {base} + u * 1000 AS w FROM (SELECT x, y, (x * {side} + y) % (SELECT n FROM ob) AS vv FROM (VALUES (0), ({side - 1})) a(x), (VALUES (0), ({side - 1})) b(y)) JOIN noise USING (vv))"
    step, i = side - 1, 0
    while step > 1:
        half = step // 2
        for offsets, fits in (((-half, -half), (-half, half), (half, -half), (half, half)), "true"), (((-half, 0), (half, 0), (0, -half), (0, half)), f"(x // {half} + y // {half}) % 2 = 1"):
            values = ", ".join(f"({a}, {b})" for a, b in offsets)
            out += f""",
      e{i} AS (SELECT x, y, CAST(sum(w) AS BIGINT) // count(*) AS m, (x * {side} + y) % (SELECT n FROM ob) AS vv FROM (SELECT x + dx AS x, y + dy AS y, w FROM f{i}, (VALUES {values}) o(dx, dy))
        WHERE x BETWEEN 0 AND {side - 1} AND y BETWEEN 0 AND {side - 1} AND {fits} GROUP BY x, y),
      f{i + 1} AS (SELECT * FROM f{i} UNION ALL SELECT x, y, m + ((u + 1000) * {amp}) // 1000 - {amp} AS w FROM e{i} JOIN noise USING (vv))"""
            i += 1
        amp, step = amp * ratio // 10**6, half
    return out + f", v AS (SELECT * FROM f{i})"


def event_triangles(bins: int) -> str:
    """Triangles (cell_id, corners as columns) over the events' mean samples."""
    turn = lambda a, b, c: f"(({b}.x - {a}.x) * ({c}.y - {a}.y) - ({c}.x - {a}.x) * ({b}.y - {a}.y))"
    tri = lambda i, p, q, r: f"SELECT (a.by * {ROW} + a.bx) * 2 + {i} AS cell_id, " + ", ".join(f"{t}.{f} AS {f}{j}" for j, t in enumerate((p, q, r)) for f in "xyw")
    quads = "FROM bn a JOIN bn b ON b.bx = a.bx + 1 AND b.by = a.by JOIN bn c ON c.bx = a.bx + 1 AND c.by = a.by + 1 JOIN bn d ON d.bx = a.bx AND d.by = a.by + 1"
    reflex = f"({turn('a', 'b', 'c')} <= 0 OR {turn('c', 'd', 'a')} <= 0)"
    return f"""eb AS (SELECT min(epoch_us(ts)) AS t0, max(epoch_us(ts)) AS t1, max(user_id) AS u1 FROM events),
      ev AS (SELECT ((epoch_us(ts) - t0) * 65536) // (t1 - t0 + 1) AS x, (user_id * 65536) // (1 + u1) AS y, CAST(round(value * 100) AS BIGINT) AS w FROM events, eb),
      bn AS (SELECT (x * {bins}) // 65536 AS bx, (y * {bins}) // 65536 AS by, CAST(sum(x) AS BIGINT) // count(*) AS x, CAST(sum(y) AS BIGINT) // count(*) AS y, CAST(sum(w) AS BIGINT) // count(*) AS w FROM ev GROUP BY 1, 2),
      tri AS ({tri(0, 'a', 'b', 'c')} {quads} WHERE NOT {reflex} UNION ALL {tri(1, 'a', 'c', 'd')} {quads} WHERE NOT {reflex}
        UNION ALL {tri(0, 'a', 'b', 'd')} {quads} WHERE {reflex} UNION ALL {tri(1, 'b', 'c', 'd')} {quads} WHERE {reflex}),
      c AS (SELECT *, x0 + x1 + x2 AS ix, y0 + y1 + y2 AS iy, least(w0, w1, w2) AS w_min, greatest(w0, w1, w2) AS w_max FROM tri)"""


def isoline(t: str, corners: tuple[str, str, str]) -> str:
    """Length of the line of value t in a triangle; corners are struct literals w, x, y."""
    ends = lambda p, q, f: f"(CASE WHEN {q}.w > {p}.w THEN {p}.{f} + ({q}.{f} - {p}.{f}) * (({t} - {p}.w) / nullif({q}.w - {p}.w, 0)) ELSE {q}.{f} END)"
    s = f"list_sort([{', '.join(corners)}])"
    a, b, c = (f"({s})[{i}]" for i in (1, 2, 3))
    qx, qy = (f"(CASE WHEN {t} <= {b}.w THEN {ends(a, b, f)} ELSE {ends(b, c, f)} END)" for f in "xy")
    dx, dy = f"({ends(a, c, 'x')} - {qx})", f"({ends(a, c, 'y')} - {qy})"
    return f"(CASE WHEN {t} >= {a}.w AND {t} <= {c}.w AND {a}.w < {c}.w THEN sqrt({dx} * {dx} + {dy} * {dy}) ELSE 0.0 END)"


def split_polygons(source: str, fields: tuple[str, ...] = ("",), name: str = "po0") -> str:
    """Unit rectangles (ix, iy and w0..w3 with a suffix for each field) as rows of two triangles."""
    corner = lambda i, dx, dy: "{'x': CAST(ix + %d AS DOUBLE), 'y': CAST(iy + %d AS DOUBLE), %s}" % (dx, dy, ", ".join(f"'v{n}': CAST(w{i}{f} AS DOUBLE)" for n, f in enumerate(fields)))
    a, b, c, d = corner(0, 0, 0), corner(1, 1, 0), corner(2, 1, 1), corner(3, 0, 1)
    return f"{name} AS (SELECT * EXCLUDE (poly), poly FROM (SELECT *, 0 AS tri, [{a}, {b}, {c}] AS poly FROM {source} UNION ALL SELECT *, 1, [{a}, {c}, {d}] FROM {source}))"


def clipped(bands: list[tuple[str, str]], fields: int = 1, source: str = "po") -> str:
    """Polygons {source}0 cut by half-planes of value: {source} has what is left."""
    out, n = [], 0
    for f, band in enumerate(bands):
        for end, sign in zip(band, ("", "-"), strict=True):
            p, q = "poly[i + 1]", "poly[(i + 1) % len(poly) + 1]"
            over = lambda c: f"({sign}({c}.v{f} - {end}))"  # noqa: E731, B023
            share = f"({over(p)} / ({over(p)} - {over(q)}))"
            mix = "{" + ", ".join(f"'{k}': {p}.{k} + ({q}.{k} - {p}.{k}) * {share}" for k in ("x", "y", *[f"v{j}" for j in range(fields)])) + "}"
            out.append(f"{source}{n + 1} AS (SELECT * REPLACE (flatten(list_transform(range(len(poly)), lambda i: list_concat(CASE WHEN {over(p)} >= 0 THEN [{p}] ELSE [] END, CASE WHEN {over(p)} * {over(q)} < 0 THEN [{mix}] ELSE [] END))) AS poly) FROM {source}{n})")
            n += 1
    return ",\n".join(out) + f",\n {source} AS (SELECT *, CASE WHEN len(poly) >= 3 THEN abs(list_sum(list_transform(range(len(poly)), lambda i: poly[i + 1].x * poly[(i + 1) % len(poly) + 1].y - poly[(i + 1) % len(poly) + 1].x * poly[i + 1].y))) / 2 ELSE 0.0 END AS area FROM {source}{n})"


def many_queries(steps: tuple[int, ...], n: int, source: str) -> str:
    """q: n queries of each interval length, numbered on."""
    own = [queries(pm, n, source, f"q{i}", i * n) for i, pm in enumerate(steps)]
    return ",\n".join(own) + ", q AS (" + " UNION ALL ".join(f"SELECT * FROM q{i}" for i in range(len(steps))) + ")"


def with_(*parts: str, then: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(parts) + "\n" + then
