"""Runs of similar cells (subfields): the proposed grouping along a curve, its variants and controls.

All of them take cells cell_id, rank, w_min, w_max (and what they need besides) and return cells with
run_id; summarise() gives the runs. A run's id is the rank of its first cell, so ids need no numbering.

A greedy fold is sequential, but forgets all that was before whenever it cuts. So blocks of places are
folded at once as if a run began at each of them, and then each block is replayed from the run that the
one before it left open, up to the first cut that both have; the result is that of one pass over all.
Inside a task the lanes of a block are folded in lockstep on arrays and joined in the same way.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..model import CostModel, printed
from ..sources.tables import written
from .order import positions, with_previous

#: Places of a block are equal above so many bits at least; blocks at most (a row each passes the driver).
BLOCK_BITS, MOST_BLOCKS = 18, 1 << 17
#: Cells of a lane; cells of a block that are kept beside its cuts for the replay.
LANE, HEAD = 256, 1024


@dataclass(frozen=True)
class CostRule:
    """A run takes the next item if its cost falls strictly."""

    model: CostModel

    def sizes(self, lo, hi):
        return self.model.size(lo, hi)

    def joins(self, a, b, si, na, nb, size):
        return self.model.probability(a, b) * (si + size) > self.model.probability(na, nb) * si

    def widest(self, span: int, total: int) -> int:
        """What no product of joins exceeds, for items of that hull and sum of sizes."""
        return self.model.probability(0, span) * max(1, total)

    def swallows(self, a: int, b: int) -> bool:
        """Whether a run of hull a..b takes every item within it."""
        return True


@dataclass(frozen=True)
class ThresholdRule:
    """A run takes the next item while its hull stays under the limit."""

    limit: int

    def sizes(self, lo, hi):
        return hi - lo

    def joins(self, a, b, si, na, nb, size):
        return nb - na < self.limit

    def widest(self, span: int, total: int) -> int:
        return max(span, total)

    def swallows(self, a: int, b: int) -> bool:
        return b - a < self.limit


def fold(lo: list[int], hi: list[int], rule, sizes: list[int] | None = None, carry: tuple[int, int, int] | None = None, seen=None):
    """Items in order, in whole numbers of any size. Returns (places where a run starts, last run's (min,
    max, sum of sizes), the first place that cuts and that `seen` has too: there it stops; else None)."""
    cuts: list[int] = []
    sizes = [rule.sizes(x, y) for x, y in zip(lo, hi, strict=True)] if sizes is None else sizes
    a, b, si = carry or (None, None, None)
    for i, (x, y, z) in enumerate(zip(lo, hi, sizes, strict=True)):
        if a is not None:
            na, nb = (a if a < x else x), (b if b > y else y)
            if rule.joins(a, b, si, na, nb, z):
                a, b, si = na, nb, si + z
                continue
        a, b, si = x, y, z
        cuts.append(i)
        if seen is not None and i in seen:
            return cuts, (a, b, si), i
    return cuts, (a, b, si), None


def lanes(lo: np.ndarray, hi: np.ndarray, rule, sizes: np.ndarray | None = None, lane: int = LANE):
    """fold() of all items without a carry, as (places, last run): lanes are folded side by side on arrays,
    then joined one after the other, each replayed to the first cut that it has too."""
    n = len(lo)
    span = int(hi.max()) - int(lo.min()) if n else 0
    total = None if n < 4 * lane else (sum(sizes.tolist()) if sizes is not None else n * rule.sizes(0, span))
    if total is None or rule.widest(span, total) >= 1 << 62:
        cuts, end, _ = fold(lo.tolist(), hi.tolist(), rule, None if sizes is None else sizes.tolist())
        return np.array(cuts, np.int64), end
    z = rule.sizes(lo, hi) if sizes is None else sizes
    m = n // lane
    x, y, s = (np.ascontiguousarray(v[:m * lane].reshape(m, lane).T) for v in (lo, hi, z))
    cut = np.ones((lane, m), bool)
    a, b, si = x[0], y[0], s[0]
    for t in range(1, lane):
        na, nb = np.minimum(a, x[t]), np.maximum(b, y[t])
        grow = rule.joins(a, b, si, na, nb, s[t])
        a, b, si = np.where(grow, na, x[t]), np.where(grow, nb, y[t]), np.where(grow, si + s[t], s[t])
        cut[t] = ~grow
    ends = list(zip(a.tolist(), b.tolist(), si.tolist(), strict=True))
    cut, state, out = cut.T, ends[0], [np.flatnonzero(cut[:, 0])]
    for j in range(1, m + 1):
        start, stop = j * lane, min(n, (j + 1) * lane)
        own = np.flatnonzero(cut[j]) if j < m else np.zeros(0, np.int64)
        if start == stop:
            break
        cuts, state, met = fold(*(v[start:stop].tolist() for v in (lo, hi)), rule, z[start:stop].tolist(), state, set(own.tolist()))
        fresh = np.array(cuts, np.int64)
        if met is not None:
            fresh, state = np.concatenate([fresh, own[own > met]]), ends[j]
        out.append(fresh + start)
    return np.concatenate(out), state


_SPEC = "block long, first long, n long, cuts array<int>, a long, b long, si string, lo long, hi long, total string, h_lo array<long>, h_hi array<long>, h_size array<long>"
_FIX = "block long, cuts array<int>, at int, whole boolean, a long, b long, si string"


def _sorted(t: pa.Table):
    t = t.sort_by("pos")
    return t, t.column("w_min").to_numpy(), t.column("w_max").to_numpy(), t.column("size").to_numpy() if "size" in t.column_names else None


def _total(lo: np.ndarray, hi: np.ndarray, size: np.ndarray | None, rule) -> int:
    if size is not None:
        return sum(size.tolist())
    if rule.sizes(0, int(hi.max()) - int(lo.min())) * len(lo) < 1 << 62:
        return int(rule.sizes(lo, hi).sum())
    return sum(map(rule.sizes, lo.tolist(), hi.tolist()))


def _speculated(items: DataFrame, rule) -> DataFrame:
    """A row for each block: its cuts as if a run began at its start, the run left open, hull and sum of
    sizes of all of it, and its first cells."""
    schema = {f.split()[0]: f.split()[1] for f in _SPEC.split(", ")}
    kinds = {"long": pa.int64(), "string": pa.string(), "array<int>": pa.list_(pa.int32()), "array<long>": pa.list_(pa.int64())}

    def run(t: pa.Table) -> pa.Table:
        t, lo, hi, size = _sorted(t)
        cuts, (a, b, si) = lanes(lo, hi, rule, size)
        total = _total(lo, hi, size, rule)
        row = (t.column("block")[0].as_py(), t.column("pos")[0].as_py(), len(lo), cuts.tolist(), a, b, str(si), int(lo.min()), int(hi.max()), str(total), lo[:HEAD].tolist(), hi[:HEAD].tolist(), None if size is None else size[:HEAD].tolist())
        return pa.table({k: pa.array([v], kinds[kind]) for (k, kind), v in zip(schema.items(), row, strict=True)})

    return items.groupBy("block").applyInArrow(run, _SPEC)


def _replayed(block, lo, hi, size, cuts, n, carry, rule) -> dict:
    """What the fold from `carry` makes of a block's first items; whole: no more of the block is needed."""
    fresh, (a, b, si), at = fold(lo, hi, rule, size, carry, set(cuts))
    return {"block": block, "cuts": fresh, "at": at, "whole": at is not None or len(lo) == n, "a": a, "b": b, "si": str(si)}


def _fixes(rows: list[dict]) -> pa.RecordBatch:
    types = {"block": pa.int64(), "cuts": pa.list_(pa.int32()), "at": pa.int32(), "whole": pa.bool_(), "a": pa.int64(), "b": pa.int64(), "si": pa.string()}
    return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in types.items()], list(types))


def _replays(spec: DataFrame, items: DataFrame, carries: list, rule) -> DataFrame:
    """Replay the blocks of `carries` (block, a, b, si as text): from their first cells, and those that
    haven't met their cuts there from all of theirs."""
    sent = spec.sparkSession.createDataFrame(carries, "block long, c_a long, c_b long, c_si string")
    due = spec.join(F.broadcast(sent), "block")  # a row a block, MOST_BLOCKS at most

    def heads(batches):
        for b in batches:
            rows = [_replayed(r["block"], r["h_lo"], r["h_hi"], r["h_size"], r["cuts"], r["n"], (r["c_a"], r["c_b"], int(r["c_si"])), rule) for r in b.to_pylist()]
            yield _fixes(rows)

    first = written(due.select("block", "n", "cuts", "h_lo", "h_hi", "h_size", "c_a", "c_b", "c_si").mapInArrow(heads, _FIX), "replays")
    long = first.where(~F.col("whole")).select("block")
    if long.isEmpty():
        return first

    def full(t: pa.Table, told: pa.Table) -> pa.Table:
        r = told.to_pylist()[0]
        _, lo, hi, size = _sorted(t)
        return pa.Table.from_batches([_fixes([_replayed(r["block"], lo.tolist(), hi.tolist(), None if size is None else size.tolist(), r["cuts"], r["n"], (r["c_a"], r["c_b"], int(r["c_si"])), rule)])])

    told = due.join(F.broadcast(long), "block").select("block", "n", "cuts", "c_a", "c_b", "c_si")
    again = items.join(F.broadcast(long), "block").groupBy("block").cogroup(told.groupBy("block")).applyInArrow(full, _FIX)
    return written(first.where("whole").unionByName(again), "replays")


def bits_for(n: int) -> int:
    """Bits of a block for n places, so that there are MOST_BLOCKS blocks at most."""
    return max(BLOCK_BITS, (-(-n // MOST_BLOCKS) - 1).bit_length())


def greedy_starts(items: DataFrame, rule, block_bits: int | None = None) -> tuple[DataFrame, DataFrame | None, int]:
    """The starts of the runs that one pass over the items (dense pos, w_min, w_max and maybe size) makes:
    (start, opens _b, _open: the run that a block's first items belong to, bits of a block). Blocks grow
    with the table, so that the row for each block that the driver sees stays bounded by MOST_BLOCKS."""
    n = (items.agg(F.max("pos")).first()[0] or 0) + 1
    bits = block_bits or bits_for(n)
    dealt = items.withColumn("block", F.shiftright("pos", bits))
    if n <= 1 << bits:
        starts = _block_starts(items, rule, bits)
        return starts, None, bits
    dealt = written(dealt, "blocks")  # read again by replays
    spec = written(_speculated(dealt, rule), "speculated")
    seen = sorted(spec.select("block", "a", "b", "si", "lo", "hi", "total", F.element_at("cuts", -1).alias("last"), "first").collect())
    ends = {r.block: (r.a, r.b, int(r.si)) for r in seen}
    own, used, kept, swallowed, fixes, before = dict(ends), {}, {}, set(), [], {}
    while True:
        due, swallowed, prev = [], set(), None
        for r in seen:
            if prev is not None:
                carry = before[r.block] = ends[prev]
                if carry[0] <= r.lo and r.hi <= carry[1] and rule.swallows(*carry[:2]):
                    swallowed.add(r.block)  # within the open run's hull: taken as a whole
                    ends[r.block] = (carry[0], carry[1], carry[2] + int(r.total))
                elif used.get(r.block) != carry:
                    due.append((r.block, carry[0], carry[1], str(carry[2])))
                    ends[r.block] = kept.get(r.block, own[r.block])
                else:
                    ends[r.block] = kept[r.block]
            prev = r.block
        if not due:
            break
        for b, x, y, z in due:
            used[b] = (x, y, int(z))
        done = _replays(spec, dealt, due, rule).withColumn("round", F.lit(len(fixes)))
        fixes.append(done)
        for r in done.select("block", "at", "a", "b", "si").collect():
            kept[r.block] = ends[r.block] = own[r.block] if r.at is not None else (r.a, r.b, int(r.si))
    cuts = spec.select("block", "first", "cuts")
    if fixes:
        every = fixes[0]
        for f in fixes[1:]:
            every = every.unionByName(f)
        newest = every.groupBy("block").agg(F.max_by(F.struct("cuts", "at"), "round").alias("fix"))
        gone = spec.sparkSession.createDataFrame([(b,) for b in swallowed], "block long")
        settled = F.when(F.col("fix").isNull(), F.col("cuts")).otherwise(F.concat(F.col("fix.cuts"), F.filter("cuts", lambda c: c > F.coalesce(F.col("fix.at"), F.lit((1 << 31) - 1)))))
        cuts = cuts.join(F.broadcast(gone), "block", "left_anti").join(newest, "block", "left").select("block", "first", settled.alias("cuts"))
    elif swallowed:
        cuts = cuts.where(~F.col("block").isin(list(swallowed)))
    starts = cuts.select("block", F.explode("cuts").alias("c"), "first").select("block", (F.col("first") + F.col("c")).alias("start"))
    starts = written(starts, "starts")
    tails, opens, last = {r.block: r.t for r in starts.groupBy("block").agg(F.max("start").alias("t")).collect()}, [], None
    for r in seen:
        if last is not None:
            opens.append((r.block, last))
        last = tails.get(r.block, last)
    return starts.select("start"), spec.sparkSession.createDataFrame(opens, "_b long, _open long"), bits


def assign(cells: DataFrame, starts: DataFrame, block_bits: int, opens: DataFrame | None = None, block: str | None = None) -> DataFrame:
    """Cells with the start of the run they lie in: the last start at or before their rank. Starts travel as
    rows among the cells, so this is one shuffle of the cells by block of ranks; they leave it sorted by
    rank within blocks. opens: the run that a block's first cells belong to. block: keep the block as that."""
    b = F.shiftright("rank", block_bits)
    marks = starts.select(F.col("start").alias("rank"), F.shiftright("start", block_bits).alias("_b"), F.col("start").alias("_start"))
    if opens is not None:
        marks = marks.unionByName(opens.select(F.shiftleft("_b", block_bits).alias("rank"), "_b", F.col("_open").alias("_start")))
    rows = cells.withColumn("_b", b).withColumn("_start", F.lit(None).cast("long")).unionByName(marks, allowMissingColumns=True)
    line = W.partitionBy("_b").orderBy("rank", F.col("_start").isNull(), "_start").rowsBetween(W.unboundedPreceding, 0)
    named = rows.withColumn("run_id", F.last("_start", ignorenulls=True).over(line)).where(F.col("_start").isNull()).drop("_start")
    return named.withColumnRenamed("_b", block) if block else named.drop("_b")


def _items(cells: DataFrame) -> DataFrame:
    return cells.select(F.col("rank").alias("pos"), "w_min", "w_max")


def _block_starts(items: DataFrame, rule, bits: int) -> DataFrame:
    """Starts of runs that end at the borders of blocks."""

    def run(t: pa.Table) -> pa.Table:
        t, lo, hi, size = _sorted(t)
        return pa.table({"start": pa.array(t.column("pos").to_numpy()[lanes(lo, hi, rule, size)[0]], pa.int64())})

    return items.withColumn("block", F.shiftright("pos", bits)).groupBy("block").applyInArrow(run, "start long")


def curve_runs(cells: DataFrame, model: CostModel | None = None, mode: str = "exact", block_bits: int | None = None, block: str | None = None) -> DataFrame:
    """Greedy runs along the cells' dense ranks; S4 by ranks of another curve.

    exact: the result of one pass over all cells, whatever the blocks (see greedy_starts). block: runs end
    at the borders of blocks of 2**block_bits ranks."""
    rule = CostRule(model or printed())
    if mode == "block":
        bits = block_bits or bits_for((cells.agg(F.max("rank")).first()[0] or 0) + 1)
        return assign(cells, _block_starts(_items(cells), rule, bits), bits, None, block)
    starts, opens, bits = greedy_starts(_items(cells), rule, block_bits)
    return assign(cells, starts, bits, opens, block)


def sql_runs(cells: DataFrame, model: CostModel | None = None, block_bits: int = 10) -> DataFrame:
    """S3: block-local greedy runs by a fold over a collected block, in SQL functions alone; blocks are
    bounded by their ranks."""
    m = model or printed()
    row = F.struct("rank", "w_min", "w_max")
    zero = F.struct(F.lit(None).cast("long").alias("lo"), F.lit(None).cast("long").alias("hi"), F.lit(0).cast("long").alias("si"), F.array().cast("array<long>").alias("starts"))

    def step(s, c):
        size = m.size(c["w_min"], c["w_max"])
        grow = s["lo"].isNotNull() & m.lowers_column(s["lo"], s["hi"], s["si"], c["w_min"], c["w_max"])
        more = F.struct(F.least(s["lo"], c["w_min"]).alias("lo"), F.greatest(s["hi"], c["w_max"]).alias("hi"), (s["si"] + size).alias("si"), s["starts"].alias("starts"))
        new = F.struct(c["w_min"].alias("lo"), c["w_max"].alias("hi"), size.cast("long").alias("si"), F.concat(s["starts"], F.array(c["rank"])).alias("starts"))
        return F.when(F.coalesce(grow, F.lit(False)), more).otherwise(new)

    blocks = cells.select("rank", "w_min", "w_max").withColumn("block", F.shiftright("rank", block_bits))
    folded = blocks.groupBy("block").agg(F.aggregate(F.array_sort(F.collect_list(row)), zero, step)["starts"].alias("starts"))
    return assign(cells, folded.select(F.explode("starts").alias("start")), block_bits)


def threshold_runs(cells: DataFrame, limit: int, block_bits: int | None = None) -> DataFrame:
    """A run grows along the curve while its hull's size stays under limit; the result of one pass."""
    starts, opens, bits = greedy_starts(_items(cells), ThresholdRule(limit), block_bits)
    return assign(cells, starts, bits, opens)


def fixed_runs(cells: DataFrame, n: int) -> DataFrame:
    """N cells to a run."""
    return cells.withColumn("run_id", F.call_function("div", F.col("rank"), F.lit(n).cast("long")) * n)


def singletons(cells: DataFrame) -> DataFrame:
    """A run for each cell."""
    return cells.withColumn("run_id", F.col("rank"))


def whole(cells: DataFrame) -> DataFrame:
    """One run."""
    return cells.withColumn("run_id", F.lit(0).cast("long"))


def adjacent_only(cells: DataFrame, block_bits: int = BLOCK_BITS) -> DataFrame:
    """Runs (cells with run_id, ix, iy) cut wherever two followers don't share an edge. Works by blocks
    of ranks, so that a run of any length is spread; a row a block passes through the driver."""
    told = with_previous(cells.select("rank", "ix", "iy", "run_id"), ["ix", "iy", "run_id"], block_bits)
    apart = (F.abs(F.col("ix") - F.col("_before_ix")) + F.abs(F.col("iy") - F.col("_before_iy")) != 1) | (F.col("run_id") != F.col("_before_run_id"))
    starts = written(told.where(F.coalesce(apart, F.lit(True))).select(F.col("rank").alias("start")), "starts")
    tails = {r.b: r.t for r in starts.groupBy(F.shiftright("start", block_bits).alias("b")).agg(F.max("start").alias("t")).collect()}
    opens, last = [], None
    for b in range(((cells.agg(F.max("rank")).first()[0] or 0) >> block_bits) + 1):
        if last is not None:
            opens.append((b, last))
        last = tails.get(b, last)
    known = cells.sparkSession.createDataFrame(opens, "_b long, _open long")
    return assign(cells.drop("run_id"), starts, block_bits, known)


def summarise(named: DataFrame, model: CostModel | None = None, extra: tuple[str, ...] = (), area: Column | None = None) -> DataFrame:
    """Runs run_id, w_min, w_max, ptr_start, ptr_end, n_cells, si and the extras asked for: avg (mean
    of the cells' middles), sum (of their sizes), count, area (of the cells; given as a Column)."""
    m = model or printed()
    more = {"avg": F.avg((F.col("w_min") + F.col("w_max")) / 2).alias("w_avg"), "sum": F.sum(F.col("w_max") - F.col("w_min")).alias("w_sum"), "count": F.count("*").alias("w_count")}
    if "area" in extra:
        more["area"] = F.sum(area).alias("area")
    return named.groupBy("run_id").agg(
        F.min("w_min").alias("w_min"), F.max("w_max").alias("w_max"), F.min("rank").alias("ptr_start"), F.max("rank").alias("ptr_end"),
        F.count("*").alias("n_cells"), F.sum(m.size(F.col("w_min"), F.col("w_max"))).alias("si"), *[more[e] for e in extra])


def super_runs(runs: DataFrame, model: CostModel | None = None, levels: int = 1, block_bits: int | None = None) -> DataFrame:
    """The greedy rule over runs, each with the accumulated size of its cells, in one pass over all; and
    over its result again, so many times: runs with super_id, the pointer of the first run in the group."""
    rule = CostRule(model or printed())
    out, top = runs.withColumn("super_id", F.col("ptr_start")), runs.select("ptr_start", "w_min", "w_max", "si")
    for _ in range(levels):
        placed = positions(top, ["ptr_start"], "pos")
        starts, opens, bits = greedy_starts(placed.select("pos", "w_min", "w_max", F.col("si").alias("size")), rule, block_bits)
        grouped = assign(placed.withColumnRenamed("pos", "rank"), starts, bits, opens)
        heads = grouped.where("rank = run_id").select(F.col("run_id"), F.col("ptr_start").alias("_to"))
        named = written(grouped.select("run_id", F.col("ptr_start").alias("super_id"), "w_min", "w_max", "si").join(heads, "run_id").drop("run_id"), "super")
        out = out.join(named.select("super_id", "_to"), "super_id").drop("super_id").withColumnRenamed("_to", "super_id")
        top = named.groupBy(F.col("_to").alias("ptr_start")).agg(F.min("w_min").alias("w_min"), F.max("w_max").alias("w_max"), F.sum("si").alias("si"))
    return out


def quad_split(cells: DataFrame, limit: int, bits: int) -> DataFrame:
    """Quadrants cut in four until their hull's size is under limit: level (0: single cells), qx, qy,
    w_min, w_max, n_cells. Hulls are made from the finest level up, each from the one below; as a part's
    hull is never larger than the whole's, the quadrants wanted are those that fit while their parent
    doesn't, and the single cells that don't fit themselves."""
    half = lambda c: F.shiftright(c, 1)
    level = written(cells.select(F.col("ix").alias("qx"), F.col("iy").alias("qy"), "w_min", "w_max", F.lit(1).cast("long").alias("n_cells")), "quads")
    found = None
    fits = F.col("w_max") - F.col("w_min") < limit
    for l in range(bits + 1):
        up = written(level.groupBy(half("qx").alias("qx"), half("qy").alias("qy")).agg(F.min("w_min").alias("w_min"), F.max("w_max").alias("w_max"), F.sum("n_cells").alias("n_cells")), "quads")
        good = level.where(fits | F.lit(l == 0))
        if l < bits:
            large = up.where(fits).select(F.col("qx").alias("_x"), F.col("qy").alias("_y"))
            good = good.join(large, (half("qx") == F.col("_x")) & (half("qy") == F.col("_y")), "left_anti")
        own = good.select(F.lit(l).alias("level"), "qx", "qy", "w_min", "w_max", "n_cells")
        found, level = own if found is None else found.unionByName(own), up
    return found
