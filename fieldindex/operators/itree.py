"""A packed one-dimensional interval tree as a table, and its search by joins.

Entries entry_id, w_min, w_max, ptr_start, ptr_end are put in order and cut into nodes of `fan`; nodes are
cut into nodes of the next level, and so on to one root. A node's children are a range of ids of the level
below (of the entries' positions at level 0), and the parent of id i is i div fan.
"""

from __future__ import annotations

import heapq

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import written
from .order import positions

PAGE = 4096


def _div(c, n: int):
    return F.call_function("div", F.col(c), F.lit(n).cast("long"))


def pack(entries: DataFrame, fan: int = 128, order: str = "mid") -> tuple[DataFrame, DataFrame]:
    """(entries with pos, nodes). order: mid (of the interval), lo, or rank (of the first cell)."""
    by = {"mid": F.col("w_min") + F.col("w_max"), "lo": F.col("w_min"), "rank": F.col("ptr_start")}[order]
    placed = written(positions(entries.withColumn("_by", by), ["_by", "w_min", "entry_id"], "pos").drop("_by"), "entries")
    level, nodes, below = 0, None, placed.select("pos", "w_min", "w_max")
    while True:
        made = written(below.groupBy(_div("pos", fan).alias("node_id")).agg(
            F.min("w_min").alias("w_min"), F.max("w_max").alias("w_max"), F.min("pos").alias("child_lo"), F.max("pos").alias("child_hi")), "nodes")
        own = made.select(F.lit(level).alias("level"), "node_id", "w_min", "w_max", "child_lo", "child_hi")
        nodes = own if nodes is None else nodes.unionByName(own)
        if made.count() <= 1:
            return placed, nodes
        below, level = made.select(F.col("node_id").alias("pos"), "w_min", "w_max"), level + 1


def search(placed: DataFrame, nodes: DataFrame, queries: DataFrame, fan: int = 128) -> tuple[DataFrame, DataFrame]:
    """(hits qid, entry_id, ptr_start, ptr_end; visits qid, level, n). One equi-join a level: the
    children of the nodes reached, whose intervals meet the query."""
    height = nodes.agg(F.max("level")).first()[0]
    meets = (F.col("w_min") <= F.col("hi")) & (F.col("w_max") >= F.col("lo"))
    asked = queries.select("qid", "lo", "hi")
    if height is None:
        return placed.select(F.lit(0).alias("qid"), "entry_id", "ptr_start", "ptr_end").limit(0), placed.select(F.lit(0).alias("qid"), F.lit(0).alias("level"), F.lit(0).cast("long").alias("n")).limit(0)
    root = nodes.where(F.col("level") == height)
    front = asked.join(root.select("node_id", "w_min", "w_max"), meets).select("qid", "lo", "hi", "node_id")  # a row by the queries
    visits = front.select("qid", F.lit(height).alias("level"))
    for level in range(height - 1, -1, -1):
        own = nodes.where(F.col("level") == level).select(_div("node_id", fan).alias("parent"), F.col("node_id").alias("_id"), "w_min", "w_max")
        front = front.join(own, (F.col("node_id") == F.col("parent")) & meets).select("qid", "lo", "hi", F.col("_id").alias("node_id"))
        visits = visits.unionByName(front.select("qid", F.lit(level).alias("level")))
    leaves = placed.select(_div("pos", fan).alias("parent"), "entry_id", "w_min", "w_max", "ptr_start", "ptr_end")
    hits = front.join(leaves, (F.col("node_id") == F.col("parent")) & meets).select("qid", "entry_id", "ptr_start", "ptr_end")
    return hits, visits.groupBy("qid", "level").agg(F.count("*").alias("n"))


class HeldTree:
    """X3, X4 for single queries: the nodes of a packed tree at the driver, as arrays, and its entries too if
    there are HELD at most; else the leaves reached are read from the entries' table, sorted by place. A
    tree of more nodes than HELD (128 times as many entries) is an error: search it by joins."""

    HELD = 1 << 20

    def __init__(self, entries: DataFrame, nodes: DataFrame, fan: int):
        self.fan, self.entries, self.levels, self.kept = fan, entries, [], None
        if nodes.count() > self.HELD:
            raise ValueError("too many nodes to hold; use search()")
        t = nodes.orderBy("level", "node_id").toArrow()
        level = t.column("level").to_numpy()
        for l in range(int(level.max()) + 1 if len(level) else 0):
            own = t.filter(level == l)
            self.levels.append(tuple(own.column(c).to_numpy() for c in ("w_min", "w_max", "child_lo", "child_hi")))
        if len(level) and int(self.levels[0][3][-1]) < self.HELD:
            e = entries.select("pos", "w_min", "w_max", "ptr_start", "ptr_end").orderBy("pos").toArrow()
            self.kept = tuple(e.column(c).to_numpy() for c in ("w_min", "w_max", "ptr_start", "ptr_end"))

    @staticmethod
    def _spread(lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """All numbers of the ranges lo..hi."""
        n = hi - lo + 1
        return np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))

    def leaves(self, lo: int | None, hi: int | None) -> tuple[np.ndarray, np.ndarray, list[int]]:
        """(first, last place of the entries of each leaf reached, nodes visited by level from the root)."""
        reached, visits = np.zeros(1 if self.levels else 0, np.int64), []
        first = last = reached
        for w_min, w_max, child_lo, child_hi in reversed(self.levels):
            meets = np.ones(len(reached), bool)
            if lo is not None:
                meets &= w_max[reached] >= lo
            if hi is not None:
                meets &= w_min[reached] <= hi
            reached = reached[meets]
            visits.append(len(reached))
            first, last = child_lo[reached], child_hi[reached]
            reached = self._spread(first, last)
        return first, last, visits

    def search(self, lo: int | None, hi: int | None, most: int | None = None) -> tuple[np.ndarray, np.ndarray] | None:
        """ptr_start, ptr_end of the entries that meet the query; None if leaves hold more than `most`."""
        first, last, _ = self.leaves(lo, hi)
        if most is not None and int((last - first + 1).sum()) > most:
            return None
        if not len(first):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        if self.kept is not None:
            at = self._spread(first, last)
            w_min, w_max, start, end = (c[at] for c in self.kept)
            meets = np.ones(len(at), bool)
            if lo is not None:
                meets &= w_max >= lo
            if hi is not None:
                meets &= w_min <= hi
            return start[meets], end[meets]
        from .query import fetch_ranges, merged

        got = fetch_ranges(self.entries, merged(first, last, gap=self.fan), lo, hi, "pos").select("ptr_start", "ptr_end").toArrow()
        return got.column(0).to_numpy(), got.column(1).to_numpy()


class RStar1D:
    """A dynamic R*-tree over intervals, held by the driver; a reference for small inputs."""

    MOST = 200_000

    def __init__(self, fan: int = 128):
        self.fan, self.least = fan, max(2, int(fan * 0.4))
        self.root: dict = {"leaf": True, "items": []}
        self.height, self.size = 1, 0

    @staticmethod
    def hull(items) -> tuple[int, int]:
        return min(i[0] for i in items), max(i[1] for i in items)

    def insert(self, lo: int, hi: int, payload) -> None:
        if self.size >= self.MOST:
            raise ValueError("this tree is for small inputs")
        self.size += 1
        self._reinserted = set()
        self._insert((lo, hi, payload), 0)

    def _insert(self, item, level: int) -> None:
        path, node, depth = [], self.root, self.height - 1
        while depth > level:
            path.append(node)
            node = self._choose(node, item, depth == 1)[2]
            depth -= 1
        node["items"].append(item)
        self._overflow(path, node, level)

    def _choose(self, node, item, above_leaves: bool):
        def cost(c):
            lo, hi = min(c[0], item[0]), max(c[1], item[1])
            grow, length = (hi - lo) - (c[1] - c[0]), c[1] - c[0]
            if not above_leaves:
                return grow, length
            shared = sum(max(0, min(hi, o[1]) - max(lo, o[0])) - max(0, min(c[1], o[1]) - max(c[0], o[0])) for o in node["items"] if o is not c)
            return shared, grow, length

        near = heapq.nsmallest(32, node["items"], key=lambda c: max(c[1], item[1]) - min(c[0], item[0]) - (c[1] - c[0]))
        best = min(near, key=cost)
        i = next(k for k, c in enumerate(node["items"]) if c is best)
        node["items"][i] = (min(best[0], item[0]), max(best[1], item[1]), best[2])
        return node["items"][i]

    def _tighten(self, path, node) -> None:
        for parent in reversed(path):
            for k, c in enumerate(parent["items"]):
                if c[2] is node:
                    parent["items"][k] = (*self.hull(node["items"]), node)
            node = parent

    def _overflow(self, path, node, level: int) -> None:
        if len(node["items"]) <= self.fan:
            return
        if path and level not in self._reinserted:  # the far third goes in anew, once a level
            self._reinserted.add(level)
            lo, hi = self.hull(node["items"])
            node["items"].sort(key=lambda i: abs((i[0] + i[1]) - (lo + hi)))
            keep = len(node["items"]) - max(1, int(self.fan * 0.3))
            again, node["items"] = node["items"][keep:], node["items"][:keep]
            self._tighten(path, node)
            for item in again:
                self._insert(item, level)
            return
        best = None
        for key in (lambda i: (i[0], i[1]), lambda i: (i[1], i[0])):
            items = sorted(node["items"], key=key)
            for k in range(self.least, len(items) - self.least + 1):
                a, b = self.hull(items[:k]), self.hull(items[k:])
                score = (max(0, min(a[1], b[1]) - max(a[0], b[0])), (a[1] - a[0]) + (b[1] - b[0]))
                if best is None or score < best[0]:
                    best = (score, items[:k], items[k:])
        _, one, two = best
        other = {"leaf": node["leaf"], "items": two}
        node["items"] = one
        if not path:
            self.root = {"leaf": False, "items": [(*self.hull(one), node), (*self.hull(two), other)]}
            self.height += 1
            return
        self._tighten(path, node)
        path[-1]["items"].append((*self.hull(two), other))
        self._overflow(path[:-1], path[-1], level + 1)

    @classmethod
    def over(cls, entries: DataFrame, fan: int = 128) -> RStar1D:
        """The tree of a table of entries (entry_id, w_min, w_max, ptr_start), put in by their pointers."""
        tree = cls(fan)
        rows = entries.select("w_min", "w_max", "entry_id", "ptr_start").limit(cls.MOST + 1).toArrow().sort_by("ptr_start")
        for lo, hi, e in zip(*(rows.column(c).to_pylist() for c in ("w_min", "w_max", "entry_id")), strict=True):
            tree.insert(lo, hi, e)
        return tree

    def search(self, lo: int, hi: int) -> tuple[list, int]:
        """(payloads of the intervals that meet lo..hi, nodes visited)."""
        found, stack, visits = [], [self.root], 0
        while stack:
            node = stack.pop()
            visits += 1
            for a, b, c in node["items"]:
                if a <= hi and b >= lo:
                    (found if node["leaf"] else stack).append(c)
        return found, visits
