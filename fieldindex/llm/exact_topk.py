"""Exact top-k inner products without random access.

A shard of the candidates keeps one list for each component, sorted by value. A query reads each list from
the end where its own component makes the largest products, a stretch at a time. What has been read of a
row gives a lower bound (its unread lists can't fall below their last entries) and an upper bound (they
can't rise above the reading position). Rows whose upper bound is under the k-th lower bound are outsiders;
reading stops when few others are left, and these are scored in full. Shards' winners are merged.

The lists of a shard are made once and written to the shared folder; blocks of queries are sent to them.
Vectors whose scaled components are too wide for sums in 64 bits (2**25 or more; less above 8192 components)
are scored beside the lists, in whole numbers of any size, and so are queries with one.

Defined results: vectors as in vectors.clean, each of them takes part; scores that a 64-bit number can't hold
are its nearest end (and scaled components beyond a double's range the largest of that); equal scores go to the smaller id; fewer candidates than k give all; vectors of any
length, those of fewer components as if filled up with zeros; an empty table gives no rows; repeated ids
count once; other columns are not read, whatever their names.
"""

from __future__ import annotations

import io

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ._shared import PublishedFile, discard, filesystem, remove, scratch, table, written
from .vectors import clean, matrix

SCALE, K = 1024, 10
#: Rows of a shard and queries of a block at most (about), rows that a shard has at least to be cut.
SHARD, BLOCK, LEAST = 16384, 2048, 2048
#: Parts that work is dealt into at most.
TASKS = 20_000
#: Depths, as parts of a list, at which reading pauses to compare bounds.
STRETCHES = (1 / 64, 1 / 16, 1 / 4, 1 / 2, 5 / 8, 3 / 4, 7 / 8, 1)
_MOST = (1 << 63) - 1


def wide_from(width: int) -> float:
    """Scaled components from here on are summed in whole numbers of any size."""
    return min(float(1 << 25), (2.0**62 / max(1, width)) ** 0.5)


class Shard:
    """Rows of whole numbers that aren't wide, and their lists."""

    def __init__(self, ids: np.ndarray, rows: np.ndarray, order: np.ndarray | None = None):
        if order is None:
            by_id = np.argsort(ids)
            ids, rows = ids[by_id], rows[by_id]
            order = np.ascontiguousarray(np.argsort(rows, axis=0, kind="stable").T.astype(np.int32))
        self.ids, self.rows, self.order = ids, rows, order
        self.values = np.take_along_axis(rows.T, order, 1).astype(np.float64)
        self.place = np.empty_like(order)
        self.peak = np.abs(rows).max(0, initial=0).astype(np.float64)
        np.put_along_axis(self.place, order, np.arange(len(ids), dtype=np.int32)[None, :].repeat(len(order), 0), 1)

    def dump(self) -> bytes:
        out = io.BytesIO()
        np.savez(out, ids=self.ids, rows=self.rows.astype(np.int32), order=self.order)
        return out.getvalue()

    @classmethod
    def load(cls, data: bytes) -> Shard:
        held = np.load(io.BytesIO(data))
        return cls(held["ids"], held["rows"].astype(np.int64), held["order"])

    def top(self, q: np.ndarray, own: int, k: int) -> tuple[np.ndarray, np.ndarray, int]:
        """(ids, scores) of the k best rows but `own`, best first, and how many list entries were read."""
        n, signs = len(self.ids), (np.flatnonzero(q > 0), np.flatnonzero(q < 0))
        weight = [q[d].astype(np.float64)[:, None] for d in signs]
        edge = [self.values[signs[0], 0], self.values[signs[1], -1]] if n else [np.zeros(0)] * 2
        last = np.concatenate([w[:, 0] * e for w, e in zip(weight, edge, strict=True)])
        slack = (2 * len(q) + 8) * 2.0**-23 * float(np.abs(q).astype(np.float64) @ self.peak)  # bounds are sums of so many 32-bit terms
        known, active, read = np.zeros(n), np.flatnonzero(self.ids != own), 0
        for part in STRETCHES:
            to = n if part == 1 else int(n * part)
            if len(active) <= 4 * k or to <= read:
                continue
            up, down = signs
            rows = np.concatenate([self.order[up, n - to:n - read].ravel(), self.order[down, read:to].ravel()])
            gain = np.concatenate([(weight[0] * self.values[up, n - to:n - read]).ravel(), (weight[1] * self.values[down, read:to]).ravel()])
            known += np.bincount(rows, gain, n)
            read = to
            if read == n:
                low = high = known[active]
            else:
                front = np.concatenate([weight[0][:, 0] * self.values[up, n - read], weight[1][:, 0] * self.values[down, read - 1]])
                whole = len(active) == n
                place = [self.place[d] if whole else self.place[np.ix_(d, active)] for d in signs]
                unseen = np.concatenate([place[0] < n - read, place[1] >= read]).astype(np.float32)
                low, high = np.stack([last, front]).astype(np.float32) @ unseen + known[active]
            if len(active) > k:
                bar = np.partition(low, len(low) - k)[len(low) - k]
                active = active[high >= bar - slack]
        exact = self.rows[active] @ q
        best = np.lexsort((self.ids[active], -exact))[:k]
        return self.ids[active[best]], exact[best], read * sum(map(len, signs))


def scaled(column, width: int, scale: int = SCALE) -> np.ndarray:
    """floor(scale * x) of a column of vectors, in double precision (exact for powers of two)."""
    with np.errstate(over="ignore"):
        return np.clip(np.floor(matrix(column, width) * scale), -np.finfo(float).max, np.finfo(float).max)


def exact_scores(rows: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Inner products of whole numbers in doubles, of any size, held to 64 bits."""
    ask = [int(x) for x in q]
    return np.array([max(-_MOST - 1, min(_MOST, sum(int(x) * y for x, y in zip(r, ask, strict=True) if y and x))) for r in rows.tolist()], np.int64)


_FOUND = "query_id long, vec_id long, score long"


def shard_lists(vectors: DataFrame, root: str, shards: int, width: int) -> DataFrame:
    """Deal vectors (vec_id, v) into shards by a hash of their ids and write each one's lists under root:
    s, file; the rows that are too wide for lists are kept in a file of their own beside it."""

    def run(t: pa.Table) -> pa.Table:
        s, ids, rows = t.column("s")[0].as_py(), t.column("vec_id").to_numpy(), scaled(t.column("v"), width)
        wide = (np.abs(rows) >= wide_from(width)).any(1)
        name = f"shard-{s:06d}.npz"
        for part, data in ((name, Shard(ids[~wide], rows[~wide].astype(np.int64)).dump()), (f"wide-{name}", _dump(ids[wide], rows[wide]))):
            out = PublishedFile(root, part)
            out.write(data)
            out.close()
        return pa.table({"s": pa.array([s], pa.int32()), "file": [name]})

    dealt = vectors.select("vec_id", "v", F.pmod(F.xxhash64("vec_id"), F.lit(shards)).cast("int").alias("s"))
    return written(dealt.repartition(min(TASKS, 4 * shards), "s").groupBy("s").applyInArrow(run, "s int, file string"), "shards")


def _dump(ids: np.ndarray, rows: np.ndarray) -> bytes:
    out = io.BytesIO()
    np.savez(out, ids=ids, rows=rows)
    return out.getvalue()


def _read(root: str, name: str) -> bytes:
    fs, base = filesystem(root)
    with fs.open_input_file(f"{base}/{name}") as f:
        return f.read()


def top_k(vectors: DataFrame, queries: DataFrame, k: int = K, shard: int = SHARD, block: int = BLOCK) -> DataFrame:
    """query_id, rank, vec_id, score. vectors, queries: vec_id long, v array<double>; a query never finds its
    own id. The lists of each shard are written once; queries are dealt into blocks by a hash of their ids,
    and each block is sent to each shard."""
    spark = vectors.sparkSession
    n, m, width = vectors.count(), queries.count(), vectors.agg(F.max(F.size("v"))).first()[0] or 0
    shards = max(1, -(-n // shard), min(2 * spark.sparkContext.defaultParallelism, n // LEAST))
    blocks = max(1, -(-m // block))
    root = scratch(spark, "topk")
    lists = shard_lists(vectors, root, shards, width)
    right = queries.select("vec_id", "v", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int").alias("b"), F.explode(F.sequence(F.lit(0), F.lit(shards - 1))).alias("s"))
    right = right.where(F.lit(n > 0)).join(F.broadcast(lists), "s")  # a row a shard

    def run(asked: pa.Table) -> pa.Table:
        name = asked.column("file")[0].as_py()
        own = Shard.load(_read(root, name))
        held = np.load(io.BytesIO(_read(root, f"wide-{name}")))
        wide_ids, wide = held["ids"], held["rows"]
        out: list[tuple] = []
        for qid, q in zip(asked.column("vec_id").to_pylist(), scaled(asked.column("v"), width), strict=True):
            if (np.abs(q) >= wide_from(width)).any():
                ids, scores = own.ids, exact_scores(own.rows, q)
            else:
                ids, scores, _ = own.top(q.astype(np.int64), qid, k)
            ids, scores = np.concatenate([ids, wide_ids]), np.concatenate([scores, exact_scores(wide, q)])
            ids, scores = ids[ids != qid], scores[ids != qid]
            best = np.lexsort((ids, -np.maximum(scores, -_MOST)))[:k]
            out += zip([qid] * len(best), ids[best].tolist(), scores[best].tolist(), strict=True)
        return pa.table({c: pa.array([r[i] for r in out], pa.int64()) for i, c in enumerate(("query_id", "vec_id", "score"))})

    # each shard and block is a good deal of work on few rows: tasks are not to be put together by their bytes
    found = written(right.repartition(min(TASKS, 4 * shards * blocks), "s", "b").groupBy("s", "b").applyInArrow(run, _FOUND), "topk-found")
    discard(lists)
    remove(spark, root)
    best = W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op1_exact_topk(spark, sf_dir: str) -> DataFrame:
    """The 10 best of every hundredth vector among all."""
    rows = written(clean(table(spark, sf_dir, "embeddings")), "vectors")
    return top_k(rows, rows.where(F.col("vec_id") % 100 == 0))


ORACLE = """
WITH e AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(1024 * CAST(x AS DOUBLE)) AS BIGINT)) AS q FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0),
s AS (
  SELECT a.vec_id AS query_id, b.vec_id, CAST(list_sum(list_transform(list_zip(a.q, b.q), lambda p: p[1] * p[2])) AS BIGINT) AS score
  FROM e a JOIN e b ON a.vec_id <> b.vec_id WHERE a.vec_id % 100 = 0),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 10
"""
