"""Approximate nearest neighbours by cosine: NN-descent graph and greedy graph search.

Building: a few random-projection trees (cut by range partitioning and, within a partition, by medians)
give each node its first neighbours. Then, round by round, each node gathers its neighbours and those it
is a neighbour of, and every pair among them where one is new is compared; what is nearer than a node's
farthest neighbour is proposed to it, and each node keeps the K best. Rounds go on until few lists change.
Vectors travel as 8-bit codes. Searching: from its entry nodes a query expands the best nodes of its beam
that it has not expanded, until all of its beam is; the beam's best are measured on the original vectors.

The effort follows the table: PROBES of the queries are also answered by brute force, and the beam is doubled
until the search finds TARGET of their true neighbours (or is as wide as the table). Queries start from their
own node's neighbours and from a few nodes that are the same for all, chosen by a hash.

Defined results: vectors as in vectors.clean, zero vectors take no part; fewer candidates than asked for
give all; ties go to the smaller id; an empty table gives no rows; repeated ids count once; vectors of any
length; other columns are not read, whatever their names. Every vector is indexed.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ._shared import discard, table, written
from .vectors import clean, matrix

#: Neighbours of a node; trees; leaf size; share of changed entries that ends the rounds; rounds and hops
#: after which something must be wrong, an error.
K, TREES, LEAF, SETTLED, ROUNDS, HOPS = 30, 5, 128, 0.005, 60, 500
#: Proposals for one node out of one neighbourhood; least beam; share of it that is expanded at once.
PROPOSALS, BEAM, WIDTH = 10, 128, 3 / 8
#: Queries that are also answered by brute force; share of their true neighbours that the search must find.
PROBES, TARGET = 100, 0.93
#: Links, and neighbours with their codes, that a task holds at once, about.
ROWS, MET = 200_000, 120_000
LINK = "u long, v long, sim float, new boolean"


def codes(vectors: DataFrame, key: str = "vec_id") -> DataFrame:
    """vec_id, code binary: 8-bit components, scaled by each vector's largest; zero vectors are left out."""
    own = clean(vectors, key)
    wide = own.agg(F.max(F.size("v"))).first()[0] or 0

    def run(batches):
        for b in batches:
            x = matrix(b.column(1), wide)
            top = np.abs(x).max(1, initial=0)
            q = np.rint(x / np.where(top > 0, top, 1)[:, None] * 127).astype(np.int8)
            good = np.flatnonzero(top > 0)
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(good)), pa.array([q[i].tobytes() for i in good], pa.binary())], ["vec_id", "code"])

    return own.mapInArrow(run, "vec_id long, code binary")


def _units(column) -> np.ndarray:
    """Unit vectors of a column of codes, as 32-bit floats."""
    whole = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    if not len(whole):
        return np.zeros((0, 1), np.float32)
    offsets = np.frombuffer(whole.buffers()[1], np.int64 if pa.types.is_large_binary(whole.type) else np.int32)[whole.offset:whole.offset + len(whole) + 1]
    x = np.frombuffer(whole.buffers()[2], np.int8)[offsets[0]:offsets[-1]].reshape(len(whole), -1).astype(np.float32)
    return x / np.linalg.norm(x, axis=1)[:, None]


def _whole(batches) -> pa.Table | None:
    parts = [b for b in batches if b.num_rows]
    return pa.Table.from_batches(parts).combine_chunks() if parts else None


def _links(u, v, sim, new) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(v, pa.int64()), pa.array(sim, pa.float32()), pa.array(new, pa.bool_())], ["u", "v", "sim", "new"])


def _tasks(rows: int, most: int = ROWS) -> int:
    return max(1, -(-rows // most))


def first_links(coded: DataFrame, n: int, k: int = K, trees: int = TREES, leaf: int = LEAF) -> DataFrame:
    """Links within the leaves of random-projection trees."""

    def project(batches):
        for b in batches:
            x = _units(b.column(1))
            for t in range(trees):
                line = np.random.default_rng(t).standard_normal(x.shape[1]).astype(np.float32)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(x), t, np.int32)), pa.array(x @ line), b.column(0), b.column(1)], ["tree", "at", "vec_id", "code"])

    def leaves(batches):
        whole = _whole(batches)
        if whole is None:
            return
        tree, ids, x = whole.column("tree").to_numpy(), whole.column("vec_id").to_numpy(), _units(whole.column("code"))
        order = np.argsort(ids, kind="stable")
        tree, ids, x = tree[order], ids[order], x[order]
        for t in np.unique(tree):
            rng, todo = np.random.default_rng(1000 + int(t)), [np.flatnonzero(tree == t)]
            while todo:
                own = todo.pop()
                if len(own) > leaf:
                    a, b = rng.integers(0, len(own), 2)
                    by = np.argsort(x[own] @ (x[own[a]] - x[own[b]]), kind="stable")
                    todo += [own[by[:len(by) // 2]], own[by[len(by) // 2:]]]
                    continue
                if len(own) < 2:
                    continue
                s = x[own] @ x[own].T
                np.fill_diagonal(s, -9)
                m = min(k // 2, len(own) - 1)
                near = np.argpartition(-s, m - 1, axis=1)[:, :m]
                yield _links(np.repeat(ids[own], m), ids[own][near].ravel(), np.take_along_axis(s, near, 1).ravel(), np.ones(len(own) * m, bool))

    rows = coded.select("vec_id", "code").mapInArrow(project, "tree int, at float, vec_id long, code binary")
    placed = rows.repartitionByRange(max(1, -(-n * trees // 8192)), "tree", "at", "vec_id")
    return placed.mapInArrow(leaves, LINK)


def _best(u, v, sim, new, k: int):
    """The k best links of each u, each v once; a link that is also known as an old one is old."""
    o = np.lexsort((new, v, u))
    u, v, sim, new = u[o], v[o], sim[o], new[o]
    first = np.ones(len(u), bool)
    first[1:] = (u[1:] != u[:-1]) | (v[1:] != v[:-1])
    u, v, sim, new = u[first], v[first], sim[first], new[first]
    o = np.lexsort((v, -sim, u))
    u, v, sim, new = u[o], v[o], sim[o], new[o]
    start = np.flatnonzero(np.concatenate([[True], u[1:] != u[:-1]]))
    rank = np.arange(len(u)) - np.repeat(start, np.diff(np.concatenate([start, [len(u)]])))
    keep = rank < k
    return u[keep], v[keep], sim[keep], new[keep]


def best_links(links: DataFrame, rows: int, k: int = K) -> DataFrame:
    """The k best links of each u. Tasks send at most k links to a node (see join_neighbours), so a node that
    many propose to, a hub, takes rows by the number of tasks and not of proposals; what has come to a task
    is cut to the k best again and again."""

    def run(batches):
        held = None
        for b in batches:
            parts = [c.to_numpy(zero_copy_only=False) for c in b.columns]
            held = parts if held is None else [np.concatenate(x) for x in zip(held, parts, strict=True)]
            if len(held[0]) > 8 * ROWS:
                held = list(_best(*held, k))
        if held is not None and len(held[0]):
            yield _links(*_best(*held, k))

    return links.repartition(_tasks(rows), "u").mapInArrow(run, LINK)


def join_neighbours(graph: DataFrame, coded: DataFrame, n: int, k: int = K) -> DataFrame:
    """Proposals of one round: links between neighbours of a common node that beat the farthest neighbour
    of their first end."""
    incoming = W.partitionBy("v").orderBy(F.desc("new"), F.desc("sim"), "u")
    back = graph.withColumn("r", F.row_number().over(incoming)).where(F.col("r") <= k).select(F.col("v").alias("u"), F.col("u").alias("v"), "new")
    around = graph.select("u", "v", "new").union(back).groupBy("u", "v").agg(F.max("new").alias("new"))
    bar = graph.groupBy("u").agg(F.min("sim").alias("low"), F.count("*").alias("n")).select(F.col("u").alias("v"), F.when(F.col("n") < k, -2.0).otherwise(F.col("low")).cast("float").alias("bar"))
    known = coded.select(F.col("vec_id").alias("v"), "code").join(bar, "v", "left")
    met = around.join(known, "v").select("u", "v", "new", "bar", "code")

    def cut(held):
        """At most k proposals of this task for a node."""
        to, of, sims = (np.concatenate(x) for x in zip(*held, strict=True))
        return _best(to, of, sims, np.ones(len(to), bool), k)[:3]

    def run(batches):
        whole = _whole(batches)
        if whole is None:
            return
        u, v = whole.column("u").to_numpy(), whole.column("v").to_numpy()
        o = np.lexsort((v, u))
        u, v, new = u[o], v[o], whole.column("new").to_numpy()[o]
        bar, x = np.nan_to_num(whole.column("bar").to_numpy()[o], nan=-2.0), _units(whole.column("code"))[o]
        start = np.flatnonzero(np.concatenate([[True], u[1:] != u[:-1]]))
        size = np.diff(np.concatenate([start, [len(u)]]))
        wide, held = int(size.max()), []
        for a in range(0, len(start), 256):
            s, m = start[a:a + 256], size[a:a + 256]
            at = s[:, None] + np.arange(wide)[None, :]
            real = np.arange(wide)[None, :] < m[:, None]
            at = np.where(real, at, s[:, None])
            y = x[at]
            sims = y @ y.transpose(0, 2, 1)
            fresh = new[at] & real
            fine = (fresh[:, :, None] | fresh[:, None, :]) & real[:, :, None] & real[:, None, :] & (sims > bar[at][:, :, None])
            fine[:, np.arange(wide), np.arange(wide)] = False
            sims = np.where(fine, sims, -9)
            p = min(PROPOSALS, wide - 1)
            if p < 1:
                continue
            near = np.argpartition(-sims, p - 1, axis=2)[:, :, :p]
            got = np.take_along_axis(sims, near, 2)
            g, i, j = np.nonzero(got > -9)
            held.append((v[at[g, i]], v[at[g, near[g, i, j]]], got[g, i, j]))
            if sum(len(h[0]) for h in held) > 8 * ROWS:
                held = [cut(held)]
        if held:
            to, of, sims = cut(held)
            yield _links(to, of, sims, np.ones(len(to), bool))

    return met.repartition(_tasks(2 * n * k, MET), "u").mapInArrow(run, LINK)


def build(coded: DataFrame, k: int = K) -> DataFrame:
    """The neighbour graph u, v, sim, new of the coded vectors, as a written table."""
    n = coded.count()
    graph = written(best_links(first_links(coded, n, k), n * TREES * k // 2, k), "graph")
    for _ in range(ROUNDS):
        old = graph.select("u", "v", "sim", F.lit(False).alias("new"))
        proposed = join_neighbours(graph, coded, n, k)
        better = written(best_links(old.union(proposed), 4 * n * k, k), "graph")
        discard(graph)
        graph = better
        if graph.where("new").count() <= SETTLED * n * k:
            return graph
    raise RuntimeError("the neighbour lists didn't settle")


def adjacency(graph: DataFrame) -> DataFrame:
    """u, near (its neighbours, at most k), as a written table."""
    return written(graph.groupBy("u").agg(F.collect_list("v").alias("near")), "adjacency")


def search(near: DataFrame, coded: DataFrame, queries: DataFrame, entries: DataFrame, beam: int = BEAM) -> DataFrame:
    """query_id, v, sim: each query's beam when all of it is expanded, as a written table. near: adjacency;
    queries: query_id, code; entries: query_id, v. Queries never find a node of their own id."""
    asked, width = queries.select("query_id", F.col("code").alias("ask")), max(1, int(beam * WIDTH))

    def measure(pairs: DataFrame) -> DataFrame:
        met = pairs.join(coded.select(F.col("vec_id").alias("v"), "code"), "v").join(asked, "query_id").select("query_id", "v", "ask", "code")

        def run(batches):
            for b in batches:
                sim = np.einsum("ij,ij->i", _units(b.column(2)), _units(b.column(3))).astype(np.float32)
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(sim)], ["query_id", "v", "sim"])

        return met.mapInArrow(run, "query_id long, v long, sim float")

    by = W.partitionBy("query_id")
    cut = lambda df: df.withColumn("r", F.row_number().over(by.orderBy(F.desc("sim"), "v"))).where(F.col("r") <= beam).drop("r")
    state = written(cut(measure(entries.select("query_id", "v").distinct()).withColumn("hop", F.lit(-1))), "beam")
    for hop in range(HOPS):
        # the best that aren't expanded yet; hop >= 0 marks those that are
        ranked = state.where(F.col("hop") < 0).withColumn("w", F.row_number().over(by.orderBy(F.desc("sim"), "v"))).where(F.col("w") <= width)
        front = written(ranked.select("query_id", "v"), "front")
        if front.isEmpty():
            discard(front)
            out = written(state.where(F.col("v") != F.col("query_id")).select("query_id", "v", "sim"), "found")
            discard(state)
            return out
        done = state.join(front.withColumn("_", F.lit(True)), ["query_id", "v"], "left").select("query_id", "v", "sim", F.when(F.col("_"), F.lit(hop)).otherwise(F.col("hop")).alias("hop"))
        seen = state.select("query_id", "v")
        reached = front.join(near.withColumnRenamed("u", "v"), "v").select("query_id", F.explode("near").alias("v")).distinct()
        fresh = measure(reached.join(seen, ["query_id", "v"], "left_anti")).withColumn("hop", F.lit(-1))
        better = written(cut(done.union(fresh)), "beam")
        discard(front, state)
        state = better
    raise RuntimeError("a search didn't end")


def true_neighbours(coded: DataFrame, probes: DataFrame, k: int) -> DataFrame:
    """query_id, v: the k nearest by codes, by brute force of a bounded number of probes (query_id, code)."""
    held = probes.orderBy("query_id").toArrow()  # PROBES at most
    ids, asked = held.column("query_id").to_numpy(), _units(held.column("code"))

    def run(batches):
        for b in batches:
            if not b.num_rows or not len(ids):
                continue
            sims, own = asked @ _units(b.column(1)).T, b.column(0).to_numpy()
            sims[ids[:, None] == own[None, :]] = -9
            m = min(k, len(own))
            near = np.argpartition(-sims, m - 1, axis=1)[:, :m]
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(ids, m)), pa.array(own[near].ravel()), pa.array(np.take_along_axis(sims, near, 1).ravel())], ["query_id", "v", "sim"])

    every = coded.select("vec_id", "code").mapInArrow(run, "query_id long, v long, sim float").where("sim > -9")
    return written(every.withColumn("r", F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("sim"), "v"))).where(F.col("r") <= k).select("query_id", "v"), "true")


def search_well(graph: DataFrame, coded: DataFrame, queries: DataFrame, k: int, target: float = TARGET, probes: int = PROBES, beam: int = BEAM) -> tuple[DataFrame, int, float]:
    """(search() of all queries, the beam it took, the share of the probes' true neighbours found). A query
    starts from its own node's neighbours, if it is a node, and from nodes that all start from."""
    near, n = adjacency(graph), coded.count()
    starts = coded.orderBy(F.xxhash64("vec_id"), "vec_id").limit(8).select(F.col("vec_id").alias("v"))  # eight rows for each query
    entries = graph.join(queries.select("query_id"), graph.u == F.col("query_id")).select("query_id", "v").union(queries.select("query_id").crossJoin(F.broadcast(starts)))
    few = written(queries.orderBy(F.xxhash64("query_id"), "query_id").limit(probes), "probes")
    own, wanted = written(entries.join(few.select("query_id"), "query_id", "left_semi"), "entries"), true_neighbours(coded, few, k)
    due = wanted.count()
    while True:
        found = search(near, coded, few, own, beam)
        met = found.withColumn("r", F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("sim"), "v"))).where(F.col("r") <= 2 * k)
        share = met.join(wanted, ["query_id", "v"]).count() / max(1, due)
        discard(found)
        if share >= target or beam >= n:
            break
        beam *= 2
    out = search(near, coded, queries, entries, beam)
    discard(near, few, own, wanted)
    return out, beam, share


def measured(found: DataFrame, vectors: DataFrame, k: int, shortlist: int) -> DataFrame:
    """query_id, rank, vec_id, score: the k best of each query's shortlist by cosine on the original
    vectors, in double precision."""
    by = W.partitionBy("query_id")
    short = found.withColumn("r", F.row_number().over(by.orderBy(F.desc("sim"), "v"))).where(F.col("r") <= shortlist).select("query_id", F.col("v").alias("vec_id"))
    own = clean(vectors)
    pairs = short.join(own, "vec_id").join(own.select(F.col("vec_id").alias("query_id"), F.col("v").alias("ask")), "query_id")

    def run(batches):
        for b in batches:
            wide = max((int(np.diff(b.column(i).offsets.to_numpy()).max(initial=0)) for i in (2, 3)), default=0)
            x, y = (matrix(b.column(i), wide) for i in (2, 3))
            sx, sy = (np.abs(z).max(1, initial=0) for z in (x, y))  # keeps squares of huge and tiny vectors in range
            far = ~((sx > 1e-100) & (sx < 1e100) & (sy > 1e-100) & (sy < 1e100))
            x[far], y[far] = x[far] / sx[far, None], y[far] / sy[far, None]
            dot = lambda p, q: np.array([float(a @ c) for a, c in zip(p, q, strict=True)])
            score = dot(x, y) / np.sqrt(dot(x, x) * dot(y, y))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(score, pa.float64())], ["query_id", "vec_id", "score"])

    exact = pairs.select("query_id", "vec_id", "v", "ask").mapInArrow(run, "query_id long, vec_id long, score double")
    return exact.withColumn("rank", F.row_number().over(by.orderBy(F.desc("score"), "vec_id"))).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op2_nn_descent(spark, sf_dir: str) -> DataFrame:
    """The 5 nearest found of every fiftieth vector."""
    vectors = table(spark, sf_dir, "embeddings")
    coded = written(codes(vectors), "codes")
    graph = build(coded)
    asked = written(coded.where(F.col("vec_id") % 50 == 0).select(F.col("vec_id").alias("query_id"), "code"), "asked")
    found, _, _ = search_well(graph, coded, asked, k=5)
    out = written(measured(found, vectors, k=5, shortlist=24), "measured")
    discard(coded, graph, asked, found)
    return out
