"""Near duplicates by SimHash with pigeonring filtering.

Fingerprints that differ in at most TAU of 64 bits are found through a ring of M segments. If two differ
in at most TAU bits, some segment starts a chain in which every first l segments together differ in at
most l * TAU / M bits; with M = TAU + 1 the first segment is equal, the first two differ in one bit at
most, and so on. So equal first segments make the buckets, and chains that break their budget are dropped
before the whole distance is counted. Equal fingerprints are one node, whatever their number.

Buckets are bounded: one with more than BUCKET nodes is cut anew by its second segment (its members go
where all but one of that segment's bits agree, which its budget of one bit guarantees to meet), and one
that is still too large is dealt as pairs of blocks, so that no task holds more than two blocks. A task
emits a spanning forest of what it found, not the pairs. Components come from contracting the links.

Defined results: null and empty texts and texts without words have the fingerprint zero, linked like any
other; rows with a null id take no part; repeated rows are repeated; a bit that exactly half of the hashes set
is 0; the smallest id names a component, so there are no ties; texts of any length are read whole; other
columns are not read, whatever their names; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._shared import byte_texts, discard, table, written

SHINGLE, TAU, SEED = 4, 4, 42
#: Most nodes that one bucket compares at once.
BUCKET = 1024
#: Hashes whose bits are counted at once.
STRIDE = 1 << 15


def fingerprint(text: bytes, width: int = SHINGLE, seed: int = SEED) -> int:
    """Majority bits of the XXH64 of a text's word shingles."""
    from xxhash import xxh64_intdigest

    words = text.lower().split()
    if not words:
        return 0
    flat = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    k = min(width, len(words))
    stops = ends[k - 1:].tolist()
    starts = [0, *(ends[:len(words) - k] + 1).tolist()]
    counts, n = np.zeros(64, np.int64), len(stops)
    for a in range(0, n, STRIDE):
        h = np.array([xxh64_intdigest(flat[i:j], seed) for i, j in zip(starts[a:a + STRIDE], stops[a:a + STRIDE], strict=True)], np.uint64)
        counts += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(counts * 2 > n, bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, fp (64 bits as a signed long) of every document."""

    def run(batches):
        for b in batches:
            fp = np.array([fingerprint(t) for t in byte_texts(b.column(1))], np.uint64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fp.view(np.int64))], ["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").where(F.col("doc_id").isNotNull()).mapInArrow(run, "doc_id long, fp long")


def ring(tau: int = TAU) -> list[tuple[int, int]]:
    """(first bit, bits) of the tau + 1 segments."""
    m = tau + 1
    cuts = [64 * i // m for i in range(m + 1)]
    return [(a, b - a) for a, b in zip(cuts, cuts[1:], strict=False)]


def _masks(start: int, tau: int) -> np.ndarray:
    """Masks of the chains of 1, 2, ... segments from one on, round the ring."""
    parts = [((1 << n) - 1) << a for a, n in ring(tau)]
    out, mask = [], 0
    for i in range(len(parts)):
        mask |= parts[(start + i) % len(parts)]
        out.append(mask)
    return np.array(out, np.uint64)


def _forest(node: np.ndarray, fp: np.ndarray, start: int, tau: int, other: int | None = None) -> list[tuple[int, int]]:
    """Links of a spanning forest of the nodes within tau bits whose chain from `start` holds its budgets.
    With `other`, nodes from that place on are a second block, and only pairs across are compared."""
    masks, m = _masks(start, tau), tau + 1
    budgets = [(i + 1) * tau // m for i in range(m)]
    root = list(range(len(node)))

    def find(i):
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    links = []
    rows = range(len(node)) if other is None else range(other)
    for i in rows:
        low = i + 1 if other is None else other
        diff = fp[low:] ^ fp[i]
        keep = np.arange(len(diff))
        for mask, budget in zip(masks, budgets, strict=True):
            keep = keep[np.bitwise_count(diff[keep] & mask) <= budget]
            if not len(keep):
                break
        for j in (keep + low).tolist():
            a, b = find(i), find(j)
            if a != b:
                root[max(a, b)] = min(a, b)
                links.append((int(node[i]), int(node[j])))
    return links


def _compare(buckets: DataFrame, tau: int) -> DataFrame:
    """Links a, b within buckets: key (binary or long), start, side, node, fp with a bucket's rows together
    in a partition, ordered by key and side. Side 1 marks a second block."""

    def run(batches):
        held: list[pa.RecordBatch] = []

        def solve(key, start, side, node, fp):
            edge = np.flatnonzero(np.diff(key)) + 1
            first, last = np.concatenate([[0], edge]), np.concatenate([edge, [len(key)]])
            out = []
            for a, b in zip(first[last - first > 1].tolist(), last[last - first > 1].tolist(), strict=True):
                two = int(np.searchsorted(side[a:b], 1))
                if side[a] < 2:
                    if two < b - a and two:
                        out += _forest(node[a:b], fp[a:b], int(start[a]), tau, two)
                    continue
                out += _forest(node[a:b], fp[a:b], int(start[a]), tau)
            return pa.RecordBatch.from_arrays([pa.array([x for x, _ in out], pa.int64()), pa.array([y for _, y in out], pa.int64())], ["a", "b"])

        def columns(parts):
            t = pa.Table.from_batches(parts)
            key, start, side, node, fp = (t.column(i).to_numpy() for i in range(5))
            return key, start, side, node, fp.view(np.uint64) if len(fp) else fp.astype(np.uint64)

        for b in batches:  # the last bucket of a batch may go on in the next
            held.append(b)
            c = columns(held)
            if len(c[0]) and c[0][0] != c[0][-1]:
                cut = int(np.flatnonzero(np.diff(c[0]))[-1]) + 1
                yield solve(*(x[:cut] for x in c))
                held = [pa.Table.from_batches(held).slice(cut).combine_chunks().to_batches()[0]]
        if held:
            yield solve(*columns(held))

    rows = buckets.select("key", "start", "side", "node", "fp").repartition("key").sortWithinPartitions("key", "side", "node")
    return rows.mapInArrow(run, "a long, b long")


def segment_rows(nodes: DataFrame, tau: int = TAU) -> DataFrame:
    """A row for each node and start: start, part (the start segment's bits), second (the next one's)."""
    cut = lambda a, n: F.shiftrightunsigned("fp", a).bitwiseAND(F.lit((1 << n) - 1))
    segs = ring(tau)
    each = [F.struct(F.lit(i).alias("start"), cut(*segs[i]).alias("part"), cut(*segs[(i + 1) % len(segs)]).alias("second")) for i in range(len(segs))]
    return nodes.select("node", "fp", F.inline(F.array(*each)))


def links(nodes: DataFrame, tau: int = TAU, bucket: int = BUCKET) -> DataFrame:
    """Links a, b between nodes (node, fp; fp distinct) within tau bits: enough of them to join every two
    that are linked by a path."""
    rows = segment_rows(nodes, tau).withColumn("key", F.xxhash64("start", "part"))
    sizes = rows.groupBy("start", "part").count()
    large = written(sizes.where(F.col("count") > bucket).drop("count"), "simhash-large")
    small = rows.join(large, ["start", "part"], "left_anti").select("key", "start", F.lit(2).alias("side"), "node", "fp")
    found = _compare(small, tau)
    if large.isEmpty():
        return found
    # the second segment differs in one bit at most: with the right bit left out, it is equal
    width = max(n for _, n in ring(tau))
    finer = rows.join(large, ["start", "part"]).select(
        "start", "part", "node", "fp", "second", F.explode(F.sequence(F.lit(0), F.lit(width - 1))).alias("bit"),
    ).withColumn("left", F.col("second").bitwiseAND(F.bitwise_not(F.expr("shiftleft(1L, bit)"))))
    finer = written(finer.select("start", "node", "fp", F.xxhash64("start", "part", "bit", "left").alias("cell"), "part", "bit", "left"), "simhash-finer")
    counts = finer.groupBy("start", "part", "bit", "left").count()
    over = written(counts.where(F.col("count") > bucket), "simhash-over")
    same = ["start", "part", "bit", "left"]
    fine = finer.join(over, same, "left_anti").select(F.col("cell").alias("key"), "start", F.lit(2).alias("side"), "node", "fp")
    found = found.unionByName(_compare(fine, tau))
    if not over.isEmpty():
        half = bucket // 2
        dealt = finer.join(over, same).withColumn("blocks", F.ceil(F.col("count") / half).cast("int")).withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
        meets = dealt.withColumn("with", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
        a, b = F.least("block", "with"), F.greatest("block", "with")
        pair = F.xxhash64(*same, a, b)
        across = meets.where(F.col("block") != F.col("with")).select(pair.alias("key"), "start", (F.col("block") > F.col("with")).cast("int").alias("side"), "node", "fp")
        within = meets.where(F.col("block") == F.col("with")).select(pair.alias("key"), "start", F.lit(2).alias("side"), "node", "fp")
        found = found.unionByName(_compare(across.unionByName(within), tau))
    return found


def components(edges: DataFrame, rounds: int = 64) -> DataFrame:
    """node, root: for each node that has a link, the smallest node reachable. Each round, every root takes
    the smallest neighbouring root if that is smaller, and links are carried over to the new roots. All
    steps are joins and sums over written tables; nothing but row counts reaches the driver."""
    live = written(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct(), "links")
    known = written(live.select(F.explode(F.array("a", "b")).alias("node")).distinct().select("node", F.col("node").alias("root")), "roots")
    for _ in range(rounds):
        if live.isEmpty():
            break
        both = live.union(live.select("b", "a"))
        step = written(both.groupBy("a").agg(F.min("b").alias("b")).select(F.col("a").alias("old"), F.least("a", "b").alias("new")), "step")
        for _ in range(2):  # follow the pointers
            nxt = step.select(F.col("old").alias("new"), F.col("new").alias("_n"))
            further = written(step.join(nxt, "new").select("old", F.col("_n").alias("new")), "step")
            discard(step)
            step = further
        moved = written(known.join(step, known.root == step.old, "left").select("node", F.coalesce("new", "root").alias("root")), "roots")
        to = lambda c: step.select(F.col("old").alias(c), F.col("new").alias(f"_{c}"))
        carried = live.join(to("a"), "a").join(to("b"), "b").where("_a <> _b")
        rest = written(carried.select(F.greatest("_a", "_b").alias("a"), F.least("_a", "_b").alias("b")).distinct(), "links")
        discard(known, live, step)
        known, live = moved, rest
    else:
        raise RuntimeError("components didn't settle")
    discard(live)
    return known


def near_duplicates(docs: DataFrame, tau: int = TAU, bucket: int = BUCKET) -> DataFrame:
    """doc_id, fp, component_id of every document."""
    printed = written(fingerprints(docs), "fingerprints")
    nodes = written(printed.groupBy("fp").agg(F.min("doc_id").alias("node")), "nodes")
    roots = components(links(nodes, tau, bucket))
    named = written(nodes.join(roots, "node", "left").select("fp", F.coalesce("root", "node").alias("component_id")), "named")
    return printed.join(named, "fp").select("doc_id", "fp", "component_id")


def keep_first(docs: DataFrame) -> DataFrame:
    """The rows of docs, all columns, whose document is the first of its component; of rows repeated under
    one id all stay or all go. Rows with a null id stay."""
    name = "_kept"
    while name in docs.columns:
        name += "_"
    kept = near_duplicates(docs).where(F.col("doc_id") == F.col("component_id")).select(F.col("doc_id").alias(name)).distinct()
    firsts = docs.join(kept, docs.doc_id == F.col(name), "left_semi")
    return firsts.unionByName(docs.where(F.col("doc_id").isNull()))


def op4_simhash(spark, sf_dir: str) -> DataFrame:
    """Fingerprint and component of every document."""
    found = near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
