"""Bounded samples of labelled rows, and small fits on the driver."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ._shared import discard, written


#: Most rows of ids that are broadcast, about 70 bytes each.
SENT = 5_000_000


def remainder(modulus: int, column: str = "doc_id") -> Column:
    """crc32 of the id as text, modulo; null ids give -1."""
    return F.coalesce(F.pmod(F.crc32(F.col(column).cast("long").cast("string").cast("binary")), F.lit(modulus)), F.lit(-1)).cast("int")


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, modulus: int, held_out: int, most: dict[int, int]) -> DataFrame:
    """Written table doc_id, text, label, fold (0..9), weight: of each class at most most[class] documents,
    chosen by a hash of the id among labelled rows that aren't held out. Ids labelled twice count by their
    largest label. The bound is on what the driver and the models see, so the id side can be broadcast. A
    row's weight is how many labelled ids of its class it stands for, over the mean of that, so that the shares
    stay the true ones; it is 1 where no bound is reached."""
    known = (
        labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("label"))
        .where(F.col("doc_id").isNotNull() & F.col("label").isin(0, 1) & (remainder(modulus) != held_out))
        .groupBy("doc_id").agg(F.max("label").alias("label")).withColumn("_h", F.xxhash64("doc_id"))
    )
    counts = {r.label: r["count"] for r in known.groupBy("label").count().collect()}
    seen = {c: min(n, counts.get(c, 0)) for c, n in most.items()}
    mean, weight = sum(counts.values()) / max(1, sum(seen.values())), F.lit(1.0)
    for c in most:
        weight = F.when(F.col("label") == c, F.lit(counts.get(c, 0) / max(1, seen[c]) / max(1.0, mean))).otherwise(weight)
    chosen = None
    for c, n in most.items():
        own = known.where(F.col("label") == c).orderBy("_h", "doc_id").limit(n)
        chosen = own if chosen is None else chosen.unionByName(own)
    chosen = written(chosen.select("doc_id", "label", F.pmod(F.col("_h") / F.lit(1024), F.lit(10)).cast("int").alias("fold"), weight.alias("weight")), "sample-ids")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(chosen), "doc_id")
    return written(rows, "sample")


def all_labelled(docs: DataFrame, labels: DataFrame, label: str, modulus: int, held_out: int) -> DataFrame:
    """Written table text, label, fold (0..9), weight of all labelled rows that aren't held out, each text once
    for a label: its weight is how many rows have it, its fold the least of theirs. Ids labelled twice count by
    their largest label. Texts are told apart by their digests, so that no text is shuffled unless the ids are
    too many for a broadcast, or rows of one id repeat a text."""
    known = (
        labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("label"))
        .where(F.col("doc_id").isNotNull() & F.col(label).cast("int").isin(0, 1) & (remainder(modulus) != held_out))
        .groupBy("doc_id").agg(F.max("label").alias("label"))
        .withColumn("fold", F.pmod(F.floor(F.xxhash64("doc_id") / F.lit(1024)), F.lit(10)).cast("int"))
    )
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    rows = texts.select("doc_id", F.unhex(F.sha2("text", 256)).alias("digest"), F.xxhash64("text").alias("h")).join(known, "doc_id")
    each = rows.groupBy("digest", "label", "doc_id").agg(F.min("fold").alias("fold"), F.min("h").alias("h"), F.count("*").alias("n"))
    once = written(each.groupBy("digest", "label").agg(F.min("fold").alias("fold"), F.sum("n").cast("double").alias("weight"), F.min(F.struct("doc_id", "h", "n")).alias("first"))
                   .select("first.*", "label", "fold", "weight"), "texts-once")
    sent = F.broadcast(once) if once.count() <= SENT else once
    found = texts.join(sent, "doc_id").where(F.xxhash64("text") == F.col("h"))  # an id may stand at several texts
    names = ["text", "label", "fold", "weight"]
    out = written(found.where("n = 1").select(names).unionByName(found.where("n > 1").dropDuplicates(["doc_id", "text"]).select(names)), "labelled")
    discard(once)
    return out


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2, rounds: int = 50, weight: np.ndarray | None = None) -> np.ndarray:
    """Weights (the intercept last) of a ridge-penalised logistic fit by Newton's steps, of weighted rows."""
    n = np.ones(len(x)) if weight is None else weight
    a = np.column_stack([x, np.ones(len(x))])
    w = np.zeros(a.shape[1])
    penalty = np.diag([ridge] * x.shape[1] + [1e-6])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        g = a.T @ (n * (p - y)) + penalty @ w
        h = a.T @ (a * (n * p * (1 - p))[:, None]) + penalty + 1e-9 * np.eye(len(w))
        step = np.linalg.solve(h, g)
        w -= np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-8:
            break
    return w
