"""Fingerprints, links and components against brute force."""

import random

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from fieldindex.llm import simhash


def slow_print(text):
    words, shingles = (text or "").encode().lower().split(), []
    if words:
        shingles = [b" ".join(words[i:i + 4]) for i in range(max(1, len(words) - 3))]
    h = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if h and 2 * sum(x >> b & 1 for x in h) > len(h))


def slow_components(prints):
    ids = sorted(prints)
    root = {i: i for i in ids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in ids:
        for j in ids:
            if i < j and (prints[i] ^ prints[j]).bit_count() <= 4 and find(i) != find(j):
                root[max(find(i), find(j))] = min(find(i), find(j))
    return {i: find(i) for i in ids}


def test_fingerprint_is_the_majority_of_shingle_hashes(spark):
    rng = random.Random(4)
    for n in (0, 1, 3, 4, 5, 400):
        t = "".join(rng.choice("aB cÉ\t\v\n\x1cx日") for _ in range(n))
        assert simhash.fingerprint(t.encode()) == slow_print(t)
    assert simhash.fingerprint(b"a b c d") == spark.range(1).select(F.xxhash64(F.lit("a b c d"))).first()[0] % (1 << 64)


@pytest.mark.parametrize("bucket", [4, 32, 1024])
def test_components_equal_brute_force(spark, bucket):
    rng = np.random.default_rng(bucket)
    base = rng.integers(0, 1 << 63, 12, dtype=np.int64).astype(np.uint64)
    prints = {}
    for i in range(260):  # chains and balls round a few centres, with repeats
        fp = int(base[rng.integers(0, 12)] if i < 80 or rng.random() < 0.5 else prints[int(rng.integers(0, i))])
        for b in rng.choice(64, int(rng.integers(0, 6)), replace=False):
            fp ^= 1 << int(b)
        prints[i] = fp
    firsts = {}
    for i, fp in prints.items():
        firsts.setdefault(fp, i)
    nodes = spark.createDataFrame([(i, fp - (1 << 64) if fp >> 63 else fp) for fp, i in firsts.items()], "node long, fp long").repartition(3)
    roots = {r.node: r.root for r in simhash.components(simhash.links(nodes, bucket=bucket)).collect()}
    want = slow_components(prints)
    assert {i: roots.get(firsts[fp], firsts[fp]) for i, fp in prints.items()} == want


def test_documents(spark):
    texts = ["", None, " \t", "a b c d e f g", "A B c d\ne f g", "x" * 9000, "other words here are these"]
    docs = spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)] + [(3, texts[3], 1), (None, "a b", 1)], "doc_id long, text string, fp int")
    rows = simhash.near_duplicates(docs).collect()
    assert sorted((r.doc_id, r.component_id) for r in rows) == [(0, 0), (1, 0), (2, 0), (3, 3), (3, 3), (4, 3), (5, 5), (6, 6)]
    assert sorted(r.doc_id if r.doc_id is not None else -1 for r in simhash.keep_first(docs).collect()) == [-1, 0, 3, 3, 5, 6]
    assert simhash.near_duplicates(docs.limit(0)).count() == 0
