"""The near-duplicate stage against exact Jaccard similarities of all pairs."""

import random

import pytest

import corpus_pipeline
from fieldindex.llm import near_copies, simhash


def shingle_set(text):
    words = (text or "").lower().split()
    return frozenset(" ".join(words[i:i + 5]) for i in range(max(1, len(words) - 4))) if words else frozenset()


def slow_firsts(texts):
    sets, root = {i: shingle_set(t) for i, t in texts.items()}, {i: i for i in texts}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in sets:
        for j in sets:
            if i < j and 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j]) and find(i) != find(j):
                root[max(find(i), find(j))] = min(find(i), find(j))
    return {i: find(i) for i in sets}


def edited_texts():
    rng = random.Random(8)
    texts = {0: "", 1: None, 2: "a b c", 3: "A b\nc", 4: "a b c d"}
    for base in range(12):
        words = [f"w{rng.randrange(5000)}" for _ in range(rng.choice([40, 150, 400]))]
        for _ in range(9):
            own = list(words)
            for _ in range(rng.randrange(0, 1 + len(own) // 25)):
                own[rng.randrange(len(own))] = f"e{rng.randrange(9999)}"
            texts[len(texts)] = " ".join(own)
    return texts


@pytest.mark.parametrize("block", [4, 1024])
def test_components_equal_brute_force(spark, block):
    texts = edited_texts()
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string").repartition(3)
    want = slow_firsts(texts)
    assert {r.doc_id: r.component_id for r in near_copies.near_copies(docs, block).collect()} == want
    assert 20 < len(set(want.values())) < 100


def test_stage_drops_edited_copies_that_differ_in_more_than_four_bits(spark):
    texts = edited_texts()
    far = [(i, j) for i, j in slow_firsts(texts).items() if (simhash.fingerprint((texts[i] or "").encode()) ^ simhash.fingerprint((texts[j] or "").encode())).bit_count() > 4]
    assert len(far) > 9
    docs = spark.createDataFrame([*texts.items(), (None, "x"), (2, "a b c")], "doc_id long, text string")
    kept = [r.doc_id for r in corpus_pipeline.near_duplicate_stage(spark, docs, "").collect()]
    assert sorted(i for i in kept if i is not None) == sorted([*{v for v in slow_firsts(texts).values()}, 2]) and None in kept
