"""The registered queries themselves, on tables full of edges, against brute force or the tokenizers library."""

import hashlib
import re
import zlib

import numpy as np
import pytest
from tokenizers import Tokenizer
from xxhash import xxh64_intdigest

import corpus_pipeline
from fieldindex.llm import catalogue
from fieldindex.llm.speculative_bpe import vocabulary_path as byte_path
from fieldindex.llm.word_tokens import vocabulary_path as word_path

BASE = "the quick brown fox jumps over the lazy dog while seven wizards boxed up five dozen jugs of ink and paper".split()


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    rng = np.random.default_rng(5)
    near = lambda i: " ".join(w if j != i else "else" for j, w in enumerate(BASE * 9))
    texts = [None, "", "  \t", "one", "One", "one two", near(-1), near(-1), near(-1).upper(), near(4), near(90), "é naïve \x1c 日本 " * 40, "word " * 30_000, "<|endoftext|> it's"]
    texts += [" ".join(rng.choice(BASE, rng.integers(5, 60))) for _ in range(40)]
    rows = [(i * 3, t, "en", "s", 1, i, "x") for i, t in enumerate(texts)]
    path = f"file://{tmp_path_factory.mktemp('sf')}"
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, start long, fp string").repartition(4)
    docs.write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame([(i * 3, i % 4 != 0, i % 5 == 1) for i in range(len(texts))], "doc_id long, quality boolean, toxic boolean").selectExpr("doc_id", "int(quality) quality", "int(toxic) toxic").write.parquet(f"{path}/labels.parquet")
    return path, {i * 3: t or "" for i, t in enumerate(texts)}


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


def test_simhash(spark, folder):
    path, texts = folder

    def print_of(text):
        words = re.findall(rb"[^\x20\x09-\x0d]+", bytes(b + 32 if 65 <= b <= 90 else b for b in text.encode()))
        parts = [b" ".join(words[i:i + 4]) for i in range(max(1, len(words) - 3))] if words else []
        h = [xxh64_intdigest(p, 42) for p in parts]
        return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))

    prints = {i: print_of(t) for i, t in texts.items()}
    root = {i: i for i in prints}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in prints:
        for j in prints:
            if i < j and bin(prints[i] ^ prints[j]).count("1") <= 4:
                a, b = sorted((find(i), find(j)))
                root[b] = a
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in catalogue.QUERIES["op4_simhash"](spark, path).collect()}
    assert got == {i: (f"{p:016x}", find(i)) for i, p in prints.items()}


def test_token_files_and_packing(spark, folder):
    path, texts = folder
    t = Tokenizer.from_file(word_path())
    ids = {i: [*t.encode(x, add_special_tokens=False).ids, 1] for i, x in texts.items()}
    want, at = {}, 0
    for i in sorted(ids):
        want[i] = (at, len(ids[i]), crc(ids[i]))
        at += len(ids[i])
    assert {r.doc_id: (r.start, r.n_tokens, r.ids_crc32) for r in catalogue.QUERIES["op5_token_files"](spark, path).collect()} == want
    seen, windows = {i: np.zeros(len(x), int) for i, x in ids.items()}, {}
    for r in catalogue.QUERIES["op7_packing"](spark, path).collect():
        seen[r.doc_id][r.start:r.start + r.length] += 1
        assert r.ids_crc32 == crc(ids[r.doc_id][r.start:r.start + r.length]) and r.doc_tokens == len(ids[r.doc_id])
        windows.setdefault(r.sequence_id, []).append((r.offset, r.length))
    assert all((x == 1).all() for x in seen.values())
    for pieces in windows.values():
        end = 0
        for offset, length in sorted(pieces):
            assert offset == end
            end += length
        assert end <= 2048


def test_byte_pairs(spark, folder):
    path, texts = folder
    t = Tokenizer.from_file(byte_path())
    t.no_truncation()
    t.no_padding()
    sha = lambda x: hashlib.sha256(x.encode()).hexdigest()
    want = {}
    for i, x in texts.items():
        own = t.encode(x, add_special_tokens=False).ids
        want[i] = (len(own), sha(",".join(map(str, own))), sha(t.decode(own, skip_special_tokens=False)))
    assert {r.doc_id: (r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in catalogue.QUERIES["op8_speculative_bpe"](spark, path).collect()} == want


def test_scores_cover_all_rows(spark, folder):
    path, texts = folder
    for name, modulus, out in (("op6_quality", 5, 0), ("op9_toxicity", 4, 2)):
        rows = catalogue.QUERIES[name](spark, path).collect()
        assert {r.doc_id: r.held_out for r in rows} == {i: zlib.crc32(str(i).encode()) % modulus == out for i in texts}
        assert all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3) for r in rows)


def test_stages_on_edges(spark, folder):
    path, texts = folder
    docs = spark.read.parquet(f"{path}/documents.parquet")
    docs = docs.withColumnRenamed("fp", "_kept").union(docs.limit(3)).union(docs.limit(1).selectExpr("cast(null as bigint)", "text", "lang", "source", "n_chars", "start", "fp"))
    for name, stage in corpus_pipeline.STAGES[:-1]:
        got = stage(spark, docs, path)
        assert got.columns == docs.columns and {r.doc_id for r in got.select("doc_id").collect()} <= {*texts, None}, name
        assert stage(spark, docs.limit(0), path).count() == 0
    kept = [r.doc_id for r in corpus_pipeline.STAGES[2][1](spark, docs, path).select("doc_id").collect()]
    assert None in kept and 18 in kept and not {21, 24, 27, 30} & set(kept)  # copies, an upper-cased and two edited ones
    assert corpus_pipeline.STAGES[3][1](spark, docs.limit(0), path).count() == 0
