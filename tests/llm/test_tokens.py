"""Token files, packing and the cached encoder against the tokenizers library and brute force."""

import zlib

import numpy as np
import pytest
from tokenizers import Tokenizer

from fieldindex.llm import packing, token_files
from fieldindex.llm._shared import scratch
from fieldindex.llm.word_tokens import WordTokens, vocabulary_path

TEXTS = ["", "  ", None, "Hello <|endoftext|> it's I'll 12.5 Σ ς", "naïve \x1c a b　 日本", "x" * 5000, "the cat\n" * 3000, "the cat\n" * 3000, "ﬁ ́abc ²½", "étude l'eau"]


def expected(text):
    t = Tokenizer.from_file(vocabulary_path())
    return [*t.encode(text or "", add_special_tokens=False).ids, 1]


def frame(spark, texts):
    return spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, start string")


def test_encoder_equals_library():
    w = WordTokens(vocabulary_path(), most=8)  # the table starts anew again and again
    for _ in range(2):
        for t in TEXTS:
            flat, n = w.encode([(t or "").encode()])
            assert flat.tolist() == expected(t) and n.tolist() == [len(flat)]


@pytest.mark.parametrize("n,alphabet", [(1, 1), (63, 5), (5000, 3), (700_000, 49_000), (200_000, 49_408)])
def test_block_round_trip(n, alphabet):
    ids = np.minimum(np.random.default_rng(n).zipf(1.3, n) - 1, alphabet - 1).astype(np.uint16)
    keys, lengths, back = token_files.decode_segment(token_files.encode_segment([7, None], [1, n - 1], ids))
    assert keys == [7, None] and lengths.tolist() == [1, n - 1] and (back == ids).all()


def test_checkpoints_and_checksums():
    ids = np.random.default_rng(3).integers(0, 500, token_files.BLOCK).astype(np.uint16)
    t = token_files.Table(*token_files.frequency_table(np.bincount(ids, minlength=1 << 16)))
    block = token_files.encode_block(ids, t)
    marks = int.from_bytes(block[8:12], "little")
    assert marks > 1
    assert (np.concatenate([token_files.decode_block(memoryview(block), t, i, i + 1) for i in range(marks)]) == ids).all()
    broken = bytearray(block)
    broken[-1] ^= 1
    with pytest.raises(ValueError):
        token_files.decode_block(memoryview(bytes(broken)), t)


def test_files_round_trip(spark):
    docs = frame(spark, TEXTS).repartition(3)
    root = scratch(spark, "t")
    rows = {r.doc_id: r for r in token_files.read_files(token_files.write_files(docs, root), root, ids=True).collect()}
    start = 0
    for i, t in enumerate(TEXTS):
        ids = expected(t)
        assert rows[i].ids == ids and rows[i].start == start and rows[i].n_tokens == len(ids)
        assert rows[i].ids_crc32 == zlib.crc32(np.array(ids, "<u4").tobytes())
        start += len(ids)
    assert token_files.read_files(token_files.write_files(docs.limit(0), root + "e"), root + "e").count() == 0


def test_packing_covers_each_id_once(spark):
    docs = frame(spark, TEXTS).repartition(2)
    pieces = packing.pack(docs).collect()
    by_doc, by_seq = {}, {}
    for p in pieces:
        by_doc.setdefault(p.doc_id, []).append(p)
        by_seq.setdefault(p.sequence_id, []).append(p)
    for i, t in enumerate(TEXTS):
        ids, at = expected(t), 0
        for p in sorted(by_doc[i], key=lambda p: p.start):
            assert p.start == at and p.doc_tokens == len(ids)
            assert p.ids_crc32 == zlib.crc32(np.array(ids[at:at + p.length], "<u4").tobytes())
            at += p.length
        assert at == len(ids)
    for s in by_seq.values():
        at = 0
        for p in sorted(s, key=lambda p: p.offset):
            assert p.offset == at
            at += p.length
        assert at == 2048 or at & (at - 1) == 0
    assert packing.pack(docs.limit(0)).count() == 0


def test_best_level_is_the_least_sum_of_squares():
    rng = np.random.default_rng(5)
    p = packing.LevelPacker(16)
    for size in rng.integers(1, 16, 300).tolist():
        def cost(h):
            v = p.levels.copy()
            if h:
                v[h] -= 1
            v[h + size] += 1
            return int((v[1:16] ** 2).sum())
        options = [h for h in range(16 - size + 1) if h == 0 or p.levels[h]]
        assert cost(p.best_level(size)) == min(map(cost, options))
        p.add(0, np.zeros(size, np.uint16))
