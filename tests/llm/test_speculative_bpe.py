"""The speculative encoder against the tokenizers library."""

import random

import pytest
from tokenizers import Tokenizer

from fieldindex.llm import speculative_bpe as sb

TEXTS = ["", " ", "  ", "   a", "a   ", "a  b   c", "\n x \n\n y\t\tz  ", "Hello<|endoftext|> it's I'LL <|endoftext|>", "naïve \x1c a\xa0b\x85　 日本 ½²", "x" * 3000, "aaaa bbbb" * 50, "don't we've _a_ 12a3"]


@pytest.fixture(scope="module")
def both():
    return sb.SpeculativeBpe(sb.vocabulary_path(), most=50), Tokenizer.from_file(sb.vocabulary_path())


def random_texts():
    rng = random.Random(1)
    parts = ["the", "ing", "er", "tion", "ré", "ß", "Ç", " ", "  ", "\n", ".", "!!", "'s", "1", "99", "日", "🙂", "re", "th", "an", "Z", "_", "­", "qu", "xx"]
    return ["".join(rng.choice(parts) for _ in range(rng.randint(1, 60))) for _ in range(1500)]


def test_equals_library(both):
    bpe, lib = both
    for t in TEXTS + random_texts():
        flat, n = bpe.encode([t.encode()])
        e = lib.encode(t, add_special_tokens=False).ids
        assert flat.tolist() == e and n.tolist() == [len(e)], t
        assert bpe.decode(flat, n)[0].decode() == lib.decode(e, skip_special_tokens=False)
        assert bpe.decimal(flat, n)[0].decode() == ",".join(map(str, e))


def test_proposals_are_checked(both):
    m = both[0].merges
    rng = random.Random(2)
    pieces = sorted({bytes(rng.choice(b"abcdehinorst ") for _ in range(rng.randint(1, 14))) for _ in range(4000)})
    found, exact = m.encode_pieces(pieces)
    assert 0 < exact < len(pieces) and found == [m.exact(p) for p in pieces]


def test_frames(spark):
    docs = spark.createDataFrame([(1, "the cat", 5), (2, None, 6), (None, "x", 7)], "doc_id long, text string, ids int")
    back = {r.doc_id: r.text for r in sb.decode_ids(sb.encode_texts(docs)).collect()}
    assert back == {1: "the cat", 2: "", None: "x"}
    assert sb.encode_texts(docs.limit(0)).count() == 0
