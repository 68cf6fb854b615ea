"""Byte-level BPE by proposal and check.

A pre-token's ids are proposed by greedy longest match. A proposal is right if each of its tokens is one
that merging really makes of its bytes, and each adjacent pair of tokens is compatible: merging the pair's
bytes alone gives that pair again. Pairs are checked together on arrays, and only the pre-tokens that fail
are merged exactly. Texts are looked up by space-led words in a bounded per-process table.

Defined results: a null or empty text has no ids and decodes to nothing; the text of a special token is
that token, as in the library; bytes that are no UTF-8 after decoding become U+FFFD; equal merges are taken
from the left, as in the library; repeated rows are repeated; texts of any length are encoded whole, a slice of
rows at a time; other columns are not read, whatever their names; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import heapq
import json
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ._shared import GrowingRows, NumberedWords, byte_texts, gather, slices, table

VOCABULARY = "byte_bpe_50k.json"
MOST_WORDS = 800_000


def vocabulary_path() -> str:
    from fieldindex import _tokenizer_assets

    return _tokenizer_assets.path(VOCABULARY)


class Merges:
    """The vocabulary renumbered by merge order: bytes first, then a token for each merge."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        visible = [*range(33, 127), *range(161, 173), *range(174, 256)]
        seen = set(visible)
        byte_of = {chr(b): b for b in visible} | {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in seen)}
        plain = lambda s: bytes(byte_of[c] for c in s)
        vocab, merges = spec["model"]["vocab"], spec["model"]["merges"]
        pairs = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in merges]
        self.bytes = [bytes([b]) for b in range(256)] + [plain(a + b) for a, b in pairs]
        self.number = {b: i for i, b in enumerate(self.bytes)}
        if len(self.number) != len(self.bytes):
            raise ValueError("two merges make the same token")
        shown = {b: c for c, b in byte_of.items()}
        self.ids = np.array([vocab[shown[b]] for b in range(256)] + [vocab[a + b] for a, b in pairs], np.int32)
        count = len(self.bytes)
        self.left, self.right = np.arange(count), np.arange(count)
        for i, (a, b) in enumerate(pairs, 256):
            self.left[i], self.right[i] = self.number[plain(a)], self.number[plain(b)]
        self.pair = {(int(a), int(b)): i for i, (a, b) in enumerate(zip(self.left[256:], self.right[256:], strict=True), 256)}
        keys = self.left[256:] * count + self.right[256:]
        order = np.argsort(keys)
        self.keys, self.made, self.count = keys[order], order + 256, count
        self.longest = max(map(len, self.bytes))
        self.special = {t["content"].encode(): t["id"] for t in spec["added_tokens"]}
        self.sound = np.ones(count, bool)
        self.sound[256:] = self.compatible(self.left[256:], self.right[256:], below=np.arange(256, count))
        for i in range(256, count):  # a part that merging doesn't make spoils the whole
            self.sound[i] &= self.sound[self.left[i]] and self.sound[self.right[i]]

    def merged(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """The token that merging a and b makes, or a number above all."""
        keys = a * self.count + b
        at = np.minimum(np.searchsorted(self.keys, keys), len(self.keys) - 1)
        return np.where(self.keys[at] == keys, self.made[at], 1 << 30)

    def compatible(self, a: np.ndarray, b: np.ndarray, below: np.ndarray | None = None) -> np.ndarray:
        """Whether no merge across the border of a|b comes before the merges inside a and b that it would
        prevent. Undoes the later of the two tokens' last merges, step by step, towards the border: the
        pieces that then touch must not merge earlier than what was undone. below: merges from here on
        don't count (to test a token against its own halves)."""
        fine = np.ones(len(a), bool)
        limit = np.full(len(a), 1 << 30) if below is None else below.copy()
        live, a, b = np.arange(len(a)), a.copy(), b.copy()
        while len(live):
            early = self.merged(a, b) < limit
            fine[live[early]] = False
            can_a, can_b = self.right[a] != a, self.left[b] != b
            undo_a = can_a & (~can_b | (a > b))
            undo_b = can_b & ~undo_a
            go = ~early & (undo_a | undo_b)
            # equal merges run from the left: a border merge as early as b's own comes first
            limit = np.where(undo_a, a, b + 1)[go]
            a, b, live = np.where(undo_a, self.right[a], a)[go], np.where(undo_b, self.left[b], b)[go], live[go]
        return fine

    def exact(self, data: bytes) -> list[int]:
        """Merge by rank, leftmost first, on a linked list with a heap."""
        tok = list(data)
        n = len(tok)
        after, before = [*range(1, n), -1], list(range(-1, n - 1))
        heap = [(m, i, tok[i], tok[i + 1]) for i in range(n - 1) if (m := self.pair.get((tok[i], tok[i + 1]))) is not None]
        heapq.heapify(heap)
        while heap:
            m, i, x, y = heapq.heappop(heap)
            j = after[i]
            if tok[i] != x or j < 0 or tok[j] != y:
                continue
            tok[i], tok[j], after[i] = m, -1, after[j]
            if after[i] >= 0:
                before[after[i]] = i
                if (k := self.pair.get((m, tok[after[i]]))) is not None:
                    heapq.heappush(heap, (k, i, m, tok[after[i]]))
            if before[i] >= 0 and (k := self.pair.get((tok[before[i]], m))) is not None:
                heapq.heappush(heap, (k, before[i], tok[before[i]], m))
        return [t for t in tok if t >= 0]

    def greedy(self, data: bytes) -> list[int]:
        whole = self.number.get(data)
        if whole is not None:
            return [whole]
        out, i, n, look, longest = [], 0, len(data), self.number.get, self.longest
        while i < n:
            for j in range(min(n, i + longest), i, -1):
                t = look(data[i:j])
                if t is not None:
                    out.append(t)
                    i = j
                    break
        return out

    def encode_pieces(self, pieces: list[bytes]) -> tuple[list[list[int]], int]:
        """Tokens (by merge order) of each pre-token, and how many needed exact merging."""
        found = [self.greedy(p) for p in pieces]
        lengths = np.array([len(f) for f in found])
        flat = np.array(list(chain.from_iterable(found)), np.int64)
        owner = np.repeat(np.arange(len(found)), lengths)
        bad = np.zeros(len(found), bool)
        bad[owner[~self.sound[flat]]] = True
        inner = owner[1:] == owner[:-1]
        keys, back = np.unique(flat[:-1][inner] * self.count + flat[1:][inner], return_inverse=True)
        ok = self.compatible(keys // self.count, keys % self.count)
        bad[owner[1:][inner][~ok[back]]] = True
        for i in np.flatnonzero(bad):
            found[i] = self.exact(pieces[i])
        return found, int(bad.sum())


class SpeculativeBpe:
    def __init__(self, path: str, most: int = MOST_WORDS):
        import re

        from tokenizers import Tokenizer

        self.merges, self.most = Merges(path), most
        self.splitter = Tokenizer.from_file(path).pre_tokenizer
        # fixed values: the vocabulary's pre-tokenizer pattern, for characters outside ODD
        self.pieces = re.compile(r"'(?:[sdmt]|ll|ve|re)| ?[^\W\d_]+| ?\d+| ?(?:[^\w\s]|_)+|\s+(?!\S)|\s+").findall
        self.odd = re.compile(r"[^\t\n\v\f\r -~¡-¬®-±´-¸º»¿-įĲ-ž]").search
        m = self.merges
        visible = [*range(33, 127), *range(161, 173), *range(174, 256)]
        seen = set(visible)
        self.byte_of = {ord(chr(b)): b for b in visible} | {256 + i: b for i, b in enumerate(b for b in range(256) if b not in seen)}
        size = max(int(m.ids.max()), *m.special.values(), 0) + 1
        spelt, digits = [b""] * size, [b""] * size
        for t, b in zip(m.ids.tolist(), m.bytes, strict=True):
            spelt[t] = b
        for b, t in m.special.items():
            spelt[t] = b
        for t in range(size):
            digits[t] = b"%d," % t
        self.spelt, self.digits = self.strings(spelt), self.strings(digits)
        self.restart()

    @staticmethod
    def strings(all_: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        n = np.array([len(x) for x in all_], np.int64)
        return np.frombuffer(b"".join(all_), np.uint8), np.cumsum(n) - n, n

    def restart(self) -> None:
        self.index, self.known = NumberedWords(), {}
        self.rows, self.pool = GrowingRows(np.int32), GrowingRows(np.int32)
        self.exact_merges = 0

    def split_words(self, text: bytes) -> list[bytes]:
        """The text cut before each single space that stands between other characters; a cut there never
        parts a pre-token."""
        words = text.split(b" ")
        if b"" not in words[1:]:
            return [words[0], *[b" " + w for w in words[1:]]] if len(words) > 1 else words
        out, run = [words[0]], 0
        for w in words[1:]:  # runs of spaces stay together, ahead of the word that ends them
            if w:
                out.append(b" " * (run + 1) + w)
                run = 0
            else:
                run += 1
        if run:
            out.append(b" " * run)
        return out

    def learn(self, words: list[bytes]) -> None:
        """Append the rows of words, in their order."""
        pieces, counts = [], []
        for w in words:
            if w in self.merges.special:
                own = [w]
            else:
                s = w.decode("utf-8", "replace")
                if self.odd(s):
                    own = [bytes(self.byte_of[ord(c)] for c in p) for p, _ in self.splitter.pre_tokenize_str(s)]
                else:
                    own = [p.encode() for p in self.pieces(s)]
            pieces += own
            counts.append(len(own))
        new = sorted(set(pieces).difference(self.known, self.merges.special))
        if new:
            found, exact = self.merges.encode_pieces(new)
            self.exact_merges += exact
            self.known.update(zip(new, range(self.pool.rows, self.pool.rows + len(new)), strict=True))
            self.pool.extend(self.merges.ids[list(chain.from_iterable(found))], np.array([len(f) for f in found], np.int64))
        for b in self.merges.special.keys() - self.known.keys():
            self.known[b] = self.pool.rows
            self.pool.extend(np.array([self.merges.special[b]], np.int32), np.array([1], np.int64))
        flat, lengths = self.pool.take(np.fromiter(map(self.known.__getitem__, pieces), np.int64, len(pieces)))
        total = np.bincount(np.repeat(np.arange(len(words)), counts), lengths, len(words)).astype(np.int64)
        self.rows.extend(flat, total)

    def cut(self, text: bytes) -> list[bytes]:
        for s in self.merges.special:
            if s in text:
                parts = text.split(s)
                return [*chain.from_iterable([*self.split_words(p), s] for p in parts[:-1]), *self.split_words(parts[-1])]
        return self.split_words(text)

    def encode(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts one after the other, number of ids of each)."""
        split = [self.cut(t) for t in texts]
        words = list(chain.from_iterable(split))
        if len(self.index) > self.most:
            self.restart()
        rows = np.fromiter(map(self.index.__getitem__, words), np.int64, len(words))
        if self.index.new:
            new, self.index.new = self.index.new, []
            self.learn(new)
        flat, lengths = self.rows.take(rows)
        running = np.concatenate([[0], np.cumsum(lengths)])
        return flat, np.diff(running[np.concatenate([[0], np.cumsum([len(s) for s in split])])])

    def decode(self, flat: np.ndarray, lengths: np.ndarray) -> list[bytes]:
        """UTF-8 of each run of ids."""
        whole, sizes = self.joined(self.spelt, flat, lengths)
        out, at = [], 0
        for n in sizes.tolist():
            own = whole[at:at + n]
            at += n
            try:
                own.decode()
            except UnicodeDecodeError:
                own = own.decode("utf-8", "replace").encode()
            out.append(own)
        return out

    def decimal(self, flat: np.ndarray, lengths: np.ndarray) -> list[bytes]:
        """Each run of ids as decimal numbers joined by commas."""
        whole, sizes = self.joined(self.digits, flat, lengths)
        ends = np.cumsum(sizes).tolist()
        return [whole[a:max(a, b - 1)] for a, b in zip([0, *ends], ends, strict=False)]

    @staticmethod
    def joined(strings, flat, lengths):
        data, start, size = strings
        own = size[flat]
        total = np.concatenate([[0], np.cumsum(own)])
        ends = np.concatenate([[0], np.cumsum(lengths)])
        return gather(data, start[flat], own).tobytes(), np.diff(total[ends])


_PROCESS: dict[str, SpeculativeBpe] = {}


def speculative_bpe(path: str) -> SpeculativeBpe:
    if path not in _PROCESS:
        _PROCESS[path] = SpeculativeBpe(path)
    return _PROCESS[path]


def encode_texts(docs: DataFrame, tokenizer: str | None = None) -> DataFrame:
    """(doc_id, text) -> doc_id, ids array<int>."""
    path = tokenizer or vocabulary_path()

    def run(batches):
        bpe = speculative_bpe(path)
        for b in batches:
            texts = byte_texts(b.column(1))
            for i, j in slices(texts):
                flat, n = bpe.encode(texts[i:j])
                ids = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(n)]), pa.int32()), pa.array(flat, pa.int32()))
                yield pa.RecordBatch.from_arrays([b.column(0).slice(i, j - i).cast(pa.int64()), ids], ["doc_id", "ids"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, ids array<int>")


def decode_ids(encoded: DataFrame, tokenizer: str | None = None) -> DataFrame:
    """(doc_id, ids) -> doc_id, text."""
    path = tokenizer or vocabulary_path()

    def run(batches):
        bpe = speculative_bpe(path)
        for b in batches:
            lists = b.column(1)
            n = np.array([len(x) if x is not None else 0 for x in lists.to_pylist()], np.int64)
            texts = bpe.decode(lists.flatten().to_numpy(zero_copy_only=False), n)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([t.decode() for t in texts], pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")


def op8_speculative_bpe(spark, sf_dir: str) -> DataFrame:
    """Encode and decode every document; digests of both."""
    path = vocabulary_path()

    def run(batches):
        bpe = speculative_bpe(path)
        for b in batches:
            texts = byte_texts(b.column(1))
            for i, j in slices(texts):
                flat, n = bpe.encode(texts[i:j])
                ids = [hashlib.sha256(x).hexdigest() for x in bpe.decimal(flat, n)]
                back = [hashlib.sha256(x).hexdigest() for x in bpe.decode(flat, n)]
                yield pa.RecordBatch.from_arrays([b.column(0).slice(i, j - i).cast(pa.int64()), pa.array(n, pa.int64()), pa.array(ids), pa.array(back)], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return table(spark, sf_dir, "documents").select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
