"""Sum-of-squares packing of token sequences into windows.

A task keeps a level array: how many of its windows are open at each fill. A document's whole windows are
closed at once; what remains goes to the fill level that makes the sum of squared counts smallest (a new
window counts as level 0), which keeps levels that complete each other in stock. Windows still open at the
task's end fill each other's holes by further cuts, and the one window left is closed as sequences whose
lengths are powers of two, which need no padding.

Defined results: a null or empty text is the end id alone; repeated documents are packed each on their own;
equal fill levels are taken in the order of their sums and then by fill, and windows of one level in the order
they were opened; texts of any length are cut over windows; other columns are not read, whatever their names;
an empty table gives no pieces.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

from ._shared import table, text_slices
from .word_tokens import MOST_WORDS, vocabulary_path, word_tokens

WINDOW = 2048
#: A task numbers its sequences from its partition's number shifted by so many bits.
PART_SHIFT = 36
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


class LevelPacker:
    """Online packer of one task. A piece is (key, start, ids, document's length); closed() yields
    (sequence number, offset, piece) of windows that are complete."""

    def __init__(self, window: int = WINDOW):
        self.window = window
        self.levels = np.zeros(window + 1, np.int64)
        self.open: list[list[list]] = [[] for _ in range(window + 1)]
        self.sequences, self.done = 0, []

    def best_level(self, size: int) -> int:
        """The fill h (0: a new window) whose move to h + size makes the sum of squares smallest;
        of equal ones the fullest."""
        top = self.window - size
        held, target = self.levels[:top + 1], self.levels[size:]
        change = 2 * (target - held + 1)
        change[top] -= 2 * target[top] + 1  # a full window isn't partially filled
        change[held == 0] = np.iinfo(np.int64).max
        change[0] = 2 * target[0] + 1 if top else -1
        return int(top - np.argmin(change[::-1]))

    def close(self, pieces: list) -> None:
        at = 0
        for p in pieces:
            self.done.append((self.sequences, at, p))
            at += len(p[2])
        self.sequences += 1

    def add(self, key, ids: np.ndarray) -> None:
        n, w = len(ids), self.window
        whole = n - n % w
        for a in range(0, whole, w):
            self.close([(key, a, ids[a:a + w], n)])
        if whole == n:
            return
        h, size = self.best_level(n - whole), n - whole
        pieces = self.open[h].pop() if h else []
        pieces.append((key, whole, ids[whole:].copy(), n))
        if h:
            self.levels[h] -= 1
        if h + size == w:
            self.close(pieces)
        else:
            self.levels[h + size] += 1
            self.open[h + size].append(pieces)

    def finish(self) -> None:
        """Close what is open: fuller windows take pieces from emptier ones, cut to fit."""
        rest = [(h, p) for h in range(self.window, 0, -1) for p in self.open[h]]
        low = len(rest) - 1
        for i, (fill, pieces) in enumerate(rest):
            if i > low:
                break
            while fill < self.window and low > i:
                spare, donor = rest[low]
                key, start, ids, n = donor.pop()
                take = min(len(ids), self.window - fill)
                pieces.append((key, start, ids[:take], n))
                if take < len(ids):
                    donor.append((key, start + take, ids[take:], n))
                fill += take
                rest[low] = (spare - take, donor)
                if spare == take:
                    low -= 1
            if fill == self.window:
                self.close(pieces)
            else:
                self.powers(fill, pieces)
        self.open, self.levels = [[] for _ in range(self.window + 1)], np.zeros(self.window + 1, np.int64)

    def powers(self, fill: int, pieces: list) -> None:
        for bit in range(fill.bit_length() - 1, -1, -1):
            need, own = fill & (1 << bit), []
            while need:
                key, start, ids, n = pieces.pop(0)
                own.append((key, start, ids[:need], n))
                if need < len(ids):
                    pieces.insert(0, (key, start + need, ids[need:], n))
                need -= min(need, len(ids))
            if own:
                self.close(own)

    def closed(self) -> list:
        out, self.done = self.done, []
        return out


def pack(docs: DataFrame, tokenizer: str | None = None, window: int = WINDOW, words: int = MOST_WORDS) -> DataFrame:
    """Pieces of all documents (doc_id, text): where each lies in its document and in its sequence.
    One narrow stage: a task tokenises and packs its own documents."""
    path = tokenizer or vocabulary_path()

    def run(batches):
        base, packer = TaskContext.get().partitionId() << PART_SHIFT, LevelPacker(window)

        def batch():
            done = packer.closed()
            cols = [
                [p[0] for _, _, p in done], [p[1] for _, _, p in done], [len(p[2]) for _, _, p in done],
                [zlib.crc32(p[2].astype("<u4").tobytes()) for _, _, p in done], [p[3] for _, _, p in done],
                [base + s for s, _, _ in done], [o for _, o, _ in done],
            ]
            return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], [c.split()[0] for c in PIECES.split(", ")])

        encoder = word_tokens(path, words)
        for b in batches:
            ids = b.column(0).to_pylist()
            for i, texts in text_slices(b.column(1)):
                flat, lengths = encoder.encode(texts)
                for key, own in zip(ids[i:i + len(texts)], np.split(flat, np.cumsum(lengths)[:-1]), strict=True):
                    packer.add(key, own)
                yield batch()
        packer.finish()
        yield batch()

    return docs.selectExpr("cast(doc_id as bigint) doc_id", "text").mapInArrow(run, PIECES)


def op7_packing(spark, sf_dir: str) -> DataFrame:
    """Pack every document of the table."""
    return pack(table(spark, sf_dir, "documents"))
