"""Token-id files compressed with a static range asymmetric numeral system (rANS).

A file holds segments. A segment has one frequency table, shared by its blocks; a block holds up to
BLOCK ids dealt over interleaved lanes with a state each, all stepped together, and decodes alone. Within
a block, checkpoints (states and place in the word stream) let several readers start in the middle.
Checksums cover a block's bytes and its ids. Documents are in ascending doc_id order over all files, and
tokens before each part are counted in the manifest, so a document's start is known from the files.

Defined results: a null or empty text is the end id alone; repeated ids keep all their rows, in text
order, so that there are no ties; null ids come first; texts of any length are encoded whole; other columns
are not read, whatever their names; an empty table gives no files.
"""

from __future__ import annotations

import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._shared import PublishedFile, byte_texts, discard, filesystem, scratch, slices, table, written
from .word_tokens import vocabulary_path, word_tokens

MAGIC = b"rTK1"
#: log2 of a table's slots; the states' lower bound is 2**BITS, so a step moves one 16-bit word at most.
BITS = 16
#: Ids of a block, lanes of a full block, steps between checkpoints, ids of a segment.
BLOCK, LANES, EVERY, SEGMENT = 1 << 19, 2048, 128, 1 << 24


def frequency_table(counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(symbols that occur, frequencies that add up to 2**BITS, each at least 1)."""
    symbols = np.flatnonzero(counts)
    if not len(symbols):
        return symbols, symbols
    c, total = counts[symbols].astype(np.float64), 1 << BITS
    freq = np.maximum(1, np.floor(c * (total / c.sum()))).astype(np.int64)
    spare = total - int(freq.sum())
    order = np.argsort(-c, kind="stable")
    if spare > 0:
        freq[order[0]] += spare
    while spare < 0:  # the ones cost more than was there: the frequent ones give
        give = np.minimum(freq[order] - 1, np.maximum(1, freq[order] * -spare // max(1, int(freq[order].sum()))))
        give = np.where(np.cumsum(give) <= -spare, give, np.maximum(0, -spare - (np.cumsum(give) - give)))
        freq[order] -= give
        spare += int(give.sum())
    return symbols, freq


class Table:
    def __init__(self, symbols: np.ndarray, freq: np.ndarray, alphabet: int = 1 << 16):
        self.symbols, self.freq = symbols.astype(np.int64), freq.astype(np.int64)
        first = np.cumsum(self.freq) - self.freq
        self.f, self.c = np.zeros(alphabet, np.uint64), np.zeros(alphabet, np.uint64)
        self.f[self.symbols], self.c[self.symbols] = self.freq, first
        self.slot = np.repeat(self.symbols, self.freq).astype(np.uint16)

    def packed(self) -> bytes:
        gaps = np.diff(self.symbols, prepend=0).astype("<u2").tobytes()
        return zlib.compress(gaps + (self.freq - 1).astype("<u2").tobytes(), 6)

    @staticmethod
    def unpacked(data: bytes, n: int) -> Table:
        raw = zlib.decompress(data)
        return Table(np.cumsum(np.frombuffer(raw, "<u2", n).astype(np.int64)), np.frombuffer(raw, "<u2", n, 2 * n).astype(np.int64) + 1)


def encode_block(ids: np.ndarray, t: Table) -> bytes:
    """One block: header, checkpoints, words. Steps run backwards, so that reading runs forwards."""
    n = len(ids)
    lanes = max(1, min(LANES, n // 64))
    steps = -(-n // lanes)
    state = np.full(lanes, 1 << BITS, np.uint64)
    bits, low = np.uint64(BITS), np.uint64((1 << BITS) - 1)
    out, emitted, marks = [], 0, []
    for s in range(steps - 1, -1, -1):
        own = ids[s * lanes:(s + 1) * lanes]
        f, c, x = t.f[own], t.c[own], state[:len(own)]
        full = x >= (f << bits)
        if full.any():
            out.append((x[full] & low).astype("<u2"))
            emitted += len(out[-1])
            x = np.where(full, x >> bits, x)
        q = x // f
        state[:len(own)] = (q << bits) + (x - q * f) + c
        if s % EVERY == 0:
            marks.append((s, emitted, state.astype("<u4").tobytes()))
    words = b"".join(w.tobytes() for w in reversed(out))
    marks = [struct.pack("<II", s, emitted - e) + st for s, e, st in reversed(marks)]
    body = b"".join(marks) + words
    head = struct.pack("<IIIIII", n, lanes, len(marks), len(words), zlib.crc32(body), zlib.crc32(ids.astype("<u4").tobytes()))
    return head + body


def decode_block(data: memoryview, t: Table, first: int = 0, last: int | None = None) -> np.ndarray:
    """Ids of a block, or of its checkpoints first..last-1 alone; the whole is held against its checksums."""
    n, lanes, marks, size, crc, crc_ids = struct.unpack_from("<IIIIII", data)
    body = data[24:24 + marks * (8 + 4 * lanes) + size]
    whole = first == 0 and last is None
    if whole and zlib.crc32(body) != crc:
        raise ValueError("a block's bytes don't match their checksum")
    at = first * (8 + 4 * lanes)
    step, word = struct.unpack_from("<II", body, at)
    state = np.frombuffer(body, "<u4", lanes, at + 8).astype(np.uint64)
    words = np.frombuffer(body, "<u2", size // 2, marks * (8 + 4 * lanes)).astype(np.uint64)
    end = -(-n // lanes) if last is None or last >= marks else last * EVERY
    out = np.empty(min(n, end * lanes) - step * lanes, np.uint16)
    bits, low = np.uint64(BITS), np.uint64((1 << BITS) - 1)
    for s in range(step, end):
        k = min(lanes, n - s * lanes)
        x = state[:k]
        at_slot = x & low
        own = t.slot[at_slot]
        x = t.f[own] * (x >> bits) + at_slot - t.c[own]
        need = np.flatnonzero(x <= low)
        if len(need):
            x[need] = (x[need] << bits) | words[word:word + len(need)]
            word += len(need)
        state[:k] = x
        out[(s - step) * lanes:(s - step) * lanes + k] = own
    if whole and zlib.crc32(out.astype("<u4").tobytes()) != crc_ids:
        raise ValueError("a block's ids don't match their checksum")
    return out


def encode_segment(keys: list, lengths: list[int], ids: np.ndarray) -> bytes:
    """A segment: table, directory of documents, blocks, with their sizes ahead."""
    t = Table(*frequency_table(np.bincount(ids, minlength=1 << 16)))
    known = np.array([k is not None for k in keys], bool)
    directory = zlib.compress(np.packbits(known).tobytes() + np.array([k or 0 for k in keys], "<i8").tobytes() + np.array(lengths, "<i8").tobytes(), 6)
    blocks = [encode_block(ids[a:a + BLOCK], t) for a in range(0, len(ids), BLOCK)]
    table_ = t.packed()
    head = struct.pack("<4sIIIIQ", MAGIC, len(t.symbols), len(table_), len(keys), len(directory), len(blocks))
    sizes = np.array([len(b) for b in blocks], "<u4").tobytes()
    return head + struct.pack("<I", zlib.crc32(table_ + directory + sizes)) + table_ + directory + sizes + b"".join(blocks)


def decode_segment(data: bytes) -> tuple[list, np.ndarray, np.ndarray]:
    """(document keys, lengths, ids) of a segment."""
    magic, symbols, table_, docs, directory, blocks = struct.unpack_from("<4sIIIIQ", data)
    if magic != MAGIC:
        raise ValueError("not a segment's start")
    view, at = memoryview(data), 32
    head = view[at:at + table_ + directory + 4 * blocks]
    if zlib.crc32(head) != struct.unpack_from("<I", data, 28)[0]:
        raise ValueError("a segment's head doesn't match its checksum")
    t = Table.unpacked(head[:table_], symbols)
    raw = zlib.decompress(head[table_:table_ + directory])
    bits = -(-docs // 8)
    known = np.unpackbits(np.frombuffer(raw, np.uint8, bits), count=docs).astype(bool)
    keys, lengths = np.frombuffer(raw, "<i8", docs, bits), np.frombuffer(raw, "<i8", docs, bits + 8 * docs)
    at += len(head)
    out = []
    for size in np.frombuffer(head, "<u4", blocks, table_ + directory):
        out.append(decode_block(view[at:at + int(size)], t))
        at += int(size)
    return [int(k) if o else None for k, o in zip(keys, known, strict=True)], lengths, np.concatenate(out) if out else np.empty(0, np.uint16)


def write_files(docs: DataFrame, root: str, tokenizer: str | None = None) -> DataFrame:
    """Tokenise (doc_id, text) and write it in ascending doc_id order, a file for each range of ids.
    Returns the manifest: part, file, at, size, docs, tokens, before (ids of the part before the segment)."""
    path = tokenizer or vocabulary_path()
    schema = "part int, file string, at long, size long, docs long, tokens long, before long"

    def run(batches):
        part, encoder = TaskContext.get().partitionId(), word_tokens(path)
        name, out, rows, before = f"part-{part:06d}.rtk", None, [], 0
        keys, lengths, held, tokens = [], [], [], 0

        def flush():
            nonlocal out, keys, lengths, held, tokens, before
            if keys:
                out = out or PublishedFile(root, name)
                data = encode_segment(keys, lengths, np.concatenate(held))
                rows.append((part, name, out.at, len(data), len(keys), tokens, before))
                out.write(data)
                before += tokens
                keys, lengths, held, tokens = [], [], [], 0

        for b in batches:
            own, texts = b.column(0).to_pylist(), byte_texts(b.column(1))
            for i, j in slices(texts):
                flat, n = encoder.encode(texts[i:j])
                if tokens + len(flat) > SEGMENT:
                    flush()
                keys += own[i:j]
                lengths += n.tolist()
                held.append(flat)
                tokens += len(flat)
        flush()
        if out is not None:
            out.close()
        yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], kind) for k, kind in enumerate((pa.int32(), pa.string(), *[pa.int64()] * 5))], [c.split()[0] for c in schema.split(", ")])

    rows = docs.selectExpr("cast(doc_id as bigint) doc_id", "text").repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")
    return written(rows.mapInArrow(run, schema), "token-manifest")


def read_files(manifest: DataFrame, root: str, ids: bool = False) -> DataFrame:
    """Read the files back, a task for some segments: doc_id, start, n_tokens, ids_crc32 (and the ids).
    Only the token counts of the parts (one row for each written file) pass through the driver."""
    spark = manifest.sparkSession
    totals = sorted((r.part, r.n) for r in manifest.groupBy("part").agg(F.sum("tokens").alias("n")).collect())
    offsets, at = [], 0
    for part, n in totals:
        offsets.append((part, at))
        at += n
    known = spark.createDataFrame(offsets, "part int, ahead long")
    segments = manifest.join(known, "part").select("file", "at", "size", (F.col("ahead") + F.col("before")).alias("start"))

    def run(batches):
        fs, base = filesystem(root)
        for b in batches:
            for file, place, size, start in zip(*(c.to_pylist() for c in b.columns), strict=True):
                with fs.open_input_file(f"{base}/{file}") as f:
                    f.seek(place)
                    keys, lengths, flat = decode_segment(f.read(size))
                ends = np.cumsum(lengths)
                raw = memoryview(flat.astype("<u4").tobytes())
                crc = [zlib.crc32(raw[4 * (e - n):4 * e]) for e, n in zip(ends.tolist(), lengths.tolist(), strict=True)]
                for i in range(0, len(keys), 4096):
                    cols = [pa.array(keys[i:i + 4096], pa.int64()), pa.array(start + (ends - lengths)[i:i + 4096], pa.int64()), pa.array(lengths[i:i + 4096], pa.int64()), pa.array(crc[i:i + 4096], pa.int64())]
                    if ids:
                        a = int((ends - lengths)[i])
                        own = lengths[i:i + 4096]
                        cols.append(pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(own)]), pa.int32()), pa.array(flat[a:a + int(own.sum())], pa.int32())))
                    yield pa.RecordBatch.from_arrays(cols, names)

    names = ["doc_id", "start", "n_tokens", "ids_crc32", *["ids"] * ids]
    schema = "doc_id long, start long, n_tokens long, ids_crc32 long" + (", ids array<int>" if ids else "")
    return segments.repartition(max(1, spark.sparkContext.defaultParallelism), "file", "at").mapInArrow(run, schema)


def op5_token_files(spark, sf_dir: str) -> DataFrame:
    """Write the token files of every document and read them back."""
    root = scratch(spark, "tokens")
    return read_files(write_files(table(spark, sf_dir, "documents"), root), root)
