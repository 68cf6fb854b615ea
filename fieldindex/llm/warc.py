"""Web archives through a chunked record table.

The record table is made once, in the scan of the source: its rows are (row_key, chunk_no, chunk), files of
small compressed batches in the shared folder, and a running SHA-256 and size are carried from chunk to
chunk, over batch borders. What leaves that scan is a row for each record without its payload: where its
chunks lie, digest and size. Repeats are found and joined on these alone; a payload never takes part in a
join, sort or shuffle. Archives are written by tasks that read the chunks of their records one after the
other: standard WARC/1.1 files of one gzip member per record, split into runs that tasks read independently.

Defined results: a null payload is empty; a record with a null id is archived with a null id and can be a
revisit but never the target of one; rows repeated with the same id and payload are each archived under
record ids of their own, all as response if theirs is the smallest id (revisits refer to the first of them);
equal payloads of different ids go to the smallest, so there are no ties; an empty table gives no archives
and no rows; other columns of the source are not read, whatever their names.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ._shared import PublishedFile, discard, filesystem, remove, scratch, table, utf8, written

#: Bytes of a chunk; of a batch of chunks; of a run of records that one task reads; of an archive or chunk
#: file; of payloads that one task archives.
CHUNK, BATCH, RUN, FILE, TASK = 1 << 18, 1 << 20, 16 << 20, 256 << 20, 128 << 20
#: Payloads from this size on are stored once.
MIN_SHARED = 100
DATE = "2024-01-01T00:00:00Z"
_CHUNK = pa.schema([("row_key", pa.int64()), ("chunk_no", pa.int32()), ("chunk", pa.binary())])


HEADER = "file string, batch int, row int, row_key long, record_id long, url string, chunks int, payload_bytes long, payload_digest string"


def chunk_rows(records: DataFrame, payload: Column, keep: list[str], chunk: int = CHUNK) -> DataFrame:
    """keep columns + chunk_no, chunks, chunk: a row for each chunk of each record, in order; an empty payload
    is one empty chunk. A payload is cut once and leaves the plan with the cutting."""
    n = F.greatest(F.lit(1), F.ceil(F.octet_length(payload) / chunk)).cast("int")
    cut = F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.substring(payload, i * chunk + 1, F.lit(chunk)))
    return records.select(*keep, n.alias("chunks"), F.posexplode(cut).alias("chunk_no", "chunk")).select(*keep, "chunk_no", "chunks", "chunk")


def record_table(records: DataFrame, root: str, payload: Column, chunk: int = CHUNK, file_bytes: int = FILE, batch_bytes: int = BATCH) -> DataFrame:
    """Write the chunks of records (record_id, url) under root, with a row key for each record, and return
    the table of records, HEADER. Digests are carried from chunk to chunk."""

    def run(batches):
        task = TaskContext.get()
        key, made, out, writer = task.partitionId() << 33, 0, None, None
        rows: list[tuple] = []  # chunks that aren't written yet
        held = batch = 0
        options = pa.ipc.IpcWriteOptions(compression="lz4")

        def flush():
            nonlocal rows, held, batch
            if rows:
                writer.write_batch(pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(_CHUNK.types)], schema=_CHUNK))
                rows, held, batch = [], 0, batch + 1

        for b in batches:
            done = []
            for rid, url, no, n, data in zip(*(b.column(i) for i in range(5)), strict=True):
                rid, url, no, n, data = rid.as_py(), url.as_py(), no.as_py(), n.as_py(), data.as_buffer()
                if no == 0:
                    if out is None:
                        out, batch = PublishedFile(root, f"chunks-{task.partitionId():06d}-{task.taskAttemptId()}-{made:04d}.arrow"), 0
                        writer, made = pa.ipc.new_file(out.out, _CHUNK, options=options), made + 1
                    live, size, at = hashlib.sha256(), 0, (batch, len(rows))
                    key += 1
                live.update(data)
                size += data.size
                rows.append((key, no, data.to_pybytes()))
                held += data.size
                if held >= batch_bytes:
                    flush()
                if no == n - 1:
                    done.append((out.final.rpartition("/")[2], *at, key, rid, url, n, size, live.hexdigest()))
                    if out.out.tell() >= file_bytes:
                        flush()
                        writer.close()
                        out.close()
                        out = None
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in done], t) for i, t in enumerate((pa.string(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.string(), pa.int32(), pa.int64(), pa.string()))], [f.split()[0] for f in HEADER.split(", ")])
        if out is not None:
            flush()
            writer.close()
            out.close()

    cut = chunk_rows(records, payload, ["record_id", "url"], chunk)
    return written(cut.mapInArrow(run, HEADER), "warc-records")


class _Chunks:
    """Payloads of a chunk file, read a batch at a time."""

    def __init__(self, root: str, name: str):
        fs, base = filesystem(root)
        self.name, self.file = name, fs.open_input_file(f"{base}/{name}")
        self.reader, self.at, self.rows = pa.ipc.open_file(self.file), None, None

    def of(self, batch: int, row: int, key: int, n: int):
        """The n chunks of a record that begins there."""
        for no in range(n):
            if self.at != batch:
                self.at, self.rows = batch, self.reader.get_batch(batch)
            if row >= self.rows.num_rows:
                batch, row = batch + 1, 0
                self.at, self.rows = batch, self.reader.get_batch(batch)
            if self.rows.column(0)[row].as_py() != key or self.rows.column(1)[row].as_py() != no:
                raise ValueError(f"chunk {no} of record {key} isn't where it was written")
            yield self.rows.column(2)[row].as_py()
            row += 1


def typed(headers: DataFrame, min_shared: int = MIN_SHARED) -> DataFrame:
    """headers + refers_to, target (id and row key of the first record with the same payload; null for
    responses). Works on keys and digests alone."""
    shared = headers.where((F.col("payload_bytes") >= min_shared) & F.col("record_id").isNotNull())
    firsts = shared.groupBy("payload_digest").agg(F.min(F.struct("record_id", "row_key")).alias("first"))
    met = headers.join(firsts, "payload_digest", "left")
    again = F.col("first").isNotNull() & (F.col("payload_bytes") >= min_shared) & ~F.col("record_id").eqNullSafe(F.col("first.record_id"))
    return met.select(*headers.columns, F.when(again, F.col("first.record_id")).alias("refers_to"), F.when(again, F.col("first.row_key")).alias("target"))


def _header(key, rid, url, refers, target, digest, size) -> tuple[bytes, bytes]:
    """WARC header up to its length field, and the HTTP head of the block. Row keys tell records apart."""
    kind = "response" if target is None else "revisit"
    named = uuid.uuid5(uuid.NAMESPACE_URL, f"record:{key}:{digest}")
    head = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % size
    lines = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:uuid:{named}>", f"WARC-Date: {DATE}",
             "WARC-Target-URI: " + "".join(c if " " < c < "\x7f" else "".join(f"%{x:02X}" for x in c.encode()) for c in (url or "urn:none")),
             "Content-Type: application/http; msgtype=response", f"WARC-Payload-Digest: sha256:{digest}", f"X-Payload-Bytes: {size}"]
    if rid is not None:
        lines.append(f"X-Record-Key: {rid}")
    if kind == "revisit":
        first = uuid.uuid5(uuid.NAMESPACE_URL, f"record:{target}:{digest}")
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:uuid:{first}>", f"X-Refers-To-Key: {refers}"]
    block = len(head) + (size if kind == "response" else 0)
    return "\r\n".join([*lines, f"Content-Length: {block}", "", ""]).encode(), head


def write_archives(records: DataFrame, chunks_root: str, root: str, file_bytes: int = FILE, run_bytes: int = RUN, tasks: int = 1) -> DataFrame:
    """Write typed records as .warc.gz files under root, their payloads from the chunk files. Records are
    dealt by where their chunks lie, so that tasks read on. Returns the run table: file, start, length,
    records."""

    def run(batches):
        part, made, out, source = TaskContext.get().partitionId(), 0, None, None
        runs: list[tuple[str, int, int, int]] = []
        start = records = 0

        def cut():
            nonlocal start, records
            if records:
                runs.append((out.final.rpartition("/")[2], start, out.at - start, records))
            start, records = out.at, 0

        for b in batches:
            for name, batch, row, key, rid, url, n, size, digest, refers, target in zip(*(b.column(i).to_pylist() for i in range(11)), strict=True):
                if out is None:
                    out, start, records = PublishedFile(root, f"part-{part:06d}-{made:04d}.warc.gz"), 0, 0
                    made += 1
                pack = zlib.compressobj(4, zlib.DEFLATED, 31)
                lines, head = _header(key, rid, url, refers, target, digest, size)
                out.write(pack.compress(lines + head))
                if target is None and size:
                    if source is None or source.name != name:
                        source = _Chunks(chunks_root, name)
                    for data in source.of(batch, row, key, n):
                        out.write(pack.compress(data))
                out.write(pack.compress(b"\r\n\r\n") + pack.flush())
                records += 1
                if out.at - start >= run_bytes:
                    cut()
                if out.at >= file_bytes:
                    cut()
                    out.close()
                    out = None
        if out is not None:
            cut()
            out.close()
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in runs], t) for i, t in enumerate((pa.string(), pa.int64(), pa.int64(), pa.int64()))], ["file", "start", "length", "records"])

    place = ["file", "batch", "row"]
    dealt = records.select(*[f.split()[0] for f in HEADER.split(", ")], "refers_to", "target").repartitionByRange(tasks, *place).sortWithinPartitions(*place)
    return written(dealt.mapInArrow(run, "file string, start long, length long, records long"), "warc-runs")


class _Run:
    """The decompressed bytes of a run, read as lines and pieces of bounded size."""

    def __init__(self, stream, length: int):
        self.stream, self.left, self.buffer, self.unpack = stream, length, b"", zlib.decompressobj(31)
        self.raw = b""

    def fill(self) -> bool:
        if not self.raw:
            if not self.left:
                return False
            self.raw = self.stream.read(min(1 << 16, self.left))
            if not self.raw:
                raise ValueError("an archive ends inside a run")
            self.left -= len(self.raw)
        if self.unpack.eof:
            self.unpack = zlib.decompressobj(31)
        self.buffer += self.unpack.decompress(self.raw, CHUNK)
        self.raw = self.unpack.unused_data if self.unpack.eof else self.unpack.unconsumed_tail
        return True

    def line(self) -> bytes | None:
        while b"\r\n" not in self.buffer:
            if not self.fill():
                if self.buffer:
                    raise ValueError("a record is cut off")
                return None
        found, _, self.buffer = self.buffer.partition(b"\r\n")
        return found

    def pieces(self, n: int):
        while n:
            while not self.buffer:
                if not self.fill():
                    raise ValueError("a record is cut off")
            piece, self.buffer = self.buffer[:n], self.buffer[n:]
            n -= len(piece)
            yield piece


def _records(stream, length: int):
    """(headers, iterator over the payload's pieces) of each record of a run."""
    run = _Run(stream, length)
    while (first := run.line()) is not None:
        if first != b"WARC/1.1":
            raise ValueError("not at a record's start")
        fields = {}
        while line := run.line():
            name, _, value = line.partition(b": ")
            fields[name.decode()] = value.decode()
        left = int(fields["Content-Length"])
        while left and (line := run.line()) is not None:  # the HTTP head
            left -= len(line) + 2
            if not line:
                break
        yield fields, run.pieces(left)
        if run.line() != b"" or run.line() != b"":
            raise ValueError("a record isn't closed")


def read_archives(runs: DataFrame, root: str, payloads: bool = False) -> DataFrame:
    """Read the archives back, a task for some runs. Returns page-wise record_id, payload_bytes,
    payload_digest, record_type, refers_to, url; with payloads, also chunk_no and chunk, a row a chunk.
    A payload that doesn't match its stated digest or size fails the task."""

    def run(batches):
        fs, base = filesystem(root)
        for b in batches:
            for file, start, length, _ in zip(*(b.column(i).to_pylist() for i in range(4)), strict=True):
                rows = []
                with fs.open_input_file(f"{base}/{file}") as f:
                    f.seek(start)
                    for h, pieces in _records(f, length):
                        live, size, no = hashlib.sha256(), 0, 0
                        key, refers = h.get("X-Record-Key"), h.get("X-Refers-To-Key")
                        stated, full = h["WARC-Payload-Digest"].removeprefix("sha256:"), int(h["X-Payload-Bytes"])
                        row = (None if key is None else int(key), full, stated, h["WARC-Type"], None if refers is None else int(refers), h["WARC-Target-URI"])
                        for p in pieces:
                            live.update(p)
                            size += len(p)
                            if payloads:
                                rows.append((*row, no, p))
                                no += 1
                                if len(rows) >= 256:
                                    yield batch(rows)
                                    rows = []
                        if h["WARC-Type"] == "response" and (live.hexdigest() != stated or size != full):
                            raise ValueError(f"payload of record {key} doesn't match its digest")
                        if not payloads or not no:
                            rows.append((*row, 0, b""))
                yield batch(rows)

    types = [("record_id", pa.int64()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("url", pa.string()), *([("chunk_no", pa.int32()), ("chunk", pa.binary())] if payloads else [])]

    def batch(rows):
        return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, (_, t) in enumerate(types)], [k for k, _ in types])

    schema = "record_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string" + (", chunk_no int, chunk binary" if payloads else "")
    return runs.repartition(max(1, runs.sparkSession.sparkContext.defaultParallelism)).mapInArrow(run, schema)


def archive(records: DataFrame, root: str, key: str = "page_id", url: str = "url", payload: str = "html", chunk: int = CHUNK) -> DataFrame:
    """Archive a table of payloads with shared payloads stored once; returns the run table."""
    spark, chunks_root = records.sparkSession, scratch(records.sparkSession, "warc-chunks")
    rows = records.select(F.col(key).cast("long").alias("record_id"), F.col(url).cast("string").alias("url"), utf8(payload).alias("payload"))
    headers = record_table(rows, chunks_root, F.col("payload"), chunk)
    total = headers.agg(F.sum("payload_bytes")).first()[0] or 0
    runs = write_archives(typed(headers), chunks_root, root, tasks=max(spark.sparkContext.defaultParallelism, -(-total // TASK)))
    discard(headers)
    remove(spark, chunks_root)
    return runs


def op3_warc(spark, sf_dir: str) -> DataFrame:
    """Archive every page and read the archives back."""
    root = scratch(spark, "warc")
    read = read_archives(archive(table(spark, sf_dir, "pages"), root), root)
    return read.select(F.col("record_id").alias("page_id"), "payload_bytes", "payload_digest", "record_type", "refers_to")


ORACLE = """
WITH p AS (SELECT page_id, octet_length(encode(coalesce(html, ''))) AS payload_bytes, sha256(coalesce(html, '')) AS payload_digest FROM pages),
f AS (SELECT payload_digest, min(page_id) AS first_id FROM p WHERE payload_bytes >= 100 GROUP BY 1)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN f.first_id IS NOT NULL AND f.first_id <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN f.first_id IS NOT NULL AND f.first_id <> page_id THEN f.first_id END AS refers_to
FROM p LEFT JOIN f USING (payload_digest)
"""
