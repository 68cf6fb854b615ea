"""Shared folder, written intermediate tables, text slices and remote files."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, else the context's
    checkpoint folder, else (single machine, as in tests) a new temporary one."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        root = "file://" + tempfile.mkdtemp(prefix="fieldindex-")
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def scratch(spark: SparkSession, tag: str) -> str:
    """A fresh folder name below the shared root."""
    return f"{shared_root(spark)}/fieldindex/{tag}-{uuid.uuid4().hex}"


def written(df: DataFrame, tag: str) -> DataFrame:
    """Cut the lineage: write df as Parquet in the shared folder and read it back."""
    spark = df.sparkSession
    path = scratch(spark, tag)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch_path = path
    return out


def discard(*frames: DataFrame) -> None:
    """Delete the files of written() tables that nothing reads any more."""
    for df in frames:
        path = getattr(df, "_scratch_path", None)
        if path:
            remove(df.sparkSession, path)


def remove(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def filesystem(uri: str):
    """(pyarrow filesystem, path) of a folder URI, usable on executors."""
    from pyarrow import fs

    if uri.startswith("file:"):
        return fs.LocalFileSystem(), "/" + uri[5:].lstrip("/")
    return fs.FileSystem.from_uri(uri) if "://" in uri else (fs.LocalFileSystem(), uri)


class PublishedFile:
    """Output stream that appears under its final name only when complete, so that retried or
    speculative tasks replace a file as a whole and readers never see half of one."""

    def __init__(self, root: str, name: str):
        self.fs, base = filesystem(root)
        self.fs.create_dir(base, recursive=True)
        self.final, self.temp = f"{base}/{name}", f"{base}/.{name}.{uuid.uuid4().hex}"
        self.out, self.at = self.fs.open_output_stream(self.temp), 0

    def write(self, data: bytes) -> None:
        self.out.write(data)
        self.at += len(data)

    def close(self) -> None:
        self.out.close()
        self.fs.move(self.temp, self.final)


def byte_texts(column: pa.Array) -> list[bytes]:
    """UTF-8 bytes of a string column's rows; null becomes empty."""
    wide = pa.large_binary() if pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type) else pa.binary()
    return [b"" if x is None else x for x in column.cast(wide).to_pylist()]


def slices(texts: list[bytes], budget: int = 1 << 21):
    """Ranges of rows that hold about `budget` bytes together (one row at least)."""
    start, held = 0, 0
    for i, t in enumerate(texts):
        if held and held + len(t) > budget:
            yield start, i
            start, held = i, 0
        held += len(t)
    if start < len(texts):
        yield start, len(texts)


def text_slices(column: pa.Array, budget: int = 1 << 21):
    """(first row, UTF-8 bytes of the rows) of slices of a string column that hold about `budget` bytes (one
    row at least): a batch's texts are never copied all at once. After the last, memory that the Arrow pool
    keeps for reuse goes back, as workers live on between stages."""
    if len(column):
        sizes = pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False)
        ends = np.cumsum(sizes, dtype=np.int64)
        start = 0
        while start < len(ends):
            before = int(ends[start - 1]) if start else 0
            stop = max(start + 1, int(np.searchsorted(ends, before + budget, side="right")))
            yield start, byte_texts(column.slice(start, stop - start))
            start = stop
    pa.default_memory_pool().release_unused()


def gather(flat: np.ndarray, starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """flat[s:s+n] of all (s, n), one after the other."""
    total = int(lengths.sum())
    if not total:
        return flat[:0]
    before = np.cumsum(lengths) - lengths
    return flat[np.repeat(starts - before, lengths) + np.arange(total)]


class NumberedWords(dict):
    """Numbers words as they are first looked up, and notes them."""

    def __init__(self):
        self.new: list[bytes] = []

    def __missing__(self, word: bytes) -> int:
        self.new.append(word)
        n = self[word] = len(self)
        return n


class GrowingRows:
    """Variable-length integer rows appended to one flat array."""

    def __init__(self, dtype=np.int32):
        self.flat, self.used = np.empty(1 << 16, dtype), 0
        self.start, self.length, self.rows = np.empty(1 << 14, np.int64), np.empty(1 << 14, np.int64), 0

    def extend(self, flat: np.ndarray, lengths: np.ndarray) -> None:
        n, m = len(lengths), len(flat)
        while self.used + m > len(self.flat):
            self.flat = np.concatenate([self.flat, np.empty_like(self.flat)])
        while self.rows + n > len(self.start):
            self.start, self.length = (np.concatenate([x, np.empty_like(x)]) for x in (self.start, self.length))
        self.flat[self.used:self.used + m] = flat
        self.start[self.rows:self.rows + n] = self.used + np.cumsum(lengths) - lengths
        self.length[self.rows:self.rows + n] = lengths
        self.used, self.rows = self.used + m, self.rows + n

    def take(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(concatenated values, lengths) of the given rows."""
        lengths = self.length[rows]
        return gather(self.flat, self.start[rows], lengths), lengths


def utf8(column):
    """UTF-8 bytes of a string column; null becomes empty."""
    return F.encode(F.coalesce(F.col(column) if isinstance(column, str) else column, F.lit("")), "UTF-8")
