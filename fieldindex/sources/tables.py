"""Reading tables and vertex files, and cutting lineage through written tables."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    """A Parquet table of a folder."""
    return spark.read.parquet(f"{folder}/{name}.parquet")


def shared_root(spark: SparkSession) -> str:
    """Folder that driver and executors share: spark.checkpoint.dir, else the context's own, else (on a
    single machine) a temporary one."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        root = "file://" + tempfile.mkdtemp(prefix="fieldindex-")
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def written(df: DataFrame, tag: str, *partitioned: str) -> DataFrame:
    """df as a Parquet table in the shared folder: computed once, kept when executors are lost."""
    path = f"{shared_root(df.sparkSession)}/fieldindex/{tag}-{uuid.uuid4().hex}"
    df.write.partitionBy(*partitioned).parquet(path) if partitioned else df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def vertex_file(spark: SparkSession, path: str, kind: str) -> DataFrame:
    """x, y, w (whole numbers) of a CSV (with header), JSON or ORC file."""
    reader = spark.read.schema("x long, y long, w long")
    return {"csv": lambda: reader.option("header", True).csv(path), "json": lambda: reader.json(path), "orc": lambda: spark.read.orc(path).select("x", "y", "w")}[kind]()


def triangle_file(spark: SparkSession, path: str) -> DataFrame:
    """tid, v0, v1, v2 of a CSV file with header."""
    return spark.read.schema("tid long, v0 long, v1 long, v2 long").option("header", True).csv(path)


def ascii_grid(spark: SparkSession, path: str) -> DataFrame:
    """x, y, w of text grids of heights: six header lines of name and value, then a line for each row from
    the top. The no-data value becomes null. Lines are numbered by their place in the file, which is read
    as a whole text, so a file is a tile that fits a task."""
    text = spark.read.text(path, wholetext=True).select(F.split(F.regexp_replace("value", r"^\s+|\s+$", ""), r"\s*\n\s*").alias("lines"))
    head = lambda i: F.element_at(F.split(F.element_at("lines", i), r"\s+"), 2)
    rows = text.select(head(2).cast("int").alias("nrows"), head(6).alias("none"), F.posexplode(F.slice("lines", 7, 1 << 30)).alias("r", "line"))
    cells = rows.select("nrows", "none", "r", F.posexplode(F.split("line", r"\s+")).alias("x", "v"))
    return cells.select(F.col("x").cast("long").alias("x"), (F.col("nrows") - 1 - F.col("r")).cast("long").alias("y"), F.when(F.col("v") != F.col("none"), F.col("v").cast("long")).alias("w"))
