"""The package on the Python workers of a session that was started without it."""

from __future__ import annotations

import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_SENT: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Send the package's sources to the workers, once an application. They are found there whatever
    folder or path the session was started with; Spark fetches them anew for executors that replace
    lost ones. A package that came in an archive itself has been sent already."""
    context = spark.sparkContext
    root = Path(__file__).resolve().parents[2]
    if context.applicationId in _SENT or not root.is_dir():
        return
    path = Path(tempfile.mkdtemp(prefix="fieldindex-")) / "fieldindex-sources.zip"
    with zipfile.ZipFile(path, "w", zipfile.ZIP_DEFLATED) as z:
        for f in sorted([*(root / "fieldindex").rglob("*.py"), *root.glob("corpus_pipeline.py")]):
            z.write(f, f.relative_to(root))
    context.addPyFile(str(path))
    _SENT.add(context.applicationId)
