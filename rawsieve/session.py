"""Session plumbing: worker paths and the scratch folder."""

from __future__ import annotations

import tempfile
import uuid
from pathlib import Path

from pyspark.sql import SparkSession

ROOT = str(Path(__file__).resolve().parents[1])


def reach(spark: SparkSession) -> SparkSession:
    """Let Python workers import this checkout, where the driver did not set their path."""
    known = spark.sparkContext.environment
    known["PYTHONPATH"] = ":".join(dict.fromkeys([*filter(None, known.get("PYTHONPATH", "").split(":")), ROOT]))
    return spark


def scratch(spark: SparkSession, label: str) -> str:
    """A fresh path in the folder that driver and executors share; a temporary folder only where none is set."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        base = tempfile.mkdtemp(prefix="rawsieve-")
        spark.conf.set("spark.checkpoint.dir", base)
    return f"{base.rstrip('/')}/{label}-{uuid.uuid4().hex}"


def local_path(path: str) -> str:
    """The mounted path of a file: URL, for the binary formats that Python reads and writes itself."""
    return path[path.index(":") + 1:].replace("//", "", 1) if path.startswith("file:") else path
