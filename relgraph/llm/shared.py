"""Folders that the driver and all executors see, and files in them."""

from __future__ import annotations

import tempfile
import uuid

import pyarrow.fs
from pyspark.sql import SparkSession


def shared_folder(spark: SparkSession, purpose: str) -> str:
    """A new folder (URI) under ``spark.checkpoint.dir``; only where that is unset, as in tests, under a local one."""
    context = spark.sparkContext
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        now = context._jsc.sc().getCheckpointDir()
        if now.isDefined():
            root = now.get()
        else:
            if not context.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
            root = f"file://{tempfile.mkdtemp(prefix='relgraph-')}"
            context.setCheckpointDir(root)
    if "://" not in root and not root.startswith("file:"):
        root = f"file://{root}"
    return f"{root.rstrip('/')}/{purpose}-{uuid.uuid4().hex}"


def file_system(uri: str) -> tuple[pyarrow.fs.FileSystem, str]:
    """The file system of a URI and the path within it; works in executors."""
    if uri.startswith("file:") and not uri.startswith("file://"):
        uri = f"file://{uri[5:]}"
    return pyarrow.fs.FileSystem.from_uri(uri)
