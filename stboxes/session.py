"""Session helpers: this package on the executors' path."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_shipped: set[str] = set()


def ship_package(spark: SparkSession) -> SparkSession:
    """Send this package to Python workers, once an application; kernels are pickled by reference."""
    app = spark.sparkContext.applicationId
    if app not in _shipped:
        root = Path(__file__).resolve().parent
        folder = tempfile.mkdtemp(prefix="stboxes-ship-")
        stage = Path(folder, "tree", root.name)
        shutil.copytree(root, stage, ignore=shutil.ignore_patterns("__pycache__"))
        archive = shutil.make_archive(os.path.join(folder, root.name), "zip", stage.parent)
        spark.sparkContext.addPyFile(archive)
        shutil.rmtree(stage.parent)
        _shipped.add(app)
    return spark


_own_root: list[str] = []


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or a temporary one where it is unset."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not _own_root:
            _own_root.append(tempfile.mkdtemp(prefix="stboxes-work-"))
            atexit.register(shutil.rmtree, _own_root[0], ignore_errors=True)
        root = f"file://{_own_root[0]}"
    return root.rstrip("/")


def cut(df: DataFrame, label: str) -> DataFrame:
    """Write df to the shared folder and read it back: a lineage cut that outlives any executor."""
    path = f"{shared_root(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
