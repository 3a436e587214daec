"""Kernels in Java: compiled by the compiler that Spark itself brings, sent to the executors once an application."""

from __future__ import annotations

import os
import tempfile
import threading
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_classes: dict[tuple[str, str], object] = {}
_one = threading.Lock()


def kernel(spark: SparkSession, name: str):
    """A new object of class stboxes.index.`name`, whose source lies beside this file."""
    with _one:
        key = spark.sparkContext.applicationId, name
        if key not in _classes:
            compiler = spark._jvm.org.codehaus.janino.SimpleCompiler()
            compiler.setParentClassLoader(spark._jsparkSession.getClass().getClassLoader())
            compiler.cook(Path(__file__).with_name(f"{name}.java").read_text())
            codes = compiler.getBytecodes()
            jar = os.path.join(tempfile.mkdtemp(prefix="stboxes-ship-"), f"{name}.jar")
            with zipfile.ZipFile(jar, "w") as out:
                for c in codes.keySet():
                    out.writestr(c.replace(".", "/") + ".class", bytes(codes.get(c)))
            spark.sparkContext._jsc.addJar(jar)
            _classes[key] = compiler.getClassLoader().loadClass(f"stboxes.index.{name}")
        return _classes[key].newInstance()


def map_partitions(df: DataFrame, made, schema: str) -> DataFrame:
    """df's partitions through a kernel's object, to rows of a schema."""
    spark = df.sparkSession
    rows = spark._jvm.org.apache.spark.sql.Encoders.row(spark._jvm.org.apache.spark.sql.types.StructType.fromDDL(schema))
    return DataFrame(df._jdf.mapPartitions(made, rows), spark)
