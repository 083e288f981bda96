"""Shared-folder tables: the only place where intermediate results are kept.

A table that several later steps read is written once under the folder the
cluster names in ``spark.checkpoint.dir`` and read back, which both cuts the
lineage and survives the loss of executors.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_OWN: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The shared scratch folder; one of our own only where none is configured (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if "dir" not in _OWN:
        _OWN["dir"] = tempfile.mkdtemp(prefix="motifclust-")
        atexit.register(shutil.rmtree, _OWN["dir"], ignore_errors=True)
    return f"file://{_OWN['dir']}"


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/motifclust/{name}-{uuid.uuid4().hex}"


def materialize(df: DataFrame, name: str = "table") -> DataFrame:
    """Write ``df`` to the shared folder and read it back."""
    path = fresh_path(df.sparkSession, name)
    df.write.parquet(path)
    table = df.sparkSession.read.schema(df.schema).parquet(path)
    table._scratch_path = path
    return table


def discard(*tables: DataFrame) -> None:
    """Remove what ``materialize`` wrote for ``tables``; only for tables that no later result reads."""
    for t in tables:
        if path := getattr(t, "_scratch_path", None):
            drop_path(t.sparkSession, path)


def drop_path(spark: SparkSession, path: str) -> None:
    """Remove a scratch folder through Hadoop's file system layer."""
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
