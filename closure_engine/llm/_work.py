"""Shared work folder: intermediate tables that outlive the loss of executors."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

_own: dict[str, str] = {}
_scopes: list[list[str]] = []  #: tables to remove at the end of each open scope


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: `spark.checkpoint.dir`; only where
    that is unset (a single machine, as in tests) a temporary folder of our own."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if "dir" not in _own:
        _own["dir"] = tempfile.mkdtemp(prefix="closure-engine-")
        atexit.register(shutil.rmtree, _own["dir"], ignore_errors=True)
    return f"file://{_own['dir']}"


def new_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, tag: str, lasting: bool = False) -> DataFrame:
    """Writes `df` to the shared folder and reads it again, which cuts its lineage. Inside a
    `scratch` the table is removed at the end; a `lasting` one, which a result reads later, belongs
    to the scope around that, if there is one."""
    spark = df.sparkSession
    path = new_path(spark, tag)
    df.write.parquet(path)
    if len(_scopes) > lasting:
        _scopes[-1 - lasting].append(path)
    return spark.read.schema(df.schema).parquet(path)


@contextmanager
def scratch(spark: SparkSession) -> Iterator[None]:
    """Removes the tables that were written inside."""
    _scopes.append([])
    try:
        yield
    finally:
        for path in _scopes.pop():
            delete(spark, path)


def delete(spark: SparkSession, path: str) -> None:
    """Removes a path of the shared folder through Hadoop's file systems."""
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def shards(spark: SparkSession) -> int:
    """Number of hash ranges for a packed shuffle: follows the session's shuffle partitions."""
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions", "200")))
