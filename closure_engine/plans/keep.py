"""Session settings of the join loop, and frames that cut lineage and survive lost executors."""

from __future__ import annotations

import re
import tempfile
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

#: The loop pins its own partitioning, so runtime re-planning must not change it meanwhile.
_LOOP = {"spark.sql.adaptive.enabled": "false", "spark.sql.requireAllClusterKeysForCoPartition": "false"}


@contextmanager
def loop_settings(spark: SparkSession):
    before = {k: spark.conf.get(k, None) for k in _LOOP}
    for k, v in _LOOP.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


@contextmanager
def setting(spark: SparkSession, key: str, value: str):
    before = spark.conf.get(key, None)
    spark.conf.set(key, value)
    try:
        yield
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)


def kept(df: DataFrame) -> DataFrame:
    """A reliable checkpoint in `spark.checkpoint.dir` (a temporary folder where that is unset)."""
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(df.sparkSession.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="closure-engine-"))
    return df.checkpoint()


def work_folder(spark: SparkSession, tag: str) -> str:
    """A new folder in the shared one, or in a temporary one where `spark.checkpoint.dir` is unset."""
    base = spark.conf.get("spark.checkpoint.dir", None) or f"file://{tempfile.mkdtemp(prefix='closure-engine-')}"
    return f"{base.rstrip('/')}/{tag}-{uuid.uuid4().hex}"


def task_memory(spark: SparkSession) -> int:
    """Bytes that a task may use for a join's build side: half of its share of Spark's part of an
    executor's heap."""
    conf = spark.sparkContext.getConf()
    local = spark.sparkContext.master.startswith("local[") or spark.sparkContext.master == "local"
    size = conf.get("spark.driver.memory" if local else "spark.executor.memory", "1g").lower()
    number, unit = re.match(r"(\d+)\s*([kmgt]?)", size).groups()
    heap = int(number) << {"": 20, "k": 10, "m": 20, "g": 30, "t": 40}[unit]
    slots = spark.sparkContext.defaultParallelism if local else int(conf.get("spark.executor.cores", "1"))
    return int(heap * float(conf.get("spark.memory.fraction", "0.6")) / max(1, slots) / 2)


def written(df: DataFrame, tag: str = "") -> DataFrame:
    return kept(df)
