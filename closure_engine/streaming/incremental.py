"""Keeps a closure current while edges arrive."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..operators.closure import added_pairs


def stream_edges(spark: SparkSession, path: str, kind: str = "bigint", files: int = 1) -> DataFrame:
    return spark.readStream.schema(f"x {kind}, y {kind}").option("maxFilesPerTrigger", files).parquet(path)


def _path(folder: str, version: int) -> str:
    return f"{folder}/v={version}"


def _exists(spark: SparkSession, path: str) -> bool:
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(f"{path}/_SUCCESS")
    return target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(target)


def current(spark: SparkSession, folder: str, versions: int | None = None, kind: str = "bigint") -> DataFrame:
    """The closure after all batches, or after the first `versions` of them: the disjoint union of
    what each batch added. A version that is missing is an error, since later ones build on it."""
    if versions is None:
        versions = 0
        while _exists(spark, _path(folder, versions)):
            versions += 1
    missing = [v for v in range(versions) if not _exists(spark, _path(folder, v))]
    if missing:
        raise FileNotFoundError(f"{folder} has no whole version {missing[0]}")
    schema = f"x {kind}, y {kind}"
    return spark.read.schema(schema).parquet(*[_path(folder, v) for v in range(versions)]) if versions else spark.createDataFrame([], schema)


def maintain(stream: DataFrame, folder: str, checkpoint: str, kind: str = "bigint"):
    """A query that writes the pairs that each batch adds to a version of its own in `folder`, and
    nothing that was known before. A batch that is run again writes the same version from the
    same ones before it. `current` reads the closure."""

    def step(batch: DataFrame, number: int) -> None:
        before = current(batch.sparkSession, folder, number, kind)
        new = batch.select("x", "y").where("x is not null and y is not null").distinct()
        added_pairs(before, new).write.mode("overwrite").parquet(_path(folder, number))

    return stream.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint)
