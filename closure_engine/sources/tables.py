"""Readers and writers of tables and edge lists."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_edges_csv(spark: SparkSession, path: str, sep: str = ",", kind: str = "bigint") -> DataFrame:
    """Two columns of text; rows that do not parse have null ends, which `edges_of` drops."""
    return spark.read.schema(f"x {kind}, y {kind}").option("sep", sep).option("mode", "PERMISSIVE").csv(path)


def read_edges(spark: SparkSession, path: str, fmt: str, kind: str = "bigint") -> DataFrame:
    if fmt == "text":
        parts = F.split("value", r"\s+")
        return spark.read.text(path).select(F.try_element_at(parts, F.lit(1)).try_cast(kind).alias("x"), F.try_element_at(parts, F.lit(2)).try_cast(kind).alias("y"))
    return spark.read.schema(f"x {kind}, y {kind}").format(fmt).load(path)


def read_edges_jdbc(spark: SparkSession, url: str, table: str, src: str, dst: str, bounds: tuple[int, int] | None = None, parts: int = 8, **properties: str) -> DataFrame:
    """Two columns of a database table; with `bounds` of the first one, in `parts` reads at once."""
    name = f"(SELECT {src} AS x, {dst} AS y FROM {table}) t"
    if bounds is None:
        return spark.read.jdbc(url, name, properties=properties)
    return spark.read.jdbc(url, name, column="x", lowerBound=bounds[0], upperBound=bounds[1], numPartitions=parts, properties=properties)


def write_closure(c: DataFrame, path: str, n: int = 0) -> None:
    """Parquet as it is distributed; with n, in n folders by the bucket of the tail."""
    if n:
        c.withColumn("bx", F.pmod(F.xxhash64("x"), F.lit(n)).cast("int")).write.partitionBy("bx").parquet(path)
    else:
        c.write.parquet(path)


def write_single(c: DataFrame, path: str) -> None:
    """One file, for a reader at one site; the closure itself stays distributed until here."""
    c.coalesce(1).write.parquet(path)
