"""Response-time and memory models as DataFrames of columns."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, functions as F


@dataclass(frozen=True)
class Params:
    """Fixed values of the model: tuples, and seconds for a message, a transferred and a produced tuple."""

    r: int = 1_000_000
    r_new: int = 2_000_000
    msg: float = 1e-3
    trf: float = 5e-6
    t: float = 2e-4


def grid_seconds(q: Params, p: Column, d: Column) -> Column:
    return q.r_new * q.trf / p + p * d * q.msg + q.r_new * q.t / p


def bucket_seconds(q: Params, tuples: Column) -> Column:
    """Transfer of one bucket of so many tuples in one message."""
    return tuples * q.trf + q.msg


def bucket_transfers(spark: SparkSession, depths: list[int], most: int = 10, q: Params = Params()) -> DataFrame:
    """p, d, tuples of a sub-bucket, seconds of its transfer, messages of a node in a round and of
    all nodes in the whole run, when new tuples are spread evenly."""
    at = spark.range(most + 1).select(F.pow(F.lit(2.0), F.col("id")).cast("long").alias("p"))
    at = at.select("p", F.explode(F.array(*[F.lit(d).cast("long") for d in depths])).alias("d"))
    p, d = F.col("p"), F.col("d")
    tuples = F.lit(float(q.r_new)) / (d * p * p)
    return at.select("p", "d", F.round(tuples, 6).alias("tuples"), F.round(bucket_seconds(q, tuples), 9).alias("seconds"), (p - 1).alias("messages_round"), (p * (p - 1) * d).alias("messages"))


def delivered_seconds(q: Params, p: Column, d: Column) -> Column:
    return grid_seconds(q, p, d) + (p - 1) * (q.r_new / p * q.trf + q.msg)


def central_seconds(q: Params, p: Column) -> Column:
    return (p - 1) * (q.r / p * q.trf + q.msg) + q.r_new * q.t


def merge_seconds(q: Params, p: Column, final_pass: bool = False) -> Column:
    """p is a power of two. Sums over the passes are in closed form: 1 + 2 + .. = p - 1."""
    passes = F.log2(p.cast("double"))
    made = F.floor(F.lit(q.r_new) / (passes + 1))
    grown = made * (p - 1) / p
    last = made * q.t if final_pass else F.lit(0.0)
    return passes * (q.r / p * q.trf + q.msg) + grown * q.trf + grown * q.t + last


def sweep(spark: SparkSession, depths: list[int], most: int = 10, q: Params = Params()) -> DataFrame:
    """p, d and the seconds of every method for p = 1, 2, 4 .. 2**most."""
    at = spark.range(most + 1).select(F.pow(F.lit(2.0), F.col("id")).cast("long").alias("p"))
    at = at.select("p", F.explode(F.array(*[F.lit(d).cast("long") for d in depths])).alias("d"))
    p, d, six = F.col("p"), F.col("d"), lambda c, name: F.round(c, 6).alias(name)
    return at.select("p", "d", six(grid_seconds(q, p, d), "grid"), six(delivered_seconds(q, p, d), "delivered"), six(central_seconds(q, p), "central"), six(merge_seconds(q, p), "merged"), six(merge_seconds(q, p, True), "merged_whole"))


def memory(spark: SparkSession, pages: list[int], memories: list[int], buckets: list[int], factors: list[float], nodes: list[int]) -> DataFrame:
    """Pages needed for one read of the relation, and whether each condition holds."""
    table = spark.range(1)
    for name, values in (("pages", pages), ("mem", memories), ("n", buckets), ("f", factors), ("p", nodes)):
        table = table.withColumn(name, F.explode(F.array(*[F.lit(v).cast("double" if isinstance(v, float) else "bigint") for v in values])))
    pages_, mem, n, f, p = (F.col(c) for c in ("pages", "mem", "n", "f", "p"))
    return table.select(
        "pages", "mem", "n", "f", "p",
        (f * pages_ / n + 1 + n).alias("need"),
        (mem >= F.sqrt(pages_)).alias("cond_round"),
        (mem >= (f / n + 1) * pages_ + 1).alias("cond_whole"),
        (p * mem >= p * F.sqrt(pages_)).alias("cond_cluster"),
        ((mem - 1) * (mem - 1) >= 4 * f * pages_).alias("feasible"),
        F.round(F.sqrt(f * pages_), 6).alias("best_n"),
    )


def feasible_buckets(pages: int, mem: int, f: float = 1.0) -> tuple[float, float, float] | None:
    """Least, largest and best number of buckets for one read; None where memory is too small."""
    root = (mem - 1) ** 2 - 4 * f * pages
    if root < 0:
        return None
    return (mem - 1 - root**0.5) / 2, (mem - 1 + root**0.5) / 2, (f * pages) ** 0.5


def transfers(spark: SparkSession, p: int, order: str = "cyclic") -> DataFrame:
    """step, sender, receiver: in cyclic order each receiver has one sender in a step."""
    pairs = spark.range(p).select(F.col("id").alias("sender")).withColumn("step", F.explode(F.sequence(F.lit(0), F.lit(p - 1)))).withColumn("step", F.col("step").cast("long"))
    return pairs.select("step", "sender", (F.pmod(F.col("sender") + F.col("step"), F.lit(p)) if order == "cyclic" else F.col("step")).cast("long").alias("receiver"))


def contention(schedule: DataFrame) -> DataFrame:
    """The most senders that one receiver has in each step."""
    return schedule.groupBy("step", "receiver").agg(F.count(F.lit(1)).alias("c")).groupBy("step").agg(F.max("c").alias("senders"))


def contention_sweep(spark: SparkSession, sizes: list[int]) -> DataFrame:
    """p, order and the most senders that any receiver has in a step."""
    out = None
    for p in sizes:
        for order in ("cyclic", "ascending"):
            one = contention(transfers(spark, p, order)).agg(F.lit(p).cast("long").alias("p"), F.lit(order).alias("order_"), F.max("senders").alias("senders"))
            out = one if out is None else out.unionByName(one)
    return out
