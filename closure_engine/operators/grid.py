"""The stored layout: both columns hashed by one function, and measures of how even it is.

It is stored as a bucketed table (`save_grid`), which the default loop reads without an exchange,
or as one folder of cells for each bucket of y (`write_grid`), of which a loop reads only those
that are not quiet.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, functions as F

from .closure import bucket_of


def build_grid(e: DataFrame, n: int, kind: str = "modulo") -> DataFrame:
    """x, y with their cell (bx, by), clustered by y and sorted by bx."""
    cells = e.select("x", "y", bucket_of(F.col("x"), n, kind).alias("bx"), bucket_of(F.col("y"), n, kind).alias("by"))
    return cells.repartition(n, "y").sortWithinPartitions("bx", "x")


def write_grid(e: DataFrame, path: str, n: int, kind: str = "modulo") -> None:
    """n folders, one for each bucket of y, each sorted by bx so that row groups can be skipped.
    Cells are dealt by (bx, by), so a large bucket is written by several tasks."""
    cells = e.select("x", "y", bucket_of(F.col("x"), n, kind).alias("bx"), bucket_of(F.col("y"), n, kind).alias("by"))
    cells.repartition(n, "bx", "by").sortWithinPartitions("by", "bx", "x").write.partitionBy("by").parquet(path)


def read_grid(spark: SparkSession, path: str, by: list[int] | None = None, bx: int | None = None) -> DataFrame:
    """x, y, bx, by of stored cells: of the buckets `by` (other folders are not read), and of one
    row of cells `bx` (row groups without it are skipped)."""
    cells = spark.read.parquet(path)
    cells = cells if by is None else cells.where(F.col("by").isin(by))
    return cells if bx is None else cells.where(F.col("bx") == bx)


def refine(grid: DataFrame, n: int) -> DataFrame:
    """A grid of 2n buckets: every bucket splits in itself, so no row changes its old bucket."""
    return grid.select("x", "y", bucket_of(F.col("x"), 2 * n).alias("bx"), bucket_of(F.col("y"), 2 * n).alias("by"))


def cells(e: DataFrame, n: int) -> DataFrame:
    return build_grid(e, n).groupBy("bx", "by").agg(F.count(F.lit(1)).alias("cnt"))


def uniformity(e: DataFrame, sizes: list[int], column: str = "x") -> DataFrame:
    """For each n: the largest bucket over the mean one."""
    rows = e.select(F.explode(F.array(*[F.struct(F.lit(n).alias("n"), bucket_of(F.col(column), n).alias("b")) for n in sizes])).alias("p")).groupBy("p.n", "p.b").agg(F.count(F.lit(1)).alias("c"))
    return rows.groupBy(F.col("n").cast("long").alias("n")).agg((F.max("c") * F.col("n") / F.sum("c")).alias("f_ratio"))


def imbalance(e: DataFrame, c: DataFrame, n: int) -> DataFrame:
    """Products of the whole loop by the bucket that derives them."""
    tails = e.groupBy(F.col("y").alias("t")).agg(F.count(F.lit(1)).alias("k"))
    return c.join(tails, F.col("x") == F.col("t")).groupBy(bucket_of(F.col("x"), n).cast("long").alias("bucket")).agg(F.sum("k").alias("products"))


def placement(c: DataFrame, n: int) -> DataFrame:
    return c.groupBy(bucket_of(F.col("x"), n).cast("long").alias("bucket")).agg(F.count(F.lit(1)).alias("pairs"))


def _derivations(e: DataFrame, c: DataFrame) -> DataFrame:
    """One row for each product of the loop: a frontier pair of some round meets an edge. `c` has hops."""
    edges = e.select(F.col("x").alias("ex"), F.col("y").alias("ey"))
    return c.select("x", F.col("hops").alias("round")).join(edges, F.col("x") == F.col("ey"))


def derived(e: DataFrame, c: DataFrame) -> DataFrame:
    """Products of each round, before repeats and known pairs leave."""
    return _derivations(e, c).groupBy("round").agg(F.count(F.lit(1)).alias("products"))


def duplicates(e: DataFrame, c: DataFrame) -> DataFrame:
    """round, products, new pairs of the next round, and products for each new pair (null in the
    last round, which has none): what the removal of repeats and known pairs costs."""
    new = c.groupBy((F.col("hops") - 1).alias("r")).agg(F.count(F.lit(1)).alias("new_pairs"))
    own = derived(e, c).join(new, F.col("round") == F.col("r"), "left").select("round", "products", F.coalesce("new_pairs", F.lit(0)).alias("new_pairs"))
    return own.withColumn("ratio", F.when(F.col("new_pairs") > 0, F.round(F.col("products") / F.col("new_pairs"), 6)))


def crossing(e: DataFrame, c: DataFrame, n: int) -> DataFrame:
    """round, tuples, those that leave the bucket that derives them, and the pairs of buckets with
    a message between them."""
    across = F.col("src") != F.col("dst")
    return messages(e, c, n).groupBy("round").agg(F.sum("tuples").alias("tuples"), F.sum(F.when(across, F.col("tuples")).otherwise(0)).alias("crossing"), F.count_if(across).alias("messages"))


def transfer_load(e: DataFrame, c: DataFrame, n: int, order: str) -> DataFrame:
    """round, step, receivers, most senders of a receiver and most tuples that one receiver takes
    in, when messages are sent in cyclic or ascending order: a step lasts as long as its busiest
    receiver."""
    step = F.pmod(F.col("dst") - F.col("src"), F.lit(n)) if order == "cyclic" else F.col("dst")
    taken = messages(e, c, n).groupBy("round", step.cast("long").alias("step"), "dst").agg(F.count(F.lit(1)).alias("s"), F.sum("tuples").alias("t"))
    return taken.groupBy("round", "step").agg(F.count(F.lit(1)).alias("receivers"), F.max("s").alias("senders"), F.max("t").alias("tuples"))


def speedup(e: DataFrame, c: DataFrame, n: int) -> DataFrame:
    """n, products of all buckets, of the busiest one, and their ratio: what n nodes gain."""
    return imbalance(e, c, n).agg(F.lit(n).cast("long").alias("n"), F.sum("products").alias("products"), F.max("products").alias("busiest")).withColumn("speedup", F.round(F.col("products") / F.col("busiest"), 6))


def bucket_bytes(c: DataFrame, n: int, pair: int = 16) -> DataFrame:
    """bucket and the bytes of its pairs of 64-bit nodes, for a frontier or all that is reached."""
    return placement(c, n).select("bucket", (F.col("pairs") * pair).alias("bytes"))


def frontier_peak(e: DataFrame, c: DataFrame) -> DataFrame:
    """edges, rounds, largest frontier and its ratio to the relation: memory is planned by it."""
    sizes = c.groupBy("hops").agg(F.count(F.lit(1)).alias("k")).agg(F.count(F.lit(1)).alias("rounds"), F.max("k").alias("peak"))
    return e.agg(F.count(F.lit(1)).alias("edges")).crossJoin(sizes).withColumn("ratio", F.round(F.col("peak") / F.col("edges"), 6))


def messages(e: DataFrame, c: DataFrame, n: int) -> DataFrame:
    """Products that each bucket sends to each other one, by round; own ones included."""
    return _derivations(e, c).groupBy("round", bucket_of(F.col("ey"), n).cast("long").alias("src"), bucket_of(F.col("ex"), n).cast("long").alias("dst")).agg(F.count(F.lit(1)).alias("tuples"))


def save_grid(e: DataFrame, table: str, n: int) -> None:
    """A bucketed table of the distinct edges: a loop over it needs no exchange of the stored relation."""
    e.select("x", "y").distinct().repartition(n, "y").write.bucketBy(n, "y").sortBy("y", "x").mode("overwrite").saveAsTable(table)


def buckets(spark: SparkSession, table: str) -> int:
    """The number of buckets of a stored grid."""
    for r in spark.sql(f"DESCRIBE EXTENDED {table}").where("col_name = 'Num Buckets'").collect():
        return int(r.data_type)
    raise ValueError(f"{table} is not bucketed")


def refine_grid(spark: SparkSession, table: str, into: str) -> int:
    """Stores a grid again with twice the buckets. Each bucket splits in itself, in the task that
    reads it, so nothing is exchanged. Returns the number of buckets."""
    n = 2 * buckets(spark, table)
    from ..plans.keep import setting

    with setting(spark, "spark.sql.sources.bucketing.autoBucketedScan.enabled", "false"):
        spark.table(table).select("x", "y").write.bucketBy(n, "y").sortBy("y", "x").mode("overwrite").saveAsTable(into)
    return n


def plan_buckets(pages: int, mem: int, f: float = 1.0, least: int = 1) -> int:
    """The fewest buckets, `least` or more, at which a round reads the relation once within `mem` pages."""
    from ..functions.cost import feasible_buckets

    found = feasible_buckets(pages, mem, f)
    if found is None:
        raise ValueError("no number of buckets fits the memory")
    n = max(least, math.ceil(found[0]), 1)
    if n > found[1]:
        raise ValueError("no number of buckets fits the memory")
    return n
