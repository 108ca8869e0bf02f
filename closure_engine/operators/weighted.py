"""Loops that carry a value along each path: least costs, and one shortest path as a witness.

Layout and exchanges are those of `closure`: one exchange a round, by the tail of the products.
Rows with a null in x, y or the cost count as no edge. Empty relations give empty results.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..plans.keep import kept, loop_settings, task_memory
from .closure import COMPACT, planned_buckets


def _n(e: DataFrame, n: int | None) -> int:
    """The given number of buckets, or one planned from the relation's size."""
    if n is not None:
        return n
    buckets, divisions = planned_buckets(e.count(), task_memory(e.sparkSession), int(e.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return buckets * divisions


def min_cost_closure(e: DataFrame, cost: str = "w", n: int | None = None) -> DataFrame:
    """x, y and the least sum of costs over all paths. Costs below zero are an error: a cycle of
    them has no least cost. A pair returns to the frontier only when its cost has fallen. Rounds
    only add to what is known, whose least cost counts; it is written as one frame again after
    every `COMPACT` rounds."""
    rows = kept(e.select("x", "y", F.col(cost).alias("w")).where("x is not null and y is not null and w is not null"))
    if not rows.where("w < 0").isEmpty():
        raise ValueError("costs must not be below zero")
    n = _n(rows, n)

    def best(done, recent):
        for d in recent:
            new = d.select(F.col("dx").alias("cx"), F.col("dy").alias("cy"), F.col("dw").alias("cw"))
            done = new if done is None else done.unionByName(new)
        return done.groupBy("cx", "cy").agg(F.min("cw").alias("cw"))

    with loop_settings(e.sparkSession):
        base = rows.groupBy("x", "y").agg(F.min("w").alias("w"))
        r = kept(base.select(F.col("x").alias("rx"), F.col("y").alias("ry"), F.col("w").alias("rw")).repartition(n, "ry"))
        d = kept(base.select(F.col("x").alias("dx"), F.col("y").alias("dy"), F.col("w").alias("dw")).repartition(n, "dx"))
        done, recent = None, [d]
        while d.count():
            if len(recent) >= COMPACT:
                done, recent = kept(best(done, recent)), []
            z = r.join(d.hint("shuffle_hash"), F.col("ry") == F.col("dx")).select(F.col("rx").alias("zx"), F.col("dy").alias("zy"), (F.col("rw") + F.col("dw")).alias("zw"))
            z = z.repartition(n, "zx").groupBy("zx", "zy").agg(F.min("zw").alias("zw"))
            fallen = z.join(best(done, recent), (F.col("zx") == F.col("cx")) & (F.col("zy") == F.col("cy")), "left").where("cw is null or zw < cw")
            d = kept(fallen.select(F.col("zx").alias("dx"), F.col("zy").alias("dy"), F.col("zw").alias("dw")))
            recent.append(d)
        out = kept(best(done, recent))
    return out.select(F.col("cx").alias("x"), F.col("cy").alias("y"), F.col("cw").alias("cost"))


def witness_closure(e: DataFrame, n: int | None = None) -> DataFrame:
    """x, y, hops and a path: the least of the shortest ones, compared node by node. Prepending a
    node to a least path gives a least path, so one path for each pair is enough in each round.
    Paths are written once; only the pairs are written as one frame again."""
    rows = kept(e.select("x", "y").where("x is not null and y is not null").distinct())
    n = _n(rows, n)
    with loop_settings(e.sparkSession):
        r = kept(rows.select(F.col("x").alias("rx"), F.col("y").alias("ry")).repartition(n, "ry"))
        d = kept(rows.select(F.col("x").alias("dx"), F.col("y").alias("dy"), F.array("x", "y").alias("dp")).repartition(n, "dx"))
        found, done, recent = None, None, []
        while True:
            found = d if found is None else found.unionByName(d)
            recent.append(d)
            seen = done
            for p in recent:
                own = p.select(F.col("dx").alias("cx"), F.col("dy").alias("cy"))
                seen = own if seen is None else seen.unionByName(own)
            if len(recent) >= COMPACT:
                done = seen = kept(seen)
                recent = []
            z = r.join(d.select("dx", "dy", "dp").hint("shuffle_hash"), F.col("ry") == F.col("dx")).select(F.col("rx").alias("zx"), F.col("dy").alias("zy"), F.array_prepend("dp", F.col("rx")).alias("zp"))
            z = z.repartition(n, "zx").groupBy("zx", "zy").agg(F.min("zp").alias("zp"))
            z = z.join(seen, (F.col("zx") == F.col("cx")) & (F.col("zy") == F.col("cy")), "left_anti")
            d = kept(z.select(F.col("zx").alias("dx"), F.col("zy").alias("dy"), F.col("zp").alias("dp")))
            if not d.count():
                break
    return found.select(F.col("dx").alias("x"), F.col("dy").alias("y"), (F.size("dp") - 1).cast("long").alias("hops"), F.col("dp").alias("path"))
