"""Weakly connected groups of an undirected edge relation by alternating star contraction."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, functions as F


#: Neighbours above which a node is a hub, and most hubs that are sent to all executors: the rest
#: of the edges leave no more nodes with that many neighbours.
HUB, MOST_HUBS = 500, 100_000


def _met(rows: DataFrame, edges: int) -> DataFrame:
    """Rows (u, v) with m, the least of u and all its v. A hub's rows stay where they are and get
    its m by broadcast; the others meet theirs by hash."""
    least = rows.groupBy(F.col("u").alias("w")).agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("k")).select("w", F.least("w", "m").alias("m"), "k")
    most = max(HUB, -(-2 * edges // MOST_HUBS))
    hubs, rest = F.broadcast(least.where(F.col("k") > most).select("w", "m")), least.where(F.col("k") <= most).select("w", "m")
    return rows.join(hubs, F.col("u") == F.col("w")).unionByName(rows.join(hubs, F.col("u") == F.col("w"), "left_anti").join(rest, F.col("u") == F.col("w"))).select("u", "v", "m")


def _large(e: DataFrame, edges: int) -> DataFrame:
    """Every larger neighbour of a node moves to the node's least neighbour."""
    both = e.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(e.select(F.col("b").alias("u"), F.col("a").alias("v")))
    return _met(both, edges).where("v > u").select(F.col("m").alias("a"), F.col("v").alias("b")).where("a <> b").distinct()


def _small(e: DataFrame, edges: int) -> DataFrame:
    """Every smaller neighbour of a node, and the node itself, moves to the least of them."""
    met = _met(e.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")), edges)
    moved = met.select(F.explode(F.array(F.struct(F.col("m").alias("a"), F.col("v").alias("b")), F.struct(F.col("m").alias("a"), F.col("u").alias("b")))).alias("p"))
    return moved.select("p.a", "p.b").where("a <> b").distinct()


def _stars(e: DataFrame) -> bool:
    """Whether every larger end has one edge and is no smaller end: then groups are settled."""
    ends = e.select(F.col("a").alias("u"), F.lit(0).alias("larger")).unionByName(e.select(F.col("b").alias("u"), F.lit(1).alias("larger")))
    return ends.groupBy("u").agg(F.sum("larger").alias("n"), F.min("larger").alias("l"), F.max("larger").alias("m")).where("n > 1 or l <> m").isEmpty()


def components(edges: DataFrame, keep: Callable[[DataFrame, str], DataFrame], most: int = 60) -> DataFrame:
    """`node`, `root` for every end of an edge (a, b): root is the least node of its group.

    Ends may have any type with an order. Loops and null ends count as no edge. `keep` writes a
    frame to where all executors find it and reads it again; each round does so once, so the
    plan does not grow. A round needs a constant number of shuffles; rounds grow with the
    logarithm of the longest path. Hubs meet in partial aggregates only.
    """
    e = keep(edges.select("a", "b").where("a is not null and b is not null and a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    for _ in range(most):
        if _stars(e):
            break
        n = e.count()
        e = keep(_small(_large(e, n), n), "stars")
    else:
        raise RuntimeError("the groups did not settle")
    return e.select(F.col("b").alias("node"), F.col("a").alias("root")).unionByName(e.select(F.col("a").alias("node"), F.col("a").alias("root")).distinct())
