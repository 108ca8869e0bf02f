"""Edge relations: two columns x, y of one type, without nulls or repeats."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F


def edges_of(df: DataFrame, src: str | Column, dst: str | Column) -> DataFrame:
    """Projects to (x, y). Rows with a null end are dropped; both ends must have one type."""
    e = df.select((F.col(src) if isinstance(src, str) else src).alias("x"), (F.col(dst) if isinstance(dst, str) else dst).alias("y"))
    (_, a), (_, b) = e.dtypes
    whole = {"tinyint", "smallint", "int", "bigint"}
    if a != b and {a, b} <= whole:
        e = e.select(F.col("x").cast("bigint").alias("x"), F.col("y").cast("bigint").alias("y"))
    elif a != b:
        raise TypeError(f"the ends have types {a} and {b}")
    elif a in ("float", "double") or a.startswith("map"):
        raise TypeError(f"{a} has no equality that a join can use")
    elif a in whole - {"bigint"}:
        e = e.select(F.col("x").cast("bigint").alias("x"), F.col("y").cast("bigint").alias("y"))
    return e.where("x is not null and y is not null").distinct()


def reverse(e: DataFrame) -> DataFrame:
    return e.select(F.col("y").alias("x"), F.col("x").alias("y"))


def symmetric(e: DataFrame) -> DataFrame:
    return e.select("x", "y").unionByName(reverse(e)).distinct()


def reflexive(c: DataFrame, nodes: DataFrame) -> DataFrame:
    """`c` and a loop at every row of `nodes` (its first column)."""
    n = nodes.select(F.col(nodes.columns[0]).alias("x"))
    return c.select("x", "y").unionByName(n.select("x", F.col("x").alias("y"))).distinct()


def next_edges(df: DataFrame, key: str, order: list[str], node: str) -> DataFrame:
    """From each row's node to that of the next row of its key."""
    follows = Window.partitionBy(key).orderBy(*order)
    return edges_of(df.select(F.col(node).alias("a"), F.lead(node).over(follows).alias("b")), "a", "b")


def session_edges(df: DataFrame, key: str, ts: str, node: str, gap: str) -> DataFrame:
    """As `next_edges` by time, where the next row comes within `gap`."""
    follows = Window.partitionBy(key).orderBy(ts, node)
    rows = df.select(F.col(node).alias("a"), F.col(ts).alias("t"), F.lead(node).over(follows).alias("b"), F.lead(ts).over(follows).alias("u"))
    return edges_of(rows.where(F.expr(f"u <= t + interval {gap}")), "a", "b")


def copies(df: DataFrame, key: str, node: str) -> DataFrame:
    """Between rows of equal key, both ways. Quadratic in a group; `copy_stars` is linear."""
    a, b = df.select(F.col(node).alias("a"), F.col(key).alias("k")), df.select(F.col(node).alias("b"), F.col(key).alias("k2"))
    return edges_of(a.join(b, F.col("k") == F.col("k2")).where("a <> b"), "a", "b")


def copy_stars(df: DataFrame, key: str, node: str) -> DataFrame:
    """Between each row and the least of its key, both ways: the same groups, linear size."""
    least = df.groupBy(F.col(key).alias("k")).agg(F.min(node).alias("m"))
    return symmetric(edges_of(df.join(least, F.col(key) == F.col("k")).where(F.col(node) != F.col("m")), node, "m"))


def tree(df: DataFrame, node: str, arity: int) -> DataFrame:
    return edges_of(df.where(F.col(node) > 0).select(F.col(node).cast("bigint").alias("a"), F.floor(F.col(node) / arity).cast("bigint").alias("b")), "a", "b")


def nearest(df: DataFrame, node: str, vector: str, block: int = 20_000) -> DataFrame:
    """From each vector to the one most like it by cosine, to nine digits; ties go to the least node.
    Exact: blocks of at most about `block` vectors meet each other block in one task, which returns one
    candidate for each query. Null and all-zero vectors have no direction and take no part."""
    rows = df.select(F.col(node).cast("bigint").alias("node"), F.col(vector).cast("array<double>").alias("v")).where("node is not null and v is not null and exists(v, a -> a <> 0)")
    blocks = max(1, -(-rows.count() // block))
    placed = rows.withColumn("own", F.pmod(F.xxhash64("node"), F.lit(blocks)))
    asked = placed.withColumn("at", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(blocks - 1).cast("bigint"))))

    def best(key, queries, base):
        import numpy as np
        import pandas as pd

        out = []
        if len(queries) and len(base):
            base = base.sort_values("node", kind="stable")
            unit = lambda vs: (lambda m: m / np.linalg.norm(m, axis=1, keepdims=True))(np.stack(list(vs)))
            names, matrix = base.node.to_numpy(), unit(base.v)
            for i in range(0, len(queries), 500):
                part = queries.iloc[i : i + 500]
                like = np.round(unit(part.v) @ matrix.T, 9)
                like[part.node.to_numpy()[:, None] == names[None, :]] = -2
                j = like.argmax(axis=1)
                out.append(pd.DataFrame({"a": part.node.to_numpy(), "b": names[j], "like": like[np.arange(len(j)), j]}))
        found = pd.concat(out) if out else pd.DataFrame({"a": [], "b": [], "like": []})
        return found[found.like > -2].astype({"a": "int64", "b": "int64", "like": "float64"})

    pairs = placed.select(F.col("own").alias("at"), "node", "v").withColumn("own", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(blocks - 1).cast("bigint"))))
    found = asked.groupBy("own", "at").cogroup(pairs.groupBy("own", "at")).applyInPandas(best, "a bigint, b bigint, like double")
    return edges_of(found.groupBy("a").agg(F.max_by("b", F.struct("like", -F.col("b"))).alias("b")), "a", "b")


def path_edges(df: DataFrame, path: str) -> DataFrame:
    """Between neighbours in each array of nodes."""
    steps = df.where(F.size(path) > 1).select(F.explode(F.arrays_zip(F.expr(f"slice({path}, 1, size({path}) - 1)").alias("a"), F.expr(f"slice({path}, 2, size({path}) - 1)").alias("b"))).alias("s"))
    return edges_of(steps, F.col("s.a"), F.col("s.b"))


def url_edges(df: DataFrame, url: str) -> DataFrame:
    """From each address to its folder, and so on up to its host."""
    host = F.regexp_extract(url, r"^[a-z]+://([^/?#]+)", 1)
    path = F.regexp_extract(url, r"^[a-z]+://[^/?#]+([^?#]*)", 1)
    parts = F.filter(F.split(path, "/"), lambda p: p != "")
    rows = df.where(host != "").select(F.concat(F.array(host), parts).alias("p"))
    ups = F.transform(F.sequence(F.size("p"), F.lit(1)), lambda k: F.array_join(F.slice("p", 1, k), "/"))
    return path_edges(rows.where(F.size("p") > 1).select(ups.alias("ups")), "ups")


def encode(e: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Edges over 64-bit ids, and the dictionary (node, id)."""
    nodes = e.select(F.col("x").alias("node")).union(e.select("y")).distinct().withColumn("id", F.monotonically_increasing_id())
    from ..plans.keep import kept

    nodes = kept(nodes)
    a, b = nodes.select(F.col("node").alias("nx"), F.col("id").alias("ix")), nodes.select(F.col("node").alias("ny"), F.col("id").alias("iy"))
    ids = e.join(a, F.col("x") == F.col("nx")).join(b, F.col("y") == F.col("ny")).select(F.col("ix").alias("x"), F.col("iy").alias("y"))
    return ids, nodes
