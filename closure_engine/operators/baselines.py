"""Baselines outside the join loop: a bit matrix on one node, and recursive SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

#: Nodes up to which the bit matrix is built: it is one task's memory, 4 MB at this size.
MATRIX_NODES = 2000


def warshall_closure(e: DataFrame) -> DataFrame:
    """The closure as a direct graph algorithm over a bit matrix, in one task. Relations of more
    than MATRIX_NODES nodes are refused, not cut: this is a baseline for small graphs."""
    rows = e.select("x", "y").where("x is not null and y is not null").distinct()
    nodes = rows.select(F.explode(F.array("x", "y")).alias("v")).distinct().limit(MATRIX_NODES + 1).count()
    if nodes > MATRIX_NODES:
        raise ValueError(f"more than {MATRIX_NODES} nodes")

    def close(part):
        import numpy as np
        import pandas as pd

        names, at = np.unique(np.concatenate([part.x.to_numpy(), part.y.to_numpy()]), return_inverse=True)
        reach = np.zeros((len(names), len(names)), dtype=bool)
        reach[at[: len(part)], at[len(part) :]] = True
        for k in range(len(names)):
            reach[reach[:, k]] |= reach[k]
        a, b = np.nonzero(reach)
        return pd.DataFrame({"x": names[a], "y": names[b]})

    kind = rows.schema["x"].dataType.simpleString()
    return rows.withColumn("whole", F.lit(0)).groupBy("whole").applyInPandas(close, f"x {kind}, y {kind}")


def recursive_sql_closure(e: DataFrame) -> DataFrame:
    """Recursive SQL. Spark's recursion keeps repeats and knows no reached set, so it ends on
    acyclic relations only, derives each path, and stops at the session's limits of levels
    (spark.sql.cteRecursionLevelLimit) and rows (spark.sql.cteRecursionRowLimit) with an error."""
    text = "WITH RECURSIVE c(x, y) AS (SELECT x, y FROM {e} UNION ALL SELECT r.x, c.y FROM {e} r JOIN c ON r.y = c.x) SELECT DISTINCT x, y FROM c"
    return e.sparkSession.sql(text, e=e.select("x", "y").distinct())
