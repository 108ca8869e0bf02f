"""Windows over event time, for batches and streams alike, and edges that a stateful stream emits.

With `late`, rows later than that behind the newest one are dropped by a watermark (streams only).
Rows with a null time belong to no window.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F


def _marked(df: DataFrame, ts: str, late: str | None) -> DataFrame:
    return df.withWatermark(ts, late) if late else df


def tumbling(df: DataFrame, ts: str, size: str, *keys: str, late: str | None = None) -> DataFrame:
    return _marked(df, ts, late).groupBy(F.window(ts, size).alias("w"), *keys).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), *keys, "n")


def sliding(df: DataFrame, ts: str, size: str, step: str, *keys: str, late: str | None = None) -> DataFrame:
    return _marked(df, ts, late).groupBy(F.window(ts, size, step).alias("w"), *keys).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), *keys, "n")


def sessions(df: DataFrame, ts: str, gap: str, *keys: str, late: str | None = None) -> DataFrame:
    return _marked(df, ts, late).groupBy(F.session_window(ts, gap).alias("w"), *keys).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), *keys, "n")


def first_seen(df: DataFrame, ts: str, key: str, late: str) -> DataFrame:
    """One row of each key within the watermark's reach."""
    return df.withWatermark(ts, late).dropDuplicatesWithinWatermark([key])


def enriched(stream: DataFrame, table: DataFrame, key: str, how: str = "left") -> DataFrame:
    """Rows of a stream with the columns of a table that does not change, met by `key`."""
    return stream.join(table, key, how)


def met_within(a: DataFrame, b: DataFrame, key: str, ts: str, within: str, late: str) -> DataFrame:
    """Pairs of rows of two streams with one key, the second no earlier than the first and no more
    than `within` later. `b` has its columns named `b_<name>` in the result. State is kept only as
    long as the watermarks allow a partner."""
    right = b.select([F.col(c).alias(f"b_{c}") for c in b.columns]).withWatermark(f"b_{ts}", late)
    near = F.expr(f"{key} = b_{key} AND b_{ts} >= {ts} AND b_{ts} <= {ts} + INTERVAL {within}")
    return a.withWatermark(ts, late).join(right, near)


def next_edges_stream(df: DataFrame, key: str, ts: str, node: str, gap_seconds: float, late: str) -> DataFrame:
    """Edges from each row of a key to its next one within the gap, as rows arrive. State is the last
    row of each key, and leaves once the watermark is a gap beyond it. Rows that arrive out of order
    across batches after a later one of their key was used are ignored."""

    def step(k, parts, state):
        import pandas as pd

        last = state.get if state.exists else None
        if state.hasTimedOut:
            state.remove()
            yield pd.DataFrame({"x": [], "y": []}).astype("int64")
            return
        rows = pd.concat(list(parts)).sort_values(["t", "v"])
        out = []
        for t, v in zip(rows.t.astype("datetime64[us]").astype("int64"), rows.v):
            if last is None or (t, v) > last:
                if last is not None and t - last[0] <= gap_seconds * 1e6:
                    out.append((last[1], v))
                last = (int(t), int(v))
        state.update(last)
        state.setTimeoutTimestamp(max(last[0] // 1000 + int(gap_seconds * 1000), state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(out, columns=["x", "y"]).astype("int64")

    rows = df.select(F.col(key).alias("k"), F.col(ts).alias("t"), F.col(node).cast("bigint").alias("v")).where("k is not null and t is not null and v is not null").withWatermark("t", late)
    return rows.groupBy("k").applyInPandasWithState(step, "x bigint, y bigint", "t bigint, v bigint", "append", "EventTimeTimeout")
