import random

import pytest
from pyspark.sql import functions as F

from closure_engine.functions import cost
from closure_engine.operators import closure as C, edges as E, grid
from closure_engine.operators.components import components
from closure_engine.plans import keep
from closure_engine.plans.keep import written

HAND = [(0, 1), (1, 2), (2, 3), (3, 1), (3, 4), (5, 6), (6, 4), (7, 7)]


def brute(edges):
    out, more = set(edges), True
    while more:
        new = {(a, d) for a, b in edges for c, d in out if b == c} - out
        more, out = bool(new), out | new
    return out


def frame(spark, edges, kind="bigint"):
    return spark.createDataFrame(list(edges), f"x {kind}, y {kind}")


def pairs(df):
    return sorted((r.x, r.y) for r in df.collect())


def test_hand_example(spark):
    run = C.closure(frame(spark, HAND), 2, hash_kind="modulo")
    assert pairs(run.pairs) == sorted(brute(HAND)) and len(brute(HAND)) == 20
    assert [r["new_pairs"] for r in run.rounds] == [8, 6, 5, 1]


@pytest.mark.parametrize("mode", C.MODES)
def test_modes_agree(spark, mode):
    rng = random.Random(5)
    edges = {(rng.randrange(-9, 9), rng.randrange(-9, 9)) for _ in range(25)}
    assert pairs(C.closure(frame(spark, edges), 3, mode).pairs) == sorted(brute(edges))


def test_core_closure(spark):
    rng = random.Random(12)
    dense = {(rng.randrange(40), rng.randrange(40)) for _ in range(70)} | {(100 + rng.randrange(40), 100 + rng.randrange(40)) for _ in range(70)}
    edges = dense | {(k, k + 1) for k in range(200, 206)} | {(300, 300), (301, 302)}  # a group without a cycle, small ones
    run = C.core_closure(frame(spark, edges), 4, block=3)
    want = sorted(brute(edges))
    assert pairs(run.pairs) == want
    names = frame(spark, [(f"n{x}", f"n{y}") for x, y in edges], "string")
    assert pairs(C.core_closure(names, 4, 1).pairs) == sorted((f"n{x}", f"n{y}") for x, y in want)
    assert pairs(C.core_closure(frame(spark, HAND * 2)).pairs) == sorted(brute(HAND))  # too small for a core


def test_pairs_of_a_core_are_no_frontier(spark):
    ring = [(k, (k + 1) % 20) for k in range(20)]
    run = C.core_closure(frame(spark, ring), 4)
    assert run.pairs.count() == 400 and sum(r["new_pairs"] for r in run.rounds) <= 2 * C.TRIES * 20


def test_dense_workloads_have_cores(spark, monkeypatch):
    from closure_engine import queries

    made = []
    monkeypatch.setattr(C, "core_closure", lambda e, f=C.core_closure: made.append(f(e, 16)) or made[-1])
    assert queries.CORES_ON == ("part_follow_48", "part_follow_46")
    got = queries.queries()["closure_part_follow_48"](spark, "/root/testdata/sf0.001")
    want = C.closure(C.kept(queries.queries()["edges_part_follow_48"](spark, "/root/testdata/sf0.001"))).pairs
    assert pairs(got) == pairs(want)
    assert sum(r["new_pairs"] for r in made[0].rounds) < got.count() / 2


def test_central_walks_in_one_task(spark, monkeypatch):
    edges = [(str(x), str(y)) for x, y in HAND + [(k, k + 1) for k in range(20, 28)]]
    kind = "string"
    writes = []
    monkeypatch.setattr(C, "kept", lambda df, f=C.kept: writes.append(1) or f(df))
    run = C.closure(frame(spark, edges, kind), mode="central", with_distance=True)
    assert len(writes) <= 2  # no frontier is written, of 8
    want = C.closure(frame(spark, edges, kind), 3, with_distance=True)
    rows = lambda r: sorted(map(tuple, r.pairs.collect()))
    counts = lambda r: [(q["round"], q["new_pairs"]) for q in r.rounds]
    assert rows(run) == rows(want) and counts(run) == counts(want)
    assert rows(C.closure(frame(spark, edges, kind), mode="central", max_depth=3, with_distance=True)) == [r for r in rows(want) if r[2] <= 3]
    monkeypatch.setattr(C, "SITE_EDGES", 0)  # what one task does not hold goes through the loop
    assert rows(C.closure(frame(spark, edges, kind), mode="central", with_distance=True)) == rows(want)


def test_naive_writes_once_a_round(spark, monkeypatch):
    edges = HAND + [(k, k + 1) for k in range(20, 26)]
    writes = []
    monkeypatch.setattr(C, "kept", lambda df, f=C.kept: writes.append(1) or f(df))
    run = C.closure(frame(spark, edges), 3, "naive", with_distance=True)
    assert len(writes) == len(run.rounds) + 2  # the relation, the edges as pairs, and each round's pairs
    want = C.closure(frame(spark, edges), 3, with_distance=True)
    assert sorted(map(tuple, run.pairs.collect())) == sorted(map(tuple, want.pairs.collect()))
    assert [r["new_pairs"] for r in run.rounds] == [r["new_pairs"] for r in want.rounds]


def test_rehash_moves_frontiers_only(spark):
    edges = HAND + [(k, k + 1) for k in range(20, 31)]
    run = C.closure(frame(spark, edges), 3, "rehash", measured=True)
    assert pairs(run.pairs) == sorted(brute(edges))
    # by tail for the join and by both columns for the repeats, also once frontiers were put together
    assert len(run.rounds) > C.COMPACT + 1 and {r["exchanges"] for r in run.rounds} == {2}


def test_merge_agrees(spark):
    assert pairs(C.merge_closure(frame(spark, HAND), 4)) == sorted(brute(HAND))


@pytest.mark.parametrize("edges", [[], [(1, 1)], [(1, 2), (2, 1)], [(1, 2), (1, 2)], [(0, k) for k in range(1, 60)]])
def test_small_graphs(spark, edges):
    assert pairs(C.closure(frame(spark, edges), 4).pairs) == sorted(brute(edges))


def test_nulls_strings_and_types(spark):
    e = E.edges_of(spark.createDataFrame([("a", "b"), ("b", "c"), (None, "a"), ("c", None)], "s string, t string"), "s", "t")
    assert pairs(C.closure(e, 3).pairs) == [("a", "b"), ("a", "c"), ("b", "c")]
    with pytest.raises(TypeError):
        E.edges_of(spark.createDataFrame([(1.0, 2.0)], "s double, t double"), "s", "t")


def test_one_exchange_a_round(spark):
    e = C.kept(frame(spark, HAND))
    with C.loop_settings(spark):
        r = C.kept(e.select(F.col("x").alias("rx"), F.col("y").alias("ry")).repartition(4, "ry"))
        d = C.kept(e.select(F.col("x").alias("dx"), F.col("y").alias("dy")).repartition(4, "dx"))
        seen = d.select(F.col("dx").alias("cx"), F.col("dy").alias("cy"))
        z = C._products(r, d, "parallel", True).repartition(4, "zx").distinct()
        z = z.join(seen, (F.col("zx") == F.col("cx")) & (F.col("zy") == F.col("cy")), "left_anti")
        plan = z._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange ") == 1


def test_stored_grid(spark):
    rng = random.Random(9)
    edges = [(rng.randrange(40), rng.randrange(40)) for _ in range(50)]
    grid.save_grid(frame(spark, edges + edges[:5]), "grid_test", 3)
    try:
        run = C.closure(None, table="grid_test", measured=True)
        assert pairs(run.pairs) == sorted(brute(edges)) and run.buckets == 3
        # one exchange a round, that of the products, and one read of the stored relation
        assert {(r["exchanges"], r["scans"]) for r in run.rounds} == {(1, 1)}
        assert grid.refine_grid(spark, "grid_test", "grid_test_2") == grid.buckets(spark, "grid_test_2") == 6
        assert pairs(C.closure(None, table="grid_test_2").pairs) == sorted(brute(edges))
        with pytest.raises(ValueError):
            spark.range(3).write.mode("overwrite").saveAsTable("grid_test_3")
            grid.buckets(spark, "grid_test_3")
    finally:
        for name in ("grid_test", "grid_test_2", "grid_test_3"):
            spark.sql(f"DROP TABLE IF EXISTS {name}")


def test_refinement_exchanges_nothing(spark):
    grid.save_grid(frame(spark, HAND), "grid_plan", 2)
    try:
        with keep.setting(spark, "spark.sql.sources.bucketing.autoBucketedScan.enabled", "false"):
            plan = spark.table("grid_plan").select("x", "y")._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan and "Bucketed: true" in plan
    finally:
        spark.sql("DROP TABLE grid_plan")


def test_quiet_buckets_are_not_read(spark, tmp_path):
    edges = [(8 * k, 8 * k + 8) for k in range(6)] + [(1, 9), (2, 3)]  # after a round only bucket 0 goes on
    run = C.closure(frame(spark, edges), 8, "cells", hash_kind="modulo")
    assert pairs(run.pairs) == sorted(brute(edges))
    assert [r["live_buckets"] for r in run.rounds] == [3, 1, 1, 1, 1, 1]
    grid.write_grid(frame(spark, HAND), str(tmp_path / "g"), 2)
    assert sorted((r.x, r.y) for r in grid.read_grid(spark, str(tmp_path / "g"), [1], 0).collect()) == [(0, 1), (2, 3)]
    verdicts = C.bucket_verdicts(frame(spark, [(0, 1), (2, 5), (3, 5)]), 4).collect()
    assert sorted((r.bucket, r.new_pairs, r.quiet) for r in verdicts) == [(0, 1, False), (1, 0, True), (2, 1, False), (3, 1, False)]


def test_buckets_are_planned(spark, monkeypatch):
    assert C.planned_buckets(100, 1 << 30, 8) == (1, 1) and C.planned_buckets(10**6, 1 << 30, 8)[0] == 8
    n, k = C.planned_buckets(10**9, 1 << 27, 8)  # 64 GB of pairs, 128 MB a task: no n fits at once
    assert k > 1 and 10**9 * C.PAIR_BYTES / (n * k) <= 1 << 27
    monkeypatch.setattr(C, "FULL", 10)
    before = spark.conf.get("spark.sql.shuffle.partitions")
    chain = [(i, i + 1) for i in range(40)]
    run = C.closure(frame(spark, chain))
    assert run.buckets == int(before) and pairs(run.pairs) == sorted(brute(chain))


def test_transfer_orders(spark):
    e = C.kept(frame(spark, HAND))
    c = C.kept(C.closure(e, 2, with_distance=True).pairs)
    total = {r["round"]: r.products for r in grid.derived(e, c).collect()}
    for order in ("cyclic", "ascending"):
        rows = grid.transfer_load(e, c, 4, order).collect()
        assert all(r.senders == 1 for r in rows) if order == "cyclic" else all(r.receivers == 1 for r in rows)
        assert all(r.tuples * r.receivers <= total[r["round"]] for r in rows if order == "ascending")


def test_selections_and_extension(spark):
    e, all_ = frame(spark, HAND), brute(HAND)
    assert pairs(C.reach_to(e, [4])) == sorted(p for p in all_ if p[1] == 4)
    assert pairs(C.reach_from(e, [0])) == sorted(p for p in all_ if p[0] == 0)
    assert C.is_reachable(e, 0, 4) and not C.is_reachable(e, 4, 0)
    c = C.closure(frame(spark, HAND[:4]), 2).pairs
    assert pairs(C.extend_closure(c, frame(spark, HAND[4:]))) == sorted(all_)
    assert sorted(r.node for r in C.cycle_nodes(C.closure(e, 2).pairs).collect()) == [1, 2, 3, 7]


@pytest.mark.parametrize("hub", [500, 2])
def test_components(spark, hub, monkeypatch):
    from closure_engine.operators import components as module

    monkeypatch.setattr(module, "HUB", hub)
    rng = random.Random(2)
    edges = [(rng.randrange(200), rng.randrange(200)) for _ in range(120)] + [(None, 1), (5, 5)] + [(150, 300 + k) for k in range(30)]
    got = {r.node: r.root for r in components(spark.createDataFrame(edges, "a bigint, b bigint"), written).collect()}
    root = {n: n for e in edges if None not in e and e[0] != e[1] for n in e}
    for _ in range(200):
        for a, b in edges:
            if a in root and b in root:
                root[a] = root[b] = min(root[a], root[b])
    assert got == root


def test_grid_and_models(spark):
    e = frame(spark, HAND)
    assert {(r.bx, r.by): r.cnt for r in grid.cells(e, 2).collect()} == {(0, 0): 1, (0, 1): 2, (1, 0): 3, (1, 1): 2}
    at = {r.p: r for r in cost.sweep(spark, [100]).collect()}
    assert round(at[4].grid, 2) == 102.90 and round(at[64].grid, 2) == 12.81 and round(at[8].central, 2) == 404.38
    assert round(at[16].merged, 2) == 78.13 and round(at[16].merged_whole, 2) == 158.13 and round(at[4].delivered, 2) == 110.40
    assert cost.feasible_buckets(100, 10) is None
    lo, hi, best = cost.feasible_buckets(100, 30)
    assert all(100 / n + 1 + n <= 30 for n in range(int(lo) + 1, int(hi) + 1)) and best == 10
    assert {r.senders for r in cost.contention(cost.transfers(spark, 5)).collect()} == {1}
    assert {r.senders for r in cost.contention(cost.transfers(spark, 5, "ascending")).collect()} == {5}


def test_stream(spark, tmp_path):
    from closure_engine.streaming.incremental import current, maintain, stream_edges

    for k in range(0, 8, 4):
        frame(spark, HAND[k : k + 4]).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    q = maintain(stream_edges(spark, str(tmp_path / "in")), str(tmp_path / "out"), str(tmp_path / "ck")).trigger(availableNow=True).start()
    q.awaitTermination()
    out = str(tmp_path / "out")
    assert pairs(current(spark, out)) == sorted(brute(HAND))
    assert pairs(current(spark, out, 1)) == sorted(brute(HAND[:4]))
    with pytest.raises(FileNotFoundError):
        current(spark, out, 9)


def test_entry_names():
    import __spark_entry__ as m

    assert set(m.oracle_sql()) <= set(m.queries())


def test_more_stream_operators(spark, tmp_path):
    from closure_engine.streaming import windows

    rows = [(k % 3, f"2024-01-01 0{k // 2}:{30 * (k % 2):02d}:00", k) for k in range(12)] + [(None, "2024-01-01 00:00:00", 99), (1, None, 98)]
    t = spark.createDataFrame(rows, "k bigint, ts string, v bigint").withColumn("ts", F.to_timestamp("ts"))
    assert sorted(r.n for r in windows.tumbling(t, "ts", "2 hours").collect()) == [4, 4, 5]
    assert sum(r.n for r in windows.sliding(t, "ts", "2 hours", "1 hour").collect()) == 26
    assert len(windows.sessions(t.where("k is not null"), "ts", "1 hour", "k").collect()) == 12
    for part in (t.where("v < 6"), t.where("v >= 6")):
        part.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(t.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    q = windows.next_edges_stream(stream, "k", "ts", "v", 2 * 3600, "1 day").writeStream.format("memory").queryName("following").outputMode("append").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert pairs(spark.table("following")) == [(k, k + 3) for k in range(9)]


def test_stream_joins_and_output_modes(spark, tmp_path):
    from closure_engine.streaming import windows

    rows = [(k % 3, f"2024-01-01 0{k // 2}:{30 * (k % 2):02d}:00", k) for k in range(12)]
    t = spark.createDataFrame(rows, "k bigint, ts string, v bigint").withColumn("ts", F.to_timestamp("ts"))
    for part in (t.where("v < 6"), t.where("v >= 6")):
        part.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    read = lambda: spark.readStream.schema(t.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))

    def run(df, name, mode):
        df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start().awaitTermination()
        return [tuple(r) for r in spark.table(name).collect()]

    named = spark.createDataFrame([(0, "none"), (1, "one")], "k bigint, name string")
    assert sorted(run(windows.enriched(read(), named, "k").select("v", "name"), "enriched", "append"), key=str) == sorted(((k, ["none", "one", None][k % 3]) for k in range(12)), key=str)
    pairs_ = run(windows.met_within(read().where("k = 0"), read().where("k = 0"), "k", "ts", "2 HOURS", "1 day").select("v", "b_v"), "met", "append")
    assert sorted(pairs_) == [(a, b) for a in range(0, 12, 3) for b in range(a, 12, 3) if b - a <= 4]
    counts = read().groupBy("k").count()
    assert sorted(run(counts, "whole", "complete")) == [(0, 4), (1, 4), (2, 4)]
    changes = run(counts, "changes", "update")
    assert set(changes) >= {(0, 4), (1, 4), (2, 4)}
