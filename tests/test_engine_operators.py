import random

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from closure_engine import queries as Q
from closure_engine.operators import baselines, closure as C, edges as E, grid
from closure_engine.operators.relational import RELATIONAL, as_of
from closure_engine.operators.weighted import min_cost_closure, witness_closure
from closure_engine.sources import tables

SF = "/root/testdata/sf0.001"
HUB = [(k, 100) for k in range(1, 40)] + [(100, k) for k in range(200, 230)] + [(229, 1), (229, 1)]


def brute(edges):
    out, more = set(edges), True
    while more:
        new = {(a, d) for a, b in edges for c, d in out if b == c} - out
        more, out = bool(new), out | new
    return out


def frame(spark, edges):
    return spark.createDataFrame(list(edges), "x bigint, y bigint")


def pairs(df):
    return sorted((r.x, r.y) for r in df.collect())


def compare(spark, name):
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages conversations".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    df = Q.queries()[name](spark, SF)
    got = con.execute(Q.oracle_sql()[name])
    names = [c[0] for c in got.description]
    assert sorted(names) == sorted(df.columns)
    assert sorted(map(tuple, df.select(*names).collect()), key=repr) == sorted(got.fetchall(), key=repr)


@pytest.mark.parametrize("name", [f"rel_{n}" for n in RELATIONAL] + ["edges_nearest_vec", "edges_page_folders", "windows_sessions", "messages_turn_chain", "min_cost_nation_trade", "witness_nation_trade"])
def test_against_sql(spark, name):
    compare(spark, name)


def test_arrays_in_single_precision(spark, tmp_path):
    rows = [(0, [0.009, 0.019, -0.009]), (1, [0.5, None, 0.25]), (2, []), (3, None), (4, [None, None]), (5, [-0.018, 0.018])]
    spark.createDataFrame(rows, "vec_id bigint, embedding array<float>").write.parquet(str(tmp_path / "embeddings.parquet"))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW embeddings AS SELECT * FROM '{tmp_path}/embeddings.parquet/*.parquet'")
    run, sql = RELATIONAL["arrays"]
    got = run(spark, str(tmp_path)).select("vec_id", "width", "above", "total", "peak").collect()
    assert sorted(map(tuple, got)) == sorted(con.execute(sql).fetchall())
    assert {r.vec_id: r.total for r in got}[0] == 9 + 19 - 9


def test_hubs_are_salted(spark):
    e = frame(spark, HUB)
    assert [r.hub for r in C._hubs(e.distinct(), 4).collect()] == [100]
    assert pairs(C.closure(e, 4, "salted").pairs) == sorted(brute(set(HUB)))


def test_least_costs_and_witnesses(spark):
    rng = random.Random(8)
    edges = [(rng.randrange(12), rng.randrange(12), rng.randrange(0, 9)) for _ in range(30)] + [(None, 1, 2), (1, 2, None)]
    whole = [e for e in edges if None not in e]
    best, more = {}, True
    while more:
        more = False
        for a, b, w in whole:
            for (c, d), v in [((b, b), 0), *best.items()]:
                if c == b and best.get((a, d), 1e9) > w + v:
                    best[a, d], more = w + v, True
    got = min_cost_closure(spark.createDataFrame(edges, "x bigint, y bigint, w bigint"), n=3)
    assert {(r.x, r.y): r.cost for r in got.collect()} == best
    with pytest.raises(ValueError):
        min_cost_closure(spark.createDataFrame([(1, 2, -1)], "x bigint, y bigint, w bigint"))
    flat = {(a, b) for a, b, _ in whole}
    hops = {(r.x, r.y): r.hops for r in C.closure(frame(spark, flat), 3, with_distance=True).pairs.collect()}
    found = witness_closure(frame(spark, flat), 3).collect()
    assert {(r.x, r.y): r.hops for r in found} == hops
    for r in found:
        assert (r.path[0], r.path[-1], len(r.path) - 1) == (r.x, r.y, r.hops) and all(p in flat for p in zip(r.path, r.path[1:]))
    assert min_cost_closure(spark.createDataFrame([], "x bigint, y bigint, w bigint")).isEmpty() and witness_closure(frame(spark, [])).isEmpty()


def test_matrix_and_recursive_sql(spark, monkeypatch):
    rng = random.Random(4)
    edges = {(rng.randrange(20), rng.randrange(20)) for _ in range(30)}
    assert pairs(baselines.warshall_closure(frame(spark, edges))) == sorted(brute(edges))
    assert baselines.warshall_closure(frame(spark, [])).isEmpty()
    down = {(max(a, b), min(a, b)) for a, b in edges if a != b}
    assert pairs(baselines.recursive_sql_closure(frame(spark, down))) == sorted(brute(down))
    monkeypatch.setattr(baselines, "MATRIX_NODES", 5)
    with pytest.raises(ValueError):
        baselines.warshall_closure(frame(spark, edges))


@pytest.mark.parametrize("block", [7, 1000])
def test_nearest(spark, block):
    rng = np.random.default_rng(1)
    vectors = rng.normal(size=(40, 5)).round(2)
    vectors[9] = vectors[3]
    rows = [(k, v.tolist()) for k, v in enumerate(vectors)] + [(50, None), (51, [0.0] * 5), (None, [1.0] * 5)]
    unit = vectors / np.linalg.norm(vectors, axis=1, keepdims=True)
    like = np.round(unit @ unit.T, 9) - 3 * np.eye(40)
    assert pairs(E.nearest(spark.createDataFrame(rows, "n bigint, v array<double>"), "n", "v", block)) == [(k, int(like[k].argmax())) for k in range(40)]


def test_builders_and_plans(spark):
    arrays = spark.createDataFrame([([1, 2, 3],), ([5],), ([],), (None,), ([3, None],)], "p array<bigint>")
    assert pairs(E.path_edges(arrays, "p")) == [(1, 2), (2, 3)]
    urls = spark.createDataFrame([("http://h/a/b?q=1/2",), ("https://h#x/y",), (None,), ("none",)], "u string")
    assert pairs(E.url_edges(urls, "u")) == [("h/a", "h"), ("h/a/b", "h/a")]
    ids, names = E.encode(frame(spark, HUB))
    assert ids.count() == len(HUB) and names.count() == len({n for e in HUB for n in e})
    assert 100 / grid.plan_buckets(100, 30) + 1 + grid.plan_buckets(100, 30) <= 30
    with pytest.raises(ValueError):
        grid.plan_buckets(100, 10)
    left = spark.createDataFrame([("a", 5, 1), ("a", 1, 2), ("b", 9, 3), ("a", 3, 4)], "k string, t bigint, i bigint")
    right = spark.createDataFrame([("a", 1, 10), ("a", 3, 11), ("b", 10, 12)], "k string, t bigint, r bigint")
    assert {r.i: r.r for r in as_of(left, right, "k", "t", "r").collect()} == {1: 11, 2: None, 3: None, 4: 10}


@pytest.mark.parametrize("fmt", ["text", "json", "orc", "csv"])
def test_sources(spark, tmp_path, fmt):
    path = str(tmp_path / fmt)
    e = frame(spark, HUB)
    (e.select(F.concat_ws(" ", "x", "y")) if fmt == "text" else e).write.format(fmt).save(path)
    back = tables.read_edges_csv(spark, path) if fmt == "csv" else tables.read_edges(spark, path, fmt)
    assert pairs(back) == sorted(HUB)
    tables.write_closure(back, path + "-out", 3)
    assert pairs(spark.read.parquet(path + "-out")) == sorted(HUB)


def test_invariants(spark):
    rng = random.Random(6)
    edges = {(rng.randrange(30), rng.randrange(30)) for _ in range(45)}
    e = frame(spark, edges)
    run = C.closure(e, 3)
    c = C.kept(run.pairs)
    assert C.closure_diff(e, c).isEmpty() and C.closure_diff(C.compose(c, e), c).isEmpty() and C.closure_diff(C.closure(c, 2).pairs, c).isEmpty()
    assert sum(r["new_pairs"] for r in run.rounds) == c.count() == len(brute(edges))
    for n in (1, 2, 7):
        assert C.closure_diff(C.closure(e, n, hash_kind="modulo").pairs, c).isEmpty()
    assert C.is_acyclic(c) == all(a != b for a, b in brute(edges))
