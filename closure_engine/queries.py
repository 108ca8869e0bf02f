"""Registered queries of the closure engine, and SQL for the same results."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from .functions import cost
from .operators import closure as C, grid
from .operators.baselines import recursive_sql_closure, warshall_closure
from .operators.components import components
from .operators.edges import copy_stars, encode, reflexive, symmetric
from .operators.relational import RELATIONAL
from .operators.weighted import min_cost_closure, witness_closure
from .plans.keep import kept, work_folder, written
from .sources.tables import load, write_single
from .sources.workloads import SQL, WORKLOADS
from .streaming import windows

#: Workloads on which every mode and baseline has a query.
MODES_ON = ("nation_trade", "turn_chain", "order_chain", "part_follow_49", "part_cylinder")
#: Workloads with a strong group so large that most pairs are a product around it.
CORES_ON = ("part_follow_48", "part_follow_46")
#: Buckets of the modes whose plans and jobs grow with their number; all other queries plan it.
STEPS = {"cyclic": 4, "ascending": 4, "cells": 4}
#: Workloads with text nodes, whose uniformity is measured on the length of the node.
TEXT_NODES = ("containment", "page_folders")


def _closure_sql(e: str, last: str = "SELECT x, y FROM c") -> str:
    return f"WITH RECURSIVE e AS ({e}), c(x, y) AS (SELECT x, y FROM e UNION SELECT e.x, c.y FROM e JOIN c ON e.y = c.x) {last}"


def _hops_sql(e: str, last: str, seed: str = "true") -> str:
    """Shortest hops: the union of (x, y, h) ends since h is bounded by the number of pairs' rounds."""
    return f"WITH RECURSIVE e AS ({e}), c(x, y, h) AS (SELECT x, y, CAST(1 AS BIGINT) FROM e WHERE {seed} UNION SELECT e.x, c.y, h + 1 FROM e JOIN c ON e.y = c.x WHERE h < 40), m AS (SELECT x, y, min(h) AS hops FROM c GROUP BY x, y) {last}"


def _decoded(e):
    """The closure over 64-bit ids, with the nodes put back."""
    ids, names = encode(e)
    c = C.closure(kept(ids)).pairs
    at = lambda p: names.select(F.col("id").alias(f"i{p}"), F.col("node").alias(f"n{p}"))
    return c.join(at("x"), F.col("x") == F.col("ix")).join(at("y"), F.col("y") == F.col("iy")).select(F.col("nx").alias("x"), F.col("ny").alias("y"))


def _costed(e):
    return e.withColumn("w", 1 + F.pmod(F.col("x") + F.col("y"), F.lit(10)))


def _starts(df):
    return df.withColumn("start", F.date_format("start", "yyyy-MM-dd HH:mm"))


def _short(e):
    """So little memory, in pages of 1 KB, that no number of buckets fits and each has to be divided."""
    pages = e.count() * C.PAIR_BYTES // 1024
    return {"memory": 1024 * max(2, int(pages**0.5)), "page": 1024}


def _stored(s, e, n=4, times=0):
    """The run of a closure over a bucketed table of `e`, refined so many times. The table goes again."""
    names = [f"grid_{uuid.uuid4().hex}" for _ in range(times + 1)]
    grid.save_grid(e, names[0], n)
    for a, b in zip(names, names[1:]):
        grid.refine_grid(s, a, b)
    run = C.closure(None, table=names[-1], measured=True)
    for name in names:
        s.sql(f"DROP TABLE {name}")
    return run


def _at_one_site(s, c):
    path = work_folder(s, "site")
    write_single(c, path)
    return s.read.parquet(path)


def queries():
    out = {}

    def add(name, f):
        out[name] = f

    for w, build in WORKLOADS.items():
        add(f"edges_{w}", build)
        add(f"closure_{w}", lambda s, d, b=build, f=C.core_closure if w in CORES_ON else C.closure: f(kept(b(s, d))).pairs)
        add(f"uniformity_{w}", lambda s, d, b=build: grid.uniformity(b(s, d), [2, 8, 16]) if dict(b(s, d).dtypes)["x"] == "bigint" else grid.uniformity(b(s, d).select(F.length("x").cast("bigint").alias("x")), [2, 8, 16]))
    for w in MODES_ON:
        build = WORKLOADS[w]
        for mode in C.MODES[1:]:
            add(f"closure_{w}_{mode}", lambda s, d, b=build, m=mode: C.closure(kept(b(s, d)), STEPS.get(m), mode=m, **(_short(b(s, d)) if m == "subdivided" else {})).pairs)
        add(f"closure_{w}_merge", lambda s, d, b=build: C.merge_closure(kept(b(s, d)), 4))
    for w in ("order_chain", "turn_chain", "part_tree4"):
        build = WORKLOADS[w]
        add(f"distance_{w}", lambda s, d, b=build: C.closure(kept(b(s, d)), with_distance=True).pairs)
        add(f"rounds_{w}", lambda s, d, b=build: C.closure(kept(b(s, d))).rounds_frame())
        add(f"imbalance_{w}", lambda s, d, b=build: (lambda e: grid.imbalance(e, C.closure(e).pairs, 8))(kept(b(s, d))))
        add(f"placement_{w}", lambda s, d, b=build: grid.placement(C.closure(kept(b(s, d))).pairs, 8))
        add(f"derived_{w}", lambda s, d, b=build: (lambda e: grid.derived(e, C.closure(e, with_distance=True).pairs))(kept(b(s, d))))
        add(f"messages_{w}", lambda s, d, b=build: (lambda e: grid.messages(e, C.closure(e, with_distance=True).pairs, 8))(kept(b(s, d))))
        add(f"grid_cells_{w}", lambda s, d, b=build: grid.cells(b(s, d), 8))
        add(f"reach_to_{w}", lambda s, d, b=build: C.reach_to(kept(b(s, d)), [4, 8, 40, 1003, 2004]))
        add(f"reach_from_{w}", lambda s, d, b=build: C.reach_from(kept(b(s, d)), [4, 8, 40, 1003, 2004]))
        add(f"reach_counts_{w}", lambda s, d, b=build: C.reach_counts(C.closure(kept(b(s, d))).pairs))
        add(f"within3_{w}", lambda s, d, b=build: C.closure(kept(b(s, d)), max_depth=3).pairs)
        add(f"duplicates_{w}", lambda s, d, b=build: (lambda e: grid.duplicates(e, C.closure(e, with_distance=True).pairs))(kept(b(s, d))))
        add(f"crossing_{w}", lambda s, d, b=build: (lambda e: grid.crossing(e, C.closure(e, with_distance=True).pairs, 8))(kept(b(s, d))))
        for order in ("cyclic", "ascending"):
            add(f"transfer_load_{w}_{order}", lambda s, d, b=build, o=order: (lambda e: grid.transfer_load(e, C.closure(e, with_distance=True).pairs, 8, o))(kept(b(s, d))))
        add(f"speedup_{w}", lambda s, d, b=build: (lambda e: grid.speedup(e, C.closure(e).pairs, 8))(kept(b(s, d))))
        add(f"bucket_bytes_{w}", lambda s, d, b=build: grid.bucket_bytes(C.closure(kept(b(s, d))).pairs, 8))
        add(f"frontier_peak_{w}", lambda s, d, b=build: (lambda e: grid.frontier_peak(e, C.closure(e, with_distance=True).pairs))(kept(b(s, d))))
        add(f"verdicts_{w}", lambda s, d, b=build: C.bucket_verdicts(C.closure(kept(b(s, d)), with_distance=True).pairs.where("hops = 5"), 8))
    for w in ("order_chain", "nation_trade", "part_cylinder"):
        build = WORKLOADS[w]
        add(f"closure_{w}_stored", lambda s, d, b=build: _stored(s, b(s, d)).pairs)
        add(f"closure_{w}_refined", lambda s, d, b=build: _stored(s, b(s, d), 2, 2).pairs)
        add(f"closure_{w}_at_one_site", lambda s, d, b=build: _at_one_site(s, C.closure(kept(b(s, d))).pairs))
    # exchanges and scans of the stored relation in the plan of each round
    add("reads_order_chain_stored", lambda s, d: _stored(s, WORKLOADS["order_chain"](s, d)).rounds_frame("exchanges", "scans"))
    add("edges_doc_copies_star", lambda s, d: copy_stars(load(s, d, "documents").select("doc_id", "text"), "text", "doc_id"))
    add("cycle_nodes_nation_trade", lambda s, d: C.cycle_nodes(C.closure(kept(WORKLOADS["nation_trade"](s, d))).pairs))
    add("strong_groups_part_follow_49", lambda s, d: C.strong_groups(C.closure(kept(WORKLOADS["part_follow_49"](s, d))).pairs))
    add("components_doc_copies", lambda s, d: components(symmetric(WORKLOADS["doc_copies"](s, d)).toDF("a", "b"), written))
    add("reduce_part_tree4", lambda s, d: (lambda e: C.reduce_edges(e, C.closure(e).pairs))(kept(WORKLOADS["part_tree4"](s, d))))
    add("roots_part_tree4", lambda s, d: C.roots(WORKLOADS["part_tree4"](s, d)))
    add("leaves_part_tree4", lambda s, d: C.leaves(WORKLOADS["part_tree4"](s, d)))
    add("extend_turn_chain", lambda s, d: (lambda e: C.extend_closure(C.closure(kept(e.where("x % 2 = 0"))).pairs, e.where("x % 2 = 1")))(kept(WORKLOADS["turn_chain"](s, d))))
    for w in ("nation_trade", "turn_chain", "part_tree4"):
        build = WORKLOADS[w]
        add(f"min_cost_{w}", lambda s, d, b=build: min_cost_closure(_costed(b(s, d))))
        add(f"witness_{w}", lambda s, d, b=build: witness_closure(b(s, d)).withColumn("path", F.array_join("path", ">")))
    add("closure_containment_salted", lambda s, d: C.closure(kept(WORKLOADS["containment"](s, d)), mode="salted").pairs)
    add("closure_containment_encoded", lambda s, d: _decoded(kept(WORKLOADS["containment"](s, d))))
    add("closure_nation_trade_warshall", lambda s, d: warshall_closure(WORKLOADS["nation_trade"](s, d)))
    add("closure_turn_chain_recursive_sql", lambda s, d: recursive_sql_closure(kept(WORKLOADS["turn_chain"](s, d))))
    add("reflexive_nation_trade", lambda s, d: reflexive(C.closure(kept(WORKLOADS["nation_trade"](s, d))).pairs, load(s, d, "nation").select(F.col("n_nationkey").cast("bigint"))))
    add("diff_part_follow_49", lambda s, d: (lambda e: C.closure_diff(C.closure(e).pairs, e))(kept(WORKLOADS["part_follow_49"](s, d))))
    add("windows_tumbling", lambda s, d: _starts(windows.tumbling(load(s, d, "events"), "ts", "1 hour", "event_type")))
    add("windows_sliding", lambda s, d: _starts(windows.sliding(load(s, d, "events"), "ts", "2 hours", "1 hour")))
    add("windows_sessions", lambda s, d: windows.sessions(load(s, d, "events"), "ts", "6 hours", "user_id").select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "user_id", "n"))
    for name, (run, _) in RELATIONAL.items():
        add(f"rel_{name}", run)
    add("cost_depth", lambda s, d: cost.sweep(s, [1, 10, 100, 1000, 10000]).select("p", "d", "grid"))
    add("cost_nodes", lambda s, d: cost.sweep(s, [100]))
    add("cost_bucket", lambda s, d: cost.bucket_transfers(s, [1, 100, 10000]))
    add("contention_sweep", lambda s, d: cost.contention_sweep(s, list(range(2, 17))))
    add("memory_conditions", lambda s, d: cost.memory(s, [100, 10_000, 1_000_000], [10, 100, 2000, 200_000], [4, 64, 1000], [1.0, 1.5], [4, 64]))
    for order in ("cyclic", "ascending"):
        add(f"transfers_{order}", lambda s, d, o=order: cost.transfers(s, 8, o))
        add(f"contention_{order}", lambda s, d, o=order: cost.contention(cost.transfers(s, 8, o)))
    return out


def oracle_sql():
    out = {}
    for w, e in SQL.items():
        out[f"edges_{w}"] = e
        out[f"closure_{w}"] = _closure_sql(e)
        of = "length(x)" if w in TEXT_NODES else "x"
        out[f"uniformity_{w}"] = f"WITH e AS ({e}), b AS (SELECT n, {of} % n AS b, count(*) AS c FROM e, (VALUES (CAST(2 AS BIGINT)), (8), (16)) t(n) GROUP BY n, b) SELECT n, max(c) * n / sum(c) AS f_ratio FROM b GROUP BY n"
    for w in MODES_ON:
        for mode in (*C.MODES[1:], "merge"):
            out[f"closure_{w}_{mode}"] = _closure_sql(SQL[w])
    for w in ("order_chain", "turn_chain", "part_tree4"):
        e = SQL[w]
        out[f"distance_{w}"] = _hops_sql(e, "SELECT x, y, hops FROM m")
        out[f"rounds_{w}"] = _hops_sql(e, "SELECT hops AS round, count(*) AS new_pairs FROM m GROUP BY hops")
        out[f"within3_{w}"] = _hops_sql(e, "SELECT x, y FROM m WHERE hops <= 3")
        out[f"imbalance_{w}"] = _closure_sql(e, "SELECT c.x % 8 AS bucket, CAST(sum(k) AS BIGINT) AS products FROM c JOIN (SELECT y AS t, count(*) AS k FROM e GROUP BY y) ON c.x = t GROUP BY c.x % 8")
        out[f"derived_{w}"] = _hops_sql(e, "SELECT hops AS round, count(*) AS products FROM m JOIN e ON e.y = m.x GROUP BY hops")
        out[f"messages_{w}"] = _hops_sql(e, "SELECT hops AS round, e.y % 8 AS src, e.x % 8 AS dst, count(*) AS tuples FROM m JOIN e ON e.y = m.x GROUP BY 1, 2, 3")
        out[f"placement_{w}"] = _closure_sql(e, "SELECT x % 8 AS bucket, count(*) AS pairs FROM c GROUP BY x % 8")
        out[f"grid_cells_{w}"] = f"WITH e AS ({e}) SELECT CAST(x % 8 AS INTEGER) AS bx, CAST(y % 8 AS INTEGER) AS \"by\", count(*) AS cnt FROM e GROUP BY 1, 2"
        out[f"reach_to_{w}"] = _closure_sql(e, "SELECT x, y FROM c WHERE y IN (4, 8, 40, 1003, 2004)")
        out[f"reach_from_{w}"] = _closure_sql(e, "SELECT x, y FROM c WHERE x IN (4, 8, 40, 1003, 2004)")
        out[f"reach_counts_{w}"] = _closure_sql(e, "SELECT x, count(*) AS reached FROM c GROUP BY x")
        made = "p AS (SELECT hops AS round, e.y % 8 AS src, e.x % 8 AS dst, count(*) AS tuples FROM m JOIN e ON e.y = m.x GROUP BY 1, 2, 3)"
        out[f"duplicates_{w}"] = _hops_sql(e, "SELECT a.round, products, coalesce(k, 0) AS new_pairs, CASE WHEN k > 0 THEN round(products / k, 6) END AS ratio FROM (SELECT hops AS round, count(*) AS products FROM m JOIN e ON e.y = m.x GROUP BY hops) a LEFT JOIN (SELECT hops - 1 AS round, count(*) AS k FROM m GROUP BY hops) b ON a.round = b.round")
        out[f"crossing_{w}"] = _hops_sql(e, f", {made} SELECT round, CAST(sum(tuples) AS BIGINT) AS tuples, CAST(sum(CASE WHEN src <> dst THEN tuples ELSE 0 END) AS BIGINT) AS crossing, count(*) FILTER (src <> dst) AS messages FROM p GROUP BY round").replace(" , p AS", ", p AS")
        for order, step in (("cyclic", "(dst - src + 8) % 8"), ("ascending", "dst")):
            out[f"transfer_load_{w}_{order}"] = _hops_sql(e, f", {made} SELECT round, step, count(*) AS receivers, max(s) AS senders, max(t) AS tuples FROM (SELECT round, {step} AS step, dst, count(*) AS s, CAST(sum(tuples) AS BIGINT) AS t FROM p GROUP BY 1, 2, 3) GROUP BY round, step").replace(" , p AS", ", p AS")
        busy = "SELECT c.x % 8 AS b, sum(k) AS k FROM c JOIN (SELECT y AS t, count(*) AS k FROM e GROUP BY y) ON c.x = t GROUP BY c.x % 8"
        out[f"speedup_{w}"] = _closure_sql(e, f"SELECT CAST(8 AS BIGINT) AS n, CAST(sum(k) AS BIGINT) AS products, CAST(max(k) AS BIGINT) AS busiest, round(sum(k) / max(k), 6) AS speedup FROM ({busy})")
        out[f"bucket_bytes_{w}"] = _closure_sql(e, "SELECT x % 8 AS bucket, 16 * count(*) AS bytes FROM c GROUP BY x % 8")
        out[f"frontier_peak_{w}"] = _hops_sql(e, "SELECT edges, rounds, peak, round(peak / edges, 6) AS ratio FROM (SELECT count(*) AS edges FROM e), (SELECT count(*) AS rounds, max(k) AS peak FROM (SELECT count(*) AS k FROM m GROUP BY hops))")
        out[f"verdicts_{w}"] = _hops_sql(e, "SELECT bucket, coalesce(k, 0) AS new_pairs, k IS NULL AS quiet FROM range(8) t(bucket) LEFT JOIN (SELECT x % 8 AS b, count(*) AS k FROM m WHERE hops = 5 GROUP BY x % 8) ON bucket = b")
    for w in ("order_chain", "nation_trade", "part_cylinder"):
        for how in ("stored", "refined", "at_one_site"):
            out[f"closure_{w}_{how}"] = _closure_sql(SQL[w])
    out["reads_order_chain_stored"] = _hops_sql(SQL["order_chain"], "SELECT hops AS round, count(*) AS new_pairs, CAST(1 AS BIGINT) AS exchanges, CAST(1 AS BIGINT) AS scans FROM m GROUP BY hops")
    out["edges_doc_copies_star"] = "WITH s AS (SELECT doc_id, m FROM (SELECT doc_id, min(doc_id) OVER (PARTITION BY text) AS m FROM documents WHERE text IS NOT NULL) WHERE doc_id <> m) SELECT doc_id AS x, m AS y FROM s UNION SELECT m, doc_id FROM s"
    out["cycle_nodes_nation_trade"] = _closure_sql(SQL["nation_trade"], "SELECT x AS node FROM c WHERE x = y")
    out["strong_groups_part_follow_49"] = _closure_sql(SQL["part_follow_49"], "SELECT a.x AS node, min(a.y) AS root FROM c a JOIN c b ON a.x = b.y AND a.y = b.x GROUP BY a.x")
    out["components_doc_copies"] = "SELECT doc_id AS node, m AS root FROM (SELECT doc_id, min(doc_id) OVER (PARTITION BY text) AS m, count(*) OVER (PARTITION BY text) AS n FROM documents) WHERE n > 1"
    out["reduce_part_tree4"] = SQL["part_tree4"]
    out["roots_part_tree4"] = f"WITH e AS ({SQL['part_tree4']}) SELECT x AS node FROM e EXCEPT SELECT y FROM e"
    out["leaves_part_tree4"] = f"WITH e AS ({SQL['part_tree4']}) SELECT y AS node FROM e EXCEPT SELECT x FROM e"
    out["extend_turn_chain"] = _closure_sql(SQL["turn_chain"])
    for w in ("nation_trade", "turn_chain", "part_tree4"):
        e = SQL[w]
        out[f"min_cost_{w}"] = f"WITH RECURSIVE e AS (SELECT x, y, 1 + (x + y) % 10 AS w FROM ({e})), c(x, y, w) AS (SELECT x, y, w FROM e UNION SELECT e.x, c.y, e.w + c.w FROM e JOIN c ON e.y = c.x WHERE e.w + c.w <= 250) SELECT x, y, min(w) AS cost FROM c GROUP BY x, y"
        out[f"witness_{w}"] = _hops_sql(e, "SELECT x, y, CAST(len(p) - 1 AS BIGINT) AS hops, array_to_string(p, '>') AS path FROM (SELECT x, y, min(p) AS p FROM w GROUP BY x, y)").replace(", m AS (", ", m AS MATERIALIZED (").replace(" SELECT x, y, CAST(len", ", w(x, y, p) AS (SELECT x, y, [x, y] FROM e UNION SELECT e.x, w.y, list_prepend(e.x, w.p) FROM e JOIN w ON e.y = w.x JOIN m ON m.x = e.x AND m.y = w.y AND m.hops = len(w.p)) SELECT x, y, CAST(len")
    out["closure_containment_salted"] = out["closure_containment_encoded"] = _closure_sql(SQL["containment"])
    out["closure_nation_trade_warshall"], out["closure_turn_chain_recursive_sql"] = _closure_sql(SQL["nation_trade"]), _closure_sql(SQL["turn_chain"])
    out["reflexive_nation_trade"] = _closure_sql(SQL["nation_trade"], "SELECT x, y FROM c UNION SELECT n_nationkey, n_nationkey FROM nation")
    out["diff_part_follow_49"] = _closure_sql(SQL["part_follow_49"], "SELECT x, y FROM c EXCEPT SELECT x, y FROM e")
    out["windows_tumbling"] = "SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2"
    out["windows_sliding"] = "SELECT strftime(date_trunc('hour', ts) - to_hours(k), '%Y-%m-%d %H:%M') AS start, count(*) AS n FROM events, range(2) t(k) GROUP BY 1"
    out["windows_sessions"] = """SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, user_id, count(*) AS n FROM (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s
 FROM (SELECT *, CASE WHEN ts <= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s"""
    for name, (_, text) in RELATIONAL.items():
        out[f"rel_{name}"] = text
    model = """WITH q AS (SELECT 1000000.0::DOUBLE AS r, 2000000.0::DOUBLE AS m, 0.001::DOUBLE AS msg, 0.000005::DOUBLE AS trf, 0.0002::DOUBLE AS t),
 g AS (SELECT CAST(pow(2, i) AS BIGINT) AS p, CAST(i AS DOUBLE) AS l, CAST(d AS BIGINT) AS d FROM range(11) s(i), (VALUES {depths}) v(d))"""
    grid_ = "m * trf / p + p * d * msg + m * t / p"
    out["cost_depth"] = model.format(depths="(1), (10), (100), (1000), (10000)") + f" SELECT p, d, round({grid_}, 6) AS grid FROM g, q"
    made = "floor(m / (l + 1))"
    merged = f"l * (r / p * trf + msg) + {made} * (p - 1) / p * (trf + t)"
    out["cost_nodes"] = model.format(depths="(100)") + f" SELECT p, d, round({grid_}, 6) AS grid, round({grid_} + (p - 1) * (m / p * trf + msg), 6) AS delivered, round((p - 1) * (r / p * trf + msg) + m * t, 6) AS central, round({merged}, 6) AS merged, round({merged} + {made} * t, 6) AS merged_whole FROM g, q"
    out["cost_bucket"] = model.format(depths="(1), (100), (10000)") + " SELECT p, d, round(m / (d * p * p), 6) AS tuples, round(m / (d * p * p) * trf + msg, 9) AS seconds, p - 1 AS messages_round, p * (p - 1) * d AS messages FROM g, q"
    out["contention_sweep"] = "SELECT CAST(p AS BIGINT) AS p, o AS order_, CASE WHEN o = 'cyclic' THEN CAST(1 AS BIGINT) ELSE CAST(p AS BIGINT) END AS senders FROM range(2, 17) t(p), (VALUES ('cyclic'), ('ascending')) v(o)"
    out["memory_conditions"] = """SELECT pages, mem, n, f, p, f * pages / n + 1 + n AS need, mem >= sqrt(pages) AS cond_round, mem >= (f / n + 1) * pages + 1 AS cond_whole,
 p * mem >= p * sqrt(pages) AS cond_cluster, (mem - 1) * (mem - 1) >= 4 * f * pages AS feasible, round(sqrt(f * pages), 6) AS best_n
 FROM (VALUES (CAST(100 AS BIGINT)), (10000), (1000000)) a(pages), (VALUES (CAST(10 AS BIGINT)), (100), (2000), (200000)) b(mem), (VALUES (CAST(4 AS BIGINT)), (64), (1000)) c(n), (VALUES (CAST(1.0 AS DOUBLE)), (1.5)) d(f), (VALUES (CAST(4 AS BIGINT)), (64)) g(p)"""
    for order, to in (("cyclic", "(b.i + a.i) % 8"), ("ascending", "a.i")):
        own = f"SELECT a.i AS step, b.i AS sender, {to} AS receiver FROM range(8) a(i), range(8) b(i)"
        out[f"transfers_{order}"] = own
        out[f"contention_{order}"] = f"SELECT step, max(c) AS senders FROM (SELECT step, receiver, count(*) AS c FROM ({own}) GROUP BY step, receiver) GROUP BY step"
    return out
