"""Transitive closure by a semi-naive join loop over a relation that is hashed on both columns.

The stored relation R lies hashed on its head, the frontier and the reached pairs on their tail.
A round joins R's head with the frontier's tail where both already are, keeps R's tail and the
frontier's head, and moves the products once, by their tail. That one exchange serves the
removal of repeats, the test against what is reached, and the next round's join. Frames of
different roles have different column names, since equal names cost a second exchange.

R is a DataFrame, or a stored grid (see `grid`): a bucketed table is read once a round, as it lies,
without an exchange; the folders of cells are read bucket by bucket, and those of quiet buckets
not at all. The modes `cyclic` and `ascending` stage the products where they were derived and
then transfer them in as many steps as there are buckets, each a job of its own. In a cyclic step
every receiver has one sender, in an ascending step one receiver has all senders.

Known pairs leave the frontier, so a bucket that is once empty stays empty, and the loop ends
after as many rounds as the longest shortest path has edges. Nulls are dropped by `edges_of`.
Empty relations have an empty closure. The number of buckets is given, or planned from the
relation's size and the memory of a task.

Where a strong group carries most pairs, `core_closure` finds what reaches a node of it and what
that node reaches. All pairs of the two are in the closure, so they need no loop: only what avoids
the group does.
"""

from __future__ import annotations

import re
import time
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, functions as F

from ..plans.keep import kept, loop_settings, task_memory, work_folder, written
from .components import components

MODES = ("parallel", "cyclic", "ascending", "cells", "subdivided", "rehash", "central", "broadcast", "naive", "squaring", "salted")
#: Pairs up to which the broadcast mode sends a frontier to all executors.
BROADCAST_PAIRS = 200_000
#: Parts into which the salted mode divides the edges that enter a hub.
SALTS = 8
#: Frontiers after which the reached pairs are written as one frame again.
COMPACT = 8
#: Bytes of a pair in memory and of a page, edges that are worth a task of their own, and pairs of a
#: frontier's bucket from which on planned buckets are divided during the loop.
PAIR_BYTES, PAGE_BYTES, EDGES, FULL = 64, 1 << 20, 500, 250_000
#: Edges that the central mode holds in the memory of its one task; more go through the loop.
SITE_EDGES = 1_000_000
#: Nodes of a connected group that is worth a core, most groups with one, nodes of each that are
#: tried, and tails that meet their core's heads in one block.
GROUP, GROUPS, TRIES, BLOCK = 256, 1000, 3, 256


@dataclass
class ClosureRun:
    pairs: DataFrame  #: x, y and, if asked for, hops
    rounds: list[dict] = field(default_factory=list)  #: round, new_pairs, seconds, and what was measured of the plan
    buckets: int = 0

    def rounds_frame(self, *columns: str) -> DataFrame:
        names = ("round", "new_pairs", *columns)
        return self.pairs.sparkSession.createDataFrame([tuple(r.get(c) for c in names) for r in self.rounds], ", ".join(f"{c} long" for c in names))


def plan_counts(df: DataFrame) -> tuple[int, int]:
    """Shuffles and scans of files in the plan of a frame."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return len(re.findall(r"(?<![A-Za-z])Exchange ", text)), text.count("FileScan ")


def planned_buckets(rows: int, memory: int, slots: int, f: float = 1.0, least: int = 1, page: int = PAGE_BYTES) -> tuple[int, int]:
    """(buckets, divisions): the fewest buckets at which a round reads the relation once within a
    task's memory in bytes, and no fewer than keep `slots` tasks busy. Where no number of
    buckets fits, a bucket's share is more than a task holds: each is divided further."""
    from .grid import plan_buckets

    pages, mem = max(1, -(-rows * PAIR_BYTES // page)), max(2, memory // page)
    least = max(least, min(slots, -(-rows // EDGES)), 1)
    try:
        return plan_buckets(pages, mem, f, least), 1
    except ValueError:  # so many pages that their output buffers alone fill the memory
        n = max(least, mem // 2)
        return n, max(1, -(-int(f * pages) // ((mem - 1) * n)))


def bucket_of(value: Column, n: int, kind: str = "modulo") -> Column:
    """The bucket of a node: its value modulo n, or that of a hash for types without one."""
    return F.pmod(value if kind == "modulo" else F.xxhash64(value), F.lit(n)).cast("int")


def compose(r: DataFrame, s: DataFrame) -> DataFrame:
    """Outer columns of the join of r's y with s's x."""
    left, right = r.select(F.col("x").alias("rx"), F.col("y").alias("ry")), s.select(F.col("x").alias("sx"), F.col("y").alias("sy"))
    return left.join(right, F.col("ry") == F.col("sx")).select(F.col("rx").alias("x"), F.col("sy").alias("y"))


def _products(r: DataFrame, d: DataFrame, mode: str, small: bool) -> DataFrame:
    out = lambda a, b: a.join(b, F.col("ry") == F.col("dx")).select(F.col("rx").alias("zx"), F.col("dy").alias("zy"))
    if mode == "broadcast" and small:
        return out(r, F.broadcast(d))
    return out(r, d.hint("shuffle_hash"))


def _transferred(z: DataFrame, n: int, order: str) -> DataFrame:
    """The products, moved to their tails' buckets in n steps, one after the other. Senders and
    receivers are partitions, which are dealt by the engine's own hash."""
    staged = kept(z.withColumn("src", F.spark_partition_id()).withColumn("dst", F.pmod(F.hash("zx"), F.lit(n))))
    total = None
    for step in range(n):
        now = F.col("dst") == (F.pmod(F.col("src") + step, F.lit(n)) if order == "cyclic" else F.lit(step))
        part = kept(staged.where(now).select("zx", "zy").repartition(n, "zx"))
        total = part if total is None else total.unionByName(part)
    return total


def _from_cells(spark, path: str, n: int, d: DataFrame, kind: str) -> tuple[DataFrame, list[int]]:
    """Products of the columns of cells whose frontier bucket is not quiet, and those buckets. The
    bucket of the frontier stays in memory where its size allows, and each cell is read once."""
    from .grid import read_grid

    at = bucket_of(F.col("dx"), n, kind)
    sizes = {r.k: r.c for r in d.groupBy(at.alias("k")).agg(F.count(F.lit(1)).alias("c")).collect()}  # n rows at most
    total = None
    for k, size in sorted(sizes.items()):
        column = read_grid(spark, path, [k]).select(F.col("x").alias("rx"), F.col("y").alias("ry"))
        front = d.where(at == k)
        met = column.join(F.broadcast(front) if size <= BROADCAST_PAIRS else front.hint("shuffle_hash"), F.col("ry") == F.col("dx")).select(F.col("rx").alias("zx"), F.col("dy").alias("zy"))
        total = met if total is None else total.unionByName(met)
    return total, sorted(sizes)


def _hubs(base: DataFrame, n: int) -> DataFrame:
    """Heads that alone hold more edges than a mean bucket: fewer than n, so few enough to send around."""
    mean = base.count() / n
    return kept(base.groupBy(F.col("y").alias("hub")).agg(F.count(F.lit(1)).alias("k")).where(F.col("k") > mean).select("hub"))


def _salted_products(light: DataFrame, heavy: DataFrame, hubs: DataFrame, d: DataFrame, n: int) -> DataFrame:
    """Edges into hubs lie in SALTS parts each; the frontier rows of a hub go to all of its parts.
    All other rows join where they are, as in the default mode."""
    hub = F.broadcast(hubs)
    rest = d.join(hub, F.col("dx") == F.col("hub"), "left_anti")
    own = d.join(hub, F.col("dx") == F.col("hub"), "left_semi").select("dx", "dy", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))).alias("ds")).repartition(n, "dx", "ds")
    met = heavy.join(own.hint("shuffle_hash"), (F.col("ry") == F.col("dx")) & (F.col("rs") == F.col("ds"))).select(F.col("rx").alias("zx"), F.col("dy").alias("zy"))
    return _products(light, rest, "parallel", False).unionByName(met)


def _walked(max_depth: int | None):
    """Pairs and hops of a whole relation in one task, tail by tail: the edges stay in memory, the
    pairs do not."""

    def walk(batches):
        import pyarrow as pa

        ways: dict = {}
        schema = None
        for b in batches:
            schema = b.schema
            for x, y in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                ways.setdefault(x, []).append(y)
        if schema is None:
            return
        xs, ys, hs = [], [], []
        for x in ways:
            seen, front, h = set(), [x], 0
            while front and (max_depth is None or h < max_depth):
                h, more = h + 1, []
                for a in front:
                    for y in ways.get(a, ()):
                        if y not in seen:
                            seen.add(y)
                            more.append(y)
                xs += [x] * len(more)
                ys += more
                hs += [h] * len(more)
                front = more
                if len(xs) >= 50_000:
                    yield pa.record_batch([pa.array(xs, schema.field(0).type), pa.array(ys, schema.field(1).type), pa.array(hs, pa.int32())], ["cx", "cy", "ch"])
                    xs, ys, hs = [], [], []
        yield pa.record_batch([pa.array(xs, schema.field(0).type), pa.array(ys, schema.field(1).type), pa.array(hs, pa.int32())], ["cx", "cy", "ch"])

    return walk


def _at_one_site(base: DataFrame, max_depth: int | None) -> tuple[DataFrame, list[dict]]:
    """The reached pairs (cx, cy, ch) of a relation that one task holds, and its rounds."""
    kind = dict(base.dtypes)["x"]
    out = kept(base.coalesce(1).mapInArrow(_walked(max_depth), f"cx {kind}, cy {kind}, ch int"))
    rounds = sorted(out.groupBy("ch").count().collect())
    return out, [{"round": r.ch, "new_pairs": r["count"]} for r in rounds]


def closure(e: DataFrame | None, n: int | None = None, mode: str = "parallel", hash_kind: str = "xxhash64", subdivide: int | None = None, seed: Column | None = None, max_depth: int | None = None, with_distance: bool = False, until: Column | None = None, memory: int | None = None, page: int = PAGE_BYTES, table: str | None = None, measured: bool = False) -> ClosureRun:
    """All pairs (x, y) with a path of one edge or more. `seed` filters the first frontier: on y
    it is exact, since heads never change. `until` ends the loop once a pair meets it. `table`
    is a stored grid (`grid.save_grid`) instead of `e`, whose buckets are used as they are. Without
    `n` the relation is counted, and the buckets are planned for `memory` bytes of a task; where
    that cannot be, each bucket is divided in itself (the mode `subdivided` may also be told how often).
    `measured` adds exchanges and scans of each round's plan to the rounds."""
    from . import grid

    if mode not in MODES:
        raise ValueError(f"no mode {mode}")
    if table is not None:
        from pyspark.sql import SparkSession

        spark = SparkSession.active() if e is None else e.sparkSession
        n, e, mode = grid.buckets(spark, table), spark.table(table), "parallel"
    spark = e.sparkSession
    session = int(spark.conf.get("spark.sql.shuffle.partitions"))
    divisions, grows = 1, n is None and mode == "parallel"
    if n is None or mode == "subdivided" and subdivide is None:
        planned, divisions = planned_buckets(e.count(), memory or task_memory(spark), session, page=page)
        n = planned if n is None else n
    n = 1 if mode == "central" else n * (subdivide or divisions if mode == "subdivided" else divisions)
    run = ClosureRun(e, buckets=n)
    with loop_settings(spark):
        rows = e.select(F.col("x").alias("rx"), F.col("y").alias("ry"))
        base = e.select("x", "y")
        if table is None:
            base = base.distinct()
            rows = base.select(F.col("x").alias("rx"), F.col("y").alias("ry"))
        whole = seed is None and until is None and not measured and dict(base.dtypes)["x"] == dict(base.dtypes)["y"] in ("bigint", "int", "string")
        if mode == "central" and whole and (base := kept(base)).count() <= SITE_EDGES:
            out, run.rounds = _at_one_site(base, max_depth)
            return _delivered(run, out, with_distance)
        if mode == "salted":
            hubs = _hubs(base, n)
            into = F.broadcast(hubs), F.col("ry") == F.col("hub")
            heavy = kept(rows.join(*into, "left_semi").withColumn("rs", F.pmod(F.xxhash64("rx"), F.lit(SALTS))).repartition(n, "ry", "rs"))
            rows = rows.join(*into, "left_anti")
        if mode == "cells":
            path = work_folder(spark, "cells")
            grid.write_grid(base, path, n, hash_kind)
        r = rows if table is not None else None if mode == "cells" else kept(rows.repartition(n, "ry"))
        first = base if seed is None else base.where(seed)
        d = kept(first.select(F.col("x").alias("dx"), F.col("y").alias("dy"), F.lit(1).alias("h")).repartition(n, *(["dx", "dy"] if mode == "rehash" else ["dx"])))
        if mode == "naive":
            start, reached = d, 0
        done, recent, number = None, [d], 1
        while True:
            began = time.time()
            new = d.count()
            if mode == "naive":  # the frame holds all pairs so far
                new, reached = new - reached, new
            if not new:
                break
            run.rounds.append({"round": number, "new_pairs": new})
            if max_depth is not None and number >= max_depth:
                break
            if until is not None and not d.select(F.col("dx").alias("x"), F.col("dy").alias("y")).where(until).isEmpty():
                break
            if grows and new > n * FULL and n < session:  # the frontier has outgrown its buckets
                n = run.buckets = min(session, max(2 * n, -(-new // FULL)))
                r, d = kept(r.repartition(n, "ry")), kept(d.repartition(n, "dx"))
                done, recent = kept(_reached(done, recent).repartition(n, "cx")), []
            if mode == "naive":  # everything is derived again, beside the edges, and moved once
                z = r.hint("shuffle_hash").join(d, F.col("ry") == F.col("dx")).select(F.col("rx").alias("zx"), F.col("dy").alias("zy"), (F.col("h") + 1).alias("zh"))
                z = start.toDF("zx", "zy", "zh").unionByName(z).repartition(n, "zx").groupBy("zx", "zy").agg(F.min("zh").alias("h"))
                d, number = kept(z.select(F.col("zx").alias("dx"), F.col("zy").alias("dy"), "h")), number + 1
                recent = [d]
                run.rounds[-1]["seconds"] = time.time() - began
                continue
            if len(recent) >= COMPACT or mode == "squaring":
                done, recent = _compacted(done, recent, n, mode), []
            seen = _reached(done, recent)
            if mode == "squaring":
                front = seen.select(F.col("cx").alias("dx"), F.col("cy").alias("dy"))
                left = seen.select(F.col("cx").alias("rx"), F.col("cy").alias("ry"))
                z = left.join(front, F.col("ry") == F.col("dx")).select(F.col("rx").alias("zx"), F.col("dy").alias("zy"))
            elif mode == "rehash":  # what is known lies by both columns, so only the frontier moves: by them, and by its tail
                z = _products(r, d.repartition(n, "dx"), mode, False).repartition(n, "zx", "zy")
            elif mode == "salted":
                z = _salted_products(r, heavy, hubs, d, n)
            elif mode == "cells":
                z, live = _from_cells(spark, path, n, d, hash_kind)
                run.rounds[-1]["live_buckets"] = len(live)
            else:
                z = _products(r, d, mode, new <= BROADCAST_PAIRS)
            if mode in ("cyclic", "ascending"):
                z = _transferred(z, n, mode)
            elif mode != "rehash":
                z = z.repartition(n, "zx")
            z = z.distinct().join(seen.select("cx", "cy"), (F.col("zx") == F.col("cx")) & (F.col("zy") == F.col("cy")), "left_anti")
            number += 1
            z = z.select(F.col("zx").alias("dx"), F.col("zy").alias("dy"), F.lit(number).alias("h"))
            if measured:
                run.rounds[-1] |= dict(zip(("exchanges", "scans"), plan_counts(z), strict=True))
            d = kept(z)
            recent.append(d)
            run.rounds[-1]["seconds"] = time.time() - began
        out = _reached(done, recent)
    return _delivered(run, out, with_distance)


def _delivered(run: ClosureRun, out: DataFrame, with_distance: bool) -> ClosureRun:
    run.pairs = out.select(F.col("cx").alias("x"), F.col("cy").alias("y"), *([F.col("ch").cast("long").alias("hops")] if with_distance else []))
    return run


def _compacted(done: DataFrame | None, recent: list[DataFrame], n: int, mode: str) -> DataFrame:
    """The reached pairs as one frame. It keeps the buckets of its parts, but for the re-hashed mode,
    which deals it once here so that no round has to."""
    out = _reached(done, recent)
    return kept(out.repartition(n, "cx", "cy") if mode == "rehash" else out)


def _reached(done: DataFrame | None, recent: list[DataFrame]) -> DataFrame:
    """All pairs so far: what was written as one frame, and the frontiers since."""
    for p in recent:
        q = p.select(F.col("dx").alias("cx"), F.col("dy").alias("cy"), F.col("h").alias("ch"))
        done = q if done is None else done.unionByName(q)
    return done


def core_closure(e: DataFrame, least: int = GROUP, most: int = GROUPS, block: int = BLOCK) -> ClosureRun:
    """The closure, with the pairs through a strong group (a core) as a product of its tails and heads.

    In each large connected group some nodes with many edges are tried: what reaches them, and what
    they reach, comes from one loop in both directions. Of those on a cycle, the one with most pairs is
    kept. A pair has a path through its core, and then is in the product, or all its paths avoid
    the core, and then it is in the closure of the edges that touch no core. The product is made in
    blocks where it is read, and never moved. Groups without a core only have the loop."""
    base = kept(e.select("x", "y").distinct())
    spark = base.sparkSession
    groups = components(base.toDF("a", "b"), written)
    large = groups.groupBy("root").agg(F.count(F.lit(1)).alias("k")).where(F.col("k") >= least).orderBy(F.desc("k"), "root").limit(most)
    ends = base.groupBy(F.col("x").alias("node")).agg(F.count(F.lit(1)).alias("o")).join(base.groupBy(F.col("y").alias("node")).agg(F.count(F.lit(1)).alias("i")), "node")
    best = ends.join(groups.join(F.broadcast(large), "root"), "node").groupBy("root", F.pmod(F.xxhash64("node"), F.lit(TRIES)).alias("t")).agg(F.max(F.struct((F.col("i") * F.col("o")).alias("w"), "node")).alias("b"))
    tried = {r.node: r.root for r in best.select("root", "b.node").collect()}  # `most` times TRIES at most
    if not tried:
        return closure(base)
    way = lambda d, a, b: base.select(*(F.struct(F.lit(d).alias("d"), F.col(c).alias("n")).alias(z) for c, z in ((a, "x"), (b, "y"))))
    run = closure(kept(way(0, "x", "y").unionByName(way(1, "y", "x"))), seed=F.col("y.n").isin(list(tried)))
    reach = run.pairs.select("x.d", F.col("x.n").alias("node"), F.col("y.n").alias("p"))
    sizes = reach.groupBy("p").agg(F.count_if(F.col("d") == 0).alias("i"), F.count_if(F.col("d") == 1).alias("o"), F.max(F.col("node") == F.col("p")).alias("cyclic")).where("cyclic").collect()
    core: dict = {}
    for r in sorted(sizes, key=lambda r: r.i * r.o):
        core[tried[r.p]] = (r.p, -(-r.i // block))
    if not core:
        return closure(base)
    own = kept(reach.join(F.broadcast(spark.createDataFrame(list(core.values()), f"p {dict(base.dtypes)['x']}, blocks bigint")), "p"))
    tails, heads = (own.where(F.col("d") == d).select(F.col("node").alias(f"{c}n"), F.col("p").alias(f"{c}p"), "blocks") for d, c in ((0, "t"), (1, "h")))
    inside = kept(tails.join(heads, (F.col("tn") == F.col("hn")) & (F.col("tp") == F.col("hp"))).select(F.col("tn").alias("node")))
    rest = closure(kept(base.join(inside, F.col("x") == F.col("node"), "left_anti").join(inside, F.col("y") == F.col("node"), "left_anti")))
    past = rest.pairs.join(tails.drop("blocks"), F.col("x") == F.col("tn"), "left").join(heads.drop("blocks"), F.col("y") == F.col("hn"), "left").where("tp is null or hp is null or tp <> hp").select("x", "y")
    n = 4 * int(spark.conf.get("spark.sql.shuffle.partitions"))
    a = tails.select(F.col("tn").alias("x"), "tp", F.pmod(F.xxhash64("tn"), F.col("blocks")).alias("tb")).repartition(n, "tp", "tb")
    b = heads.select(F.col("hn").alias("y"), "hp", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("blocks") - 1)).alias("hb")).repartition(n, "hp", "hb")
    through = b.join(a.hint("shuffle_hash"), (F.col("hp") == F.col("tp")) & (F.col("hb") == F.col("tb"))).select("x", "y")
    return ClosureRun(through.unionByName(past), run.rounds + rest.rounds, rest.buckets)


def bucket_verdicts(d: DataFrame, n: int, column: str = "x", kind: str = "modulo") -> DataFrame:
    """bucket, new pairs in it and whether it is quiet, for each of the n buckets of a frontier."""
    own = d.groupBy(bucket_of(F.col(column), n, kind).cast("long").alias("b")).agg(F.count(F.lit(1)).alias("c"))
    every = d.sparkSession.range(n).withColumnRenamed("id", "bucket")
    return every.join(F.broadcast(own), F.col("bucket") == F.col("b"), "left").select("bucket", F.coalesce("c", F.lit(0)).alias("new_pairs"), F.col("c").isNull().alias("quiet"))


def merge_closure(e: DataFrame, p: int = 4) -> DataFrame:
    """Local closures of p fragments (a power of two), fused two by two. A fusion starts from
    the pairs that cross sides and then prepends the side that was not prepended last, so
    nothing local is derived again. Parallelism halves with each pass."""
    if p & (p - 1):
        raise ValueError("p must be a power of two")
    own = e.select("x", "y").distinct().withColumn("f", F.pmod(F.xxhash64("x", "y"), F.lit(p)))
    local = closure(own.select(F.struct("f", "x").alias("x"), F.struct("f", "y").alias("y")), n=p).pairs
    pairs = kept(local.select(F.col("x.f").alias("f"), F.col("x.x").alias("x"), F.col("y.y").alias("y")))
    while p > 1:
        sided = pairs.select(F.shiftright("f", 1).alias("f"), F.pmod("f", F.lit(2)).alias("s"), "x", "y")
        known, recent = kept(sided.select("f", "x", "y").distinct()), []
        left = sided.select(F.col("f").alias("lf"), F.col("s").alias("ls"), F.col("x").alias("lx"), F.col("y").alias("ly"))
        front = sided
        while True:
            z = left.join(front, (F.col("lf") == F.col("f")) & (F.col("ly") == F.col("x")) & (F.col("ls") != F.col("s"))).select("lf", F.col("ls").alias("s"), F.col("lx").alias("zx"), F.col("y").alias("zy")).distinct()
            back = _joined(known, recent).select(F.col("f").alias("kf"), F.col("x").alias("kx"), F.col("y").alias("ky"))
            fresh = kept(z.join(back, (F.col("lf") == F.col("kf")) & (F.col("zx") == F.col("kx")) & (F.col("zy") == F.col("ky")), "left_anti").select(F.col("lf").alias("f"), "s", F.col("zx").alias("x"), F.col("zy").alias("y")))
            if fresh.isEmpty():
                break
            front = fresh
            recent.append(fresh.select("f", "x", "y").distinct())
            if len(recent) >= COMPACT:
                known, recent = kept(_joined(known, recent)), []
        pairs, p = kept(_joined(known, recent)), p // 2
    return pairs.select("x", "y").distinct()


def _joined(first: DataFrame, more: list[DataFrame]) -> DataFrame:
    for p in more:
        first = first.unionByName(p)
    return first


def reach_to(e: DataFrame, targets: list, **options) -> DataFrame:
    """Pairs whose head is one of `targets`."""
    return closure(e, seed=F.col("y").isin(targets), **options).pairs


def reach_from(e: DataFrame, sources: list, **options) -> DataFrame:
    """Pairs whose tail is one of `sources`: the loop over the reversed relation."""
    back = e.select(F.col("y").alias("x"), F.col("x").alias("y"))
    return closure(back, seed=F.col("y").isin(sources), **options).pairs.select(F.col("y").alias("x"), F.col("x").alias("y"))


def is_reachable(e: DataFrame, x, y) -> bool:
    run = closure(e, seed=F.col("y") == F.lit(y), until=F.col("x") == F.lit(x))
    return not run.pairs.where((F.col("x") == F.lit(x)) & (F.col("y") == F.lit(y))).isEmpty()


def added_pairs(c: DataFrame, new: DataFrame) -> DataFrame:
    """Pairs that the closed relation `c` lacks once `new` edges arrive. Paths that use new edges
    alternate with pairs of `c`, so the new edges, extended by `c` on either side, are closed by
    themselves."""
    more = new.select("x", "y").distinct()
    around = more.unionByName(compose(c, more)).unionByName(compose(more, c)).unionByName(compose(compose(c, more), c)).distinct()
    old = c.select(F.col("x").alias("ox"), F.col("y").alias("oy"))
    return closure(kept(around)).pairs.join(old, (F.col("x") == F.col("ox")) & (F.col("y") == F.col("oy")), "left_anti")


def extend_closure(c: DataFrame, new: DataFrame) -> DataFrame:
    """The closure of a closed relation `c` and new edges."""
    return c.select("x", "y").unionByName(added_pairs(c, new))


def closure_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Pairs of `a` that `b` lacks."""
    return a.select("x", "y").subtract(b.select("x", "y"))


def is_acyclic(c: DataFrame) -> bool:
    return c.where("x = y").isEmpty()


def cycle_nodes(c: DataFrame) -> DataFrame:
    return c.where("x = y").select(F.col("x").alias("node"))


def reach_counts(c: DataFrame) -> DataFrame:
    return c.groupBy("x").agg(F.count(F.lit(1)).alias("reached"))


def strong_groups(c: DataFrame) -> DataFrame:
    """node, root: the least node of its strongly connected group, for nodes on cycles."""
    back = c.select(F.col("x").alias("bx"), F.col("y").alias("by"))
    return c.join(back, (F.col("x") == F.col("by")) & (F.col("y") == F.col("bx"))).groupBy(F.col("x").alias("node")).agg(F.min("y").alias("root"))


def reduce_edges(e: DataFrame, c: DataFrame) -> DataFrame:
    """Edges of an acyclic relation that no longer path replaces."""
    longer = compose(e, c).distinct().select(F.col("x").alias("px"), F.col("y").alias("py"))
    return e.join(longer, (F.col("x") == F.col("px")) & (F.col("y") == F.col("py")), "left_anti")


def roots(e: DataFrame) -> DataFrame:
    return e.select(F.col("x").alias("node")).distinct().join(e.select(F.col("y").alias("node")).distinct(), "node", "left_anti")


def leaves(e: DataFrame) -> DataFrame:
    return e.select(F.col("y").alias("node")).distinct().join(e.select(F.col("x").alias("node")).distinct(), "node", "left_anti")
