"""Times the closure methods against each other on stored edge relations, one line of JSON each.

    python experiments.py [folder of tables] [workload ...]

Every method starts from the same checkpointed edges and its result is counted. Results of one
workload must have one size, or the run ends with an error.
"""

import json
import os
import sys
import tempfile
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")

from pyspark.sql import SparkSession  # noqa: E402

from closure_engine.operators import closure as C, grid  # noqa: E402
from closure_engine.plans.keep import kept  # noqa: E402
from closure_engine.sources.workloads import WORKLOADS  # noqa: E402

METHODS = ("parallel", "stored", "cells", "cyclic", "ascending", "rehash", "central", "broadcast", "squaring", "salted", "merge")


def moved(spark) -> tuple[int, int]:
    """Bytes written to shuffles and bytes of input read so far by all stages of the session."""
    jvm, store = spark.sparkContext._jvm, spark.sparkContext._jsc.sc().statusStore()
    doubles = spark.sparkContext._gateway.new_array(jvm.double, 0)
    none = jvm.java.util.ArrayList()
    stages = store.stageList(none, False, False, doubles, none)
    every = [stages.apply(i) for i in range(stages.size())]
    return sum(x.shuffleWriteBytes() for x in every), sum(x.inputBytes() for x in every)


def timed(spark, method: str, e, n: int):
    began, rounds = time.time(), None
    if method == "merge":
        found = C.merge_closure(e, n).count()
    elif method == "stored":
        grid.save_grid(e, "grid_experiment", n)
        began = time.time()  # the relation is stored before
        run = C.closure(None, table="grid_experiment")
        found, rounds = run.pairs.count(), len(run.rounds)
        spark.sql("DROP TABLE grid_experiment")
    else:
        run = C.closure(e, n, method)
        found, rounds = run.pairs.count(), len(run.rounds)
    return found, rounds, time.time() - began


def main(sf_dir: str, names: list[str], methods: tuple[str, ...] = METHODS) -> None:
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.ui.retainedStages", "100000").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "6g").config("spark.sql.session.timeZone", "UTC").config("spark.sql.warehouse.dir", tempfile.mkdtemp(prefix="closure-engine-")).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    C.closure(kept(WORKLOADS["turn_chain"](spark, sf_dir))).pairs.count()  # warms the JVM
    for name in names:
        e, size = kept(WORKLOADS[name](spark, sf_dir)), None
        n = int(cpus)
        ratio = grid.uniformity(e, [n], "y").first().f_ratio
        for method in methods:
            before = moved(spark)
            found, rounds, seconds = timed(spark, method, e, n)
            shuffled, read = (b - a for a, b in zip(before, moved(spark)))
            print(json.dumps({"workload": name, "method": method, "pairs": found, "rounds": rounds, "seconds": round(seconds, 1), "shuffle_mb": round(shuffled / 1e6, 1), "input_mb": round(read / 1e6, 1), "uniformity": round(ratio, 3)}), flush=True)
            if size not in (None, found):
                raise SystemExit(f"{method} found {found} pairs, not {size}")
            size = found


if __name__ == "__main__":
    main(sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.1", sys.argv[2:] or ["order_chain", "part_follow_49", "part_cylinder"])
