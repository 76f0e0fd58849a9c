"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

The loop and its baselines retrieve the same goal from one net that is stored
beforehand, after a round that warms the session up, in turns: ``q_<method>`` is
the run after that round.  ``build_grid`` is timed by itself.  ``w26_*`` is
the grid loop in a session of one core and in one of all.
"""

import json
import os
import subprocess
import sys
import tempfile
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402

from rulenet.operators import baselines  # noqa: E402
from rulenet.operators.retrieve import retrieve  # noqa: E402
from rulenet.plans.layout import ARC_COLUMNS, build_grid  # noqa: E402
from rulenet.queries import QUERIES  # noqa: E402
from rulenet.sources import nets  # noqa: E402

HEADLINE = ["w08_dag_retrieve", "w09_cyclic_retrieve", "w07_cylinder_all_goals", "w13_tree_retrieve", "w12_skewed_states", "w03_ancestor_all", "w05_tpch_rules_billable", "w22_relevant_answer_billable"]
TURNS = 1


def session(cpus: str) -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.checkpoint.dir", "file://" + tempfile.mkdtemp(prefix="rulenet-bench-"))
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def seconds(run) -> float:
    began = time.time()
    run().write.format("noop").mode("overwrite").save()
    return round(time.time() - began, 2)


def stored_net(spark: SparkSession, sf_dir: str):
    """(arcs as a stored table, grid of them, seconds to lay the grid out)."""
    arcs = build_grid(nets.succ_parts(spark, sf_dir), 1, form="parquet", n_pre=1).df.select(*ARC_COLUMNS)
    began = time.time()
    grid = build_grid(arcs, 8, form="parquet")
    return arcs, grid, round(time.time() - began, 2)


def compared(spark: SparkSession, sf_dir: str) -> dict[str, float]:
    """All methods on one stored net and goal, warm and in turns."""
    arcs, grid, built = stored_net(spark, sf_dir)
    methods = {
        "grid": lambda: retrieve(grid, [7]),
        "scan": lambda: baselines.retrieve_scan(arcs, [7]),
        "rehash": lambda: baselines.retrieve_rehash(arcs, [7]),
        "naive": lambda: baselines.retrieve_naive(arcs, [7]),
        "index": lambda: baselines.retrieve_indexed(arcs, [7]),
    }
    times: dict[str, list[float]] = {m: [] for m in methods}
    for turn in range(TURNS + 1):
        for m, run in methods.items():
            took = seconds(run)
            if turn:
                times[m].append(took)
    return {"build_grid": built, **{f"q_{m}": round(min(t), 2) for m, t in times.items()}}


def loop_alone(sf_dir: str, cpus: str) -> float:
    spark = session(cpus)
    _, grid, _ = stored_net(spark, sf_dir)
    QUERIES["w06_cylinder_one_goal"](spark, sf_dir).count()  # warms the session up
    took = seconds(lambda: retrieve(grid, [7]))
    spark.stop()
    return took


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    if "--loop-alone" in sys.argv:
        print("SECONDS", loop_alone(sf_dir, cpus))
        return
    spark = session(cpus)
    QUERIES["w06_cylinder_one_goal"](spark, sf_dir).count()  # warms the session up
    found = {name: seconds(lambda name=name: QUERIES[name](spark, sf_dir)) for name in HEADLINE}
    found.update(compared(spark, sf_dir))
    spark.stop()
    total = round(sum(found.values()), 2)
    for name, n in (("w26_one_core", "1"), ("w26_all_cores", cpus)):
        out = subprocess.run([sys.executable, os.path.abspath(__file__), "--loop-alone"], env=os.environ | {"BENCH_CPUS": n}, capture_output=True, text=True).stdout
        found[name] = float(out.split("SECONDS")[1].split()[0])
    print(json.dumps({"metric": "total_seconds", "value": total, "unit": "sec", "queries": found, "sf": sf_dir.rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
