"""Times the headline queries and whole runs, and prints one line of JSON.

BENCH_SF_DIR (default /root/testdata/sf0.1) and BENCH_CPUS (default 8) say on what. "runs" has whole runs against a store on
disk, with BENCH_K blocks an order: a dedup run of an initial load without duplicates, one of an increment of which a tenth
is fresh, and a gc run after the initial load has expired; each reads recipes from Parquet, and packs, resolves, and publishes. Its
the runs with 1, 2 and 4 cores (each in a process of its own), BENCH_CURVES=1 runs over data size, seven increments and
gc after each number of increments.
"""

from __future__ import annotations

import json
import os
import shutil
import subprocess
import sys
import tempfile
import time

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))
K = int(os.environ.get("BENCH_K", "10"))
CAPACITY = 16 << 20
HEADLINE = [
    "dedup_new_blocks",
    "dedup_run_summary",
    "dedup_resolved_recipes",
    "recipe_tree_segments",
    "pack_containers_fixed",
    "index_after_merge",
    "w1_initial",
    "w1_increment",
    "w2_growth",
    "w3_gc_initial_removed",
    "w4_gc_one_increment",
    "gc_container_liveness",
    "gc_expiry_actions",
    "gc_tiered_decision",
    "gc_new_recipes",
    "restore_requests_coalesced",
    "placement_choice",
    "bill_file_level",
    "w15_rate_sweep",
    "sim_empty_only_closed_form",
]


def session(cpus: int, shared: str):
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.sql.shuffle.partitions", str(2 * cpus))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.checkpoint.dir", shared)
        .config("spark.sql.warehouse.dir", f"{shared}/warehouse")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def timed(f) -> float:
    began = time.time()
    f().write.format("noop").mode("overwrite").save()
    return round(time.time() - began, 3)


def clocked(f):
    began = time.time()
    out = f()
    return out, round(time.time() - began, 3)


def usage() -> dict[str, float]:
    """CPU seconds and bytes read and written of this process and the JVM below it, from the kernel's counts."""
    import psutil

    me = psutil.Process()
    all_of = [me, *me.children(recursive=True)]
    cpu = sum(sum(p.cpu_times()[:2]) for p in all_of)
    io = [p.io_counters() for p in all_of]
    return {"cpu_s": cpu, "read_mb": sum(x.read_chars for x in io) / 1e6, "written_mb": sum(x.write_chars for x in io) / 1e6}


class Loads:
    """Recipes and manifests of the initial load and of increments, as Parquet files."""

    def __init__(self, spark, shared: str, k: int):
        self.spark, self.at, self.k = spark, f"{shared}/loads{k}", k

    def get(self, step: int):
        from pyspark.sql import functions as F
        from tierfold.sources import fixtures as X

        path = f"{self.at}/{step}"
        if not os.path.exists(path):
            rows = X.initial_load(self.spark, SF, self.k) if step == 0 else X.increment(self.spark, SF, step, self.k).drop("fresh")
            rows.withColumn("expires_on", F.lit("2001-01-01" if step == 0 else "2004-01-01").cast("date")).repartition(4 * CPUS).write.parquet(path)
        rows = self.spark.read.parquet(path)
        manifest = rows.groupBy("system_id", "file_id").agg(F.count(F.lit(1)).alias("declared_blocks"), F.max("expires_on").alias("expires_on"))
        manifest.write.mode("overwrite").parquet(f"{path}-files")
        return self.spark.read.parquet(f"{path}-files"), rows


def whole_runs(spark, shared: str, cpus: int, k: int = K, increments: int = 1, gc: bool = True) -> dict:
    """An initial load, increments and gc against a new store; the second of two goes, as the first one compiles."""
    from tierfold.plans.lifecycle import dedup_run, gc_run
    from tierfold.sources.store import MetaStore

    loads = Loads(spark, shared, k)
    data = [loads.get(s) for s in range(increments + 1)]
    root = tempfile.mkdtemp(prefix="store", dir=shared)
    store = MetaStore(spark, root)
    before = usage()
    out = {"entries_initial": data[0][1].count(), "increments": []}
    _, out["initial_sec"] = clocked(lambda: dedup_run(store, *data[0], "2000-01-01", CAPACITY, buckets=2 * cpus))
    for s in range(1, increments + 1):
        n = data[s][1].count()
        report, sec = clocked(lambda s=s: dedup_run(store, *data[s], f"2000-02-{s:02d}", CAPACITY, buckets=2 * cpus))
        out["increments"].append({"entries": n, "new_blocks": report.counts["new_blocks"], "sec": sec})
    if gc:
        report, out["gc_sec"] = clocked(lambda: gc_run(store, "2002-01-01", "expiry_aware", CAPACITY, buckets=2 * cpus))
        out["gc"] = report.counts
    out["initial_per_s_core"] = round(out["entries_initial"] / out["initial_sec"] / cpus)
    if increments:
        first = out["increments"][0]
        out["increment_per_s_core"] = round(first["entries"] / first["sec"] / cpus)
    after = usage()
    out |= {name: round(after[name] - before[name], 1) for name in after}
    out["metadata"] = {n: {"files": f, "bytes": b} for n, (f, b) in store.sizes().items()}
    shutil.rmtree(root)
    return out


def main() -> None:
    shared = tempfile.mkdtemp(prefix="bench")
    try:
        spark = session(CPUS, shared)
        whole_runs(spark, shared, CPUS, 1)  # compiles
        runs = whole_runs(spark, shared, CPUS)
        if "--runs" in sys.argv:
            print(json.dumps(runs))
            return
        curves = {}
        if os.environ.get("BENCH_CURVES"):
            curves["size"] = {k: {x: r[x] for x in ("entries_initial", "initial_sec", "initial_per_s_core", "increment_per_s_core")} for k in (K // 2, K, 2 * K) for r in [whole_runs(spark, shared, CPUS, k, gc=False)]}
            curves["increments"] = whole_runs(spark, shared, CPUS, K, 7, False)["increments"]
            curves["gc_sec_after_increments"] = {n: whole_runs(spark, shared, CPUS, K // 2, n)["gc_sec"] for n in (1, 3, 5, 7)}
        from tierfold.queries import QUERIES

        times = {}
        for name in HEADLINE:
            timed(lambda n=name: QUERIES[n](spark, SF))  # warm
            times[name] = timed(lambda n=name: QUERIES[n](spark, SF))
        spark.stop()
        out = {"metric": "sum of headline query seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": SF.rpartition("sf")[2], "cpus": CPUS, "runs": runs} | curves
        if os.environ.get("BENCH_SCALING"):
            run = lambda n: json.loads(subprocess.run([sys.executable, __file__, "--runs"], env=os.environ | {"BENCH_CPUS": str(n)}, capture_output=True, text=True).stdout.splitlines()[-1])
            out["scaling"] = {n: {x: r[x] for x in ("initial_sec", "initial_per_s_core", "increment_per_s_core", "gc_sec")} for n in (1, 2, 4) for r in [run(n)]}
        print(json.dumps(out))
    finally:
        shutil.rmtree(shared, ignore_errors=True)


if __name__ == "__main__":
    main()
