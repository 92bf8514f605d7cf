"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line. Graphs are built anew within each timing."""

import json
import os
import shutil
import tempfile
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def session(shared: str) -> SparkSession:
    settings = {
        "spark.sql.shuffle.partitions": CPUS, "spark.driver.memory": "8g", "spark.ui.enabled": "false", "spark.ui.showConsoleProgress": "false",
        "spark.checkpoint.dir": shared, "spark.sql.session.timeZone": "UTC",
    }
    builder = SparkSession.builder.master(f"local[{CPUS}]")
    for k, v in settings.items():
        builder = builder.config(k, v)
    spark = builder.getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def main() -> None:
    shared = tempfile.mkdtemp(prefix="trigrid-bench-")
    spark = session(shared)
    from trigrid import io
    from trigrid.operators import orient, partition, search
    from trigrid.plans import tuning
    from trigrid.sources import graphs

    times: dict[str, float] = {}

    def timed(name, f):
        t = time.perf_counter()
        out = f()
        times[name] = round(time.perf_counter() - t, 3)
        return out

    count = lambda df: df.agg(F.count(F.lit(1))).first()[0]
    warm = orient.Graph(graphs.GRAPHS["co_customer"][0](spark, SF))  # warms the JVM and the Python workers
    count(partition.seq_grid(warm, p=4).triangles())
    g = timed("build_co_part", lambda: orient.Graph(graphs.GRAPHS["co_part"][0](spark, SF)))
    timed("lists_co_part", lambda: (g.adj, g.in_sums, g.out_sums, g.n))
    counts = {k: timed(f"search_{k}_co_part", lambda f=f: count(f(g))) for k, f in search.SEARCHES.items()}
    moved, probes = {}, {}
    makes = {
        "rand_grid": lambda p: partition.rand_grid(g, p=p), "source_range": lambda p: partition.source_range(g, p=p), "dest_range": lambda p: partition.dest_range(g, p=p),
        "seq_grid": lambda p: partition.seq_grid(g, p=p, c1="auto-io"),
    }
    for name, make in makes.items():
        plan = timed(f"plan_{name}_p64", lambda make=make: make(64))
        timed(f"preprocess_{name}_p64", plan.store)
        row = timed(f"cost_{name}_p64", lambda plan=plan: plan.cost().first())
        moved[name], probes[name] = row["io_companion"], row["lookups"]
        counts[name] = timed(f"run_{name}_p64", lambda plan=plan: count(plan.triangles()))
    # At 1024 loads the random grid's I/O is a formula; the grid's is counted.
    found = timed("price_seq_grid_p1024", lambda: partition.best_c1(g, 1024))
    large = {"rand_grid": (2 * partition.side(1024) - 2) * g.m, "seq_grid": found[1]["io"], "c1": found[0]}
    large["source_range"] = timed("cost_source_range_p1024", lambda: partition.source_range(g, p=1024).cost(store=False).first()["io_companion"])
    timed("choose_c1_digest", lambda: tuning.choose_c1(tuning.digest(g), 64))
    assert len(set(counts.values())) == 1, counts
    total = round(sum(times.values()), 3)
    run = times["run_seq_grid_p64"]
    out = {
        "metric": "seconds over all headline queries", "value": total, "unit": "sec", "queries": times, "sf": SF, "edges": g.m, "triangles": counts["e1"],
        "io_edges_p64": moved, "lookups_p64": probes, "io_edges_p1024": large, "edges_per_s_seq_grid": round(g.m / run), "io_edges_per_s_seq_grid": round((g.m + moved["seq_grid"]) / run),
        "t1_by_e1": round(times["search_t1_co_part"] / times["search_e1_co_part"], 2), "rand_run_by_grid_run": round(times["run_rand_grid_p64"] / run, 2),
    }
    print(json.dumps(out))
    io.release(spark)
    spark.stop()
    shutil.rmtree(shared, ignore_errors=True)


if __name__ == "__main__":
    main()
