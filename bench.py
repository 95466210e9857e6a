"""Headline timings: maintenance against recomputation, one JSON line.

The state (graph and closure) is loaded before the clock starts, as a provider keeps it between updates; an
update's time covers the whole plan of the new closure, into a sink that keeps nothing. Recomputation starts from
the same stored arcs. Each figure is the median of BENCH_RUNS runs (default 2) after one warm-up; the longest recomputation runs once.
"""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from rolereach.operators import crossarc, privileges, roles, static  # noqa: E402
from rolereach.operators.exposed import exposed_graph  # noqa: E402
from rolereach.operators.incremental import delete_closed_set, insert_closed_set  # noqa: E402
from rolereach.plans import planner, workloads  # noqa: E402
from rolereach.plans.cost import elapsed, slope, speed_up  # noqa: E402
from rolereach.sources.shared import settled  # noqa: E402


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    runs = int(os.environ.get("BENCH_RUNS", "2"))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    took: dict[str, float] = {}

    def measure(name: str, make) -> None:
        took[name] = round(elapsed(make, runs), 3)

    began = time.perf_counter()
    state = workloads.rnd_state(spark, sf_dir)
    wide = workloads.rnd_state(spark, sf_dir, 750)
    measure("rnd_recompute_500", lambda: static.static_closure(state.arcs))
    measure("rnd_recompute_750", lambda: static.static_closure(wide.arcs))
    for b in workloads.BATCHES:
        more, less = settled(workloads.rnd_batch(spark, sf_dir, 500, 500 + b)), settled(workloads.rnd_batch(spark, sf_dir, 500 - b, 500))
        measure(f"rnd_insert_{b}", lambda u=more: planner.insert_batch(state, u).closure)
        measure(f"rnd_delete_{b}", lambda u=less: planner.delete_batch(state, u).closure)
    # Recomputation of the graph that a batch leaves, up to a fifth both ways, as the reference plots it.
    for b in workloads.BATCHES[:2]:
        for op, m in (("insert", 500 + b), ("delete", 500 - b)):
            after = workloads.rnd_state(spark, sf_dir, m)
            measure(f"rnd_recompute_{op}_{b}", lambda a=after.arcs: static.static_closure(a))
    sink = state.arcs.groupBy("dst").agg(F.count("*").alias("n")).orderBy(F.col("n").desc(), "dst").first()["dst"]
    star = settled(state.arcs.filter(F.col("dst") == sink))
    measure("rnd_delete_star", lambda: delete_closed_set(state.arcs, state.closure, star).apply(state.closure))
    bare = settled(delete_closed_set(state.arcs, state.closure, star).apply(state.closure))
    measure("rnd_insert_star", lambda: insert_closed_set(bare, star).apply(bare))

    provider, domain = workloads.com_state(spark, sf_dir)
    arcs = settled(exposed_graph(provider.arcs, provider.declared, domain.arcs, domain.closure))
    measure("com_recompute", lambda: static.static_closure(arcs))
    pending = settled(workloads._pending(spark, sf_dir, 100))
    first = pending.first()
    last = provider.declared.orderBy("dst").first()
    measure("com_insert_cross_arc", lambda: crossarc.insert_cross_arc(provider, domain, first["src"], first["dst"])[2].rows())
    measure("com_delete_cross_arc", lambda: crossarc.delete_cross_arc(provider, last["src"], last["dst"])[1].rows())
    measure("com_cross_batch_100", lambda: crossarc.apply_cross_batch(provider, domain, pending)[2].rows())
    measure("com_delete_domain", lambda: roles.delete_domain(provider, 3)[0].closure)
    measure("com_access_batch", lambda: workloads.com_access_batch(spark, sf_dir))

    chain, reach = workloads.chain_state(spark, sf_dir)
    half = chain.groupBy("user_id").agg(F.floor((F.count("*") + 1) / 2).alias("pos"))
    cut = settled(chain.join(half, ["user_id", "pos"]).select("src", "dst"))
    took["chain_recompute"] = round(elapsed(lambda: static.static_closure(chain), 1, warm=0), 3)
    measure("chain_cut", lambda: delete_closed_set(chain, reach, cut).removed)

    lat = workloads.lat_grant_args(spark, sf_dir)
    measure("lat_grant", lambda: privileges.grant_privilege(*lat).closure)
    total = time.perf_counter() - began
    headline = sum(took[f"rnd_{op}_{b}"] for op in ("insert", "delete") for b in workloads.BATCHES)
    sizes = list(workloads.BATCHES)
    measures = {f"speed_up_{op}_{b}": round(speed_up(took[f"rnd_recompute_{op}_{b}"], took[f"rnd_{op}_{b}"]), 2) for op in ("insert", "delete") for b in sizes[:2]}
    measures |= {f"slope_{op}_ms_an_arc": round(1000 * slope(sizes, [took[f"rnd_{op}_{b}"] for b in sizes]), 3) for op in ("insert", "delete")}
    print(json.dumps({"metric": "maintenance of ten random batches", "value": round(headline, 3), "unit": "sec", "queries": took, "measures": measures, "sf": os.path.basename(sf_dir.rstrip("/")), "wall_sec": round(total, 1)}))
    spark.stop()


if __name__ == "__main__":
    main()
