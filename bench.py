"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line. ``--report`` adds the paper-style tables on stderr."""

from __future__ import annotations

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")

WINDOWS = 1000


def session(cpus: int):
    from pyspark.sql import SparkSession

    return (
        SparkSession.builder.master(f"local[{cpus}]").appName("cohist-bench").config("spark.driver.memory", "10g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.shuffle.partitions", str(cpus)).config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )


def main() -> None:
    cpus, d = int(os.environ.get("BENCH_CPUS", "8")), os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = session(cpus)
    spark.sparkContext.setLogLevel("ERROR")
    from pyspark.sql import functions as F

    from cohist.operators import baselines, forest, graph, links
    from cohist.operators.index import FlatForestIndex, RangeTreeIndex, StabTreeIndex
    from cohist.operators.models import ConnectedComponents, KCore, components
    from cohist.plans.queries import T_MAX
    from cohist.session import ship, stored
    from cohist.sources import tables

    ship(spark)
    spark.range(1000).repartition(cpus).selectExpr("id", "id % 7 AS k").groupBy("k").count().collect()
    seconds, sizes = {}, {}

    def run(name, f):
        start = time.perf_counter()
        out = f()
        seconds[name] = round(time.perf_counter() - start, 3)
        print(name, seconds[name], file=sys.stderr, flush=True)
        return out

    for g in ("trade", "copart", "handoff", "coactive", "nation"):
        t_max = T_MAX[g]
        e = run(f"edges_{g}", lambda: stored(tables.graph(spark, d, g), "edges"))
        lk = links.build_links_cc(e)
        fr = run(f"build_forest_{g}", lambda: stored(forest.expire(lk), "forest"))
        stab = run(f"build_stab_{g}", lambda: StabTreeIndex.build(fr, t_max))
        walk = run(f"build_start_walk_{g}", lambda: baselines.StartWalkIndex.build(lk, t_max))
        sizes[g] = {"edges": e.count(), "forest": fr.count(), "stab_rows": stab.row_count(), "start_walk_rows": walk.rows.count()}
        w = stored(graph.uniform_windows(spark, WINDOWS, t_max), "windows")
        for name, probe in {"stab": stab.probe, "start_walk": walk.probe}.items():
            run(f"probe_{name}_{g}", lambda: probe(w).agg(F.count(F.lit(1))).first())
        few = stored(graph.uniform_windows(spark, 100, t_max), "windows")
        run(f"query_stab_{g}", lambda: components(stab.probe(few)).count())
        run(f"query_start_walk_{g}", lambda: components(walk.probe(few)).count())
        run(f"query_online_{g}", lambda: baselines.online_scan(e, ConnectedComponents(), few).count())
        if g in ("trade", "copart"):  # maintenance: the last twentieth of the timeline appended, against building all anew (forest and tree)
            cut = t_max * 19 // 20
            old = StabTreeIndex.build(forest.expire(lk.filter(F.col("t2") <= cut)), cut)
            run(f"append_stab_{g}", lambda: old.append(lk.filter(F.col("t2") > cut), t_max))
        if g == "handoff":
            for name, index in {"range": RangeTreeIndex, "flat": FlatForestIndex}.items():
                built = run(f"build_{name}_{g}", lambda: index.build(fr, t_max))
                run(f"probe_{name}_{g}", lambda: built.probe(w).agg(F.count(F.lit(1))).first())
            for pct in (20, 40, 60, 80):
                q = stored(graph.fixed_windows(spark, 250, t_max, (pct,)).drop("pct"), "windows")
                run(f"probe_stab_{g}_len{pct}", lambda: stab.probe(q).agg(F.count(F.lit(1))).first())
                run(f"probe_start_walk_{g}_len{pct}", lambda: walk.probe(q).agg(F.count(F.lit(1))).first())
            costs = stab.costs(few).unionByName(walk.costs(few).withColumnRenamed("ticks_walked", "nodes_visited"))
            sizes["costs_handoff"] = {r["method"]: [r["n"], r["x"]] for r in costs.groupBy("method").agg(F.avg("nodes_visited").alias("n"), F.avg("points_examined").alias("x")).collect()}
    # Core methods on the whole hand-off graph, its hours taken six at a time; k about 10 and 30 % of the greatest at sf0.1.
    ticks = T_MAX["handoff"] // 6
    core = stored(graph.coarsen(tables.graph(spark, d, "handoff"), T_MAX["handoff"], ticks), "edges")
    both, k = [9, 27], 27
    times = run("build_core_times", lambda: stored(links.core_times(core, both, ticks, 2 * cpus), "times"))
    hub = run("build_core_forest", lambda: stored(forest.expire(links.core_links_hub(times)), "forest"))
    stab = run("build_core_stab", lambda: StabTreeIndex.build(hub, ticks))
    windows_ = run("build_core_window", lambda: baselines.CoreWindowIndex.build(times, both))
    kq = stored(graph.uniform_windows(spark, 200, ticks).withColumn("k", F.lit(k)), "windows")
    run("query_core_stab", lambda: stab.probe(kq).select("qid", "v").distinct().count())
    run("query_core_time", lambda: baselines.CoreTimeIndex(times).members(kq).count())
    run("query_core_window", lambda: windows_.members(kq).count())
    few = kq.limit(20)
    run("query_core_online_20", lambda: baselines.online_scan(core, KCore(None), few).count())
    sizes["core_handoff"] = {"ks": both, "times": times.count(), "links": hub.count(), "windows": windows_.rows.count()}
    print(json.dumps({"metric": "historical_cohesion_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(d), "sizes": sizes}))


if __name__ == "__main__":
    main()
