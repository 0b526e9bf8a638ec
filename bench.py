"""Headline workloads; prints one JSON line. BENCH_SF_DIR and BENCH_CPUS choose the tables and the cores."""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))


#: The four workloads, and what they are called in names.
KINDS = (("U", "U"), ("Z", "Z"), ("U+", "Uplus"), ("Z+", "Zplus"))


def main() -> None:
    from pyspark.sql import SparkSession

    from agglib import metrics, workloads
    from agglib import queries as Q
    from agglib.operators import baselines, ml
    from agglib.plans.query import Query

    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    extra: dict[str, float] = {}
    begun = time.perf_counter()

    def timed(name, f):
        t = time.perf_counter()
        out = f()
        seconds[name] = round(time.perf_counter() - t, 3)
        print(f"{time.perf_counter() - begun:7.1f} {name} {seconds[name]}", file=sys.stderr, flush=True)
        return out

    done = lambda df: df.write.format("noop").mode("overwrite").save()
    timed("register_lineitem", lambda: Q.engine(spark, sf_dir, "lineitem"))
    done(Q.engine(spark, sf_dir, "lineitem").query_batch(workloads.make("U", 6000, Q.LINE, 5), "online"))  # code is compiled
    n = 2000
    for kind, label in KINDS:
        e = Q.engine(spark, sf_dir, "lineitem")
        qs = workloads.make(kind, e.rows, Q.LINE, n)
        timed(f"{label}_online_{n}", lambda e=e, qs=qs: done(e.query_batch(qs, "online")))
        e = Q.engine(spark, sf_dir, "lineitem")
        timed(f"{label}_build_offline", lambda e=e: e.build_offline(workloads.STATS, Q.LINE))
        timed(f"{label}_offline_{n}", lambda e=e, qs=qs: done(e.query_batch(qs, "offline")))
        reads = {}
        for mode in ("scan", "online", "offline", "speculative"):
            x = Q.engine(spark, sf_dir, "lineitem")
            if mode == "offline":
                for k in x.keys_of(workloads.STATS, Q.LINE):
                    x.catalog.covered(k).add(0, x.full_chunks)
            reads[mode] = metrics.access_of(x, qs, mode).rows
        for mode in ("online", "offline", "speculative"):
            for at in (100, n):
                extra[f"{label}_reads_scan_over_{mode}_{at}"] = round(sum(reads["scan"][:at]) / max(1, sum(reads[mode][:at])), 2)
    # No reuse: a scan for each query, over a base that is hot in memory; measured on a few queries, given for 2000.
    e = Q.engine(spark, sf_dir, "lineitem")
    hot = baselines.cached_scan(e)
    hot.query(workloads.make("U", e.rows, Q.LINE, 1)[0])
    for kind, label in KINDS:
        count = 40 if kind == "U" else 10
        some = workloads.make(kind, e.rows, Q.LINE, count)
        timed(f"{label}_scan_only_{count}", lambda some=some: [hot.query(q) for q in some])
        extra[f"{label}_scan_only_{n}_extrapolated"] = round(seconds[f"{label}_scan_only_{count}"] * n / count, 1)
        for mode in ("offline", "online"):
            extra[f"{label}_{mode}_batch_over_single_scans"] = round(extra[f"{label}_scan_only_{n}_extrapolated"] / seconds[f"{label}_{mode}_{n}"], 1)
    hot.base.unpersist()
    # One query after the other on an empty library, each its own Spark jobs.
    e = Q.engine(spark, sf_dir, "lineitem")
    single = metrics.Timer()
    timed("U_single_online_20", lambda: [single.run(e.query, q, "online") for q in workloads.make("U", e.rows, Q.LINE, 20)])
    extra["U_single_first_seconds"] = round(single.seconds[0], 3)
    extra["U_single_mean_of_last_10"] = round(single.running(10)[-1], 3)
    # One query at a time with nodes at the driver: chunk-aligned ranges need no Spark job.
    e.build_offline(workloads.STATS, Q.LINE)
    e.load_hot()
    w = e.width
    aligned = [Query(q.cols, q.lo // w * w, q.hi // w * w, q.stat, q.query_id) for q in workloads.make("U", e.rows, Q.LINE, 500)]
    timed("driver_nodes_500", lambda: [e.query(q, "offline") for q in aligned])
    extra["driver_nodes_ms_a_query"] = round(1000 * seconds["driver_nodes_500"] / 500, 3)
    g = Q.engine(spark, sf_dir, "embeddings", width=8)
    timed("ml_regress_2016_pairs_cold", lambda: done(ml.regress_all_pairs(g, Q.DIMS)))
    timed("ml_correlate_2016_pairs_warm", lambda: done(ml.similarity_all_pairs(g, Q.DIMS)))
    b = Q.engine(spark, sf_dir, "embeddings_by_label", width=8)
    ranges = Q._ranges_of(b, "label", str)
    timed("ml_gnb_64_columns", lambda: done(ml.train_gnb(b, ranges, Q.DIMS)))
    print(json.dumps({"metric": "reuse workloads, total", "value": round(sum(seconds.values()), 2), "unit": "sec", "queries": seconds, "sf": os.path.basename(sf_dir).removeprefix("sf"), "measures": extra}))


if __name__ == "__main__":
    main()
