"""Headline queries on $BENCH_SF_DIR with local[$BENCH_CPUS]; one JSON line on standard output.

Accuracy and build figures against the published ones go to standard error
with --report.
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession, functions as F

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
HEADLINE = [
    "est_w1", "syn_meta_orders_md5", "syn_one_scan_lineitem", "syn_rows_lineitem_partkey", "syn_merge_lineitem", "multi_targets_lineitem",
    "composite_part_supp", "join_replace_fact", "join_fk_synopsis", "maintain_insert", "maintain_delete_capped", "report_sessions_exact",
    "report_sessions_syn", "report_hour_exact", "report_hour_syn", "cmp_w1", "cmp_w3", "cmp_w5", "cmp_w7", "cmp_w8", "base_gee_ae", "op_distinct_several",
]


def session() -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "8g")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def run(df) -> float:
    began = time.time()
    df.write.format("noop").mode("overwrite").save()
    return time.time() - began


def stored_report(spark) -> dict[str, float]:
    """Seconds for the hourly report: exact from all events, and from a stored synopsis of a twentieth of them."""
    import tempfile

    from dvq.functions.hashing import LevelHash
    from dvq.operators import build, reports
    from dvq.sources import store, tables

    base = tempfile.mkdtemp(prefix="dvq-bench-")
    events = store.snapshot(reports.sessions(tables.table(spark, SF, "events")), f"{base}/events")
    n = events.count()
    began = time.time()
    syn = store.save(build.two_phase(events, "session", n // 20, 25, LevelHash.md5_60(1), ["event_id"]), f"{base}/synopsis")
    out = {"report_synopsis_build": time.time() - began}
    exact = reports.time_of_day(events)
    fast = reports.time_of_day(syn.rows, syn.scale)
    out |= {"report_hour_stored_exact": run(exact), "report_hour_stored_synopsis": run(fast)}
    both = exact.withColumnRenamed("value", "exact").join(fast.withColumnRenamed("value", "estimate"), ["hour", "field"])
    mean = both.agg(F.avg(F.abs(F.col("estimate") - F.col("exact")) / F.col("exact"))).first()[0]
    print(json.dumps({"hourly report": {"rows": n, "synopsis rows": syn.rows.count(), "mean relative error": round(mean or 0, 4)}}), file=sys.stderr)
    return out


def accuracy(spark) -> None:
    """Mean ratio errors of all methods, seven seeds each, to standard error."""
    from dvq.plans import workloads

    for name in ("w1", "w3", "w5", "w7", "w8", "w9a"):
        for r in workloads.summary(spark, SF, workloads.ALL[name]).orderBy("pred", "B", "method").collect():
            print(json.dumps({"workload": name} | r.asDict()), file=sys.stderr)
    for z in (0.0, 0.5, 1.0, 1.5, 2.0, 2.5, 3.0, 4.0):
        w = workloads.Workload(f"zipf{z:g}", workloads.ranged(1_000_000, z, 50_000), "", "v", ("id",), sizes=(workloads.Size(rows=10_000, cap=100),))
        for r in workloads.summary(spark, SF, w).orderBy("method").collect():
            print(json.dumps({"workload": w.name} | r.asDict()), file=sys.stderr)


def main() -> None:
    from dvq import registry

    spark, queries, seconds = session(), registry.queries(), {}
    run(queries["op_scan_pruned"](spark, SF))  # warm
    for name in HEADLINE:
        began = time.time()
        run(queries[name](spark, SF))
        seconds[name] = round(time.time() - began, 3)
    seconds |= {k: round(v, 3) for k, v in stored_report(spark).items()}
    if "--report" in sys.argv:
        accuracy(spark)
    print(json.dumps({"metric": "headline_queries_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": SF.rstrip("/").rsplit("sf", 1)[-1]}))
    spark.stop()


if __name__ == "__main__":
    main()
