"""Headline measurements at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("dagview-bench").config("spark.driver.memory", "12g")
        .config("spark.sql.shuffle.partitions", cpus).config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from dagview import queries as Q
    from dagview import workloads as WL

    q: dict[str, float] = {}
    world = WL.build(*Q.MAKE["order"](spark, sf_dir))
    q |= {k: round(v, 2) for k, v in world.s.items()}
    rows = []
    for cls in ("W1", "W2", "W3"):
        for kind in ("delete", "insert"):
            got = WL.run_class(world, cls, kind, int(os.environ.get("BENCH_OPS", "2")))
            rows += got
            # Only updates that have a translation are timed.
            done = [r for r in got if r["status"] == "done"]
            for part in ("xpath", "translate", "maintain"):
                q[f"{cls.lower()}_{kind}_{part}"] = round(sum(r[f"ms_{part}"] for r in done) / max(1, len(done)) / 1000, 3)
    mean = lambda kind: sum(q[f"w{i}_{kind}_maintain"] for i in (1, 2, 3)) / 3
    again = q["recompute_l"] + q["recompute_m"]
    extra = {
        "incremental_insert_s": round(mean("insert"), 3), "incremental_delete_s": round(mean("delete"), 3),
        "recompute_over_insert": round(again / mean("insert"), 1), "recompute_over_delete": round(again / mean("delete"), 1), "sat_rate": WL.sat_rate(rows),
    }
    if os.environ.get("BENCH_SWEEPS"):
        # Growth with the size of the base, and the ways there are to answer the same question: long, so on request.
        extra["slopes"] = [list(x) for x in WL.slopes(WL.scaling(spark, sf_dir, int(os.environ.get("BENCH_OPS", "2"))))]
        extra["ablations"] = [list(r) for r in WL.QUERIES["ablations"](spark, sf_dir).collect()]
    small = os.path.join(os.path.dirname(sf_dir.rstrip("/")), "sf0.01")
    if os.path.isdir(small) and os.path.basename(sf_dir.rstrip("/")) != "sf0.01":
        # The advantage of incremental maintenance at a tenth of the size, for its growth.
        r = WL.QUERIES["measures_incremental"](spark, small).first()
        extra["recompute_over_insert_sf0.01"], extra["recompute_over_delete_sf0.01"] = round(r["over_insertion"], 1), round(r["over_deletion"], 1)
    for name in ("xpath_r", "roundtrip_delete"):
        t0 = time.perf_counter()
        Q.QUERIES[name](spark, sf_dir).collect()
        q[name] = round(time.perf_counter() - t0, 2)
    try:
        from dagview.llm import queries as L
    except ImportError:
        L = None
    if L is not None:
        for name in ("op2_pu_toxicity", "op3_bpe_roundtrip", "op6_quality_rules", "op8_token_records", "op9_benchmark_leaks", "op10_near_duplicates"):
            t0 = time.perf_counter()
            L.queries()[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
            q[name] = round(time.perf_counter() - t0, 2)
    print(json.dumps({"metric": "headline_total", "value": round(sum(q.values()), 2), "unit": "sec", "queries": q, "sf": os.path.basename(sf_dir.rstrip("/")), **extra}))
    spark.stop()


if __name__ == "__main__":
    main()
