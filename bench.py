"""Headline queries, timed: one JSON line. The routed family runs on published views, as a serving session would."""

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))


def main() -> None:
    from pyspark.sql import SparkSession

    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("OFF")
    from cubeserve import registry
    from cubeserve.operators import cubes
    from cubeserve.plans import baselines, route, workload
    from cubeserve.plans.spec import QuerySpec
    from cubeserve.queries import measuring, routing

    def timed(f) -> float:
        t = time.perf_counter()
        f().write.format("noop").mode("overwrite").save()
        return time.perf_counter() - t

    out: dict = {}
    for name in ("sales_wide_rollup", "dedup_any_w7", "dedup_kept_w7", "reconcile_recent_w7", "cube_supplier_month", "shared_grouping_sets", "shared_lattice", "shared_independent", "exact_views_small", "delta_equals_full", "stream_tumbling", "coverage_curve"):
        began = time.perf_counter()
        registry.QUERIES[name](spark, sf_dir).count()  # code and caches warm
        if name == "delta_equals_full":  # three iterations with their histories; the warm figure only reads their view
            out["three_iterations_cold"] = round(time.perf_counter() - began, 3)
        out[name] = round(min(timed(lambda: registry.QUERIES[name](spark, sf_dir)) for _ in range(2)), 3)

    catalog = routing.serving(spark, sf_dir, *cubes.SERVED)
    views = routing.metas(spark, sf_dir)
    whole_cube = catalog.read("cube_supplier")  # the baseline's: from storage, no pruning by shards
    baselines.cache_hot(catalog, list(cubes.SERVED), 512 << 20)
    latencies, measure = [], baselines.Meter(spark)
    for m in range(1, 11):
        spec = routing.family_spec(m)
        routed = lambda: routing.answer(spark, sf_dir, spec)[1]  # noqa: E731, B023
        whole = lambda: route.aggregate(whole_cube, spec, "period")  # noqa: E731, B023
        raw = lambda: route.raw_plan(spec, routing.sales_wide(spark, sf_dir))  # noqa: E731, B023
        if m in (1, 5, 10):
            for kind, f in (("routed", routed), ("cube_scan", whole), ("raw", raw)):
                f().collect()
                ms, cpu = min(measure.run(f) for _ in range(3))
                out[f"family_{kind}_{m}m"], out[f"machine_ms_{kind}_{m}m"] = round(ms / 1000, 4), round(cpu / int(cpus), 2)
    runs = 3
    for k in range(runs + 1):  # the first one warms up
        for t, (_, columns, _, _) in workload.TEMPLATES.items():
            spec = QuerySpec(columns, routing.LINES, (), "1996-01-01", "1997-01-01")
            began = time.perf_counter()
            name, answer = routing.answer(spark, sf_dir, spec)
            answer.collect()
            if k:
                latencies.append((t, name, (time.perf_counter() - began) * 1000))
    weights = {t: n for t, n in ((r.template_id, r.n) for r in workload.templates(routing.log_of(spark, sf_dir)).collect())}
    samples = baselines.measured(spark, [(t, r, ms, weights.get(t, 0)) for t, r, ms in latencies])
    rank = measuring.nearest_rank(samples).first()
    out["trace_median"], out["trace_p99"], out["trace_max"] = (round(x / 1000, 4) for x in (rank.median, rank.p99, rank.slowest))
    raw = sum(weights.get(t, 0) for t, r, _ in latencies if r == "raw") / max(1, sum(weights.get(t, 0) for t, _, _ in latencies))
    out["trace_share_by_raw_route"] = round(raw, 4)
    # queries over several shards, from storage: through one reader (predecessor) and shard by shard
    two = {"one_reader": [], "by_shards": []}
    view = next(v for v in views if v.name == "cube_supplier")
    for k in range(3):
        for m in (2, 6, 10):
            for kind, f in (("one_reader", baselines.shared_storage_answer), ("by_shards", baselines.sharded_answer)):
                ms, _ = measure.run(lambda: f(routing.family_spec(m), catalog, view))  # noqa: B023
                if k:
                    two[kind].append(ms)
    for kind, x in two.items():
        x.sort()
        out[f"multi_shard_{kind}_head"], out[f"multi_shard_{kind}_median"], out[f"multi_shard_{kind}_tail"] = (round(x[int(p * (len(x) - 1))] / 1000, 4) for p in (0.1, 0.5, 1))
    for s, seconds in baselines.load_scenarios(spark, routing.sales_wide(spark, sf_dir)).items():
        out[f"load_{s}"], out[f"load_one_node_{s}"] = (round(x, 3) for x in seconds)
    print(json.dumps({"metric": "routed 10-month family query, warm", "value": out["family_routed_10m"], "unit": "sec", "queries": out, "sf": sf_dir.rsplit("sf", 1)[-1]}), flush=True)
    spark.stop()


if __name__ == "__main__":
    main()
