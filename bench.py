"""Headline queries on $BENCH_SF_DIR (default /root/testdata/sf0.1) with local[$BENCH_CPUS]; prints one JSON line. More, for the README: ``python bench.py --experiments``."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

HEADLINE = [
    "histogram_horizon", "histogram_replay", "cell_status", "cell_status_workload", "exact_regions", "exact_regions_lineitem", "refine_area_tile", "coef_grid", "coef_replay", "bnb_regions", "grid_regions",
    "accuracy_hist", "accuracy_cheb", "dense_squares", "cost_model", "point_density_probe_40", "block_range_query", "regions_members",
]


def session() -> SparkSession:
    cpus = os.environ.get("BENCH_CPUS", str(os.cpu_count() or 4))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").config("spark.log.level", "ERROR").getOrCreate()
    )
    return spark


def experiments(spark: SparkSession, sf_dir: str) -> None:
    from densefield.plans import experiments as x
    from densefield.sources.carriers import carrier

    objs = carrier(spark, sf_dir, "orders").cache()
    n = objs.count()
    print(f"{n} objects")
    for l in (40_000, 60_000):
        for r in (r for rel in (1, 2, 3, 4, 5) for r in x.accuracy_sweep(objs, n, l, rels=(rel,)).collect()):
            print(f"l {l // 1000} rel {r.rel:g} {r.method}: r_fp {r.r_fp:.3f} r_fn {r.r_fn:.3f}")
    x.search_cost(objs, n, rels=(3,))
    for r in x.search_cost(objs, n):
        print({k: round(v, 3) for k, v in r.items()})
    for r in x.total_cost(objs, n):
        print({k: round(v, 3) for k, v in r.items()})
    print({k: v if k == "updates" else f"{v * 1e6:.0f} us" for k, v in x.update_cost(carrier(spark, sf_dir, "events")).items()})


def main() -> None:
    sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
    from densefield import queries as registry

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = session()
    if "--experiments" in sys.argv:
        return experiments(spark, sf_dir)
    found = registry.queries()
    found["cell_status"](spark, sf_dir).write.format("noop").mode("overwrite").save()  # compiles and warms up
    took = {}
    for name in HEADLINE:
        start = time.perf_counter()
        found[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        took[name] = round(time.perf_counter() - start, 3)
    print(json.dumps({"metric": "headline_queries_total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf_dir.rstrip("/"))}))


if __name__ == "__main__":
    main()
