"""Times the headline queries and prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = (
        SparkSession.builder.master(f"local[{os.environ.get('BENCH_CPUS', '8')}]")
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.sql.shuffle.partitions", "16")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from shapematch import baselines, measures, search, series, workloads
    from shapematch.index_pack import build_packed
    from shapematch.plans import settle

    times: dict[str, float] = {}

    def timed(name, f):
        begin = time.time()
        out = f()
        times[name] = round(time.time() - begin, 3)
        return out

    walk = timed("series_walk", lambda: settle(series.supplier_walk(spark, sf)))
    queries = settle(workloads.planted(walk, 32, range(100)))
    index = timed("build_packed", lambda: build_packed(walk, 32))
    pages = measures.scan_pages(walk).first()["pages"]
    facts = {"scan_pages": pages}
    for eps in (0.0, 25e3, 95e3):
        q = queries.withColumn("eps", F.lit(eps))
        tag = f"{int(eps / 1000)}k"
        n = timed(f"scan_{tag}", lambda q=q: baselines.scan_search(walk, q, 32, "arrow").count())
        m = timed(f"slab_{tag}", lambda q=q: search.range_search(index, q).count())
        assert n == m, (eps, n, m)
        facts[f"matches_{tag}"] = n
    timed("spheres_25k", lambda: search.range_search(index, queries.withColumn("eps", F.lit(25e3)), method="spheres").count())
    timed("knn_10", lambda: search.knn(index, queries.limit(10), 10).count())
    total = round(sum(times.values()), 3)
    print(json.dumps({"metric": "headline_total", "value": total, "unit": "sec", "queries": times, "sf": float(sf.rstrip("/").rsplit("sf", 1)[-1]), "facts": facts}))
    sys.stdout.flush()


if __name__ == "__main__":
    main()
