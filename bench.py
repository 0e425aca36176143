"""Headline runs; prints one JSON line.

BENCH_SF_DIR (default /root/testdata/sf0.1), BENCH_CPUS (default 8), BENCH_QUERIES (default 500).
Besides seconds per run it reports, per set and method, mean distances per query, the share of
the set measured: the counts the reference argues with.  workloads.py has the full comparisons.
"""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    from focal import workloads
    from focal.operators import box_index, coords, costs, dimension, foci, scan
    from focal.sources import datasets as D
    from focal.sources.store import saved

    sf, cpus, n_queries = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8"), int(os.environ.get("BENCH_QUERIES", "500"))
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", "8g").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    seconds, measures = {}, {}

    def timed(name, make):
        began = time.perf_counter()
        out = make()
        seconds[name] = round(time.perf_counter() - began, 3)
        return out

    def run(name, search, q, n, counted=True):
        timed(name, lambda: costs.seconds(search.rows))
        if counted:
            mean = costs.distances(search, q).agg(F.avg("distances")).first()[0]
            measures[name] = {"distances": round(mean, 1), "share": round(mean / n, 5)}
        else:
            measures[name] = {"distances": n, "share": 1.0}

    for label, m, radii, k in (("words_en", 7, (1.0, 2.0), 5), ("item4", 5, (0.05, 0.13), 10)):
        os_ = timed(f"{label}_load", lambda: workloads.load(spark, sf, label))
        n = os_.df.count()
        q = saved(D.centers(os_, n_queries if label == "words_en" else max(20, n_queries // 10)))
        c = timed(f"{label}_foci_and_coords", lambda: coords.compute(os_, foci.hull(os_, m, sample=0.10)).stored())
        box = timed(f"{label}_box_build", lambda: box_index.build(c, cap=512))
        for r in radii:
            run(f"{label}_range_{r:g}_plain", scan.plain_range(os_, q, r), q, n, False)
            run(f"{label}_range_{r:g}_focal", scan.focal_range(c, q, r), q, n)
        run(f"{label}_range_{radii[0]:g}_box", box.range(q, radii[0]), q, n)
        run(f"{label}_knn_{k}_plain", scan.plain_knn(os_, q, k), q, n, False)
        run(f"{label}_knn_{k}_box", box.knn(q, k), q, n)
    fit = timed("dimension_vec16", lambda: dimension.pairs(D.vec16(spark, sf), 1000))
    measures["dimension_vec16"] = {"d2": round(fit.d2, 3), "m_min": dimension.foci_min(fit.d2)}
    print(json.dumps({"metric": "metric search headline runs", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": sf, "measures": measures}))
    spark.stop()


if __name__ == "__main__":
    main()
