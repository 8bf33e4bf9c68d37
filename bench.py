"""Times the headline queries and prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", "12g")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from ordermine.operators import greedy, robustness, significance, strict, synth
    from ordermine.sources.matrices import matrix, normalise
    from ordermine.storage import save

    times: dict[str, float] = {}
    facts: dict = {}

    def timed(name: str, run):
        began = time.time()
        out = run()
        times[name] = round(time.time() - began, 3)
        return out

    def rows(df) -> int:
        return df.count()

    spark.range(1000).groupBy("id").count().count()  # code paths warm up
    m = timed("matrix", lambda: save(normalise(matrix(spark, SF_DIR, "supp_month"))))
    least = max(2, m.count() // 12)
    x = timed("phase1_strict", lambda: strict.mine(m, least, 4))
    facts["strict_clusters"] = rows(x.clusters)
    for strategy in ("occurrence", "bitwords", "two_pass"):
        timed(f"phase1_{strategy}", lambda s=strategy: rows(strict.mine(m, least, 4, strategy=s).clusters))

    def cell(name: str, mined, ranks, levels: int, **options) -> float:
        """One cell of runtime by groups: wall seconds, and the kernels' own, in all and of the slowest group of each level."""
        began = time.time()
        r = greedy.hierarchy(mined, ranks, levels=levels, **options)
        n, wall = rows(r.clusters), time.time() - began
        sums = r.metrics.agg({"overlap_tests": "sum", "merge_tests": "sum", "kernel_seconds": "sum", "slowest_seconds": "sum"}).first().asDict()
        facts[f"{name}_groups_{2**levels}"] = {"clusters": n, "wall_seconds": round(wall, 2), **{k[4:-1]: round(v, 2) for k, v in sorted(sums.items())}}
        return round(wall, 3)

    for levels in range(7):
        wall = cell("phase2", x, m, levels)
        if levels in (0, 3, 6):  # the others are in the facts only
            times[f"phase2_groups_{2**levels}"] = wall
    times["phase2_no_prefilter_64"] = cell("phase2_no_prefilter", x, m, 6, prefilter=False)
    # The published size and thresholds: 799 objects, 18 attributes, at least 60 objects and 5 attributes.
    p = save(normalise(synth.literal(spark).select("object_id", "vals")))
    planted = strict.mine(p, 60, 5, strategy="bitwords")
    facts["planted_strict_clusters"] = rows(planted.clusters)
    for levels in (0, 3, 6):
        cell("planted", planted, p, levels)
    cell("planted_no_prefilter", planted, p, 6, prefilter=False)
    for stop in (4, 2):
        r = timed(f"phase2_stop_{stop}", lambda s=stop: greedy.hierarchy(x, m, levels=6, stop_groups=s))
        facts[f"tolerant_stop_{stop}"] = rows(r.clusters)
    timed("fisher_region", lambda: rows(significance.fisher(x.members, significance.categories(spark, SF_DIR, "region"), m)))

    def turning():
        t = save(synth.trials(spark, 1000))
        points = robustness.strict_turning_points(t).unionByName(robustness.tolerant_turning_points(t))
        return robustness.gap(points).first()

    lead = timed("robustness_1000", turning)
    facts |= {"strict_lg_sigma": round(lead["strict_lg"], 3), "tolerant_lg_sigma": round(lead["tolerant_lg"], 3)}

    try:
        from ordermine.llm import queries as documents
    except ImportError:
        documents = None
    for name, query in documents.QUERIES.items() if documents else ():
        timed(name, lambda q=query: q(spark, SF_DIR).write.format("noop").mode("overwrite").save())
    print(
        json.dumps(
            {"metric": "total_seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "facts": facts, "sf": os.path.basename(SF_DIR.rstrip("/"))}
        ),
        flush=True,
    )


if __name__ == "__main__":
    main()
