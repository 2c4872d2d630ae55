"""Measured runs of the experiment workloads: python experiments.py [folder of tables] [queries a set]."""

from __future__ import annotations

import sys


def main() -> None:
    from pyspark.sql import SparkSession

    from farcell.plans import meter, workloads
    from farcell.plans.methods import query_points
    from farcell.sources.points import load_points

    sf = sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.01"
    n = int(sys.argv[2]) if len(sys.argv) > 2 else 6
    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    sites = query_points(n) + [(1000 + i, x, y) for i, (x, y) in enumerate(((0, 0), (100_000, 100_000), (0, 100_000), (-20_000, 50_000)))]
    for name in ("PT_ORDERS", "PT_CLUST"):
        meter.summary(workloads.measured(spark, load_points(spark, sf, name), name, sites, brute=3)).orderBy("run", "algo").show(truncate=False)
    for name in ("PT_ORDERS", "PT_CLUST"):
        meter.summary(workloads.measured_upkeep(spark, sf, name)).orderBy("run", "algo").show(truncate=False)
    workloads.measured_two_colours(spark, sf).show()


if __name__ == "__main__":
    main()
