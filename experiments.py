"""Experiments that are too long for a query: python experiments.py [sizes...] prints one JSON line per row."""

from __future__ import annotations

import json
import os
import sys

from pyspark.sql import SparkSession


def main(sizes: tuple[int, ...]) -> None:
    from planreuse.queries_more import scalability_rows

    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("experiments").config("spark.sql.shuffle.partitions", cpus).config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "4g")).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    for n in sizes:
        for row in scalability_rows(spark, (n,), runs=3 if n <= 10_000 else 1):
            print(json.dumps(dict(zip(("fragments", "method", "gain", "ms"), row, strict=True))), flush=True)


if __name__ == "__main__":
    main(tuple(map(int, sys.argv[1:])) or (100, 500, 2000, 10_000, 50_000))
