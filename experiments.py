"""Runs the timed experiments and stores their rows: python experiments.py OUT.json [SF_DIR] [REPEATS] [SECONDS] [NAMES].

NAMES: E2 E3 E4 E5 E9 (comma-separated, in the order to run). Rows measured when SECONDS are over are stored; the rest is
left out and named in the file. Ten repeats, as the published means have, are the default.
"""

import json
import os
import sys
import time

from pyspark.sql import SparkSession

from varietywin.plans import workloads

FIELDS = [f.split()[0] for f in workloads.RUN_SCHEMA.split(", ")]


def main(out: str, sf_dir: str = "/root/testdata/sf0.01", repeats: str = "10", seconds: str = "36000", names: str = "E2,E9,E3,E4,E5") -> None:
    cpus = os.environ.get("BENCH_CPUS", "8")
    builder = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false")
    spark = builder.config("spark.driver.memory", "12g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    n, end = int(repeats), time.monotonic() + float(seconds)
    runs = {
        "E2": lambda: workloads.by_dataset(spark, sf_dir, n),
        "E3": lambda: workloads.by_size(spark, sf_dir, "orders", n),
        "E4": lambda: workloads.by_labels(spark, sf_dir, n),
        "E5": lambda: workloads.by_delta(spark, sf_dir, "orders", n),
        "E9": lambda: workloads.by_scale(spark, "/root/testdata/sf0.1", (1, 5, 10), n, ("striped", "kernel")),
    }
    rows, cut = [], []
    for name in names.split(","):
        for row in runs[name]():
            rows.append(dict(zip(FIELDS, row)))
            with open(out, "w") as f:
                json.dump({"sf_dir": sf_dir, "cpus": cpus, "repeats": n, "cut_short": cut, "rows": rows}, f, indent=1)
            if time.monotonic() > end:
                cut.append(name)
                break
    with open(out, "w") as f:
        json.dump({"sf_dir": sf_dir, "cpus": cpus, "repeats": n, "cut_short": cut, "rows": rows}, f, indent=1)
    spark.stop()


if __name__ == "__main__":
    main(*sys.argv[1:])
