"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

import json
import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))
os.environ["PYTHONPATH"] = f"{Path(__file__).resolve().parent}:{os.environ.get('PYTHONPATH', '')}"

from pyspark.sql import SparkSession  # noqa: E402

from annlake.plans import bench_points  # noqa: E402


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    took, notes = {}, {}
    for name, run in bench_points.QUERIES.items():
        began = time.time()
        rows = run(spark, sf).collect()  # a row per point and mode
        took[name] = round(time.time() - began, 2)
        notes[name] = [r.asDict() for r in rows]
    out = {"metric": "total_query_time", "value": round(sum(took.values()), 2), "unit": "sec", "queries": took, "sf": sf.rsplit("sf", 1)[-1], "results": notes}
    print(json.dumps(out, default=str))
    spark.stop()


if __name__ == "__main__":
    main()
