"""Headline queries at ``$BENCH_SF_DIR`` on ``local[$BENCH_CPUS]``; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from curvemesh import catalog

NAMES = ["fig3_parts", "table1_fine", "table3", "table5", "spcv_1d", "table4", "link_load", "exchange_3d_levels", "exchange_3d_aggregated", "part_pieces", "mesh_lineitem", "box_query_lineitem", "matvec_1d", "matvec_2d", "pcg_single", "pcg_classic", "timestep_3", "stream_tumbling"]


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    catalog.QUERIES["scan_lineitem"](spark, sf_dir).collect()  # start-up is not counted
    seconds = {}
    for name in NAMES:
        began = time.time()
        catalog.QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.time() - began, 3)
    print(json.dumps({"metric": "total_query_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": sf_dir.rstrip("/").rsplit("/", 1)[-1].removeprefix("sf")}))


if __name__ == "__main__":
    main()
