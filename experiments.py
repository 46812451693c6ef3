"""Runs the timed experiments and prints their tables: ``python experiments.py [SF_DIR] [GRAPH...]``."""

from __future__ import annotations

import os
import sys

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)
os.environ["PYTHONPATH"] = os.pathsep.join([HERE, os.environ.get("PYTHONPATH", "")])


def main(sf: str = "/root/testdata/sf0.01", *graphs: str) -> None:
    from pyspark.sql import SparkSession

    from relgraph import workloads
    from relgraph.sources.folders import ensure_checkpoint_dir

    spark = (
        SparkSession.builder.master(f"local[{os.environ.get('BENCH_CPUS', '8')}]").config("spark.driver.memory", "12g").config("spark.sql.shuffle.partitions", "8")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    ensure_checkpoint_dir(spark)
    systems = os.environ.get("SYSTEMS", "dp_random dp_mincut dp_minvol dp_mincut_cached typewise_random rfe_stp").split()
    kinds = os.environ.get("MODELS", "rgcn rgat hgt").split()
    print("| model | graph | system | seconds | sample | fetch | forward | backward | learnable update |\n| --- | --- | --- | --- | --- | --- | --- | --- | --- |")
    for kind, graph, system, seconds, shares in workloads.end_to_end(spark, sf, kinds, graphs or ("G1", "G2", "G3", "G4", "G5"), systems):
        print(f"| {kind} | {graph} | {system} | {seconds:.1f} | " + " | ".join(f"{100 * shares.get(s, 0):.0f} %" for s in ("sample", "fetch", "forward", "backward", "learnable_update")) + " |", flush=True)


if __name__ == "__main__":
    main(*sys.argv[1:])
