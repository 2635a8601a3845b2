"""Runs the experiment tables and prints them: python experiments.py [SF_DIR [NAME...]]."""

from __future__ import annotations

import os
import sys
from pathlib import Path

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"


def main(args: list[str]) -> None:
    from pyspark.sql import SparkSession

    from spacejoin.plans import workloads

    spark = (
        SparkSession.builder.master("local[8]")
        .config("spark.sql.shuffle.partitions", "8")
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    sf_dir = args[0] if args else "/root/testdata/sf0.01"
    for name in args[1:] or [*workloads.ALL, "simulation"]:
        print(f"## {name}")
        table = workloads.simulation(spark) if name == "simulation" else workloads.ALL[name](spark, sf_dir)
        for r in table.collect():
            print(f"{r['run']:10} {r['metric']:22} {r['value']:.6g}  {dict(r['config'])}")


if __name__ == "__main__":
    main(sys.argv[1:])
