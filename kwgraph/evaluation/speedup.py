"""Speed-up over core counts: python -m kwgraph.evaluation.speedup [QUERY [SF_DIR [CORES ...]]]; one process per core count."""

from __future__ import annotations

import json
import subprocess
import sys

ONE = """
import sys, time
from pyspark.sql import SparkSession
spark = SparkSession.builder.master(f"local[{sys.argv[3]}]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", sys.argv[3]).getOrCreate()
spark.sparkContext.setLogLevel("ERROR")
from kwgraph.plans import QUERIES
run = lambda: QUERIES[sys.argv[1]](spark, sys.argv[2]).write.format("noop").mode("overwrite").save()
run()
began = time.perf_counter()
run()
print("SECONDS", time.perf_counter() - began)
"""


def run(query: str, sf_dir: str, cores: list[int]) -> list[dict]:
    """cores, seconds of the second run, speed-up against the first core count."""
    rows: list[dict] = []
    for c in cores:
        out = subprocess.run([sys.executable, "-c", ONE, query, sf_dir, str(c)], capture_output=True, text=True, timeout=1800, check=True).stdout
        seconds = float(out.split("SECONDS")[-1])
        rows.append({"cores": c, "seconds": round(seconds, 2), "speedup": round((rows[0]["seconds"] if rows else seconds) / seconds, 2)})
    return rows


if __name__ == "__main__":
    args = sys.argv[1:]
    for row in run(args[0] if args else "m97_edge_strength", args[1] if len(args) > 1 else "/root/testdata/sf0.1", [int(x) for x in args[2:]] or [1, 2, 4]):
        print(json.dumps(row))
