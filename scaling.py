"""Strong scaling: the same work on 1, 2 and 4 threads, each in a process of its own. Prints one JSON line.

Half of the purchase ratings, rank 60, lambda 1e-4, to the stop at a change of the objective by less than a
fiftieth; BENCH_SF_DIR names the tables.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys

from mfblocks.plans.cost import speedup


def one(threads: int, sf_dir: str) -> None:
    from pyspark.sql import SparkSession

    from mfblocks.session import ship
    from mfblocks.sources import ratings as R
    from mfblocks.storage import generation
    from mfblocks.workloads import timed, to_the_stop

    spark = SparkSession.builder.master(f"local[{threads}]").config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "8").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    ship(spark)
    r = generation(R.subset(R.buy(spark, sf_dir), 50), "half")
    timed(r, 4, rounds=1, lam=1e-4)  # code is compiled once
    found = {s: to_the_stop(r, 60, eps=0.02, lam=1e-4, solver=s, user_blocks=8, item_blocks=8)[-1][1] for s in ("exact", "ccd")}
    print("RESULT", json.dumps(found))


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    if len(sys.argv) > 1:
        return one(int(sys.argv[1]), sf_dir)
    seconds = {}
    for p in (1, 2, 4):
        env = os.environ | {"OPENBLAS_NUM_THREADS": "1", "PYTHONPATH": os.path.dirname(os.path.abspath(__file__))}
        out = subprocess.run([sys.executable, __file__, str(p)], capture_output=True, text=True, env=env, check=True).stdout
        seconds[p] = json.loads(out.rpartition("RESULT")[2])
    print(json.dumps({"seconds": seconds, "speedup": {s: speedup({p: x[s] for p, x in seconds.items()}) for s in ("exact", "ccd")}}))


if __name__ == "__main__":
    main()
