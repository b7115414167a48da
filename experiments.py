"""The paper-scale experiments on the given tables: one JSON line per experiment, with its figures.

    python experiments.py [name ...]        # all, or some of EXPERIMENTS

BENCH_SF_DIR names the tables, BENCH_CPUS the threads. Seconds of a round are medians of three rounds.
"""

from __future__ import annotations

import json
import os
import sys

SOLVERS = {"exact": "block", "ccd": "descent"}


def rank_time(spark, sf_dir, W, R, keep) -> list:
    """Seconds of a round against the rank, both solvers, all purchase ratings."""
    r = keep(R.buy(spark, sf_dir), "buy")
    return [{"rank": k, name: round(W.timed(r, k, solver=s)[2], 2)} for k in (2, 5, 10, 20, 40, 60) for s, name in SOLVERS.items()]


def second_matrix(spark, sf_dir, W, R, keep) -> list:
    """The same at ranks 40 and 60 on the supply ratings, a matrix of many more items than users."""
    r = keep(R.supply(spark, sf_dir), "supply")
    return [{"rank": k, name: round(W.timed(r, k, solver=s)[2], 2)} for k in (40, 60) for s, name in SOLVERS.items()]


def ratings_time(spark, sf_dir, W, R, keep) -> list:
    """Seconds of a round against the share of ratings, rank 60, both solvers."""
    out = []
    for share in (12.5, 25.0, 50.0, 100.0):
        r = keep(R.subset(R.buy(spark, sf_dir), share), "subset")
        out += [{"share": share, "ratings": r.count(), name: round(W.timed(r, 60, solver=s)[2], 2)} for s, name in SOLVERS.items()]
    return out


def to_the_stop(spark, sf_dir, W, R, keep) -> list:
    """Rounds, seconds and objective until it changes by less than a hundredth, rank 60, both solvers; the trace with it."""
    r, out = keep(R.buy(spark, sf_dir), "buy"), []
    for s, name in SOLVERS.items():
        trace = W.to_the_stop(r, 60, solver=s)
        out.append({"solver": name, "rounds": trace[-1][0], "seconds": trace[-1][1], "objective": round(trace[-1][2], 1), "trace": [(t, round(o, 1)) for _, t, o in trace]})
    return out


def objective_by_rank(spark, sf_dir, W, R, keep) -> list:
    """The objective at the stop against the rank, both solvers."""
    r = keep(R.buy(spark, sf_dir), "buy")
    return [{"rank": k, "solver": name, "objective": round(W.to_the_stop(r, k, solver=s)[-1][2], 1)} for k in (2, 5, 10, 20, 40) for s, name in SOLVERS.items()]


def ten_rounds(spark, sf_dir, W, R, keep) -> list:
    """Rank 10, ten rounds: seconds of preparation, of a round, and in all."""
    r = keep(R.buy(spark, sf_dir), "buy")
    m, prepare, each = W.timed(r, 10, rounds=10)
    return [{"prepare": round(prepare, 2), "round": round(each, 2), "total": round(prepare + sum(t["sec"] for t in m.trace), 2), "objective": round(m.trace[-1]["objective"], 1)}]


def ablations(spark, sf_dir, W, R, keep) -> list:
    """Rank 10: seconds of preparation and of a round by layout, lookup, sort, precision and join."""
    r, out = keep(R.buy(spark, sf_dir), "buy"), []
    for options in (
        {}, {"layout": "indexed"}, {"layout": "indexed", "lookup": "map"}, {"layout": "sorted"}, {"layout": "arrays"}, {"layout": "tuples"},
        {"sort": "stable"}, {"sort": "quick"}, {"dtype": "double"}, {"mode": "sequential"},
        {"join": "all_to_all"}, {"join": "vertex"}, {"arch": "data_parallel"}, {"arch": "data_parallel", "cache": False, "lookup": "map"},
    ):
        _, prepare, each = W.timed(r, 10, **options)
        out.append(options | {"prepare": round(prepare, 2), "round": round(each, 2)})
    return out


def shipped(spark, sf_dir, W, R, keep) -> list:
    """What a users' half-step ships at rank 10, counted and as Spark's shuffles wrote it."""
    r = keep(R.buy(spark, sf_dir), "buy")
    return [dict(zip(("plan", "vectors", "vector_bytes", "shuffle_bytes"), x, strict=True)) | {"blocks": b} for b in (4, 10) for x in W.shipped_bytes(r, 10, b)]


def curves(spark, sf_dir, W, R, keep) -> list:
    """Validation error by round, planted rank 8, a tenth of the cells, ranks 10 and 20, both solvers."""
    return [{"solver": name, "rank": k, "iter": i, "validation": round(v, 4), "train": round(t, 4)} for s, name in SOLVERS.items() for k, i, v, t in W.curve(spark, sf_dir, s, ranks=(10, 20), percent=10, rounds=8)]


EXPERIMENTS = {f.__name__: f for f in (rank_time, second_matrix, ratings_time, to_the_stop, objective_by_rank, ten_rounds, ablations, shipped, curves)}


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    os.environ.setdefault("OPENBLAS_NUM_THREADS", "1")
    os.environ["PYTHONPATH"] = os.path.dirname(os.path.abspath(__file__)) + ":" + os.environ.get("PYTHONPATH", "")
    from pyspark.sql import SparkSession

    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", "12g").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from mfblocks import workloads as W
    from mfblocks.session import ship
    from mfblocks.sources import ratings as R
    from mfblocks.storage import generation

    ship(spark)
    W.timed(R.buy(spark, sf_dir), 2, rounds=1)  # code is compiled once
    for name in sys.argv[1:] or EXPERIMENTS:
        print(json.dumps({"experiment": name, "rows": EXPERIMENTS[name](spark, sf_dir, W, R, generation)}), flush=True)


if __name__ == "__main__":
    main()
