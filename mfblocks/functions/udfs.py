"""The parts that SQL can't say, as Arrow functions: packed solves, packed sums, and the inverse of a block."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..operators.kernels import pack_lower, solve_rows, unpack_lower


def solve_packed(lam: float):
    """(g packed, h) to the solution, a batch of rows at a time."""

    @F.pandas_udf("array<double>")
    def solve(g: pd.Series, h: pd.Series) -> pd.Series:
        if not len(h):
            return pd.Series([], dtype=object)
        rhs = np.stack(h.to_numpy())
        return pd.Series(list(solve_rows(unpack_lower(np.stack(g.to_numpy()), rhs.shape[1]), rhs, lam)))

    return solve


@F.pandas_udf("array<double>")
def gram_agg(f: pd.Series) -> list[float]:
    """The packed lower half of the sum of outer products of a group of bounded size."""
    m = np.stack(f.to_numpy()).astype(float)
    return pack_lower(m.T @ m).tolist()


@F.udtf(returnType="dst long, addr int, rating double")
class ExplodeBlock:
    """(ids, ptr, addr, r) of a block back to its ratings."""

    def eval(self, ids: list, ptr: list, addr: list, r: list):
        for i, dst in enumerate(ids):
            for j in range(ptr[i], ptr[i + 1]):
                yield dst, addr[j], r[j]


def register(spark: SparkSession) -> None:
    spark.udf.register("gram_agg", gram_agg)
    spark.udtf.register("explode_block", ExplodeBlock)
