"""Alternating least squares of small rank as plain relational algebra, which any SQL engine can check.

Factors are frames (id, f0, f1, ...). Sums of products stay in generated code; only the lower half
of each symmetric matrix is summed.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import SEED, first_factor

SIDES = {"user": ("user", "item"), "item": ("item", "user")}


def start(ratings: DataFrame, side: str, rank: int, seed: int = SEED) -> DataFrame:
    """First factors of a side's ids, from their hash."""
    ids = ratings.select(F.col(side).alias("id")).distinct()
    return ids.select("id", *[first_factor(side[0], "id", d, rank, seed).alias(f"f{d}") for d in range(rank)])


def constant(ratings: DataFrame, side: str, value: float = 1.0, rank: int = 1) -> DataFrame:
    return ratings.select(F.col(side).alias("id")).distinct().select("id", *[F.lit(value).alias(f"f{d}") for d in range(rank)])


def gram(ratings: DataFrame, factors: DataFrame, side: str, rank: int, hint: str | None = None) -> DataFrame:
    """(id, n, g<a><b> for a >= b, h<a>): each row's normal equations, from the other side's factors.

    One factor row travels along each rating; partial sums are combined before the second shuffle.
    """
    dst, src = SIDES[side]
    f = factors.hint(hint) if hint else factors
    joined = ratings.join(f.withColumnRenamed("id", src), src)
    sums = [F.sum(F.col(f"f{a}") * F.col(f"f{b}")).alias(f"g{a}{b}") for a in range(rank) for b in range(a + 1)]
    rhs = [F.sum(F.col("rating") * F.col(f"f{a}")).alias(f"h{a}") for a in range(rank)]
    return joined.groupBy(F.col(dst).alias("id")).agg(F.count("*").alias("n"), *sums, *rhs)


def _ridge(a: int, lam: float, reg: str) -> Column:
    by = F.lit(lam) * F.col("n") if reg == "count" else F.lit(lam)
    return F.col(f"g{a}{a}") + by


def solve(system: DataFrame, rank: int, lam: float, reg: str = "plain") -> DataFrame:
    """Closed forms for rank 1, 2 and 3 (by cofactors)."""
    d = [_ridge(a, lam, reg) for a in range(rank)]
    g, h = lambda a, b: F.col(f"g{a}{b}"), [F.col(f"h{a}") for a in range(rank)]
    if rank == 1:
        return system.select("id", (h[0] / d[0]).alias("f0"))
    if rank == 2:
        det = d[0] * d[1] - g(1, 0) * g(1, 0)
        return system.select("id", ((d[1] * h[0] - g(1, 0) * h[1]) / det).alias("f0"), ((d[0] * h[1] - g(1, 0) * h[0]) / det).alias("f1"))
    if rank != 3:
        raise ValueError("closed forms go to rank 3; use the block engine")
    c00, c10, c20 = d[1] * d[2] - g(2, 1) * g(2, 1), g(2, 1) * g(2, 0) - g(1, 0) * d[2], g(1, 0) * g(2, 1) - d[1] * g(2, 0)
    c11, c21, c22 = d[0] * d[2] - g(2, 0) * g(2, 0), g(1, 0) * g(2, 0) - d[0] * g(2, 1), d[0] * d[1] - g(1, 0) * g(1, 0)
    det = d[0] * c00 + g(1, 0) * c10 + g(2, 0) * c20
    return system.select("id", *[((x * h[0] + y * h[1] + z * h[2]) / det).alias(f"f{a}") for a, (x, y, z) in enumerate(((c00, c10, c20), (c10, c11, c21), (c20, c21, c22)))])


def half_step(ratings: DataFrame, factors: DataFrame, side: str, rank: int, lam: float, reg: str = "plain", hint: str | None = None) -> DataFrame:
    return solve(gram(ratings, factors, side, rank, hint), rank, lam, reg)


def iterate(ratings: DataFrame, rank: int, lam: float, rounds: int, items: DataFrame | None = None, reg: str = "plain") -> list[tuple[DataFrame, DataFrame]]:
    """(users, items) after each round, users first."""
    items = start(ratings, "item", rank) if items is None else items
    out = []
    for _ in range(rounds):
        users = half_step(ratings, items, "user", rank, lam, reg)
        items = half_step(ratings, users, "item", rank, lam, reg)
        out.append((users, items))
    return out


def predict(pairs: DataFrame, users: DataFrame, items: DataFrame, rank: int, how: str = "inner") -> DataFrame:
    """Adds ``score`` to (user, item, ...)."""
    u = users.select(F.col("id").alias("user"), *[F.col(f"f{d}").alias(f"u{d}") for d in range(rank)])
    v = items.select(F.col("id").alias("item"), *[F.col(f"f{d}").alias(f"v{d}") for d in range(rank)])
    score = sum((F.col(f"u{d}") * F.col(f"v{d}") for d in range(1, rank)), F.col("u0") * F.col("v0"))
    joined = pairs.join(u, "user", how).join(v, "item", how)
    return joined.withColumn("score", score).drop(*[f"{s}{d}" for s in "uv" for d in range(rank)])


def penalty(factors: DataFrame, rank: int) -> DataFrame:
    return factors.agg(F.sum(sum((F.col(f"f{d}") * F.col(f"f{d}") for d in range(1, rank)), F.col("f0") * F.col("f0"))).alias("p"))


def objective(ratings: DataFrame, users: DataFrame, items: DataFrame, rank: int, lam: float) -> DataFrame:
    """One row: squared error over the ratings plus the penalty of both sides."""
    error = predict(ratings, users, items, rank).agg(F.sum(F.pow(F.col("rating") - F.col("score"), 2)).alias("e"))
    both = penalty(users, rank).unionAll(penalty(items, rank)).agg(F.sum("p").alias("p"))
    return error.crossJoin(both).select((F.col("e") + F.lit(lam) * F.col("p")).alias("objective"))  # one row by one row
