"""What the block engine is compared with: item means, coordinate descent, gradient descent, schedules."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import SEED, hash32
from ..plans.blocks import Blocker, address_table
from ..storage import generation
from .kernels import sgd_cell


def item_mean(train: DataFrame) -> DataFrame:
    return train.groupBy("item").agg(F.avg("rating").alias("mean"))


def item_mean_predict(train: DataFrame, pairs: DataFrame) -> DataFrame:
    """Adds ``score``: the item's mean, or that of all ratings for an unseen item."""
    overall = train.agg(F.avg("rating").alias("_all"))
    return pairs.join(item_mean(train), "item", "left").crossJoin(F.broadcast(overall)).withColumn("score", F.coalesce("mean", "_all")).drop("mean", "_all")  # one row


def rank_one_sweeps(r: DataFrame, users: DataFrame, items: DataFrame, rank: int, lam: float, sweeps: int = 1) -> tuple[DataFrame, DataFrame]:
    """Coordinate descent over relations: each feature in turn is fitted to what the others leave, users before items."""
    for _ in range(sweeps):
        for t in range(rank):
            for side in ("user", "item"):
                own, other = ("u", "v") if side == "user" else ("v", "u")
                u = users.select(F.col("id").alias("user"), *[F.col(f"f{d}").alias(f"u{d}") for d in range(rank)])
                v = items.select(F.col("id").alias("item"), *[F.col(f"f{d}").alias(f"v{d}") for d in range(rank)])
                rest = F.col("rating")
                for d in range(rank):
                    if d != t:
                        rest = rest - F.col(f"u{d}") * F.col(f"v{d}")
                x = F.col(f"{other}{t}")
                new = r.join(u, "user").join(v, "item").groupBy(F.col(side).alias("id")).agg((F.sum(rest * x) / (F.lit(lam) + F.sum(x * x))).alias("_new"))
                old = users if side == "user" else items
                fresh = old.join(new, "id").select("id", *[F.col("_new").alias(f"f{d}") if d == t else F.col(f"f{d}") for d in range(rank)])
                users, items = (fresh, items) if side == "user" else (users, fresh)
    return users, items


def priority(before: DataFrame, after: DataFrame, share: float, turn: int = 0) -> DataFrame:
    """(id, change, why): the share of rows that changed most, and a tenth of the others so that none starves.

    The tenth is drawn by a hash of id and turn, so another one each round.
    """
    alive = F.pmod(hash32("id", F.lit(turn)), F.lit(10)) == 0
    change = before.select("id", F.col("f0").alias("_b")).join(after, "id").select("id", F.round(F.abs(F.col("f0") - F.col("_b")), 6).alias("change"))
    n = change.count()
    top = change.orderBy(F.col("change").desc(), "id").limit(int(-(-n * share // 1))).withColumn("why", F.lit("top"))
    rest = change.where(alive).join(top.select("id"), "id", "left_anti").withColumn("why", F.lit("kept alive"))
    return top.unionAll(rest)


def correlations(factors: DataFrame, rank: int) -> DataFrame:
    """(a, b, corr) of every pair of features, from one aggregate."""
    pairs = [(a, b) for a in range(rank) for b in range(a + 1, rank)]
    one = factors.agg(*[F.corr(f"f{a}", f"f{b}").alias(f"c{a}_{b}") for a, b in pairs])
    rows = F.explode(F.array(*[F.struct(F.lit(f"f{a}").alias("a"), F.lit(f"f{b}").alias("b"), F.col(f"c{a}_{b}").alias("corr")) for a, b in pairs])).alias("x")
    return one.select(rows).select("x.*")


def independent(corr: list[tuple[str, str, float]], order: list[str], most: float) -> list[str]:
    """Features that may be updated together: by priority, each little enough correlated with those before."""
    table = {frozenset((a, b)): abs(c) for a, b, c in corr}
    chosen: list[str] = []
    for f in order:
        if all(table.get(frozenset((f, g)), 0.0) <= most for g in chosen):
            chosen.append(f)
    return chosen


@dataclass(frozen=True)
class SGD:
    """Stochastic gradient descent over a grid of cells: each sub-epoch takes cells that share neither users nor items.

    ``staleness`` 1 lets all cells of an epoch start from its first factors, as unsynchronised workers would.
    """

    rank: int = 8
    lam: float = 0.05
    rate: float = 0.01
    decay: float = 0.1
    epochs: int = 5
    blocks: int = 4
    staleness: int = 0
    seed: int = SEED

    def fit(self, ratings: DataFrame) -> tuple[DataFrame, DataFrame, list[float]]:
        return self.descend(*self.prepared(ratings))

    def prepared(self, ratings: DataFrame) -> tuple[DataFrame, dict[str, DataFrame]]:
        """Cells and first factors, for any rate, penalty and number of epochs."""
        k, b = self.rank, self.blocks
        r = generation(ratings.select("user", "item", F.col("rating").cast("double").alias("rating")), "sgd-ratings")
        by = Blocker("hash", b)
        table = {s: generation(address_table(r, s, by).join(r.groupBy(F.col(s).alias("id")).agg(F.count("*").alias("deg")), "id"), f"sgd-{s}") for s in ("user", "item")}
        u, v = [table[s].select(F.col("id").alias(s), F.col("block").alias(f"{s[0]}b"), F.col("local").alias(f"{s[0]}l")) for s in ("user", "item")]
        cells = r.join(u, "user").join(v, "item").groupBy("ub", "ib").agg(F.sort_array(F.collect_list(F.struct("ul", "il", "rating"))).alias("x"))
        cells = generation(cells.select("ub", "ib", *[F.col(f"x.{c}").alias(c) for c in ("ul", "il", "rating")]), "sgd-cells")
        from .als import BlockALS

        start = BlockALS(rank=k, dtype="double", seed=self.seed)
        degrees = {s: table[s].groupBy("block").agg(F.transform(F.sort_array(F.collect_list(F.struct("local", "deg"))), lambda e: e["deg"]).alias("deg")) for s in table}
        return cells, {s: generation(start.first_blocks(table[s], s).join(degrees[s], "block"), f"sgd-{s}-0") for s in table}

    def descend(self, cells: DataFrame, factors: dict[str, DataFrame]) -> tuple[DataFrame, DataFrame, list[float]]:
        trace = []
        for epoch in range(self.epochs):
            first = dict(factors)
            for stratum in range(self.blocks):
                factors = self._stratum(cells, first if self.staleness else factors, factors, stratum, epoch)
            trace.append(self._rmse(cells, factors))
        return factors["user"], factors["item"], trace

    def _stratum(self, cells: DataFrame, read: dict, write: dict, stratum: int, epoch: int) -> dict:
        k, me = self.rank, self
        u = read["user"].select(F.col("block").alias("ub"), F.col("ids").alias("uids"), F.col("f").alias("uf"), F.col("deg").alias("ud"))
        v = read["item"].select(F.col("block").alias("ib"), F.col("ids").alias("iids"), F.col("f").alias("vf"), F.col("deg").alias("vd"))
        todo = cells.where((F.col("ub") + F.lit(stratum)) % self.blocks == F.col("ib")).join(u, "ub").join(v, "ib")
        rate = self.rate / (1 + self.decay * epoch)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for i in range(len(batch)):
                    get = lambda c: batch.column(c)[i].values.to_numpy()
                    uf, vf = get("uf").reshape(-1, k).copy(), get("vf").reshape(-1, k).copy()
                    sgd_cell(uf, vf, get("ul"), get("il"), get("rating"), rate, me.lam, get("ud"), get("vd"), epoch * 1000 + stratum)
                    for side, block, f in (("user", "ub", uf), ("item", "ib", vf)):
                        yield pa.RecordBatch.from_arrays([pa.array([side]), batch.column(block).slice(i, 1), pa.array([f.ravel()])], ["side", "block", "f"])

        new = generation(todo.mapInArrow(run, "side string, block int, f array<double>"), "sgd-step")
        out = {}
        for s in ("user", "item"):
            fresh = new.where(F.col("side") == s).select("block", F.col("f").alias("_f"))
            out[s] = generation(write[s].join(fresh, "block", "left").select("block", "ids", F.coalesce("_f", "f").alias("f"), "deg"), f"sgd-{s}")
        return out

    def _rmse(self, cells: DataFrame, factors: dict) -> float | None:
        u = factors["user"].select(F.col("block").alias("ub"), F.col("f").alias("uf"))
        v = factors["item"].select(F.col("block").alias("ib"), F.col("f").alias("vf"))
        k = self.rank

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for i in range(len(batch)):
                    uf, vf, ul, il, r = (batch.column(c)[i].values.to_numpy() for c in ("uf", "vf", "ul", "il", "rating"))
                    total, uf, vf = 0.0, uf.reshape(-1, k), vf.reshape(-1, k)
                    for lo in range(0, len(r), 1 << 20):
                        some = slice(lo, lo + (1 << 20))
                        e = r[some] - np.einsum("nk,nk->n", uf[ul[some]], vf[il[some]])
                        total += float(e @ e)
                    yield pa.RecordBatch.from_arrays([pa.array([total]), pa.array([len(r)], pa.int64())], ["e", "n"])

        e, n = cells.join(u, "ub").join(v, "ib").mapInArrow(run, "e double, n long").agg(F.sum("e"), F.sum("n")).first()
        return (e / n) ** 0.5 if n else None


def moving(values: DataFrame, order: str, column: str, seconds: int) -> DataFrame:
    """Adds the mean of the column over the last so many seconds, per user."""
    w = Window.partitionBy("user").orderBy(F.col(order).cast("timestamp").cast("long")).rangeBetween(-seconds, 0)
    return values.withColumn("moving", F.avg(column).over(w))
