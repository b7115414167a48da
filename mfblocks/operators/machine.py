"""A factorization machine of degree two over named features, by averaged stochastic gradient descent.

Each lane, a run of at most LANE rows of a partition, starts an epoch from the same parameters, passes
over its rows once, one after another, and gives back what it changed; the parameters of a feature are
averaged over the lanes that met it, weighted by how often they did. The lanes of a partition take their
steps side by side, so a step is a few operations on arrays and not on single rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import SEED, hash32
from ..storage import discard, generation

#: Bytes of parameters that may be sent to every worker.
BROADCAST_BYTES = 256 << 20
#: Rows that a lane takes one after another, and rows that a task holds at once.
LANE = 4096
HELD = 1 << 18
BIAS = ""


@dataclass(frozen=True)
class FactorizationMachine:
    rank: int = 4
    lam: float = 0.01
    rate: float = 0.02
    decay: float = 0.2
    epochs: int = 5
    seed: int = SEED

    def fit(self, rows: DataFrame) -> tuple[DataFrame, list[float]]:
        """Parameters (feature, w, z) from rows (features array<string>, rating double), and each epoch's error.

        The bias is the feature "". Repeated features of a row count as often as they stand there.
        """
        spark = rows.sparkSession
        rows = generation(rows.select("features", F.col("rating").cast("double").alias("rating")), "fm-rows")
        names = rows.select(F.explode("features").alias("feature")).distinct()
        first = F.array(*[(hash32(F.lit("z"), F.col("feature"), F.lit(d), F.lit(self.seed)) / F.lit(4294967296.0) - 0.5) * 0.2 for d in range(self.rank)])
        mean = rows.agg(F.coalesce(F.avg("rating"), F.lit(0.0)).alias("w")).select(F.lit(BIAS).alias("feature"), "w", F.array(*[F.lit(0.0)] * self.rank).alias("z"))
        start = generation(names.select("feature", F.lit(0.0).alias("w"), first.alias("z")).unionAll(mean), "fm-0")
        feature, w, z = self._collected(start)
        coded = generation(rows.mapInArrow(_coder(spark.sparkContext.broadcast(feature)), "at array<int>, rating double"), "fm-coded")
        discard(rows)
        bias = _bias(feature)
        parts = [F.sum(F.col("n") * F.col(c)).alias(c) for c in ("w", *[f"z{d}" for d in range(self.rank)])]
        sent, trace = spark.sparkContext.broadcast((w, z)), []
        for epoch in range(self.epochs):
            kinds = "at int, n long, w double" + "".join(f", z{d} double" for d in range(self.rank))
            mixed = coded.mapInArrow(self._pass(sent, bias, epoch), kinds).groupBy("at").agg(F.sum("n").alias("n"), *parts).toArrow()  # a row per feature: they fit, see _collected
            at, n = mixed.column("at").to_numpy(), mixed.column("n").to_numpy()
            w[at] = mixed.column("w").to_numpy() / n
            for d in range(self.rank):
                z[at, d] = mixed.column(f"z{d}").to_numpy() / n
            sent = spark.sparkContext.broadcast((w, z))
            square, count = coded.mapInArrow(_errors(sent, bias), "e double, n long").agg(F.sum("e"), F.sum("n")).first()
            trace.append((square / count) ** 0.5 if count else None)
        model = pa.table({"feature": feature, "w": w, "z": pa.FixedSizeListArray.from_arrays(pa.array(z.ravel()), self.rank).cast(pa.list_(pa.float64()))})
        return generation(spark.createDataFrame(model, start.schema), "fm-model"), trace

    def _collected(self, model: DataFrame) -> tuple[pa.Array, np.ndarray, np.ndarray]:
        n = model.count()
        if n * (self.rank + 4) * 8 > BROADCAST_BYTES:
            raise ValueError(f"{n} features are too many to send to every worker")
        t = model.select("feature", "w", "z").toArrow().combine_chunks()
        feature = t.column("feature").combine_chunks()
        return feature, t.column("w").to_numpy().copy(), t.column("z").combine_chunks().flatten().to_numpy().reshape(len(feature), self.rank).copy()

    def _pass(self, sent, bias: int, epoch: int):
        me = self
        rate = self.rate / (1 + self.decay * epoch)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            w, z = sent.value
            n, sums = np.zeros(len(w), np.int64), np.zeros((1 + me.rank, len(w)))
            for number, t in enumerate(_held(batches)):
                flat, ptr = _lists(t.column("at"))
                me._lanes(flat, ptr, t.column("rating").to_numpy(), w, z, bias, rate, np.random.default_rng((me.seed + epoch, number)), n, sums)
            some = np.flatnonzero(n)
            for lo in range(0, len(some), HELD):
                part = some[lo : lo + HELD]
                yield pa.RecordBatch.from_arrays([pa.array(part.astype(np.int32)), pa.array(n[part]), *[pa.array(x[part] / n[part]) for x in sums]], ["at", "n", "w", *[f"z{d}" for d in range(me.rank)]])

        return run

    def _lanes(self, flat: np.ndarray, ptr: np.ndarray, ratings: np.ndarray, w: np.ndarray, z: np.ndarray, bias: int, rate: float, rng: np.random.Generator, n: np.ndarray, sums: np.ndarray) -> None:
        """Passes over rows, LANE to a lane in an order of its own; adds each feature's count, and its parameters times it."""
        rows, degree, k = len(ratings), np.diff(ptr), self.rank
        if not rows:
            return
        row = np.repeat(np.arange(rows), degree)
        # the parameters of a lane: one place for each feature that it meets; the last place stands for none
        held, place = np.unique(row // LANE * len(w) + flat, return_inverse=True)
        feature, lanes = held % len(w), -(-rows // LANE)
        at = np.full((rows, max(1, int(degree.max()))), len(held))
        at[row, np.arange(len(flat)) - ptr[row]] = place
        x = np.column_stack([np.append(w[feature], 0.0), np.vstack([z[feature], np.zeros((1, k))])])
        shift, count = np.full(lanes, w[bias]), np.bincount(np.arange(rows) // LANE)
        order = np.zeros((lanes, LANE), np.int64)
        for lane in range(lanes):
            order[lane, : count[lane]] = lane * LANE + rng.permutation(count[lane])
        for j in range(int(count.max())):
            live = lanes if j < count[-1] else lanes - 1  # only the last lane can be short
            i = order[:live, j]
            a = at[i]
            y = x[a]
            total = y.sum(axis=1)
            v = y[:, :, 1:]
            e = ratings[i] - (shift[:live] + total[:, 0] + 0.5 * (np.einsum("lk,lk->l", total[:, 1:], total[:, 1:]) - np.einsum("lmk,lmk->l", v, v)))
            shift[:live] += rate * e
            step = total[:, None, :] - y
            step[:, :, 0] = 1.0
            step *= e[:, None, None]
            step -= self.lam * y
            step *= rate
            x[a] = y + step
            x[-1] = 0.0
        at.sort(axis=1)
        once = np.ones(at.shape, bool)
        once[:, 1:] = at[:, 1:] != at[:, :-1]
        met = np.bincount(at[once], minlength=len(held) + 1)[:-1]
        n += np.bincount(feature, met, len(w)).astype(np.int64)
        for d in range(1 + k):
            sums[d] += np.bincount(feature, met * x[:-1, d], len(w))
        n[bias] += rows
        sums[0, bias] += count @ shift

    def predict(self, model: DataFrame, rows: DataFrame) -> DataFrame:
        """Adds ``score``; features that weren't met count for nothing."""
        feature, w, z = self._collected(model)
        bias, columns = _bias(feature), rows.columns
        sent = rows.sparkSession.sparkContext.broadcast((feature, w, z))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            names, w, z = sent.value
            for t in _held(batches):
                flat, ptr = _lists(t.column("features"))
                at = pc.index_in(flat, value_set=names)
                known = at.is_valid().to_numpy(zero_copy_only=False)
                row = np.repeat(np.arange(t.num_rows), np.diff(ptr))[known]
                score = _scores(at.drop_null().to_numpy(), row, t.num_rows, w, z, bias)
                yield from t.append_column("score", pa.array(score, pa.float64())).combine_chunks().to_batches()

        return rows.mapInArrow(run, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields) + ", score double").select(*columns, "score")


def _bias(feature: pa.Array) -> int:
    return pc.index(feature, BIAS).as_py()


def _held(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """The rows in tables of about HELD."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        held.append(batch)
        if sum(map(len, held)) >= HELD:
            yield pa.Table.from_batches(held)
            held = []
    if held:
        yield pa.Table.from_batches(held)


def _lists(column: pa.ChunkedArray) -> tuple:
    """All elements (numbers as an array of numpy), and where each row's begin."""
    column = column.combine_chunks()
    flat = column.flatten()
    n = pc.fill_null(pc.list_value_length(column), 0).to_numpy(zero_copy_only=False)
    return flat.to_numpy() if pa.types.is_integer(flat.type) else flat, np.append(0, np.cumsum(n, dtype=np.int64))


def _coder(sent):
    """Features to their places among those sent."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _held(batches):
            flat, ptr = _lists(t.column("features"))
            at = pc.index_in(flat, value_set=sent.value)
            yield pa.RecordBatch.from_arrays([pa.ListArray.from_arrays(pa.array(ptr.astype(np.int32)), at), t.column("rating").combine_chunks()], ["at", "rating"])

    return run


def _scores(at: np.ndarray, row: np.ndarray, rows: int, w: np.ndarray, z: np.ndarray, bias: int) -> np.ndarray:
    score = w[bias] + np.bincount(row, w[at], rows)
    for d in range(z.shape[1]):
        f = z[at, d]
        score += 0.5 * (np.bincount(row, f, rows) ** 2 - np.bincount(row, f * f, rows))
    return score


def _errors(sent, bias: int):
    """A task's sum of squared errors, and its rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w, z = sent.value
        for t in _held(batches):
            flat, ptr = _lists(t.column("at"))
            e = t.column("rating").to_numpy() - _scores(flat, np.repeat(np.arange(t.num_rows), np.diff(ptr)), t.num_rows, w, z, bias)
            yield pa.RecordBatch.from_arrays([pa.array([float(e @ e)]), pa.array([t.num_rows], pa.int64())], ["e", "n"])

    return run
