"""Hashed features of whole texts and a sparse logistic regression by follow-the-regularised-leader."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .textbytes import LOWER, SPACE, Hasher, chunks, mix, words

#: Labelled rows that a model is fitted on, at most, and the width of its hashed weights.
SAMPLE_ROWS = 16_384
BITS = 18
_U = np.uint64

_KIND = np.full(256, 1, np.uint8)  # 0 space, 1 other, 2 digit, 3 lower or not ASCII, 4 upper
_KIND[SPACE] = 0
_KIND[48:58] = 2
_KIND[97:123] = 3
_KIND[128:] = 3
_KIND[65:91] = 4


def held_out(doc_id: str = "doc_id") -> Column:
    """Every fifth key by checksum: its labels are never learned from."""
    return F.pmod(F.coalesce(F.crc32(F.col(doc_id).cast("string")), F.lit(0)), F.lit(5)) == 0


def _ngrams(h: np.ndarray, rows: np.ndarray, width: int, salt: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the runs of ``width`` tokens within a row, and the row of each."""
    n = len(h) - width + 1
    if n <= 0:
        return np.zeros(0, _U), np.zeros(0, np.int64)
    of = np.repeat(np.arange(len(rows) - 1), np.diff(rows))
    total = np.full(n, salt, _U)
    for t in range(width):
        total = mix(total * _U(0x9E3779B97F4A7C15) + h[t : t + n])
    inside = of[:n] == of[width - 1 :]
    return total[inside], of[:n][inside]


def quality_features(data: np.ndarray, at: np.ndarray, bits: int = BITS) -> list[tuple[np.ndarray, np.ndarray]]:
    """Families of (place, row): word n-grams of lowered words, and of the words' shapes.

    Tokens are runs of letters, of digits, or of one same other sign. A shape keeps the sign, or
    says of a word whether it is upper-cased, titled or lower, how long it is, and whether it
    repeats the token before it; a digit run is a shape of its own.
    """
    if not len(data):
        return []
    kind = _KIND[data]
    letter = np.where(kind >= 3, 3, kind)
    cut = np.ones(len(data), bool)
    cut[1:] = (letter[1:] != letter[:-1]) | ((letter[1:] == 1) & (data[1:] != data[:-1]))
    cut[at[:-1][at[:-1] < len(data)]] = True
    edges = np.flatnonzero(cut)
    ends = np.append(edges[1:], len(data))
    real = letter[edges] != 0
    starts, ends = edges[real], ends[real]
    rows = np.searchsorted(starts, at)
    lowered = Hasher(LOWER[data])
    word = lowered.of(starts, ends)
    first = kind[starts]
    size = np.minimum(ends - starts, 15)
    caps = np.concatenate([[0], np.cumsum(kind == 4)])
    upper = (caps[ends] - caps[starts]) == ends - starts
    shape = np.where(first == 1, word, (first.astype(_U) * _U(2) + upper.astype(_U)) * _U(16) + np.where(first >= 3, size // 3, 0).astype(_U))
    repeats = np.zeros(len(word), bool)
    repeats[1:] = word[1:] == word[:-1]
    shape = mix(shape + repeats.astype(_U) * _U(1 << 40))
    out = [_ngrams(word, rows, 1, 1), _ngrams(word, rows, 2, 2), _ngrams(shape, rows, 1, 3), _ngrams(shape, rows, 2, 4), _ngrams(shape, rows, 3, 5)]
    return [((h >> _U(64 - bits)).astype(np.int64), r) for h, r in out]


def prefix_hashes(data: np.ndarray, at: np.ndarray, lengths: tuple[int, ...] = (4, 5, 6, 8)) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of each word without outer signs, and of its first bytes; and the row of each."""
    low = LOWER[data]
    plain = np.where(_KIND[low] >= 2, low, np.uint8(32))
    starts, ends, rows = words(plain, at)
    of = np.repeat(np.arange(len(at) - 1), np.diff(rows))
    hasher = Hasher(plain)
    out, owner = [hasher.of(starts, ends)], [of]
    for n in lengths:
        long = ends - starts > n
        out.append(hasher.of(starts[long], starts[long] + n) + _U(n))
        owner.append(of[long])
    return np.concatenate(out), np.concatenate(owner)


def distinct(place: np.ndarray, row: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct pairs, sorted by row."""
    if not len(place):
        return place, row
    order = np.lexsort((place, row))
    place, row = place[order], row[order]
    new = np.ones(len(place), bool)
    new[1:] = (place[1:] != place[:-1]) | (row[1:] != row[:-1])
    return place[new], row[new]


class FollowTheLeader:
    """Logistic regression on sparse rows: per-coordinate steps, L1 and L2 in the leader's closed form."""

    def __init__(self, size: int, alpha: float = 0.3, beta: float = 1.0, l1: float = 0.5, l2: float = 1.0):
        self.alpha, self.beta, self.l1, self.l2 = alpha, beta, l1, l2
        self.z, self.n = np.zeros(size), np.zeros(size)

    def weights(self, at: np.ndarray | slice = slice(None)) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        pull = np.sign(z) * self.l1 - z
        return np.where(np.abs(z) <= self.l1, 0.0, pull / ((self.beta + np.sqrt(n)) / self.alpha + self.l2))

    def learn(self, at: np.ndarray, value: np.ndarray, label: float) -> None:
        """at: distinct places."""
        w = self.weights(at)
        g = (1.0 / (1.0 + np.exp(-np.clip(w @ value, -35, 35))) - label) * value
        n = self.n[at]
        self.z[at] += g - (np.sqrt(n + g * g) - np.sqrt(n)) / self.alpha * w
        self.n[at] = n + g * g


def fit(rows: DataFrame, size: int, passes: int = 3, **options) -> np.ndarray:
    """Weights from rows (order long, label double, at binary of int32, value binary of float32).

    The rows are a sample whose size is bounded by a parameter; one task takes them in their order,
    of equal orders and labels one.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, seen = [], set()
        for batch in batches:
            for order, label, at, value in zip(*[batch.column(c).to_pylist() for c in ("order", "label", "at", "value")], strict=True):
                if (order, label) not in seen:
                    seen.add((order, label))
                    held.append((label, np.frombuffer(at, "<i4"), np.frombuffer(value, "<f4").astype(np.float64)))
        model = FollowTheLeader(size, **options)
        for _ in range(passes):
            for label, at, value in held:
                model.learn(at, value, label)
        w = model.weights()
        some = np.flatnonzero(w)
        yield pa.RecordBatch.from_arrays([pa.array([some.astype("<i4").tobytes()], pa.binary()), pa.array([w[some].astype("<f8").tobytes()], pa.binary())], ["at", "weight"])

    found = rows.repartition(1).sortWithinPartitions("order", "at").mapInArrow(run, "at binary, weight binary").collect()
    weights = np.zeros(size)
    for row in found:
        weights[np.frombuffer(row["at"], "<i4")] = np.frombuffer(row["weight"], "<f8")
    return weights


def first_of_each(batch: pa.RecordBatch, seen: set, keys: list[str]) -> pa.RecordBatch:
    """The rows whose keys are not among those seen, of equal ones the first; a sample's keys are few."""
    new = []
    for key in zip(*[batch.column(c).to_pylist() for c in keys], strict=True):
        new.append(key not in seen)
        seen.add(key)
    return batch if all(new) else batch.filter(pa.array(new, pa.bool_()))


def texts(run: Callable[[np.ndarray, np.ndarray], list[np.ndarray]], keep: list[str], out: list[str], once: list[str] | None = None) -> Callable:
    """A mapInArrow function: ``run`` gets chunks of whole texts and gives arrays, one entry a row.

    With ``once`` a task passes over rows that repeat these columns.
    """

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set = set()
        for batch in batches:
            if once:
                batch = first_of_each(batch, seen, once)
            for lo, hi, data, at in chunks(batch.column("text")):
                part = batch.slice(lo, hi - lo)
                yield pa.RecordBatch.from_arrays([*[part.column(c) for c in keep], *[x if isinstance(x, pa.Array) else pa.array(x) for x in run(data, at)]], [*keep, *out])

    return each
