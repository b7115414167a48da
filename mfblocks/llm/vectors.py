"""Vector search: an exact impact-ordered index, and an inverted file with product quantisation.

Both indexes are stored once, in blocks of bounded size: the exact one as postings in the order of
their quantised impacts, the approximate one as codes. Queries travel to the blocks that can, or are
likely to, hold an answer; the best of each meeting are the answer's candidates.

Rows that are null, or hold a null or a non-finite component, take no part (in the approximate
search zero vectors neither). A shorter vector counts as padded with zeros. Repeated rows are
candidates of their own; rows that share a query's id answer it together. An empty table gives an
empty answer.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .shared import keep

#: Vectors of a block: of postings, and of codes.
BLOCK_ROWS = 8192
CODE_ROWS = 65_536
PACK_ROWS = 512
#: Shares of a query's postings after which it is asked whether the answer is proven.
SHARES = (0.375, 0.5, 0.625, 0.75)
#: Blocks whose bounds are held by every task that deals out queries (a row of two numbers per component each);
#: with more, queries go to all blocks.
BOUND_BLOCKS = 65_536
#: Fit: rows sampled at most, and lists made at most.
SAMPLE_ROWS = 20_000
MAX_LISTS = 1024


def usable(df: DataFrame, vector: str, zeros: bool) -> DataFrame:
    x = F.col(vector)
    # forall(), exists() give null for a null entry, so those are asked for by themselves
    ok = x.isNotNull() & F.forall(x, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < F.lit(float("inf"))))
    return df.where(F.coalesce(ok if zeros else ok & F.exists(x, lambda v: v != 0), F.lit(False)))


def _matrix(column: pa.Array, dtype: str = "float64") -> np.ndarray:
    """Lists as rows of one matrix, padded with zeros."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    sizes = np.diff(column.offsets.to_numpy())
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(dtype)
    if len(sizes) and (sizes == sizes[0]).all():
        return flat.reshape(len(sizes), sizes[0])
    out = np.zeros((len(sizes), int(sizes.max(initial=0))), dtype)
    out[np.arange(out.shape[1]) < sizes[:, None]] = flat
    return out


def _padded(m: np.ndarray, width: int) -> np.ndarray:
    return m if m.shape[1] >= width else np.pad(m, ((0, 0), (0, width - m.shape[1])))


def _least_kind(x: np.ndarray) -> str:
    """The narrowest integers that hold these."""
    return next((k for k in ("<i2", "<i4") if not x.size or (np.abs(x) <= np.iinfo(k).max).all()), "<i8")


def _packs(df: DataFrame, group: list[str], whole: bool) -> DataFrame:
    """One row per group: its queries' ids, rising, and their vectors in that order; groups are of bounded size.

    Vectors of whole numbers are stored in the narrowest integers that hold them.
    """

    def pack(key: tuple, table: pa.Table) -> pa.Table:
        table = table.sort_by("id")
        vectors = _matrix(table.column("vector"))
        kind = _least_kind(vectors) if whole else "<f8"
        cols = {g: pa.array([k.as_py()], pa.int64()) for g, k in zip(group, key, strict=True)}
        data = {"qids": table.column("id").to_numpy().astype("<i8").tobytes(), "qvectors": vectors.astype(kind).tobytes()}
        least = {"qleast": pa.array([table.column("least").to_numpy(zero_copy_only=False).astype("<f8").tobytes()], pa.binary())} if whole else {}
        return pa.table(cols | {k: pa.array([v], pa.binary()) for k, v in data.items()} | least | {"qkind": pa.array([kind]), "qn": pa.array([len(vectors)], pa.int64())})

    return df.groupBy(*group).applyInArrow(pack, ", ".join(f"{g} long" for g in group) + ", qids binary, qvectors binary," + " qleast binary," * whole + " qkind string, qn long")


def _queries(row: dict) -> tuple[np.ndarray, np.ndarray]:
    return np.frombuffer(row["qids"], "<i8"), np.frombuffer(row["qvectors"], row["qkind"]).reshape(row["qn"], -1)


def _meet(index: DataFrame, packs: DataFrame, find: Callable, score: str) -> DataFrame:
    """Every index block with the query packs that name it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(len(batch)):
                row = {n: c[0].as_py() for n, c in zip(batch.schema.names, batch.slice(i, 1).columns, strict=True)}
                q, v, s = find(row)
                yield pa.RecordBatch.from_arrays([pa.array(q, pa.int64()), pa.array(v, pa.int64()), pa.array(s, pa.int64() if score == "long" else pa.float64())], ["query_id", "vec_id", "score"])

    return index.join(packs, "block").mapInArrow(run, f"query_id long, vec_id long, score {score}")


def _ranked(found: DataFrame, k: int) -> DataFrame:
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def _first(score: np.ndarray, k: int) -> np.ndarray:
    """The places of the k best scores; among equals the first places."""
    if len(score) <= k:
        return np.arange(len(score))
    least = np.partition(score, len(score) - k)[len(score) - k]
    above = np.flatnonzero(score > least)
    return np.sort(np.concatenate([above, np.flatnonzero(score == least)[: k - len(above)]]))


# exact search -------------------------------------------------------------------------------


class Postings:
    """The postings of a block of whole-numbered vectors: for each component its vectors by rising impact, so that those
    of one impact are a segment, the most negative at one end and the greatest at the other; and the vectors themselves."""

    def __init__(self, order: np.ndarray, values: np.ndarray, vectors: np.ndarray):
        self.order, self.values, self.vectors = order, values, vectors

    @classmethod
    def of(cls, vectors: np.ndarray) -> Postings:
        vectors = vectors.astype(_least_kind(vectors))
        order = np.argsort(vectors, axis=0, kind="stable").T
        return cls(order.astype("<u2" if len(vectors) <= 1 << 16 else "<u4"), np.take_along_axis(vectors.T, order, axis=1), vectors)

    def scores(self, q: np.ndarray, places: np.ndarray) -> np.ndarray:
        """Exact, from the vectors."""
        return self.vectors[places].astype(np.int64) @ q.astype(np.int64)

    def possible(self, q: np.ndarray, k: int, least: float = -np.inf) -> tuple[np.ndarray, int]:
        """The places of vectors that can be among the k best and reach ``least``, and how many postings were read.

        Segments of all components are added to the scores by falling contribution, down to a level
        at a time. What a vector can still gain is that level for each of its postings not yet read.
        The best by what is read are scored exactly, and vectors that can't reach the k-th of them
        are out. It ends once few are left, or once scoring them takes less than reading on.
        """
        width, n = self.values.shape
        live = np.flatnonzero(q[:width])
        if n <= 4 * k + 16 or not len(live):
            return np.arange(n), 0
        # levels that leave given shares of the postings above them, by some of the vectors: any levels are right
        some = np.sort((self.vectors[:: max(1, n // 128), live].astype(float) * q[live]).ravel())[::-1]
        score, seen, done, read = np.zeros(n), np.zeros(n, np.int64), np.zeros(len(live), np.int64), 0
        slack = 1e-9 * (1 + float(np.abs(q[live]) @ np.maximum(np.abs(self.values[live, 0].astype(float)), np.abs(self.values[live, -1].astype(float)))))
        may = np.arange(n)
        for share, after in zip(SHARES, (*SHARES[1:], 1.0), strict=True):
            level = some[min(len(some) - 1, int(share * len(some)))]
            at, values, reach, bound = [], [], np.zeros(len(live), np.int64), np.iinfo(self.values.dtype)
            ends = level / q[live]  # the impacts that contribute so much, as whole numbers of the postings' kind
            ends = np.clip(np.where(q[live] > 0, np.ceil(ends), np.floor(ends)), bound.min, bound.max).astype(self.values.dtype)
            for i, d in enumerate(live.tolist()):
                x, row = self.values[d], self.order[d]
                if q[d] > 0:  # from the greatest down
                    reach[i] = max(done[i], n - x.searchsorted(ends[i], side="left"))
                    part = slice(n - reach[i], n - done[i])
                else:  # from the most negative up
                    reach[i] = max(done[i], x.searchsorted(ends[i], side="right"))
                    part = slice(done[i], reach[i])
                at.append(row[part])
                values.append(x[part])
            at_, weights = np.concatenate(at), np.concatenate(values) * np.repeat(q[live].astype(float), reach - done)
            score += np.bincount(at_, weights, n)
            seen += np.bincount(at_, minlength=n)
            read, done = read + len(at_), reach
            reachable = score + level * (len(live) - seen) + slack
            best = np.argpartition(score, n - 2 * k)[n - 2 * k :]
            least = max(least, float(np.sort(self.scores(q, best))[-k]))
            may = np.flatnonzero(reachable >= least)
            if len(may) <= 4 * k + 16 or len(may) * len(live) <= (after - share) * n * len(live):
                break
        return may, read


def impact_top(queries: np.ndarray, vectors: np.ndarray, k: int) -> tuple[list[np.ndarray], float]:
    """For each query the places that can be among its k best, and the share of all postings (non-zero components) read."""
    index = Postings.of(vectors)
    found = [index.possible(q, k) for q in queries]
    return [may for may, _ in found], sum(r for _, r in found) / max(1, int((vectors != 0).sum()) * len(queries), sum(r for _, r in found))


def _posting_blocks(rows: DataFrame) -> DataFrame:
    """The stored index: one row per block of vectors."""

    def build(key: tuple, table: pa.Table) -> pa.Table:
        table = table.sort_by("id")
        p = Postings.of(_matrix(table.column("vector")))
        one = lambda x: pa.array([x], pa.binary())
        ends = [pa.array([p.values[:, i].astype(float).tolist()], pa.list_(pa.float64())) for i in (-1, 0)] if len(p.vectors) else [pa.array([[]], pa.list_(pa.float64()))] * 2
        return pa.table({"block": pa.array([key[0].as_py()], pa.int64()), "ids": one(table.column("id").to_numpy().astype("<i8").tobytes()), "order": one(p.order.tobytes()), "impacts": one(p.values.tobytes()), "vectors": one(p.vectors.tobytes()), "order_kind": pa.array([p.order.dtype.str]), "kind": pa.array([p.vectors.dtype.str]), "top": ends[0], "low": ends[1]})

    return rows.groupBy("block").applyInArrow(build, "block long, ids binary, order binary, impacts binary, vectors binary, order_kind string, kind string, top array<double>, low array<double>")


def exact_search(table: DataFrame, k: int = 5, every: int = 50, scale: int = 256, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """(query_id, rank, vec_id, score): the k largest integer inner products of floor(scale * x).

    Queries are rows whose vec_id ``every`` divides; ties go to the smaller vec_id. Sums beyond
    2**63 wrap. Packs of queries first meet one block each; the k-th score found there then keeps
    them from blocks whose components' extremes can't reach it, and ends the search in the others earlier.
    """
    rows = usable(table, "embedding", zeros=True).select(F.col("vec_id").cast("long").alias("id"), F.transform("embedding", lambda v: F.floor(F.lit(float(scale)) * v.cast("double")).cast("double")).alias("vector")).where("id is not null")
    n = rows.count()
    blocks, packs = max(1, -(-n // block_rows)), max(1, -(-n // (every * PACK_ROWS)))
    index = keep(_posting_blocks(rows.withColumn("block", F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("long"))), "impact-index")
    asked = rows.where(F.pmod("id", F.lit(every)) == 0).withColumn("pack", F.pmod(F.xxhash64("id", F.lit(1)), F.lit(packs)).cast("long"))

    def find(row: dict) -> tuple:
        (qi, q), least = _queries(row), np.frombuffer(row["qleast"], "<f8")
        xi, kind = np.frombuffer(row["ids"], "<i8"), row["kind"]
        shape = (-1, len(xi))
        index = Postings(np.frombuffer(row["order"], row["order_kind"]).reshape(shape), np.frombuffer(row["impacts"], kind).reshape(shape), np.frombuffer(row["vectors"], kind).reshape(shape[::-1]))
        width = index.values.shape[0]
        q = _padded(q, width)[:, :width].astype(np.int64)
        places, scores = [], []
        for j in range(len(q)):
            may = index.possible(q[j], k + 1, least[j])[0]  # one more: the query itself
            may = may[xi[may] != qi[j]]
            exact = index.scores(q[j], may)
            best = np.lexsort((xi[may], -exact))[:k]
            places.append(xi[may[best]])
            scores.append(exact[best])
        return np.repeat(qi, [len(p) for p in places]), np.concatenate(places), np.concatenate(scores)

    own = F.pmod(F.col("pack"), F.lit(blocks))
    first = _packs(asked.select("id", "vector", "pack", F.lit(float("-inf")).alias("least")), ["pack"], True).withColumn("block", own)
    found = _meet(index, first, find, "long")
    if blocks == 1:
        return _ranked(found, k)
    found = keep(found, "impact-first")
    # by the k-th of these scores; where there are fewer, anything can still be an answer
    kth = _ranked(found, k).where(F.col("rank") == k).select(F.col("query_id").alias("id"), F.col("score").cast("double").alias("least"))
    bounds = index.select("block", "top", "low").collect() if blocks <= BOUND_BLOCKS else None
    held = table.sparkSession.sparkContext.broadcast([(r.block, np.array(r.top), np.array(r.low)) for r in bounds] if bounds is not None else None)

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(len(batch)):
                row = {n: c[0].as_py() for n, c in zip(batch.schema.names, batch.slice(i, 1).columns, strict=True)}
                (qi, q), least = _queries(row), np.frombuffer(row["qleast"], "<f8")
                for b, top, low in held.value if held.value is not None else ((b, None, None) for b in range(blocks)):
                    some = np.arange(len(q))
                    if top is not None:
                        x = _padded(q, len(top))[:, : len(top)].astype(float)
                        most = np.maximum(x, 0) @ top + np.minimum(x, 0) @ low
                        some = np.flatnonzero(most + 1e-9 * (1 + np.abs(most)) >= least)
                    if b != row["pack"] % blocks and len(some):
                        yield pa.RecordBatch.from_pydict({"block": pa.array([b], pa.int64()), "qids": pa.array([qi[some].tobytes()], pa.binary()), "qvectors": pa.array([q[some].tobytes()], pa.binary()), "qleast": pa.array([least[some].tobytes()], pa.binary()), "qkind": pa.array([row["qkind"]]), "qn": pa.array([len(some)], pa.int64())})

    again = asked.join(kth, "id", "left").select("id", "vector", "pack", F.coalesce("least", F.lit(float("-inf"))).alias("least"))
    sent = _packs(again, ["pack"], True).mapInArrow(deal, "block long, qids binary, qvectors binary, qleast binary, qkind string, qn long")
    return _ranked(found.unionAll(_meet(index, sent, find, "long")), k)


# approximate search -------------------------------------------------------------------------


def _near(x: np.ndarray, centres: np.ndarray) -> np.ndarray:
    return np.argmax(x @ centres.T - 0.5 * (centres**2).sum(axis=1), axis=1)


def _kmeans(x: np.ndarray, k: int, rounds: int = 8, seed: int = 3) -> np.ndarray:
    centres = x[np.random.default_rng(seed).choice(len(x), min(k, len(x)), replace=False)].copy()
    for _ in range(rounds):
        of = _near(x, centres)
        sums, n = np.zeros_like(centres), np.bincount(of, minlength=len(centres))
        np.add.at(sums, of, x)
        centres[n > 0] = sums[n > 0] / n[n > 0, None]
    return centres


class Quantiser:
    """Coarse centres, a codebook per part of the residual, and the number of lists to visit."""

    def __init__(self, sample: np.ndarray, rows: int, k: int, parts: int = 16, want: float = 0.975):
        self.width = -(-sample.shape[1] // parts) * parts
        self.parts = parts
        sample = _padded(sample, self.width)
        lists = int(max(1, min(MAX_LISTS, len(sample) // 8, round(rows**0.5))))
        self.centres = _kmeans(sample, lists)
        of = _near(sample, self.centres)
        self.books = [_kmeans(x, 256, rounds=5) for x in np.split(sample - self.centres[of], parts, axis=1)]
        # lists that a share of ``want`` of the nearest of sampled queries lie in, by brute force on the sample
        asked = sample[:: max(1, len(sample) // 300)]
        near = asked @ sample.T
        near[np.arange(len(asked)), np.arange(0, len(sample), max(1, len(sample) // 300))[: len(asked)]] = -np.inf
        true = np.argsort(-near, axis=1, kind="stable")[:, : min(k, len(sample) - 1)]
        place = np.argsort(np.argsort(-(asked @ self.centres.T), axis=1, kind="stable"), axis=1)
        depth = np.sort(np.take_along_axis(place, of[true], axis=1).ravel()) if true.size else np.zeros(1, int)
        self.visits = int(min(len(self.centres), depth[min(len(depth) - 1, int(want * len(depth)))] + 1))

    def lists(self, x: np.ndarray) -> np.ndarray:
        return _near(_padded(x, self.width)[:, : self.width], self.centres)

    def codes(self, x: np.ndarray, of: np.ndarray) -> np.ndarray:
        rest = np.split(_padded(x, self.width)[:, : self.width] - self.centres[of], self.parts, axis=1)
        return np.stack([_near(r, b).astype(np.uint8) for r, b in zip(rest, self.books, strict=True)], axis=1) if len(x) else np.zeros((0, self.parts), np.uint8)

    def visited(self, q: np.ndarray) -> np.ndarray:
        return np.argsort(-(_padded(q, self.width)[:, : self.width] @ self.centres.T), axis=1, kind="stable")[:, : self.visits]

    def tables(self, q: np.ndarray) -> list[np.ndarray]:
        """Per part: the inner product of each query with each code word."""
        return [(p @ b.T).astype(np.float32) for p, b in zip(np.split(_padded(q, self.width)[:, : self.width], self.parts, axis=1), self.books, strict=True)]


def approximate_search(table: DataFrame, k: int = 20, every: int = 20, block_rows: int = CODE_ROWS, depth: int = 16) -> DataFrame:
    """(query_id, rank, vec_id, score): the k nearest found by inner product in double precision.

    The quantiser is fitted on at most SAMPLE_ROWS rows, the first by a seeded hash; all rows are
    indexed, as codes. Lists longer than a block are split, short ones share a block. A query's
    ``depth * k`` best by its distance tables over all blocks are fetched and scored exactly.
    """
    rows = usable(table, "embedding", zeros=False).select(F.col("vec_id").cast("long").alias("id"), F.col("embedding").alias("vector")).where("id is not null")
    n = rows.count()
    if n == 0:
        return _ranked(rows.select(F.col("id").alias("query_id"), F.col("id").alias("vec_id"), F.lit(0.0).alias("score")), k)
    order = F.shiftrightunsigned(F.xxhash64("id", F.lit(11)), 1)
    share = min(1.0, 1.2 * SAMPLE_ROWS / n + 100 / n)
    sample = rows.select("id", F.transform("vector", lambda v: v.cast("double")).alias("vector"), order.alias("order"))
    sample = sample.where(F.col("order") <= F.lit(min((1 << 63) - 1, int(share * (1 << 63))))).orderBy("order", "id", "vector").limit(SAMPLE_ROWS).toArrow()
    if not len(sample):  # few rows, and none drawn
        sample = rows.select("id", F.transform("vector", lambda v: v.cast("double")).alias("vector")).orderBy(order, "id", "vector").limit(1).toArrow()
    quantiser = table.sparkSession.sparkContext.broadcast(Quantiser(_matrix(sample.column("vector")), n, k))

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = _matrix(batch.column("vector"))
            of = quantiser.value.lists(x)
            codes = quantiser.value.codes(x, of)
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(of, pa.int64()), pa.array([c.tobytes() for c in codes], pa.binary())], ["id", "list", "code"])

    filed = keep(rows.mapInArrow(encode, "id long, list long, code binary"), "codes")
    sizes = np.zeros(len(quantiser.value.centres), np.int64)
    for row in filed.groupBy("list").count().collect():  # a row per list: MAX_LISTS at most
        sizes[row["list"]] = row["count"]
    first, pieces, at, room = np.zeros(len(sizes), np.int64), np.ones(len(sizes), np.int64), 0, block_rows
    for i, size in enumerate(sizes):
        if size > block_rows:
            at, room = at + (room < block_rows), block_rows
            first[i], pieces[i] = at, -(-size // block_rows)
            at += pieces[i]
        else:
            if size > room:
                at, room = at + 1, block_rows
            first[i] = at
            room -= size
    lookup = lambda v: F.element_at(F.array(*[F.lit(int(x)) for x in v]), (F.col("list") + 1).cast("int"))
    parts = quantiser.value.parts

    def block_of_codes(key: tuple, table: pa.Table) -> pa.Table:
        order = np.lexsort((table.column("id").to_numpy(), table.column("list").to_numpy()))
        some = table.take(pa.array(order))
        one = lambda x: pa.array([x], pa.binary())
        return pa.table({"block": pa.array([key[0].as_py()], pa.int64()), "ids": one(some.column("id").to_numpy().astype("<i8").tobytes()), "lists": one(some.column("list").to_numpy().astype("<i4").tobytes()), "codes": one(b"".join(some.column("code").to_pylist()))})

    placed = filed.withColumn("block", (lookup(first) + F.pmod(F.xxhash64("id", F.lit(5)), lookup(pieces))).cast("long"))
    index = placed.groupBy("block").applyInArrow(block_of_codes, "block long, ids binary, lists binary, codes binary")

    def route(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            seen = quantiser.value.visited(_matrix(batch.column("vector")))
            blocks = [np.unique(np.concatenate([np.arange(first[i], first[i] + pieces[i]) for i in s])) for s in seen]
            of = pa.array(np.repeat(np.arange(len(batch)), [len(b) for b in blocks]))
            yield pa.RecordBatch.from_arrays([batch.column("id").take(of), batch.column("vector").take(of), pa.array(np.concatenate(blocks) if blocks else [], pa.int64())], ["id", "vector", "block"])

    packs = max(1, -(-n // (every * PACK_ROWS)))
    wide = rows.where(F.pmod("id", F.lit(every)) == 0).withColumn("vector", F.transform("vector", lambda v: v.cast("double")))
    asked = wide.mapInArrow(route, "id long, vector array<double>, block long")
    asked = _packs(asked.withColumn("pack", F.pmod(F.xxhash64("id", F.lit(1)), F.lit(packs)).cast("long")), ["block", "pack"], False)

    def find(row: dict) -> tuple:
        (qi, q), quant = _queries(row), quantiser.value
        xi, of = np.frombuffer(row["ids"], "<i8"), np.frombuffer(row["lists"], "<i4")
        codes = np.frombuffer(row["codes"], np.uint8).reshape(len(xi), parts)
        cuts = np.flatnonzero(np.diff(of, prepend=-1, append=-1))
        wanted, tables = quant.visited(q), quant.tables(q)
        coarse = _padded(q, quant.width)[:, : quant.width] @ quant.centres.T
        ids, near = [], []
        for j in range(len(q)):
            far = np.full(len(xi), -np.inf, np.float32)
            asks = set(wanted[j].tolist())
            for lo, hi in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
                if int(of[lo]) in asks:
                    total = np.full(hi - lo, coarse[j, of[lo]], np.float32)
                    for t, c in zip(tables, codes[lo:hi].T, strict=True):
                        total += t[j][c]
                    far[lo:hi] = total
            may = _first(far, depth * k + 1)
            may = may[(far[may] > -np.inf) & (xi[may] != qi[j])]
            ids.append(xi[may])
            near.append(far[may].astype(float))
        return np.repeat(qi, [len(x) for x in ids]), np.concatenate(ids), np.concatenate(near)

    survivors = _ranked(_meet(index, asked, find, "double"), depth * k).select("query_id", "vec_id").distinct()
    queries = wide.select(F.col("id").alias("query_id"), F.col("vector").alias("_q"))
    fetched = survivors.join(rows.select(F.col("id").alias("vec_id"), F.col("vector").alias("_x")), "vec_id").join(queries, "query_id")
    exact = F.aggregate(F.zip_with("_q", "_x", lambda a, b: F.coalesce(a, F.lit(0.0)) * F.coalesce(b.cast("double"), F.lit(0.0))), F.lit(0.0), lambda s, v: s + v)
    return _ranked(fetched.select("query_id", "vec_id", exact.alias("score")), k)
