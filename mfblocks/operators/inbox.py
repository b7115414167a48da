"""Rounds of least squares in blocks that put the vectors they need in place as they are read.

A row of a block is stored as the places, in the block's inbox, of the vectors that it is solved from. A half-step is one task
a block, without a shuffle: it reads its block, and the other side's stored factors as they come, puts those that the block
needs into the inbox, solves the rows and stores their factors. That is for blocks that need most of the other side's vectors,
as blocks of many ratings do; where few are needed, the block engine (``als.BlockALS``) ships less. Ratings are laid out once
for any solver and penalty. The result is the block engine's, but for rounding.

A row with fewer ratings than the rank is solved from the products of its sources with each other, a smaller system of the
same solution; descent goes over residuals, as the block engine's does.
"""

from __future__ import annotations

import time
from collections import defaultdict
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import SEED
from ..sources.ratings import clean
from ..storage import discard, generation
from .cells import _md5_head
from .kernels import descended, solve_rows

#: Ratings of a block, and bytes of its inbox, at most; rows with more ratings than half a block are the block engine's.
BLOCK_RATINGS, INBOX_BYTES = 8_000_000, 400 << 20
#: Share of the other side's vectors that a block needs at least, and blocks of a side at most, for all to be read.
NEEDED, MOST_BLOCKS = 0.5, 96
#: Vectors, needed ids and ratings of a stored row: Spark reads 4,096 rows of a file at once, whose bytes these bound.
CHUNK_ROWS, NEED_ROWS, PART_RATINGS = 16, 512, 512
#: Rows that a task gives back at once.
GIVEN = 1024
#: Numbers gathered at once: for systems, and for a sweep.
TILE, SWEEP = 1 << 18, 1 << 19
#: Bins in which ratings are counted to bound the ratings of a row.
BINS = 1 << 16

_CHUNK, _PART, _NEED, _OWN = range(4)
_ROWS = "block int, kind int, other int, a long, b long, x binary, y binary, z binary, w binary"
_FACTORS = "block int, ids binary, f binary, error double, square double"


def _rows(n: int, *columns: np.ndarray | int, cuts: tuple = ()) -> Iterator[pa.RecordBatch]:
    """n stored rows: numbers that all or each of them have, then for each of x, y, z, w its values and where they are cut."""
    of = [np.broadcast_to(np.asarray(c, t), n) for c, t in zip(columns, (np.int32, np.int32, np.int32, np.int64, np.int64), strict=True)]
    for lo in range(0, n, GIVEN):
        hi = min(n, lo + GIVEN)
        held = [_cut(v, at[lo : hi + 1]) for v, at in cuts] + [pa.nulls(hi - lo, pa.binary())] * (4 - len(cuts))
        yield pa.RecordBatch.from_arrays([*[pa.array(c[lo:hi]) for c in of], *held], ["block", "kind", "other", "a", "b", *"xyzw"])


def _cut(values: np.ndarray, at: np.ndarray) -> pa.Array:
    """A binary value for the rows of ``values`` between each two places."""
    data = np.ascontiguousarray(values[at[0] : at[-1]])
    width = data.nbytes // max(1, len(data))
    return pa.Array.from_buffers(pa.binary(), len(at) - 1, [None, pa.py_buffer(((at - at[0]) * width).astype(np.int32)), pa.py_buffer(data)])


def _numbers(column: pa.Array, lo: int, hi: int, kind: type) -> np.ndarray:
    """The numbers of rows lo to hi of a binary column, one after another; a copy."""
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64 if pa.types.is_large_binary(column.type) else np.int32)[column.offset : column.offset + len(column) + 1]
    if data is None or at[lo] == at[hi]:
        return np.zeros(0, kind)
    return np.frombuffer(data[int(at[lo]) : int(at[hi])].to_pybytes() if int(at[lo]) % 8 else data[int(at[lo]) : int(at[hi])], kind)


def first_factors(ids: np.ndarray, side: str, rank: int, seed: int = SEED) -> np.ndarray:
    """``hashing.first_factor`` of all dimensions, a row for each id."""
    out = np.empty((len(ids), rank), np.float32)
    text = np.array([str(x).encode() for x in ids.tolist()], dtype=bytes)
    size, held = np.char.str_len(text), np.zeros((5, 1 << 14), np.uint32)
    for length in np.unique(size).tolist():
        same = np.flatnonzero(size == length)
        for lo in range(0, len(same), held.shape[1]):
            some = same[lo : lo + held.shape[1]]
            raw = np.zeros((len(some), 64), np.uint8)
            raw[:, :2] = np.frombuffer(f"{side[0]}:".encode(), np.uint8)
            raw[:, 2 : 2 + length] = text[some].astype(f"S{length}").view(np.uint8).reshape(len(some), length)
            for d in range(rank):
                tail = f":{d}:{seed}".encode()
                end = 2 + length + len(tail)
                raw[:, 2 + length : 56] = np.frombuffer((tail + b"\x80").ljust(54 - length, b"\0"), np.uint8)
                words = [w.copy() for w in raw.view("<u4")[:, : end // 4 + 1].T]
                words += [0] * (14 - len(words)) + [8 * end, 0]
                out[some, d] = _md5_head(words, len(some), held) / 4294967296.0 * (1 / rank**0.5)
    return out


def _classes(degree: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    """(degree, rows) for each degree."""
    order = np.argsort(degree, kind="stable")
    cuts = np.flatnonzero(np.diff(degree[order], prepend=-1, append=-1))
    for lo, hi in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
        yield int(degree[order[lo]]), order[lo:hi]


def _gathered(received: np.ndarray, index: np.ndarray) -> np.ndarray:
    """The sources of rows of one degree: (rows, degree, rank), as they are stored."""
    return np.take(received, index.ravel(), axis=0, mode="clip").reshape(*index.shape, received.shape[1])


def solved(received: np.ndarray, addr: np.ndarray, ptr: np.ndarray, ratings: np.ndarray, lam: float) -> tuple[np.ndarray, float]:
    """The rows' solutions and their squared error. With A the sources of a row, x = A' b where (A A' + lam I) b = r, whose
    residual is lam b: the smaller system where a row has fewer ratings than the rank."""
    k, n, error = received.shape[1], len(ptr) - 1, 0.0
    x = np.zeros((n, k))
    for d, rows in _classes(np.diff(ptr)):
        if d > TILE // k:  # a row's ratings in slices
            for row in rows.tolist():
                lo, hi, g, h = int(ptr[row]), int(ptr[row + 1]), np.zeros((k, k)), np.zeros(k)
                for at in range(lo, hi, TILE // k):
                    some = slice(at, min(hi, at + TILE // k))
                    f, r = received[addr[some]].astype(np.float64), ratings[some].astype(np.float64)
                    g, h, error = g + f.T @ f, h + f.T @ r, error + float(r @ r)
                y = x[row] = solve_rows(g[None], h[None], lam)[0]
                error += float(y @ g @ y - 2 * y @ h)
            continue
        step, diagonal = max(1, TILE // (d * k)), np.arange(d)
        for lo in range(0, len(rows), step):
            some = rows[lo : lo + step]
            at = ptr[some][:, None] + diagonal
            f, r = _gathered(received, addr[at]).astype(np.float64), ratings[at].astype(np.float64)
            if d < k:
                a = f @ f.transpose(0, 2, 1)
                a[:, diagonal, diagonal] += lam
                b = np.linalg.solve(a, r[:, :, None])
                x[some] = (b.transpose(0, 2, 1) @ f)[:, 0]
                error += lam * lam * float(np.einsum("mdo,mdo->", b, b))
            else:
                ft = f.transpose(0, 2, 1)
                x[some] = y = solve_rows(ft @ f, (ft @ r[:, :, None])[:, :, 0], lam)
                e = r - (f @ y[:, :, None])[:, :, 0]
                error += float(np.einsum("md,md->", e, e))
    return x, error


def swept(received: np.ndarray, addr: np.ndarray, ptr: np.ndarray, ratings: np.ndarray, own: np.ndarray, lam: float) -> tuple[np.ndarray, float]:
    """``kernels.descended``, a sweep over the coordinates, with rows of one degree side by side."""
    k, error, x, few = received.shape[1], 0.0, own.astype(np.float64), []
    for d, rows in _classes(np.diff(ptr)):
        if len(rows) * d < 512 or d > SWEEP // k:
            few.append(rows)
            continue
        step, places = max(1, SWEEP // (d * k)), np.arange(d)
        for lo in range(0, len(rows), step):
            some = rows[lo : lo + step]
            at = ptr[some][:, None] + places
            f = _gathered(received, addr[at.T]).astype(np.float64)  # (degree, rows, rank)
            y, square = np.ascontiguousarray(x[some].T), np.einsum("dmk,dmk->km", f, f)
            e = ratings[at.T] - np.einsum("dmk,mk->dm", f, x[some])
            f, held = np.ascontiguousarray(f.transpose(2, 0, 1)), np.empty(e.shape)
            for t in range(k):
                np.multiply(e, f[t], out=held)
                moved = (np.add.reduce(held, axis=0) + square[t] * y[t]) / (lam + square[t]) - y[t]
                y[t] += moved
                np.multiply(f[t], moved, out=held)
                np.subtract(e, held, out=e)
            x[some] = y.T
            error += float(np.einsum("dm,dm->", e, e))
    if few:
        rows = np.sort(np.concatenate(few))
        n = np.diff(ptr)[rows]
        new = np.append(0, np.cumsum(n))
        at = np.repeat(ptr[rows] - new[:-1], n) + np.arange(new[-1])
        x[rows], e, _ = descended(received, addr[at], new, ratings[at], own[rows], lam)
        error += e
    return x, error


@dataclass
class _Held:
    """What came for one block; vectors that came before all of the block's needs were known wait."""

    inbox: np.ndarray | None = None
    known: int = 0
    needs: dict[int, list] = field(default_factory=lambda: defaultdict(list))
    waiting: list[tuple] = field(default_factory=list)
    parts: list[tuple] = field(default_factory=list)
    own: list[tuple] = field(default_factory=list)

    def ready(self) -> bool:
        return self.inbox is not None and self.known == len(self.inbox)

    def put(self, block: int, ids: np.ndarray, f: np.ndarray) -> None:
        """Those of a block's vectors that are needed, to their places."""
        if (np.diff(ids) < 0).any():
            order = np.argsort(ids)
            ids, f = ids[order], f[order]
        if block not in self.needs:
            return
        if len(self.needs[block]) > 1:  # in pieces, as they were read
            pieces = sorted(self.needs[block], key=lambda piece: piece[0])
            self.needs[block] = [(pieces[0][0], np.concatenate([x for _, x in pieces]))]
        start, needed = self.needs[block][0]
        lo, hi = np.searchsorted(needed, (ids[0], ids[-1])).tolist()
        hi += hi < len(needed) and needed[hi] == ids[-1]
        self.inbox[start + lo : start + hi] = f if hi - lo == len(ids) else f[np.searchsorted(ids, needed[lo:hi])]


@dataclass(frozen=True)
class Laid:
    """Of each side its number of blocks, and the stored rows of its blocks: parts and needs."""

    blocks: dict[str, int]
    rows: dict[str, DataFrame]
    stored: DataFrame

    def drop(self) -> None:
        discard(self.stored)


def _other(side: str) -> str:
    return "item" if side == "user" else "user"


def lay(r: DataFrame, rank: int) -> Laid | None:
    """Ratings laid out for fits of ``rank``; those of a pair that is there again are averaged, rows with a null id and pairs
    without a finite rating go. None for the block engine's cases: no ratings, ids that aren't integers, rows that may have
    more than half a block's ratings, blocks that need few of the other side's vectors."""
    if any(dict(r.dtypes)[s] not in ("tinyint", "smallint", "int", "bigint") for s in ("user", "item")):
        return None
    r = r.select(*[F.col(s).cast("long").alias(s) for s in ("user", "item")], F.col("rating").cast("double").alias("rating"))
    r = r.where(F.col("user").isNotNull() & F.col("item").isNotNull() & F.col("rating").isNotNull())
    fullest = lambda s: r.groupBy(F.pmod(F.xxhash64(s), F.lit(BINS)).alias("bin")).count().agg(F.max("count")).first()[0]
    with ThreadPoolExecutor(3) as pool:
        counts = pool.submit(lambda: r.agg(F.count("*"), F.approx_count_distinct("user"), F.approx_count_distinct("item"), F.count_if(F.isnan("rating") | (F.abs("rating") == F.lit(float("inf"))))).first())
        bins = [pool.submit(fullest, s) for s in ("user", "item")]
        n, users, items, odd = counts.result()
        if not n or max(b.result() for b in bins) > BLOCK_RATINGS // 2:
            return None
    r = clean(r) if odd else r
    cores, blocks = r.sparkSession.sparkContext.defaultParallelism, {}
    for s, there in (("user", items), ("item", users)):
        need = max(-(-n // BLOCK_RATINGS), -(-n * rank * 4 // INBOX_BYTES) if there * rank * 4 > INBOX_BYTES else 1)
        b = blocks[s] = -(-need // cores) * cores
        if b > max(cores, MOST_BLOCKS) or b > cores and 1 - (1 - 1 / b) ** (n / max(1, there)) < NEEDED:
            return None
    by = lambda s: F.pmod(F.xxhash64(s), F.lit(blocks[s])).cast("int")
    first, total = blocks["user"], sum(blocks.values())

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Each batch cut by user block, and by item block: a row of bytes for each."""
        for batch in batches:
            user, item, user_block, item_block, rating = (batch.column(c).to_numpy() for c in ("user", "item", "user_block", "item_block", "rating"))
            for begin, mine, yours, dst, src in ((0, user_block, item_block, user, item), (first, item_block, user_block, item, user)):
                order = np.argsort(mine, kind="stable")
                cuts = np.flatnonzero(np.diff(mine[order], prepend=-1, append=-1))
                yield from _rows(len(cuts) - 1, begin + mine[order[cuts[:-1]]], 0, 0, 0, 0, cuts=tuple((c[order], cuts) for c in (dst, src, yours, rating)))

    dealt = r.select("user", "item", by("user").alias("user_block"), by("item").alias("item_block"), "rating").mapInArrow(deal, _ROWS)
    stored = generation(dealt.repartitionById(total, F.col("block")).mapInArrow(_pack, _ROWS), "inbox")
    return Laid(blocks, {"user": stored.where(F.col("block") < first), "item": stored.where(F.col("block") >= first).withColumn("block", F.col("block") - first)}, stored)


def _pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A block's ratings as parts of whole rows, and the vectors that it needs of each block."""
    held = defaultdict(list)
    for batch in batches:
        columns = [batch.column(c) for c in "xyzw"]
        for i, b in enumerate(batch.column("block").to_pylist()):
            held[b].append([_numbers(c, i, i + 1, kind).copy() for c, kind in zip(columns, (np.int64, np.int64, np.int32, np.float64), strict=True)])
    batch = columns = None
    for b in list(held):
        mine = held.pop(b)
        dst, src, of, r = ([c[i] for c in mine] for i in range(4))
        del mine
        yield from _packed(b, dst, src, of, r)


def _joined(parts: list[np.ndarray]) -> np.ndarray:
    out = np.concatenate(parts)
    parts.clear()
    return out


def _packed(b: int, dst: list, src: list, src_block: list, r: list) -> Iterator[pa.RecordBatch]:
    sources, place = np.unique(_joined(src), return_inverse=True)
    of = np.empty(len(sources), np.int32)
    of[place] = _joined(src_block)
    order = np.lexsort((sources, of))  # of the inbox: by block, then id
    at = np.empty(len(sources), np.int64)
    at[order] = np.arange(len(sources))
    place = at[place]
    ids, cell = np.unique(_joined(dst), return_inverse=True)
    cell *= len(sources)
    cell += place
    del place
    by_cell = np.argsort(cell, kind="stable")
    cell, r = cell[by_cell], _joined(r)[by_cell]
    del by_cell
    first = np.flatnonzero(np.diff(cell, prepend=-1))
    if len(first) < len(cell):  # pairs that are there again
        r, cell = np.add.reduceat(r, first) / np.diff(first, append=len(cell)), cell[first]
    del first
    degree = np.bincount(cell // len(sources))
    cell %= len(sources)
    addr, r = cell.astype(np.uint32), r.astype(np.float32)
    del cell
    ends = np.append(0, np.cumsum(degree))
    cuts = [0]  # rows of a part
    while cuts[-1] < len(ids):
        cuts.append(max(cuts[-1] + 1, int(np.searchsorted(ends, ends[cuts[-1]] + PART_RATINGS, side="right")) - 1))
    cuts = np.array(cuts)
    yield from _rows(len(cuts) - 1, b, _PART, 0, 0, 0, cuts=((ids, cuts), (degree, cuts), (addr, ends[cuts]), (r, ends[cuts])))
    blocks = np.append(np.flatnonzero(np.diff(of[order], prepend=-1)), len(order))
    cuts = np.unique(np.append(blocks, np.arange(0, len(order), NEED_ROWS)))
    yield from _rows(len(cuts) - 1, b, _NEED, of[order[cuts[:-1]]], cuts[:-1], len(sources), cuts=((sources[order], cuts),))


def _step(side: str, rank: int, lam: float, solver: str):
    """What a block's task does; with solver "start" it gives the block's first factors."""

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, _Held] = defaultdict(_Held)
        for batch in batches:
            block, kind, other, a, b = (batch.column(c).to_numpy() for c in ("block", "kind", "other", "a", "b"))
            x, y, z, w = (batch.column(c) for c in "xyzw")
            new = (np.diff(block, prepend=-1) != 0) | (np.diff(kind, prepend=-1) != 0) | (np.diff(other, prepend=-1) != 0)
            runs = np.append(np.flatnonzero(new), len(block)).tolist()
            for lo, hi in zip(runs[:-1], runs[1:], strict=True):
                me, what, there = held[int(block[lo])], int(kind[lo]), int(other[lo])
                ids = _numbers(x, lo, hi, np.int64)
                if what == _CHUNK:
                    f = _numbers(y, lo, hi, np.float32).reshape(-1, rank)
                    if me.ready():
                        me.put(there, ids, f)
                    else:
                        me.waiting.append((there, ids.copy(), f.copy()))
                elif what == _PART:
                    me.parts.append(tuple(v.copy() for v in (ids, _numbers(y, lo, hi, np.int64), _numbers(z, lo, hi, np.uint32), _numbers(w, lo, hi, np.float32))))
                elif what == _OWN:
                    me.own.append((ids.copy(), _numbers(y, lo, hi, np.float32).reshape(-1, rank).copy()))
                elif solver != "start":
                    if me.inbox is None:
                        me.inbox = np.empty((int(b[lo]), rank), np.float32)
                    me.known += len(ids)
                    me.needs[there] += [(int(a[i]), _numbers(x, i, i + 1, np.int64).copy()) for i in range(lo, hi)]
        batch = x = y = z = w = ids = f = None
        for p in list(held):
            if held[p].parts:
                yield from done(p, held.pop(p))

    def done(p: int, me: _Held) -> Iterator[pa.RecordBatch]:
        while me.waiting:
            me.put(*me.waiting.pop())
        me.needs.clear()
        ids, degree, addr, r = (_joined([part[i] for part in me.parts]) for i in range(4))
        me.parts.clear()
        ptr, error = np.append(0, np.cumsum(degree)), 0.0
        if solver == "start":
            new = first_factors(ids, side, rank)
        elif solver == "ccd":
            own_ids, own = (np.concatenate([x[i] for x in me.own]) for i in range(2))
            me.own.clear()
            order = np.argsort(own_ids)
            new, error = swept(me.inbox, addr, ptr, r, own[order[np.searchsorted(own_ids[order], ids)]], lam)
        else:
            new, error = solved(me.inbox, addr, ptr, r, lam)
        me.inbox, given = None, GIVEN * CHUNK_ROWS
        order = np.argsort(ids, kind="stable")
        for lo in range(0, len(ids), given):
            some = order[lo : lo + given]
            f = new[some].astype(np.float32)
            y, cuts = f.astype(np.float64), np.append(np.arange(0, len(f), CHUNK_ROWS), len(f))
            n = len(cuts) - 1
            sums = [pa.array(np.append(v, np.zeros(n - 1))) for v in (error if lo == 0 else 0.0, float(np.einsum("nk,nk->", y, y)))]
            yield pa.RecordBatch.from_arrays([pa.array(np.full(n, p, np.int32)), _cut(ids[some], cuts), _cut(f, cuts), *sums], ["block", "ids", "f", "error", "square"])

    return step


def _half(laid: Laid, side: str, rank: int, lam: float, solver: str, there: DataFrame | None, own: DataFrame | None) -> DataFrame:
    """The side's new factors, stored, from the other side's (``there``) and, for descent, its own before: one task a block."""
    zero, none = F.lit(0).cast("long"), F.lit(None).cast("binary")

    def task(b: int) -> DataFrame:
        rows = laid.rows[side].where(F.col("block") == b)
        if solver == "ccd":
            rows = rows.unionAll(own.where(F.col("block") == b).select("block", F.lit(_OWN), F.lit(0), zero, zero, "ids", "f", none, none))
        if there is not None:
            rows = rows.unionAll(there.select(F.lit(b), F.lit(_CHUNK), "block", zero, zero, "ids", "f", none, none))
        return rows.coalesce(1).mapInArrow(_step(side, rank, lam, solver), _FACTORS)

    return generation(_apart([task(b) for b in range(laid.blocks[side])]), f"factors-{side}")


def _apart(tasks: list[DataFrame]) -> DataFrame:
    """All rows, each frame's in a task of its own. Spark would put frames of one partition into one task together; it
    doesn't where one of them is partitioned in another way, as the last, which has no rows, is."""
    nothing = tasks[0].sparkSession.range(0, 2, 1, 2).mapInArrow(lambda batches: iter([x for x in batches if x is None]), tasks[0].schema)
    return reduce(DataFrame.unionAll, [*tasks, nothing])


def trace(laid: Laid, rank: int, solver: str = "exact", lam: float = 0.05, eps: float = 0.01, most: int = 30) -> list[tuple[int, float, float]]:
    """(iter, seconds since preparation, objective), users first, until the objective changes by less than the share ``eps``."""
    if not lam > 0:
        raise ValueError("a penalty above 0 is needed")
    sides = ("user", "item")
    factors = {s: _half(laid, s, rank, lam, "start", None, None) for s in (sides if solver == "ccd" else ("item",))}
    out, last, began = [], None, time.time()
    try:
        for it in range(1, most + 1):
            for s in sides:
                new = _half(laid, s, rank, lam, solver, factors[_other(s)], factors.get(s))
                if s in factors:
                    discard(factors[s])
                factors[s] = new
            (error, square), (_, more) = (factors[s].agg(F.sum("error"), F.sum("square")).first() for s in ("item", "user"))
            value = max(0.0, error) + lam * (square + more)
            out.append((it, round(time.time() - began, 2), value))
            if last is not None and abs(last - value) < eps * (abs(last) or 1.0):
                break
            last = value
        return out
    finally:
        for f in factors.values():
            discard(f)
