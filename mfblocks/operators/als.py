"""The block engine: alternating least squares, or coordinate descent, over blocks of factors.

Both sides' ratings are laid out once, by the block of the row that they help to solve, in tables that
are bucketed by that block; so are the factors, and the links that say which vectors of a block go
where. A half-step joins links and factors where they lie, gathers for each pair of blocks the vectors
that the destination needs, ships each such message once, and solves the destination's rows beside
their ratings: the messages are all that moves. Rows with more ratings than a chunk are summed in
parts where the ratings are and solved from the sums.

Blocks are stored in chunks of bounded size, their number follows from the ratings and the rank unless
it is given, and systems are solved a slice at a time.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401  pa.compute
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.hashing import SEED, address_bits, first_factor
from ..plans.blocks import Blocker, address_table, addressed
from ..plans.cost import choose_blocks
from ..sources.ratings import clean
from ..storage import Bucketed, bucketed, generation
from .kernels import descended, normal_equations, pack_lower, solve_rows, solved, sweep_rows, unpack_lower

ARCHITECTURES = ("broadcast_all", "data_parallel", "stale_data_parallel", "model_parallel")
JOINS = ("block", "all_to_all", "vertex")
LAYOUTS = ("tuples", "arrays", "sorted", "indexed", "encoded")
#: Bytes that the broadcasting designs may send to the driver and to each worker.
BROADCAST_BYTES = 256 << 20
#: Bytes of factors that are sent to the pairs whose error is asked, in place of joins.
SENT_BYTES = 16 << 20
#: Bytes of factors that a block has at most, where the number of blocks is chosen.
BLOCK_BYTES = 256 << 20
#: Chunks of factors whose feature sums one task adds up for the dependency filter.
CORR_TASKS = 64


@dataclass(frozen=True)
class BlockALS:
    """See ``fit``. ``solver`` "ccd" sweeps coordinates over residuals instead of solving; ``staleness`` s
    lets a block (or, in the stale data-parallel design, a worker) read factors up to s rounds old, by a
    fixed rule that stands in for an asynchronous schedule. ``schedule`` "priority" then updates, of each
    block, the ``share`` of rows that changed most when they were last updated, and a tenth of the
    others; ``max_corr`` updates together only features of the other side that are at most so correlated.

    ``layout`` names how in-blocks are stored (see ``layouts``); all but the encoded one look vectors up
    by id, by search or, with ``lookup`` "map", by a hash map. ``sort`` says who puts a block's ratings in
    order: Spark, or a stable or quick sort of the packed block. ``cache`` false reads the ratings anew
    in every half-step, as earlier systems did. A stored chunk of a block holds ``chunk_rows`` ratings or
    ``factor_rows`` factors; systems of at most ``slice_numbers`` numbers are solved at once. Without ``user_blocks`` or ``item_blocks`` their number
    is chosen from the ratings, rows and rank."""

    rank: int = 10
    lam: float = 0.05
    reg: str = "plain"
    max_iter: int = 10
    eps: float = 0.01
    eps_mode: str = "abs"
    first: str = "user"
    user_blocks: int | None = None
    item_blocks: int | None = None
    arch: str = "model_parallel"
    join: str = "block"
    layout: str = "encoded"
    dtype: str = "float"
    mode: str = "bucketed"
    solver: str = "exact"
    inner: int = 1
    staleness: int = 0
    assigner: str = "hash"
    seed: int = SEED
    chunk_ratings: int = 4_000_000
    dup: str = "avg"
    strict: bool = False
    lookup: str = "address"
    cache: bool = True
    sort: str = "spark"
    schedule: str = "all"
    share: float = 0.2
    max_corr: float | None = None
    slice_numbers: int = 1 << 22
    chunk_rows: int = 1 << 20
    factor_rows: int = 1 << 16
    workers: int = 8

    def fit(self, ratings: DataFrame | Laid, validation: DataFrame | None = None) -> FactorModel:
        """Train until the objective changes by less than eps (absolutely, or as a share with "rel"), or
        max_iter. With a validation set the model of the round with its least error is returned. Ratings
        that were laid out before (``lay``) serve any rank, penalty and solver; the caller drops them."""
        began = time.time()
        blocks = self.arch == "model_parallel" and self.join == "block"
        if self.staleness and not blocks and self.arch != "stale_data_parallel":
            raise ValueError("staleness needs the block join or the stale data-parallel design")
        if (self.schedule != "all" or self.max_corr is not None) and (self.solver != "ccd" or not blocks):
            raise ValueError("a schedule needs coordinate descent in blocks")
        laid = ratings if isinstance(ratings, Laid) else self.lay(ratings)
        me, r, size, sides, mirrors = replace(self, user_blocks=laid.size["user"].blocks, item_blocks=laid.size["item"].blocks), laid.ratings, laid.size, laid.sides, laid.mirrors
        stored: list[Bucketed] = [] if laid is ratings else laid.stored()
        try:
            with ThreadPoolExecutor(2) as pool:
                factors = dict(pool.map(lambda s: (s, me._start(laid.address[s], s, size[s])), size))
            prepared, trace, best, last = time.time() - began, [], None, None
            past, held = {s: [factors[s]] for s in size}, list(factors.values())
            for it in range(1, self.max_iter + 1):
                began = time.time()
                for s in (self.first, _other(self.first)):
                    new = me._half(r, sides.get(s), mirrors.get(s), s, size[s], size[_other(s)], past, factors[s].frame, it)
                    factors[s] = bucketed(new, f"factors_{s}_{it}", size[s].blocks, "block", dealt=True)
                    past[s] = [factors[s], *past[s]][: self.staleness + 1]
                    held.append(factors[s])
                model = FactorModel(_flat(factors["user"].frame), _flat(factors["item"].frame), me, [], laid.rows)
                value, train = me._measured(model, r, {s: f.frame for s, f in factors.items()}, _other(self.first))
                row = {"iter": it, "objective": value, "rmse_train": train, "rmse_val": model.rmse(validation) if validation is not None else None, "prepare_sec": prepared, "sec": time.time() - began}
                trace.append(row)
                if best is None or validation is None or row["rmse_val"] is not None and row["rmse_val"] <= best[0]:
                    best = (row["rmse_val"], dict(factors))
                needed = {id(t) for t in (*best[1].values(), *(t for p in past.values() for t in p))}
                for t in [t for t in held if id(t) not in needed]:
                    held.remove(t)
                    t.drop()
                change = abs(last - value) if last is not None else float("inf")
                if change < self.eps * (abs(last) if self.eps_mode == "rel" and last else 1.0):
                    break
                last = value
            final = best[1] if best else factors
            stored += held
            with ThreadPoolExecutor(2) as pool:
                return FactorModel(*pool.map(lambda s: generation(_flat(final[s].frame), f"model-{s}"), ("user", "item")), me, trace, laid.rows)
        finally:
            for t in stored:
                t.drop()

    def lay(self, ratings: DataFrame, rank: int | None = None) -> Laid:
        """The ratings cleaned, addressed and laid out, for fits of at most ``rank``; independent jobs share the cluster."""
        blocks = self.arch == "model_parallel" and self.join == "block"
        me, r = replace(self, rank=rank or self.rank).prepared(ratings)
        size = {s: Blocker(self.assigner, b) for s, b in (("user", me.user_blocks), ("item", me.item_blocks))}
        with ThreadPoolExecutor(8) as pool:
            address = dict(pool.map(lambda s: (s, generation(address_table(r, s, size[s]), f"address_{s}")), size))
            rows = pool.submit(lambda: sum(a.count() for a in address.values()))
            laid = {s: pool.submit(me.laid_out, r, s, size[s], size[_other(s)], address[_other(s)]) for s in (size if blocks else ())}
            mirrored = {s: pool.submit(me._mirrors, r, s) for s in (size if self.join == "vertex" else ())}
            return Laid(r, size, address, *({s: f.result() for s, f in x.items()} for x in (laid, mirrored)), rows.result())

    def prepared(self, ratings: DataFrame) -> tuple[BlockALS, DataFrame]:
        """The options with their numbers of blocks, and the cleaned ratings."""
        r = clean(ratings, self.dup, self.strict)
        r = generation(r, "ratings") if self.cache else r
        if self.user_blocks and self.item_blocks:
            return self, r
        n, users, items = r.agg(F.count("*"), F.approx_count_distinct("user"), F.approx_count_distinct("item")).first()
        pick = lambda rows: max(choose_blocks(n, rows, self.chunk_ratings, self.workers), -(-rows * self.rank * 8 // BLOCK_BYTES))
        return replace(self, user_blocks=self.user_blocks or pick(users), item_blocks=self.item_blocks or pick(items)), r

    def built(self, r: DataFrame) -> tuple[dict[str, Blocker], dict[str, dict], dict[str, Bucketed]]:
        """Blockers, laid-out sides and first factors of prepared ratings, for measures; the caller drops them."""
        size = {s: Blocker(self.assigner, b) for s, b in (("user", self.user_blocks), ("item", self.item_blocks))}
        address = {s: generation(address_table(r, s, size[s]), f"address_{s}") for s in size}
        return size, {s: self.laid_out(r, s, size[s], size[_other(s)], address[_other(s)]) for s in size}, {s: self._start(address[s], s, size[s]) for s in size}

    def largest_system(self, r: DataFrame) -> int:
        """Bytes of the largest systems held at once while the users are solved from prepared ratings."""
        size, sides, start = self.built(r)
        step = self._block_step(sides["user"], size["user"], size["item"], [start["item"].frame], start["user"].frame, 1)
        try:
            return step.agg(F.max("peak")).first()[0] or 0
        finally:
            for t in (*start.values(), *[t for side in sides.values() for t in side.values()]):
                if isinstance(t, Bucketed):
                    t.drop()

    def _measured(self, model: FactorModel, r: DataFrame, factors: dict[str, DataFrame], last: str) -> tuple[float, float | None]:
        """The objective and the training error. The block join sums both while it solves the last side."""
        if "error" not in factors[last].columns or self.staleness:
            square, n = model.squares(r)
            return model.penalised(square), (square / n) ** 0.5 if n else None
        rows = [factors[s].select(F.lit(s == last).alias("last"), "error", "n", "square") for s in factors]
        e, n, square = rows[0].unionAll(rows[1]).agg(F.sum(F.when(F.col("last"), F.col("error"))), F.sum(F.when(F.col("last"), F.col("n"))), F.sum("square")).first()
        if not n:
            return 0.0, None
        return max(0.0, e) + self.lam * square, (max(0.0, e) / n) ** 0.5

    # preparation

    def _number(self) -> str:
        return "float" if self.dtype == "float" else "double"

    def _start(self, address: DataFrame, side: str, by: Blocker) -> Bucketed:
        """First factors, in chunks of blocks."""
        f = F.array(*[first_factor(side[0], "id", d, self.rank, self.seed).cast(self._number()) for d in range(self.rank)])
        return bucketed(_as_blocks(address.select("id", f.alias("f")), by, self), f"factors_{side}_0", by.blocks, "block", dealt=True)

    def first_blocks(self, address: DataFrame, side: str) -> DataFrame:
        """(block, ids, f): first factors, a row per block in the order of the local index, as cells of a grid need them."""
        f = F.array(*[first_factor(side[0], "id", d, self.rank, self.seed).cast(self._number()) for d in range(self.rank)])
        rows = address.select("block", F.struct("local", "id", f.alias("f")).alias("x")).groupBy("block").agg(F.sort_array(F.collect_list("x")).alias("x"))
        return rows.select("block", F.transform("x", lambda e: e["id"]).alias("ids"), F.flatten(F.transform("x", lambda e: e["f"])).alias("f"))

    def laid_out(self, r: DataFrame, side: str, dst: Blocker, src: Blocker, address: DataFrame) -> dict[str, Bucketed | DataFrame]:
        """The in-blocks ("in"), with sources by id or by place in the messages; the links by source block ("links");
        and the ratings of heavy rows, if there are any ("heavy"). ``address`` is the other side's."""
        light, heavy = r, None
        if r.count() > self.chunk_ratings:  # else no row can have more
            ids = r.groupBy(side).agg(F.count("*").alias("n")).where(F.col("n") > self.chunk_ratings).select(side)
            if not ids.isEmpty():
                light, heavy = r.join(ids, side, "left_anti"), r.join(ids, side, "left_semi")
        # a vector's place in a message is its rank among those that the destination block needs
        place = F.dense_rank().over(Window.partitionBy("src_block", "dst_block").orderBy("local")) - 1
        placed = generation(addressed(light, address, side, dst).select("dst_block", "dst", "src", "src_block", "local", place.alias("pos"), "rating"), f"placed-{side}")
        by_row = self.layout in ("sorted", "indexed", "encoded")
        order = (["dst", "src_block", "pos"] if by_row else ["src_block", "pos", "dst"]) if self.sort == "spark" else []
        arranged = placed.repartition(dst.blocks, "dst_block").sortWithinPartitions("dst_block", *order).select("dst_block", "dst", "src", "src_block", "pos", "rating")
        columns, schema = _STORED[self.layout]
        schema = "dst_block int, chunk int, " + schema.replace("NUMBER", self._number())
        bits, chunk_rows, factor_rows = address_bits(src.blocks), self.chunk_rows if self.sort == "spark" else 1 << 62, self.factor_rows

        def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for block, chunk, t in _chunked(batches, "dst_block", chunk_rows, "dst" if by_row else None):
                yield pa.RecordBatch.from_arrays([pa.array([block], pa.int32()), pa.array([chunk], pa.int32()), *self._stored(t, bits)], ["dst_block", "chunk", *columns])

        def link(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            """One row per chunk of source vectors: how many go to each destination block, and which."""
            for block, _, t in _chunked(batches, "src_block", 1 << 62, None):
                chunk, to, local = (t.column(c).to_numpy() for c in ("chunk", "dst_block", "local"))
                cuts = np.flatnonzero(np.diff(chunk, prepend=-1, append=-1))
                for lo, hi in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
                    blocks, n = np.unique(to[lo:hi], return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array([block], pa.int32()), pa.array([int(chunk[lo])], pa.int32()), *[pa.array([x], pa.list_(pa.int32())) for x in (blocks.astype(np.int32), n.astype(np.int32), (local[lo:hi] % factor_rows).astype(np.int32))]], ["src_block", "chunk", "to", "n", "locals"])

        links = placed.select("src_block", F.floor(F.col("local") / self.factor_rows).cast("int").alias("chunk"), "dst_block", "local").distinct()
        links = links.repartition(src.blocks, "src_block").sortWithinPartitions("src_block", "chunk", "dst_block", "local")
        with ThreadPoolExecutor(2) as pool:
            inside = pool.submit(bucketed, arranged.mapInArrow(pack, schema), f"in_{side}", dst.blocks, "dst_block", True)
            linked = pool.submit(bucketed, links.mapInArrow(link, "src_block int, chunk int, to array<int>, n array<int>, locals array<int>"), f"out_{side}", src.blocks, "src_block", True)
            out: dict = {"in": inside.result(), "links": linked.result()}
        if heavy is not None:
            out["heavy"] = generation(heavy, f"heavy-{side}")
        return out

    def _stored(self, t: pa.Table, bits: int) -> list[pa.Array]:
        """One chunk's ratings in the layout's own columns."""
        dst, src, block, pos, r = (t.column(c).to_numpy() for c in ("dst", "src", "src_block", "pos", "rating"))
        if self.sort != "spark":
            keys = (pos, block, dst) if self.layout in ("sorted", "indexed", "encoded") else (dst, pos, block)
            order = np.arange(len(dst))
            for key in keys:  # from the last key to the first: each sort keeps the order of the ones before
                order = order[np.argsort(key[order], kind="stable")]
            if self.sort == "quick":
                order = np.argsort(np.unique(np.stack(keys[::-1], axis=1), axis=0, return_inverse=True)[1].ravel(), kind="quicksort")
            dst, src, block, pos, r = (x[order] for x in (dst, src, block, pos, r))
        number = pa.float32() if self.dtype == "float" else pa.float64()
        one = lambda x, kind: pa.array([x], pa.list_(kind))
        rating = one(r.astype(number.to_pandas_dtype()), number)
        if self.layout == "tuples":
            rows = pa.StructArray.from_arrays([pa.array(dst), pa.array(src), pa.array(r.astype(np.float64))], ["dst", "src", "rating"])
            return [pa.ListArray.from_arrays(pa.array([0, len(rows)], pa.int32()), rows)]
        if self.layout in ("arrays", "sorted"):
            return [one(dst, pa.int64()), one(src, pa.int64()), rating]
        ids, first = np.unique(dst, return_index=True)
        head = [one(ids, pa.int64()), one(np.append(first, len(dst)).astype(np.int32), pa.int32())]
        if self.layout == "indexed":
            return [*head, one(src, pa.int64()), rating]
        if len(pos) and int(pos.max()) >> bits:
            raise ValueError(f"a message of over 2**{bits} vectors: use fewer blocks on the other side, or more on this one")
        addr = (block.astype(np.int64) << bits | pos).astype(np.uint32).view(np.int32)
        return [*head, one(addr, pa.int32()), rating]

    # half-steps

    def _half(self, r: DataFrame, side: dict | None, mirrors: dict | None, name: str, dst: Blocker, src_by: Blocker, past: dict, own: DataFrame, it: int) -> DataFrame:
        src = [t.frame for t in past[_other(name)]]
        if self.arch == "broadcast_all":
            return self._all_on_driver(r, name, dst, src[0], own)
        if self.arch in ("data_parallel", "stale_data_parallel"):
            return _as_blocks(self._from_sums(self._broadcast_sums(r, name, src, it), own), dst, self)
        if self.join == "all_to_all":
            return _as_blocks(self._from_sums(self._edge_sums(r, name, src[0]), own), dst, self)
        if self.join == "vertex":
            return _as_blocks(self._from_sums(self._mirror_sums(mirrors, name, src[0]), own), dst, self)
        light = self._block_step(side, dst, src_by, src, own, it)
        if "heavy" not in side:
            return light
        heavy = self._from_sums(self._edge_sums(side["heavy"], name, src[0]), own)
        return _as_blocks(_flat(light).unionAll(heavy), dst, self)

    def _solved(self, g: np.ndarray, h: np.ndarray, n: np.ndarray, own: np.ndarray | None) -> np.ndarray:
        if self.solver == "ccd":
            return sweep_rows(g, h, own, self.lam, self.inner)
        return solve_rows(g, h, self.lam, self.reg, n)

    def messages(self, links: DataFrame, src: list[DataFrame], it: int = 1) -> DataFrame:
        """(dst_block, src_block, chunk, ids, f): for each pair of blocks the vectors that the destination needs, once,
        from one copy of the source's chunk. Links and factors lie together already."""
        stale, ages = self.staleness, len(src)
        k, by_id, number = self.rank, self.layout != "encoded", pa.float32() if self.dtype == "float" else pa.float64()

        def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for i in range(len(batch)):
                    get = lambda c: batch.column(c)[i].values.to_numpy()
                    f, ids, locals_, to, n = get("f").reshape(-1, k), get("src_ids"), get("locals"), get("to"), get("n")
                    # several generations: those destinations that read this one
                    mine = np.ones(len(to), bool) if not stale else np.minimum((to + it) % (stale + 1), ages - 1) == batch.column("age")[i].as_py()
                    ends = np.cumsum(n)
                    for b, lo, hi in zip(to[mine].tolist(), (ends - n)[mine].tolist(), ends[mine].tolist(), strict=True):
                        at = locals_[lo:hi]
                        yield pa.RecordBatch.from_arrays([pa.array([b], pa.int32()), batch.column("src_block").slice(i, 1), batch.column("chunk").slice(i, 1), pa.array([ids[at] if by_id else ids[:0]], pa.list_(pa.int64())), pa.array([f[at].ravel()], pa.list_(number))], ["dst_block", "src_block", "chunk", "ids", "f"])

        out = None
        for age, table in enumerate(src):  # block p reads the generation that is (p + round) mod (s + 1) rounds old
            there = table.select(F.col("block").alias("src_block"), F.col("chunk").alias("_chunk"), F.col("ids").alias("src_ids"), "f")
            # equal chunks by a difference: the key of the join stays the block alone, by which both are bucketed
            sends = links.join(there.hint("merge"), "src_block").where(F.col("chunk") - F.col("_chunk") == 0).select("src_block", "chunk", "to", "n", "locals", "src_ids", "f", F.lit(age).alias("age"))
            part = sends.mapInArrow(gather, f"dst_block int, src_block int, chunk int, ids array<long>, f array<{self._number()}>")
            out = part if out is None else out.unionAll(part)
        return out

    def _block_step(self, side: dict[str, Bucketed], dst: Blocker, src_by: Blocker, src: list[DataFrame], own: DataFrame, it: int) -> DataFrame:
        k, me, number = self.rank, self, pa.float32() if self.dtype == "float" else pa.float64()
        messages = self.messages(side["links"].frame, src, it)
        inblocks, descends = side["in"].frame, self.solver == "ccd"
        if descends:  # a block's own factors come with its first chunk
            mine = own.select(F.col("block").alias("dst_block"), F.col("chunk").alias("own_chunk"), F.col("ids").alias("own_ids"), F.col("f").alias("own"), F.col("change") if "change" in own.columns else F.lit(None).cast("array<float>").alias("change"))
            inblocks = inblocks.hint("merge").join(mine, (inblocks["dst_block"] == mine["dst_block"]) & (inblocks["chunk"] < 1), "left").drop(mine["dst_block"])
        groups = self._groups(src[0]) if self.max_corr is not None else None
        bits = address_bits(src_by.blocks)
        schema = pa.schema([("block", pa.int32()), ("chunk", pa.int32()), ("ids", pa.list_(pa.int64())), ("f", pa.list_(number)), *([("change", pa.list_(pa.float32()))] if descends else []), ("error", pa.float64()), ("n", pa.int64()), ("square", pa.float64()), ("peak", pa.int64())])

        def solve(key: tuple, left: pa.Table, right: pa.Table) -> pa.Table:
            if not left.num_rows:
                return schema.empty_table()
            left, right = left.sort_by("chunk"), right.sort_by([("src_block", "ascending"), ("chunk", "ascending")])
            rows = np.flatnonzero(np.diff(left.column("chunk").to_numpy(), prepend=-1))  # one of each chunk
            ids, ptr, source, r, where = me._read(left.take(pa.array(rows)))
            received = right.column("f").combine_chunks().flatten().to_numpy().reshape(-1, k)
            if me.layout == "encoded":
                block, size = right.column("src_block").to_numpy(), right.column("f").combine_chunks().value_lengths().to_numpy() // k
                base = np.zeros(src_by.blocks, np.int64)
                first = np.unique(block, return_index=True)
                base[first[0]] = (np.cumsum(size) - size)[first[1]]
                addr = source.view(np.uint32)
                index = base[addr >> np.uint32(bits) if bits < 32 else np.zeros(len(addr), np.int64)] + (addr & np.uint32((1 << bits) - 1))
            else:
                there = right.column("ids").combine_chunks().flatten().to_numpy()
                if me.lookup == "map":
                    place = {x: n for n, x in enumerate(there.tolist())}
                    index = np.fromiter((place[x] for x in source.tolist()), np.int64, len(source))
                else:
                    order = np.argsort(there, kind="stable")
                    index = order[np.searchsorted(there[order], source)]
            if where is not None:  # ratings that aren't sorted by row: their systems are formed all at once
                g, h = normal_equations(received, index, np.append(0, np.cumsum(np.bincount(where, minlength=len(ids)))), r, "whole", where)
                order = np.argsort(where, kind="stable")
                index, r, where = index[order], r[order], where[order]
                ptr = np.append(0, np.cumsum(np.bincount(where, minlength=len(ids))))
                if not descends:
                    x = solve_rows(g, h, me.lam, me.reg, np.diff(ptr))
                    values = r.astype(np.float64)
                    error, peak = float(values @ values - 2 * np.einsum("nk,nk->", x, h) + np.einsum("na,nab,nb->", x, g, x, optimize=True)), g.nbytes + h.nbytes
            elif not descends:
                x, error, peak = solved(received, index, ptr, r, me.lam, me.reg, me.mode, me.slice_numbers)
            changed = []
            if descends:
                mine = left.filter(pa.compute.is_valid(left.column("own_ids"))).sort_by("own_chunk")
                flat = lambda c: mine.column(c).combine_chunks().flatten().to_numpy(zero_copy_only=False)
                at = np.searchsorted(flat("own_ids"), ids)
                before, last = flat("own").reshape(-1, k)[at], flat("change")
                chosen = me._chosen(ids, last[at], it) if me.schedule == "priority" and len(last) else None
                x, error, peak = descended(received, index, ptr, r, before, me.lam, me.reg, me.inner, groups, chosen, me.slice_numbers)
                moved = np.abs(x - before).max(axis=1, initial=0.0)
                changed = [(moved if chosen is None else np.where(chosen, moved, last[at])).astype(np.float32)]
            return _chunks_of(key[0].as_py(), ids, x.astype(number.to_pandas_dtype()), schema, me.factor_rows, changed, {"error": error, "n": len(r), "peak": int(peak)})

        kinds = f"block int, chunk int, ids array<long>, f array<{self._number()}>," + " change array<float>," * descends + " error double, n long, square double, peak long"
        return inblocks.groupBy("dst_block").cogroup(messages.repartition(dst.blocks, "dst_block").groupBy("dst_block")).applyInArrow(solve, kinds)

    def _read(self, t: pa.Table) -> tuple[np.ndarray, np.ndarray | None, np.ndarray, np.ndarray, np.ndarray | None]:
        """From a block's chunks: row ids, their pointers, sources (ids or addresses), ratings; and, of unsorted
        layouts, each rating's row in place of pointers."""
        flat = lambda c: t.column(c).combine_chunks().flatten()
        if self.layout == "tuples":
            rows = flat("rows")
            dst, src, r = (rows.field(c).to_numpy(zero_copy_only=False) for c in ("dst", "src", "rating"))
        else:
            r = flat("r").to_numpy()
            if self.layout in ("indexed", "encoded"):
                n = np.concatenate([np.diff(p.values.to_numpy()) for p in t.column("ptr").combine_chunks()])
                return flat("ids").to_numpy(), np.append(0, np.cumsum(n, dtype=np.int64)), flat("src" if self.layout == "indexed" else "addr").to_numpy(), r, None
            dst, src = flat("dst").to_numpy(), flat("src").to_numpy()
        ids, where = np.unique(dst, return_inverse=True)
        if self.layout == "sorted":
            return ids, np.append(0, np.cumsum(np.bincount(where, minlength=len(ids)))), src, r, None
        return ids, None, src, r, where

    def _chosen(self, ids: np.ndarray, change: np.ndarray, it: int) -> np.ndarray:
        """The ``share`` of a block's rows that changed most, ties to the smaller id, and a tenth of the others by a hash of id and round."""
        top = np.lexsort((ids, -change))[: int(np.ceil(len(ids) * self.share))]
        draw = (ids.astype(np.uint64) + np.uint64(it)) * np.uint64(0x9E3779B97F4A7C15)
        draw = (draw ^ (draw >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
        out = (draw >> np.uint64(32)) % np.uint64(10) == 0
        out[top] = True
        return out

    def _groups(self, src: DataFrame) -> list[list[int]]:
        """Features in groups that may be updated together: none is correlated by more than ``max_corr`` with another of its group."""
        from .baselines import independent

        k = self.rank

        def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total = np.zeros((k + 1, k + 1))
            for batch in batches:
                for x in batch.column("f"):
                    f = np.column_stack([x.values.to_numpy().reshape(-1, k).astype(np.float64), np.ones(len(x.values) // k)])
                    total += f.T @ f
            yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], ["s"])

        parts = src.select("f").coalesce(CORR_TASKS).mapInArrow(sums, "s binary").collect()  # CORR_TASKS matrices at most
        t = np.sum([np.frombuffer(p.s).reshape(k + 1, k + 1) for p in parts], axis=0)
        n = max(1.0, t[k, k])
        cov = t[:k, :k] / n - np.outer(t[k, :k], t[k, :k]) / n**2
        sd = np.sqrt(np.maximum(np.diag(cov), 1e-30))
        corr = [(str(a), str(b), float(cov[a, b] / sd[a] / sd[b])) for a in range(k) for b in range(a)]
        left, out = [str(a) for a in range(k)], []
        while left:
            group = independent(corr, left, self.max_corr)
            out.append([int(a) for a in group])
            left = [a for a in left if a not in group]
        return out

    # the vertex-centric design

    def _mirrors(self, r: DataFrame, name: str) -> dict[str, Bucketed]:
        """Ratings dealt to workers by edge, and which source vertices each worker holds a mirror of."""
        other, w = _other(name), self.workers
        edges = r.select(F.col(name).alias("id"), F.col(other).alias("src"), "rating", F.pmod(F.xxhash64("user", "item"), F.lit(w)).cast("int").alias("worker"))
        held = bucketed(edges, f"edges_{name}", w, "worker")
        return {"edges": held, "mirrors": bucketed(held.frame.select("src", "worker").distinct(), f"mirrors_{name}", w, "src")}

    def _mirror_sums(self, mirrors: dict[str, Bucketed], name: str, src: DataFrame) -> DataFrame:
        """Gather and apply: each vertex's vector goes once to every worker that holds an edge of it, and the workers' partial sums go to the vertices that they update."""
        sent = mirrors["mirrors"].frame.join(_flat(src).select(F.col("id").alias("src"), "f"), "src").select("worker", "src", "f")
        joined = mirrors["edges"].frame.join(sent.repartition(self.workers, "worker").hint("merge"), ["worker", "src"]).select("id", "rating", "f")
        return joined.mapInArrow(self._part(), self._partial())

    def _partial(self) -> str:
        return "id long, n long, g array<double>, h array<double>"

    def _edge_sums(self, r: DataFrame, name: str, src: DataFrame) -> DataFrame:
        """One vector per rating: the plain join. Sums are taken before they are shuffled."""
        other = _other(name)
        joined = r.join(_flat(src).select(F.col("id").alias(other), "f").hint("shuffle_hash"), other).select(F.col(name).alias("id"), "rating", "f")
        return joined.mapInArrow(self._part(), self._partial())

    def _part(self):
        k = self.rank

        def part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                if len(batch):
                    f = batch.column("f").flatten().to_numpy().astype(np.float64).reshape(-1, k)
                    yield _summed(batch.column("id").to_numpy(), f, batch.column("rating").to_numpy())

        return part

    def _broadcast_sums(self, r: DataFrame, name: str, src: list[DataFrame], it: int) -> DataFrame:
        """The other side's factors at every worker; refused above a size. With staleness s worker p reads the
        generation that is (p + round) mod (s + 1) rounds old."""
        other, k, map_ = _other(name), self.rank, self.lookup == "map"
        there = r.sparkSession.sparkContext.broadcast([_collected(t, k, BROADCAST_BYTES // len(src)) for t in src])

        def part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            every = there.value
            ids, f = every[(TaskContext.get().partitionId() + it) % len(every)]
            place = {x: n for n, x in enumerate(ids.tolist())} if map_ else None
            for batch in batches:
                if len(batch):
                    who = batch.column("src").to_numpy()
                    at = np.fromiter((place[x] for x in who.tolist()), np.int64, len(who)) if map_ else np.searchsorted(ids, who)
                    yield _summed(batch.column("id").to_numpy(), f[at].astype(np.float64), batch.column("rating").to_numpy())

        return r.select(F.col(name).alias("id"), F.col(other).alias("src"), "rating").mapInArrow(part, self._partial())

    def _from_sums(self, sums: DataFrame, own: DataFrame) -> DataFrame:
        """(id, f): partial sums of a row meet, sorted, and are solved as they pass."""
        k, me = self.rank, self
        kind = "float" if self.dtype == "float" else "double"
        rows = sums.repartition("id")
        if self.solver == "ccd":
            rows = rows.join(_flat(own).withColumnRenamed("f", "own"), "id")

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = None
            for batch in batches:
                t = pa.Table.from_batches([batch] if held is None else [*held.to_batches(), batch])
                ids = t.column("id").to_numpy()
                if not len(ids):
                    continue
                last = int(np.searchsorted(ids, ids[-1]))
                if last:
                    yield solve(t.slice(0, last))
                held = t.slice(last)
            if held is not None and held.num_rows:
                yield solve(held)

        def solve(t: pa.Table) -> pa.RecordBatch:
            t = t.combine_chunks()
            ids, first = np.unique(t.column("id").to_numpy(), return_index=True)
            flat = lambda c, w: t.column(c).combine_chunks().flatten().to_numpy().astype(np.float64).reshape(-1, w)
            g = np.add.reduceat(flat("g", k * (k + 1) // 2), first)
            h, n = np.add.reduceat(flat("h", k), first), np.add.reduceat(t.column("n").to_numpy(), first)
            before = flat("own", k)[first] if me.solver == "ccd" else None
            x = me._solved(unpack_lower(g, k), h, n, before).astype(np.float32 if kind == "float" else np.float64)
            return pa.RecordBatch.from_arrays([pa.array(ids), pa.FixedSizeListArray.from_arrays(pa.array(x.ravel()), k).cast(pa.list_(pa.from_numpy_dtype(x.dtype)))], ["id", "f"])

        return rows.sortWithinPartitions("id").mapInArrow(run, f"id long, f array<{kind}>")

    def _all_on_driver(self, r: DataFrame, name: str, dst: Blocker, src: DataFrame, own: DataFrame) -> DataFrame:
        """Ratings and factors at the driver, sent to every worker; ids are dealt by range."""
        if r.count() * 24 > BROADCAST_BYTES:
            raise ValueError("the ratings are too many for this design")
        other, k, me, spark = _other(name), self.rank, self, r.sparkSession
        table = r.toArrow().sort_by([(name, "ascending"), (other, "ascending")])
        ids, f = _collected(src, k)
        own_ids, own_f = _collected(own, k)
        who = table.column(name).to_numpy()
        there = spark.sparkContext.broadcast((who, np.searchsorted(ids, table.column(other).to_numpy()), table.column("rating").to_numpy(), f, own_ids, own_f))
        rows = np.unique(who)
        kind = np.float32 if self.dtype == "float" else np.float64

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            who, at, rating, f, own_ids, own_f = there.value
            every, first = np.unique(who, return_index=True)
            first = np.append(first, len(who))
            for batch in batches:
                some = batch.column("id").to_numpy()
                lo, hi = first[some], first[some + 1]
                ptr = np.concatenate([[0], np.cumsum(hi - lo)])
                pick = np.repeat(lo - ptr[:-1], hi - lo) + np.arange(ptr[-1])
                g, h = normal_equations(f, at[pick], ptr, rating[pick].astype(kind), me.mode)
                x = me._solved(g, h, hi - lo, own_f[np.searchsorted(own_ids, every[some])]).astype(kind)
                yield pa.RecordBatch.from_arrays([pa.array(every[some]), pa.array(list(x), pa.list_(pa.from_numpy_dtype(kind)))], ["id", "f"])

        solved = spark.range(len(rows)).mapInArrow(run, f"id long, f array<{'float' if self.dtype == 'float' else 'double'}>")
        return _as_blocks(solved, dst, self)


def _other(side: str) -> str:
    return "item" if side == "user" else "user"


def _flat(blocks: DataFrame) -> DataFrame:
    """(id, f) of factor blocks."""
    k = F.floor(F.size("f") / F.size("ids")).cast("int")
    return blocks.select("f", k.alias("k"), F.posexplode("ids").alias("p", "id")).select("id", F.slice("f", (F.col("p") * F.col("k") + 1).cast("int"), F.col("k")).alias("f"))


#: The in-block columns of each layout: (names, types).
_STORED = {
    "tuples": (["rows"], "rows array<struct<dst: long, src: long, rating: double>>"),
    "arrays": (["dst", "src", "r"], "dst array<long>, src array<long>, r array<NUMBER>"),
    "sorted": (["dst", "src", "r"], "dst array<long>, src array<long>, r array<NUMBER>"),
    "indexed": (["ids", "ptr", "src", "r"], "ids array<long>, ptr array<int>, src array<long>, r array<NUMBER>"),
    "encoded": (["ids", "ptr", "addr", "r"], "ids array<long>, ptr array<int>, addr array<int>, r array<NUMBER>"),
}


def _chunked(batches: Iterator[pa.RecordBatch], key: str, most: int, whole: str | None) -> Iterator[tuple[int, int, pa.Table]]:
    """(key, number, rows) of each key's rows, which come together, in tables of about ``most`` rows; values of ``whole`` aren't cut."""
    held: list[pa.RecordBatch] = []
    number = size = 0

    def ready() -> pa.Table:
        return pa.Table.from_batches(held)

    for batch in batches:
        block = batch.column(key).to_numpy()
        cuts = [0, *(np.flatnonzero(np.diff(block)) + 1).tolist(), len(block)]
        for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
            if lo == hi:
                continue
            part = batch.slice(lo, hi - lo)
            if held and held[0].column(key)[0].as_py() != int(block[lo]):
                yield held[0].column(key)[0].as_py(), number, ready()
                held, number, size = [], 0, 0
            held.append(part)
            size += hi - lo
            if size > most:
                t = ready()
                cut = t.num_rows
                if whole:
                    values = t.column(whole).to_numpy()
                    cut = int(np.flatnonzero(values != values[-1])[-1]) + 1 if (values != values[-1]).any() else 0
                if cut:
                    yield int(block[lo]), number, t.slice(0, cut)
                    rest = t.slice(cut)
                    held, number, size = rest.to_batches() if rest.num_rows else [], number + 1, rest.num_rows
    if held:
        yield held[0].column(key)[0].as_py(), number, ready()


def _chunks_of(block: int, ids: np.ndarray, f: np.ndarray, schema: pa.Schema, rows: int, changed: list[np.ndarray], sums: dict) -> pa.Table:
    """A block's factors as rows of at most ``rows`` ids, so that a vector's chunk follows from its local index; what is summed over the block stands in the first."""
    out = []
    for chunk, lo in enumerate(range(0, len(ids), rows)):
        part = f[lo : lo + rows]
        y = part.astype(np.float64)
        row = {"block": block, "chunk": chunk, "ids": ids[lo : lo + rows], "f": part.ravel(), "square": float((y * y).sum())}
        if changed:
            row["change"] = changed[0][lo : lo + rows]
        row |= {c: v if chunk == 0 else type(v)(0) for c, v in sums.items()}
        out.append(pa.table({n: pa.array([row[n]], schema.field(n).type) for n in schema.names}, schema))
    return pa.concat_tables(out)


def _as_blocks(flat: DataFrame, by: Blocker, options: BlockALS) -> DataFrame:
    """(block, chunk, ids, f) from (id, f): blocks in chunks, ids rising."""
    number, k, rows_ = pa.float32() if options.dtype == "float" else pa.float64(), options.rank, options.factor_rows
    schema = pa.schema([("block", pa.int32()), ("chunk", pa.int32()), ("ids", pa.list_(pa.int64())), ("f", pa.list_(number))])

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block, _, t in _chunked(batches, "block", 1 << 62, None):  # whole blocks: their number bounds them
            f = t.column("f").combine_chunks().flatten().to_numpy().reshape(-1, k)
            yield from _chunks_of(block, t.column("id").to_numpy(), f, schema, rows_, [], {}).to_batches()

    rows = flat.select(by("id").alias("block"), "id", "f").repartition(by.blocks, "block").sortWithinPartitions("block", "id")
    return rows.mapInArrow(pack, f"block int, chunk int, ids array<long>, f array<{options._number()}>")


def _collected(blocks: DataFrame, k: int, most: int = BROADCAST_BYTES) -> tuple[np.ndarray, np.ndarray]:
    n = blocks.agg(F.sum(F.size("ids"))).first()[0] or 0
    if n * (k + 1) * 8 > most:
        raise ValueError(f"{n} rows of rank {k} are too many to broadcast; use the model-parallel design")
    t = blocks.select("ids", "f").toArrow()
    ids = np.concatenate([np.zeros(0, np.int64), *[x.values.to_numpy() for x in t.column("ids").combine_chunks()]])
    f = np.concatenate([np.zeros((0, k)), *[x.values.to_numpy().reshape(-1, k) for x in t.column("f").combine_chunks()]])
    order = np.argsort(ids)
    return ids[order], f[order]


def _summed(ids: np.ndarray, f: np.ndarray, ratings: np.ndarray) -> pa.RecordBatch:
    """Packed sums of one batch, by row."""
    k = f.shape[1]
    order = np.argsort(ids, kind="stable")
    ids, f, ratings = ids[order], f[order], ratings[order]
    rows, first = np.unique(ids, return_index=True)
    ptr = np.append(first, len(ids))
    g, h = normal_equations(f, np.arange(len(ids)), ptr, ratings)
    lists = lambda x: pa.FixedSizeListArray.from_arrays(pa.array(x.ravel()), x.shape[1]).cast(pa.list_(pa.float64()))
    return pa.RecordBatch.from_arrays([pa.array(rows), pa.array(np.diff(ptr)), lists(pack_lower(g)), lists(h)], ["id", "n", "g", "h"])


@dataclass(frozen=True)
class Laid:
    """Ratings as ``BlockALS.lay`` stores them: cleaned, with addresses, in-blocks and links of both sides; ``rows`` is the number of users and items."""

    ratings: DataFrame
    size: dict[str, Blocker]
    address: dict[str, DataFrame]
    sides: dict[str, dict]
    mirrors: dict[str, dict]
    rows: int

    def stored(self) -> list[Bucketed]:
        return [t for side in (*self.sides.values(), *self.mirrors.values()) for t in side.values() if isinstance(t, Bucketed)]

    def drop(self) -> None:
        for t in self.stored():
            t.drop()


@dataclass(frozen=True)
class FactorModel:
    """Factors (id, f) of both sides, the rounds' trace and the options they came from."""

    user_factors: DataFrame
    item_factors: DataFrame
    config: BlockALS | None = None
    trace: list[dict] = field(default_factory=list)
    rows: int | None = None

    def predict(self, pairs: DataFrame, cold: str = "nan") -> DataFrame:
        """Adds ``score``; for an unseen id NaN, or with "drop" no row."""
        how = "inner" if cold == "drop" else "left"
        u = self.user_factors.select(F.col("id").alias("user"), F.col("f").alias("_u"))
        v = self.item_factors.select(F.col("id").alias("item"), F.col("f").alias("_v"))
        score = F.aggregate(F.zip_with("_u", "_v", lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)
        return pairs.join(u, "user", how).join(v, "item", how).withColumn("score", F.coalesce(score, F.lit(float("nan")))).drop("_u", "_v")

    def squares(self, pairs: DataFrame) -> tuple[float, int]:
        """The sum of squared errors over pairs whose ids were seen, and how many. Small models are sent to the pairs."""
        if self.config is None or self.rows is None or self.rows * (self.config.rank + 1) * 8 > SENT_BYTES:
            e = F.pow(F.col("rating") - F.col("score"), 2)
            total, n = self.predict(pairs, cold="drop").agg(F.sum(e), F.count(e)).first()
            return total or 0.0, n
        k = self.config.rank

        def sent(factors: DataFrame) -> tuple[np.ndarray, np.ndarray]:
            t = factors.select("id", "f").toArrow()  # SENT_BYTES at most
            ids, order = t.column("id").to_numpy(), np.argsort(t.column("id").to_numpy())
            return ids[order], t.column("f").combine_chunks().flatten().to_numpy().astype(np.float64).reshape(-1, k)[order]

        there = pairs.sparkSession.sparkContext.broadcast([sent(f) for f in (self.user_factors, self.item_factors)])

        def part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            (users, u), (items, v) = there.value
            for batch in batches:
                batch = batch.drop_null()
                if len(batch) and len(users) and len(items):
                    a, b = batch.column("user").to_numpy(), batch.column("item").to_numpy()
                    i, j = np.minimum(np.searchsorted(users, a), len(users) - 1), np.minimum(np.searchsorted(items, b), len(items) - 1)
                    seen = (users[i] == a) & (items[j] == b)
                    e = batch.column("rating").to_numpy()[seen] - np.einsum("nk,nk->n", u[i[seen]], v[j[seen]])
                    yield pa.RecordBatch.from_arrays([pa.array([float(e @ e)]), pa.array([len(e)], pa.int64())], ["e", "n"])

        long = [F.col(c).cast("long").alias(c) for c in ("user", "item")]
        total, n = pairs.select(*long, F.col("rating").cast("double").alias("rating")).mapInArrow(part, "e double, n long").agg(F.sum("e"), F.sum("n")).first()
        there.destroy()
        return total or 0.0, n or 0

    def rmse(self, pairs: DataFrame) -> float | None:
        square, n = self.squares(pairs)
        return (square / n) ** 0.5 if n else None

    def penalised(self, square: float) -> float:
        one = F.aggregate("f", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double"))
        p = self.user_factors.select("f").unionAll(self.item_factors.select("f")).agg(F.sum(one)).first()[0] or 0.0
        return square + (self.config.lam if self.config else 0.0) * p

    def objective(self, ratings: DataFrame) -> float:
        return self.penalised(self.squares(ratings)[0])

    def parameters(self) -> int:
        k = self.config.rank if self.config else 0
        return (self.user_factors.count() + self.item_factors.count()) * k

    def trace_frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(t["iter"], t["objective"], t["rmse_train"], t["rmse_val"], t["sec"]) for t in self.trace], "iter int, objective double, rmse_train double, rmse_val double, sec double")
