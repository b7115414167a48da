"""Using a model: scores with fallbacks, recommendations, similar items, fold-in of unseen rows."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..storage import generation
from .als import FactorModel
from .kernels import normal_equations, solve_rows

#: Ids of a pack, and packs whose bounds are listed at most.
BLOCK = 4096
#: Items of a pack of like directions, and of the sample whose tree makes them.
NEAR, SAMPLE = 1024, 1 << 16
MOST_PACKS = 1 << 20


def with_fallback(model: FactorModel, pairs: DataFrame, train: DataFrame) -> DataFrame:
    """Adds ``score``: the model's; for an unseen user or item the item's mean, or that of all ratings."""
    from .baselines import item_mean_predict

    plain = item_mean_predict(train, pairs).withColumnRenamed("score", "_mean")
    return model.predict(plain).withColumn("score", F.coalesce(F.nanvl("score", F.lit(None).cast("double")), "_mean")).drop("_mean")


def _packs(factors: DataFrame, name: str) -> DataFrame:
    """Rows (<name>ids, <name>f, <name>more, <name>top) of at most BLOCK ids each, with the greatest length of their factors."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, len(batch), BLOCK):
                part = batch.slice(lo, BLOCK)
                f = part.column("f").flatten().to_numpy().astype("<f8")
                data = [part.column("id").to_numpy().astype("<i8"), f, part.column("more").to_numpy().astype("<i8")]
                top = float(np.sqrt((f.reshape(len(part), -1) ** 2).sum(axis=1)).max())
                yield pa.RecordBatch.from_arrays([*[pa.array([x.tobytes()]) for x in data], pa.array([top])], [f"{name}ids", f"{name}f", f"{name}more", f"{name}top"])

    return factors.select("id", "f", "more").mapInArrow(run, f"{name}ids binary, {name}f binary, {name}more binary, {name}top double")


def recommend(users: DataFrame, items: DataFrame, k: int, seen: DataFrame | None = None) -> DataFrame:
    """(user, rank, item, score): the k best items of every user, pairs in ``seen`` left out.

    Items come in packs by falling length of their factors. All users meet the first pack; its scores
    then say which of the others can still hold an answer (an inner product is at most the product of
    the lengths), and users travel to those alone. Of a meeting only a user's best leave: k, and as many
    more as the user has seen.
    """
    zero = F.lit(0).cast("long")
    degree = seen.groupBy(F.col("user").alias("id")).agg(F.count("*").alias("more")) if seen is not None else None
    left = users.join(degree, "id", "left").withColumn("more", F.coalesce("more", zero)) if seen is not None else users.withColumn("more", zero)
    length = F.aggregate("f", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double"))
    packs = _packs(items.withColumn("more", zero).orderBy(length.desc(), "id"), "i").withColumn("pack", F.monotonically_increasing_id())
    packs = generation(packs, "item-packs")
    tops = packs.select("pack", "itop").orderBy(F.col("itop").desc(), "pack").limit(MOST_PACKS + 1).collect()  # a number per BLOCK items
    if not tops:
        return users.select(F.col("id").alias("user"), F.lit(1).alias("rank"), F.col("id").alias("item"), F.lit(0.0).alias("score")).limit(0)
    lead = packs.where(F.col("pack") == tops[0].pack).first()  # BLOCK items at most
    first = {c: np.frombuffer(lead[f"i{c}"], "<f8" if c == "f" else "<i8") for c in ("ids", "f")}
    others = [(r.pack, r.itop) for r in tops[1:]] if len(tops) <= MOST_PACKS else None

    def scores(u: np.ndarray, v: np.ndarray, ids: np.ndarray, more: np.ndarray, least: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Places of users and items, and their scores: each user's best of those that reach ``least``."""
        of, at, out = [], [], []
        for lo in range(0, len(u), 256):
            score = u[lo : lo + 256] @ v.T
            for i, s in enumerate(score):
                best = _best(s, ids, k + int(more[lo + i]))
                best = best[s[best] >= least[lo + i]]
                of.append(np.full(len(best), lo + i))
                at.append(best)
                out.append(s[best])
        return np.concatenate(of), np.concatenate(at), np.concatenate(out)

    def rows_of(batch: pa.RecordBatch) -> Iterator[dict]:
        for i in range(len(batch)):
            yield {c: np.frombuffer(v, "<f8" if c in ("uf", "if", "least") else "<i8") if isinstance(v := batch.column(c)[i].as_py(), bytes) else v for c in batch.schema.names}

    def meet_first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in rows_of(batch):
                u, n = row["uf"].reshape(len(row["uids"]), -1), len(row["uids"])
                of, at, score = scores(u, first["f"].reshape(len(first["ids"]), -1), first["ids"], row["umore"], np.full(n, -np.inf))
                # rows come by falling score: the last of a user that has as many as it may need is its bound
                count = np.bincount(of, minlength=n)
                full = count >= k + row["umore"]
                least = np.full(n, -np.inf)
                least[full] = score[(np.cumsum(count) - 1)[full]]
                yield pa.RecordBatch.from_pydict({"uids": pa.array([row["uids"].tobytes()]), "uf": pa.array([row["uf"].tobytes()]), "umore": pa.array([row["umore"].tobytes()]), "least": pa.array([least.tobytes()]), "user": pa.array([row["uids"][of]]), "item": pa.array([first["ids"][at]]), "score": pa.array([score])})

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in rows_of(batch):
                u = row["uf"].reshape(len(row["uids"]), -1)
                size = np.sqrt((u * u).sum(axis=1))
                for pack, top in others:
                    some = np.flatnonzero(size * top * (1 + 1e-12) >= row["least"])
                    if len(some):
                        yield pa.RecordBatch.from_pydict({"pack": pa.array([pack], pa.int64()), "uids": pa.array([row["uids"][some].tobytes()]), "uf": pa.array([u[some].tobytes()]), "umore": pa.array([row["umore"][some].tobytes()]), "least": pa.array([row["least"][some].tobytes()])})

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in rows_of(batch):
                of, at, score = scores(row["uf"].reshape(len(row["uids"]), -1), row["if"].reshape(len(row["iids"]), -1), row["iids"], row["umore"], row["least"])
                yield pa.RecordBatch.from_arrays([pa.array(row["uids"][of]), pa.array(row["iids"][at]), pa.array(score)], ["user", "item", "score"])

    triples = "user long, item long, score double"
    met = generation(_packs(left, "u").mapInArrow(meet_first, "uids binary, uf binary, umore binary, least binary, user array<long>, item array<long>, score array<double>"), "first-meeting")
    pairs = F.explode(F.arrays_zip("user", "item", "score")).alias("x")
    scored = met.select(pairs).select("x.user", "x.item", "x.score")
    asks, rest = met.select("uids", "uf", "umore", "least"), packs.where(F.col("pack") != tops[0].pack).select("pack", "iids", "if")
    if others is None:  # too many packs for a list of their bounds: every user is to meet every pack
        scored = scored.unionAll(asks.crossJoin(rest).mapInArrow(meet, triples))
    elif others:
        sent = asks.mapInArrow(deal, "pack long, uids binary, uf binary, umore binary, least binary")
        scored = scored.unionAll(sent.join(rest, "pack").mapInArrow(meet, triples))
    if seen is not None:
        scored = scored.join(seen.select("user", "item"), ["user", "item"], "left_anti")
    rank = F.row_number().over(Window.partitionBy("user").orderBy(F.col("score").desc(), "item"))
    return scored.withColumn("rank", rank).where(F.col("rank") <= k).select("user", "rank", "item", "score")


def _best(score: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """The places of the k best scores, ties to the smaller id."""
    if k < len(score):
        may = np.flatnonzero(score >= np.partition(score, len(score) - k)[len(score) - k])
    else:
        may = np.arange(len(score))
    return may[np.lexsort((ids[may], -score[may]))[:k]]


def _regions(sample: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Component and cut of each inner node of a tree that halves the sample at the median of its widest component."""
    dim, cut, parts = np.zeros(2**depth - 1, np.int64), np.zeros(2**depth - 1), [sample]
    for level in range(depth):
        below = []
        for i, x in enumerate(parts):
            node = 2**level - 1 + i
            if len(x):
                dim[node] = int(np.argmax(x.var(axis=0)))
                cut[node] = float(np.median(x[:, dim[node]]))
            left = x[:, dim[node]] <= cut[node]
            below += [x[left], x[~left]]
        parts = below
    return dim, cut


def similar_items(items: DataFrame, k: int) -> DataFrame:
    """(user, rank, item, score) with items on both sides, by cosine; an item isn't similar to itself. Items without a
    direction (all zero, or not finite) take no part.

    Items of like direction share packs, whose middle and widest angle bound their cosines: an item meets
    its own pack, and then those alone that can hold one of its k best. The tree that makes packs comes
    from a sample; bounds come from all items, so no answer depends on it. Of equal directions
    one asks, and the k + 1 smallest ids can be answers.
    """
    length = F.sqrt(F.aggregate("f", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")))
    unit = items.withColumn("_n", length).where((F.col("_n") > 0) & (F.col("_n") < F.lit(float("inf")))).select("id", F.transform("f", lambda x: x.cast("double") / F.col("_n")).alias("f"))
    same = Window.partitionBy("f").orderBy("id")
    unit = generation(unit.select("id", "f", F.row_number().over(same).alias("copy"), F.first("id").over(same).alias("asks")), "units")
    able = unit.where(F.col("copy") <= k + 1)
    n = able.count()
    depth = max(0, (n - 1) // NEAR).bit_length()
    drawn = able.orderBy(F.xxhash64("id"), "id").select("f").limit(SAMPLE).collect() if depth else []  # SAMPLE vectors
    dim, cut = _regions(np.array([r.f for r in drawn]), depth) if depth else (np.zeros(0, np.int64), np.zeros(0))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, node = batch.column("f").flatten().to_numpy().reshape(len(batch), -1), np.zeros(len(batch), np.int64)
            for _ in range(depth):
                node = 2 * node + 1 + (x[np.arange(len(x)), dim[node]] > cut[node])
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(node)], [*batch.schema.names, "region"])

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Of each region packs of at most NEAR, which may share a task's next region."""
        held: list[pa.RecordBatch] = []
        size = 0
        for batch in (*batches, None):
            if batch is not None:
                held.append(batch)
                size += len(batch)
            if not held or batch is not None and size <= 16 * NEAR:
                continue
            t = pa.Table.from_batches(held).combine_chunks()
            region = t.column("region").to_numpy()
            ends = [*(np.flatnonzero(np.diff(region)) + 1).tolist(), len(region)]
            if batch is not None and len(ends) > 1:
                ends.pop()  # the last region may go on
            lo = 0
            for end in ends:
                while lo < end:
                    part = t.slice(lo, min(NEAR, end - lo))
                    lo += len(part)
                    x = part.column("f").combine_chunks().flatten().to_numpy().reshape(len(part), -1)
                    middle = x.sum(axis=0)
                    middle = middle / size_ if (size_ := float(np.sqrt(middle @ middle))) > 1e-9 else x[0]
                    wide = float(np.arccos(np.clip(x @ middle, -1, 1)).max())
                    data = [part.column("id").to_numpy(), x, (part.column("copy").to_numpy() == 1)]
                    yield pa.RecordBatch.from_arrays([*[pa.array([v.tobytes()]) for v in data], pa.array([middle.tolist()], pa.list_(pa.float64())), pa.array([wide])], ["ids", "f", "asks", "middle", "wide"])
            rest = t.slice(lo)
            held, size = rest.to_batches(), len(rest)

    by_region = able.select("id", F.col("f"), "copy").mapInArrow(place, "id long, f array<double>, copy int, region long").repartition("region").sortWithinPartitions("region", "id")
    packs = generation(by_region.mapInArrow(pack, "ids binary, f binary, asks binary, middle array<double>, wide double").withColumn("pack", F.monotonically_increasing_id()), "near-packs")
    bounds = packs.select("pack", "middle", "wide").limit(MOST_PACKS + 1).collect()  # a direction per NEAR items
    listed = len(bounds) <= MOST_PACKS
    numbers = np.array([r.pack for r in bounds], np.int64)
    middles, wides = np.array([r.middle for r in bounds]), np.array([r.wide for r in bounds])

    def found(u: np.ndarray, ids: np.ndarray, v: np.ndarray, to: np.ndarray, least: np.ndarray) -> tuple[list, np.ndarray]:
        """Pairs that may be among the best k + 1 (itself one of them) of each u, and the least score that these reach in this pack."""
        out, reach = [], np.full(len(u), -np.inf)
        for lo in range(0, len(u), 256):
            s, floor = u[lo : lo + 256] @ v.T, least[lo : lo + 256].copy()
            if (loose := np.isneginf(floor)).any() and len(v) > k:
                floor[loose] = reach[lo : lo + 256][loose] = np.partition(s[loose], len(v) - k - 1, axis=1)[:, len(v) - k - 1]
            i, j = np.nonzero(s >= (floor - 1e-12)[:, None])
            score = np.zeros(len(i))
            for c in range(u.shape[1]):  # one order of adding, wherever a pair meets
                score += u[lo + i, c] * v[j, c]
            out.append((ids[lo + i], to[j], score))
        return [np.concatenate(x) for x in zip(*out, strict=True)] if out else [ids[:0], to[:0], np.zeros(0)], reach

    def arrays(batch: pa.RecordBatch, i: int, ids: str, f: str) -> tuple[np.ndarray, np.ndarray]:
        who = np.frombuffer(batch.column(ids)[i].as_buffer(), "<i8")
        return who, np.frombuffer(batch.column(f)[i].as_buffer(), "<f8").reshape(len(who), -1)

    def first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(len(batch)):
                (ids, f), asks = arrays(batch, i, "ids", "f"), np.frombuffer(batch.column("asks")[i].as_buffer(), bool)
                got, reach = found(f[asks], ids[asks], f, ids, np.full(int(asks.sum()), -np.inf))
                yield pa.RecordBatch.from_arrays([batch.column("pack").slice(i, 1), *[pa.array([x.tobytes()]) for x in (ids[asks], f[asks], reach)], *[pa.array([x], t) for x, t in zip(got, (pa.list_(pa.int64()), pa.list_(pa.int64()), pa.list_(pa.float64())), strict=True)]], ["own", "uids", "uf", "least", "user", "item", "score"])

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(len(batch)):
                (ids, u), least = arrays(batch, i, "uids", "uf"), np.frombuffer(batch.column("least")[i].as_buffer(), "<f8")
                if not len(ids):
                    continue
                far = np.arccos(np.clip(least, -1, 1)) + 1e-6  # arccos is off by less, near 1 too
                far[np.isneginf(least)] = np.inf
                for at in range(0, len(numbers), 4096):
                    may = np.arccos(np.clip(u @ middles[at : at + 4096].T, -1, 1)) - wides[at : at + 4096] <= far[:, None]
                    for p in np.flatnonzero(may.any(axis=0)).tolist():
                        if (to := int(numbers[at + p])) != batch.column("own")[i].as_py():
                            some = may[:, p]
                            yield pa.RecordBatch.from_arrays([pa.array([to], pa.int64()), *[pa.array([x[some].tobytes()]) for x in (ids, u, least)]], ["pack", "uids", "uf", "least"])

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(len(batch)):
                if batch.column("own")[i].as_py() == batch.column("pack")[i].as_py():
                    continue
                (ids, u), (to, v) = arrays(batch, i, "uids", "uf"), arrays(batch, i, "ids", "f")
                if len(ids):
                    got, _ = found(u, ids, v, to, np.frombuffer(batch.column("least")[i].as_buffer(), "<f8"))
                    yield pa.RecordBatch.from_arrays([pa.array(x) for x in got], ["user", "item", "score"])

    def come(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """A pack stands before those that come to it, so that it moves once."""
        at, to, v = None, None, None
        for batch in batches:
            for i in range(len(batch)):
                ids, f = arrays(batch, i, "ids", "f")
                if not batch.column("least")[i].is_valid:
                    at, to, v = batch.column("pack")[i].as_py(), ids.copy(), f.copy()
                    continue
                assert at == batch.column("pack")[i].as_py()
                got, _ = found(f, ids, v, to, np.frombuffer(batch.column("least")[i].as_buffer(), "<f8"))
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in got], ["user", "item", "score"])

    triples = "user long, item long, score double"
    met = generation(packs.select("pack", "ids", "f", "asks").mapInArrow(first, "own long, uids binary, uf binary, least binary, user array<long>, item array<long>, score array<double>"), "near-first")
    scored = met.select(F.explode(F.arrays_zip("user", "item", "score")).alias("x")).select("x.user", "x.item", "x.score")
    there = packs.select("pack", "ids", "f")
    if not listed:  # too many packs for a list of their bounds: every item is to meet every pack
        scored = scored.unionAll(met.select("own", "uids", "uf", "least").crossJoin(there).mapInArrow(meet, triples))
    elif len(bounds) > 1:
        sent = met.select("own", "uids", "uf", "least").mapInArrow(deal, "pack long, uids binary, uf binary, least binary")
        none = F.lit(None).cast("binary")
        both = there.select("pack", "ids", "f", none.alias("least")).unionAll(sent.select("pack", F.col("uids").alias("ids"), F.col("uf").alias("f"), "least"))
        both = both.repartition("pack").sortWithinPartitions("pack", F.col("least").isNotNull())
        scored = scored.unionAll(both.mapInArrow(come, triples))
    best = Window.partitionBy("asks").orderBy(F.col("score").desc(), "item")
    scored = scored.withColumnRenamed("user", "asks").withColumn("place", F.row_number().over(best)).where(F.col("place") <= k + 1)
    rank = F.row_number().over(Window.partitionBy("user").orderBy("place"))
    every = unit.select(F.col("id").alias("user"), "asks").join(scored, "asks").where(F.col("user") != F.col("item"))
    return every.withColumn("rank", rank).where(F.col("rank") <= k).select("user", "rank", "item", "score")


def fold_in(ratings: DataFrame, items: DataFrame, lam: float) -> DataFrame:
    """(id, f) of users, new ones too, from their ratings with the item factors fixed."""
    joined = ratings.join(items.select(F.col("id").alias("item"), "f"), "item").select(F.col("user").alias("id"), "rating", "f")

    def solve(key: tuple, t: pa.Table) -> pa.Table:
        r = t.column("rating").to_numpy().astype(np.float64)
        f = t.column("f").combine_chunks().flatten().to_numpy().astype(np.float64).reshape(len(r), -1)
        g, h = normal_equations(f, np.arange(len(r)), np.array([0, len(r)]), r)
        return pa.table({"id": pa.array([key[0].as_py()], pa.int64()), "f": pa.array([solve_rows(g, h, lam)[0]], pa.list_(pa.float64()))})

    return joined.groupBy("id").applyInArrow(solve, "id long, f array<double>")
