"""Exact n-gram Jaccard self-join with the skips that relations between sets allow.

1. Equal shingle sets become one class. A sketch of bounded size counts in how many documents
   shingles occur, so that every set can be ordered from its rarest shingle on.
2. Two sets that reach the threshold share one of the first few shingles of either. Sets of one
   shingle are chained by size; the chains' components hold all links.
3. Each component is joined exactly, in one place or, if it is large, in parts: its index lists are read in blocks, one for each
   group of sets around a pivot. A block is skipped where its positions and sizes rule a link out or
   its group is linked already; a set's distances to a group follow from its distance to the pivot
   where they can, and are counted where they can't.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from .components import connected_components
from .shared import BLOCK, add_blocks, apart, bitmap, blocks_of, has_bits, keep
from .textbytes import chunks, mix, shingle_sets

PERCENT = 80
WORDS = 5
#: The sketch of document counts has 2**LEAST_CELLS to 2**MOST_CELLS cells, by the number of documents: 128 MB at the driver
#: at most, and a byte of each cell (two numbers, where lists are dealt) at every task.
LEAST_CELLS, MOST_CELLS = 21, 24
#: Estimated documents of a shingle beyond which its list is dealt to several tasks.
LIST_ROWS = 65_536
#: Shingles of a component beyond which it is joined in several places.
PLACE_SHINGLES = 4_000_000
#: Sets of such a component that every one of its parts is compared with first.
PIVOTS = 16
#: Lists up to this length are compared pair by pair on size and position.
SHORT_LIST = 24
_U = np.uint64


def prefix_length(n: np.ndarray, percent: int = PERCENT) -> np.ndarray:
    """Of a set's n shingles in order, how many must be looked at."""
    return np.where(n > 0, n + (-percent * n // 100) + 1, 0)


def can_link(n1: np.ndarray, n2: np.ndarray, common: np.ndarray, percent: int = PERCENT) -> np.ndarray:
    """Whether sets of these sizes with so many common shingles reach the threshold."""
    return 100 * common >= percent * (n1 + n2 - common)


def _set_key(sets: np.ndarray, cuts: np.ndarray) -> np.ndarray:
    """One 64-bit key of each set, from its size and two sums over its shingles; 0 for the empty set."""
    total = np.zeros(len(cuts) - 1, _U)
    for salt in (0x5851F42D4C957F2D, 0x14057B7EF767814F):
        run = np.concatenate([np.zeros(1, _U), np.cumsum(mix(sets ^ _U(salt)))])
        total = mix(total + (run[cuts[1:]] - run[cuts[:-1]]) * _U(salt))
    n = np.diff(cuts)
    return np.where(n > 0, mix(total + n.astype(_U)) | _U(1), _U(0)).view(np.int64)


def _cells(sets: np.ndarray, bits: int) -> np.ndarray:
    return (sets >> _U(64 - bits)).astype(np.int64)


def _summaries(docs: DataFrame, bits: int) -> DataFrame:
    """Rows (doc_id, n, key) of all documents and rows (block, cells) of the sketch, from one scan."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(1 << bits, np.int32)
        for batch in batches:
            for lo, hi, data, at in chunks(batch.column("text")):
                sets, cuts = shingle_sets(data, at, WORDS)
                np.add.at(counts, _cells(sets, bits), np.int32(1))
                none = pa.nulls(hi - lo)
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(lo, hi - lo), pa.array(np.diff(cuts)), pa.array(_set_key(sets, cuts)), none.cast(pa.int32()), none.cast(pa.binary())], ["doc_id", "n", "key", "block", "cells"])
        parts = blocks_of(counts)
        none = pa.nulls(len(parts), pa.int64())
        yield pa.RecordBatch.from_arrays([none, none, none, *parts.columns], ["doc_id", "n", "key", "block", "cells"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, n long, key long, block int, cells binary")


def _prefixes(docs: DataFrame, sketch: np.ndarray) -> DataFrame:
    """(doc_id, key, n, tokens): each set's first shingles, rarest first.

    A token's top 8 bits are the logarithm of its cell's count, the rest its hash: one order for all.
    """
    bits = len(sketch).bit_length() - 1
    level = np.minimum(255, np.floor(8 * np.log2(1.0 + sketch))).astype(np.uint8)
    shared = docs.sparkSession.sparkContext.broadcast(level)  # 2**MOST_CELLS bytes at most

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        level = shared.value
        for batch in batches:
            for lo, hi, data, at in chunks(batch.column("text")):
                sets, cuts = shingle_sets(data, at, WORDS)
                n = np.diff(cuts)
                want = prefix_length(n)
                tokens = level[_cells(sets, bits)].astype(_U) << _U(56) | (sets >> _U(8))
                first = [np.sort(tokens[a:b])[:w] for a, b, w in zip(cuts[:-1], cuts[1:], want, strict=True)]
                flat = np.concatenate(first) if first else np.zeros(0, _U)
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(want)]), pa.int32()), pa.array(flat.view(np.int64)))
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(lo, hi - lo), pa.array(_set_key(sets, cuts)), pa.array(n), lists], ["doc_id", "key", "n", "tokens"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, key long, n long, tokens array<long>")


def _pairs(token: np.ndarray, key: np.ndarray, n: np.ndarray, at: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """Candidate links from lists that are sorted by token, then size.

    Of a short list, the pairs whose sizes and positions admit a link with this token as the first
    in common; of a long one, neighbours by size: whatever may link is then connected.
    """
    same = token[1:] == token[:-1]
    cuts = np.concatenate([[0], np.flatnonzero(~same) + 1, [len(token)]])
    length = np.diff(cuts)
    long = np.repeat(length > SHORT_LIST, length)
    edge = np.flatnonzero(same & long[1:] & (100 * n[:-1] >= percent * n[1:]))
    a, b = [key[edge]], [key[edge + 1]]
    for gap in range(1, SHORT_LIST):
        some = (length > gap) & (length <= SHORT_LIST)
        if not some.any():
            break
        count = length[some] - gap
        i = np.repeat(cuts[:-1][some], count) + np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
        j = i + gap
        ok = can_link(n[i], n[j], np.minimum(n[i] - at[i], n[j] - at[j]), percent)
        a.append(key[i[ok]])
        b.append(key[j[ok]])
    return np.concatenate(a), np.concatenate(b)


def _list_edges(postings: DataFrame, spread: np.ndarray, percent: int = PERCENT) -> DataFrame:
    """(a, b): candidate links of set keys, from postings (token, key, n, at).

    A list that the sketch says is very long is dealt to ``spread`` tasks instead: each of its parts
    hangs its sets on a head per size class, and the heads of neighbouring classes meet.
    """
    bits = len(spread).bit_length() - 1
    shared = postings.sparkSession.sparkContext.broadcast(spread if spread.max(initial=1) > 1 else None)  # 2**MOST_CELLS words at most
    names = ["token", "key", "n", "at"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [np.zeros(0, np.int64)] * 4
        for batch in batches:
            rows = [np.concatenate([h, batch.column(c).to_numpy()]) for h, c in zip(held, names, strict=True)]
            if not len(rows[0]):
                continue
            other = np.flatnonzero(rows[0] != rows[0][-1])
            last = int(other[-1]) + 1 if len(other) else 0
            if last == 0 and len(rows[0]) > 4 * SHORT_LIST:  # amid a long list: its tail goes on
                last = len(rows[0]) - SHORT_LIST - 1
                done = [r[: last + 1] for r in rows]
            else:
                done = [r[:last] for r in rows]
            held = [r[last:] for r in rows]
            if len(done[0]):
                yield edges(done)
        if len(held[0]):
            yield edges(held)

    def edges(rows: list[np.ndarray]) -> pa.RecordBatch:
        a, b = _pairs(*rows, percent)
        if len(a):
            a, b = _unique(a, b)
        return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])

    def salted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            token, key = batch.column("token").to_numpy(), batch.column("key").to_numpy()
            parts = shared.value[((token.view(_U) << _U(8)) >> _U(64 - bits)).astype(np.int64)]
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in names], pa.array(np.where(parts > 1, key % parts, -1))], [*names, "salt"])

    cold = postings
    if spread.max(initial=1) > 1:
        postings = keep(postings.mapInArrow(salted, "token long, key long, n long, at long, salt long"), "jaccard-postings")
        cold = postings.where("salt < 0").drop("salt")
    found = cold.repartition("token").sortWithinPartitions("token", "n", "key").mapInArrow(run, "a long, b long")
    if spread.max(initial=1) > 1:
        hot = postings.where("salt >= 0").withColumn("size", F.floor(F.log(F.col("n").cast("double")) / F.log(F.lit(100 / percent))))
        part = ["token", "size", "salt"]
        heads = hot.groupBy(*part).agg(F.min("key").alias("head"))
        found = found.unionAll(hot.join(heads, part).select(F.col("head").alias("a"), F.col("key").alias("b")))
        # neighbours in size may link, so each head also stands in the class above
        heads = heads.select("token", F.explode(F.array(F.col("size"), F.col("size") + 1)).alias("size"), "head")
        first = heads.groupBy("token", "size").agg(F.min("head").alias("a"))
        found = found.unionAll(heads.join(first, ["token", "size"]).select("a", F.col("head").alias("b")))
    return found.where("a <> b").distinct()


def _unique(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.lexsort((b, a))
    a, b = a[order], b[order]
    new = np.concatenate([[True], (a[1:] != a[:-1]) | (b[1:] != b[:-1])])
    return a[new], b[new]


class _Group:
    """Sets around a pivot, with their sizes and their distances to it."""

    __slots__ = ("pivot", "members", "sizes", "far")

    def __init__(self, pivot: int, size: int):
        self.pivot, self.members, self.sizes, self.far = pivot, [pivot], [size], [0]


def join_sets(sets: list[np.ndarray], percent: int = PERCENT, labels: list | None = None) -> tuple[np.ndarray, dict[str, int]]:
    """The component of each set (the place of its first set), and how much work was skipped.

    Sets of equal ``labels`` are known to be connected.

    sets: sorted distinct hashes. Distance is the size of the symmetric difference, so that
    distances to a pivot bound those to its group: |x - y| differs from |x - p| by |p - y| at most.
    """
    order = np.argsort([len(s) for s in sets], kind="stable")
    flat = np.concatenate(sets) if sets else np.zeros(0, _U)
    values, count = np.unique(flat, return_counts=True)
    parent = list(range(len(sets)))
    work = {"counted": 0, "derived": 0, "blocks_skipped": 0}

    def find(i: int) -> int:
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    known: dict = {}
    for i, label in enumerate(labels or ()):
        parent[i] = known.setdefault(label, i)

    def distance(i: int, j: int) -> int:
        work["counted"] += 1
        a, b = (sets[i], sets[j]) if len(sets[i]) <= len(sets[j]) else (sets[j], sets[i])
        place = np.minimum(np.searchsorted(b, a), len(b) - 1)
        return len(a) + len(b) - 2 * int((b[place] == a).sum())

    # linked when 100 * common >= percent * union, common = (n1 + n2 - d) / 2, union = (n1 + n2 + d) / 2
    near = lambda n, d: 100 * (n - d) >= percent * (n + d)
    groups: list[_Group] = []
    lists: dict[int, dict[int, int]] = {}  # token: group -> least position, its blocks
    for i in order.tolist():
        n = len(sets[i])
        if not n:
            continue
        ranks = count[np.searchsorted(values, sets[i])]
        first = np.lexsort((sets[i], ranks))[: int(prefix_length(np.array([n]), percent)[0])]
        tokens = [(at, t) for at, (t, r) in enumerate(zip(sets[i][first].tolist(), ranks[first].tolist(), strict=True)) if r > 1]
        seen: set[int] = set()
        home, closest = -1, None
        for at, t in tokens:
            for g, least in lists.get(t, {}).items():
                if g in seen:
                    continue
                group = groups[g]
                if home >= 0 and find(group.pivot) == find(i):
                    seen.add(g)
                    work["blocks_skipped"] += 1
                    continue
                # with this token as the first in common, at most what follows it is common
                if (100 + percent) * (n - at) < percent * (n + group.sizes[0]) or 100 * group.sizes[-1] < percent * n + (100 + percent) * least:
                    work["blocks_skipped"] += 1
                    continue
                seen.add(g)
                d = distance(i, group.pivot)
                linked = near(n + group.sizes[0], d)
                if not linked and len(group.members) > 1:
                    sizes, far = np.array(group.sizes) + n, np.array(group.far)
                    linked = bool(near(sizes, d + far).any())
                    if linked:
                        work["derived"] += 1
                    else:
                        open_ = np.flatnonzero(near(sizes, np.abs(d - far)))
                        work["derived"] += len(sizes) - len(open_)
                        for m in open_[np.argsort(np.abs(d - far[open_]))].tolist():
                            if m and near(int(sizes[m]), distance(i, group.members[m])):
                                linked = True
                                break
                if linked:
                    a, b = find(i), find(group.pivot)
                    parent[max(a, b)] = min(a, b)
                    if closest is None or d < closest:
                        home, closest = g, d
        if home < 0:
            home = len(groups)
            groups.append(_Group(i, n))
        else:
            group = groups[home]
            group.members.append(i)
            group.sizes.append(n)
            group.far.append(closest)
        for at, t in tokens:
            block = lists.setdefault(t, {})
            block[home] = min(at, block.get(home, at))
    return np.array([find(i) for i in range(len(sets))], np.int64), work


def _likely(docs: DataFrame, members: DataFrame) -> DataFrame:
    """(doc_id, text) of the members' documents, and of few others: only those need to move."""
    shared = docs.sparkSession.sparkContext.broadcast(bitmap(members, "doc_id"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column("doc_id")
            yield batch.filter(pa.array(has_bits(shared.value, ids.fill_null(0).to_numpy(zero_copy_only=False))))

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, text string")


def _sets_of(table: pa.Table) -> tuple[list[int], list[int], list[np.ndarray], list]:
    """Keys, ids, sets and labels of rows (key, doc_id, text[, label]), each key once."""
    keys, ids, sets, labels, seen = [], [], [], [], set()
    for batch in table.to_batches():
        own, id_of = batch.column("key").to_numpy(), batch.column("doc_id").to_numpy()
        label = batch.column("label").to_pylist() if "label" in table.column_names else None
        for lo, _, data, at in chunks(batch.column("text")):
            found, cuts = shingle_sets(data, at, WORDS)
            for i, k in enumerate(_set_key(found, cuts).tolist()):
                if k == own[lo + i] and k not in seen:  # another text may have the same id
                    seen.add(k)
                    keys.append(k)
                    ids.append(int(id_of[lo + i]))
                    sets.append(found[cuts[i] : cuts[i + 1]])
                    labels.append(label[lo + i] if label else None)
    return keys, ids, sets, labels


def _joined(members: DataFrame, docs: DataFrame) -> DataFrame:
    """(key, component_id, head): for candidate components (root, key, doc_id, n), the least doc_id each set reaches, and the least key that has it.

    A component goes to one place if its sets are small enough together, else it is dealt to several.
    """
    sizes = members.groupBy("root").agg(F.sum("n").alias("shingles"))
    large = keep(sizes.where(F.col("shingles") > PLACE_SHINGLES), "jaccard-large")
    some = not large.isEmpty()
    small = members.join(large, "root", "left_anti") if some else members

    def solve(key: tuple, table: pa.Table) -> pa.Table:
        keys, ids, sets, _ = _sets_of(table)
        root = join_sets(sets)[0]
        least, head = np.full((2, len(sets)), np.iinfo(np.int64).max)
        id_of, key_of = np.array(ids, np.int64), np.array(keys, np.int64)
        np.minimum.at(least, root, id_of)
        first = id_of == least[root]
        np.minimum.at(head, np.asarray(root)[first], key_of[first])
        return pa.table({"key": pa.array(keys, pa.int64()), "component_id": pa.array(least[root], pa.int64()), "head": pa.array(head[root], pa.int64())})

    texts = _likely(docs, members)
    found = texts.join(small, "doc_id").select("root", "key", "doc_id", "text").groupBy("root").applyInArrow(solve, "key long, component_id long, head long")
    return found.unionAll(_joined_in_parts(members.join(large, "root"), texts)) if some else found


def _joined_in_parts(members: DataFrame, texts: DataFrame) -> DataFrame:
    """The same for components (root, key, doc_id, n, shingles) that are too large for one place.

    Each part of a component is joined by itself, with the same few pivots in all of them. What is
    then not connected with the component's largest group meets every part, in blocks of bounded
    size. So every pair has met, or is connected already.
    """
    parts = F.ceil(F.col("shingles") / F.lit(PLACE_SHINGLES)).cast("int")
    where = members.withColumn("parts", parts).withColumn("part", F.pmod(F.xxhash64("key"), F.col("parts")).cast("int"))
    rows = keep(texts.join(where, "doc_id").select("root", "part", "parts", "key", "doc_id", "n", "text"), "jaccard-parts")
    pivots = where.groupBy("root", F.pmod(F.xxhash64("key", F.lit(1)), F.lit(PIVOTS)).alias("p")).agg(F.min("key").alias("key")).select("key")
    every = F.explode(F.sequence(F.lit(0), F.col("parts") - 1))

    def edges(key: tuple, table: pa.Table) -> pa.Table:
        keys, _, sets, labels = _sets_of(table)
        root = join_sets(sets, labels=labels if "label" in table.column_names else None)[0]
        return pa.table({"a": pa.array(keys, pa.int64()), "b": pa.array([keys[i] for i in root.tolist()], pa.int64())})

    columns = ["root", "part", "key", "doc_id", "text"]
    first = rows.select(*columns).unionAll(rows.join(pivots, "key", "left_semi").withColumn("part", every).select(*columns))
    links = keep(first.groupBy("root", "part").applyInArrow(edges, "a long, b long"), "jaccard-part-links")
    label = connected_components(links).select(F.col("node").alias("key"), F.col("root").alias("label"))
    labelled = keep(rows.join(label, "key", "left").withColumn("label", F.coalesce("label", "key")), "jaccard-part-labels")
    groups = labelled.groupBy("root", "label").agg(F.count("*").alias("c"))
    main = groups.groupBy("root").agg(F.max_by("label", F.struct("c", "label")).alias("main"))
    rest = labelled.join(main, "root").where("label <> main")
    blocks = keep(rest.groupBy("root").agg(F.greatest(F.lit(1), F.ceil(F.sum("n") / F.lit(PLACE_SHINGLES))).cast("int").alias("blocks")), "jaccard-rest")
    if not blocks.isEmpty():
        columns = ["root", "part", "block", "key", "doc_id", "text", "label"]
        of_rest = rest.join(blocks, "root").withColumn("block", F.pmod(F.xxhash64("key", F.lit(2)), F.col("blocks")).cast("int")).withColumn("part", every).select(*columns)
        of_part = labelled.join(blocks, "root").withColumn("block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).select(*columns)
        links = links.unionAll(of_part.unionAll(of_rest).groupBy("root", "part", "block").applyInArrow(edges, "a long, b long"))
        label = connected_components(links).select(F.col("node").alias("key"), F.col("root").alias("label"))
    found = rows.select("key", "doc_id").join(label, "key", "left").withColumn("label", F.coalesce("label", "key"))
    least = found.groupBy("label").agg(F.min(F.struct("doc_id", "key")).alias("least"))
    return found.join(least, "label").select("key", F.col("least.doc_id").alias("component_id"), F.col("least.key").alias("head")).distinct()


def near_duplicates(docs: DataFrame) -> DataFrame:
    """(doc_id, n_shingles, component_id, class_id) for every row.

    class_id names the equal sets (0: no words). Documents without words, or with a null text, are
    linked with nothing; rows with a null doc_id neither, and their component is null. Repeated
    rows are one class.
    """
    return _grouped(docs).drop("head_id")


def _grouped(docs: DataFrame) -> DataFrame:
    """The same, with the class that stands for the component (head_id): components may share their least doc_id."""
    bits = max(LEAST_CELLS, min(MOST_CELLS, (8 * docs.count()).bit_length()))
    found = keep(_summaries(docs, bits), "jaccard-sets")
    slim = found.where("block is null").select("doc_id", "n", "key")
    sketch = add_blocks(found.where("block is not null").select("block", "cells"), 1 << bits, "int32")
    classes = keep(slim.where("n > 0 and doc_id is not null").groupBy("key").agg(F.min("doc_id").alias("doc_id"), F.first("n").alias("n")), "jaccard-classes")
    expected = sketch.mean() + 6 * sketch.mean() ** 0.5
    spread = 1 + np.maximum(0, sketch - expected).astype(np.int64) // LIST_ROWS
    prefixes = _prefixes(docs, sketch).where("n > 0").join(classes.select("key", "doc_id"), ["key", "doc_id"], "left_semi")
    postings = prefixes.select("key", "n", F.posexplode("tokens").alias("at", "token")).select("token", "key", "n", F.col("at").cast("long").alias("at"))
    candidates = connected_components(_list_edges(postings, spread))
    members = keep(candidates.join(classes, candidates["node"] == classes["key"]).select("root", "key", "doc_id", "n"), "jaccard-members")
    links = _joined(members, docs)
    labels = keep(classes.join(links, "key", "left").select("key", F.coalesce("component_id", "doc_id").alias("component_id"), F.coalesce("head", "key").alias("head")), "jaccard-labels")
    linked = slim.where("n > 0 and doc_id is not null").join(labels, "key").select("doc_id", "n", "component_id", "key", "head")
    alone = slim.where("n = 0 or doc_id is null").select("doc_id", "n", F.col("doc_id").alias("component_id"), "key", F.col("key").alias("head"))
    return linked.unionAll(alone).select("doc_id", F.col("n").alias("n_shingles"), "component_id", F.col("key").alias("class_id"), F.col("head").alias("head_id"))


def one_of_each_group(docs: DataFrame) -> DataFrame:
    """The rows of docs without all but one of each group of near copies: the one with the least doc_id, and of
    several with that doc_id the one of the least class.

    Rows that are linked with nothing stay, those without words or doc_id too. Of rows that repeat
    doc_id and words one stays. Only documents that something was decided about are moved. Extra
    columns may have any name.
    """
    found = keep(_grouped(docs), "jaccard-groups")
    at = apart(docs, ["id", "class", "doc", "of", "component", "head"])
    decided = found.where("class_id <> 0 and doc_id is not null").groupBy("doc_id", "class_id").agg(F.count("*").alias("n"), F.min("component_id").alias("component"), F.min("head_id").alias("head"))
    decided = decided.where("n > 1 or component <> doc_id or head <> class_id").select(F.col("doc_id").alias(at["doc"]), F.col("class_id").alias(at["of"]), F.col("component").alias(at["component"]), F.col("head").alias(at["head"]))
    decided = keep(decided, "jaccard-decided")
    shared = docs.sparkSession.sparkContext.broadcast(bitmap(decided, at["doc"]))
    key = docs.withColumn(at["id"], F.col("doc_id").cast("long"))

    def split(touched: bool):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                ids = batch.column(at["id"])
                there = has_bits(shared.value, ids.fill_null(0).to_numpy()) & ids.is_valid().to_numpy(zero_copy_only=False)
                part = batch.filter(pa.array(there == touched))
                if not touched:
                    yield part
                    continue
                for lo, hi, data, cuts in chunks(part.column("text")):
                    some = part.slice(lo, hi - lo)
                    yield pa.RecordBatch.from_arrays([*some.columns, pa.array(_set_key(*shingle_sets(data, cuts, WORDS)))], [*some.schema.names, at["class"]])

        return run

    own = [F.col(f"`{c}`") for c in docs.columns]
    one = {k: F.col(v) for k, v in at.items()}
    rest = key.mapInArrow(split(False), key.schema)
    touched = key.mapInArrow(split(True), StructType([*key.schema.fields, StructField(at["class"], LongType())]))
    touched = touched.join(decided, (one["id"] == one["doc"]) & (one["class"] == one["of"]), "left")
    stays = touched.where(one["component"].isNull()).select(*own)
    first = touched.where((one["component"] == one["id"]) & (one["head"] == one["class"])).dropDuplicates([at["id"], at["class"]]).select(*own)
    return rest.select(*own).unionAll(stays).unionAll(first)
