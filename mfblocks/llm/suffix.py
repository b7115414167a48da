"""Repeated substrings by longest-previous-factor arrays over suffix arrays of bounded blocks.

Every window of ``LENGTH`` bytes has an anchor: the least hashed ``GRAM`` bytes in it, the leftmost
of equals. Equal windows have equal anchors at equal places, and the windows of one anchor form a run,
whose bytes are its context. So no two windows match unless their anchors do, and

1. runs with equal contexts repeat each other whole: they are counted by 128 bits of two unrelated
   hashes, not compared;
2. of an anchor with several contexts, one copy of each context goes to a block that is sorted as a
   suffix array with its lcp; previous and next smaller positions in suffix order give each window's
   longest previous factor and its source, and one of 200 bytes is removed (its source too, if no copy stays);
3. an anchor with more than ``HOT`` contexts would outgrow a block: its windows are counted one by
   one instead, which is what a split of its block by content comes down to;
4. documents that any of this touches are looked up by key and cut.

Only sketches of fixed size go to the driver.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType
from xxhash import xxh3_64_intdigest

from .shared import apart, bitmap, has_bits, keep
from .textbytes import Hasher, chunks, mix

LENGTH = 200
GRAM = 32
HOT = 4096
BLOCK_BYTES = 1 << 19
#: Where rows whose doc_id is null stand in the order of documents.
NO_ID = -(1 << 63)
#: What names a context: 128 bits of two unrelated hashes of its bytes.
_CONTEXT = ["key", "check"]
_U = np.uint64
_PLACE = _U(0xFFFFFFFF)


# arrays over one block ----------------------------------------------------------------------


def suffix_order(data: np.ndarray, starts: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """The starts in the order of their first ``depth`` bytes (8 at least), ties by place, and how many bytes each
    has in common with the one before, ``depth`` at most. The starts rise, and each has ``depth`` bytes after it.

    Ranks of 8 bytes come from one sort, those of three times as many from triples of ranks (of pairs,
    where a word can't hold three); the last ones are those of the starts alone.
    """
    n = len(data)
    padded = np.concatenate([data, np.zeros(8, np.uint8)]).astype(_U)
    word = np.zeros(n, _U)
    for t in range(8):
        word = (word << _U(8)) | padded[t : t + n]
    ranks: list[tuple[int, np.ndarray]] = []
    have, r = 8, np.unique(word, return_inverse=True)[1].astype(np.int64)
    last = r[starts]
    while have < depth:
        ranks.append((have, r.astype(np.int32)))
        base = int(r.max(initial=0)) + 2
        reach = min(have * (3 if base**3 < 1 << 63 else 2), depth)
        offs = [min(t, reach - have) for t in range(have, reach, have)]
        if reach == depth:
            last = r[starts]
            for off in offs:
                last = last * base + r[starts + off]
            break
        key = r
        for off in offs:
            later = np.zeros(n, np.int64)
            later[: max(0, n - off)] = r[off:] + 1
            key = key * base + later
        have, r = reach, np.unique(key, return_inverse=True)[1].astype(np.int64)
        last = r[starts]
    by = np.argsort(last, kind="stable")
    order, last = starts[by], last[by]
    a, b = order[:-1], order[1:]
    common = np.where(last[1:] == last[:-1], depth, 0)
    differ = np.flatnonzero(common == 0)
    for size, r in reversed(ranks):
        some = differ
        while len(some := some[common[some] + size <= depth]):
            some = some[r[a[some] + common[some]] == r[b[some] + common[some]]]
            common[some] += size
    # within the word where they part, by halves
    x = word[a[differ] + common[differ]] ^ word[b[differ] + common[differ]]
    for bits in (32, 16, 8):
        same = x >> _U(64 - bits) == 0
        common[differ[same]] += bits // 8
        x[same] <<= _U(bits)
    return order, np.concatenate([[0], np.minimum(common, depth)]).astype(np.int64)


def _nearest_smaller(place: np.ndarray, common: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each entry the nearest one before it with a smaller place (-1: none), and the least of ``common``
    from after that one up to the entry: all entries jump along the ones that they have passed, at once."""
    at, least = np.arange(-1, len(place) - 1), common.copy()
    if len(place):
        least[0] = 0
    todo = np.flatnonzero((at >= 0) & (least > 0))
    while len(todo := todo[place[at[todo]] > place[todo]]):
        over = at[todo]
        at[todo], least[todo] = at[over], np.minimum(least[todo], least[over])
        todo = todo[(at[todo] >= 0) & (least[todo] > 0)]
    return at, np.where((at >= 0) & (place[at] < place), least, 0)


def longest_previous(order: np.ndarray, lcp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each place of a suffix order, the length of its longest match with a smaller place, and that place (-1: none).

    The longest match lies at the previous or the next smaller place in the order; what is common
    with them is the least lcp in between.
    """
    before, left = _nearest_smaller(order, lcp)
    after, right = _nearest_smaller(order[::-1], np.append(0, lcp[:0:-1])[: len(order)])
    after, right = len(order) - 1 - after[::-1], right[::-1]
    at = np.where(left >= right, before, np.minimum(after, len(order) - 1))
    length = np.maximum(left, right)
    return length, np.where(length > 0, order[at], -1) if len(order) else length


def previous_factor(order: np.ndarray, lcp: np.ndarray, least: int = 1) -> dict[int, int]:
    """Place to length of its longest previous factor, where that is ``least`` or more."""
    length = longest_previous(order, lcp)[0]
    some = length >= least
    return dict(zip(order[some].tolist(), length[some].tolist(), strict=True))


def repeated_windows(data: np.ndarray, starts: np.ndarray, length: int = LENGTH, later: bool = True) -> np.ndarray:
    """Which of the starts, rising, have a longest previous factor of ``length`` (or, with ``later``, are one's source:
    the first of equal windows is the nearest smaller place of the second)."""
    order, lcp = suffix_order(data, starts, length)
    factor, source = longest_previous(order, lcp)
    hit = np.zeros(len(data) + 1, bool)
    hit[order[factor >= length]] = True
    if later:
        hit[source[factor >= length]] = True
    return hit[starts]


# runs ---------------------------------------------------------------------------------------


def _least_in(x: np.ndarray, width: int) -> np.ndarray:
    """The minimum of every ``width`` neighbours, from minima of blocks seen from either end."""
    n = len(x) - width + 1
    blocks = np.concatenate([x, np.full(-len(x) % width, np.iinfo(x.dtype).max, x.dtype)]).reshape(-1, width)
    left = np.minimum.accumulate(blocks, axis=1).ravel()
    right = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(right[:n], left[width - 1 : width - 1 + n])


def runs(data: np.ndarray, at: np.ndarray, length: int = LENGTH, gram: int = GRAM) -> dict[str, np.ndarray]:
    """row, anchor place, first and last window, gram key, context key and a second one, of every run, in order."""
    names = ("row", "place", "first", "last", "gram", "key", "check")
    long = np.flatnonzero(np.diff(at) >= length)
    if not len(long):
        return dict.fromkeys(names, np.zeros(0, np.int64))
    hasher = Hasher(data)
    order = hasher.every(gram, mixed=False)
    order &= ~_PLACE
    order |= np.arange(len(order), dtype=_U)
    anchor = _least_in(order, length - gram + 1).astype("<u8", copy=False).view("<u4")[::2]  # the lower halves: places
    begin, end = at[:-1][long], at[1:][long] - length
    cut = np.flatnonzero(anchor[1:] != anchor[:-1]) + 1
    of = np.searchsorted(begin, cut, side="right") - 1
    cut = cut[(of >= 0) & (cut > begin[of]) & (cut <= end[of])]
    first = np.sort(np.concatenate([begin, cut]))
    of = np.searchsorted(begin, first, side="right") - 1
    last = np.append(first[1:] - 1, 0)
    close = np.append(of[1:] != of[:-1], True)
    last[close] = end[of[close]]
    place = anchor[first].astype(np.int64)
    key = mix(hasher.of(first, last + length) + (place - first).astype(_U)) & ~_U(1)
    raw = memoryview(data.tobytes())
    check = np.fromiter((xxh3_64_intdigest(raw[a:b]) for a, b in zip(first.tolist(), (last + length).tolist(), strict=True)), _U, len(first))
    return dict(zip(names, (long[of], place, first, last, hasher.of(place, place + gram).view(np.int64), key.view(np.int64), check.view(np.int64)), strict=True))


def _id(docs: DataFrame) -> Column:
    """A row's identity: its key and its text, so that no key, however frequent, is one large document."""
    return F.xxhash64(docs["doc_id"], docs["text"])


def _doc(docs: DataFrame, later: bool) -> Column:
    """What documents are ordered by; where no copy comes first, nothing."""
    return F.lit(0).cast("long") if later else F.coalesce(docs["doc_id"].cast("long"), F.lit(NO_ID))


def _records(docs: DataFrame, later: bool) -> DataFrame:
    """(doc, id, gram, key, check, n, place): for each document and context, how often, and where its anchor stands first."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, doc = batch.column("id").to_numpy(), batch.column("doc").to_numpy()
            for lo, _, data, at in chunks(batch.column("text")):
                r = runs(data, at)
                order = np.lexsort((r["place"], r["check"], r["key"], r["row"]))
                row, key, check = r["row"][order], r["key"][order], r["check"][order]
                new = np.ones(len(row), bool)
                new[1:] = (row[1:] != row[:-1]) | (key[1:] != key[:-1]) | (check[1:] != check[:-1])
                head = np.flatnonzero(new)
                place = r["place"][order][head] - at[row[head]]
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (doc[lo + row[head]], ids[lo + row[head]], r["gram"][order][head], key[head], check[head], np.diff(np.append(head, len(row))), place)], ["doc", "id", "gram", *_CONTEXT, "n", "place"])

    return docs.select(_doc(docs, later).alias("doc"), _id(docs).alias("id"), "text").mapInArrow(run, "doc long, id long, gram long, key long, check long, n long, place long")


def _spot(key: np.ndarray, ids: np.ndarray, place: np.ndarray) -> np.ndarray:
    return key ^ (ids << np.int64(20)) ^ place


def _contexts(docs: DataFrame, classes: DataFrame) -> DataFrame:
    """(id, place, key, check, context) at the first place of each of these classes, and at few others."""
    wanted = bitmap(classes.select(F.col("key").bitwiseXOR(F.shiftleft("first.id", 20)).bitwiseXOR(F.col("first.place")).alias("spot")), "spot")
    shared = docs.sparkSession.sparkContext.broadcast(wanted)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column("id").to_numpy()
            for lo, _, data, at in chunks(batch.column("text")):
                r = runs(data, at)
                own, place = ids[lo + r["row"]], r["place"] - at[r["row"]]
                some = has_bits(shared.value, _spot(r["key"], own, place))
                context = [data[a:b].tobytes() for a, b in zip(r["first"][some], r["last"][some] + LENGTH, strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(own[some]), pa.array(place[some]), pa.array(r["key"][some]), pa.array(r["check"][some]), pa.array(context, pa.binary())], ["id", "place", *_CONTEXT, "context"])

    return docs.select(_id(docs).alias("id"), "text").mapInArrow(run, "id long, place long, key long, check long, context binary")


def _spans(flags: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    edge = np.diff(np.concatenate([[0], flags.astype(np.int8), [0]]))
    return np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)


def _blocks(rows: DataFrame, later: bool) -> DataFrame:
    """(key, check, lo, hi): spans of windows, counted from the run's first, that repeat; from rows sorted by gram."""

    def solve(held: list[tuple]) -> pa.RecordBatch:
        held.sort(key=lambda x: x[3:6])  # by first place in the corpus
        data = np.frombuffer(b"".join(x[2] for x in held), np.uint8)
        size = np.array([len(x[2]) for x in held], np.int64)
        at = np.concatenate([[0], np.cumsum(size)])
        windows = size - LENGTH + 1
        first = np.cumsum(windows) - windows
        starts = np.repeat(at[:-1] - first, windows) + np.arange(windows.sum())
        hit = repeated_windows(data, starts, later=later)
        keys, checks, lo, hi = [], [], [], []
        for i in np.unique(np.repeat(np.arange(len(held)), windows)[hit]).tolist():
            a, b = _spans(hit[first[i] : first[i] + windows[i]])
            keys.append(held[i][0])
            checks.append(held[i][1])
            lo.append(a)
            hi.append(b)
        return pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(checks, pa.int64()), pa.array(lo, pa.list_(pa.int64())), pa.array(hi, pa.list_(pa.int64()))], [*_CONTEXT, "lo", "hi"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        ready = size = 0  # rows of ended grams, bytes held
        gram = None
        for batch in batches:
            for g, *row in zip(*[batch.column(c).to_pylist() for c in ("gram", *_CONTEXT, "context", "doc", "id", "place")], strict=True):
                if g != gram:
                    if size > BLOCK_BYTES:
                        yield solve(held)
                        held, size = [], 0
                    gram, ready = g, len(held)
                held.append(tuple(row))
                size += len(row[2])
        if held:
            yield solve(held)

    return rows.repartition("gram").sortWithinPartitions("gram").select("gram", *_CONTEXT, "context", "doc", "id", "place").mapInArrow(run, "key long, check long, lo array<long>, hi array<long>")


def _by_window(rows: DataFrame, later: bool) -> DataFrame:
    """The same for grams of too many contexts: windows are counted by two unrelated hashes, with their first place."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, len(batch), 256):
                part = batch.slice(lo, 256)
                texts = part.column("context").to_pylist()
                hashes = [Hasher(np.frombuffer(x, np.uint8)).every(LENGTH).view(np.int64) for x in texts]
                checks = np.fromiter((xxh3_64_intdigest(x[i : i + LENGTH]) for x in texts for i in range(len(x) - LENGTH + 1)), _U)
                of = pa.array(np.repeat(np.arange(len(hashes)), [len(h) for h in hashes]))
                window = pa.array(np.concatenate([np.arange(len(h)) for h in hashes]))
                yield pa.RecordBatch.from_arrays([*[part.column(c).take(of) for c in (*_CONTEXT, "doc", "id", "place")], window, pa.array(np.concatenate(hashes)), pa.array(checks.view(np.int64))], [*_CONTEXT, "doc", "id", "place", "window", "hash", "hash2"])

    windows = rows.select(*_CONTEXT, "doc", "id", "place", "context").mapInArrow(run, "key long, check long, doc long, id long, place long, window long, hash long, hash2 long")
    first = windows.groupBy("hash", "hash2").agg(F.count("*").alias("n"), F.min(F.struct("doc", "id", "place", *_CONTEXT)).alias("f")).where("n > 1")
    hit = windows.join(first, ["hash", "hash2"])
    hit = hit if later else hit.where("key <> f.key or check <> f.check")
    spans = hit.groupBy(*_CONTEXT).agg(F.sort_array(F.collect_list("window")).alias("w"))  # a run has at most LENGTH - GRAM + 1
    return spans.select(*_CONTEXT, F.col("w").alias("lo"), F.transform("w", lambda x: x + 1).alias("hi"))


def _flags(docs: DataFrame, later: bool) -> tuple[DataFrame, np.ndarray]:
    """(id, marks): for every document with something to cut, its contexts' marks; and a bitmap of those ids.

    A mark (key, whole, lo, hi) holds wherever the context stands in the document. ``whole`` is 0, 1,
    or, if only later copies go, 2 where the document's first place is the corpus's.
    """
    records = keep(_records(docs, later), "suffix-runs")
    classes = records.groupBy(*_CONTEXT).agg(F.first("gram").alias("gram"), F.sum("n").alias("n"), F.min(F.struct("doc", "id", "place")).alias("first"))
    classes = keep(classes, "suffix-classes")
    grams = classes.groupBy("gram").agg(F.count("*").alias("contexts")).where("contexts > 1")
    several = keep(classes.join(grams, "gram"), "suffix-several")
    texts = _contexts(docs, several).join(several, _CONTEXT).where("id = first.id and place = first.place").dropDuplicates(_CONTEXT)
    texts = keep(texts.select("gram", *_CONTEXT, F.col("first.doc").alias("doc"), "id", "place", "context", "contexts"), "suffix-contexts")
    spans = _blocks(texts.where(F.col("contexts") <= HOT), later)
    if several.where(F.col("contexts") > HOT).limit(1).count():
        spans = spans.unionAll(_by_window(texts.where(F.col("contexts") > HOT), later))
    whole = classes.where("n > 1").select(*_CONTEXT, F.lit(1).alias("whole"), "first")
    marks = keep(whole.join(spans, _CONTEXT, "full").select(*_CONTEXT, F.coalesce("whole", F.lit(0)).alias("whole"), "first", "lo", "hi"), "suffix-marks")
    one = F.when((F.col("whole") == 1) & F.lit(not later) & (F.col("first.id") == F.col("id")) & (F.col("first.place") == F.col("place")), 2).otherwise(F.col("whole"))
    found = records.join(marks, _CONTEXT).withColumn("whole", one).where("whole = 1 or lo is not null or (whole = 2 and n > 1)")
    # of one text: rows that repeat it give the same marks
    marked = keep(found.groupBy("id").agg(F.collect_set(F.struct(*_CONTEXT, "whole", "place", "lo", "hi")).alias("marks")), "suffix-marked")
    return marked, bitmap(marked, "id")


def _cover(data: np.ndarray, marks: list[dict], length: int = LENGTH) -> tuple[np.ndarray, np.ndarray]:
    """The maximal spans of bytes that marked windows cover."""
    r = runs(data, np.array([0, len(data)]))
    by_key = {(m["key"], m["check"]): m for m in marks}
    edge = np.zeros(len(data) + 1, np.int32)
    for key, check, place, first, last in zip(*[r[c].tolist() for c in (*_CONTEXT, "place", "first", "last")], strict=True):
        m = by_key.get((key, check))
        if m is None:
            continue
        if m["whole"] == 1 or (m["whole"] == 2 and place != m["place"]):
            edge[first] += 1
            edge[last + length] -= 1
        else:
            for lo, hi in zip(m["lo"] or (), m["hi"] or (), strict=True):
                edge[first + lo] += 1
                edge[first + hi - 1 + length] -= 1
    return _spans(np.cumsum(edge[:-1]) > 0)


def _cut(docs: DataFrame, later: bool, finish: Callable, names: list[str], schema: str | StructType) -> DataFrame:
    """``finish`` gets a batch, its texts as bytes and each one's spans, and gives the columns ``names``."""
    marked, there = _flags(docs, later)
    shared = docs.sparkSession.sparkContext.broadcast(there)
    at = apart(docs, ["id", "marks"])
    whole = docs.withColumn(at["id"], _id(docs))
    none = (np.zeros(0, np.int64), np.zeros(0, np.int64))

    def raw(part: pa.RecordBatch) -> list[bytes]:
        return [x or b"" for x in part.column("text").cast(pa.binary()).to_pylist()]

    def clean(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            part = batch.filter(pa.array(~has_bits(shared.value, batch.column(at["id"]).to_numpy())))
            for lo in range(0, len(part), 512):
                some = part.slice(lo, 512)
                yield pa.RecordBatch.from_arrays(finish(some, raw(some), [none] * len(some)), names)

    def likely(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(has_bits(shared.value, batch.column(at["id"]).to_numpy())))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, len(batch), 128):
                some = batch.slice(lo, 128)
                data = raw(some)
                spans = [_cover(np.frombuffer(x, np.uint8), m) if m else none for x, m in zip(data, some.column(at["marks"]).to_pylist(), strict=True)]
                yield pa.RecordBatch.from_arrays(finish(some, data, spans), names)

    touched = whole.mapInArrow(likely, whole.schema).join(marked.withColumnsRenamed({"id": at["id"], "marks": at["marks"]}), at["id"], "left")
    return whole.mapInArrow(clean, schema).unionAll(touched.mapInArrow(cut, schema))


def repeated_bytes(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) for every row.

    Removes each byte of a 200-byte string that also starts anywhere else in the corpus, in the same
    document too. Null texts are empty; shorter texts stay whole. Repeated rows repeat each other;
    rows with a null doc_id are texts like any other.
    """

    def finish(part: pa.RecordBatch, data: list[bytes], spans: list[tuple]) -> list[pa.Array]:
        kept = [b"".join(x[a:b] for a, b in zip([0, *hi.tolist()], [*lo.tolist(), len(x)], strict=True)) for x, (lo, hi) in zip(data, spans, strict=True)]
        long = lambda x: pa.array(x, pa.int64())
        return [part.column("doc_id"), long([len(x) for x in data]), long([len(x) - len(k) for x, k in zip(data, kept, strict=True)]), long([len(lo) for lo, _ in spans]), pa.array([hashlib.sha256(k).hexdigest() for k in kept])]

    slim = docs.select("doc_id", "text")
    return _cut(slim, True, finish, ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"], f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def _characters(x: bytes, lo: np.ndarray, hi: np.ndarray) -> bytes:
    """x without its spans, each shrunk to whole characters."""
    out, at = [], 0
    for a, b in zip(lo.tolist(), hi.tolist(), strict=True):
        while a < b and x[a] & 0xC0 == 0x80:
            a += 1
        while a < b and b < len(x) and x[b] & 0xC0 == 0x80:
            b -= 1
        out.append(x[at:a])
        at = b
    return b"".join([*out, x[at:]])


def without_later_copies(docs: DataFrame) -> DataFrame:
    """The rows of docs; of each 200-byte string that repeats, the first by (doc_id, place) stays.

    Spans shrink to whole characters. Null texts stay null. Rows of one doc_id are documents of their
    own, in an order that their texts decide; only rows that repeat both count as one. Extra columns
    may have any name.
    """
    columns = docs.columns

    def finish(part: pa.RecordBatch, data: list[bytes], spans: list[tuple]) -> list[pa.Array]:
        old = part.column("text")
        texts = [t if t is None or not len(lo) else _characters(x, lo, hi).decode() for t, x, (lo, hi) in zip(old.to_pylist(), data, spans, strict=True)]
        return [pa.array(texts, old.type) if c == "text" else part.column(c) for c in columns]

    return _cut(docs, False, finish, columns, docs.schema)
