"""Concatenate and cut: all documents' tokens in one line, cut into windows of fixed length.

Pass one encodes each partition and notes, for every document, the tokens before it in its
partition. Sums of the partitions' totals, one row each, then give every document its place in the
line, and pass two cuts it there. Documents are never moved between machines.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .shared import keep

LENGTH = 1024
#: How byte-level vocabularies split text before merging.
SPLIT = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
_PROBE = ["Ein Haus, l'été 1999!  \n\n\t x", "aaaaaaaaaa 東京 <|endoftext|>  y\r\n", "don't   I'll   ???... é\U0001f600"]


def default_vocabulary() -> str:
    from mfblocks import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def _is_plain_bytes(spec: dict) -> bool:
    """Whether a tokenizer file describes byte-level merges and nothing else: no normaliser, no prefixes, no other split."""
    model, split = spec["model"], spec.get("pre_tokenizer") or {}
    return (
        model.get("type") == "BPE"
        and not any(model.get(k) for k in ("dropout", "unk_token", "continuing_subword_prefix", "end_of_word_suffix", "byte_fallback", "ignore_merges"))
        and split.get("type") == "ByteLevel"
        and not split.get("add_prefix_space")
        and split.get("use_regex", True)
        and not any(spec.get(k) for k in ("normalizer", "truncation", "padding"))
    )


@lru_cache(2)
def encoder(path: str):
    """A function from texts to id lists, and the number of ids. The ids are those that the ``tokenizers`` library
    gives with ``add_special_tokens=False`` and its other settings as they stand.

    A byte-level vocabulary whose ids stand in the order of its merges runs as a rank table, several
    times faster than in the library. Texts that hold the literal of an added token, which the
    library reads as that token, go to the library, as all do with any other vocabulary.
    """
    from tokenizers import Tokenizer

    public = Tokenizer.from_file(path)
    size = public.get_vocab_size()
    by_library = lambda texts: [x.ids for x in public.encode_batch_fast(texts, add_special_tokens=False)]
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    if not _is_plain_bytes(spec):
        return by_library, size
    model, added = spec["model"], [t["content"] for t in spec.get("added_tokens") or ()]
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    letter = {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in set(plain))}
    try:
        import tiktoken

        merged = ["".join(m) if isinstance(m, list) else m.replace(" ", "") for m in model["merges"]]
        ids = [model["vocab"][m] for m in merged]
        singles = {bytes([b]): model["vocab"][c] for c, b in letter.items()}
        if ids != sorted(ids) or min(ids) <= max(singles.values()):
            return by_library, size
        ranks = singles | {bytes(letter[c] for c in m): i for m, i in zip(merged, ids, strict=True)}
        fast = tiktoken.Encoding("ranks", pat_str=SPLIT, mergeable_ranks=ranks, special_tokens={})
    except (ImportError, KeyError, ValueError):
        return by_library, size

    def by_rank(texts: list[str]) -> list:
        return [by_library([x])[0] if any(t in x for t in added) else fast.encode_ordinary(x) for x in texts]

    return (by_rank if by_rank(_PROBE) == by_library(_PROBE) else by_library), size


def encode(docs: DataFrame, vocabulary: str, end: int = 0) -> DataFrame:
    """(doc_id, part, before, tokens, ids): each text's ids and the end id, in the order of its partition."""
    wide = encoder(vocabulary)[1] > 1 << 16
    kind = "<u4" if wide else "<u2"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, before, to_ids = TaskContext.get().partitionId(), 0, encoder(vocabulary)[0]
        for batch in batches:
            for lo in range(0, len(batch), 256):
                some = batch.slice(lo, 256)
                ids = [np.array([*x, end], kind) for x in to_ids([t or "" for t in some.column("text").to_pylist()])]
                n = np.array([len(x) for x in ids], np.int64)
                first = before + np.cumsum(n) - n
                before += int(n.sum())
                yield pa.RecordBatch.from_arrays(
                    [some.column("doc_id"), pa.array(np.full(len(n), part, np.int32)), pa.array(first), pa.array(n), pa.array([x.tobytes() for x in ids], pa.binary())],
                    ["doc_id", "part", "before", "tokens", "ids"],
                )

    kind_of_id = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind_of_id}, part int, before long, tokens long, ids binary")


def pack(docs: DataFrame, vocabulary: str | None = None, length: int = LENGTH, end: int = 0, with_ids: bool = False) -> DataFrame:
    """Pieces (doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset), with their ids if asked for.

    Every document, null and empty texts too, has at least the end id. Sequences are full but the
    last. Repeated rows are documents of their own; an empty table gives none.
    """
    vocabulary = vocabulary or default_vocabulary()
    kind = "<u4" if encoder(vocabulary)[1] > 1 << 16 else "<u2"
    line = keep(encode(docs, vocabulary, end), "pack-ids")
    totals = line.groupBy("part").agg(F.sum("tokens").alias("_n"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    starts = totals.select("part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("part_start"))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, len(batch), 512):
                some = batch.slice(lo, 512)
                place = (some.column("part_start").to_numpy() + some.column("before").to_numpy()).tolist()
                sums, data, owner, starts_, sizes, sequence, offset = [], [], [], [], [], [], []
                for row, (at, raw) in enumerate(zip(place, some.column("ids").to_pylist(), strict=True)):
                    ids = np.frombuffer(raw, kind).astype("<u4")
                    s = 0
                    while s < len(ids):
                        room = min(length - (at + s) % length, len(ids) - s)
                        piece = ids[s : s + room].tobytes()
                        sums.append(zlib.crc32(piece))
                        if with_ids:
                            data.append(ids[s : s + room].astype(np.int32))
                        owner.append(row)
                        starts_.append(s)
                        sizes.append(room)
                        sequence.append((at + s) // length)
                        offset.append((at + s) % length)
                        s += room
                of = pa.array(owner, pa.int64())
                long = lambda x: pa.array(x, pa.int64())
                yield pa.RecordBatch.from_arrays(
                    [some.column("doc_id").take(of), long(starts_), long(sizes), long(sums), some.column("tokens").take(of), long(sequence), long(offset), *[pa.array(data, pa.list_(pa.int32()))] * with_ids],
                    ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", *["ids"] * with_ids],
                )

    # one row per partition of the scan: its number is the bound of what is broadcast
    placed = line.join(F.broadcast(starts), "part").select("doc_id", "before", "part_start", "tokens", "ids")
    kind_of_id = docs.schema["doc_id"].dataType.simpleString()
    return placed.mapInArrow(cut, f"doc_id {kind_of_id}, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long" + ", ids array<int>" * with_ids)
