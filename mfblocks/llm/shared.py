"""Tables kept in the cluster's shared folder, and fixed-size sketches.

Everything that goes to the driver from here has a size fixed by a parameter, whatever the
number of documents.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import discard, shared_dir
from ..storage import generation as keep

__all__ = ["add_blocks", "apart", "bitmap", "blocks_of", "discard", "has_bits", "keep", "places", "set_bits", "shared_dir"]


def apart(docs: DataFrame, names: Iterable[str]) -> dict[str, str]:
    """A column name for each of these that no column of docs has, in any case."""
    held, out = {c.lower() for c in docs.columns}, {}
    for n in names:
        own = f"_{n}"
        while own.lower() in held:
            own = f"_{own}"
        held.add(own.lower())
        out[n] = own
    return out


BLOCK = 1 << 13


def _merged(df: DataFrame, cells: int, how: str, dtype: str) -> np.ndarray:
    """df: rows (block, cells) of deflated partial arrays. Adds (in 64 bits) or ORs them block by block on the executors."""
    wide = "int64" if how == "add" else dtype

    def merge(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = None
        for batch in batches:
            for x in batch.column("cells").to_pylist():
                part = np.frombuffer(zlib.decompress(x), dtype=dtype)
                total = part.astype(wide) if total is None else (total + part if how == "add" else total | part)
        yield pa.RecordBatch.from_pydict({"block": pa.array([key[0].as_py()], pa.int32()), "cells": pa.array([total.tobytes()], pa.binary())})

    out = np.zeros(cells, wide)
    for row in df.groupBy("block").applyInArrow(merge, "block int, cells binary").toLocalIterator():
        part = np.frombuffer(row.cells, dtype=wide)
        out[row.block * BLOCK : row.block * BLOCK + len(part)] = part
    return out


def blocks_of(array: np.ndarray) -> pa.RecordBatch:
    """The non-empty blocks of a partial array, deflated."""
    ids, cells = [], []
    for b in range(-(-len(array) // BLOCK)):
        part = array[b * BLOCK : (b + 1) * BLOCK]
        if part.any():
            ids.append(b)
            cells.append(zlib.compress(part.tobytes(), 1))
    return pa.RecordBatch.from_pydict({"block": pa.array(ids, pa.int32()), "cells": pa.array(cells, pa.binary())})


def add_blocks(df: DataFrame, cells: int, dtype: str) -> np.ndarray:
    return _merged(df, cells, "add", dtype)


#: Bits of a bitmap's place numbers, at least and at most: 64 MB are the bound of what is broadcast.
LEAST_BITS, MOST_BITS = 20, 29


def bitmap(df: DataFrame, hashes: str, bits: int | None = None) -> np.ndarray:
    """A bitmap of 2**bits places, set where the long column ``hashes`` falls: a filter without false negatives.

    Sixteen places a key if nothing is said, within bounds. With more keys than places it only filters
    less; a join after it decides. df is read twice, so it is to be a kept table.
    """
    if bits is None:
        bits = max(LEAST_BITS, min(MOST_BITS, (16 * df.count()).bit_length()))
    size = 1 << (bits - 3)

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = np.zeros(size, np.uint8)
        for batch in batches:
            set_bits(held, batch.column(0).to_numpy(zero_copy_only=False), bits)
        yield blocks_of(held)

    return _merged(df.select(F.col(hashes).cast("long")).mapInArrow(mark, "block int, cells binary"), size, "or", "uint8")


def places(hashes: np.ndarray, bits: int) -> np.ndarray:
    """The place of each hash in a table of 2**bits: its top bits after one multiplication."""
    return (hashes.astype(np.int64, copy=False).view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - bits)


def set_bits(held: np.ndarray, hashes: np.ndarray, bits: int) -> None:
    at = places(hashes, bits)
    np.bitwise_or.at(held, (at >> np.uint64(3)).astype(np.int64), (1 << (at & np.uint64(7)).astype(np.uint8)).astype(np.uint8))


def has_bits(held: np.ndarray, hashes: np.ndarray) -> np.ndarray:
    at = places(hashes, int(len(held)).bit_length() + 2)
    return (held[(at >> np.uint64(3)).astype(np.int64)] >> (at & np.uint64(7)).astype(np.uint8)) & 1 == 1
