"""Expressions that give the same values in any engine: hashes, splits, first factors, block addresses."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

SEED = 42


def hash32(*parts: Column | str) -> Column:
    """The first 8 hex digits of the md5 of the parts joined by ':', as a long."""
    text = F.concat_ws(":", *[F.col(p).cast("string") if isinstance(p, str) else p.cast("string") for p in parts])
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def split_bucket(user: str = "user", item: str = "item") -> Column:
    """0..9: 0-7 train, 8 validation, 9 test."""
    return F.pmod(hash32(user, item), F.lit(10)).cast("int")


def first_factor(side: str, ident: str, dim: int, rank: int, seed: int = SEED) -> Column:
    """Uniform in (0, 1)/sqrt(rank), from side, id, dimension and seed alone."""
    return hash32(F.lit(side), F.col(ident), F.lit(dim), F.lit(seed)) / F.lit(4294967296.0) * F.lit(1 / rank**0.5)


def address_bits(blocks: int, width: int = 32) -> int:
    """The low bits left for the place within a block."""
    return width - max(0, (blocks - 1).bit_length())


def encode_address(block: Column, local: Column, bits: int, wide: bool = False) -> Column:
    kind = "long" if wide else "int"
    return F.shiftleft(block.cast(kind), bits).bitwiseOR(local.cast(kind))


def block_of(addr: Column, bits: int) -> Column:
    return F.shiftrightunsigned(addr, bits).cast("int")


def local_of(addr: Column, bits: int, wide: bool = False) -> Column:
    return addr.bitwiseAND(F.lit((1 << bits) - 1).cast("long" if wide else "int")) if wide or bits < 32 else addr


def dot(a: Column | str, b: Column | str) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def register(spark: SparkSession, bits: int = 24) -> None:
    """SQL functions whose bodies the optimizer sees: mf_dot, mf_addr, mf_block_of, mf_local_of."""
    for name, args, kind, body in (
        ("mf_dot", "a array<double>, b array<double>", "double", "aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (s, x) -> s + x)"),
        ("mf_addr", "block int, local int", "int", f"shiftleft(block, {bits}) | local"),
        ("mf_block_of", "addr int", "int", f"shiftrightunsigned(addr, {bits})"),
        ("mf_local_of", "addr int", "int", f"addr & {(1 << bits) - 1}"),
    ):
        spark.sql(f"create or replace temporary function {name}({args}) returns {kind} return {body}")
