"""The five ways to store a block of ratings, in order of refinement.

``tuples`` is an array of structs; ``arrays`` three arrays as the ratings arrive (by source);
``sorted`` the same by destination; ``indexed`` names each destination once and points at its
ratings; ``encoded`` has, in place of source ids, their addresses, so that no lookup is needed.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import encode_address

LAYOUTS = ("tuples", "arrays", "sorted", "indexed", "encoded")


def _listed(order: list[str]) -> Column:
    return F.sort_array(F.collect_list(F.struct(*order)))


def layout(routed: DataFrame, kind: str, bits: int = 24, wide: bool = False) -> DataFrame:
    """One row per destination block. routed: (dst_block, dst, src, src_block, local, rating)."""
    rows = routed.withColumn("addr", encode_address(F.col("src_block"), F.col("local"), bits, wide))
    block = F.col("dst_block").alias("block")
    pick = lambda f: F.transform("x", lambda e: e[f])
    if kind in ("tuples", "arrays"):
        g = rows.groupBy(block).agg(_listed(["src", "dst", "rating"]).alias("x"))
        if kind == "tuples":
            return g.select("block", F.transform("x", lambda e: F.struct(e["dst"].alias("dst"), e["src"].alias("src"), e["rating"].alias("rating"))).alias("rows"))
        return g.select("block", pick("dst").alias("dst"), pick("src").alias("src"), pick("rating").alias("r"))
    if kind == "sorted":
        return rows.groupBy(block).agg(_listed(["dst", "src", "rating"]).alias("x")).select("block", pick("dst").alias("dst"), pick("src").alias("src"), pick("rating").alias("r"))
    what = {"indexed": "src", "encoded": "addr"}[kind]
    by_row = rows.groupBy(block, "dst").agg(_listed(["src", what, "rating"] if what != "src" else ["src", "rating"]).alias("x"))
    by_row = by_row.select("block", "dst", F.size("x").alias("n"), pick(what).alias("s"), pick("rating").alias("r"))
    g = by_row.groupBy("block").agg(_listed(["dst", "n", "s", "r"]).alias("x"))
    ptr = F.aggregate("x", F.array(F.lit(0)), lambda acc, e: F.concat(acc, F.array(F.element_at(acc, -1) + e["n"])))
    return g.select("block", pick("dst").alias("ids"), ptr.alias("ptr"), F.flatten(pick("s")).alias(what), F.flatten(pick("r")).alias("r"))


def explode_encoded(blocks: DataFrame, src: DataFrame, bits: int = 24) -> DataFrame:
    """(dst, src, rating) back from encoded blocks: the inverse, with the source side's address table."""
    n = F.posexplode(F.arrays_zip(F.col("ids"), F.slice("ptr", F.lit(1), F.size("ids")).alias("lo"), F.slice("ptr", F.lit(2), F.size("ids")).alias("hi")))
    rows = blocks.select("addr", "r", n.alias("p", "e")).where("e.hi > e.lo")
    flat = rows.select(F.col("e.ids").alias("dst"), F.explode(F.arrays_zip(F.slice("addr", F.col("e.lo") + 1, F.col("e.hi") - F.col("e.lo")).alias("addr"), F.slice("r", F.col("e.lo") + 1, F.col("e.hi") - F.col("e.lo")).alias("r"))).alias("z"))
    a = src.select(encode_address(F.col("block"), F.col("local"), bits).alias("addr"), F.col("id").alias("src"))
    return flat.select("dst", F.col("z.addr").alias("addr"), F.col("z.r").alias("rating")).join(a, "addr").select("dst", "src", "rating")
