"""What a plan ships, computes and stores, as queries over the ratings; and the choice of a plan from it."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .blocks import Blocker

#: Bytes of an int, a long or pointer, a float and a double.
INT, LONG, FLOAT, DOUBLE = 4, 8, 4, 8


def shipped_block(r: DataFrame, side: str, by: Blocker) -> DataFrame:
    """Vectors that a half-step for ``side`` ships: distinct (source, destination block)."""
    src = "item" if side == "user" else "user"
    return r.select(F.col(src), by(side).alias("b")).distinct().agg(F.count("*").alias("vectors"))


def shipped_block_approx(r: DataFrame, side: str, by: Blocker, error: float = 0.02) -> DataFrame:
    src = "item" if side == "user" else "user"
    return r.agg(F.approx_count_distinct(F.struct(F.col(src), by(side)), error).alias("vectors"))


def replication(r: DataFrame, side: str, by: Blocker) -> DataFrame:
    """Mean number of destination blocks of a source row."""
    src = "item" if side == "user" else "user"
    per = r.groupBy(src).agg(F.countDistinct(by(side)).alias("b"))
    return per.agg(F.avg("b").alias("replication"))


def shipped_mirrored(r: DataFrame, side: str, workers: int) -> DataFrame:
    """Vertex-centric with mirrors: distinct (source, worker), ratings dealt by their hash."""
    src = "item" if side == "user" else "user"
    return r.select(src, F.pmod(F.col("user") * 31 + F.col("item"), F.lit(workers)).alias("w")).distinct().agg(F.count("*").alias("vectors"))


def flops(r: DataFrame, side: str, rank: int) -> DataFrame:
    """Multiplications for a half-step: half a Gram matrix per rating, a third of a cube per row."""
    per = r.groupBy(side).agg(F.count("*").alias("n"))
    return per.agg((F.sum("n") * (rank * (rank + 1) // 2)).alias("gram"), (F.count("*") * F.lit(rank**3 / 3)).alias("solve"))


def layout_bytes(layout: str, ratings: Column, rows: Column) -> Column:
    """Bytes of one block without headers."""
    if layout == "tuples":
        return ratings * (INT + INT + DOUBLE + LONG)
    if layout in ("arrays", "sorted"):
        return ratings * (INT + INT + FLOAT)
    pointers = ratings * (INT + FLOAT) + rows * INT + (rows + 1) * INT
    return pointers  # the indexed layout needs a map beside it


def map_bytes(sources: Column) -> Column:
    """A hash map from source id to place: boxed key and value, entry and slot, as a rough figure."""
    return sources * (16 + 16 + 32 + 8)


def storage(r: DataFrame, layout: str, users: Blocker, items: Blocker, rank: int) -> DataFrame:
    """(kind, link_bytes, vector_bytes) of the four kinds of blocks."""
    out = []
    for side, by, other_by in (("user", users, items), ("item", items, users)):
        b = r.groupBy(by(side).alias("b")).agg(F.count("*").alias("n"), F.countDistinct(side).alias("rows"), F.countDistinct("item" if side == "user" else "user").alias("src"))
        size = layout_bytes(layout, F.col("n"), F.col("rows")) + (map_bytes(F.col("src")) if layout == "indexed" else F.lit(0))
        out.append(b.agg(F.lit(f"{side}_in").alias("kind"), F.sum(size).alias("link_bytes"), F.lit(0).cast("long").alias("vector_bytes")))
        links = r.select(side, other_by("item" if side == "user" else "user").alias("b")).distinct().agg(F.count("*").alias("n"))
        vectors = r.agg((F.countDistinct(side) * rank * FLOAT).alias("v"))
        out.append(links.crossJoin(vectors).select(F.lit(f"{side}_out").alias("kind"), (F.col("n") * INT).alias("link_bytes"), F.col("v").alias("vector_bytes")))  # one row each
    table = out[0]
    for t in out[1:]:
        table = table.unionAll(t)
    return table


def peak_memory(r: DataFrame, side: str, by: Blocker, rank: int) -> DataFrame:
    """Bytes of the largest block's systems at once (unsorted), and of one system (sorted)."""
    one = (rank * (rank + 1) // 2 + rank) * DOUBLE
    rows = r.groupBy(by(side).alias("b")).agg(F.countDistinct(side).alias("n"))
    return rows.agg((F.max("n") * one).alias("unsorted_bytes"), F.lit(one).cast("long").alias("sorted_bytes"))


def object_count(r: DataFrame, side: str, by: Blocker) -> DataFrame:
    """Objects per layout: one a rating and its array, three arrays a block, four a block."""
    b = r.agg(F.count("*").alias("n"), F.countDistinct(by(side)).alias("b"))
    rows = F.explode(F.array(*[F.struct(F.lit(k).alias("layout"), v.cast("long").alias("objects")) for k, v in (("tuples", F.col("n") + F.col("b")), ("arrays", 3 * F.col("b")), ("sorted", 3 * F.col("b")), ("indexed", 4 * F.col("b")), ("encoded", 4 * F.col("b")))])).alias("x")
    return b.select(rows).select("x.*")


@dataclass(frozen=True)
class Plan:
    arch: str
    join: str
    user_blocks: int
    item_blocks: int
    numbers: float


def choose_blocks(n: int, rows: int, chunk: int = 4_000_000, workers: int = 1) -> int:
    """As few destination blocks as chunks allow: shipping gains fade as blocks reach the mean degree."""
    need = max(1, -(-n // chunk), workers)
    return int(max(-(-n // chunk), 1, min(need, max(1, n // max(1, rows) // 4))))


def choose_plan(n: int, users: int, items: int, rank: int, workers: int, broadcast_bytes: int = 256 << 20, chunk: int = 4_000_000) -> Plan:
    """The plan of least numbers shipped a round among those that fit: broadcast, plain join, block join."""
    ub, ib = choose_blocks(n, users, chunk, workers), choose_blocks(n, items, chunk, workers)
    copies = lambda rows, b: rows * b * (1 - (1 - 1 / b) ** (n / max(1, rows)))  # noqa: E731  expected distinct (row, block)
    plans = [Plan("model_parallel", "all_to_all", ub, ib, 2.0 * n * rank), Plan("model_parallel", "block", ub, ib, rank * (copies(users, ib) + copies(items, ub)))]
    if max(users, items) * rank * DOUBLE <= broadcast_bytes:
        plans.append(Plan("data_parallel", "all_to_all", ub, ib, float(rank * (users + items) * (workers + 1))))
    return min(plans, key=lambda p: p.numbers)


def speedup(seconds: dict[int, float]) -> dict[int, tuple[float, float]]:
    """Per number of workers: times faster than the fewest, and that over the ideal."""
    base = min(seconds)
    return {p: (seconds[base] / s, seconds[base] / s * base / p) for p, s in seconds.items()}


def cost_usd(hours: float, nodes: int, price: float) -> float:
    return hours * nodes * price
