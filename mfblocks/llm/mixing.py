"""Mixing sources to target weights: budgets filled by exact length, the rest by bounded knapsack.

1. Words of every document are counted and aggregated into a histogram of lengths per source.
2. Each source's target comes from its weight, up to a cap; the excess goes to the others.
3. A source whose target holds its size k times takes every document k times. Of each length a
   share of its documents follows, whatever the length; what is then left of the budget is filled
   by a bounded knapsack over the remaining lengths.
4. Which documents of a length are taken is decided by a seeded hash of key and text: those that
   stand before a place that the plan names for each length.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import apart, keep

WORD = r"[^\x20\x09-\x0D]+"
#: The knapsack's table has so many cells at most, whatever the budget.
KNAPSACK = 1 << 16
#: Rows of one length of one source whose orders are summed one by one.
GROUP_ROWS = 65_536
_KEY = ["no_source", "source_key"]


def fit_lengths(sizes: np.ndarray, counts: np.ndarray, budget: float, width: int = KNAPSACK, seed: int = 7) -> np.ndarray:
    """How many documents of each length to take so that their words come near the budget from below.

    Every length gives the same share of its documents, rounded down. If more than ``width`` words are
    then left, the parts that rounding cut off are dealt out by systematic sampling from a seeded start:
    each length gets one more with just the chance that it lost, and the words stay within a document
    of the budget. A bounded knapsack, its items in a seeded order, fills what is left exactly (on a grid
    of ``width`` cells first, where that is more).
    """
    sizes, counts = np.asarray(sizes, np.int64), np.asarray(counts, np.int64)
    total, rng = int((sizes * counts).sum()), np.random.default_rng(seed)
    if budget >= total:
        return np.where(sizes > 0, counts, 0)
    exact = np.where(sizes > 0, counts * (budget / total), 0.0)
    take = exact.astype(np.int64)
    left = int(np.floor(budget + 1e-9)) - int((sizes * take).sum())
    if left > width:
        order = np.argsort(sizes, kind="stable")
        line = np.floor(np.cumsum((exact - take)[order]) + rng.random()).astype(np.int64)
        more = np.zeros(len(sizes), np.int64)
        more[order] = np.diff(line, prepend=0)
        more = np.minimum(more, counts - take)
        take += more
        left -= int((sizes * more).sum())
        for i in rng.permutation(np.flatnonzero(more)).tolist() if left < 0 else ():
            take[i] -= 1
            left += int(sizes[i])
            if left >= 0:
                break
    while left > 0:
        scale = -(-left // width)
        some = _knapsack(-(-sizes // scale), np.where(sizes > 0, counts - take, 0), left // scale, rng)
        take += some
        left -= int((sizes * some).sum())
        if scale == 1 or not some.any():
            break
    return take


def _knapsack(sizes: np.ndarray, counts: np.ndarray, room: int, rng: np.random.Generator) -> np.ndarray:
    """How many of each size reach the greatest sum that isn't over ``room``."""
    items = []
    for i in rng.permutation(np.flatnonzero((counts > 0) & (sizes <= room))).tolist():
        n, step = min(int(counts[i]), room // int(sizes[i])), 1
        while n > 0:
            items.append((i, min(step, n)))
            n, step = n - step, step * 2
    reached, by = np.zeros(room + 1, bool), np.full(room + 1, -1, np.int32)
    reached[0] = True
    for k, (i, n) in enumerate(items):
        w = int(sizes[i]) * n
        if w > room:
            continue
        new = np.flatnonzero(reached[: room + 1 - w] & ~reached[w:]) + w
        by[new] = k
        reached[new] = True
        if reached[room]:
            break
    take, at = np.zeros(len(sizes), np.int64), int(np.flatnonzero(reached)[-1])
    while at:
        i, n = items[by[at]]
        take[i] += n
        at -= int(sizes[i]) * n
    return take


def targets(sources: DataFrame, weights: Sequence[float] = (3.0, 1.0, 2.0), share: float = 1.5, cap: float = 2.0) -> DataFrame:
    """Adds ``target`` to (no_source, source_key, source_size): one row per source, so one small window.

    The level of words per weight is the first, by rising cap per weight, that its source's cap
    admits; sources before it stop at their cap.
    """
    by_name, by_room = Window.orderBy(*_KEY), Window.orderBy("_room", *_KEY)
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.pmod(F.row_number().over(by_name) - 1, F.lit(len(weights))) + 1).cast("int"))
    s = sources.withColumn("_w", weight).withColumn("_cap", F.lit(float(cap)) * F.col("source_size")).withColumn("_room", F.col("_cap") / F.col("_w"))
    used = F.coalesce(F.sum("_cap").over(by_room.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    open_w = F.sum("_w").over(by_room.rowsBetween(0, Window.unboundedFollowing))
    all_rows = Window.orderBy("_room", *_KEY).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    s = s.withColumn("_level", (F.lit(float(share)) * F.sum("source_size").over(all_rows) - used) / open_w)
    s = s.withColumn("_level", F.first(F.when(F.col("_level") <= F.col("_room"), F.col("_level")), ignorenulls=True).over(all_rows))
    return s.withColumn("target", F.least("_cap", F.coalesce(F.col("_w") * F.col("_level"), F.col("_cap")))).drop("_w", "_cap", "_room", "_level")


def _size(text: Column) -> Column:
    """Words of a text; a null one has none."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def _order(columns: Sequence[Column], seed: int) -> Column:
    """Where a row stands among those of its length: a seeded hash, in 63 bits."""
    return F.shiftrightunsigned(F.xxhash64(*columns, F.lit(seed)), 1)


def _plan(slim: DataFrame, weights: Sequence[float], share: float, cap: float, seed: int) -> DataFrame:
    """(no_source, source_key, size, source_size, target, whole, n, take, last, of_last, tied): one row per source and
    length. Rows that stand before ``last`` are taken, and ``of_last`` of the ``tied`` that stand there.

    slim: (no_source, source_key, size, order). Counts per group of orders find the group in which the
    last place lies, and only that group's orders are summed one by one, repeated ones as one.
    """
    key = [*_KEY, "size"]
    histogram = slim.groupBy(*key).agg(F.count("*").alias("n"))
    sources = targets(histogram.groupBy(*_KEY).agg(F.sum(F.col("size") * F.col("n")).alias("source_size")), weights, share, cap)

    def fit(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("size")  # the draw depends on the rows, not on how they came
        size, target = int(pdf.source_size.iloc[0]), float(pdf.target.iloc[0])
        whole = int(target // size) if size else 0
        take = fit_lengths(pdf["size"].to_numpy(), pdf.n.to_numpy(), target - whole * size, seed=seed)
        return pdf.assign(whole=whole, take=take)

    # one row per length, however many documents have it
    plan = keep(histogram.join(sources, _KEY).groupBy(*_KEY).applyInPandas(fit, "no_source boolean, source_key string, size long, n long, source_size long, target double, whole int, take long"), "mix-plan")
    partly = plan.where((F.col("take") > 0) & (F.col("take") < F.col("n"))).select(*key, "n", "take")
    part = F.floor(F.col("order") / F.lit(float(1 << 63)) * F.ceil(F.col("n") / F.lit(GROUP_ROWS)))
    some = slim.join(partly, key).withColumn("part", part)
    by_part = Window.partitionBy(*key).orderBy("part").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    parts = some.groupBy(*key, "take", "part").agg(F.count("*").alias("c")).withColumn("until", F.sum("c").over(by_part))
    at = parts.where((F.col("until") >= F.col("take")) & (F.col("until") - F.col("c") < F.col("take"))).select(*key, "part", (F.col("take") - F.col("until") + F.col("c")).alias("need"))
    by_order = Window.partitionBy(*key).orderBy("order").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    orders = some.join(at, [*key, "part"]).groupBy(*key, "need", "order").agg(F.count("*").alias("tied")).withColumn("until", F.sum("tied").over(by_order))
    last = orders.where((F.col("until") >= F.col("need")) & (F.col("until") - F.col("tied") < F.col("need")))
    last = last.select(*key, F.col("order").alias("last"), (F.col("need") - F.col("until") + F.col("tied")).alias("of_last"), "tied")
    return keep(plan.join(last, key, "left"), "mix-lengths")


def _taken(rows: DataFrame, plan: DataFrame, names: dict[str, str]) -> DataFrame:
    """rows with plan's columns, each under its name in ``names``, and ``copies``: how often the row is taken.

    Every row finds its length's plan by itself. Only where a last place is tied, and not all of the
    tied rows go, are these numbered: by partition and within it, so that no task gets them all.
    """
    key = {c: names[c] for c in [*_KEY, "size"]}
    other = {c: names[c] for c in ("source_size", "target", "whole", "n", "take", "last", "of_last", "tied")}
    lookup = plan.select(*[F.col(c).alias(x) for c, x in (key | other).items()])
    joined = rows.join(lookup, list(key.values()))
    n = {k: F.col(v) for k, v in names.items()}
    on_last = (n["order"] == n["last"]) & (n["of_last"] < n["tied"])
    more = F.when(n["take"] <= 0, 0).when(n["take"] >= n["n"], 1).when(n["order"] <= n["last"], 1).otherwise(0)
    if plan.where("of_last < tied").isEmpty():
        return joined.withColumn(names["copies"], n["whole"] + more)
    free = joined.where(~F.coalesce(on_last, F.lit(False))).withColumn(names["copies"], n["whole"] + more)
    tied = keep(joined.where(F.coalesce(on_last, F.lit(False))).withColumn(names["row"], F.monotonically_increasing_id()), "mix-tied")
    group, where = [*key.values()], F.shiftrightunsigned(n["row"], 33).alias(names["part"])
    tied = tied.select("*", where)
    before = Window.partitionBy(*group).orderBy(names["part"]).rowsBetween(Window.unboundedPreceding, -1)
    starts = tied.groupBy(*group, names["part"]).agg(F.count("*").alias(names["c"])).select(*group, names["part"], F.coalesce(F.sum(names["c"]).over(before), F.lit(0)).alias(names["start"]))
    place = F.row_number().over(Window.partitionBy(*group, names["part"]).orderBy(names["row"]))
    tied = tied.withColumn(names["at"], place).join(starts, [*group, names["part"]])
    tied = tied.withColumn(names["copies"], n["whole"] + F.when(n["start"] + n["at"] <= n["of_last"], 1).otherwise(0))
    return free.unionByName(tied.select(*free.columns))


_PRIVATE = [*_KEY, "size", "order", "source_size", "target", "whole", "n", "take", "last", "of_last", "tied", "copies", "row", "part", "c", "start", "at"]


def mix(docs: DataFrame, weights: Sequence[float] = (3.0, 1.0, 2.0), share: float = 1.5, cap: float = 2.0, seed: int = 7) -> DataFrame:
    """(doc_id, source, size, source_size, target, copies) for every row: how often the mix takes it.

    size is the number of words (null text: 0); sources take the weights in turn by code point, null
    last. Documents of no words are never taken. Repeated rows count as documents of their own.
    """
    slim = docs.select("doc_id", "source", F.col("source").isNull().alias("no_source"), F.coalesce("source", F.lit("")).alias("source_key"), _size(F.col("text")).alias("size"), _order([F.col("doc_id"), F.col("text")], seed).alias("order"))
    slim = keep(slim, "mix-sizes")
    names = {c: c if c in (*_KEY, "size", "source_size", "target", "order", "copies") else f"_{c}" for c in _PRIVATE}
    out = _taken(slim, _plan(slim.select(*_KEY, "size", "order"), weights, share, cap, seed), names)
    return out.select("doc_id", "source", "size", "source_size", "target", F.col("copies").cast("int").alias("copies"))


def mixed_documents(docs: DataFrame, weights: Sequence[float] = (3.0, 1.0, 2.0), share: float = 1.5, cap: float = 2.0, seed: int = 7) -> DataFrame:
    """The rows of docs, each as often as the mix takes it; of rows alike in doc_id and text any may be.

    Texts are not moved where the plan, a row per source and length, is small enough for Spark to send
    it to them. Extra columns may have any name.
    """
    names = apart(docs, _PRIVATE)
    rows = docs.withColumns({
        names["no_source"]: docs["source"].isNull(),
        names["source_key"]: F.coalesce(docs["source"], F.lit("")),
        names["size"]: _size(docs["text"]),
        names["order"]: _order([docs["doc_id"], docs["text"]], seed),
    })
    slim = keep(rows.select(*[F.col(names[c]).alias(c) for c in (*_KEY, "size", "order")]), "mix-sizes")
    taken = _taken(rows, _plan(slim, weights, share, cap, seed), names).where(F.col(names["copies"]) > 0)
    each = F.explode(F.sequence(F.lit(1), F.col(names["copies"]).cast("int"))).alias(names["at"])
    return taken.select(*[F.col(f"`{c}`") for c in docs.columns], each).drop(names["at"])
