"""Exact histogram of encoded lengths; its suffix sums answer totals, quantiles and truncated totals.

Documents are encoded once, where they are read, and only their lengths go on. The histogram has one
row per length that occurs, however many documents have it, and everything else is read from it.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .packing import default_vocabulary, encoder
from .shared import keep

#: Lengths summed in one window; the windows' totals are summed in another.
SPAN = 1024


def token_lengths(docs: DataFrame, vocabulary: str | None = None, carry: Sequence[str] = ("doc_id",)) -> DataFrame:
    """(*carry, tokens): the number of ids of each whole text, without special ones; null texts have 0."""
    vocabulary = vocabulary or default_vocabulary()
    carry = list(carry)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        to_ids = encoder(vocabulary)[0]
        for batch in batches:
            for lo in range(0, len(batch), 256):
                some = batch.slice(lo, 256)
                n = np.array([len(x) for x in to_ids([t or "" for t in some.column("_text").to_pylist()])], np.int64)
                yield pa.RecordBatch.from_arrays([*[some.column(c) for c in carry], pa.array(n)], [*carry, "tokens"])

    schema = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in carry)
    return docs.select(*carry, F.col("text").alias("_text")).mapInArrow(run, f"{schema}{', ' if carry else ''}tokens long")


def length_histogram(docs: DataFrame, vocabulary: str | None = None, by: Sequence[str] = ()) -> DataFrame:
    """(*by, length, n_docs) of all documents; counted before it is shuffled."""
    return token_lengths(docs, vocabulary, by).groupBy(*by, F.col("tokens").alias("length")).agg(F.count("*").alias("n_docs"))


def suffix_sums(histogram: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """(*by, length, n_docs, docs_at_least, tokens_at_least, truncated_total, docs_up_to) for every length that occurs.

    ``truncated_total`` is the corpus's tokens if each document is cut at this length: the tokens of
    shorter documents, and this length for each other. A row of it answers a context limit; the
    greatest length's is the total.
    """
    by = list(by)
    same = [F.col(c) for c in by]
    h = histogram.withColumn("_span", F.floor(F.col("length") / F.lit(SPAN))).withColumn("_t", F.col("length") * F.col("n_docs"))
    spans = h.groupBy(*by, "_span").agg(F.sum("n_docs").alias("_sn"), F.sum("_t").alias("_st"))
    above = Window.partitionBy(*same).orderBy(F.col("_span").desc()).rowsBetween(Window.unboundedPreceding, -1)
    every = Window.partitionBy(*same).orderBy(F.col("_span")).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    zero = F.lit(0).cast("long")
    spans = spans.select(*by, "_span", F.coalesce(F.sum("_sn").over(above), zero).alias("_n"), F.coalesce(F.sum("_st").over(above), zero).alias("_tt"), F.sum("_sn").over(every).alias("_all"), F.sum("_st").over(every).alias("_total"))
    joined = h.join(spans.withColumnsRenamed({c: f"_{c}_" for c in by} | {"_span": "_s"}), _same(h, by))
    inside = Window.partitionBy(*same, "_span").orderBy(F.col("length").desc())
    out = joined.withColumn("docs_at_least", F.col("_n") + F.sum("n_docs").over(inside)).withColumn("tokens_at_least", F.col("_tt") + F.sum("_t").over(inside))
    cut = F.col("_total") - F.col("tokens_at_least") + F.col("length") * F.col("docs_at_least")
    return out.select(*by, "length", "n_docs", "docs_at_least", "tokens_at_least", cut.alias("truncated_total"), (F.col("_all") - F.col("docs_at_least") + F.col("n_docs")).alias("docs_up_to"))


def _same(h: DataFrame, by: list[str]):
    test = F.col("_span") == F.col("_s")
    for c in by:
        test = test & h[c].eqNullSafe(F.col(f"_{c}_"))
    return test


def truncated_totals(sums: DataFrame, limits: Sequence[int]) -> DataFrame:
    """(limit, truncated_total) for any context limits, from the suffix sums: one row read per limit.

    Between two lengths the total grows by the number of longer documents a token; past the last it stays.
    """
    at = F.struct("length", "docs_at_least", "truncated_total")
    one = sums.agg(F.max("truncated_total").alias("all"), *[F.min(F.when(F.col("length") >= F.lit(c), at)).alias(f"u{i}") for i, c in enumerate(limits)])
    cut = lambda u, c: F.coalesce(F.col(f"{u}.truncated_total") - (F.col(f"{u}.length") - F.lit(c)) * F.col(f"{u}.docs_at_least"), "all")
    return one.select(F.explode(F.array(*[F.struct(F.lit(int(c)).cast("long").alias("limit"), cut(f"u{i}", c).alias("truncated_total")) for i, c in enumerate(limits)])).alias("x")).select("x.*")


def quantiles(sums: DataFrame, shares: Sequence[float]) -> list[int | None]:
    """The least length that at least this share of the documents doesn't exceed, for each share; None without documents."""
    n = sums.agg(F.max("docs_up_to")).first()[0]
    row = sums.agg(*[F.min(F.when(F.col("docs_up_to") >= F.lit(s) * F.lit(n or 0), F.col("length"))).alias(f"q{i}") for i, s in enumerate(shares)]).first()
    return list(row)


def token_counts(docs: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """Suffix sums of all documents' lengths. Null and empty texts have length 0; repeated rows count each;
    an empty table has no rows."""
    return suffix_sums(keep(length_histogram(docs, vocabulary), "token-lengths"))  # read twice, encoded once
