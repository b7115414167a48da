"""Ratings views (user, item, rating) of the test tables, splits, samples and dense ids."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.hashing import dot, hash32, split_bucket


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def bought(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer, part and quantity of each line; a pair may be there again."""
    o, li = read(spark, sf_dir, "orders"), read(spark, sf_dir, "lineitem")
    return li.join(o, li["l_orderkey"] == o["o_orderkey"]).select(F.col("o_custkey").alias("user"), F.col("l_partkey").alias("item"), F.col("l_quantity").alias("rating"))


def buy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer and part; the mean quantity bought."""
    return bought(spark, sf_dir).groupBy("user", "item").agg(F.avg("rating").alias("rating"))


def supply(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Supplier and part; the mean quantity. Many more items than users."""
    li = read(spark, sf_dir, "lineitem").select(F.col("l_suppkey").alias("user"), F.col("l_partkey").alias("item"), "l_quantity")
    return li.groupBy("user", "item").agg(F.avg("l_quantity").alias("rating"))


def planted(spark: SparkSession, sf_dir: str, rank: int) -> DataFrame:
    """Even vectors rate odd ones by ten times the inner product of their first ``rank`` components."""
    e = read(spark, sf_dir, "embeddings").select("vec_id", F.slice("embedding", 1, rank).alias("f"))
    # the vectors of a side are the factors of a planted model: a given table of fixed size
    u = e.where("vec_id % 2 = 0").select(F.col("vec_id").alias("user"), F.col("f").alias("uf"))
    v = e.where("vec_id % 2 = 1").select(F.col("vec_id").alias("item"), F.col("f").alias("vf"))
    # a small table lies in one partition: dealt out, the pairs are formed by all cores
    return u.repartition(4 * spark.sparkContext.defaultParallelism).crossJoin(v).select("user", "item", (F.lit(10.0) * dot("uf", "vf")).alias("rating"))


def event(spark: SparkSession, sf_dir: str) -> DataFrame:
    """User and the key in the properties; the mean value."""
    e = read(spark, sf_dir, "events").select(F.col("user_id").alias("user"), F.get_json_object("props", "$.k").cast("long").alias("item"), "value")
    return e.groupBy("user", "item").agg(F.avg("value").alias("rating"))


def event_type(spark: SparkSession, sf_dir: str) -> DataFrame:
    """User and type of event, a string; the sum of values."""
    return read(spark, sf_dir, "events").groupBy(F.col("user_id").alias("user"), F.col("event_type").alias("item")).agg(F.sum("value").alias("rating"))


def tokens(text: Column) -> Column:
    return F.filter(F.split(F.lower(text), r"[^a-z0-9]+"), lambda t: t != "")


def term(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Document and token; how often."""
    d = read(spark, sf_dir, "documents").select(F.col("doc_id").alias("user"), F.explode(tokens(F.col("text"))).alias("item"))
    return d.groupBy("user", "item").agg(F.count("*").cast("double").alias("rating"))


def conversation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversation and token, by role; how often."""
    c = read(spark, sf_dir, "conversations")
    c = c.select(F.concat_ws(":", F.col("conv_id").cast("string"), "role").alias("user"), F.explode(tokens(F.col("text"))).alias("item"))
    return c.groupBy("user", "item").agg(F.count("*").cast("double").alias("rating"))


def page(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Host and path segment of the urls; how often."""
    p = read(spark, sf_dir, "pages").select(F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("user"), F.explode(F.filter(F.split(F.regexp_replace("url", "^[a-z]+://[^/]+", ""), "/"), lambda t: t != "")).alias("item"))
    return p.groupBy("user", "item").agg(F.count("*").cast("double").alias("rating"))


def brand(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer and brand; the mean of the ratings of its parts. Nearly dense."""
    p = read(spark, sf_dir, "part").select(F.col("p_partkey").alias("item"), F.col("p_brand").alias("brand"))
    return buy(spark, sf_dir).join(p, "item").groupBy("user", F.col("brand").alias("item")).agg(F.avg("rating").alias("rating"))


def label(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Document and one of two labels, 0 quality and 1 toxic."""
    both = F.explode(F.array(F.struct(F.lit(0).alias("item"), F.col("quality").alias("r")), F.struct(F.lit(1).alias("item"), F.col("toxic").alias("r"))))
    return read(spark, sf_dir, "labels").select(F.col("doc_id").alias("user"), both.alias("x")).select("user", F.col("x.item").cast("long").alias("item"), F.col("x.r").cast("double").alias("rating"))


VIEWS = {"buy": buy, "supply": supply, "event": event, "type": event_type, "term": term, "conv": conversation, "page": page, "brand": brand, "label": label}


def clean(ratings: DataFrame, dup: str = "avg", strict: bool = False) -> DataFrame:
    """One cell a pair. Rows with a null id, or a null or non-finite rating, go, or raise if strict."""
    r = F.col("rating").cast("double")
    good = F.col("user").isNotNull() & F.col("item").isNotNull() & r.isNotNull() & ~F.isnan(r) & (F.abs(r) < F.lit(float("inf")))
    if strict:
        good = F.when(good, F.lit(True)).otherwise(F.raise_error(F.lit("null id, or null or non-finite rating")).cast("boolean"))
    kept = ratings.where(good).select("user", "item", r.alias("rating"))
    if dup == "error":
        return kept.groupBy("user", "item").agg(F.when(F.count("*") == 1, F.max("rating")).otherwise(F.raise_error(F.lit("repeated pair")).cast("double")).alias("rating"))
    return kept.groupBy("user", "item").agg({"avg": F.avg, "sum": F.sum, "max": F.max}[dup]("rating").alias("rating"))


def with_split(ratings: DataFrame) -> DataFrame:
    b = split_bucket()
    return ratings.withColumn("split", F.when(b < 8, "train").when(b == 8, "validation").otherwise("test"))


def subset(ratings: DataFrame, percent: float) -> DataFrame:
    """A sample by hash: that of a smaller share lies within that of a larger one."""
    return ratings.where(F.pmod(hash32("user", "item"), F.lit(1000)) < F.lit(int(percent * 10)))


def dense_ids(ratings: DataFrame, side: str) -> DataFrame:
    """(raw, id): a dense number for each id of a side, by hash part and order, without a global sort."""
    ids = ratings.select(F.col(side).alias("raw")).distinct().withColumn("_p", F.pmod(F.xxhash64("raw"), F.lit(64)).cast("int"))
    before = Window.orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)
    starts = ids.groupBy("_p").agg(F.count("*").alias("_n")).select("_p", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_s"))
    inside = F.row_number().over(Window.partitionBy("_p").orderBy("raw")) - 1
    return ids.withColumn("_i", inside).join(F.broadcast(starts), "_p").select("raw", (F.col("_s") + F.col("_i")).alias("id"))


def encode(ratings: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Ratings with long ids, and the dictionaries of users and items."""
    users, items = dense_ids(ratings, "user"), dense_ids(ratings, "item")
    out = ratings.join(users.select(F.col("raw").alias("user"), F.col("id").alias("_u")), "user").join(items.select(F.col("raw").alias("item"), F.col("id").alias("_i")), "item")
    return out.select(F.col("_u").alias("user"), F.col("_i").alias("item"), "rating"), users, items


def example(spark: SparkSession) -> DataFrame:
    """The small worked example: users 1-3, items 1-2."""
    return spark.createDataFrame([(1, 1, 5.0), (1, 2, 3.0), (2, 1, 4.0), (2, 2, 1.0), (3, 2, 2.0)], "user long, item long, rating double")
