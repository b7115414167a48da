"""The operators around a factorization: scans, filters, joins, aggregates, windows, functions, time."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.hashing import dot, hash32, split_bucket
from ..operators import sqlals as A
from ..sources import ratings as R
from .base import BUCKET, BUY, EVENT, LAM, TERM, h32, near, query, rounded, sql_als, sql_score

_H = h32('''"user" || ':' || item''')


@query("scan_events_json", "select event_id, user_id, cast(json_extract_string(props, '$.k') as bigint) as k, value from events")
def scan_events_json(spark: SparkSession, d: str) -> DataFrame:
    return R.read(spark, d, "events").select("event_id", "user_id", F.get_json_object("props", "$.k").cast("long").alias("k"), "value")


@query("split_counts", f"with {BUY} select case when {BUCKET} < 8 then 'train' when {BUCKET} = 8 then 'validation' else 'test' end as split, count(*) as n from buy group by 1")
def split_counts(spark: SparkSession, d: str) -> DataFrame:
    return R.with_split(R.buy(spark, d)).groupBy("split").agg(F.count("*").alias("n"))


@query("subset_sizes", f"with {BUY} " + " union all ".join(f"select {p}e0 as percent, count(*) as n from buy where {_H} % 1000 < {int(p * 10)}" for p in (12.5, 25.0, 50.0, 100.0)))
def subset_sizes(spark: SparkSession, d: str) -> DataFrame:
    h = F.pmod(hash32("user", "item"), F.lit(1000))
    n = R.buy(spark, d).agg(*[F.sum((h < int(p * 10)).cast("long")).alias(f"n{i}") for i, p in enumerate((12.5, 25.0, 50.0, 100.0))])
    return n.select(F.explode(F.array(*[F.struct(F.lit(p).alias("percent"), F.col(f"n{i}").alias("n")) for i, p in enumerate((12.5, 25.0, 50.0, 100.0))])).alias("x")).select("x.*")


@query("min_degree_filter", f'with {BUY}, g as (select "user" from buy group by 1 having count(*) >= 45) select "user", item, round(rating, 6) as rating from buy semi join g using ("user")')
def min_degree_filter(spark: SparkSession, d: str) -> DataFrame:
    r = R.buy(spark, d)
    good = r.groupBy("user").agg(F.count("*").alias("n")).where("n >= 45")
    return rounded(r.join(good, "user", "left_semi").select("user", "item", "rating"), 6, "rating")


_CORE = ", ".join(f'c{i + 1} as (select * from c{i} where "user" in (select "user" from c{i} group by 1 having count(*) >= 38) and item in (select item from c{i} group by 1 having count(*) >= 28))' for i in range(2))


@query("kcore2", f'with {BUY}, c0 as (select * from buy), {_CORE} select "user", count(*) as n from c2 group by 1')
def kcore2(spark: SparkSession, d: str) -> DataFrame:
    """Two rounds of dropping users and items of too few ratings."""
    r = R.buy(spark, d)
    for _ in range(2):
        u = r.groupBy("user").agg(F.count("*").alias("n")).where("n >= 38")
        i = r.groupBy("item").agg(F.count("*").alias("n")).where("n >= 28")
        r = r.join(u, "user", "left_semi").join(i, "item", "left_semi")
    return r.groupBy("user").agg(F.count("*").alias("n"))


# joins -------------------------------------------------------------------------------------


@query("cold_users", f'with {BUY} select c_custkey as "user" from customer anti join buy on c_custkey = "user"')
def cold_users(spark: SparkSession, d: str) -> DataFrame:
    c = R.read(spark, d, "customer").select(F.col("c_custkey").alias("user"))
    return c.join(R.buy(spark, d), "user", "left_anti")


@query("unseen_pairs", f'with {BUY} select "user", (select count(*) from part) - count(*) as unseen from buy group by 1 having count(*) < (select count(*) from part)')
def unseen_pairs(spark: SparkSession, d: str) -> DataFrame:
    """How many parts each customer hasn't bought: counted without making the pairs."""
    total = R.read(spark, d, "part").agg(F.count("*").alias("all"))
    seen = R.buy(spark, d).groupBy("user").agg(F.count("*").alias("seen"))
    return seen.crossJoin(F.broadcast(total)).select("user", (F.col("all") - F.col("seen")).alias("unseen")).where("unseen > 0")  # one row


@query("warm_pairs", f'with {BUY}, t as (select * from buy where {BUCKET} < 8) select count(*) as n from buy b where {BUCKET} = 9 and exists (select 1 from t where t."user" = b."user") and exists (select 1 from t where t.item = b.item)')
def warm_pairs(spark: SparkSession, d: str) -> DataFrame:
    r = R.buy(spark, d)
    t = r.where(split_bucket() < 8)
    return r.where(split_bucket() == 9).join(t.select("user").distinct(), "user", "left_semi").join(t.select("item").distinct(), "item", "left_semi").agg(F.count("*").alias("n"))


@query("predict_with_fallback", f"""with {BUY}, t as (select * from buy where {BUCKET} < 8), {sql_als('t', 2, 1)}, m as (select item, avg(rating) as mean from t group by 1)
select r."user", r.item, round(coalesce({sql_score(2)}, mean, (select avg(rating) from t)), 4) as score from buy r left join u1 u on u.id = r."user" left join v1 v on v.id = r.item left join m on m.item = r.item where {BUCKET.replace("item", "r.item")} = 9""")
def predict_with_fallback(spark: SparkSession, d: str) -> DataFrame:
    from ..operators.baselines import item_mean_predict

    r = R.buy(spark, d)
    t = r.where(split_bucket() < 8)
    u, v = A.iterate(t, 2, LAM, 1)[0]
    plain = item_mean_predict(t, r.where(split_bucket() == 9)).withColumnRenamed("score", "mean")
    return A.predict(plain, u, v, 2, "left").select("user", "item", near(F.coalesce("score", "mean"), 4).alias("score"))


@query("planted_matrix", "with e as (select vec_id, embedding[1:2] as f from embeddings) select u.vec_id as \"user\", count(*) as n, round(sum(10e0 * (cast(u.f[1] as double) * cast(v.f[1] as double) + cast(u.f[2] as double) * cast(v.f[2] as double))), 4) as total from e u, e v where u.vec_id % 2 = 0 and v.vec_id % 2 = 1 group by 1")
def planted_matrix(spark: SparkSession, d: str) -> DataFrame:
    return R.planted(spark, d, 2).groupBy("user").agg(F.count("*").alias("n"), near(F.sum("rating"), 4).alias("total"))


@query("co_rated", f'with {BUY}, s as (select item, count(*) as n from buy group by 1) select count(*) as items, cast(sum(n * (n - 1) / 2) as bigint) as pairs from s')
def co_rated(spark: SparkSession, d: str) -> DataFrame:
    """Pairs of users with an item in common, counted from degrees instead of listed."""
    s = R.buy(spark, d).groupBy("item").agg(F.count("*").alias("n"))
    return s.agg(F.count("*").alias("items"), F.sum(F.col("n") * (F.col("n") - 1) / 2).cast("long").alias("pairs"))


@query("degree_bucket", f"""with {BUY}, g as (select "user", count(*) as n from buy group by 1), b as (select * from (values ('few', 0, 29), ('some', 30, 49), ('many', 50, 1000000)) as t(name, lo, hi)) select name, count(*) as users from g join b on n between lo and hi group by 1""")
def degree_bucket(spark: SparkSession, d: str) -> DataFrame:
    g = R.buy(spark, d).groupBy("user").agg(F.count("*").alias("n"))
    bands = spark.createDataFrame([("few", 0, 29), ("some", 30, 49), ("many", 50, 1_000_000)], "name string, lo long, hi long")  # three rows
    return g.join(F.broadcast(bands), F.col("n").between(F.col("lo"), F.col("hi"))).groupBy("name").agg(F.count("*").alias("users"))


@query("rating_asof", """select user_id as "user", arg_max(event_type, (ts, event_id)) as last_type, round(arg_max(value, (ts, event_id)), 6) as last_value from events where ts < timestamp '2024-01-16' group by 1""")
def rating_asof(spark: SparkSession, d: str) -> DataFrame:
    e = R.read(spark, d, "events").where(F.col("ts") < F.lit("2024-01-16").cast("timestamp_ntz"))
    last = F.struct("ts", "event_id")
    return e.groupBy(F.col("user_id").alias("user")).agg(F.max_by("event_type", last).alias("last_type"), near(F.max_by("value", last), 6).alias("last_value"))


# aggregates --------------------------------------------------------------------------------


@query("degree_stats", f'with {BUY}, g as (select "user", count(*) as n from buy group by 1) select count(*) as users, min(n) as least, max(n) as most, round(avg(n), 6) as mean, round(stddev_samp(n), 6) as sd from g')
def degree_stats(spark: SparkSession, d: str) -> DataFrame:
    g = R.buy(spark, d).groupBy("user").agg(F.count("*").alias("n"))
    return g.agg(F.count("*").alias("users"), F.min("n").alias("least"), F.max("n").alias("most"), near(F.avg("n"), 6).alias("mean"), near(F.stddev("n"), 6).alias("sd"))


@query("degree_quantiles", f'with {BUY}, g as (select "user", count(*) as n from buy group by 1) select quantile_cont(n, 0.25) as q25, quantile_cont(n, 0.5) as q50, quantile_cont(n, 0.9) as q90 from g')
def degree_quantiles(spark: SparkSession, d: str) -> DataFrame:
    g = R.buy(spark, d).groupBy("user").agg(F.count("*").alias("n"))
    return g.agg(*[F.percentile("n", F.lit(q)).alias(f"q{round(q * 100)}") for q in (0.25, 0.5, 0.9)])


@query("rating_histogram", f"with {BUY} select cast(floor(rating / 5) as int) as bin, count(*) as n from buy group by 1")
def rating_histogram(spark: SparkSession, d: str) -> DataFrame:
    return R.buy(spark, d).groupBy(F.floor(F.col("rating") / 5).cast("int").alias("bin")).agg(F.count("*").alias("n"))


_ERR = f"""with {BUY}, t as (select * from buy where {BUCKET} < 8), m as (select item, avg(rating) as mean from t group by 1), e as (select b."user", b.item, (rating - mean) * (rating - mean) as e2 from buy b join m using (item) where {BUCKET} = 9)"""


def _errors(spark: SparkSession, d: str) -> DataFrame:
    from ..operators.baselines import item_mean

    r = R.buy(spark, d)
    return r.where(split_bucket() == 9).join(item_mean(r.where(split_bucket() < 8)), "item").select("user", "item", F.pow(F.col("rating") - F.col("mean"), 2).alias("e2"))


def _people(spark: SparkSession, d: str) -> DataFrame:
    c, n, g = (R.read(spark, d, t) for t in ("customer", "nation", "region"))
    places = n.join(g, n["n_regionkey"] == g["r_regionkey"])
    return c.join(F.broadcast(places), c["c_nationkey"] == places["n_nationkey"]).select(F.col("c_custkey").alias("user"), "c_mktsegment", "n_name", "r_name")  # 25 nations


def _rmse() -> Column:
    return near(F.sqrt(F.avg("e2")), 5).alias("rmse")


@query("rmse_rollup_region", f'{_ERR} select r_name, n_name, count(*) as n, round(sqrt(avg(e2)), 5) as rmse from e join customer on c_custkey = "user" join nation on n_nationkey = c_nationkey join region on r_regionkey = n_regionkey group by rollup(r_name, n_name)')
def rmse_rollup_region(spark: SparkSession, d: str) -> DataFrame:
    return _errors(spark, d).join(_people(spark, d), "user").rollup("r_name", "n_name").agg(F.count("*").alias("n"), _rmse())


@query("rmse_cube_segment_brand", f'{_ERR} select c_mktsegment, p_brand, count(*) as n, round(sqrt(avg(e2)), 5) as rmse from e join customer on c_custkey = "user" join part on p_partkey = item group by cube(c_mktsegment, p_brand)')
def rmse_cube(spark: SparkSession, d: str) -> DataFrame:
    p = R.read(spark, d, "part").select(F.col("p_partkey").alias("item"), "p_brand")
    return _errors(spark, d).join(_people(spark, d), "user").join(p, "item").cube("c_mktsegment", "p_brand").agg(F.count("*").alias("n"), _rmse())


@query("rmse_grouping_sets", f'{_ERR} select c_mktsegment, r_name, count(*) as n, round(sqrt(avg(e2)), 5) as rmse from e join customer on c_custkey = "user" join nation on n_nationkey = c_nationkey join region on r_regionkey = n_regionkey group by grouping sets ((c_mktsegment), (r_name), ())')
def rmse_grouping_sets(spark: SparkSession, d: str) -> DataFrame:
    e = _errors(spark, d).join(_people(spark, d), "user")
    return e.groupingSets([[F.col("c_mktsegment")], [F.col("r_name")], []], F.col("c_mktsegment"), F.col("r_name")).agg(F.count("*").alias("n"), _rmse())


@query("event_pivot", """select user_id as "user", event_type as item, count(*) as n, round(sum(value), 4) as total from events group by 1, 2""")
def event_pivot(spark: SparkSession, d: str) -> DataFrame:
    """Pivoted to dense rows per user, then back to cells."""
    return pivoted(R.read(spark, d, "events"))


def pivoted(e: DataFrame, wide: int = 64) -> DataFrame:
    """(user, item, n, total) of every user and event type, null ones too: pivots of so many types each, until none is left."""
    kinds = [r[0] for r in e.select("event_type").distinct().orderBy("event_type").collect()] or [None]  # columns of the pivots
    cells = [_cells(e, kinds[i : i + wide]) for i in range(0, len(kinds), wide)]
    return reduce(DataFrame.unionAll, cells)


def _cells(e: DataFrame, kinds: list[str | None]) -> DataFrame:
    dense = e.groupBy(F.col("user_id").alias("user")).pivot("event_type", kinds).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))
    dense = dense.toDF("user", *[f"{c}{i}" for i in range(len(kinds)) for c in ("n", "total")])  # by place: types may be null or any text
    cells = F.explode(F.array(*[F.struct(F.lit(k).cast("string").alias("item"), F.col(f"n{i}").alias("n"), F.col(f"total{i}").alias("total")) for i, k in enumerate(kinds)])).alias("x")
    return dense.select("user", cells).select("user", "x.item", "x.n", near(F.col("x.total"), 4).alias("total")).where("n > 0")


# windows, order, sets ----------------------------------------------------------------------

_TOP = f'{BUY}, {sql_als("buy", 2, 1)}'


@query("topk_per_user", f'with {_TOP}, s as (select r."user", r.item, round({sql_score(2)}, 5) as score from buy r join u1 u on u.id = r."user" join v1 v on v.id = r.item), q as (select *, row_number() over (partition by "user" order by score desc, item) as rank from s) select "user", cast(rank as int) as rank, item, score from q where rank <= 3')
def topk_per_user(spark: SparkSession, d: str) -> DataFrame:
    r = R.buy(spark, d)
    u, v = A.iterate(r, 2, LAM, 1)[0]
    s = rounded(A.predict(r, u, v, 2), 5, "score")
    return s.withColumn("rank", F.row_number().over(Window.partitionBy("user").orderBy(F.col("score").desc(), "item"))).where("rank <= 3").select("user", "rank", "item", "score")


@query("topk_items_global", f"with {BUY} select item, count(*) as n, round(avg(rating), 5) as mean from buy group by 1 order by n desc, item limit 20")
def topk_items_global(spark: SparkSession, d: str) -> DataFrame:
    return R.buy(spark, d).groupBy("item").agg(F.count("*").alias("n"), near(F.avg("rating"), 5).alias("mean")).orderBy(F.col("n").desc(), "item").limit(20)


@query("degree_ntile", f'with {BUY}, g as (select item, count(*) as n from buy group by 1) select item, n, dense_rank() over (order by n desc) as place from g')
def degree_ntile(spark: SparkSession, d: str) -> DataFrame:
    """Dense rank by degree, over the distinct degrees instead of over all items."""
    g = R.buy(spark, d).groupBy("item").agg(F.count("*").alias("n"))
    places = g.select("n").distinct().withColumn("place", F.row_number().over(Window.orderBy(F.col("n").desc())).cast("long"))
    return g.join(places, "n").select("item", "n", "place")


@query("latest_rating", """select "user", item, rating from (select user_id as "user", cast(json_extract_string(props, '$.k') as bigint) as item, round(value, 6) as rating, row_number() over (partition by user_id, json_extract_string(props, '$.k') order by ts desc, event_id desc) as n from events) where n = 1""")
def latest_rating(spark: SparkSession, d: str) -> DataFrame:
    e = R.read(spark, d, "events").select(F.col("user_id").alias("user"), F.get_json_object("props", "$.k").cast("long").alias("item"), "value", "ts", "event_id")
    return e.groupBy("user", "item").agg(near(F.max_by("value", F.struct("ts", "event_id")), 6).alias("rating"))


@query("moving_mean", """select event_id, round(avg(value) over (partition by user_id order by epoch(date_trunc('second', ts)) range between 86400 preceding and current row), 5) as moving from events""")
def moving_mean(spark: SparkSession, d: str) -> DataFrame:
    from ..operators.baselines import moving

    e = R.read(spark, d, "events").select("event_id", F.col("user_id").alias("user"), "ts", "value")
    return moving(e, "ts", "value", 86_400).select("event_id", near(F.col("moving"), 5).alias("moving"))


def _sets(name: str, op: str):
    @query(name, f'with {BUY} select item from buy where {BUCKET} < 8 {op} select item from buy where {BUCKET} = 9')
    def q(spark: SparkSession, d: str) -> DataFrame:
        r = R.buy(spark, d)
        a, b = r.where(split_bucket() < 8).select("item"), r.where(split_bucket() == 9).select("item")
        return a.intersect(b) if op == "intersect" else a.subtract(b)


_sets("ids_intersect", "intersect")
_sets("ids_except", "except")


@query("splits_union", f"with {BUY} select count(*) as n, round(sum(rating), 3) as total from (select * from buy where {BUCKET} < 8 union all select * from buy where {BUCKET} = 8)")
def splits_union(spark: SparkSession, d: str) -> DataFrame:
    r = R.buy(spark, d)
    return r.where(split_bucket() < 8).unionByName(r.where(split_bucket() == 8)).agg(F.count("*").alias("n"), near(F.sum("rating"), 3).alias("total"))


# functions ---------------------------------------------------------------------------------


@query("embedding_dot", "select a.vec_id, round(list_inner_product(cast(a.embedding as double[]), cast(b.embedding as double[])), 6) as score from embeddings a join embeddings b on b.vec_id = a.vec_id + 1")
def embedding_dot(spark: SparkSession, d: str) -> DataFrame:
    e = R.read(spark, d, "embeddings").select("vec_id", "embedding")
    n = e.select((F.col("vec_id") - 1).alias("vec_id"), F.col("embedding").alias("other"))
    return e.join(n, "vec_id").select("vec_id", near(dot("embedding", "other"), 6).alias("score"))


@query("token_counts", f'with {TERM} select "user", count(*) as distinct_tokens, cast(sum(rating) as bigint) as tokens from term group by 1')
def token_counts(spark: SparkSession, d: str) -> DataFrame:
    return R.term(spark, d).groupBy("user").agg(F.count("*").alias("distinct_tokens"), F.sum("rating").cast("long").alias("tokens"))


@query("conversation_tokens", """select conv_id || ':' || role as "user", count(distinct t) as distinct_tokens, count(*) as tokens from (select conv_id, role, unnest(string_split_regex(lower(text), '[^a-z0-9]+')) as t from conversations) where t <> '' group by 1""")
def conversation_tokens(spark: SparkSession, d: str) -> DataFrame:
    return R.conversation(spark, d).groupBy("user").agg(F.count("*").alias("distinct_tokens"), F.sum("rating").cast("long").alias("tokens"))


@query("page_hosts", "select regexp_extract(url, '^[a-z]+://([^/]+)', 1) as host, count(*) as n from pages group by 1")
def page_hosts(spark: SparkSession, d: str) -> DataFrame:
    return R.read(spark, d, "pages").groupBy(F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host")).agg(F.count("*").alias("n"))


@query("page_ratings", """select "user", item, cast(count(*) as double) as rating from (select regexp_extract(url, '^[a-z]+://([^/]+)', 1) as "user", unnest(string_split(regexp_replace(url, '^[a-z]+://[^/]+', ''), '/')) as item from pages) where item <> '' group by 1, 2""")
def page_ratings(spark: SparkSession, d: str) -> DataFrame:
    return R.page(spark, d)


@query("type_ratings", """select user_id as "user", event_type as item, round(sum(value), 4) as rating from events group by 1, 2""")
def type_ratings(spark: SparkSession, d: str) -> DataFrame:
    return rounded(R.event_type(spark, d), 4, "rating")


@query("event_item_json", f'with {EVENT} select "user", item, round(rating, 6) as rating from event')
def event_item_json(spark: SparkSession, d: str) -> DataFrame:
    return rounded(R.event(spark, d), 6, "rating")


@query("monthly_ratings", "select strftime(date_trunc('month', o_orderdate), '%Y-%m') as month, count(*) as n, round(avg(l_quantity), 6) as mean from lineitem join orders on l_orderkey = o_orderkey group by 1")
def monthly_ratings(spark: SparkSession, d: str) -> DataFrame:
    o, li = R.read(spark, d, "orders"), R.read(spark, d, "lineitem")
    return li.join(o, li["l_orderkey"] == o["o_orderkey"]).groupBy(F.date_format(F.date_trunc("month", F.col("o_orderdate").cast("timestamp")), "yyyy-MM").alias("month")).agg(F.count("*").alias("n"), near(F.avg("l_quantity"), 6).alias("mean"))


@query("dense_ids", f"with {BUY}, p as (select distinct p_brand from part) select count(*) as ids, 0 as least, count(*) - 1 as most from p")
def dense_ids(spark: SparkSession, d: str) -> DataFrame:
    ids = R.dense_ids(R.read(spark, d, "part").select(F.col("p_brand").alias("item")), "item")
    return ids.agg(F.countDistinct("id").alias("ids"), F.min("id").cast("int").alias("least"), F.max("id").alias("most"))


@query("brand_density", f'with {BUY}, b as (select "user", p_brand as item, avg(rating) as rating from buy join part on p_partkey = item group by 1, 2) select count(*) as cells, round(count(*) / (count(distinct "user") * count(distinct item)), 6) as density from b')
def brand_density(spark: SparkSession, d: str) -> DataFrame:
    return R.brand(spark, d).agg(F.count("*").alias("cells"), near(F.count("*") / (F.countDistinct("user") * F.countDistinct("item")), 6).alias("density"))


@query("label_ratings", 'select doc_id as "user", 0 as item, cast(quality as double) as rating from labels union all select doc_id, 1, cast(toxic as double) from labels')
def label_ratings(spark: SparkSession, d: str) -> DataFrame:
    return R.label(spark, d).select("user", F.col("item").cast("int").alias("item"), "rating")


# time: batch twins of the streams ---------------------------------------------------------


@query("win_tumbling", "select date_trunc('day', ts) as start, event_type, count(*) as n from events group by 1, 2")
def win_tumbling(spark: SparkSession, d: str) -> DataFrame:
    e = R.read(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query("win_sliding", "select start, count(*) as n from (select unnest([date_trunc('day', ts), date_trunc('day', ts) - interval 1 day]) as start from events) group by 1")
def win_sliding(spark: SparkSession, d: str) -> DataFrame:
    e = R.read(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("win_session", """with g as (select user_id, ts, case when lag(ts) over (partition by user_id order by ts) is null or ts - lag(ts) over (partition by user_id order by ts) >= interval 2 hour then 1 else 0 end as new from events), s as (select user_id, ts, sum(new) over (partition by user_id order by ts rows unbounded preceding) as id from g) select user_id, min(ts) as start, count(*) as n from s group by user_id, id""")
def win_session(spark: SparkSession, d: str) -> DataFrame:
    e = R.read(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy("user_id", F.session_window("ts", "2 hours").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("foldin_users_k2", f"""with {BUY}, {sql_als('buy', 2, 1)}, g as (select "user" as id, sum(f0 * f0) + {LAM}e0 as a, sum(f1 * f0) as b, sum(f1 * f1) + {LAM}e0 as c, sum(rating * f0) as h0, sum(rating * f1) as h1 from buy join v1 on v1.id = item group by 1)
select id, round((c * h0 - b * h1) / (a * c - b * b), 3) as f0, round((a * h1 - b * h0) / (a * c - b * b), 3) as f1 from g""")
def foldin_users(spark: SparkSession, d: str) -> DataFrame:
    """All users solved anew with the item factors fixed."""
    from ..operators.predict import fold_in

    r = R.buy(spark, d)
    items = A.iterate(r, 2, LAM, 1)[0][1]
    f = fold_in(r, items.select("id", F.array("f0", "f1").alias("f")), LAM)
    return f.select("id", near(F.col("f")[0], 3).alias("f0"), near(F.col("f")[1], 3).alias("f1"))
