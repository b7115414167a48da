"""Objective, row updates, alternation, prediction, the three designs and the two joins, baselines."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import split_bucket
from ..operators import baselines as B
from ..operators import sqlals as A
from ..operators.als import BlockALS
from ..sources import ratings as R
from .base import BUCKET, BUY, LAM, h32, near, query, rounded, sql_als, sql_factors, sql_gram, sql_objective, sql_rmse, sql_score, sql_solve, sql_start

_K = {k: [f"f{d}" for d in range(k)] for k in (1, 2, 3)}


@query("scan_ratings", f'with {BUY} select "user", item, round(rating, 6) as rating from buy')
def scan_ratings(spark: SparkSession, d: str) -> DataFrame:
    return rounded(R.buy(spark, d), 6, "rating")


def _step(rank: int):
    @query(f"als_user_step_k{rank}", f"with {BUY}, {sql_als('buy', rank, 1)} {sql_factors('u1', rank)}")
    def user_step(spark: SparkSession, d: str) -> DataFrame:
        r = R.buy(spark, d)
        return rounded(A.half_step(r, A.start(r, "item", rank), "user", rank, LAM), 5, *_K[rank])


for _rank in (1, 2, 3):
    _step(_rank)


@query("gram_packed_k3", f"with {BUY}, {sql_start('v0', 'buy', 'item', 3)}, {sql_gram('g', 'buy', 'v0', 'user', 3)} select id, n, " + ", ".join(f"round({c}, 4) as {c}" for c in ("g00", "g10", "g11", "g20", "g21", "g22", "h0", "h1", "h2")) + " from g")
def gram_packed(spark: SparkSession, d: str) -> DataFrame:
    r = R.buy(spark, d)
    return rounded(A.gram(r, A.start(r, "item", 3), "user", 3), 4, "g00", "g10", "g11", "g20", "g21", "g22", "h0", "h1", "h2")


@query("alljoin_gram_k2", f"with {BUY}, {sql_start('v0', 'buy', 'item', 2)}, {sql_gram('g', 'buy', 'v0', 'user', 2)} select id, n, " + ", ".join(f"round({c}, 4) as {c}" for c in ("g00", "g10", "g11", "h0", "h1")) + " from g")
def alljoin_gram(spark: SparkSession, d: str) -> DataFrame:
    r = R.buy(spark, d)
    return rounded(A.gram(r, A.start(r, "item", 2), "user", 2, hint="shuffle_hash"), 4, "g00", "g10", "g11", "h0", "h1")


@query("als_k1_iter3", f"with {BUY}, {sql_als('buy', 1, 3)} {sql_factors('v3', 1)}")
def als_k1_iter3(spark: SparkSession, d: str) -> DataFrame:
    return rounded(A.iterate(R.buy(spark, d), 1, LAM, 3)[-1][1], 5, "f0")


@query("als_k2_iter2", f"with {BUY}, {sql_als('buy', 2, 2)} {sql_factors('v2', 2)}")
def als_k2_iter2(spark: SparkSession, d: str) -> DataFrame:
    return rounded(A.iterate(R.buy(spark, d), 2, LAM, 2)[-1][1], 5, "f0", "f1")


@query("als_k1_countreg", f"with {BUY}, {sql_als('buy', 1, 1, reg='count')} {sql_factors('v1', 1)}")
def als_k1_countreg(spark: SparkSession, d: str) -> DataFrame:
    return rounded(A.iterate(R.buy(spark, d), 1, LAM, 1, reg="count")[0][1], 5, "f0")


def _objective(rank: int):
    @query(f"objective_k{rank}", f"with {BUY}, {sql_als('buy', rank, 1)} select round({sql_objective('buy', 'u1', 'v1', rank)}, 3) as objective")
    def objective(spark: SparkSession, d: str) -> DataFrame:
        r = R.buy(spark, d)
        users, items = A.iterate(r, rank, LAM, 1)[0]
        return rounded(A.objective(r, users, items, rank, LAM), 3, "objective")


_objective(1)
_objective(2)


@query("predict_k2", f"""with {BUY}, train as (select * from buy where {BUCKET} < 8), {sql_als("train", 2, 1)} select r."user", r.item, round({sql_score(2)}, 5) as score from buy r join u1 u on u.id = r."user" join v1 v on v.id = r.item where {BUCKET} = 9""")
def predict_k2(spark: SparkSession, d: str) -> DataFrame:
    """The held-out tenth of the pairs, scored by factors of the training split; ``predict_all_k2`` scores every pair."""
    r = R.buy(spark, d)
    users, items = A.iterate(r.where(split_bucket() < 8), 2, LAM, 1)[0]
    return rounded(A.predict(r.where(split_bucket() == 9), users, items, 2), 5, "score").select("user", "item", "score")


@query("predict_all_k2", f'with {BUY}, {sql_als("buy", 2, 1)} select r."user", r.item, round({sql_score(2)}, 5) as score from buy r join u1 u on u.id = r."user" join v1 v on v.id = r.item')
def predict_all_k2(spark: SparkSession, d: str) -> DataFrame:
    """Every pair of the ratings, scored by factors of them all."""
    r = R.buy(spark, d)
    users, items = A.iterate(r, 2, LAM, 1)[0]
    return rounded(A.predict(r, users, items, 2), 5, "score").select("user", "item", "score")


@query("precision_gap")
def precision_gap(spark: SparkSession, d: str) -> DataFrame:
    """How far single-precision factors end from double ones."""
    r = R.buy(spark, d)
    a, b = [BlockALS(rank=2, max_iter=1, dtype=t).fit(r).user_factors for t in ("float", "double")]
    gap = F.array_max(F.zip_with("f", "g", lambda x, y: F.abs(x.cast("double") - y.cast("double"))))
    return a.join(b.withColumnRenamed("f", "g"), "id").agg(F.count("*").alias("users"), F.max(gap).alias("largest_gap"))


def _engine(name: str, **options):
    @query(name, f"with {BUY}, {sql_als('buy', 2, 1)} {sql_factors('u1', 2)}")
    def step(spark: SparkSession, d: str) -> DataFrame:
        f = BlockALS(rank=2, max_iter=1, dtype="double", **options).fit(R.buy(spark, d)).user_factors
        return f.select("id", *[near(F.col("f")[i], 5).alias(f"f{i}") for i in range(2)])


_engine("arch_broadcast_all", arch="broadcast_all")
_engine("arch_data_parallel", arch="data_parallel")
_engine("alljoin_step_k2", join="all_to_all")
_engine("blockjoin_step_k2", join="block")
_engine("layout_map_lookup", layout="indexed", lookup="map")
_engine("layout_unsorted_step", layout="arrays")
_engine("mapreduce_als_step", arch="data_parallel", cache=False, lookup="map")
_engine("vertex_step_k2", join="vertex")
_engine("first_generation_step", arch="stale_data_parallel", staleness=1)
_engine("layout_tuples_step", layout="tuples")
_engine("layout_sorted_step", layout="sorted", mode="sequential")
_engine("layout_indexed_step", layout="indexed")
_engine("sort_stable_step", sort="stable")
_engine("chunked_step", chunk_rows=1000, factor_rows=100, slice_numbers=4096)


@query("blockjoin_equals_alljoin", f'with {BUY} select count(distinct "user") as users, 0 as differ from buy')
def blockjoin_equals_alljoin(spark: SparkSession, d: str) -> DataFrame:
    r = R.buy(spark, d)
    a, b = [BlockALS(rank=4, max_iter=1, dtype="double", join=j).fit(r).user_factors for j in ("block", "all_to_all")]
    gap = F.array_max(F.zip_with("f", "g", lambda x, y: F.abs(x - y)))
    return a.join(b.withColumnRenamed("f", "g"), "id").agg(F.count("*").alias("users"), F.sum((gap > 1e-6).cast("int")).cast("int").alias("differ"))


# baselines ---------------------------------------------------------------------------------

TRAIN = f"train as (select * from buy where {BUCKET} < 8)"


@query("item_mean_model", f"with {BUY}, {TRAIN} select item, round(avg(rating), 6) as mean from train group by 1")
def item_mean_model(spark: SparkSession, d: str) -> DataFrame:
    return rounded(B.item_mean(R.buy(spark, d).where(split_bucket() < 8)), 6, "mean")


@query("item_mean_rmse", f"with {BUY}, {TRAIN}, m as (select item, avg(rating) as mean from train group by 1) select round(sqrt(avg((rating - coalesce(mean, (select avg(rating) from train))) * (rating - coalesce(mean, (select avg(rating) from train))))), 6) as rmse from buy left join m using (item) where {BUCKET} = 9")
def item_mean_rmse(spark: SparkSession, d: str) -> DataFrame:
    r = R.buy(spark, d)
    scored = B.item_mean_predict(r.where(split_bucket() < 8), r.where(split_bucket() == 9))
    return scored.agg(near(F.sqrt(F.avg(F.pow(F.col("rating") - F.col("score"), 2))), 6).alias("rmse"))


_CCD1 = sql_start("v0", "buy", "item", 1) + ", " + sql_start("x0", "buy", "user", 1)


@query("ccd_k1_sweep", f"with {BUY}, {_CCD1}, {sql_gram('gu', 'buy', 'v0', 'user', 1)}, {sql_solve('u1', 'gu', 1)}, {sql_gram('gv', 'buy', 'u1', 'item', 1)}, {sql_solve('v1', 'gv', 1)} {sql_factors('v1', 1)}")
def ccd_k1_sweep(spark: SparkSession, d: str) -> DataFrame:
    r = R.buy(spark, d)
    return rounded(B.rank_one_sweeps(r, A.start(r, "user", 1), A.start(r, "item", 1), 1, LAM)[1], 5, "f0")


def _sql_ccd2() -> str:
    """One sweep of both coordinates: each is fitted to what the other leaves, users before items."""
    e = lambda t, x, y: f"(rating - {x}.f{1 - t} * {y}.f{1 - t})"
    step = lambda name, side, t, x, y: f"""{name} as (select {x if side == 'user' else y}.id, sum({e(t, x, y)} * {(y if side == 'user' else x)}.f{t}) / ({LAM}e0 + sum({(y if side == 'user' else x)}.f{t} * {(y if side == 'user' else x)}.f{t})) as nf from buy r join {x} on {x}.id = r."user" join {y} on {y}.id = r.item group by 1)"""
    put = lambda name, old, new, t: f"{name} as (select {old}.id, {'nf' if t == 0 else f'{old}.f0'} as f0, {'nf' if t == 1 else f'{old}.f1'} as f1 from {old} join {new} on {old}.id = {new}.id)"
    parts = [sql_start("v0", "buy", "item", 2), sql_start("x0", "buy", "user", 2)]
    parts += [step("a", "user", 0, "x0", "v0"), put("x1", "x0", "a", 0), step("b", "item", 0, "x1", "v0"), put("v1", "v0", "b", 0)]
    parts += [step("c", "user", 1, "x1", "v1"), put("x2", "x1", "c", 1), step("e", "item", 1, "x2", "v1"), put("v2", "v1", "e", 1)]
    return ", ".join(parts)


@query("ccd_k2_sweep", f"with {BUY}, {_sql_ccd2()} {sql_factors('v2', 2, 4)}")
def ccd_k2_sweep(spark: SparkSession, d: str) -> DataFrame:
    r = R.buy(spark, d)
    return rounded(B.rank_one_sweeps(r, A.start(r, "user", 2), A.start(r, "item", 2), 2, LAM)[1], 4, "f0", "f1")


def _sql_block_sweep() -> str:
    """One half-step of descent in blocks: both coordinates of the users, from residuals that the first has changed."""
    e = lambda t: f"(rating - x.f{1 - t} * y.f{1 - t})"
    step = lambda name, users, t: f"""{name} as (select x.id, sum({e(t)} * y.f{t}) / ({LAM}e0 + sum(y.f{t} * y.f{t})) as nf from buy r join {users} x on x.id = r."user" join v0 y on y.id = r.item group by 1)"""
    parts = [sql_start("v0", "buy", "item", 2), sql_start("x0", "buy", "user", 2), step("a", "x0", 0)]
    parts += ["x1 as (select x0.id, nf as f0, f1 from x0 join a on a.id = x0.id)", step("b", "x1", 1), "x2 as (select x1.id, f0, nf as f1 from x1 join b on b.id = x1.id)"]
    return ", ".join(parts)


@query("ccd_block_half_k2", f"with {BUY}, {_sql_block_sweep()} {sql_factors('x2', 2)}")
def ccd_block_half(spark: SparkSession, d: str) -> DataFrame:
    """The engine's coordinate descent over residuals, after the users' half-step."""
    f = BlockALS(rank=2, max_iter=1, dtype="double", solver="ccd").fit(R.buy(spark, d)).user_factors
    return f.select("id", *[near(F.col("f")[i], 5).alias(f"f{i}") for i in range(2)])


@query("ccd_dependent_half_k2", f"with {BUY}, {_sql_block_sweep()} {sql_factors('x2', 2)}")
def ccd_dependent_half(spark: SparkSession, d: str) -> DataFrame:
    """The same with the dependency filter at its strictest: no two features are updated together, so nothing differs."""
    f = BlockALS(rank=2, max_iter=1, dtype="double", solver="ccd", max_corr=-1.0).fit(R.buy(spark, d)).user_factors
    return f.select("id", *[near(F.col("f")[i], 5).alias(f"f{i}") for i in range(2)])


@query("ccd_stale1", f"with {BUY}, {_CCD1}, {sql_gram('gu1', 'buy', 'v0', 'user', 1)}, {sql_solve('u1', 'gu1', 1)}, {sql_gram('gv1', 'buy', 'x0', 'item', 1)}, {sql_solve('v1', 'gv1', 1)}, {sql_gram('gu2', 'buy', 'v1', 'user', 1)}, {sql_solve('u2', 'gu2', 1)} {sql_factors('u2', 1)}")
def ccd_stale1(spark: SparkSession, d: str) -> DataFrame:
    """Both sides of round one read the start; users of round two read round one's items."""
    r = R.buy(spark, d)
    v1 = A.half_step(r, A.start(r, "user", 1), "item", 1, LAM)
    return rounded(A.half_step(r, v1, "user", 1, LAM), 5, "f0")


@query("sched_priority", f"""with {BUY}, {sql_als('buy', 1, 2)}, c as (select u1.id, abs(u2.f0 - u1.f0) as change from u1 join u2 on u1.id = u2.id), q as (select *, row_number() over (order by round(change, 6) desc, id) as place, count(*) over () as n from c)
select id, round(change, 6) as change, case when place <= ceil(n * 0.2e0) then 'top' else 'kept alive' end as why from q where place <= ceil(n * 0.2e0) or {h32("id || ':0'")} % 10 = 0""")
def sched_priority(spark: SparkSession, d: str) -> DataFrame:
    """The rows that changed most, and those of the others that a hash of id and round keeps alive."""
    rounds = A.iterate(R.buy(spark, d), 1, LAM, 2)
    return B.priority(rounds[0][0], rounds[1][0], 0.2)


@query("feature_corr", f"with {BUY}, {sql_als('buy', 3, 1)} select 'f0' as a, 'f1' as b, round(corr(f0, f1), 4) as corr from v1 union all select 'f0', 'f2', round(corr(f0, f2), 4) from v1 union all select 'f1', 'f2', round(corr(f1, f2), 4) from v1")
def feature_corr(spark: SparkSession, d: str) -> DataFrame:
    return B.correlations(A.iterate(R.buy(spark, d), 3, LAM, 1)[0][1], 3).withColumn("corr", near(F.col("corr"), 4))


@query("sgd_trace")
def sgd_trace(spark: SparkSession, d: str) -> DataFrame:
    r = R.planted(spark, d, 4)
    ready = B.SGD(rank=4, blocks=2).prepared(r)
    return spark.createDataFrame([(rate, i, e) for rate in (0.002, 0.01, 0.05) for i, e in enumerate(B.SGD(rank=4, rate=rate, epochs=2, blocks=2).descend(*ready)[2])], "rate double, epoch int, rmse double")


@query("fm_trace")
def fm_trace(spark: SparkSession, d: str) -> DataFrame:
    """Customer, part, segment and nation as features."""
    from ..operators.machine import FactorizationMachine

    c = R.read(spark, d, "customer").select(F.col("c_custkey").alias("user"), "c_mktsegment", "c_nationkey")
    named = F.array(F.concat(F.lit("u"), "user"), F.concat(F.lit("i"), "item"), F.col("c_mktsegment"), F.concat(F.lit("n"), "c_nationkey"))
    rows = R.buy(spark, d).join(c, "user").select(named.alias("features"), "rating")
    return spark.createDataFrame(list(enumerate(FactorizationMachine(rank=2, epochs=2, rate=0.01).fit(rows)[1])), "epoch int, rmse double")


# measures that need a model ---------------------------------------------------------------

_TRACE1 = f"{BUY}, {TRAIN}, {sql_als('train', 1, 3)}"
_SHEET = ", ".join(["t as (" + " union all ".join(f"select {i} as iter, {sql_objective('train', f'u{i}', f'v{i}', 1)} as objective, {sql_rmse('train', f'u{i}', f'v{i}', 1)} as rmse_train, {sql_rmse('buy', f'u{i}', f'v{i}', 1, BUCKET + ' = 8')} as rmse_val" for i in (1, 2, 3)) + ")"])


def _trace(spark: SparkSession, d: str) -> DataFrame:
    r = R.buy(spark, d)
    train, val = r.where(split_bucket() < 8), r.where(split_bucket() == 8)
    rows = []
    for i, (u, v) in enumerate(A.iterate(train, 1, LAM, 3), 1):
        error = lambda pairs, u=u, v=v: A.predict(pairs, u, v, 1).agg(F.sqrt(F.avg(F.pow(F.col("rating") - F.col("score"), 2))).alias("x"))
        one = A.objective(train, u, v, 1, LAM).crossJoin(error(train).withColumnRenamed("x", "rmse_train")).crossJoin(error(val).withColumnRenamed("x", "rmse_val"))  # one row each
        rows.append(one.select(F.lit(i).alias("iter"), "objective", "rmse_train", "rmse_val"))
    return reduce(DataFrame.unionAll, rows)


@query("objective_trace_k1", f"with {_TRACE1}, {_SHEET} select iter, round(objective, 2) as objective from t")
def objective_trace(spark: SparkSession, d: str) -> DataFrame:
    return rounded(_trace(spark, d), 2, "objective").select("iter", "objective")


@query("rmse_k1", f"with {_TRACE1}, {_SHEET} select iter, round(rmse_train, 5) as rmse_train, round(rmse_val, 5) as rmse_val from t")
def rmse_k1(spark: SparkSession, d: str) -> DataFrame:
    return rounded(_trace(spark, d), 5, "rmse_train", "rmse_val").select("iter", "rmse_train", "rmse_val")


@query("converge_trace", f"with {_TRACE1}, {_SHEET} select iter, round(lag(objective) over (order by iter) - objective, 2) as change, coalesce(abs(lag(objective) over (order by iter) - objective) < 0.01e0 * abs(lag(objective) over (order by iter)), false) as stop from t")
def converge_trace(spark: SparkSession, d: str) -> DataFrame:
    from ..operators.convergence import changes

    return rounded(changes(_trace(spark, d), 0.01, "rel"), 2, "change").select("iter", "change", "stop")


@query("best_epoch", f"with {_TRACE1}, {_SHEET} select arg_min(iter, rmse_val) as iter, round(min(rmse_val), 5) as rmse_val from t")
def best_epoch(spark: SparkSession, d: str) -> DataFrame:
    from ..operators.convergence import best

    return rounded(best(_trace(spark, d)), 5, "rmse_val")


@query("curve_shape", f"with {_TRACE1}, {_SHEET}, s as (select *, lag(rmse_val) over (order by iter) as before from t) select case when bool_and(before is null or rmse_val <= before + 0.000001e0) then 'monotone' when arg_min(iter, rmse_val) between 2 and 2 and arg_max(rmse_val, iter) > min(rmse_val) * 1.001e0 then 'v' else 'flat' end as shape, round(arg_max(rmse_val, iter) - arg_max(rmse_train, iter), 5) as overfit from s")
def curve_shape(spark: SparkSession, d: str) -> DataFrame:
    from ..operators.convergence import shape

    return rounded(shape(_trace(spark, d)), 5, "overfit")


@query("rmse_split", f"with {BUY}, {TRAIN}, {sql_als('train', 2, 1)} select case when {BUCKET} < 8 then 'train' when {BUCKET} = 8 then 'validation' else 'test' end as split, count(*) as n, round(sqrt(avg((rating - ({sql_score(2)})) * (rating - ({sql_score(2)})))), 5) as rmse from buy r join u1 u on u.id = r.\"user\" join v1 v on v.id = r.item group by 1")
def rmse_split(spark: SparkSession, d: str) -> DataFrame:
    r = R.with_split(R.buy(spark, d))
    u, v = A.iterate(r.where("split = 'train'").drop("split"), 2, LAM, 1)[0]
    return A.predict(r, u, v, 2).groupBy("split").agg(F.count("*").alias("n"), near(F.sqrt(F.avg(F.pow(F.col("rating") - F.col("score"), 2))), 5).alias("rmse"))


@query("w4_objective_by_rank", f"with {BUY}, {sql_als('buy', 1, 2)}, k1 as (select 1 as rank, {sql_objective('buy', 'u2', 'v2', 1)} as o), {sql_als('buy', 2, 2).replace('v0', 'w0').replace('v1', 'w1').replace('v2', 'w2').replace('u1', 'y1').replace('u2', 'y2').replace('gy', 'gx').replace('gw', 'gz')}, k2 as (select 2 as rank, {sql_objective('buy', 'y2', 'w2', 2)} as o) select rank, round(o, 2) as objective from k1 union all select rank, round(o, 2) from k2")
def objective_by_rank(spark: SparkSession, d: str) -> DataFrame:
    r = R.buy(spark, d)
    out = []
    for k in (1, 2):
        u, v = A.iterate(r, k, LAM, 2)[-1]
        out.append(A.objective(r, u, v, k, LAM).select(F.lit(k).alias("rank"), near(F.col("objective"), 2).alias("objective")))
    return out[0].unionAll(out[1])
