"""Blocks, links, placements, layouts, addresses, and what plans ship, compute and store."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import address_bits, block_of, encode_address, local_of, register
from ..operators.als import BlockALS
from ..operators.layouts import LAYOUTS, explode_encoded, layout
from ..plans import cost as C
from ..plans.blocks import Blocker, address_table, addressed, balance, in_links, out_links, partition_ratings
from ..sources import ratings as R
from ..storage import generation
from ..workloads import shipped_bytes, stored_bytes
from .base import BUY, EVENT, EXAMPLE, SUPPLY, near, query

MOD4 = Blocker("mod", 4)
_ADDRESS = """au as (select id, id % 4 as block, row_number() over (partition by id % 4 order by id) - 1 as local from (select distinct "user" as id from buy))"""
_ROUTED = f"{BUY}, {_ADDRESS}, routed as (select r.item % 4 as dst_block, r.item as dst, r.\"user\" as src, au.block as src_block, au.local as local, rating from buy r join au on au.id = r.\"user\")"


def _routed(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    r = R.buy(spark, d)
    a = address_table(r, "user", MOD4)
    return addressed(r, a, "item", MOD4), a


@query("local_index", f"with {BUY}, {_ADDRESS} select id, cast(block as int) as block, cast(local as int) as local from au")
def local_index(spark: SparkSession, d: str) -> DataFrame:
    return address_table(R.buy(spark, d), "user", MOD4)


@query("out_block_members", f"with {BUY}, {_ADDRESS} select cast(block as int) as block, count(*) as n, min(id) as least, max(id) as largest, max(local) + 1 = count(*) as gapless from au group by 1")
def out_block_members(spark: SparkSession, d: str) -> DataFrame:
    a = address_table(R.buy(spark, d), "user", MOD4)
    return a.groupBy("block").agg(F.count("*").alias("n"), F.min("id").alias("least"), F.max("id").alias("largest"), (F.max("local") + 1 == F.count("*")).alias("gapless"))


@query("in_block_members", f"with {_ROUTED} select cast(dst_block as int) as dst_block, dst, count(*) as n from routed group by 1, 2")
def in_block_members(spark: SparkSession, d: str) -> DataFrame:
    return _routed(spark, d)[0].groupBy("dst_block", "dst").agg(F.count("*").alias("n"))


@query("out_links", f"with {_ROUTED}, l as (select distinct src_block, dst_block, local from routed) select cast(src_block as int) as src_block, cast(dst_block as int) as dst_block, count(*) as n, md5(string_agg(local::varchar, ',' order by local)) as locals from l group by 1, 2")
def out_links_q(spark: SparkSession, d: str) -> DataFrame:
    o = out_links(_routed(spark, d)[0])
    return o.select("src_block", "dst_block", F.size("locals").cast("long").alias("n"), F.md5(F.array_join(F.transform("locals", lambda x: x.cast("string")), ",")).alias("locals"))


@query("in_links", f"with {_ROUTED} select cast(dst_block as int) as dst_block, dst, md5(string_agg(src_block::varchar || '|' || local::varchar, ',' order by src_block, local)) as sources from routed group by 1, 2")
def in_links_q(spark: SparkSession, d: str) -> DataFrame:
    o = in_links(_routed(spark, d)[0])
    return o.select("dst_block", "dst", F.md5(F.array_join(F.transform("sources", lambda e: F.concat(e["src_block"].cast("string"), F.lit("|"), e["local"].cast("string"))), ",")).alias("sources"))


# placement ---------------------------------------------------------------------------------


@query("part_1d", f'with {BUY} select cast("user" % 4 as int) as user_block, count(*) as n, count(distinct item) as items_touched from buy group by 1')
def part_1d(spark: SparkSession, d: str) -> DataFrame:
    return partition_ratings(R.buy(spark, d), "1d_user", MOD4, MOD4)["both"].groupBy("user_block").agg(F.count("*").alias("n"), F.countDistinct("item").alias("items_touched"))


@query("part_2d", f'with {BUY} select cast("user" % 4 as int) as user_block, cast(item % 4 as int) as item_block, count(*) as n from buy group by 1, 2')
def part_2d(spark: SparkSession, d: str) -> DataFrame:
    return partition_ratings(R.buy(spark, d), "2d", MOD4, MOD4)["both"].groupBy("user_block", "item_block").agg(F.count("*").alias("n"))


@query("part_15d", f"""with {BUY} select 'user' as side, cast("user" % 4 as int) as block, count(*) as n from buy group by 2 union all select 'item', cast(item % 4 as int), count(*) from buy group by 2""")
def part_15d(spark: SparkSession, d: str) -> DataFrame:
    p = partition_ratings(R.buy(spark, d), "1.5d", MOD4, MOD4)
    return reduce(DataFrame.unionAll, [p[s].groupBy(F.lit(s).alias("side"), F.col(f"{s}_block").alias("block")).agg(F.count("*").alias("n")) for s in ("user", "item")])


@query("part_balance", f'with {BUY}, c as (select count(*) as n from buy group by "user" % 10, item % 10) select count(*) as blocks, cast(sum(n) as bigint) as ratings, max(n) as largest, min(n) as smallest, round(max(n) / avg(n), 6) as spread from c')
def part_balance(spark: SparkSession, d: str) -> DataFrame:
    b = Blocker("mod", 10)
    r = partition_ratings(R.buy(spark, d), "2d", b, b)["both"]
    return balance(r, ["user_block", "item_block"]).withColumn("spread", near(F.col("spread"), 6))


@query("block_assign_mod", f'with {BUY} select cast("user" % 4 as int) as block, count(distinct "user") as n from buy group by 1')
def block_assign_mod(spark: SparkSession, d: str) -> DataFrame:
    return address_table(R.buy(spark, d), "user", MOD4).groupBy("block").agg(F.count("*").alias("n"))


@query("block_assign_range", f'with {BUY}, s as (select max("user") + 1 as size from buy) select cast(least(3, floor("user" * 4 / size)) as int) as block, count(distinct "user") as n from buy, s group by 1')
def block_assign_range(spark: SparkSession, d: str) -> DataFrame:
    r = R.buy(spark, d)
    size = r.agg(F.max("user")).first()[0] + 1
    return address_table(r, "user", Blocker("range", 4, size)).groupBy("block").agg(F.count("*").alias("n"))


# layouts -----------------------------------------------------------------------------------

_LIST = {
    "naive": ("src, dst", "tuples"),
    "arrays": ("src, dst", "arrays"),
    "sorted": ("dst, src", "sorted"),
}


def _flat_layout(name: str, order: str, kind: str):
    @query(f"layout_{name}", f"with {_ROUTED} select cast(dst_block as int) as block, count(*) as n, md5(string_agg(dst::varchar || ':' || src::varchar, ',' order by {order})) as rows, round(sum(rating), 4) as total from routed group by 1")
    def q(spark: SparkSession, d: str) -> DataFrame:
        b = layout(_routed(spark, d)[0], kind)
        z = F.transform("rows", lambda e: F.struct(e["dst"].alias("dst"), e["src"].alias("src"), e["rating"].alias("r"))) if kind == "tuples" else F.arrays_zip("dst", "src", "r")
        b = b.select("block", z.alias("z"))
        text = F.array_join(F.transform("z", lambda e: F.concat(e["dst"].cast("string"), F.lit(":"), e["src"].cast("string"))), ",")
        return b.select("block", F.size("z").cast("long").alias("n"), F.md5(text).alias("rows"), near(F.aggregate("z", F.lit(0.0), lambda s, e: s + e["r"]), 4).alias("total"))


for _name, (_order, _kind) in _LIST.items():
    _flat_layout(_name, _order, _kind)

_RUNS = "runs as (select dst_block, dst, count(*) as n, sum(count(*)) over (partition by dst_block order by dst) as hi from routed group by 1, 2)"


@query("layout_ptr", f"with {_ROUTED}, {_RUNS} select cast(dst_block as int) as block, dst, cast(hi - n as bigint) as lo, cast(hi as bigint) as hi from runs")
def layout_ptr(spark: SparkSession, d: str) -> DataFrame:
    b = layout(_routed(spark, d)[0], "indexed")
    return b.select("block", "ptr", F.posexplode("ids").alias("p", "dst")).select("block", "dst", F.element_at("ptr", F.col("p") + 1).cast("long").alias("lo"), F.element_at("ptr", F.col("p") + 2).cast("long").alias("hi"))


def _pointer_layout(name: str, what: str, value: str):
    @query(f"layout_{name}", f"with {_ROUTED}, {_RUNS}, p as (select dst_block, md5(string_agg(dst::varchar, ',' order by dst)) as ids, md5('0,' || string_agg(cast(hi as bigint)::varchar, ',' order by dst)) as ptr from runs group by 1) select cast(dst_block as int) as block, ids, ptr, md5(string_agg(({value})::varchar, ',' order by dst, src)) as {what} from routed join p using (dst_block) group by 1, 2, 3")
    def q(spark: SparkSession, d: str) -> DataFrame:
        joined = lambda c: F.md5(F.array_join(F.transform(c, lambda x: x.cast("string")), ",")).alias(c)
        return layout(_routed(spark, d)[0], name).select("block", joined("ids"), joined("ptr"), joined(what))


_pointer_layout("indexed", "src", "src")
_pointer_layout("encoded", "addr", "src_block * 16777216 + local")


@query("addr_codec", f"with {BUY}, {_ADDRESS} select id, cast(case when a >= 2147483648 then a - 4294967296 else a end as int) as addr, cast(block as int) as block, cast(local as int) as local from (select *, block * 1073741824 + local as a from au)")
def addr_codec(spark: SparkSession, d: str) -> DataFrame:
    """With the fewest bits for four blocks, the highest blocks' addresses are negative as signed ints."""
    bits = address_bits(4)
    a = address_table(R.buy(spark, d), "user", MOD4).withColumn("addr", encode_address(F.col("block"), F.col("local"), bits))
    return a.select("id", "addr", block_of(F.col("addr"), bits).alias("block"), local_of(F.col("addr"), bits).alias("local"))


@query("addr_codec64", f"with {BUY}, {_ADDRESS} select id, block * 4294967296 + local as addr from au")
def addr_codec64(spark: SparkSession, d: str) -> DataFrame:
    return address_table(R.buy(spark, d), "user", MOD4).select("id", encode_address(F.col("block"), F.col("local"), 32, wide=True).alias("addr"))


@query("addr_sql_functions", f"with {BUY}, {_ADDRESS} select id, cast(block * 16777216 + local as int) as addr, cast(block as int) as block, cast(local as int) as local from au")
def addr_sql_functions(spark: SparkSession, d: str) -> DataFrame:
    register(spark)
    a = address_table(R.buy(spark, d), "user", MOD4)
    return a.selectExpr("id", "mf_addr(block, local) as addr").selectExpr("id", "addr", "mf_block_of(addr) as block", "mf_local_of(addr) as local")


@query("addr_roundtrip", f'with {BUY} select item as dst, count(*) as n, cast(sum("user") as bigint) as sources, round(sum(rating), 4) as total from buy group by 1')
def addr_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    routed, a = _routed(spark, d)
    return explode_encoded(layout(routed, "encoded"), a).groupBy("dst").agg(F.count("*").alias("n"), F.sum("src").alias("sources"), near(F.sum("rating"), 4).alias("total"))


# the worked example ------------------------------------------------------------------------

_EXA = f"""{EXAMPLE}, a as (select * from (values (1, 0, 0), (2, 0, 1), (3, 1, 0)) as t(id, block, local)), routed as (select 0 as dst_block, item as dst, "user" as src, block as src_block, local, rating from ex join a on a.id = ex."user")"""


def _example(spark: SparkSession) -> DataFrame:
    """Users 1 and 2 in block 0, user 3 in block 1; both items in block 0."""
    r = R.example(spark)
    users = address_table(r, "user", Blocker("range", 2, 4)).withColumn("block", F.when(F.col("id") <= 2, 0).otherwise(1))
    users = users.withColumn("local", F.when(F.col("id") == 2, 1).otherwise(0))
    return addressed(r, users, "item", Blocker("range", 1, 4))


@query("example_shipments", f"with {_EXA} select count(*) as all_to_all, count(distinct (src_block, local, dst_block)) as block_to_block from routed")
def example_shipments(spark: SparkSession, d: str) -> DataFrame:
    e = _example(spark)
    return e.agg(F.count("*").alias("all_to_all"), F.countDistinct("src_block", "local", "dst_block").alias("block_to_block"))


@query("example_links", f"with {_EXA}, l as (select distinct src_block, dst_block, local from routed) select cast(src_block as int) as src_block, cast(dst_block as int) as dst_block, string_agg(local::varchar, ',' order by local) as locals from l group by 1, 2")
def example_links(spark: SparkSession, d: str) -> DataFrame:
    return out_links(_example(spark)).select("src_block", "dst_block", F.array_join(F.transform("locals", lambda x: x.cast("string")), ",").alias("locals"))


@query("example_encoded", "select cast(0 as int) as block, '1,2' as ids, '0,2,5' as ptr, '0|0,0|1,0|0,0|1,1|0' as addr")
def example_encoded(spark: SparkSession, d: str) -> DataFrame:
    text = lambda c: F.array_join(F.transform(c, lambda x: x.cast("string")), ",").alias(c)
    pair = F.array_join(F.transform("addr", lambda x: F.concat(block_of(x, 24).cast("string"), F.lit("|"), local_of(x, 24).cast("string"))), ",").alias("addr")
    return layout(_example(spark), "encoded").select("block", text("ids"), text("ptr"), pair)


# what plans ship ---------------------------------------------------------------------------


def _ways(view: str) -> str:
    return " union all ".join(f"select '{s}' as side, {b} as b, count(*) as vectors, count(*) * 40 as bytes from (select distinct {o}, {c} % {b} from {view})" for b in (4, 10, 50) for s, o, c in (("item", '"user"', "item"), ("user", "item", '"user"')))


@query("comm_block", f"with {BUY} {_ways('buy')}")
def comm_block(spark: SparkSession, d: str) -> DataFrame:
    """Rank 10 in single precision."""
    r = generation(R.buy(spark, d), "comm")
    return reduce(DataFrame.unionAll, [C.shipped_block(r, s, Blocker("mod", b)).select(F.lit(s).alias("side"), F.lit(b).alias("b"), "vectors", (F.col("vectors") * 40).alias("bytes")) for b in (4, 10, 50) for s in ("item", "user")])


@query("comm_block_supply", f"with {SUPPLY} {_ways('supply')}")
def comm_block_supply(spark: SparkSession, d: str) -> DataFrame:
    r = generation(R.supply(spark, d), "comm")
    return reduce(DataFrame.unionAll, [C.shipped_block(r, s, Blocker("mod", b)).select(F.lit(s).alias("side"), F.lit(b).alias("b"), "vectors", (F.col("vectors") * 40).alias("bytes")) for b in (4, 10, 50) for s in ("item", "user")])


@query("comm_all_to_all", f"with {BUY} select count(*) as vectors, count(*) * 40 as bytes from buy")
def comm_all_to_all(spark: SparkSession, d: str) -> DataFrame:
    return R.buy(spark, d).agg(F.count("*").alias("vectors")).withColumn("bytes", F.col("vectors") * 40)


@query("comm_broadcast", f"""with {BUY}, s as (select count(*) as n, count(distinct "user") as nu, count(distinct item) as nv from buy) select 'start, everything' as step, (n * 3 + (nu + nv) * 10) * 4 as numbers from s union all select 'round, everything', (nu + nv) * 10 * 5 from s union all select 'round, data parallel', (nu + nv) * 10 * 5 from s""")
def comm_broadcast(spark: SparkSession, d: str) -> DataFrame:
    """Four workers, rank 10: ratings and models to each at the start; each round all rows to the driver and back to each."""
    s = R.buy(spark, d).agg(F.count("*").alias("n"), F.countDistinct("user").alias("nu"), F.countDistinct("item").alias("nv"))
    rows = F.explode(F.array(*[F.struct(F.lit(k).alias("step"), v.alias("numbers")) for k, v in (("start, everything", (F.col("n") * 3 + (F.col("nu") + F.col("nv")) * 10) * 4), ("round, everything", (F.col("nu") + F.col("nv")) * 50), ("round, data parallel", (F.col("nu") + F.col("nv")) * 50))])).alias("x")
    return s.select(rows).select("x.*")


@query("comm_by_partitioning", f"""with {BUY}, c as (select count(*) as n, sum(case when "user" % 4 <> item % 4 then 1 else 0 end) as away, sum(case when (("user" % 2) * 2 + item % 2) <> "user" % 4 then 1 else 0 end) as gu, sum(case when (("user" % 2) * 2 + item % 2) <> item % 4 then 1 else 0 end) as gi from buy)
select '1d_user' as kind, n as stored, 0 as user_step, cast(away as bigint) as item_step from c union all select '1d_item', n, cast(away as bigint), 0 from c union all select '2d', n, cast(gu as bigint), cast(gi as bigint) from c union all select '1.5d', 2 * n, 0, 0 from c""")
def comm_by_partitioning(spark: SparkSession, d: str) -> DataFrame:
    """Ratings that are away from the worker (of four) of the row that they help to solve."""
    u, i = F.pmod("user", F.lit(4)), F.pmod("item", F.lit(4))
    cell = F.pmod("user", F.lit(2)) * 2 + F.pmod("item", F.lit(2))
    away = lambda a, b: F.sum((a != b).cast("long"))
    c = R.buy(spark, d).agg(F.count("*").alias("n"), away(u, i).alias("away"), away(cell, u).alias("gu"), away(cell, i).alias("gi"))
    zero = F.lit(0).cast("long")
    rows = [("1d_user", F.col("n"), zero, F.col("away")), ("1d_item", F.col("n"), F.col("away"), zero), ("2d", F.col("n"), F.col("gu"), F.col("gi")), ("1.5d", F.col("n") * 2, zero, zero)]
    return c.select(F.explode(F.array(*[F.struct(F.lit(k).alias("kind"), a.alias("stored"), b.alias("user_step"), e.alias("item_step")) for k, a, b, e in rows])).alias("x")).select("x.*")


@query("comm_vertex", f'with {BUY} select (select count(*) from buy) as messages, (select count(*) from (select distinct "user", ("user" * 31 + item) % 4 from buy)) as mirrored')
def comm_vertex(spark: SparkSession, d: str) -> DataFrame:
    r = R.buy(spark, d)
    return r.agg(F.count("*").alias("messages")).crossJoin(C.shipped_mirrored(r, "item", 4).withColumnRenamed("vectors", "mirrored"))  # one row each


@query("replication", f'with {BUY} select round(avg(b), 6) as replication from (select count(distinct item % 10) as b from buy group by "user")')
def replication(spark: SparkSession, d: str) -> DataFrame:
    return C.replication(R.buy(spark, d), "item", Blocker("mod", 10)).withColumn("replication", near(F.col("replication"), 6))


@query("distinct_pairs", f'with {BUY} select count(distinct ("user", item % 10)) as vectors from buy')
def distinct_pairs(spark: SparkSession, d: str) -> DataFrame:
    return C.shipped_block(R.buy(spark, d), "item", Blocker("mod", 10))


@query("approx_pairs")
def approx_pairs(spark: SparkSession, d: str) -> DataFrame:
    return C.shipped_block_approx(R.buy(spark, d), "item", Blocker("mod", 10))


@query("flops", f"""with {BUY} select 'user' as side, sum(n) * 55 as gram, round(count(*) * (1000e0 / 3), 4) as solve from (select count(*) as n from buy group by "user") union all select 'item', sum(n) * 55, round(count(*) * (1000e0 / 3), 4) from (select count(*) as n from buy group by item)""")
def flops(spark: SparkSession, d: str) -> DataFrame:
    r = R.buy(spark, d)
    return reduce(DataFrame.unionAll, [C.flops(r, s, 10).select(F.lit(s).alias("side"), "gram", near(F.col("solve"), 4).alias("solve")) for s in ("user", "item")])


def _sql_storage(layout_: str) -> str:
    size = {"tuples": "n * 24", "arrays": "n * 12", "sorted": "n * 12", "indexed": "n * 8 + rows * 4 + (rows + 1) * 4 + src * 72", "encoded": "n * 8 + rows * 4 + (rows + 1) * 4"}[layout_]
    out = []
    for s, c, o in (("user", '"user"', "item"), ("item", "item", '"user"')):
        out.append(f"select '{layout_}' as layout, '{s}_in' as kind, cast(sum({size}) as bigint) as link_bytes, 0 as vector_bytes from (select count(*) as n, count(distinct {c}) as rows, count(distinct {o}) as src from buy group by {c} % 10)")
        out.append(f"select '{layout_}', '{s}_out', 4 * (select count(*) from (select distinct {c}, {o} % 10 from buy)), (select count(distinct {c}) * 40 from buy)")
    return " union all ".join(out)


@query("storage_table", f"with {BUY} " + " union all ".join(_sql_storage(x) for x in LAYOUTS))
def storage_table(spark: SparkSession, d: str) -> DataFrame:
    r, b = generation(R.buy(spark, d), "storage"), Blocker("mod", 10)
    return reduce(DataFrame.unionAll, [C.storage(r, x, b, b, 10).select(F.lit(x).alias("layout"), "kind", "link_bytes", "vector_bytes") for x in LAYOUTS])


def _sql_stored(view: str, layout_: str, b: int) -> str:
    size = {"tuples": "n * 24", "arrays": "n * 20", "sorted": "n * 20", "indexed": "n * 12 + rows * 8 + (rows + 1) * 4", "encoded": "n * 8 + rows * 8 + (rows + 1) * 4"}[layout_]
    out = []
    for s, c, o in (("user", '"user"', "item"), ("item", "item", '"user"')):
        out.append(f"select '{view}' as view, {b} as b, '{layout_}' as layout, '{s}_in' as kind, cast(sum({size}) as bigint) as bytes from (select count(*) as n, count(distinct {c}) as rows from {view} group by {c} % {b})")
        out.append(f"select '{view}', {b}, '{layout_}', '{s}_out', (select count(*) from (select distinct {c}, {o} % {b} from {view})) * 4 + (select count(*) from (select distinct {c} % {b}, {o} % {b} from {view})) * 8 + (select count(distinct {c}) * 48 from {view})")
    return " union all ".join(out)


@query("storage_stored", f"with {BUY}, {SUPPLY} " + " union all ".join([_sql_stored("buy", x, 4) for x in LAYOUTS] + [_sql_stored(v, x, b) for v, x, b in (("buy", "encoded", 10), ("supply", "tuples", 4), ("supply", "encoded", 4))]))
def storage_stored(spark: SparkSession, d: str) -> DataFrame:
    """Bytes of the arrays that the engine's tables hold, counted in the stored tables: each layout, both views."""
    todo = [("buy", x, 4) for x in LAYOUTS] + [("buy", "encoded", 10), ("supply", "tuples", 4), ("supply", "encoded", 4)]
    views = {v: generation(f(spark, d), v) for v, f in (("buy", R.buy), ("supply", R.supply))}
    rows = [(v, b, x, kind, n) for v, x, b in todo for kind, n, _ in stored_bytes(views[v], x, b, 10)]
    return spark.createDataFrame(rows, "view string, b int, layout string, kind string, bytes long")


@query("storage_files")
def storage_files(spark: SparkSession, d: str) -> DataFrame:
    """Bytes of the same tables as files, deflated."""
    r = generation(R.buy(spark, d), "buy")
    return spark.createDataFrame([(x, kind, n) for x in ("tuples", "encoded") for kind, _, n in stored_bytes(r, x, 4, 10)], "layout string, kind string, file_bytes long")


@query("comm_measured")
def comm_measured(spark: SparkSession, d: str) -> DataFrame:
    """Vectors that a users' half-step ships by each join at 4 blocks, counted, and the bytes that Spark's shuffles wrote."""
    return spark.createDataFrame(shipped_bytes(generation(R.buy(spark, d), "buy"), 10, 4), "plan string, vectors long, vector_bytes long, shuffle_bytes long")


@query("peak_systems", f"""with {BUY} select 'bucketed' as mode, 'whole block' as held, max(n) * 880 as bytes from (select count(distinct "user") as n from buy group by "user" % 4) union all select 'sequential', 'one row', 880""")
def peak_systems(spark: SparkSession, d: str) -> DataFrame:
    """Bytes of the largest systems that a rank-10 half-step held at once: of unsorted blocks all rows', of sorted ones as many as wanted."""
    r = generation(R.buy(spark, d), "buy")
    rows = []
    for mode, layout_, held in (("bucketed", "arrays", "whole block"), ("sequential", "encoded", "one row")):
        me, clean = BlockALS(rank=10, user_blocks=4, item_blocks=4, assigner="mod", mode=mode, layout=layout_).prepared(r)
        rows.append((mode, held, me.largest_system(clean)))
    return spark.createDataFrame(rows, "mode string, held string, bytes long")


@query("peak_memory", f"with {BUY} select max(n) * 520 as unsorted_bytes, 520 as sorted_bytes from (select count(distinct item) as n from buy group by item % 10)")
def peak_memory(spark: SparkSession, d: str) -> DataFrame:
    return C.peak_memory(R.buy(spark, d), "item", Blocker("mod", 10), 10)


@query("object_count", f"with {BUY}, c as (select count(*) as n, count(distinct item % 10) as b from buy) select 'tuples' as layout, n + b as objects from c union all select 'arrays', 3 * b from c union all select 'sorted', 3 * b from c union all select 'indexed', 4 * b from c union all select 'encoded', 4 * b from c")
def object_count(spark: SparkSession, d: str) -> DataFrame:
    return C.object_count(R.buy(spark, d), "item", Blocker("mod", 10))


@query("n_params", f'with {BUY} select (count(distinct "user") + count(distinct item)) * 10 as parameters from buy')
def n_params(spark: SparkSession, d: str) -> DataFrame:
    return R.buy(spark, d).agg(((F.countDistinct("user") + F.countDistinct("item")) * 10).alias("parameters"))


@query("addr_capacity", f"""with {BUY}, s as (select max(n) as largest from (select count(distinct "user") as n from buy group by "user" % 10)) select 10 * largest as needed, 4294967296 as capacity, largest <= 268435456 as fits from s""")
def addr_capacity(spark: SparkSession, d: str) -> DataFrame:
    rows = R.buy(spark, d).groupBy(Blocker("mod", 10)("user").alias("b")).agg(F.countDistinct("user").alias("n")).agg(F.max("n").alias("largest"))
    return rows.select((F.col("largest") * 10).alias("needed"), F.lit(1 << 32).alias("capacity"), (F.col("largest") <= (1 << address_bits(10))).alias("fits"))


@query("events_balance", f'with {EVENT} select cast("user" % 4 as int) as user_block, count(*) as n from event group by 1')
def events_balance(spark: SparkSession, d: str) -> DataFrame:
    return partition_ratings(R.event(spark, d), "1d_user", MOD4, MOD4)["both"].groupBy("user_block").agg(F.count("*").alias("n"))
