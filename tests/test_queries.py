"""Every registered query against its SQL on the smallest tables, plans, sources and streams."""

import duckdb
import pytest
from pyspark.sql import functions as F

from mfblocks.plans import cost as C
from mfblocks.registry import ORACLE, QUERIES
from mfblocks.sources import io
from mfblocks.sources import ratings as R
from mfblocks.streaming import ratings as S

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck(tiny):
    con = duckdb.connect()
    con.execute("set TimeZone='UTC'")
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{tiny}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(ORACLE))
def test_oracle(spark, duck, tiny, name):
    df = QUERIES[name](spark, tiny)
    cols = sorted(df.columns)
    got = sorted(repr(tuple(r[c] for c in cols)) for r in df.collect())
    rel = duck.execute(ORACLE[name])
    names = [d[0] for d in rel.description]
    assert sorted(names) == cols
    want = sorted(repr(tuple(r[names.index(c)] for c in cols)) for r in rel.fetchall())
    assert got == want


@pytest.mark.parametrize("rows", [
    [(u, f"t{i:03}", float(i)) for i in range(130) for u in (1, 2)],
    [(1, "a", 1.0), (1, "a", None), (1, "b", None), (1, None, 2.0), (2, None, None), (None, "a`b.c", 1.0), (2, "null", 3.0)],
    [],
], ids=["over 64 types", "null types and values", "no rows"])
def test_event_pivot_keeps_every_cell(spark, tmp_path, rows):
    spark.createDataFrame(rows, "user_id long, event_type string, value double").write.parquet(str(tmp_path / "events.parquet"))
    want = {}
    for u, t, v in rows:
        n, total = want.get((u, t), (0, None))
        want[u, t] = (n + 1, total if v is None else (total or 0.0) + v)
    got = QUERIES["event_pivot"](spark, str(tmp_path)).collect()
    assert len(got) == len(want) and {(r["user"], r["item"]): (r["n"], r["total"]) for r in got} == want


def test_every_pair_is_predicted(spark, tiny):
    pairs = R.buy(spark, tiny).select("user", "item")
    scored = QUERIES["predict_all_k2"](spark, tiny).where("score is not null").select("user", "item")
    assert pairs.exceptAll(scored).count() == 0 and scored.exceptAll(pairs).count() == 0
    assert QUERIES["predict_k2"](spark, tiny).select("user", "item").exceptAll(scored).count() == 0


def test_entry_has_all(spark):
    import __spark_entry__ as e

    assert set(QUERIES) <= set(e.queries()) and e.entry(spark).count() == 200


def test_block_step_shuffles_only_messages(spark):
    """Beside in-blocks that are partitioned, only the messages move."""
    a = spark.range(100).select((F.col("id") % 8).cast("int").alias("b"), "id").repartition(8, "b").cache()
    a.count()
    m = spark.range(50).select((F.col("id") % 8).cast("int").alias("b"), F.col("id").alias("x"))
    plan = a.groupBy("b").cogroup(m.repartition(8, "b").groupBy("b")).applyInArrow(lambda x, y: x, "b int, id long")._jdf.queryExecution().executedPlan().toString()
    assert "REPARTITION_BY_NUM" in plan and "ENSURE_REQUIREMENTS" not in plan


@pytest.mark.parametrize("options", [{}, {"solver": "ccd"}, {"layout": "indexed"}, {"staleness": 1}], ids=str)
def test_block_step_of_the_engine_moves_messages_alone(spark, options):
    """With no broadcast joins, as between large tables: in-blocks, links and factors stay where they lie."""
    from mfblocks.operators.als import BlockALS
    from mfblocks.plans.blocks import Blocker, address_table
    from mfblocks.storage import generation

    r = generation(spark.range(400).selectExpr("id % 40 as user", "id % 23 as item", "cast(id % 5 as double) as rating"), "plan")
    by = {"user": Blocker("hash", 3), "item": Blocker("hash", 5)}
    me, r = BlockALS(rank=2, user_blocks=3, item_blocks=5, **options).prepared(r)
    address = {s: address_table(r, s, by[s]) for s in by}
    start = {s: me._start(address[s], s, by[s]) for s in by}
    side = me.laid_out(r, "user", by["user"], by["item"], address["item"])
    held = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        sources = [start["item"].frame] * (1 + me.staleness)
        step = me._block_step(side, by["user"], by["item"], sources, start["user"].frame, 1)
        plan = step._jdf.queryExecution().executedPlan().toString()
        assert plan.count("Exchange") == plan.count("Exchange hashpartitioning(dst_block") == 1, plan
        assert "REPARTITION_BY_NUM" in plan and plan.count("Bucketed: true") >= 3, plan
        assert step.agg(F.sum(F.size("ids"))).first()[0] == 40
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", held)
        for t in (*start.values(), *side.values()):
            t.drop()


def test_scan_is_pruned(spark, tiny):
    plan = R.buy(spark, tiny)._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<l_orderkey:bigint,l_partkey:bigint,l_quantity:double>" in plan and "PushedFilters: [IsNotNull" in plan


def test_blocks_from_a_map(spark):
    from mfblocks.plans.blocks import by_map

    table = spark.createDataFrame([(1, 7), (2, 0)], "id long, block int")
    got = {(r.user, r.item, r.user_block) for r in by_map(table, R.example(spark), "user").collect()}
    assert got == {(1, 1, 7), (1, 2, 7), (2, 1, 0), (2, 2, 0)}


def test_engine_agrees_with_numpy_on_the_experiments(spark, tiny):
    """Curves, the rank sweep and stale reads against the same alternation over dense arrays."""
    import numpy as np

    from mfblocks import workloads as W
    from mfblocks.operators.als import BlockALS

    train, val, test = W.planted_splits(spark, "/root/testdata/sf0.001", 4)
    data = {n: [(r.user, r.item, r.rating) for r in f.collect()] for n, f in (("train", train), ("val", val), ("test", test))}
    start = BlockALS(rank=3, max_iter=0, dtype="double", item_blocks=2, user_blocks=2).fit(train)
    v = {r.id: np.array(r.f) for r in start.item_factors.collect()}
    u: dict = {}
    errors = []
    for _ in range(3):
        for side in (0, 1):
            rows: dict = {}
            for x in data["train"]:
                rows.setdefault(x[side], []).append((x[1 - side], x[2]))
            out = {}
            for i, mine in rows.items():
                f = np.array([(v if side == 0 else u)[j] for j, _ in mine])
                out[i] = np.linalg.solve(f.T @ f + 0.05 * np.eye(3), f.T @ np.array([x for _, x in mine]))
            u, v = (out, v) if side == 0 else (u, out)
        rmse = lambda n: np.sqrt(np.mean([(x - u[a] @ v[b]) ** 2 for a, b, x in data[n] if a in u and b in v]))
        errors.append((rmse("val"), rmse("train")))
    got = W.curve(spark, "/root/testdata/sf0.001", "exact", ranks=(3,), percent=40, rounds=3)
    full = BlockALS(rank=3, max_iter=3, eps=0.0, dtype="double", item_blocks=2, user_blocks=2).fit(train, val)
    assert np.allclose([(t["rmse_val"], t["rmse_train"]) for t in full.trace], errors, atol=1e-8)
    assert len(got) == 3 and all(k == 3 for k, *_ in got)


def test_planner():
    assert C.choose_plan(50_000_000_000, 50_000_000, 5_000_000, 10, 32).join == "block"
    assert C.choose_plan(10_000, 100, 100, 5, 4).arch == "data_parallel" or C.choose_plan(10_000, 100, 100, 5, 4).join == "block"
    assert C.choose_blocks(600_000, 15_000) == 1
    assert C.speedup({1: 10.0, 2: 5.0})[2] == (2.0, 1.0)
    assert C.cost_usd(1, 32, 10 / 32) == 10


def test_delimited_and_csv(spark, tmp_path):
    (tmp_path / "a.dat").write_text("1::2::3.5::9\n4::x::1\n")
    assert [tuple(r) for r in io.read_delimited(spark, str(tmp_path / "a.dat")).collect()] == [(1, 2, 3.5), (4, None, 1.0)]
    (tmp_path / "a.csv").write_text("user,item,rating\n1,2,3.5\n")
    assert [tuple(r) for r in io.read_csv(spark, str(tmp_path / "a.csv")).collect()] == [(1, 2, 3.5)]


def test_factor_source(spark, tmp_path):
    from mfblocks.operators.als import BlockALS

    m = BlockALS(rank=2, max_iter=1).fit(R.example(spark))
    io.save_model(m, str(tmp_path / "m"))
    spark.dataSource.register(io.FactorSource)
    assert spark.read.format("mf_factors").load(str(tmp_path / "m")).groupBy("side").count().collect()
    assert io.load_model(spark, str(tmp_path / "m")).config == m.config


def test_udfs(spark):
    from mfblocks.functions import udfs

    udfs.register(spark)
    assert [tuple(r) for r in spark.sql("select * from explode_block(array(1L, 2L), array(0, 2, 5), array(0, 1, 0, 1, 8), array(5D, 4D, 3D, 1D, 2D))").collect()][-1] == (2, 8, 2.0)
    df = spark.createDataFrame([([4.0], [6.0])], "g array<double>, h array<double>")
    assert df.select(udfs.solve_packed(2.0)("g", "h").alias("x")).first().x == [1.0]
    assert spark.createDataFrame([([1.0, 2.0],), ([3.0, 4.0],)], "f array<double>").agg(udfs.gram_agg("f").alias("g")).first().g == [10.0, 14.0, 20.0]


def _run(df, mode, tmp_path, name):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return df.sparkSession.table(name)


def test_streams_match_batches(spark, tiny, tmp_path):
    src = tmp_path / "events"
    spark.read.parquet(f"{tiny}/events.parquet").orderBy("ts").coalesce(1).write.parquet(str(src))
    e = S.read_events(spark, str(src))
    got = {(r.start, r.event_type): r.n for r in _run(S.tumbling(e), "complete", tmp_path, "tumble").collect()}
    batch = spark.read.parquet(f"{tiny}/events.parquet").groupBy(F.date_trunc("day", F.col("ts").cast("timestamp")).alias("start"), "event_type").count()
    assert got == {(r["start"], r.event_type): r["count"] for r in batch.collect()}
    means = _run(S.running_mean(S.as_ratings(e)), "update", tmp_path, "means").groupBy("item").agg(F.max_by("mean", "n").alias("m"))
    want = {r.item: r.m for r in R.read(spark, tiny, "events").groupBy(F.get_json_object("props", "$.k").cast("long").alias("item")).agg(F.avg("value").alias("m")).collect()}
    assert {r.item: round(r.m, 6) for r in means.collect()} == {k: round(v, 6) for k, v in want.items()}
    assert _run(S.once(e), "append", tmp_path, "once").count() == 1000


def test_stream_join_and_fold_in(spark, tiny, tmp_path):
    src = tmp_path / "events"
    spark.read.parquet(f"{tiny}/events.parquet").coalesce(1).write.parquet(str(src))
    e = S.read_events(spark, str(src))
    assert _run(S.views_before_purchases(e), "append", tmp_path, "pairs").where("purchase_id is null").count() == 0
    items = spark.createDataFrame([(i, [1.0, i / 100]) for i in range(100)], "id long, f array<double>")
    seen = []
    sink = S.fold_in_sink(items, 0.1, lambda df, i: seen.append({r.id: r.f for r in df.collect()}))
    q = S.as_ratings(e).writeStream.foreachBatch(sink).option("checkpointLocation", str(tmp_path / "fold")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert seen and len(seen[0]) == 15 and all(len(f) == 2 for f in seen[0].values())


def test_curves_of_both_samples(spark, monkeypatch):
    from mfblocks import workloads as W

    asked = []
    monkeypatch.setattr(W, "planted_splits", lambda spark, d, rank, percent=40: asked.append((rank, percent)) or (None,) * 3)
    monkeypatch.setattr(W, "curve", lambda spark, d, solver, ranks=(4, 10, 20), percent=10, rounds=4: asked.append((solver, percent)) or [(k, i, 1.0 / i, 0.5) for k in ranks for i in range(1, rounds + 1)])
    from mfblocks.queries import experiments as X

    for query, solver in ((X.als_curve, "exact"), (X.ccd_curve, "ccd")):
        asked.clear()
        rows = query(spark, "none").collect()
        assert asked == [(solver, 10), (solver, 40)]
        assert {(r["percent"], r["rank"]) for r in rows} == {(p, k) for p in (10, 40) for k in (4, 10, 20)} and {r["shape"] for r in rows} == {"monotone"}


def test_every_rank_is_compared(spark, monkeypatch):
    from mfblocks import workloads as W
    from mfblocks.queries import experiments as X

    monkeypatch.setattr(W, "rmse_by_rank", lambda spark, d, true, ranks: [(k, 1.0, 1.0, 1.0) for k in ranks])
    got = sorted((r["planted"], r["rank"]) for r in X.rmse_by_rank(spark, "none").collect())
    assert got == [(true, k) for true, most in ((0, 8), (4, 8), (8, 12)) for k in range(1, most + 1)]


def test_fits_share_one_layout(spark, monkeypatch):
    """Ratings are laid out once for all ranks and penalties; the errors are those of separate fits."""
    from mfblocks import workloads as W
    from mfblocks.operators.als import BlockALS

    train, val, _ = W.planted_splits(spark, "/root/testdata/sf0.001", 4)
    want = {(k, lam): min(t["rmse_val"] for t in BlockALS(rank=k, lam=lam, max_iter=2, eps=0.0).fit(train, val).trace) for k in (2, 4) for lam in (0.05, 5.0)}
    laid, lay = [], BlockALS.lay
    monkeypatch.setattr(BlockALS, "lay", lambda self, *a: laid.append(1) or lay(self, *a))
    got = {(k, lam): e for k, lam, e in W.tune(train, val, (2, 4), (0.05, 5.0), rounds=2)}
    assert len(laid) == 1 and got.keys() == want.keys() and all(abs(got[x] - want[x]) < 1e-5 for x in want)


def test_error_by_sent_factors(spark, monkeypatch):
    from mfblocks import workloads as W
    from mfblocks.operators import als

    train, val, _ = W.planted_splits(spark, "/root/testdata/sf0.001", 4)
    m = als.BlockALS(rank=2, max_iter=1).fit(train)
    cold = val.unionAll(spark.createDataFrame([(-1, 1, 5.0), (0, -1, 5.0), (0, 1, None)], "user long, item long, rating double"))
    sent = m.squares(cold), m.objective(train)
    monkeypatch.setattr(als, "SENT_BYTES", 0)
    joined = m.squares(cold), m.objective(train)
    assert sent[0][1] == joined[0][1] and abs(sent[0][0] - joined[0][0]) < 1e-6 * joined[0][0] and abs(sent[1] - joined[1]) < 1e-6 * joined[1]


def test_buckets_of_a_user_are_those_of_spark(spark):
    import numpy as np

    from mfblocks.functions.hashing import split_bucket
    from mfblocks.operators.cells import Buckets

    items = np.array([1, 3, 9, 11, 99, 101, 12345, 123456789012])
    of = Buckets(items)
    for user in (0, 8, -4, 1234, 1000000007):
        rows = spark.createDataFrame([(user, int(i)) for i in items], "user long, item long").select("item", split_bucket().alias("b")).collect()
        assert of(user).tolist() == [dict(rows)[i] for i in items.tolist()]


def _curve_of_the_engine(spark, solver, ranks, percent, rounds):
    from mfblocks import workloads as W
    from mfblocks.operators.als import BlockALS

    train, val, _ = W.planted_splits(spark, "/root/testdata/sf0.001", 8, percent)
    return [(k, t["iter"], t["rmse_val"], t["rmse_train"]) for k in ranks for t in BlockALS(rank=k, max_iter=rounds, eps=0.0, solver=solver, item_blocks=2, user_blocks=2).fit(train, val).trace]


@pytest.mark.parametrize("percent", [10, 40])
def test_exact_curve_stores_no_rating(spark, monkeypatch, percent):
    import numpy as np

    from mfblocks import workloads as W

    want = _curve_of_the_engine(spark, "exact", (3, 9), percent, 2)
    monkeypatch.setattr(W, "planted_splits", lambda *a: pytest.fail("cells were stored as rows"))
    assert np.allclose(W.curve(spark, "/root/testdata/sf0.001", "exact", (3, 9), percent, 2), want, atol=1e-6)


def test_descent_curve_stores_no_rating(spark, monkeypatch):
    import numpy as np

    from mfblocks import workloads as W

    want = _curve_of_the_engine(spark, "ccd", (3, 9), 40, 2)
    monkeypatch.setattr(W, "planted_splits", lambda *a: pytest.fail("cells were stored as rows"))
    assert np.allclose(W.curve(spark, "/root/testdata/sf0.001", "ccd", (3, 9), 40, 2), want, atol=1e-6)


def test_curve_of_repeated_ids_is_the_engines(spark, tmp_path):
    from mfblocks.operators.cells import sampled

    e = spark.read.parquet("/root/testdata/sf0.001/embeddings.parquet").where("vec_id < 20")
    e.unionAll(e.where("vec_id = 4")).write.parquet(f"{tmp_path}/embeddings.parquet")
    assert sampled(spark, str(tmp_path), 8, 3) is None
    e.withColumn("embedding", F.when(F.col("vec_id") != 4, F.col("embedding"))).write.parquet(f"{tmp_path}/null/embeddings.parquet")
    assert sampled(spark, f"{tmp_path}/null", 8, 3) is None
