"""The block engine against dense algebra, and its designs against each other."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from mfblocks.operators import kernels as K
from mfblocks.operators.als import BlockALS
from mfblocks.operators.baselines import SGD, independent, priority
from mfblocks.operators.predict import fold_in, recommend, similar_items
from mfblocks.sources import ratings as R


def brute(rows, rank, lam, rounds, start):
    """Alternation by dense normal equations from the given item factors."""
    v, u = dict(start), {}
    for _ in range(rounds):
        for side in (0, 1):
            out = {}
            for i in sorted({r[side] for r in rows}):
                mine = [(r[1 - side], r[2]) for r in rows if r[side] == i]
                f = np.array([(v if side == 0 else u)[j] for j, _ in mine])
                out[i] = np.linalg.solve(f.T @ f + lam * np.eye(rank), f.T @ np.array([x for _, x in mine]))
            u, v = (out, v) if side == 0 else (u, out)
    return u, v


def factors(df):
    return {r.id: np.array(r.f) for r in df.collect()}


@pytest.fixture(scope="module")
def small(spark):
    rng = np.random.default_rng(5)
    rows = [(int(a), int(b), float(rng.integers(1, 6))) for a in range(-3, 14) for b in range(9) if rng.random() < 0.5]
    return rows, spark.createDataFrame(rows, "user long, item long, rating double").cache()


@pytest.fixture(scope="module")
def first(small):
    """The item factors that every design starts from."""
    return factors(BlockALS(rank=3, max_iter=0, dtype="double").fit(small[1]).item_factors)


OPTIONS = [{}, {"join": "all_to_all"}, {"arch": "data_parallel"}, {"arch": "broadcast_all"}, {"layout": "arrays"}, {"layout": "sorted", "mode": "sequential"}, {"chunk_ratings": 5}, {"layout": "indexed", "lookup": "map"}, {"arch": "data_parallel", "cache": False}, {"assigner": "mod", "user_blocks": 40, "item_blocks": 1}]


@pytest.mark.parametrize("options", OPTIONS, ids=str)
def test_designs_agree_with_dense_algebra(small, first, options):
    rows, r = small
    u, v = brute(rows, 3, 0.1, 2, first)
    m = BlockALS(rank=3, lam=0.1, max_iter=2, eps=0.0, dtype="double", **options).fit(r)
    for want, got in ((u, factors(m.user_factors)), (v, factors(m.item_factors))):
        assert want.keys() == got.keys()
        assert max(np.abs(want[i] - got[i]).max() for i in want) < 1e-8


MORE = [{"layout": "tuples", "sort": "quick"}, {"layout": "encoded", "sort": "stable"}, {"join": "vertex", "workers": 3}, {"arch": "data_parallel", "lookup": "map"}, {"layout": "sorted", "lookup": "map"}]
MORE += [{"chunk_rows": 7, "factor_rows": 2, "user_blocks": 2, "item_blocks": 3, "slice_numbers": 20, "layout": x} for x in ("tuples", "indexed", "encoded")]


@pytest.mark.parametrize("options", MORE, ids=str)
def test_more_designs_agree_with_dense_algebra(small, first, options):
    test_designs_agree_with_dense_algebra(small, first, options)


def sweep(rows, u, v, lam, groups):
    """Coordinate descent by hand over the users, in the order of the groups, each group at once."""
    out = {i: x.copy() for i, x in u.items()}
    for i in out:
        mine = [(v[b], r) for a, b, r in rows if a == i]
        for group in groups:
            new = {}
            for t in group:
                rest = [r - out[i] @ f + out[i][t] * f[t] for f, r in mine]
                new[t] = sum(e * f[t] for e, (f, _) in zip(rest, mine, strict=True)) / (lam + sum(f[t] ** 2 for f, _ in mine))
            for t, x in new.items():
                out[i][t] = x
    return out


@pytest.mark.parametrize("options", [{"chunk_rows": 7, "factor_rows": 2, "slice_numbers": 9}, {"layout": "arrays"}, {"max_corr": 1.0}, {"max_corr": -1.0}], ids=str)
def test_descent_updates_residuals_and_groups(spark, small, options):
    """A round of descent against a plain sweep; features too correlated for one group come one after another."""
    rows, r = small
    base = {"rank": 3, "lam": 0.1, "eps": 0.0, "dtype": "double", "solver": "ccd", "user_blocks": 2, "item_blocks": 2}
    start = BlockALS(**base, max_iter=0).fit(r)
    u, v = factors(start.user_factors), factors(start.item_factors)
    one = BlockALS(**base, **options, max_iter=1).fit(r)
    groups = [[0, 1, 2]] if options.get("max_corr") == 1.0 else [[0], [1], [2]]
    want = sweep(rows, u, v, 0.1, groups)
    got = factors(one.user_factors)
    assert max(np.abs(want[i] - got[i]).max() for i in want) < 1e-9
    w, g = factors(one.user_factors), factors(one.item_factors)
    error = sum((x - w[a] @ g[b]) ** 2 for a, b, x in rows) + 0.1 * sum((x**2).sum() for x in (*w.values(), *g.values()))
    assert abs(one.trace[-1]["objective"] - error) < 1e-6


def test_priority_updates_a_share_and_starves_none(spark, small):
    rows, r = small
    base = {"rank": 2, "eps": 0.0, "dtype": "double", "solver": "ccd", "user_blocks": 1, "item_blocks": 1}
    once = BlockALS(**base, max_iter=1).fit(r)
    before, same = factors(once.user_factors), factors(BlockALS(**base, max_iter=1, schedule="priority").fit(r).user_factors)
    assert all(np.allclose(before[i], same[i]) for i in before)  # nothing has changed before the first round
    after = factors(BlockALS(**base, max_iter=2, schedule="priority", share=0.3).fit(r).user_factors)
    moved = {i for i in before if not np.array_equal(before[i], after[i])}
    assert len(before) * 0.3 <= len(moved) < len(before)
    trace = [t["objective"] for t in BlockALS(**base, max_iter=6, schedule="priority", share=0.3).fit(r).trace]
    assert all(b <= a + 1e-9 for a, b in zip(trace[:-1], trace[1:], strict=True))


@pytest.mark.parametrize("options", [{"schedule": "priority"}, {"max_corr": 0.5}, {"solver": "ccd", "join": "all_to_all", "schedule": "priority"}])
def test_schedules_are_not_ignored(spark, options):
    with pytest.raises(ValueError, match="schedule"):
        BlockALS(rank=2, max_iter=1, **options).fit(R.example(spark))


def test_stale_workers_read_older_factors(spark, small):
    _, r = small
    runs = [BlockALS(rank=2, max_iter=4, eps=0.0, dtype="double", arch="stale_data_parallel", staleness=s).fit(r).trace for s in (0, 1)]
    exact = BlockALS(rank=2, max_iter=4, eps=0.0, dtype="double").fit(r).trace
    assert abs(runs[0][-1]["objective"] - exact[-1]["objective"]) < 1e-8
    assert abs(runs[1][-1]["objective"] - runs[0][-1]["objective"]) > 1e-3  # and they aren't what the fresh ones give


def test_systems_stay_within_a_slice(spark):
    """A block's systems are never held all at once, unless its layout isn't sorted."""
    n = 3000
    r = spark.range(n * 4).selectExpr(f"id % {n} as user", "(id * 7) % 50 as item", "cast(id % 5 as double) as rating")
    rank, limit = 12, 5000
    peak = {}
    for mode, layout in (("bucketed", "encoded"), ("sequential", "encoded"), ("whole", "encoded"), ("bucketed", "arrays")):
        me, clean = BlockALS(rank=rank, user_blocks=2, item_blocks=2, mode=mode, layout=layout, slice_numbers=limit).prepared(r)
        peak[mode, layout] = me.largest_system(clean)
    system = (rank * rank + rank) * 8
    assert peak["sequential", "encoded"] == system
    assert system <= peak["bucketed", "encoded"] <= limit * 8 * (1 + 1 / rank) + system
    assert min(peak["whole", "encoded"], peak["bucketed", "arrays"]) > 1000 * system


def test_number_of_blocks_follows_the_data(spark, small):
    _, r = small
    assert BlockALS(rank=2, chunk_ratings=10).prepared(r)[0].user_blocks >= 7
    assert BlockALS(rank=2, user_blocks=3, item_blocks=5).prepared(r)[0].item_blocks == 5
    assert BlockALS(rank=2).prepared(r.limit(0))[0].user_blocks == 1


def test_generations_are_dropped(spark, small):
    _, r = small
    held = {t.name for t in spark.catalog.listTables()}
    m = BlockALS(rank=2, max_iter=3, eps=0.0).fit(r, r)
    assert {t.name for t in spark.catalog.listTables()} == held
    assert m.user_factors.count() and m.rmse(r) is not None


def test_objective_never_rises_and_float_stays_near(spark, small):
    _, r = small
    m = BlockALS(rank=2, max_iter=4, eps=0.0).fit(r, r)
    o = [t["objective"] for t in m.trace]
    assert all(b <= a + 1e-3 for a, b in zip(o[:-1], o[1:], strict=True))
    d = BlockALS(rank=2, max_iter=4, eps=0.0, dtype="double").fit(r)
    assert abs(d.trace[-1]["objective"] - o[-1]) < 1e-3


def test_stop_rule(spark, small):
    _, r = small
    assert len(BlockALS(rank=2, max_iter=9, eps=0.9, eps_mode="rel").fit(r).trace) == 2


def test_count_penalty_matches_public_estimator(spark, small):
    """At a fixed point of many rounds both reach like errors."""
    from pyspark.ml.recommendation import ALS

    _, r = small
    ints = r.select(F.col("user").cast("int").alias("user"), F.col("item").cast("int").alias("item"), F.col("rating").cast("float").alias("rating"))
    public = ALS(rank=2, maxIter=8, regParam=0.1, userCol="user", itemCol="item", ratingCol="rating", seed=1).fit(ints)
    theirs = public.transform(ints).agg(F.sqrt(F.avg(F.pow(F.col("rating") - F.col("prediction"), 2)))).first()[0]
    ours = BlockALS(rank=2, lam=0.1, reg="count", max_iter=8, eps=0.0).fit(r).trace[-1]["rmse_train"]
    assert abs(theirs - ours) < 0.15 * theirs


def test_ccd_rank_one_is_als(spark, small):
    _, r = small
    a, b = [BlockALS(rank=1, max_iter=2, eps=0.0, dtype="double", solver=s).fit(r).trace[-1]["objective"] for s in ("exact", "ccd")]
    assert abs(a - b) < 1e-8


@pytest.mark.parametrize("rows", [[], [(1, 1, 2.0)], [(1, 1, 2.0), (1, 2, 3.0)], [(1, 1, 2.0), (2, 1, 2.0), (1, 1, 4.0), (None, 1, 1.0), (3, 3, float("nan")), (4, 4, None)]])
def test_edges(spark, rows):
    r = spark.createDataFrame(rows, "user long, item long, rating double")
    m = BlockALS(rank=3, max_iter=1, dtype="double", user_blocks=7).fit(r)
    assert {x.id for x in m.user_factors.collect()} == {a for a, b, x in rows if a is not None and x is not None and x == x}


def test_strict_raises(spark):
    with pytest.raises(Exception, match="null"):
        R.clean(spark.createDataFrame([(None, 1, 1.0)], "user long, item long, rating double"), strict=True).collect()


def test_planted_rank_is_found(spark, tiny):
    from mfblocks.workloads import rmse_by_rank

    low, right = rmse_by_rank(spark, "/root/testdata/sf0.01", true_rank=2, ranks=(1, 2), rounds=5)
    assert right[1] < 0.01 and right[1] < 0.05 * right[2] and low[1] > 0.1


def test_recommend_fold_in_similar(spark, small):
    rows, r = small
    m = BlockALS(rank=3, max_iter=2, eps=0.0, dtype="double").fit(r)
    u, v = factors(m.user_factors), factors(m.item_factors)
    seen = {(a, b) for a, b, _ in rows}
    got = recommend(m.user_factors, m.item_factors, 2, r).collect()
    for i in u:
        want = sorted(((-(u[i] @ v[j]), j) for j in v if (i, j) not in seen))[:2]
        assert [j for _, j in want] == [x.item for x in sorted((x for x in got if x.user == i), key=lambda x: x.rank)]
    again = factors(fold_in(r, m.item_factors, 0.05))
    assert set(again) == set(u)
    assert all(x.user != x.item for x in similar_items(m.item_factors, 2).collect())


def test_recommend_meets_only_packs_that_can_hold_an_answer(spark, monkeypatch):
    """Many packs of falling lengths against brute force, ties and negative scores included."""
    from mfblocks.operators import predict

    monkeypatch.setattr(predict, "BLOCK", 4)
    rng = np.random.default_rng(3)
    v = {i: np.round(rng.normal(size=3) * (1 + 9 * (i % 7 == 0)), 1) for i in range(60)}
    u = {i: np.round(rng.normal(size=3), 1) for i in range(15)} | {99: np.zeros(3)}
    frame = lambda x: spark.createDataFrame([(i, f.tolist()) for i, f in x.items()], "id long, f array<double>").repartition(3)
    seen = spark.createDataFrame([(i, j) for i in range(15) for j in range(0, 60, 7) if i % 2], "user long, item long")
    pairs = {(r.user, r.item) for r in seen.collect()}
    got = {}
    for r in recommend(frame(u), frame(v), 4, seen).collect():
        got.setdefault(r.user, []).append((r["rank"], r.item))
    for i in u:
        want = sorted((-(u[i] @ v[j]), j) for j in v if (i, j) not in pairs)[:4]
        scores = [round(-s, 9) for s, _ in want]
        assert [round(float(u[i] @ v[j]), 9) for _, j in sorted(got[i])] == scores


def test_sgd_falls(spark, small):
    _, r = small
    trace = SGD(rank=2, rate=0.02, epochs=4, blocks=2).fit(r)[2]
    assert trace[-1] < trace[0]


@given(st.integers(1, 6), st.integers(1, 12), st.integers(0, 2**31))
@settings(max_examples=30, deadline=None)
def test_kernels(rank, n, seed):
    rng = np.random.default_rng(seed)
    degree = rng.integers(0, 6, n)
    ptr = np.concatenate([[0], np.cumsum(degree)])
    f, index, r = rng.normal(size=(7, rank)), rng.integers(0, 7, ptr[-1]), rng.normal(size=ptr[-1])
    g, h = K.normal_equations(f, index, ptr, r, "sequential")
    for mode in ("bucketed", "whole"):
        g2, h2 = K.normal_equations(f, index, ptr, r, mode)
        assert np.allclose(g, g2) and np.allclose(h, h2)
    assert np.allclose(K.unpack_lower(K.pack_lower(g), rank), g)
    x = K.solve_rows(g, h, 0.3)
    assert np.allclose(np.einsum("nab,nb->na", g, x) + 0.3 * x, h)
    y = K.sweep_rows(g, h, x, 0.3)
    assert np.allclose(x, y)
    assert np.isfinite(K.solve_rows(g, h, 0.0)).all()


def test_dependency_filter():
    assert independent([("a", "b", 0.9), ("a", "c", 0.1), ("b", "c", 0.2)], ["a", "b", "c"], 0.5) == ["a", "c"]


def test_factorization_machine(spark, small):
    from mfblocks.operators.machine import FactorizationMachine

    rows, r = small
    x = r.select(F.array(F.concat(F.lit("u"), "user"), F.concat(F.lit("i"), "item"), F.concat(F.lit("g"), F.pmod("user", F.lit(3)))).alias("features"), "rating")
    fm = FactorizationMachine(rank=2, epochs=6, rate=0.05)
    model, trace = fm.fit(x)
    assert trace[-1] < trace[0]
    got = fm.predict(model, x)
    assert got.count() == len(rows) and abs(got.agg(F.sqrt(F.avg(F.pow(F.col("rating") - F.col("score"), 2)))).first()[0] - trace[-1]) < 1e-6
    cold = spark.createDataFrame([(["u-none", "i1"], 1.0)], "features array<string>, rating double")
    assert fm.predict(model, cold).first().score is not None


def test_task_report(spark):
    from mfblocks.operators.measures import stages

    spark.range(10_000).selectExpr("id % 7 as k").groupBy("k").count().collect()
    found = stages(spark)
    assert found and all(s["tasks"] >= 1 and s["gc_ms"] >= 0 and s["spread"] >= 1 for s in found)


def test_priority_starves_no_row(spark):
    """Odd ids only: about a tenth of the rest each round, and all of them within some rounds."""
    ids = [2 * i + 1 for i in range(300)]
    a, b = [spark.createDataFrame([(i, x * i) for i in ids], "id long, f0 double") for x in (0.0, 1.0)]
    turns = [{r.id for r in priority(a, b, 0.2, turn).where("why = 'kept alive'").collect()} for turn in range(60)]
    rest = set(ids[:240])
    assert all(5 <= len(t) <= 50 and t <= rest for t in turns) and turns[0] != turns[1]
    assert len(set().union(*turns)) >= 0.95 * len(rest)


@pytest.mark.parametrize("options", [{"arch": "data_parallel"}, {"arch": "broadcast_all"}, {"join": "all_to_all"}])
def test_staleness_is_not_ignored(spark, options):
    with pytest.raises(ValueError, match="staleness"):
        BlockALS(rank=2, max_iter=1, staleness=1, **options).fit(R.example(spark))


def test_machine_takes_lanes_side_by_side(spark):
    """Lanes give what one row after another gives, averaged; a step costs a few operations and not one for each row."""
    import time

    from mfblocks.operators.machine import LANE, FactorizationMachine

    fm, rng = FactorizationMachine(rank=2), np.random.default_rng(5)
    rows = LANE * 12 + 7
    flat = np.column_stack([1 + rng.integers(0, 50, rows), 51 + rng.integers(0, 40, rows)]).ravel()
    w, z, r, n, sums = np.zeros(91), rng.normal(0, 0.1, (91, 2)), rng.normal(size=rows), np.zeros(91, np.int64), np.zeros((3, 91))
    began = time.process_time()
    fm._lanes(flat, np.arange(rows + 1) * 2, r, w, z, 0, 0.02, np.random.default_rng(1), n, sums)
    assert time.process_time() - began < 5 and n[0] == rows and n[1:].sum() == 2 * rows
    want, count, draw = np.zeros((3, 91)), np.zeros(91, np.int64), np.random.default_rng(1)
    for lo in range(0, rows, LANE):
        a, b, met = w.copy(), z.copy(), np.zeros(91, np.int64)
        for j in (lo + draw.permutation(min(LANE, rows - lo))).tolist():
            at = flat[2 * j : 2 * j + 2]
            total = b[at].sum(axis=0)
            e = r[j] - (a[0] + a[at].sum() + 0.5 * (total @ total - (b[at] ** 2).sum()))
            a[0] += 0.02 * e
            a[at] += 0.02 * (e - 0.01 * a[at])
            b[at] += 0.02 * (e * (total - b[at]) - 0.01 * b[at])
            met[at] += 1
            met[0] += 1
        count += met
        want += met * np.vstack([a, b.T])
    assert (n == count).all() and np.allclose(sums[0], want[0]) and np.allclose(sums[1:, 1:], want[1:, 1:])


def test_whole_systems_hold_no_product_of_every_rating():
    import tracemalloc

    rng = np.random.default_rng(3)
    n, k, ratings = 50, 10, 400_000
    dst, f, index, r = rng.integers(0, n, ratings), rng.normal(size=(30, k)), rng.integers(0, 30, ratings), rng.normal(size=ratings)
    dst[:n] = np.arange(n)
    ptr = np.append(0, np.cumsum(np.bincount(dst)))
    tracemalloc.start()
    g, h = K.normal_equations(f, index, ptr, r, "whole", dst, limit=1 << 20)
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    order = np.argsort(dst, kind="stable")
    g2, h2 = K.normal_equations(f, index[order], ptr, r[order], "sequential")
    assert np.allclose(g, g2) and np.allclose(h, h2) and most < 8 * ratings * k


def test_sgd_rounds_equal_single_steps():
    """Rounds share no row: taken at once they give what single steps in that order give, repeated pairs included."""
    import time

    rng = np.random.default_rng(7)
    nu, ni, k = 40, 30, 3
    users, items = (x.ravel() for x in np.meshgrid(np.arange(nu), np.arange(ni), indexing="ij"))
    users, items = np.append(users, [3, 3]), np.append(items, [5, 5])
    r, u, v = rng.normal(size=len(users)), rng.normal(size=(nu, k)), rng.normal(size=(ni, k))
    du, dv = np.bincount(users), np.bincount(items)
    a, b = u.copy(), v.copy()
    K.sgd_cell(a, b, users, items, r, 0.02, 0.05, du, dv, 9)
    draw = np.random.default_rng(9)
    turn = (draw.permutation(nu)[users] + draw.permutation(nu)[items]) % nu
    turn[-2:] += [nu, 2 * nu]
    for j in np.lexsort((users, turn)).tolist():
        x, y = u[users[j]].copy(), v[items[j]].copy()
        e = r[j] - x @ y
        u[users[j]] += 0.02 * (e * y - 0.05 / du[users[j]] * x)
        v[items[j]] += 0.02 * (e * x - 0.05 / dv[items[j]] * y)
    assert np.allclose(a, u) and np.allclose(b, v)
    users, items = (x.ravel() for x in np.meshgrid(np.arange(900), np.arange(900), indexing="ij"))
    began = time.process_time()
    K.sgd_cell(np.ones((900, 2)), np.ones((900, 2)), users, items, np.ones(len(users)), 0.01, 0.05, np.full(900, 900), np.full(900, 900), 1)
    assert time.process_time() - began < 2


def test_similar_items_meet_few_packs(spark, monkeypatch):
    """Answers as by brute force, with copies and items without direction; of all packs' pairs few are met."""
    from mfblocks.operators import predict as P

    rng = np.random.default_rng(3)
    f = rng.normal(size=(700, 3))
    f[100:120], f[300] = 2.0 * f[5], 0.0
    monkeypatch.setattr(P, "NEAR", 16)
    items = spark.createDataFrame([(i * 3, x.tolist()) for i, x in enumerate(f)], "id long, f array<double>").repartition(5)
    got = {}
    for r in similar_items(items, 4).collect():
        got.setdefault(r.user, []).append((r.rank, r.item, r.score))
    keep = np.array([i for i in range(700) if i != 300])
    unit = f[keep] / np.sqrt((f[keep] ** 2).sum(axis=1))[:, None]
    s = np.round(unit @ unit.T, 12)
    np.fill_diagonal(s, -9)
    assert set(got) == {int(i) * 3 for i in keep}
    for a, i in enumerate(keep.tolist()):
        order = np.lexsort((keep, -s[a]))[:4]
        mine = sorted(got[i * 3])
        assert [x for x, _, _ in mine] == [1, 2, 3, 4] and [x for _, x, _ in mine] == [int(keep[j]) * 3 for j in order]
        assert np.allclose([x for _, _, x in mine], s[a][order], atol=1e-9)
    monkeypatch.setattr(P, "MOST_PACKS", 3)  # no list of bounds: all meet all
    every = {(r.user, r.rank, r.item, r.score) for r in similar_items(items, 4).collect()}
    assert every == {(u, *x) for u, rows in got.items() for x in rows}


def test_inbox_rounds_are_the_engines_in_a_task_a_block(spark, tiny, monkeypatch):
    from mfblocks import workloads as W
    from mfblocks.operators import inbox
    from mfblocks.sources import ratings as R

    monkeypatch.setattr(inbox, "SWEEP", 1 << 12)
    r = R.bought(spark, tiny).where("user % 4 = 0")
    odd = spark.createDataFrame([(4, 5, float("nan")), (None, 5, 1.0), (4, None, 1.0), (4, 6, None)], r.select(*[r[c].cast(t).alias(c) for c, t in (("user", "long"), ("item", "long"), ("rating", "double"))]).schema)
    for ratings, rank in ((r.unionAll(r.where("item < 50")), 12), (r.unionAll(odd), 60)):
        ratings = ratings.localCheckpoint()
        laid = inbox.lay(ratings, rank)
        for solver in ("exact", "ccd"):
            mine, theirs = inbox.trace(laid, rank, solver, most=2), W.to_the_stop(ratings, rank, most=2, solver=solver)
            assert [x[0] for x in mine] == [x[0] for x in theirs]
            np.testing.assert_allclose([x[2] for x in mine], [x[2] for x in theirs], rtol=1e-7)
        laid.drop()
    one = spark.range(1).coalesce(1).mapInArrow(lambda batches: batches, "id long")
    assert inbox._apart([one, one, one]).rdd.getNumPartitions() == 5
