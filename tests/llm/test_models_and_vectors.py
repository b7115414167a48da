"""Classifiers on held-out labels, vector searches against brute force, the pipeline against plain versions."""

import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from mfblocks.llm import linear, quality, shared, toxicity, vectors

from . import brute
from .conftest import SCHEMA, words

D = "/root/testdata/sf0.1"


def auc(pairs):
    pairs = sorted(pairs)
    rank = {}
    for i, (s, _) in enumerate(pairs):
        rank.setdefault(s, []).append(i + 1)
    ones = [np.mean(rank[s]) for s, y in pairs if y]
    n1, n0 = len(ones), len(pairs) - len(ones)
    return (sum(ones) - n1 * (n1 + 1) / 2) / (n1 * n0)


@pytest.mark.parametrize("kind", ["toxic", "quality"])
def test_held_out(spark, kind):
    docs, labels = spark.read.parquet(f"{D}/documents.parquet"), spark.read.parquet(f"{D}/labels.parquet")
    scored = (toxicity.score_toxicity if kind == "toxic" else quality.score_quality)(docs, labels)
    assert scored.count() == docs.count()
    rows = scored.join(labels, "doc_id").where("held_out").collect()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) and 0 <= r.score <= 1 for r in rows)
    assert auc([(r.score, r[kind]) for r in rows]) > (0.95 if kind == "toxic" else 0.99)
    wrong = [r for r in rows if r.predicted != r[kind]]
    assert len(wrong) < 0.03 * len(rows)


@pytest.mark.parametrize("score", [toxicity.score_toxicity, quality.score_quality])
def test_classifier_edges(spark, empty, score):
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert score(empty, none).collect() == []
    odd = spark.createDataFrame([(None, None, 0.3), (1, "", 0.1), (1, "", 0.1), (2, "x " * 9, 1.0)], "doc_id long, text string, score double")
    got = score(odd, none).collect()
    assert len(got) == 4 and all(0 <= r.score <= 1 for r in got)
    some = spark.createDataFrame([(1, 1, 1), (2, 0, 0), (2, None, None), (None, 1, 1), (77, 1, 0)], "doc_id long, quality int, toxic int")
    assert len(score(odd, some).collect()) == 4


def test_labels_of_held_out_rows_change_nothing(spark):
    rng = random.Random(4)
    docs = spark.createDataFrame([(i, words(rng, 40) + (" vile scoundrel" if i % 3 == 0 else "")) for i in range(150)], "doc_id long, text string")
    real = [(i, int(i % 3 > 0), int(i % 3 == 0)) for i in range(150)]
    flip = [(i, 1 - q, 1 - t) if zlib.crc32(str(i).encode()) % 5 == 0 else (i, q, t) for i, q, t in real]
    for score in (toxicity.score_toxicity, quality.score_quality):
        a, b = [{r.doc_id: r.score for r in score(docs, spark.createDataFrame(x, "doc_id long, quality int, toxic int")).collect()} for x in (real, flip)]
        assert a == b


def test_a_key_of_most_rows_is_learned_from_once(spark):
    rng = random.Random(5)
    once = [(i, words(rng, 40) + (" vile scoundrel" if i % 3 == 0 else "")) for i in range(120)]
    labels = spark.createDataFrame([(i, int(i % 3 > 0), int(i % 3 == 0)) for i in range(120)], "doc_id long, quality int, toxic int")
    hot = next(i for i in range(0, 120, 3) if zlib.crc32(str(i).encode()) % 5)
    many = spark.createDataFrame(once + [once[hot]] * 400, "doc_id long, text string").repartition(7)
    a, b = [{r.doc_id: r.score for r in quality.score_quality(d, labels).collect()} for d in (spark.createDataFrame(once, many.schema), many)]
    assert a == b
    scored = toxicity.score_toxicity(many, labels).collect()
    assert len(scored) == 520 and sum(r.predicted != (r.doc_id % 3 == 0) for r in scored) < 10


def test_leader_learns():
    rng = np.random.default_rng(0)
    m = linear.FollowTheLeader(10, l1=0.1)
    for _ in range(400):
        at = np.unique(rng.integers(0, 10, 4))
        m.learn(at, np.ones(len(at)), float(3 in at))
    w = m.weights()
    assert w[3] > 1 and w[3] > w.max(where=np.arange(10) != 3, initial=-9) + 0.5


def test_label_model_shares_votes():
    """Two voters that always fire together count once."""
    m = toxicity.LabelModel(np.array([0.5, 0.5, 0.5]), np.array([0.01, 0.01, 0.01]), 0.1)
    fired = np.random.default_rng(0).random((4000, 2)) < 0.5
    v = np.column_stack([fired[:, 0], fired[:, 0], fired[:, 1], np.ones(4000)]).astype(float)
    w = m._shared(v.T @ v, 4000.0)
    assert abs(w[0] - 0.5) < 0.05 and w[2] == 1


def by_plain_em(patterns, p1, p0, share, rounds, labelled=100.0):
    """Expectation-maximisation without correlations, over lists."""
    first = (p1.copy(), p0.copy(), share)
    v = len(p1)
    for _ in range(rounds):
        n, fires = np.zeros(2), np.zeros((2, v))
        for mask, count in patterns:
            bits = np.array([mask >> j & 1 for j in range(v)], float)
            logit = np.log(share / (1 - share)) + (bits * np.log(p1 / p0) + (1 - bits) * np.log((1 - p1) / (1 - p0))).sum()
            p = 1 / (1 + np.exp(-logit))
            n += count * (1 - p), count * p
            fires += np.outer([count * (1 - p), count * p], bits)
        a1, a0 = 1 + labelled * first[2], 1 + labelled * (1 - first[2])
        p1, p0 = (fires[1] + a1 * first[0]) / (n[1] + a1), (fires[0] + a0 * first[1]) / (n[0] + a0)
        share = (n[1] + a1) / (n.sum() + a1 + a0)
    return p1, p0, share


def planted_votes(copies):
    """Counts of vote masks of 60,000 rows, a fifth toxic: voters 0, 2, 3 on their own; 1 repeats 0 in ``copies`` of all rows, else fires by itself."""
    rng = np.random.default_rng(5)
    n = 60_000
    toxic = rng.random(n) < 0.2
    fire = lambda a, b: rng.random(n) < np.where(toxic, a, b)
    v0, v2, v3 = fire(0.6, 0.1), fire(0.6, 0.05), fire(0.5, 0.03)
    v1 = np.where(rng.random(n) < copies, v0, fire(0.6, 0.1))
    mask = v0 * 1 + v1 * 2 + v2 * 4 + v3 * 8
    return toxic, mask, Counter(mask.tolist())


def test_label_model_is_plain_em_without_pairs(spark, monkeypatch):
    monkeypatch.setattr(toxicity, "PAIR_EVIDENCE", 1e18)
    _, mask, counts = planted_votes(0.0)
    start = np.array([0.5, 0.5, 0.5, 0.5]), np.array([0.1, 0.1, 0.1, 0.1]), 0.25
    m = toxicity.LabelModel(*[x.copy() if isinstance(x, np.ndarray) else x for x in start]).fit(spark.createDataFrame(list(counts.items()), "mask long, n long"), rounds=8)
    p1, p0, share = by_plain_em(counts.items(), *start, 8)
    assert np.allclose(m.p1, p1, atol=1e-9) and np.allclose(m.p0, p0, atol=1e-9) and abs(m.share - share) < 1e-9


def test_label_model_estimates_planted_correlations(spark):
    """One voter repeats another in nine rows of ten: the pair is found, its rates too, and the two count less than double."""
    toxic, mask, counts = planted_votes(0.9)
    rates = np.array([0.6, 0.6, 0.6, 0.5]), np.array([0.1, 0.1, 0.05, 0.03]), 0.2
    m = toxicity.LabelModel(*rates).fit(spark.createDataFrame(list(counts.items()), "mask long, n long"), rounds=12)
    assert frozenset((0, 1)) in {frozenset((j, int(p))) for j, p in enumerate(m.parent) if p >= 0}
    child = next(j for j in (0, 1) if m.parent[j] == 1 - j)
    assert abs(m.given[1, 1, child] - 0.96) < 0.06 and m.given[0, 1, child] > 4 * m.p0[child]
    plain = toxicity.LabelModel(*by_plain_em(counts.items(), *rates, 12))
    for pattern in (3, 1, 2):
        truth, found = toxic[mask == pattern].mean(), [x.posterior(np.array([pattern], np.uint64))[0] for x in (m, plain)]
        assert abs(found[0] - truth) < abs(found[1] - truth)


def test_scaling_finds_the_likelihood():
    rng = np.random.default_rng(2)
    x = rng.normal(size=20_000) * 3
    y = (rng.random(len(x)) < 1 / (1 + np.exp(-(0.5 * x + 2)))).astype(float)
    a, b = toxicity.scaling(x, y)
    assert abs(a - 0.5) < 0.05 and abs(b - 2) < 0.1
    a, b = toxicity.scaling(np.array([-9.0, -8.0, -4.0, -3.0]), np.array([0.0, 0.0, 1.0, 1.0]))
    assert a > 0 and a * -8 + b < 0 < a * -4 + b


def test_leader_matches_plain_updates():
    """The regularised leader against the update rule written out weight by weight."""
    rng = np.random.default_rng(1)
    alpha, l1 = 0.1, 0.5
    m = linear.FollowTheLeader(12, alpha=alpha, l1=l1)
    rows = [(np.unique(rng.integers(0, 12, 5)), float(rng.random() < 0.4)) for _ in range(300)]
    beta, l2 = m.beta, m.l2
    z, n = [0.0] * 12, [0.0] * 12
    weight = lambda i: 0.0 if abs(z[i]) <= l1 else -(z[i] - np.sign(z[i]) * l1) / ((beta + n[i] ** 0.5) / alpha + l2)
    for at, y in rows:
        m.learn(at, np.ones(len(at)), y)
        w = {int(i): weight(int(i)) for i in at}
        g = 1 / (1 + np.exp(-sum(w.values()))) - y
        for i, x in w.items():
            step = ((n[i] + g * g) ** 0.5 - n[i] ** 0.5) / alpha
            z[i] += g - step * x
            n[i] += g * g
    assert np.allclose(m.weights(), [weight(i) for i in range(12)], atol=1e-9)


# vectors -----------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def table(spark):
    rng = np.random.default_rng(2)
    x = rng.normal(size=(600, 16))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    rows = [(i, [float(np.float32(v)) for v in x[i]]) for i in range(500)] + [(i, [float(np.float32(v)) for v in x[7]]) for i in range(500, 560)]
    rows += [(600, None), (620, [None] + [0.0] * 15), (640, [float("nan")] * 16), (660, [float("inf")] * 16), (680, [0.0] * 16), (700, [0.5, 0.25])]
    return rows, spark.createDataFrame(rows, "vec_id long, embedding array<float>").repartition(4)


def good(rows, zeros):
    out = {}
    for i, v in rows:
        if v and all(x is not None and np.isfinite(x) for x in v) and (zeros or any(v)):
            out[i] = np.array([float(np.float32(x)) for x in v] + [0.0] * (16 - len(v)))
    return out


@pytest.mark.parametrize("block", [8192, 100])
def test_exact_search(table, block):
    rows, df = table
    x = {i: np.floor(256 * v).astype(int) for i, v in good(rows, True).items()}
    got = defaultdict(list)
    for r in sorted(vectors.exact_search(df, k=5, every=10, block_rows=block).collect(), key=lambda r: (r.query_id, r["rank"])):
        got[r.query_id].append((r["rank"], r.vec_id, r.score))
    assert set(got) == {i for i in x if i % 10 == 0}
    for q, found in got.items():
        want = sorted((-int(x[q] @ x[i]), i) for i in x if i != q)[:5]
        assert found == [(k + 1, i, -s) for k, (s, i) in enumerate(want)]


@given(st.integers(0, 2**31), st.integers(1, 60), st.integers(1, 5))
@settings(max_examples=60, deadline=None)
def test_impact_order_loses_nothing(seed, n, k):
    rng = np.random.default_rng(seed)
    x, q = np.floor(rng.normal(scale=60, size=(n, 8))), np.floor(rng.normal(scale=60, size=(3, 8)))
    may, share = vectors.impact_top(q, x, k)
    assert 0 <= share <= 1
    for j in range(3):
        s = x @ q[j]
        kth = np.sort(s)[::-1][min(k, n) - 1]
        assert set(np.flatnonzero(s >= kth)) <= set(may[j].tolist())


def test_impact_order_stops_early():
    rng = np.random.default_rng(0)
    x = np.floor(rng.normal(scale=2, size=(4000, 32)))
    x[:40, :3] += 250
    q = np.zeros((2, 32))
    q[:, :3] = 200
    may, share = vectors.impact_top(q, x, 3)
    assert share < 0.5 and max(map(len, may)) <= 4 * 3 + 16 + 40


@pytest.mark.parametrize("block", [8192, 64])
def test_approximate_search(table, block):
    rows, df = table
    x = good(rows, False)
    got = defaultdict(list)
    for r in sorted(vectors.approximate_search(df, k=20, every=20, block_rows=block).collect(), key=lambda r: (r.query_id, r["rank"])):
        got[r.query_id].append((r["rank"], r.vec_id, r.score))
    assert set(got) == {i for i in x if i % 20 == 0}
    hits = []
    for q, found in got.items():
        want = sorted((-float(x[q] @ x[i]), i) for i in x if i != q)[:20]
        hits.append(len({i for _, i in want} & {i for _, i, _ in found}) / 20)
        assert [r for r, _, _ in found] == list(range(1, 21))
        assert all(abs(s - float(x[q] @ x[i])) < 1e-12 for _, i, s in found)
        assert found == sorted(found, key=lambda f: (-f[2], f[1]))
    assert np.mean(hits) >= 0.9


def test_search_edges(spark):
    none = spark.createDataFrame([], "vec_id long, embedding array<float>")
    one = spark.createDataFrame([(0, [1.0, 0.0]), (0, [0.5, 0.0]), (None, [1.0, 1.0])], "vec_id long, embedding array<float>")
    for search in (vectors.exact_search, vectors.approximate_search):
        assert search(none).collect() == []
        assert search(one).collect() == []
    two = spark.createDataFrame([(0, [1.0, 0.0], 9), (1, [0.5, 0.0], 9)], "vec_id long, embedding array<float>, score int")
    assert [(r.query_id, r.vec_id, r.score) for r in vectors.exact_search(two).collect()] == [(0, 1, 256 * 128)]
    assert [(r.query_id, r.vec_id, r.score) for r in vectors.approximate_search(two).collect()] == [(0, 1, 0.5)]


# sketches and the pipeline -----------------------------------------------------------------


def test_bitmap_has_no_false_negatives(spark):
    held = shared.bitmap(spark.range(0, 5000, 3).selectExpr("id * 7919 as h"), "h", bits=18)
    ids = np.arange(0, 5000, 3) * 7919
    assert shared.has_bits(held, ids).all()
    assert shared.has_bits(held, np.arange(10**9, 10**9 + 1000)).mean() < 0.1


def test_pipeline_stages(spark, tmp_path):
    """Each stage against what it got: the classifier's rejects, groups, first copies, budgets, tokens."""
    import corpus_pipeline as P

    rng = random.Random(8)
    passage = words(rng, 50)
    rows = []
    for i in range(200):
        t = words(rng, rng.randint(20, 120))
        if i % 9 == 0:
            t += " vile scoundrel filth"
        elif i % 10 == 1:
            t += " " + passage
        rows.append([i, t, "en", "ab"[i % 2], len(t)])
    for i in range(2, 40, 8):
        rows[i + 1][1] = rows[i][1]
    spark.createDataFrame([tuple(r) for r in rows], SCHEMA).write.parquet(f"{tmp_path}/documents.parquet")
    toxic = {r[0] for r in rows if "scoundrel" in r[1]}
    spark.createDataFrame([(i, 1, int(i in toxic)) for i in range(160)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    kept = {}
    for name, stage in P.STAGES:
        out = stage(spark, docs, str(tmp_path))
        out.write.parquet(f"{tmp_path}/{name}")
        before, docs = docs, spark.read.parquet(f"{tmp_path}/{name}")
        kept[name] = (before, docs)
        if name != "packing":
            assert docs.columns == before.columns
    text = lambda df: [(r.doc_id, r.text) for r in df.collect()]
    before, after = kept["toxicity"]
    assert {d for d, _ in text(after)} == {i for i in range(200) if i not in toxic}
    before, after = kept["ngram_jaccard"]
    assert sorted(d for d, _ in text(after)) == sorted(d for d, n, c in brute.components(text(before)) if d == c)
    before, after = kept["suffix_dedup"]
    assert dict(text(after)) == brute.first_kept(text(before))
    before, after = kept["mixing"]
    times = Counter(d for d, _ in text(after))
    assert set(text(after)) <= set(text(before)) and max(times.values()) == 2
    size = lambda df: sum(len(brute.WORD.findall(t)) for _, t in text(df))
    assert abs(size(after) - 1.5 * size(before)) < 10
    before, after = kept["packing"]
    assert after.where("start = 0").count() == before.count()
    assert P.run(spark, str(tmp_path)).count() == after.count()


CLASHES = ["_id", "__id", "_class", "_doc", "_of", "_n", "component", "_component", "head", "_head", "marks", "_marks", "copies", "_copies", "_mix_row", "_mix_doc", "no_source", "_no_source", "source_key", "size", "_size", "_order", "order", "target", "whole", "take", "last", "_last", "tied", "row", "part", "at", "c", "start", "score", "label", "key", "check", "id", "doc", "ids", "tokens", "before", "part_start", "predicted", "held_out", "mask"]


def test_pipeline_stages_keep_clashing_columns(spark, tmp_path):
    """Extra columns named like any that the stages make for themselves stay as they are, strings and numbers alike."""
    import corpus_pipeline as P

    rng = random.Random(4)
    passage = words(rng, 60)
    texts = [words(rng, rng.randint(20, 60)) + (" vile scoundrel filth" if i % 9 == 0 else " " + passage if i % 5 == 0 else "") for i in range(60)]
    texts[11] = texts[10] = words(rng, 50)
    texts[20] = None
    rows = [(i, t, "en", ("a", "b", None)[i % 3], 1, *[f"{c}{i}" if j % 2 else i for j, c in enumerate(CLASHES)]) for i, t in enumerate(texts)]
    schema = SCHEMA + "".join(f", `{c}` {'string' if j % 2 else 'long'}" for j, c in enumerate(CLASHES))
    spark.createDataFrame([(i, 1, int(i % 9 == 0)) for i in range(50)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    docs = spark.createDataFrame(rows, schema)
    docs.write.parquet(f"{tmp_path}/documents")
    docs = spark.read.parquet(f"{tmp_path}/documents")
    plain = docs.select(*docs.columns[:5])
    want = {r[0]: r[5:] for r in rows}
    for name, stage in P.STAGES:
        ours, theirs = stage(spark, docs, str(tmp_path)), stage(spark, plain, str(tmp_path))
        if name == "packing":
            assert ours.count() == theirs.count()
            break
        assert ours.columns == docs.columns
        ours.write.parquet(f"{tmp_path}/{name}")
        theirs.write.parquet(f"{tmp_path}/plain-{name}")
        docs, plain = spark.read.parquet(f"{tmp_path}/{name}"), spark.read.parquet(f"{tmp_path}/plain-{name}")
        got = docs.collect()
        assert Counter((r[0], r[1]) for r in got) == Counter((r[0], r[1]) for r in plain.collect()) and got
        assert all(tuple(r)[5:] == want[r[0]] for r in got)
