"""Jaccard join, suffix dedup, mixing, sharding and packing against plain versions and laws."""

import math
import pathlib
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from mfblocks.llm import jaccard, mixing, packing, sharding, suffix, textbytes, token_counts
from mfblocks.llm.components import connected_components

from . import brute
from .conftest import SCHEMA, words


def rows_of(df, *columns):
    return sorted(tuple(r[c] for c in columns) for r in df.collect())


# jaccard -----------------------------------------------------------------------------------


def test_jaccard_components(docs, corpus):
    got = rows_of(jaccard.near_duplicates(docs), "doc_id", "n_shingles", "component_id")
    assert got == sorted(brute.components([r[:2] for r in corpus]))


def test_jaccard_long_lists_are_dealt(docs, corpus, monkeypatch):
    """With every list taken for a long one the components stay the same."""
    monkeypatch.setattr(jaccard, "LIST_ROWS", 1)
    monkeypatch.setattr(jaccard, "SHORT_LIST", 2)
    got = rows_of(jaccard.near_duplicates(docs), "doc_id", "n_shingles", "component_id")
    assert got == sorted(brute.components([r[:2] for r in corpus]))


def test_jaccard_large_components_are_dealt(docs, corpus, monkeypatch):
    """Components of over 100 shingles go to several places, and what isn't connected there to several more."""
    monkeypatch.setattr(jaccard, "PLACE_SHINGLES", 100)
    monkeypatch.setattr(jaccard, "PIVOTS", 2)
    monkeypatch.setattr(jaccard, "can_link", lambda n1, n2, common, percent=80: n1 > 0)  # larger candidate components
    got = rows_of(jaccard.near_duplicates(docs), "doc_id", "n_shingles", "component_id")
    assert got == sorted(brute.components([r[:2] for r in corpus]))


def test_jaccard_edges(spark, docs, empty):
    assert jaccard.near_duplicates(empty).collect() == []
    odd = spark.createDataFrame([(None, "a b c d e f", 1), (None, "a b c d e f", 2), (3, "a b c d e f", 3), (3, "a b c d e f", 4), (9, "A b c d e f", 5), (4, None, 6)], "doc_id long, text string, key long")
    assert Counter((r.doc_id, r.component_id) for r in jaccard.near_duplicates(odd).collect()) == Counter({(None, None): 2, (3, 3): 2, (9, 3): 1, (4, 4): 1})
    kept = jaccard.one_of_each_group(odd)
    assert kept.columns == odd.columns
    assert Counter(r.doc_id for r in kept.collect()) == Counter({None: 2, 3: 1, 4: 1})


def test_one_of_each_group(docs, corpus):
    want = sorted(d for d, n, c in brute.components([r[:2] for r in corpus]) if d == c)
    kept = jaccard.one_of_each_group(docs)
    assert sorted(r.doc_id for r in kept.collect()) == want
    by_id = {r[0]: r for r in corpus}
    assert all(tuple(r) == by_id[r.doc_id] for r in kept.collect())


@pytest.mark.parametrize("place", [None, 60])
def test_one_of_each_group_with_a_shared_key(spark, monkeypatch, place):
    """Near copies that share one doc_id are one group; other texts with that doc_id are not."""
    if place:
        monkeypatch.setattr(jaccard, "PLACE_SHINGLES", place)
    rng = random.Random(5)
    base, other = [[f"w{rng.randrange(10**6)}" for _ in range(60)] for _ in range(2)]
    near = lambda words, i: " ".join([*words[:-1], f"end{i}"])
    rows = [(1, near(base, i)) for i in range(5)] + [(1, near(other, i)) for i in range(3)] + [(7, near(base, 9)), (1, near(base, 2)), (1, "quite another text with words of its own")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    kept = [(r.doc_id, r.text.split(" ")[0]) for r in jaccard.one_of_each_group(docs).collect()]
    assert sorted(kept) == sorted([(1, base[0]), (1, other[0]), (1, "quite")])


@given(st.lists(st.lists(st.integers(0, 14), min_size=1, max_size=14), min_size=1, max_size=25), st.sampled_from([50, 80, 90]))
@settings(max_examples=150, deadline=None)
def test_join_sets_is_exact(lists, percent):
    sets = [np.unique(np.array(x, np.uint64) * np.uint64(0x9E3779B97F4A7C15)) for x in lists]
    root, _ = jaccard.join_sets(sets, percent)
    parent = list(range(len(sets)))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    plain = [set(x.tolist()) for x in sets]
    for i in range(len(sets)):
        for j in range(i):
            both = len(plain[i] & plain[j])
            if 100 * both >= percent * len(plain[i] | plain[j]):
                parent[find(i)] = find(j)
    for i in range(len(sets)):
        for j in range(i):
            assert (root[i] == root[j]) == (find(i) == find(j))


def test_join_sets_skips_work():
    rng = np.random.default_rng(1)
    base = np.unique(rng.integers(0, 1 << 60, 300).astype(np.uint64))
    sets = [np.unique(np.concatenate([np.delete(base, rng.integers(0, 290, 3)), rng.integers(0, 1 << 60, 3).astype(np.uint64)])) for _ in range(400)]
    root, work = jaccard.join_sets(sets)
    assert len(set(root.tolist())) == 1 and work["counted"] < 2 * len(sets)


@given(st.lists(st.tuples(st.integers(0, 30), st.integers(0, 30)), max_size=40))
@settings(max_examples=5, deadline=None)
def test_components(spark, pairs):
    got = {r.node: r.root for r in connected_components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    parent = {x: x for p in pairs if p[0] != p[1] for x in p}

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for a, b in pairs:
        if a != b:
            x, y = sorted((find(a), find(b)))
            parent[y] = x
    assert got == {x: find(x) for x in parent}


def test_components_of_a_path(spark):
    n = 300
    order = random.Random(1).sample(range(n), n)
    got = connected_components(spark.createDataFrame(list(zip(order[:-1], order[1:], strict=True)), "a long, b long"))
    assert {r.root for r in got.collect()} == {0} and got.count() == n


# suffix ------------------------------------------------------------------------------------


def test_repeated_bytes(docs, corpus):
    got = rows_of(suffix.repeated_bytes(docs), "doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")
    assert got == sorted(brute.repeated([r[:2] for r in corpus]))


def test_repeated_bytes_by_window(docs, corpus, monkeypatch):
    monkeypatch.setattr(suffix, "HOT", 1)
    got = rows_of(suffix.repeated_bytes(docs), "doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")
    assert got == sorted(brute.repeated([r[:2] for r in corpus]))


@pytest.mark.parametrize("hot", [4096, 1])
def test_first_copy_stays(docs, corpus, monkeypatch, hot):
    monkeypatch.setattr(suffix, "HOT", hot)
    out = suffix.without_later_copies(docs)
    assert out.columns == docs.columns
    got = {r.doc_id: r.text for r in out.collect()}
    want = brute.first_kept([r[:2] for r in corpus])
    assert got.pop(0) is None and want.pop(0) == ""
    assert got == want


@pytest.mark.parametrize("hot", [4096, 1])
def test_documents_of_one_key_keep_one_copy(spark, monkeypatch, hot):
    """Of texts that share a doc_id, or have none, each is a document of its own."""
    monkeypatch.setattr(suffix, "HOT", hot)
    rng = random.Random(8)
    passage = words(rng, 80)
    texts = [words(rng, 30) + " " + passage + " " + words(rng, 30) for _ in range(9)]
    rows = [(None if i % 3 == 0 else 4, t) for i, t in enumerate(texts)]
    out = [r.text for r in suffix.without_later_copies(spark.createDataFrame(rows, "doc_id long, text string").repartition(4)).collect()]
    assert len(out) == 9 and sum(passage in t for t in out) == 1
    assert all(t in texts or len(t.encode()) <= 400 + 30 * 18 for t in out)
    found = suffix.repeated_bytes(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert all(r.n_spans == 1 and r.n_removed >= len(passage.encode()) for r in found)


def test_suffix_edges(spark, empty):
    assert suffix.repeated_bytes(empty).collect() == []
    x = "ab" * 150
    odd = spark.createDataFrame([(None, x, 1), (None, None, 2), (5, x, 3), (5, x, 4)], "doc_id long, text string, key long")
    assert Counter((r.doc_id, r.n_bytes, r.n_removed) for r in suffix.repeated_bytes(odd).collect()) == Counter({(None, 300, 300): 1, (None, 0, 0): 1, (5, 300, 300): 2})


@given(st.binary(min_size=0, max_size=120).map(lambda b: bytes(x % 3 for x in b)), st.sampled_from([9, 12, 16]))
@settings(max_examples=80, deadline=None)
def test_longest_previous_factor(data, depth):
    n = len(data) - depth + 1
    if n <= 0:
        return
    order, lcp = suffix.suffix_order(np.frombuffer(data, np.uint8), np.arange(n), depth)
    assert [data[i : i + depth] for i in order] == sorted(data[i : i + depth] for i in range(n))
    common = lambda i, j: next((t for t in range(depth) if data[i + t] != data[j + t]), depth)
    got = suffix.previous_factor(order, lcp, 1)
    for i in range(n):
        assert got.get(i, 0) == max((common(i, j) for j in range(i)), default=0)


@given(st.binary(min_size=0, max_size=150).map(lambda b: bytes(x % 2 for x in b)), st.sampled_from([8, 9, 13, 30]), st.booleans())
@settings(max_examples=120, deadline=None)
def test_factors_name_a_source_and_mark_repeats(data, depth, later):
    n = len(data) - depth + 1
    if n <= 0:
        return
    array, starts = np.frombuffer(data, np.uint8), np.arange(n)
    order, lcp = suffix.suffix_order(array, starts, depth)
    factor, source = suffix.longest_previous(order, lcp)
    for i, f, s in zip(order.tolist(), factor.tolist(), source.tolist(), strict=True):
        assert (f == 0 and s == -1) or (s < i and data[i : i + f] == data[s : s + f])
    windows = [data[i : i + depth] for i in range(n)]
    want = [windows.count(w) > 1 if later else w in windows[:i] for i, w in enumerate(windows)]
    assert suffix.repeated_windows(array, starts, depth, later).tolist() == want


def test_equal_windows_have_equal_anchors():
    rng = random.Random(2)
    shared = bytes(rng.choice(b"ab ") for _ in range(500))
    a, b = b"q" * 37 + shared + b"z" * 250, b"kj" * 150 + shared
    data = np.frombuffer(a + b, np.uint8)
    r = suffix.runs(data, np.array([0, len(a), len(a) + len(b)]))
    at = {}
    for place, first, last, gram in zip(*(r[c].tolist() for c in ("place", "first", "last", "gram")), strict=True):
        for w in range(first, last + 1):
            at[w] = (place - w, gram)
    for i in range(len(shared) - 200 + 1):
        assert at[37 + i] == at[len(a) + 300 + i]
    assert len(at) == len(a) - 199 + len(b) - 199


# mixing ------------------------------------------------------------------------------------


def want_targets(sizes, weights=(3, 1, 2), share=1.5, cap=2.0):
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    w = {s: weights[i % 3] for i, s in enumerate(names)}
    open_, target, left = set(names), {}, share * sum(sizes.values())
    while open_:
        over = {s for s in open_ if left * w[s] / sum(w[t] for t in open_) > cap * sizes[s]}
        if not over:
            target |= {s: left * w[s] / sum(w[t] for t in open_) for s in open_}
            break
        for s in over:
            target[s] = cap * sizes[s]
            left -= target[s]
        open_ -= over
    return target


def test_mix(docs, corpus):
    got = mixing.mix(docs).collect()
    sizes = defaultdict(int)
    for _, t, _, s, _ in corpus:
        sizes[s] += len(brute.WORD.findall(t or ""))
    want = want_targets(sizes)
    assert sorted(r.doc_id for r in got) == [r[0] for r in corpus]
    taken = defaultdict(int)
    for r in got:
        assert r.source_size == sizes[r.source] and math.isclose(r.target, want[r.source], rel_tol=1e-9)
        assert 0 <= r.copies <= 2
        taken[r.source] += r.copies * r["size"]
    for s in sizes:
        assert abs(taken[s] - want[s]) <= 1
    again = {r.doc_id: r.copies for r in mixing.mix(docs.repartition(3)).collect()}
    assert again == {r.doc_id: r.copies for r in got}


def test_mixed_documents_repeat(docs):
    plan = {r.doc_id: r.copies for r in mixing.mix(docs).collect()}
    out = mixing.mixed_documents(docs)
    assert out.columns == docs.columns
    assert Counter(r.doc_id for r in out.collect()) == Counter({d: c for d, c in plan.items() if c})


def test_mix_edges(spark, empty):
    assert mixing.mix(empty).collect() == []
    odd = spark.createDataFrame([(1, None, None), (2, " ", "a"), (3, "", None)], "doc_id long, text string, source string")
    assert all(r.copies * r["size"] == 0 and r.target == 0 for r in mixing.mix(odd).collect())
    same = spark.createDataFrame([(1, "a b", "s")] * 10 + [(2, "a b c", "t")], "doc_id long, text string, source string")
    assert sum(r.copies * r["size"] for r in mixing.mix(same).collect()) >= 32


@given(st.lists(st.tuples(st.integers(0, 40), st.integers(1, 6)), min_size=1, max_size=8, unique_by=lambda x: x[0]), st.floats(0, 1.2))
@settings(max_examples=150, deadline=None)
def test_fit_lengths_reaches_the_best_sum(hist, share):
    sizes, counts = np.array([h[0] for h in hist]), np.array([h[1] for h in hist])
    total = int((sizes * counts).sum())
    budget = share * total
    take = mixing.fit_lengths(sizes, counts, budget)
    assert (take >= 0).all() and (take <= counts).all() and (sizes * take).sum() <= max(budget, 0) + 1e-9
    base = np.where(sizes > 0, (counts * min(1.0, budget / total if total else 0)).astype(int), 0) if budget < total else counts
    reach = {int((sizes * base).sum())}
    for s, c, b in zip(sizes.tolist(), counts.tolist(), base.tolist(), strict=True):
        reach = {r + s * k for r in reach for k in range(c - b + 1)} if s else reach
    assert int((sizes * take).sum()) == max(r for r in reach if r <= budget + 1e-9)


def test_fit_lengths_is_bounded():
    sizes = np.arange(1, 3001)
    take = mixing.fit_lengths(sizes, np.full(3000, 100_000), 123_456_789_012.0)
    assert int((sizes * take).sum()) == 123_456_789_012


@pytest.mark.parametrize("n,top,share", [(5000, 200_000, 0.5), (900, 300_000, 0.3), (3000, 2_000, 0.7)])
def test_the_draw_does_not_depend_on_length(n, top, share):
    """Over many seeds, short and long documents of unique lengths are taken alike, and the words come near the budget."""
    sizes = np.unique(np.linspace(top // 200, top, n).astype(np.int64))
    budget = share * sizes.sum()
    half = len(sizes) // 2
    got = np.zeros(2)
    for seed in range(10):
        take = mixing.fit_lengths(sizes, np.ones(len(sizes), np.int64), budget, seed=seed)
        assert (take >= 0).all() and (take <= 1).all()
        assert budget - sizes[0] <= (sizes * take).sum() <= budget
        got += take[:half].mean(), take[half:].mean()
    assert np.abs(got / 10 - share).max() < 0.03


def test_mix_counts_rows_that_repeat(spark):
    """A key and text of most rows: so many of them are taken as the budget holds, wherever they lie."""
    rows = [(None, "a b", "s", i) for i in range(600)] + [(i, "c d e f", "t", i) for i in range(60)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, _row long").repartition(7)
    plan = mixing.mix(docs, weights=(1.0,), share=0.7).collect()
    words = Counter()
    for r in plan:
        words[r.source] += r.copies * r["size"]
    want = {r.source: r.target for r in plan}
    assert all(abs(words[s] - want[s]) < 4 for s in want)
    out = mixing.mixed_documents(docs, weights=(1.0,), share=0.7)
    assert out.columns == docs.columns
    held = Counter(r.source for r in out.collect())
    assert held == {"s": words["s"] // 2, "t": words["t"] // 4}


# sharding ----------------------------------------------------------------------------------


def test_shards(docs, corpus):
    got = sharding.shard_documents(docs).collect()
    assert len(got) == len(corpus)
    by_id = {r[0]: (r[1] or "").encode() for r in corpus}
    slots = defaultdict(list)
    for r in got:
        assert r["size"] == len(by_id[r.doc_id]) + 1 and r.text_crc32 == zlib.crc32(by_id[r.doc_id])
        assert 0 <= r.shard < 16 and r.grown_shard in (r.shard, 16)
        slots[r.shard].append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())


def test_shard_slots_in_parts(docs):
    slots = defaultdict(list)
    for r in sharding.shard_documents(docs, rows=10**8).collect():
        slots[r.shard].append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())


def test_weights_and_few_moves(spark):
    ids = spark.range(40_000)
    a = ids.select("id", sharding.rendezvous(F.col("id"), [1.0, 2.0, 0.0, 1.0]).alias("s"))
    n = {r.s: r["count"] for r in a.groupBy("s").count().collect()}
    assert 2 not in n and abs(n[1] / 40_000 - 0.5) < 0.02
    more = ids.select("id", sharding.rendezvous(F.col("id"), [1.0, 2.0, 0.0, 1.0, 4.0]).alias("t"))
    assert a.join(more, "id").where("t <> s and t <> 4").count() == 0
    with pytest.raises(ValueError, match="weights"):
        sharding.rendezvous(F.col("id"), [0.0])


def test_shard_edges(spark, empty):
    assert sharding.shard_documents(empty).collect() == []
    odd = spark.createDataFrame([(None, None, 1), (None, "x", 2), (3, "x", 3), (3, "x", 4)], "doc_id long, text string, shard int")
    got = sharding.shard_documents(odd).collect()
    assert len(got) == 4 and len({(r.shard, r.slot) for r in got}) == 4


def test_sharding_stays_native(docs):
    plan = sharding.shard_documents(docs)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan


# packing -----------------------------------------------------------------------------------


def public_ids(texts):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(packing.default_vocabulary())
    return [x.ids for x in t.encode_batch([x or "" for x in texts], add_special_tokens=False)]


def test_pack_round_trip(docs, corpus):
    pieces = packing.pack(docs, length=64, with_ids=True).collect()
    want = {r[0]: [*ids, 0] for r, ids in zip(corpus, public_ids([r[1] for r in corpus]), strict=True)}
    got, line = defaultdict(list), {}
    for p in pieces:
        assert p.length == len(p.ids) and p.doc_tokens == len(want[p.doc_id])
        assert p.ids_crc32 == zlib.crc32(np.array(p.ids, "<u4").tobytes())
        got[p.doc_id].append((p.start, p.ids))
        for i in range(p.length):
            assert line.setdefault((p.sequence_id, p.offset + i), p.doc_id) == p.doc_id
    assert {d: [x for _, ids in sorted(v) for x in ids] for d, v in got.items()} == want
    total = sum(map(len, want.values()))
    assert len(line) == total and sorted(line) == [(i // 64, i % 64) for i in range(total)]


def test_pack_uses_public_ids():
    texts = ["", " ", "<|endoftext|> a", "ab" * 3000, "日本語 text x", "\r\n\r\n  tabs\t\t.", "I'll don't 12345 !!!???", "🙂🙃 é" * 50]
    assert [list(x) for x in packing.encoder(packing.default_vocabulary())[0](texts)] == public_ids(texts)


def test_special_literal_is_read_as_the_library_reads_it(spark):
    texts = ["a <|endoftext|> b", "<|endoftext|><|endoftext|>", "x <|endoftext| > y"]
    assert public_ids(texts)[0] == [64, 220, 50256, 275]
    assert [list(x) for x in packing.encoder(packing.default_vocabulary())[0](texts)] == public_ids(texts)
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    pieces = sorted(packing.pack(docs, with_ids=True).collect(), key=lambda p: p.doc_id)
    assert [p.ids for p in pieces] == [[*x, 0] for x in public_ids(texts)]
    assert rows_of(token_counts.token_counts(docs), "length", "n_docs") == sorted(Counter(map(len, public_ids(texts))).items())


@given(st.lists(st.text(st.sampled_from("ab \t\n'sé日🙂1!<|endoftext|>\u00a0\u200b"), max_size=60), max_size=6))
@settings(max_examples=200, deadline=None)
def test_encoder_matches_the_library(texts):
    assert [list(x) for x in packing.encoder(packing.default_vocabulary())[0](texts)] == public_ids(texts)


def test_only_plain_byte_level_files_run_by_ranks():
    import json

    spec = json.loads(pathlib.Path(packing.default_vocabulary()).read_text())
    assert packing._is_plain_bytes(spec)
    for change in ({"normalizer": {"type": "NFC"}}, {"pre_tokenizer": {"type": "Whitespace"}}, {"pre_tokenizer": spec["pre_tokenizer"] | {"add_prefix_space": True}}, {"model": spec["model"] | {"end_of_word_suffix": "</w>"}}):
        assert not packing._is_plain_bytes(spec | change)


def test_token_counts(docs, corpus):
    lengths = [len(x) for x in public_ids([r[1] for r in corpus])]
    sums = token_counts.token_counts(docs)
    want = [(x, lengths.count(x), sum(y >= x for y in lengths), sum(y for y in lengths if y >= x), sum(min(x, y) for y in lengths), sum(y <= x for y in lengths)) for x in sorted(set(lengths))]
    assert rows_of(sums, "length", "n_docs", "docs_at_least", "tokens_at_least", "truncated_total", "docs_up_to") == want
    limits = [0, 1, 7, 100, 333, 10**9]
    assert rows_of(token_counts.truncated_totals(sums, limits), "limit", "truncated_total") == [(c, sum(min(c, y) for y in lengths)) for c in limits]
    ordered = sorted(lengths)
    assert token_counts.quantiles(sums, [0.25, 0.5, 1.0]) == [ordered[math.ceil(q * len(ordered)) - 1] for q in (0.25, 0.5, 1.0)]
    by = rows_of(token_counts.suffix_sums(token_counts.length_histogram(docs, by=["lang"]), by=["lang"]).where("lang is null"), "length", "docs_at_least")
    mine = [n for n, r in zip(lengths, corpus, strict=True) if r[2] is None]
    assert by == [(x, sum(y >= x for y in mine)) for x in sorted(set(mine))]


def test_token_counts_edges(spark, empty):
    assert token_counts.token_counts(empty).collect() == []
    assert token_counts.quantiles(token_counts.token_counts(empty), [0.5]) == [None]
    odd = spark.createDataFrame([(None, None, 1), (2, "", 2), (2, "", 3), (3, "a", 4)], "doc_id long, text string, length long")
    assert rows_of(token_counts.token_counts(odd), "length", "n_docs", "truncated_total") == [(0, 3, 0), (1, 1, 1)]


def test_pack_edges(spark, empty):
    assert packing.pack(empty).collect() == []
    odd = spark.createDataFrame([(None, None, 1), (2, "", 2), (2, "", 3)], "doc_id long, text string, start long")
    got = packing.pack(odd).collect()
    assert [p.length for p in got] == [1, 1, 1] and sorted(p.offset for p in got) == [0, 1, 2]


# bytes -------------------------------------------------------------------------------------


@given(st.lists(st.text(st.sampled_from("aB \t é\x85\x0b1"), max_size=40), min_size=1, max_size=6))
@settings(max_examples=80, deadline=None)
def test_words_and_shingles(texts):
    import pyarrow as pa

    data, at = textbytes.text_bytes(pa.array(texts))
    starts, ends, rows = textbytes.words(data, at)
    got = [[bytes(data[a:b]).decode() for a, b in zip(starts[lo:hi], ends[lo:hi], strict=True)] for lo, hi in zip(rows[:-1], rows[1:], strict=True)]
    assert got == [brute.WORD.findall(t) for t in texts]
    sets, cuts = textbytes.shingle_sets(data, at)
    assert np.diff(cuts).tolist() == [len(brute.shingles(t)) for t in texts]


def test_hash_depends_on_bytes_alone():
    data = np.frombuffer(b"abcabcxabc", np.uint8)
    h = textbytes.Hasher(data)
    assert len(set(h.of(np.array([0, 3, 7]), np.array([3, 6, 10])).tolist())) == 1
    assert h.every(3)[0] == h.every(3)[7] != h.every(3)[1]


def test_schema_name():
    assert SCHEMA.startswith("doc_id")
