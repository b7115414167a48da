"""Toxicity by weak supervision: lexicon voters, a generative label model, a linear classifier.

1. Words and word beginnings that labelled toxic texts have, and others lack, become voters; with
   them go patterns that need no label. The sample of labelled rows is bounded by a parameter.
2. Every document's votes are counted over the whole corpus. Expectation-maximisation estimates
   how often each voter fires in either class, and for voters that go together within the classes
   how often each fires with and without the one that it goes with most.
3. A sparse linear classifier on hashed words and word beginnings is trained on the model's
   posterior labels, calibrated by two numbers on the labelled sample, and scores every text.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .linear import BITS, SAMPLE_ROWS, distinct, first_of_each, fit, held_out, prefix_hashes, texts
from .quality import labelled_sample
from .shared import keep
from .textbytes import chunks

LEXICON = 60
CANDIDATES = 1024
#: The key under which documents themselves are counted.
DOCUMENTS = np.uint64(0)
#: Tasks that sum over the vote patterns; each sends one matrix of fixed size.
TASKS = 16
ROUNDS = 6
#: A pair of voters is correlated if twice its log likelihood ratio is above this: a thousandth of the chi-squared with two degrees of freedom.
PAIR_EVIDENCE = 13.8
#: Rows that the plain rate counts as in a rate given the parent.
PAIR_PRIOR = 4.0
_U = np.uint64


def _known(docs: DataFrame, labels: DataFrame, rows: int) -> DataFrame:
    """(order, label, text) of the labelled sample, which ``rows`` bounds."""
    sample = labelled_sample(labels, "toxic", rows)
    return docs.select("doc_id", "text").join(F.broadcast(sample), "doc_id").select("order", "label", "text")


def mine(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS, voters: int = LEXICON) -> tuple[np.ndarray, np.ndarray, np.ndarray, float]:
    """The voters' hashes, their rates in toxic and other labelled texts, and the share of toxic texts.

    Of the best candidates those come first that fire where few chosen ones do, so that the
    beginnings of one word do not take all places.
    """
    known = _known(docs, labels, rows)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set = set()
        for batch in batches:
            batch = first_of_each(batch, seen, ["order", "label"])
            label = batch.column("label").to_numpy() > 0
            for lo, hi, data, at in chunks(batch.column("text"), 1 << 21):
                h, row = distinct(*prefix_hashes(data, at))
                h, back = np.unique(h, return_inverse=True)
                toxic = np.bincount(back, label[lo:hi][row], len(h))
                rest = np.bincount(back, minlength=len(h)) - toxic
                h, toxic, rest = np.append(h, DOCUMENTS), np.append(toxic, label[lo:hi].sum()), np.append(rest, (~label[lo:hi]).sum())
                yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(toxic.astype(np.int64)), pa.array(rest.astype(np.int64))], ["h", "c1", "c0"])

    rates = keep(known.mapInArrow(count, "h long, c1 long, c0 long").groupBy("h").agg(F.sum("c1").alias("c1"), F.sum("c0").alias("c0")).where((F.col("c1") > 2) | (F.col("h") == 0)), "toxic-rates")
    n1, n0 = next(iter(rates.where("h = 0").select("c1", "c0").collect()), (0, 0))
    if not n1 or not n0:
        return np.zeros(0, _U), np.zeros(0), np.zeros(0), 0.5
    p1, p0 = (F.col("c1") + 0.5) / (n1 + 1), (F.col("c0") + 0.5) / (n0 + 1)
    worth = p1 * F.log(p1 / p0)
    best = rates.where("h <> 0").where(F.col("c1") >= max(4.0, 0.01 * n1)).where(p1 > 30 * p0).select("h", p1.alias("p1"), p0.alias("p0")).orderBy(worth.desc(), "h").limit(CANDIDATES).collect()
    if not best:
        return np.zeros(0, _U), np.zeros(0), np.zeros(0), n1 / (n1 + n0)
    hashes = np.array([r.h for r in best], np.int64).view(_U)
    order = np.argsort(hashes)

    def where(data: np.ndarray, at: np.ndarray) -> list:
        h, row = prefix_hashes(data, at)
        place = np.minimum(np.searchsorted(hashes[order], h), len(hashes) - 1)
        hit = hashes[order][place] == h
        fires = np.zeros((len(at) - 1, len(hashes)), bool)
        fires[row[hit], order[place[hit]]] = True
        return [pa.array([x.tobytes() for x in np.packbits(fires, axis=1)], pa.binary())]

    toxic = known.where("label > 0").mapInArrow(texts(where, ["order"], ["fires"], once=["order"]), "order long, fires binary")
    masks = {r.order: r.fires for r in toxic.orderBy("order", "fires").limit(rows).collect()}  # at most ``rows``
    fires = np.unpackbits(np.array([np.frombuffer(m, np.uint8) for m in masks.values()]), axis=1)[:, : len(best)].astype(float)
    chosen: list[int] = []
    need = np.ones(len(fires))
    while len(chosen) < min(voters, len(best)):
        gain = need @ fires
        gain[chosen] = -1
        chosen.append(int(np.argmax(gain)))
        need[fires[:, chosen[-1]] > 0] *= 0.4
    return hashes[chosen], np.array([best[i].p1 for i in chosen]), np.array([best[i].p0 for i in chosen]), n1 / (n1 + n0)


def votes_of(data: np.ndarray, at: np.ndarray, lexicon: np.ndarray) -> np.ndarray:
    """A 64-bit mask of each text's votes: the lexicon's, then those of the patterns."""
    n = len(at) - 1
    masks = np.zeros(n, _U)
    h, row = prefix_hashes(data, at)
    if len(lexicon):
        order = np.argsort(lexicon)
        table = np.zeros(1 << 16, bool)
        table[(lexicon >> _U(48)).astype(np.int64)] = True
        some = table[(h >> _U(48)).astype(np.int64)]
        h, row = h[some], row[some]
        place = np.minimum(np.searchsorted(lexicon[order], h), len(lexicon) - 1)
        hit = lexicon[order][place] == h
        voter, row = order[place[hit]].astype(_U), row[hit]
        np.bitwise_or.at(masks, row, _U(1) << voter)
        masks |= (np.bincount(row, minlength=n) >= 6).astype(_U) << _U(len(lexicon))  # pattern: many votes
    marks = np.concatenate([[0], np.cumsum(data == 33)])
    masks |= ((marks[at[1:]] - marks[at[:-1]]) * 200 > np.diff(at)).astype(_U) << _U(len(lexicon) + 1)  # pattern: shouting
    return masks


class LabelModel:
    """Votes given the class, with the correlations of pairs of voters.

    Each voter has, in either class, a rate of firing; and, if another voter goes together with it within
    the classes, two rates: where that one, its parent, fires and where it doesn't. Parents form a
    forest, that of most mutual information given the class. So a voter that only repeats its parent
    adds nothing to a posterior, and one that is independent of it adds all its own evidence; that a
    voter doesn't fire is evidence too.

    ``labelled`` says how many labelled rows the first rates stand for; they go on counting as so many rows.
    """

    def __init__(self, p1: np.ndarray, p0: np.ndarray, share: float, labelled: float = 100.0):
        self.p1, self.p0, self.share, self.weight = p1, p0, share, np.ones(len(p1))
        self.first, self.labelled = (p1.copy(), p0.copy(), share), labelled
        self.parent = np.full(len(p1), -1)
        self.given = np.stack([np.stack([p, p]) for p in (p0, p1)])  # class, whether the parent fires, voter

    def posterior(self, masks: np.ndarray) -> np.ndarray:
        fired = ((masks[:, None] >> np.arange(len(self.p1), dtype=_U)) & _U(1)).astype(bool)
        yes, no = np.log(self.given[1] / self.given[0]), np.log((1 - self.given[1]) / (1 - self.given[0]))
        lead = np.where(self.parent >= 0, fired[:, self.parent], False)
        terms = np.where(fired, np.where(lead, yes[1], yes[0]), np.where(lead, no[1], no[0]))
        logit = np.log(self.share / (1 - self.share)) + (terms * self.weight).sum(axis=1)
        return 1 / (1 + np.exp(-np.clip(logit, -35, 35)))

    def fit(self, patterns: DataFrame, rounds: int = ROUNDS) -> LabelModel:
        """patterns: (mask long, n long) of all documents. Each round sends sums of fixed size to the driver.

        Until the first round's sums are there, voters that go together in the toxic class share a vote.
        """
        v = len(self.p1)
        for step in range(rounds):

            def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
                out = np.zeros((2, v + 1, v + 1))
                for batch in batches:
                    masks, n = batch.column("mask").to_numpy().view(_U), batch.column("n").to_numpy()
                    fired = np.column_stack([((masks[:, None] >> np.arange(v, dtype=_U)) & _U(1)).astype(float), np.ones(len(masks))])
                    p = self.posterior(masks)
                    for k, w in enumerate((n * (1 - p), n * p)):
                        out[k] += (fired * w[:, None]).T @ fired
                yield pa.RecordBatch.from_arrays([pa.array([out.tobytes()], pa.binary())], ["s"])

            parts = [np.frombuffer(r.s).reshape(2, v + 1, v + 1) for r in patterns.coalesce(TASKS).mapInArrow(sums, "s binary").collect()]
            total = np.sum(parts, axis=0) if parts else np.zeros((2, v + 1, v + 1))
            n0, n1 = total[0, v, v], total[1, v, v]
            a1, a0 = 1 + self.labelled * self.first[2], 1 + self.labelled * (1 - self.first[2])
            self.p1 = np.clip((total[1][:v, v] + a1 * self.first[0]) / (n1 + a1), 1e-5, 1 - 1e-5)
            self.p0 = np.clip((total[0][:v, v] + a0 * self.first[1]) / (n0 + a0), 1e-5, 1 - 1e-5)
            self.share = float((n1 + a1) / (n0 + n1 + a1 + a0))
            if step == 0:
                self.weight = self._shared(total[1], n1)
                self.given = np.stack([np.stack([p, p]) for p in (self.p0, self.p1)])
            else:
                self.weight = np.ones(v)
                self._correlate(total)
        return self

    def _correlate(self, total: np.ndarray) -> None:
        """Parents and rates given them, from the classes' counts of pairs of votes."""
        v = len(self.p1)
        rates, n = np.stack([self.p0, self.p1]), total[:, v, v]
        weight = np.zeros((v, v))  # mutual information given the class
        cov = np.zeros((v, v))
        for c in range(2):
            both = np.clip(total[c, :v, :v] / max(n[c], 1e-9), 0, 1)
            m = np.clip(np.diag(both), 0, 1)
            cov += n[c] * (both - np.outer(m, m))
            for a in (False, True):
                for b in (False, True):
                    x = both if a and b else m[:, None] - both if a else m[None, :] - both if b else 1 - m[:, None] - m[None, :] + both
                    even = np.outer(m if a else 1 - m, m if b else 1 - m)
                    x = np.maximum(x, 0)
                    weight += n[c] / max(n.sum(), 1e-9) * np.where((x > 0) & (even > 0), x * np.log(np.where(x > 0, x, 1) / np.where(even > 0, even, 1)), 0.0)
        # votes that keep apart are no pairs, nor are those that chance explains
        weight = np.where((cov > 0) & (2 * n.sum() * weight > PAIR_EVIDENCE), weight, 0.0)
        np.fill_diagonal(weight, 0.0)
        self.parent, self.given = np.full(v, -1), np.stack([np.stack([p, p]) for p in rates])
        left, edge, towards = set(range(v)), np.zeros(v), np.full(v, -1)
        while left:  # a greatest spanning forest, each tree from its most frequent voter on
            j = max(left, key=lambda i: (edge[i], self.p1[i] * self.share + self.p0[i] * (1 - self.share), -i))
            left.remove(j)
            if edge[j] > 0:
                self.parent[j] = k = towards[j]
                for c in range(2):
                    together, lead, own = total[c, j, k], total[c, k, v], total[c, j, v]
                    self.given[c, 1, j] = (together + PAIR_PRIOR * rates[c, j]) / (lead + PAIR_PRIOR)
                    self.given[c, 0, j] = (max(own - together, 0) + PAIR_PRIOR * rates[c, j]) / (max(n[c] - lead, 0) + PAIR_PRIOR)
            better = weight[j] > edge
            edge, towards = np.where(better, weight[j], edge), np.where(better, j, towards)
        self.given = np.clip(self.given, 1e-5, 1 - 1e-5)

    def _shared(self, t: np.ndarray, n: float) -> np.ndarray:
        """1 over the number of voters that go together with each in the toxic class, itself included."""
        v = len(self.p1)
        if n < 2:
            return np.ones(v)
        p = t[:v, v] / n
        cov = t[:v, :v] / n - np.outer(p, p)
        sd = np.sqrt(np.maximum(np.diag(cov), 1e-9))
        together = np.clip(cov / np.outer(sd, sd), 0, 1)
        return 1 / np.maximum(1, (together * (together > 0.7)).sum(axis=1))


def _places(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    h, row = prefix_hashes(data, at)
    return (h >> _U(64 - BITS)).astype(np.int64), row


def train(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> tuple[np.ndarray, LabelModel, np.ndarray]:
    lexicon, p1, p0, share = mine(docs, labels, rows)
    # the patterns' first rates: many votes, shouting
    model = LabelModel(np.append(p1, [0.3, 0.02]).clip(1e-4, 1 - 1e-4), np.append(p0, [0.001, 0.02]).clip(1e-5, 1 - 1e-4), share)

    def vote(data: np.ndarray, at: np.ndarray) -> list[np.ndarray]:
        return [votes_of(data, at, lexicon).view(np.int64)]

    patterns = docs.select("text").mapInArrow(texts(vote, [], ["mask"]), "mask long").groupBy("mask").agg(F.count("*").alias("n"))
    patterns = keep(patterns, "toxic-votes")
    model.fit(patterns)
    n = patterns.agg(F.sum("n")).first()[0] or 0
    order = F.xxhash64("doc_id", F.lit(9))
    drawn = F.shiftrightunsigned(order, 32) < F.lit(int(min(1.0, 1.1 * rows / max(1, n)) * (1 << 32)) + 1)

    def soft(data: np.ndarray, at: np.ndarray) -> list:
        label = model.posterior(votes_of(data, at, lexicon))
        place, row = distinct(*_places(data, at))
        cut = np.searchsorted(row, np.arange(len(at)))
        ids = [np.append(place[a:b], 1 << BITS).astype("<i4") for a, b in zip(cut[:-1], cut[1:], strict=True)]
        return [label, pa.array([x.tobytes() for x in ids], pa.binary()), pa.array([np.ones(len(x), "<f4").tobytes() for x in ids], pa.binary())]

    # the sample's keys are the first by order; of longs alone, so that no task sorts features
    keys = docs.where(drawn & ~held_out()).select(order.alias("order")).distinct().orderBy("order").limit(rows)
    sample = docs.where(drawn & ~held_out() & (order <= F.lit(keys.agg(F.max("order")).first()[0]).cast("long"))).select(order.alias("order"), "text")
    rows_ = sample.mapInArrow(texts(soft, ["order"], ["label", "at", "value"], once=["order"]), "order long, label double, at binary, value binary")
    weights = fit(rows_, (1 << BITS) + 1, passes=3, alpha=0.1, l1=3.0)
    return lexicon, model, calibrated(weights, _known(docs, labels, rows))


def calibrated(weights: np.ndarray, known: DataFrame) -> np.ndarray:
    """The classifier's weights, scaled and shifted so that its scores are likelihoods on the labelled sample.

    The label model's posteriors order the texts; how sure it is depends on how far its voters are from
    independent. A logistic fit of the labels on the classifier's sums, two numbers, takes that out.
    """

    def sums(data: np.ndarray, at: np.ndarray) -> list[np.ndarray]:
        return [_sums(data, at, weights)]

    found = known.mapInArrow(texts(sums, ["order", "label"], ["x"], once=["order", "label"]), "order long, label double, x double")
    rows = found.groupBy("order", "label").agg(F.min("x").alias("x")).orderBy("order", "label").collect()  # a row of the sample each
    y, x = np.array([r.label > 0 for r in rows], float), np.array([r.x for r in rows])
    if not len(y) or y.min() == y.max():
        return weights
    a, b = scaling(x, y)
    out = a * weights
    out[1 << BITS] += b
    return out


def scaling(x: np.ndarray, y: np.ndarray, rounds: int = 50) -> tuple[float, float]:
    """The slope and shift of a logistic regression of y on x, by Newton's steps, the slope drawn to 1; it stays positive."""
    a, b = 1.0, 0.0
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(a * x + b, -35, 35)))
        w = p * (1 - p) + 1e-9
        ga, gb = ((p - y) * x).sum() + (a - 1), (p - y).sum() + 1e-3 * b
        haa, hab, hbb = (w * x * x).sum() + 1, (w * x).sum(), w.sum() + 1e-3
        det = haa * hbb - hab * hab
        da, db = (hbb * ga - hab * gb) / det, (haa * gb - hab * ga) / det
        step = min(1.0, 2.0 / max(abs(da), abs(db), 1e-12))
        a, b = max(0.05, a - step * da), b - step * db
    return a, b


def _sums(data: np.ndarray, at: np.ndarray, weights: np.ndarray) -> np.ndarray:
    place, row = _places(data, at)
    some = weights[place] != 0
    place, row = distinct(place[some], row[some])
    return weights[1 << BITS] + np.bincount(row, weights[place], len(at) - 1)


def _scores(data: np.ndarray, at: np.ndarray, weights: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(_sums(data, at, weights), -35, 35)))


def score_toxicity(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, rows: int = SAMPLE_ROWS) -> DataFrame:
    """(doc_id, held_out, score, predicted) for every row; a text without words scores by the constant.

    Repeated rows score alike, and a task learns from one of its rows that share a doc_id. Without
    labels of both classes there are no lexicon voters, and what is left of the model decides.
    """
    weights = train(docs, labels, rows)[2]
    kind = docs.schema["doc_id"].dataType.simpleString()
    run = texts(lambda data, at: [_scores(data, at, weights)], ["doc_id"], ["score"])
    scored = docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, score double")
    return scored.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def without_toxic(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, rows: int = SAMPLE_ROWS) -> DataFrame:
    """The rows of docs that score below the threshold; they are filtered where they are read."""
    weights = train(docs, labels, rows)[2]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, data, at in chunks(batch.column("text")):
                yield batch.slice(lo, hi - lo).filter(pa.array(_scores(data, at, weights) < threshold))

    return docs.mapInArrow(run, docs.schema)
