"""Toxicity by non-negative positive-unlabelled learning on hashed terms."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import as_binary, slices
from .kernels import word_hashes

THRESHOLD = 0.7
#: Hash places of the terms.
PLACES = 1 << 18
#: The fit is on a bounded sample: so many confirmed positives, and so many texts without regard to labels, by hash order.
POSITIVES, UNLABELLED = 3000, 12_000
#: Besides whole terms, their first bytes count, so that forms of one stem share a weight.
STEMS = (4, 5)
#: Terms that the model weighs: those that set the positives most apart.
TERMS = 1024


@dataclass(frozen=True)
class Model:
    terms: np.ndarray  # places, sorted
    weights: np.ndarray
    bias: float
    prior: float

    def scores(self, texts: list[bytes]) -> np.ndarray:
        """Probability that each text is toxic; a term counts once a text."""
        words, at = word_hashes(texts, terms=True, stems=STEMS)
        slot = np.full(PLACES, -1, np.int32)
        slot[self.terms] = np.arange(len(self.terms))
        own = slot[(words % np.uint64(PLACES)).astype(np.int32)]
        row, hit = np.nonzero(own >= 0)
        doc = np.searchsorted(at, hit, side="right") - 1
        seen = np.unique(doc * len(self.terms) + own[row, hit]) if len(hit) else hit
        total = np.bincount(seen // max(1, len(self.terms)), self.weights[seen % max(1, len(self.terms))], len(texts)) + self.bias
        return 1.0 / (1.0 + np.exp(-np.clip(total, -40, 40)))


def held_out(doc_id: Column) -> Column:
    """Labels of these rows are never learned from."""
    return F.coalesce(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % 3 == 1, F.lit(False))


def _places(texts: list[bytes]) -> list[np.ndarray]:
    words, at = word_hashes(texts, terms=True, stems=STEMS)
    place = (words % np.uint64(PLACES)).astype(np.int32)
    return [np.unique(place[:, s:e]) for s, e in zip(at[:-1], at[1:], strict=True)]


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(-np.clip(x, -40, 40)))


def _matrix(rows: list[np.ndarray], terms: np.ndarray) -> np.ndarray:
    slot = np.full(PLACES, -1, np.int32)
    slot[terms] = np.arange(len(terms))
    out = np.zeros((len(rows), len(terms)), np.float32)
    for i, row in enumerate(rows):
        own = slot[row]
        out[i, own[own >= 0]] = 1
    return out


def select_terms(positive: list[np.ndarray], unlabelled: list[np.ndarray], most: int = TERMS) -> np.ndarray:
    """Places by how far their share among the positives lies from that among all texts, in standard errors."""
    p, u = (np.bincount(np.concatenate(x), minlength=PLACES) if x else np.zeros(PLACES) for x in (positive, unlabelled))
    n, m = max(1, len(positive)), max(1, len(unlabelled))
    both = (p + u + 1.0) / (n + m + 2.0)
    z = np.abs(p / n - u / m) / np.sqrt(both * (1 - both) * (1 / n + 1 / m))
    z[p + u < 5] = 0
    best = np.argsort(-z, kind="stable")[:most]
    return np.sort(best[z[best] > 4.0])


def nonnegative_pu(positive: np.ndarray, unlabelled: np.ndarray, prior: float, epochs: int = 60, batch: int = 512, rate: float = 0.02, decay: float = 5e-4, seed: int = 7) -> tuple[np.ndarray, float]:
    """A linear model by the prior-corrected risk with logistic loss.

    Risk: ``prior * loss(P as positive) + max(0, loss(U as negative) - prior * loss(P as negative))``. Where a
    batch takes the second part below zero, the step goes back up on it, which keeps the model from fitting the unlabelled
    texts as all negative. The mean over the second half of the epochs is returned.
    """
    r = np.random.default_rng(seed)
    w, b = np.zeros(positive.shape[1], np.float64), float(np.log(prior / (1 - prior)))
    m, v, step = np.zeros(len(w) + 1), np.zeros(len(w) + 1), 0
    mean, taken = np.zeros(len(w) + 1), 0
    for epoch in range(epochs):
        order_p, order_u = r.permutation(len(positive)), r.permutation(len(unlabelled))
        parts = max(1, len(unlabelled) // batch)
        for part_p, part_u in zip(np.array_split(order_p, parts), np.array_split(order_u, parts), strict=True):
            if not len(part_p) or not len(part_u):
                continue
            xp, xu = positive[part_p], unlabelled[part_u]
            gp, gu = xp @ w + b, xu @ w + b
            negative = np.logaddexp(0, gu).mean() - prior * np.logaddexp(0, gp).mean()
            as_positive = -prior * _sigmoid(-gp) / len(gp)
            back_p, back_u = -prior * _sigmoid(gp) / len(gp), _sigmoid(gu) / len(gu)
            if negative < 0:
                cp, cu = -back_p, -back_u
            else:
                cp, cu = as_positive + back_p, back_u
            grad = np.append(xp.T @ cp + xu.T @ cu + decay * w, cp.sum() + cu.sum())
            step += 1
            m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad**2
            move = rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
            w, b = w - move[:-1], b - move[-1]
        if epoch >= epochs // 2:
            mean, taken = mean + np.append(w, b), taken + 1
    return (mean / taken)[:-1], float((mean / taken)[-1])


def calibrate(positive: np.ndarray, unlabelled: np.ndarray, prior: float, rounds: int = 50) -> tuple[float, float]:
    """Scale and shift that make the logits of texts outside the fit probabilities: the minimum of the same risk without
    its bound, which is convex in two numbers and has too few of them to overfit; Newton steps with a small ridge."""
    theta = np.array([1.0, 0.0])
    p, u = (np.stack([g, np.ones(len(g))], 1) for g in (positive, unlabelled))

    def risk(t: np.ndarray) -> float:
        return float(np.logaddexp(0, u @ t).mean() - prior * (p @ t).mean() + 1e-3 * (t[0] - 1) ** 2)

    for _ in range(rounds):
        s = _sigmoid(u @ theta)
        grad = u.T @ s / len(u) - prior * p.mean(0) + np.array([2e-3 * (theta[0] - 1), 0])
        bend = (u * (s * (1 - s))[:, None]).T @ u / len(u) + np.diag([2e-3, 1e-6])
        move, step = np.linalg.solve(bend, grad), 1.0
        while step > 1e-4 and risk(theta - step * move) > risk(theta):
            step /= 2
        theta = theta - step * move
        if np.abs(step * move).max() < 1e-7:
            break
    if not prior / 3 <= _sigmoid(u @ theta).mean() <= 3 * prior or theta[0] <= 0:
        return 1.0, 0.0  # a sample too small to say
    return float(theta[0]), float(theta[1])


def train(positive: list[np.ndarray], unlabelled: list[np.ndarray], prior: float) -> Model:
    """Terms and weights from three quarters of the sample, scale and shift from the rest (from all of it if that's too small)."""
    fit_p, fit_u = ([x for i, x in enumerate(part) if i % 4] for part in (positive, unlabelled))
    rest_p, rest_u = positive[::4], unlabelled[::4]
    if len(rest_p) < 20:
        fit_p, fit_u, rest_p, rest_u = positive, unlabelled, positive, unlabelled
    terms = select_terms(fit_p, fit_u)
    w, b = nonnegative_pu(_matrix(fit_p, terms), _matrix(fit_u, terms), prior)
    scale, shift = calibrate(_matrix(rest_p, terms) @ w + b, _matrix(rest_u, terms) @ w + b, prior)
    return Model(terms, w * scale, b * scale + shift, prior)


def fit(docs: DataFrame, labels: DataFrame, positives: int = POSITIVES, unlabelled: int = UNLABELLED, id_col: str = "doc_id", text_col: str = "text") -> Model:
    """Learns from labels of rows that aren't held out, on a sample of bounded size that hash order picks.

    The class prior is the share of toxic rows among those labels. Without any usable label the model gives every text the prior.
    """
    spark = docs.sparkSession
    known = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))).groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max("toxic").alias("toxic"))
    total, toxic = known.agg(F.count("*"), F.coalesce(F.sum("toxic"), F.lit(0))).first()
    prior = min(0.9, max(0.001, toxic / total)) if total else 0.5
    ids = docs.select(F.col(id_col).cast("long").alias("doc_id")).where(F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    order = F.xxhash64("doc_id", F.lit(11)), F.col("doc_id")
    some_p = known.where("toxic = 1").join(ids.distinct(), "doc_id", "left_semi").orderBy(*order).limit(positives).select("doc_id", F.lit(1).alias("part"))
    some_u = ids.distinct().orderBy(*order).limit(unlabelled).select("doc_id", F.lit(0).alias("part"))
    # the sample's bound makes both the list of ids and the features small enough to gather
    picked = {(r.doc_id, r.part) for r in some_p.unionByName(some_u).collect()}
    if not any(part for _, part in picked) or not any(not part for _, part in picked):
        return Model(np.zeros(0, np.int64), np.zeros(0), float(np.log(prior / (1 - prior))), prior)
    chosen = spark.createDataFrame(sorted({i for i, _ in picked}), "long").withColumnRenamed("value", "_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "t"):
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(_places(as_binary(batch.column("t"))), pa.list_(pa.int32()))], ["doc_id", "places"])

    texts = docs.selectExpr(f"cast(`{id_col}` as long) doc_id", f"`{text_col}` t").join(F.broadcast(chosen), F.col("doc_id") == F.col("_id"), "left_semi")
    rows = sorted(((r.doc_id, np.array(r.places, np.int32)) for r in texts.mapInArrow(run, "doc_id long, places array<int>").toLocalIterator()), key=lambda x: (x[0], len(x[1])))
    p, u = ([x for i, x in rows if (i, part) in picked] for part in (1, 0))
    return train(p, u, prior)


SCHEMA = "doc_id long, score double"


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, score`` of every whole text; a null or empty text scores as one without terms."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "t"):
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(shared.value.scores(as_binary(batch.column("t"))), pa.float64())], ["doc_id", "score"])

    return docs.selectExpr(f"cast(`{id_col}` as long) doc_id", f"`{text_col}` t").mapInArrow(run, SCHEMA)


def toxicity(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """``doc_id, held_out, score, predicted`` for every row of ``docs``.

    Fitted on ``labels(doc_id, toxic)``; labels, languages, sources and ids are no inputs of a score. Null ids stay (and
    aren't held out); repeated rows score alike; an empty table gives no rows; other columns are ignored.
    """
    scored = score(docs, fit(docs, labels))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def clean(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` without the texts that score at least ``threshold``, in the same columns; the text alone decides."""
    shared = docs.sparkSession.sparkContext.broadcast(fit(docs, labels, id_col=id_col, text_col=text_col))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, text_col):
            own = shared.value.scores(as_binary(batch.column(text_col)))
            yield batch.filter(pa.array(own < threshold))

    return docs.mapInArrow(run, docs.schema)
