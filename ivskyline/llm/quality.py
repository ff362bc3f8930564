"""Quality from trusted positives and unlabelled web text: non-negative positive-unlabelled learning.

Some documents are known to be good; nothing is known of the others. With class prior p, the risk of a classifier g is
p E+[l(g)] + E_u[l(-g)] - p E+[l(-g)]; the last two terms estimate the risk on negatives and are held at or above zero, so
a flexible model cannot win by memorising the positives. The prior itself is estimated: a classifier of positives against
unlabelled text ranks a second half of both, and the least ratio of the shares above a rank bounds p. Documents are described by shape (shares of kinds
of characters, repetition, word forms), each measure cut into bins at the quantiles of the unlabelled text.

The fit sees a bounded sample: `positives` trusted and `unlabelled` other documents (the driver holds their measures,
not their texts). Every whole text is scored.

Null and empty texts are scored by the measures of an empty text. Null ids are kept and never held out. Repeated rows score
alike. Extra columns are ignored. An empty table gives an empty result; without positives every score is 0.
"""

from __future__ import annotations

from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import held_out, table

BINS = 12
_UPPER = np.zeros(256, dtype=bool)
_UPPER[65:91] = True
_LOWER = np.zeros(256, dtype=bool)
_LOWER[97:123] = True
_HIGH = np.zeros(256, dtype=bool)
_HIGH[128:] = True
_DIGIT = np.zeros(256, dtype=bool)
_DIGIT[48:58] = True
_BLANK = np.zeros(256, dtype=bool)
_BLANK[[9, 10, 11, 12, 13, 32]] = True
_MARKS = [np.isin(np.arange(256), [ord(c) for c in group]) for group in (".,;:", "!?", "|", "*#$%&@~^", "()[]{}<>", "'\"-_/\\+=`")]
N_MEASURES = 19


def measures(text: str) -> list[float]:
    """N_MEASURES numbers that describe a text's shape; its id, source, language tag and labels are not among them."""
    raw = np.bincount(np.frombuffer(text.encode("utf-8", "surrogatepass"), dtype=np.uint8), minlength=256)
    n = max(1, int(raw.sum() - raw[_BLANK].sum()))
    upper, lower = int(raw[_UPPER].sum()), int(raw[_LOWER].sum())
    words = text.lower().split()
    m = max(1, len(words))
    lines = [x for x in text.split("\n") if x.strip()]
    distinct = set(words)
    pairs = max(1, len(words) - 1)
    alpha = sum([w.isalpha() for w in distinct])
    return [
        (upper + lower + raw[_HIGH].sum()) / n,
        upper / max(1, upper + lower),
        raw[_DIGIT].sum() / n,
        *(raw[k].sum() / n for k in _MARKS),
        n / m,
        len(distinct) / m,
        len(set(zip(words, words[1:], strict=False))) / pairs if len(words) > 1 else 1.0,
        sum(map(eq, words, words[1:])) / pairs,
        len(set(lines)) / max(1, len(lines)),
        alpha / max(1, len(distinct)),
        sum([len(w) <= 3 for w in words]) / m,
        sum([len(w) for w in distinct]) / max(1, len(distinct)),
        len(lines) / m,
        float(np.log1p(len(words))),
    ]


def measured(docs: DataFrame, doc: str = "doc_id", text: str = "text") -> DataFrame:
    def run(batches):
        for batch in batches:
            rows = [measures(v.as_py() or "") for v in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(rows, pa.list_(pa.float64()))], ["doc_id", "m"])

    return docs.select(F.col(doc).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, "doc_id long, m array<double>")


class ShapeModel:
    """Weights of the bins of each measure, and the bias."""

    def __init__(self, edges: np.ndarray, weights: np.ndarray, bias: float, prior: float):
        self.edges, self.weights, self.bias, self.prior = edges, weights, bias, prior

    def bins(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, x[:, k], side="right") + k * (BINS + 1) for k, e in enumerate(self.edges)], axis=1)

    def margin(self, x: np.ndarray) -> np.ndarray:
        return self.weights[self.bins(x)].sum(axis=1) + self.bias

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1.0 / (1.0 + np.exp(-np.clip(self.margin(x), -30, 30)))


def _sigmoid(z):
    return 1.0 / (1.0 + np.exp(-np.clip(z, -30, 30)))


def _train(bp: np.ndarray, bu: np.ndarray, size: int, prior: float | None, rounds: int, rate: float, decay: float) -> tuple[np.ndarray, float]:
    """Adagrad on the logistic loss: positives against unlabelled without a prior, else the non-negative risk."""
    w, b = np.zeros(size), 0.0
    gw, gb = np.full(size, 1e-10), 1e-10
    for _ in range(rounds):
        zp, zu = w[bp].sum(axis=1) + b, w[bu].sum(axis=1) + b
        up, down_p, down_u = -_sigmoid(-zp) / len(zp), _sigmoid(zp) / len(zp), _sigmoid(zu) / len(zu)
        if prior is None:
            gp, gu = up, down_u
        else:
            negative = np.logaddexp(0, zu).mean() - prior * np.logaddexp(0, zp).mean()
            if negative >= 0:
                gp, gu = prior * up - prior * down_p, down_u
            else:  # the estimate has gone below what a risk can be: step back along it
                gp, gu = prior * down_p, -down_u
        g = np.bincount(bp.ravel(), weights=np.repeat(gp, bp.shape[1]), minlength=size) + np.bincount(bu.ravel(), weights=np.repeat(gu, bu.shape[1]), minlength=size) + decay * w
        gw += g * g
        w -= rate * g / np.sqrt(gw)
        db = gp.sum() + gu.sum()
        gb += db * db
        b -= rate * db / np.sqrt(gb)
    return w, b


def class_prior(p: np.ndarray, u: np.ndarray, trust: float = 0.1) -> float:
    """The least ratio of the shares of unlabelled and positive documents above a rank, each with its sampling error."""
    cuts = np.unique(p)
    above_p = 1 - np.searchsorted(np.sort(p), cuts) / len(p)
    above_u = 1 - np.searchsorted(np.sort(u), cuts) / len(u)
    slack = np.sqrt(np.log(4 / trust) / 2 / len(u)) + np.sqrt(np.log(4 / trust) / 2 / len(p))
    ok = above_p > 2 * slack
    best = np.argmin(np.where(ok, (above_u + slack) / np.maximum(above_p, 1e-9), np.inf))
    return float(np.clip(above_u[best] / above_p[best], 0.02, 0.98))


def fit(positive: np.ndarray, unlabelled: np.ndarray, threshold: float = 0.3, rounds: int = 300, rate: float = 0.2, decay: float = 1e-5) -> ShapeModel:
    edges = [np.quantile(unlabelled[:, k], np.linspace(0, 1, BINS + 1)[1:-1]) for k in range(unlabelled.shape[1])]
    # the tails hold the rare shapes, so they get edges of their own
    edges = np.stack([np.sort(np.concatenate([e, np.quantile(unlabelled[:, k], [0.02])])) for k, e in enumerate(edges)])
    model = ShapeModel(edges, np.zeros(unlabelled.shape[1] * (BINS + 1)), 0.0, 0.5)
    bp, bu = model.bins(positive), model.bins(unlabelled)
    hp, hu = len(bp) // 2, len(bu) // 2
    w, b = _train(bp[:hp], bu[:hu], len(model.weights), None, rounds, rate, decay)
    model.prior = class_prior(w[bp[hp:]].sum(axis=1), w[bu[hu:]].sum(axis=1))
    model.weights, model.bias = _train(bp, bu, len(model.weights), model.prior, rounds, rate, decay)
    # the operating point: the widest gap of the unlabelled margins near the estimated share of negatives
    z = np.sort(model.margin(unlabelled))
    at, reach = (1 - model.prior) * len(z), max(2.0, 0.04 * len(z))
    low, high = int(max(0, at - reach)), int(min(len(z) - 1, at + reach))
    if high > low:
        k = low + int(np.argmax(np.diff(z[low : high + 1])))
        model.bias += np.log(threshold / (1 - threshold)) - (z[k] + z[k + 1]) / 2
    return model


def trained(docs: DataFrame, labels: DataFrame, positives: int = 6000, unlabelled: int = 12000) -> ShapeModel:
    """Fitted on the `positives` trusted ids and `unlabelled` other ids of least hash, all outside the held-out part."""
    known = labels.where(F.col("doc_id").isNotNull() & (F.col("quality") == 1) & ~held_out(5, 0)).select("doc_id").distinct()
    trusted = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(positives).withColumn("trusted", F.lit(True))
    others = docs.where(F.col("doc_id").isNotNull() & ~held_out(5, 0)).select("doc_id").distinct()
    others = others.orderBy(F.xxhash64("doc_id", F.lit("unlabelled")), "doc_id").limit(unlabelled).withColumn("trusted", F.lit(False))
    ids = trusted.union(others)  # at most positives + unlabelled rows
    wanted = docs.select("doc_id", "text").join(F.broadcast(ids.select("doc_id").distinct()), "doc_id", "left_semi")
    shape = {}
    for r in sorted(measured(wanted).collect()):
        shape.setdefault(r.doc_id, r.m)
    groups: dict[bool, list] = {True: [], False: []}
    for r in sorted(ids.collect()):
        if r.doc_id in shape:
            groups[r.trusted].append(shape[r.doc_id])
    if not groups[True] or not groups[False]:
        edges = np.zeros((N_MEASURES, BINS))
        return ShapeModel(edges, np.zeros(N_MEASURES * (BINS + 1)), -30.0, 0.5)
    return fit(np.array(groups[True]), np.array(groups[False]))


def score(docs: DataFrame, model: ShapeModel, doc: str = "doc_id", text: str = "text") -> DataFrame:
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for batch in batches:
            x = np.array([measures(v.as_py() or "") for v in batch.column(1)]).reshape(-1, N_MEASURES)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(shared.value.score(x))], ["doc_id", "score"])

    return docs.select(F.col(doc).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, "doc_id long, score double")


def op1_quality(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = score(docs, trained(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", held_out(5, 0).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


QUERIES = {"op1_quality": op1_quality}
ORACLES: dict[str, str] = {}
