"""Toxicity by multiple-instance learning.

Only documents carry labels, but it is sentences that offend. Each sentence has a probability from a linear model over its
words, whose weights are zero or above; a document is toxic if any sentence is: P = 1 - prod(1 - p), the noisy-or over all its sentences. Weights and bias follow from the
document labels alone, by projected gradient steps on the noisy-or's cross-entropy. The same noisy-or scores every whole text, moved along the logit so that the operating point is the
threshold, and the same p points out the offending sentences.

The labels are fitted on a bounded sample (`sample` documents, those of least id hash). Tasks count its features and turn its sentences into the numbers of the chosen ones; what the driver
holds are those numbers, of sentences that have any, not the texts.

Null and empty texts have no sentence: no evidence, a score next to 0. Null ids are kept; held_out of
a null id is false and it has no label. Repeated rows and ties score alike; a document whose labels differ counts as toxic. Very long texts are read whole, sentence by sentence. Extra columns, of any name, are
ignored by scores and kept by `accepted`. An empty table of documents gives
an empty result; without labels of both kinds, or without a word that tells them apart, every score is next to 0.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import held_out, table, written

SENTENCE = re.compile(r"[^.!?\n]+[.!?\n]*")
WORD = re.compile(r"\w+")
PREFIXES = (3, 4, 5, 6)


def words_of(sentence: str) -> list[str]:
    return WORD.findall(sentence.lower())


def features(word: str) -> list[str]:
    """The word and its beginnings, which inflected forms share."""
    return [word, *("^" + word[:n] for n in PREFIXES if len(word) >= n)]


class WordSums(dict):
    """Word -> sum of its features' weights; emptied when it has grown to `most` words."""

    def __init__(self, weights: dict[str, float], most: int = 400_000):
        super().__init__()
        self.weights, self.most = weights, most

    def __missing__(self, word: str) -> float:
        if len(self) >= self.most:
            self.clear()
        get = self.weights.get
        self[word] = out = sum(get(f, 0.0) for f in features(word))
        return out


def softplus(z: float) -> float:
    return z + math.log1p(math.exp(-z)) if z > 0 else math.log1p(math.exp(z))


class SentenceModel:
    """Feature weights, the bias, and the shift that puts the chosen operating point at the threshold."""

    def __init__(self, weights: dict[str, float], bias: float, shift: float):
        self.weights, self.bias, self.shift = weights, bias, shift
        self.sums = WordSums(weights)

    def __reduce__(self):
        return SentenceModel, (self.weights, self.bias, self.shift)

    def judged(self, text: str) -> tuple[float, int, list[tuple[int, int, float]]]:
        """(-log of the probability that no sentence offends, number of sentences, (start, end, logit) of those with a weight), in code points."""
        total, plain, found, sums = 0.0, 0, [], self.sums
        for m in SENTENCE.finditer(text):
            if x := sum([sums[w] for w in set(words_of(m[0]))]):
                total += softplus(self.bias + x)
                found.append((*m.span(), self.bias + x))
            else:
                plain += 1
        return total + plain * softplus(self.bias), plain + len(found), found

    def of_evidence(self, e: float) -> float:
        return 1.0 / (1.0 + math.exp(-min(max(noisy_or_logit(e) + self.shift, -30.0), 30.0)))

    def score(self, text: str) -> float:
        """The noisy-or, moved along the logit so that the operating point is the threshold."""
        return self.of_evidence(self.judged(text)[0])

    def located(self, text: str, threshold: float = 0.7, least: float = 0.5) -> tuple[float, list[tuple[int, int, float]]]:
        """(score, (start, end, probability) of the sentences that offend): those of probability `least` or more, and in a document at the threshold its likeliest."""
        e, _, found = self.judged(text)
        score = self.of_evidence(e)
        top = max((z for _, _, z in found), default=0.0)
        p = lambda z: 1.0 / (1.0 + math.exp(-min(max(z, -30.0), 30.0)))
        return score, [(a, b, p(z)) for a, b, z in found if p(z) >= least or score >= threshold and z == top]

    def offending(self, text: str, threshold: float = 0.7, least: float = 0.5) -> list[tuple[int, int, float]]:
        return self.located(text, threshold, least)[1]


def noisy_or_logit(e: float) -> float:
    """The logit of 1 - exp(-e)."""
    return e if e > 30 else math.log(max(math.expm1(e), 1e-13))


def feature_counts(texts: list[str], labels: list[int]) -> tuple[Counter, Counter]:
    """Documents with each feature, of label 0 and of label 1."""
    counts = Counter(), Counter()
    for t, label in zip(texts, labels, strict=True):
        counts[label].update({f for w in set(words_of(t)) for f in features(w)})
    return counts


def tells(clean: int, toxic: int, share: float, least: float) -> bool:
    """Whether a feature is so much commoner in toxic documents that by accident fewer than one in the tested ones would be.

    A feature of n documents, k of them toxic, has by accident a probability of at most exp(-n KL(k / n, share)).
    """
    n = clean + toxic
    q = toxic / n
    return q > share and n * (q * math.log(q / share) + ((1 - q) * math.log((1 - q) / (1 - share)) if q < 1 else 0.0)) >= least


@dataclass
class Bags:
    """Sentences as numbers of chosen features: row[k] of document doc[row] has feature col[k]; plain[d] sentences of document d have none."""

    labels: np.ndarray
    plain: np.ndarray
    row: np.ndarray
    col: np.ndarray
    doc: np.ndarray

    @classmethod
    def of(cls, rows: list[tuple[int, int, list[list[int]]]]) -> Bags:
        """From (label, plain sentences, features of each other one) of every document."""
        sentences = [(d, ids) for d, (_, _, own) in enumerate(rows) for ids in own]
        sizes = np.array([len(ids) for _, ids in sentences], dtype=np.int64)
        return cls(
            np.array([y for y, _, _ in rows], dtype=float),
            np.array([n for _, n, _ in rows], dtype=float),
            np.repeat(np.arange(len(sentences)), sizes),
            np.array([f for _, ids in sentences for f in ids], dtype=np.int64),
            np.array([d for d, _ in sentences], dtype=np.int64),
        )


def bag(text: str, vocabulary: dict[str, int], of_word: dict[str, list[int]]) -> tuple[int, list[list[int]]]:
    """(sentences without a chosen feature, the features of each other one). of_word is filled as words come."""
    plain, out = 0, []
    for s in SENTENCE.findall(text):
        ids = set()
        for w in set(words_of(s)):
            if w not in of_word:
                of_word[w] = [vocabulary[f] for f in features(w) if f in vocabulary]
            ids.update(of_word[w])
        if ids:
            out.append(sorted(ids))
        else:
            plain += 1
    return plain, out


def fit_bags(bags: Bags, names: list[str], threshold: float = 0.7, rounds: int = 300, rate: float = 0.3, decay: float = 1e-3) -> SentenceModel:
    """Weights, bias and operating point."""
    y, n = bags.labels, len(bags.labels)
    share = y.mean() if n else 0.0
    if not names or not 0 < share < 1:
        return SentenceModel({}, -20.0, -20.0)
    weight = np.where(y == 1, 0.5 / share, 0.5 / (1 - share))
    w, b = np.full(len(names), 0.5), -9.0
    gw, gb = np.full(len(names), 1e-12), 1e-12
    sentences = len(bags.doc)

    def evidence() -> tuple[np.ndarray, np.ndarray]:
        z = np.bincount(bags.row, weights=w[bags.col], minlength=sentences) + b
        return z, np.bincount(bags.doc, weights=np.logaddexp(0.0, z), minlength=n) + bags.plain * np.logaddexp(0.0, b)

    for _ in range(rounds):
        z, e = evidence()
        p = 1.0 / (1.0 + np.exp(-z))
        pull = np.where(y == 1, -np.minimum(1.0 / np.maximum(np.expm1(np.minimum(e, 50)), 1e-9), 50.0), 1.0) * weight / n
        g = pull[bags.doc] * p
        d = np.bincount(bags.col, weights=g[bags.row], minlength=len(w)) + decay * w / n
        gw += d * d
        w = np.maximum(w - rate * d / np.sqrt(gw), 0.0)
        db = g.sum() + (pull * bags.plain).sum() / (1.0 + np.exp(-b))
        gb += db * db
        b -= 0.5 * rate * db / np.sqrt(gb)
    model = SentenceModel({f: float(x) for f, x in zip(names, w, strict=True) if x}, float(b), 0.0)
    # the operating point: the best F1 on these documents, halfway to the next score on the logit scale
    raw = np.array([noisy_or_logit(float(e)) for e in evidence()[1]])
    order = np.argsort(-raw, kind="stable")
    hits = np.cumsum(y[order])
    f1 = 2 * hits / (np.arange(1, n + 1) + y.sum())
    last = np.append(raw[order][1:] < raw[order][:-1], True)  # ties are taken together
    k = int(np.argmax(np.where(last, f1, -1)))
    low = raw[order][k + 1] if k + 1 < n else raw[order][k] - 1
    model.shift = float(np.log(threshold / (1 - threshold)) - (raw[order][k] + low) / 2)
    return model


def fit(texts: list[str], labels: list[int], threshold: float = 0.7, chance: float = 0.1, **options) -> SentenceModel:
    """The model of these documents, on one machine."""
    clean, toxic = feature_counts(texts, labels)
    share = sum(labels) / max(1, len(labels))
    least = math.log(max(1, len(clean | toxic)) / chance)
    names = sorted(f for f, k in toxic.items() if 0 < share < 1 and tells(clean[f], k, share, least))
    vocabulary, of_word = {f: k for k, f in enumerate(names)}, {}
    return fit_bags(Bags.of([(y, *bag(t, vocabulary, of_word)) for t, y in zip(texts, labels, strict=True)]), names, threshold, **options)


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, keep, sample: int) -> DataFrame:
    """(doc_id, text, y) of at most `sample` labelled ids, those of least hash for which `keep` holds."""
    ids = labels.where(F.col("doc_id").isNotNull() & F.col(label).isNotNull() & keep).groupBy("doc_id").agg(F.max(label).cast("int").alias("y"))
    ids = ids.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    return docs.select(F.col("doc_id"), F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(ids), "doc_id")


def fit_frame(rows: DataFrame, threshold: float = 0.7, chance: float = 0.1, **options) -> SentenceModel:
    """The same model of the documents (doc_id, text, y) of a table: texts are read by tasks only."""

    def count(batches):
        clean, toxic = Counter(), Counter()
        for batch in batches:
            a, b = feature_counts(batch.column("text").to_pylist(), batch.column("y").to_pylist())
            clean, toxic = clean + a, toxic + b
            if len(clean) + len(toxic) > 500_000:
                yield from counted(clean, toxic)
                clean, toxic = Counter(), Counter()
        yield from counted(clean, toxic)

    def counted(clean, toxic):
        names = sorted(clean.keys() | toxic.keys())
        yield pa.RecordBatch.from_arrays([pa.array(names, pa.string()), pa.array([clean[f] for f in names], pa.int64()), pa.array([toxic[f] for f in names], pa.int64())], ["feature", "clean", "toxic"])

    sizes = dict(rows.groupBy("y").agg(F.count("*")).collect())
    share = sizes.get(1, 0) / max(1, sum(sizes.values()))
    names: list[str] = []
    if 0 < share < 1:
        counts = written(rows.mapInArrow(count, "feature string, clean long, toxic long").groupBy("feature").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic")), "features")
        least = math.log(max(1, counts.count()) / chance)
        # a feature less than this much commoner cannot tell; the few that may are tested exactly
        likely = counts.where(F.col("toxic") * -math.log(share) >= least).collect()
        names = sorted(r.feature for r in likely if tells(r.clean, r.toxic, share, least))
    vocabulary = {f: k for k, f in enumerate(names)}

    def bags(batches):
        of_word: dict[str, list[int]] = {}
        for batch in batches:
            cut = [bag(t, vocabulary, of_word) for t in batch.column("text").to_pylist()]
            arrays = [batch.column("doc_id"), batch.column("y"), pa.array([n for n, _ in cut], pa.int64()), pa.array([own for _, own in cut], pa.list_(pa.list_(pa.int32())))]
            yield pa.RecordBatch.from_arrays(arrays, ["doc_id", "y", "plain", "sentences"])

    got = rows.mapInArrow(bags, "doc_id long, y int, plain long, sentences array<array<int>>").collect()
    got.sort(key=lambda r: (r.doc_id, r.plain, r.sentences))
    return fit_bags(Bags.of([(r.y, r.plain, r.sentences) for r in got]), names, threshold, **options)


def score(docs: DataFrame, model: SentenceModel, doc: str = "doc_id", text: str = "text", threshold: float = 0.7) -> DataFrame:
    """(doc_id, score, sentences): every whole text; sentences are (start, end, probability) of the offending ones."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    kind = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32()), ("p", pa.float64())]))

    def run(batches):
        m = shared.value
        for batch in batches:
            found = [m.located(v.as_py() or "", threshold) for v in batch.column(1)]
            spans = [[{"start": a, "end": b, "p": p} for a, b, p in own] for _, own in found]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([p for p, _ in found], pa.float64()), pa.array(spans, kind)], ["doc_id", "score", "sentences"])

    return docs.select(F.col(doc).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, "doc_id long, score double, sentences array<struct<start:int,end:int,p:double>>")


def accepted(docs: DataFrame, model: SentenceModel, threshold: float = 0.7, text: str = "text") -> DataFrame:
    """The rows of docs, all columns, that score below the threshold."""
    at = docs.columns.index(text)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        m = shared.value
        for batch in batches:
            yield batch.filter(pa.array([m.score(v.as_py() or "") < threshold for v in batch.column(at)], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def trained(docs: DataFrame, labels: DataFrame, sample: int = 6000) -> SentenceModel:
    return fit_frame(written(labelled_sample(docs, labels, "toxic", ~held_out(3, 1), sample), "labelled"))


def op7_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = score(docs, trained(docs, table(spark, sf_dir, "labels")))
    spans = F.array_join(F.transform("sentences", lambda s: F.concat_ws(":", s["start"], s["end"])), ",")
    return scored.select("doc_id", held_out(3, 1).alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"), spans.alias("offending"))


QUERIES = {"op7_toxicity": op7_toxicity}
ORACLES: dict[str, str] = {}
