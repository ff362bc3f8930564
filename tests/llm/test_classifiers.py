import zlib

import numpy as np
import pytest

from ivskyline.llm import quality, toxicity

D = "/root/testdata/sf0.1"


@pytest.fixture(scope="module")
def labelled(spark):
    docs = spark.read.parquet(f"{D}/documents.parquet")
    rows = docs.join(spark.read.parquet(f"{D}/labels.parquet"), "doc_id").select("doc_id", "text", "toxic", "quality").collect()
    return sorted((r.doc_id, r.text or "", r.toxic, r.quality) for r in rows)


def part(rows, modulus, remainder):
    held = [zlib.crc32(str(r[0]).encode()) % modulus == remainder for r in rows]
    return [r for r, h in zip(rows, held, strict=True) if not h], [r for r, h in zip(rows, held, strict=True) if h]


def test_toxicity_on_held_out_documents(labelled):
    train, test = part(labelled, 3, 1)
    model = toxicity.fit([r[1] for r in train], [r[2] for r in train])
    y = np.array([r[2] for r in test])
    p = np.array([model.score(r[1]) for r in test]) >= 0.7
    assert (y & p).sum() / p.sum() > 0.93 and (y & p).sum() / y.sum() > 0.85


def test_toxic_sentences_are_found():
    rng = np.random.default_rng(0)
    words = [f"w{k}" for k in range(200)]
    sentence = lambda bad: " ".join([*rng.choice(words, 6), *(["nastyword"] if bad else [])]) + "."
    labels = [k % 3 == 0 for k in range(300)]
    texts = [" ".join(sentence(bad and j == 1) for j in range(4)) for bad in labels]
    model = toxicity.fit(texts, [int(x) for x in labels])
    text = "a fine start. here stands nastyword indeed. and an end."
    found = model.offending(text)
    assert [text[a:b].strip() for a, b, _ in found] == ["here stands nastyword indeed."]
    assert model.score(text) >= 0.7 > model.score("a fine start. and an end.")


def plain_score(model, text, threshold=0.7):
    """The noisy-or as a product over all sentences, and the sentences it blames."""
    p = []
    for m in toxicity.SENTENCE.finditer(text):
        words = set(toxicity.WORD.findall(m[0].lower()))
        x = sum(model.weights.get(f, 0.0) for w in words for f in toxicity.features(w))
        p.append((*m.span(), 1 / (1 + np.exp(-(model.bias + x)))))
    clean = np.prod([1 - q for *_, q in p]) if p else 1.0
    odds = min(max((1 - clean) / max(clean, 1e-300), 1e-13), np.exp(30))
    score = 1 / (1 + 1 / (odds * np.exp(model.shift)))
    top = max((q for *_, q in p), default=0)
    return score, {(a, b) for a, b, q in p if q >= 0.5 or score >= threshold and q == top and q > 1 / (1 + np.exp(-model.bias))}


def test_whole_table_toxicity_against_a_plain_noisy_or(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = toxicity.trained(docs, labels)
    y = {r.doc_id: r.toxic for r in labels.collect()}
    rows = sorted((r.doc_id, r.text or "") for r in docs.collect())
    train, _ = part([r for r in rows if r[0] in y], 3, 1)
    local = toxicity.fit([t for _, t in train], [y[k] for k, _ in train])
    assert local.weights.keys() == model.weights.keys() and all(abs(local.weights[k] - v) < 1e-6 for k, v in model.weights.items())
    assert min(model.weights.values()) > 0 and abs(local.bias - model.bias) < 1e-6 and abs(local.shift - model.shift) < 1e-6
    got = {r.doc_id: r for r in toxicity.op7_toxicity(spark, sf).collect()}
    assert set(got) == {k for k, _ in rows}
    for k, t in rows:
        score, spans = plain_score(model, t)
        assert abs(got[k].score - score) < 1e-6 and got[k].predicted == (got[k].score >= 0.7)
        found = {tuple(map(int, s.split(":"))) for s in got[k].offending.split(",") if s}
        assert found == spans and (found or not got[k].predicted)


def test_whole_table_quality_against_a_plain_model(spark, sf):
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = quality.trained(docs, labels)
    got = {r.doc_id: r for r in quality.op1_quality(spark, sf).collect()}
    rows = [(r.doc_id, r.text or "") for r in docs.collect()]
    assert set(got) == {k for k, _ in rows}
    want = model.score(np.array([quality.measures(t) for _, t in rows]))
    for (k, _), p in zip(rows, want, strict=True):
        assert abs(got[k].score - p) < 1e-9 and got[k].predicted == (got[k].score >= 0.3) and got[k].held_out == (zlib.crc32(str(k).encode()) % 5 == 0)


def test_toxicity_odd_rows(spark, odd_docs, no_docs):
    model = toxicity.fit(["bad bad"] * 30 + ["good"] * 30, [1] * 30 + [0] * 30)
    out = toxicity.score(odd_docs, model).collect()
    assert len(out) == 9 and all(0 <= r.score <= 1 for r in out)
    assert toxicity.score(no_docs, model).count() == 0
    assert toxicity.accepted(odd_docs, model).count() == 9 and toxicity.accepted(odd_docs, model).columns == odd_docs.columns
    none = toxicity.trained(odd_docs, spark.createDataFrame([], "doc_id long, quality int, toxic int"))
    assert none.score("anything") < 0.01
    one_kind = toxicity.trained(odd_docs, spark.createDataFrame([(1, 1, 0), (None, 1, 1), (3, None, None)], "doc_id long, quality int, toxic int"))
    assert one_kind.score("anything") < 0.7


def test_held_out_parts(spark):
    rows = spark.createDataFrame([(k,) for k in range(50)] + [(None,)], "doc_id long").select("doc_id", toxicity.held_out(3, 1).alias("a"), quality.held_out(5, 0).alias("b")).collect()
    for r in rows:
        crc = zlib.crc32(str(r.doc_id).encode())
        assert (r.a, r.b) == ((crc % 3 == 1, crc % 5 == 0) if r.doc_id is not None else (False, False))


def test_quality_on_held_out_documents(labelled):
    train, test = part(labelled, 5, 0)
    m = lambda rows: np.array([quality.measures(r[1]) for r in rows])
    x = m(train)
    positive = np.array([r[3] == 1 for r in train])
    model = quality.fit(x[positive], x)  # the unlabelled sample: everything, without labels
    share = positive.mean()
    assert abs(model.prior - share) < 0.06
    y = np.array([r[3] for r in test])
    p = model.score(m(test)) >= 0.3
    assert (p == (y == 1)).mean() > 0.97


def test_prior_of_a_known_mixture():
    rng = np.random.default_rng(0)
    p = rng.normal(2, 1, 4000)
    u = np.concatenate([rng.normal(2, 1, 2400), rng.normal(-2, 1, 1600)])
    assert abs(quality.class_prior(p, u) - 0.6) < 0.05


def test_quality_odd_rows(spark, odd_docs, no_docs):
    rng = np.random.default_rng(1)
    model = quality.fit(rng.random((50, quality.N_MEASURES)), rng.random((60, quality.N_MEASURES)))
    out = quality.score(odd_docs, model).collect()
    assert len(out) == 9 and all(0 <= r.score <= 1 for r in out)
    assert quality.score(no_docs, model).count() == 0
    none = quality.trained(odd_docs, spark.createDataFrame([], "doc_id long, quality int, toxic int"))
    assert max(r.score for r in quality.score(odd_docs, none).collect()) < 0.01
