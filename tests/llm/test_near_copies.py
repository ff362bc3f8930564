import corpus_pipeline as P
import numpy as np
from ivskyline.llm import near_copies as N
from ivskyline.llm.common import table


def exact(a, b):
    x, y = ({tuple(p[k : k + 5]) for k in range(max(1, len(p) - 4))} for p in (a.lower().split(), b.lower().split()))
    return len(x & y) / len(x | y)


def test_stage_drops_pairs_from_similarity_08_on(spark):
    rng = np.random.default_rng(1)
    rows, want = [], []
    for k in range(60):
        words = [f"w{x}" for x in rng.integers(0, 5000, 200)]
        other = list(words)
        for at in rng.choice(200, int(rng.integers(1, 9)), replace=False):
            other[at] = "changed"
        rows += [(2 * k, " ".join(words)), (2 * k + 1, " ".join(other))]
        want += [2 * k] if exact(rows[-2][1], rows[-1][1]) >= 0.8 else [2 * k, 2 * k + 1]
    assert 60 < len(want) < 120
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(r.doc_id for r in P.drop_near_duplicates(spark, docs, "").collect()) == want


def test_chain_whose_ends_are_not_similar(spark):
    words = [f"w{x}" for x in range(300)]
    rows = [(k, " ".join(words[8 * k : 8 * k + 200])) for k in range(10)]
    got = N.near_copies(spark.createDataFrame(rows, "doc_id long, text string"))
    assert exact(rows[0][1], rows[9][1]) < 0.5 and {r.component_id for r in got.collect()} == {0}


def test_equals_brute_force(spark, sf):
    docs = table(spark, sf, "documents")
    rows = sorted((r.doc_id, r.text or "") for r in docs.collect())
    group = {k: k for k, _ in rows}
    for j, (b, y) in enumerate(rows):
        for a, x in rows[:j]:
            if group[a] != group[b] and exact(x, y) >= 0.8:
                low, high = sorted((group[a], group[b]))
                group = {k: low if g == high else g for k, g in group.items()}
    assert {r.doc_id: r.component_id for r in N.near_copies(docs).collect()} == group


def test_odd_rows(spark, odd_docs, no_docs):
    assert N.near_copies(odd_docs).count() == 9 and N.near_copies(no_docs).count() == 0
    kept = N.representatives(odd_docs)
    assert kept.columns == odd_docs.columns
    assert sorted(r.doc_id for r in kept.collect() if r.doc_id is not None) == [1, 2, 6, 7]


def test_null_and_repeated_ids_lose_no_text(spark):
    a, b = " ".join(f"a{k}" for k in range(60)), " ".join(f"b{k}" for k in range(60))
    rows = [(None, a), (None, b), (None, b), (4, a + " more"), (5, "five words that stand alone"), (5, "other words of the same id"), (5, "other words of the same id")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    kept = N.representatives(docs).collect()
    texts = [r.text for r in kept]
    assert b in texts and rows[4][1] in texts and rows[5][1] in texts and len(set(texts)) == len(texts)
    assert (a in texts) != (a + " more" in texts)
    assert len(kept) == len({r.root for r in N.near_copies(docs).collect()})


def test_prefixes_lose_no_similar_pair_and_part_relatives(spark):
    rng = np.random.default_rng(2)
    base = np.unique(rng.integers(0, 2**62, 150))
    sets = []
    for k in range(60):  # from hardly changed to about half
        own = base.copy()
        at = rng.choice(len(base), int(rng.integers(1, 50)), replace=False)
        own[at] = rng.integers(0, 2**62, len(at))
        sets.append(np.unique(own[: int(rng.integers(120, 150))]))
    sets += [np.array([k, 7]) for k in range(3)] + [np.array([9])]
    rows = [(k, x.tolist()) for k, x in enumerate(sets)]
    frame = spark.createDataFrame(rows, "node long, shingles array<long>").cache()
    labels = spark.createDataFrame([(k, k // 2) for k in range(len(sets))], "node long, label long")
    met = {tuple(r) for r in N.sharing(labels, frame, 0.8).collect()}
    every = [(a, b) for a in range(len(sets)) for b in range(a + 1, len(sets)) if a // 2 != b // 2]
    similar = {(a, b) for a, b in every if len(x := np.intersect1d(sets[a], sets[b])) / (len(sets[a]) + len(sets[b]) - len(x)) >= 0.8}
    assert similar and similar <= met and len(met) < len(every) / 2


def test_shingles_are_made_for_the_contents_asked_for_alone(spark, sf):
    docs = table(spark, sf, "documents")
    sketched = N.sketches(docs, "doc_id", "text").cache()
    assert "shingles" not in sketched.columns
    from pyspark.sql import functions as F

    firsts = sketched.groupBy("node").agg(F.min("doc_id").alias("least")).cache()
    some = firsts.where("node % 7 = 0").select("node").cache()
    got = {r.node: r.shingles for r in N.shingled(some, docs, firsts, "doc_id", "text").collect()}
    assert set(got) == {r.node for r in some.collect()}
    sizes = {r.node: r["size"] for r in sketched.collect()}
    assert all(len(v) == sizes[k] for k, v in got.items())


def test_mere_relatives_of_a_large_group_do_not_meet(spark):
    """Copies of one text, each changed in places of its own so that most pairs are 0.65 to 0.8 alike: pairs that meet stay few, and no similar pair is among the others."""
    rng = np.random.default_rng(3)
    base, own = np.unique(rng.integers(0, 2**62, 150)), rng.integers(0, 2**62, (12, len(np.unique(rng.integers(0, 2**62, 150)))))
    sets = []
    for _ in range(120):  # changed shingles are shared as well, so prefixes meet
        x = base.copy()
        at = rng.choice(len(x), int(rng.integers(4, 24)), replace=False)
        x[at] = own[rng.integers(0, 12, len(at)), at]
        sets.append(np.unique(x))
    frame = spark.createDataFrame([(k, x.tolist()) for k, x in enumerate(sets)], "node long, shingles array<long>").cache()
    labels = spark.createDataFrame([(k, k) for k in range(len(sets))], "node long, label long")
    met = {tuple(r) for r in N.sharing(labels, frame, 0.8).collect()}
    alike = lambda a, b: len(x := np.intersect1d(sets[a], sets[b])) / (len(sets[a]) + len(sets[b]) - len(x))
    every = {(a, b): alike(a, b) for b in range(len(sets)) for a in range(b)}
    similar = {k for k, v in every.items() if v >= 0.8}
    assert similar and similar <= met and len(met) < 2 * len(similar) < len(every) / 2


def test_parities_part_no_similar_pair(spark):
    rng = np.random.default_rng(4)
    rows = []
    for k in range(80):
        a = np.unique(rng.integers(0, 2**63, int(rng.integers(1, 2000)), dtype=np.uint64))
        b = a.copy()
        at = rng.choice(len(b), int(rng.uniform(0, 0.5) * len(b)), replace=False)
        b[at] = rng.integers(0, 2**63, len(at), dtype=np.uint64)
        rows += [(2 * k, a), (2 * k + 1, np.unique(b))]
    sets = dict(rows)
    frame = spark.createDataFrame([(k, len(x), N.parities(x).tolist()) for k, x in rows], "node long, size long, parity array<long>")
    pairs = spark.createDataFrame([(2 * k, 2 * k + 1) for k in range(80)] + [(2 * k, 2 * k + 3) for k in range(79)], "u long, v long")
    kept = {tuple(r) for r in N.likely(pairs, frame, 0.8).collect()}
    alike = lambda a, b: len(x := np.intersect1d(sets[a], sets[b])) / (len(sets[a]) + len(sets[b]) - len(x))
    assert {(u, v) for u, v in pairs.collect() if alike(u, v) >= 0.8} <= kept and not any(v - u == 3 and max(len(sets[u]), len(sets[v])) < 500 and min(len(sets[u]), len(sets[v])) > 20 for u, v in kept)
