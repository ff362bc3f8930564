import numpy as np
import pytest
import xxhash

from ivskyline.llm import simhash


def brute_components(values, radius=3):
    parent = {v: v for v in values}

    def root(v):
        while parent[v] != v:
            v = parent[v]
        return v

    for a in values:
        for b in values:
            if (a ^ b).bit_count() <= radius:
                x, y = root(a), root(b)
                parent[max(x, y)] = min(x, y)
    groups = {}
    for v in values:
        groups.setdefault(root(v), []).append(v)
    return sorted(sorted(g) for g in groups.values())


def test_fingerprint_by_hand():
    text = "One two\tTHREE  four É"
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in ("one two three", "two three four", "three four É")]
    want = sum(1 << b for b in range(64) if sum(h >> b & 1 for h in hashes) * 2 > 3)
    assert simhash.fingerprint(text) == want
    assert simhash.fingerprint("A b") == xxhash.xxh64_intdigest(b"a b", 42)
    assert simhash.fingerprint(None) == simhash.fingerprint(" \n\x0b") == 0


def test_hash_is_sparks(spark):
    got = spark.sql("select xxhash64('one two three')").first()[0]
    assert got % (1 << 64) == xxhash.xxh64_intdigest(b"one two three", 42)


@pytest.mark.parametrize("radius", [1, 2, 3])
def test_every_close_pair_shares_a_table(radius):
    rng = np.random.default_rng(radius)
    masks = simhash.covering_masks(list(range(64)), radius)
    assert len(masks) == 2 ** (radius + 1) - 1
    for _ in range(3000):
        flips = sum(1 << int(b) for b in rng.choice(64, radius, replace=False))
        assert any(not flips & m for m in masks)


@pytest.mark.parametrize("most", [2048, 4])
def test_links_and_components_equal_brute_force(spark, most):
    rng = np.random.default_rng(2)
    values = set()
    for _ in range(12):
        v = int(rng.integers(0, 2**63))
        for _ in range(12):
            for b in rng.choice(64, int(rng.integers(0, 4)), replace=False):
                v ^= 1 << int(b)
            values.add(v)
    values = sorted(values)
    frame = spark.createDataFrame([(simhash.signed(v),) for v in values], "fp long")
    edges = simhash.links(frame, 3, most)
    assert all(((r.u ^ r.v) % 2**64).bit_count() <= 3 for r in edges.collect())
    got = {}
    for r in simhash.components(edges).collect():
        got.setdefault(r.root, []).append(r.node % 2**64)
    assert sorted(sorted(g) for g in got.values()) == [g for g in brute_components(values) if len(g) > 1]


def test_groups_of_documents(spark):
    base = " ".join(f"w{k}" for k in range(400))
    rows = [(3, base), (8, base.replace("w200", "other")), (5, base.upper()), (1, "quite another text of its own here"), (2, None), (4, "  ")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r.component_id for r in simhash.near_duplicates(docs).collect()}
    assert got[3] == got[5] == 3 and got[2] == got[4] == 2 and got[1] == 1
    kept = sorted(r.doc_id for r in simhash.representatives(docs).collect())
    assert kept == sorted(set(got.values()))


def test_odd_rows(spark, odd_docs, no_docs):
    got = simhash.near_duplicates(odd_docs).collect()
    assert len(got) == 9
    assert {r.doc_id: r.component_id for r in got if r.doc_id}[5] == 1
    assert simhash.near_duplicates(no_docs).count() == 0
    kept = simhash.representatives(odd_docs)
    assert kept.columns == odd_docs.columns
    assert sorted(r.doc_id for r in kept.collect() if r.doc_id is not None) == [1, 2, 6, 7]


def test_null_and_repeated_ids_lose_no_text(spark):
    a, b = " ".join(f"a{k}" for k in range(60)), " ".join(f"b{k}" for k in range(60))
    rows = [(None, a), (None, b), (None, b), (4, a + " more"), (5, "five words that stand alone"), (5, "other words of the same id"), (5, "other words of the same id")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    kept = simhash.representatives(docs).collect()
    texts = [r.text for r in kept]
    assert b in texts and rows[4][1] in texts and rows[5][1] in texts and len(set(texts)) == len(texts)
    assert len(kept) == len({r.root for r in simhash.near_duplicates(docs).collect()})


def test_a_crowd_of_one_fingerprint_and_a_crowd_of_near_ones(spark):
    rng = np.random.default_rng(4)
    base = 0x0123456789ABCDEF
    near = sorted({base ^ int(rng.integers(0, 2**12)) << 20 for _ in range(3000)})
    far = [int(x) for x in rng.integers(0, 2**63, 500)]
    frame = spark.createDataFrame([(simhash.signed(v),) for v in near + far], "fp long")
    got = {}
    for r in simhash.components(simhash.links(frame, 3, 64, one_in=4)).collect():
        got.setdefault(r.root, []).append(r.node % 2**64)
    assert sorted(sorted(g) for g in got.values()) == [g for g in brute_components(near) if len(g) > 1]
    text = "the same text of all of them"
    docs = spark.createDataFrame([(k, text) for k in range(5, 4000)] + [(2, "another")], "doc_id long, text string")
    assert {(r.doc_id == 2, r.component_id) for r in simhash.near_duplicates(docs).collect()} == {(True, 2), (False, 5)}
