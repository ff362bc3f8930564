import hashlib

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from ivskyline.llm import substrings as S
from ivskyline.llm.common import NULL_ID


def covered(texts, length):
    seen, out = set(), []
    for t in texts:
        c = bytearray(len(t))
        for k in range(len(t) - length + 1):
            w = t[k : k + length]
            if w in seen:
                c[k : k + length] = b"\1" * length
            seen.add(w)
        out.append(bytes(c))
    return out


@settings(max_examples=150, deadline=None)
@given(st.lists(st.text("ab", min_size=1, max_size=60) | st.binary(min_size=1, max_size=40).map(lambda b: b.hex()), min_size=1, max_size=6), st.sampled_from([3, 8, 20]))
def test_two_stage_order_and_groups(texts, length):
    strings = [t.encode() for t in texts]
    found = S.repeated_windows(strings, np.arange(len(strings)), np.zeros(len(strings), dtype=np.int64), length)
    got = [bytearray(len(s)) for s in strings]
    for d, k in found.tolist():
        got[d][k : k + length] = b"\1" * length
    assert [bytes(g) for g in got] == covered(strings, length)
    data = np.zeros(sum(map(len, strings)) + len(strings) + length, dtype=np.uint8)
    at, wanted = 0, []
    for s in strings:
        data[at : at + len(s)] = np.frombuffer(s, dtype=np.uint8) + 1
        wanted += range(at, at + max(0, len(s) - length + 1))
        at += len(s) + 1
    if wanted:
        order, raw = S.two_stage_order(data, np.array(wanted), length), data.tobytes()
        assert sorted(order.tolist()) == wanted
        assert all(raw[a : a + length] <= raw[b : b + length] for a, b in zip(order[:-1], order[1:], strict=True))


def cases():
    rng = np.random.default_rng(5)
    words = ["".join(chr(97 + c) for c in rng.integers(0, 26, rng.integers(2, 9))) for _ in range(3000)]
    prose = lambda n: " ".join(words[k] for k in rng.integers(0, len(words), n))
    passage, line = prose(60), prose(25)
    texts = [prose(120) for _ in range(25)]
    texts += [t.replace(t[200:210], "changed on") for t in texts[:6]]
    texts += texts[:3]
    texts += [prose(20) + passage + prose(20) for _ in range(8)] + [f"{prose(10)}\n{line}\n{prose(9)}" for _ in range(20)]
    texts += ["ha " * 400, "é" * 300, "x" * 99, "", "ab" * 60 + prose(30) + "ab" * 60, prose(9000)]
    return texts


def check(spark, texts, most):
    docs = spark.createDataFrame([(k, t) for k, t in enumerate(texts)], "doc_id long, text string")
    want = covered([t.encode() for t in texts], 100)
    for r in S.deduplicated(docs, most=most).collect():
        data, c = texts[r.doc_id].encode(), want[r.doc_id]
        kept = bytes(x for x, y in zip(data, c, strict=True) if not y)
        assert (r.n_bytes, r.n_removed, r.n_spans) == (len(data), sum(c), len([x for x in c.split(b"\0") if x])), r.doc_id
        assert r.kept == kept and r.kept_sha256 == hashlib.sha256(kept).hexdigest()


def test_removal_equals_brute_force(spark):
    check(spark, cases(), 1000)


def test_hot_owners_are_dealt_by_window(spark):
    check(spark, cases(), 2)


def test_long_texts_are_cut_into_blocks(spark):
    texts = cases()
    text = texts[-1]
    assert len(text) > S.BLOCK
    check(spark, [text, text, "start " + text[:40_000]], 1000)


def test_odd_rows(spark, odd_docs, no_docs):
    rows = S.deduplicated(odd_docs.withColumn("kind", odd_docs.score)).collect()
    got = {r.doc_id: r for r in rows}
    assert sorted(r.doc_id for r in rows) == [NULL_ID, 1, 2, 3, 4, 5, 6, 7, 7]
    assert got[2].n_bytes == 0 and got[5].n_removed == 0
    assert S.deduplicated(no_docs).count() == 0


def test_rows_that_repeat_an_id_are_documents_of_their_own(spark):
    a, b = "a first text of some length, that " * 6, "b second text of some length, that " * 6
    docs = spark.createDataFrame([(2, a), (1, b), (2, a), (None, b), (1, a)], "doc_id long, text string")
    got = sorted((r.doc_id, r.n_removed, r.n_bytes) for r in S.deduplicated(docs).collect())
    own = covered([b.encode(), a.encode(), b.encode(), a.encode(), a.encode()], 100)
    ids = [NULL_ID, 1, 1, 2, 2]
    assert got == sorted((k, sum(c), len(c)) for k, c in zip(ids, own, strict=True))
