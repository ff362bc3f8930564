import numpy as np
import pytest

from ivskyline.llm import decontaminate as D

ITEMS = [(1, "The quick brown fox jumps over the lazy dog, while seven wizards boil oil in a kettle."), (2, "Question: which of the two planets was found first, and by whom was it named? Answer: the outer."), (3, "short one"), (4, None), (5, "")]


def distance(a, b):
    row = list(range(len(b) + 1))
    best = None
    row = [0] * (len(b) + 1)
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    best = min(row)
    return best


def test_bit_parallel_distance():
    rng = np.random.default_rng(0)
    for _ in range(200):
        a = bytes(rng.integers(97, 100, rng.integers(1, 20)).astype(np.uint8))
        b = bytes(rng.integers(97, 100, rng.integers(0, 30)).astype(np.uint8))
        assert D.edit_distance_within(a, b)[0] == distance(a, b)


def edited(rng, text, n):
    t = list(text)
    for _ in range(n):
        k = int(rng.integers(0, len(t)))
        op = rng.integers(3)
        if op == 0:
            t[k] = "q"
        elif op == 1:
            t.pop(k)
        else:
            t.insert(k, "z")
    return "".join(t)


def prose(rng, n):
    return " ".join("".join(chr(97 + c) for c in rng.integers(0, 26, rng.integers(2, 8))) for _ in range(n))


def test_recall_of_edited_items_and_no_false_finds():
    rng = np.random.default_rng(1)
    items = [(k, D.normal(prose(rng, 30))) for k in range(60)]
    index = D.Index(items)
    hit = sum(k in {h[0] for h in index.found([D.normal(prose(rng, 40) + " " + edited(rng, t.decode(), 8) + " " + prose(rng, 40))])[0]} for k, t in items)
    assert hit >= 57
    assert not any(index.found([D.normal(prose(rng, 300)) for _ in range(50)]))


def test_embedding_keeps_close_strings_close():
    rng = np.random.default_rng(2)
    walks = D.Walks(8, 8, 3, 11)
    texts = [prose(rng, 30).encode()[:150] for _ in range(40)]
    near = [edited(rng, t.decode(), 3).encode().ljust(150)[:150] for t in texts]
    sizes = np.full(40, 150)
    keys = lambda x: walks.of(D._padded(x, 150), sizes)
    close = (keys(texts) == keys(near)).any(axis=1).mean()
    far = (keys(texts) == np.roll(keys(texts), 1, axis=0)).any(axis=1).mean()
    assert close > 0.95 and far < 0.3
    assert D.tables_needed(0.9, 0.45, 3) <= 64


def test_finds_and_clean_rows(spark):
    rng = np.random.default_rng(3)
    rows = [(1, prose(rng, 50) + " " + ITEMS[0][1].upper() + prose(rng, 10)), (2, prose(rng, 80)), (3, edited(rng, ITEMS[1][1], 6)), (4, "this is a short one here"), (5, None), (6, ""), (7, "a shorty one")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    bench = spark.createDataFrame(ITEMS, "item_id long, text string")
    found = {(r.doc_id, r.item_id): r.distance for r in D.contamination(docs, bench).collect()}
    assert set(found) == {(1, 1), (3, 2), (4, 3)} and found[1, 1] == 0
    assert sorted(r.doc_id for r in D.clean(docs, bench).collect()) == [2, 5, 6, 7]
    sliced = {(r.doc_id, r.item_id): r.distance for r in D.contamination(docs, bench, slice_bytes=64).collect()}
    assert sliced == found


def test_places_across_blocks(spark):
    rng = np.random.default_rng(4)
    text = prose(rng, 30_000)
    at = text.index(" ", D.BLOCK - 40)
    docs = spark.createDataFrame([(1, text[:at] + " " + ITEMS[0][1] + text[at:])], "doc_id long, text string")
    bench = spark.createDataFrame(ITEMS[:1], "item_id long, text string")
    r = D.contamination(docs, bench).first()
    assert r.distance == 0 and abs(r.start_byte - at) < 3


@pytest.mark.parametrize("share", [0.05, 0.1, 0.15, 0.2])
@pytest.mark.parametrize("size", [80, 150, 400])
def test_recall_up_to_the_full_ratio(size, share):
    rng = np.random.default_rng(size)
    items = [(k, D.normal(prose(rng, size))[:size].strip()) for k in range(60)]
    index = D.Index(items)
    texts = [D.normal(prose(rng, 40) + " " + edited(rng, t.decode(), int(share * len(t))) + " " + prose(rng, 40)) for _, t in items]
    hit = sum(k in {h[0] for h in own} for (k, _), own in zip(items, index.found(texts), strict=True))
    assert hit >= 54


def evenly_edited(text, period, kind):
    out = bytearray()
    for k, c in enumerate(text):
        if k % period != period - 1:
            out.append(c)
            continue
        now = ("sub", "ins", "del")[k // period % 3] if kind == "mix" else kind
        if now != "del":
            out += b"q" if now == "sub" else bytes([ord("q"), c])
    return bytes(out)


@pytest.mark.parametrize("kind", ["sub", "ins", "del", "mix"])
@pytest.mark.parametrize("period", [5, 6, 7, 8, 9, 10, 14, 16])
def test_edits_at_even_distances_hide_nothing(period, kind):
    rng = np.random.default_rng(9)
    items = [(k, D.normal(prose(rng, 80))[: 100 + 5 * k].strip()) for k in range(40)]
    texts = [D.normal(prose(rng, 30)) + b" " + evenly_edited(t, period, kind) + b" " + D.normal(prose(rng, 30)) for _, t in items]
    assert sum(k in {h[0] for h in own} for (k, _), own in zip(items, D.Index(items).found(texts), strict=True)) >= 36


def test_a_phrase_of_all_items_is_worked_on_in_stretches(monkeypatch):
    rng = np.random.default_rng(10)
    phrase = "which of the following statements about the matter is the one that is true"
    items = [(k, D.normal(phrase + " " + prose(rng, 12))) for k in range(120)]
    texts = [D.normal(prose(rng, 20) + " " + t.decode() + " " + phrase + " " + prose(rng, 20)) for _, t in items[:30]] + [D.normal(" ".join([phrase] * 200))]
    want = D.Index(items).found(texts)
    assert [{h[0] for h in own} for own in want] == [{k} for k in range(30)] + [set()]
    monkeypatch.setattr(D, "PAIRS", 1000)
    assert D.Index(items).found(texts) == want


def test_short_items_are_whole_words():
    index = D.Index([(1, b"short one"), (2, b"one"), (3, b"one"), (4, b"a b c")])
    assert [[h[0] for h in own] for own in index.found([b"a short one", b"shorty one", b"someone", b"", b"x a b c", b"a b", b"one"])] == [[1, 2, 3], [2, 3], [], [], [4], [], [2, 3]]
    assert index.found([b"then a short one"])[0][0] == (1, 0, 7, 16)


def test_whole_table_against_plain_search(spark, sf):
    """Every passage that holds an item to the letter in its normal form is found, and what is found is within the ratio."""
    docs = {r.doc_id: D.normal(r.text or "") for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    bench = {r.item_id: D.normal(r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()}
    got = {(r.doc_id, r.item_id): r for r in D.op4_decontaminate(spark, sf).collect()}
    exact = {(d, k) for d, text in docs.items() for k, t in bench.items() if t in text}
    assert exact and {key for key, r in got.items() if r.distance == 0} == exact
    for (d, k), r in got.items():
        assert r.distance <= 0.2 * len(bench[k]) and distance(bench[k], docs[d][max(0, r.start_byte - 99) : r.end_byte + 99]) <= r.distance


def test_text_that_ends_inside_an_item_whatever_follows():
    rng = np.random.default_rng(6)
    item = D.normal(prose(rng, 60))[:200].strip()
    index = D.Index([(1, item)])
    for after in ([b"", b"", b""], [b"few words", b"", b"more"], [D.normal(prose(rng, 80))], []):
        for cut in (10, 30, 38):
            found = index.found([item[: len(item) - cut], *after])
            assert [[h[0] for h in x] for x in found] == [[1]] + [[]] * len(after), (cut, after)


def test_odd_rows(spark, odd_docs, no_docs):
    bench = spark.createDataFrame(ITEMS, "item_id long, text string")
    assert D.contamination(odd_docs, bench).count() == 0
    out = D.clean(odd_docs, bench)
    assert out.count() == 9 and out.columns == odd_docs.columns
    assert D.contamination(no_docs, bench).count() == 0
    assert D.contamination(odd_docs, bench.where("false")).count() == 0 and D.clean(odd_docs, bench.where("false")).count() == 9


@pytest.mark.parametrize("text", ["", "   ", "!!!"])
def test_normal_form(text):
    assert D.normal(text) == b""


def test_windows_side_by_side_have_the_distances_of_each_alone(monkeypatch):
    rng = np.random.default_rng(12)
    word = lambda n: bytes(rng.integers(97, 101, n).astype(np.uint8))
    items = [word(int(n)) for n in [1, 16, 63, 64, 65, 127, 128, 129, 200, 320, 400]]
    pairs = []
    for k in range(700):
        item = items[k % len(items)]
        text = edited(rng, item.decode(), int(rng.integers(0, 1 + len(item) // 3))).encode() if k % 3 else word(int(rng.integers(1, 300)))
        pairs.append((item, word(int(rng.integers(0, 60))) + text + word(int(rng.integers(1, 60)))))
    pairs += [(items[9], word(5000)), (word(9000), word(90)), (items[3], b"")]
    want = [D.edit_distance_within(*p) for p in pairs]
    alone = []
    monkeypatch.setattr(D, "edit_distance_within", lambda *p, real=D.edit_distance_within: alone.append(1) or real(*p))
    assert D.edit_distances_within(pairs) == want and len(alone) < len(pairs) / 2
    assert D.edit_distances_within([]) == []


def test_hashes_that_share_a_place_are_told_apart():
    index = D.Index([(k, D.normal(prose(np.random.default_rng(k), 30))) for k in range(300)])
    assert index.most > 1 and (index._entry(index.hashes) == np.arange(len(index.hashes))).all()
    other = np.setdiff1d(index.hashes + np.uint32(1), index.hashes)
    other = other[index.seen[other >> index.shift]]
    assert len(other) and not (index.hashes[index._entry(other)] == other).any()
