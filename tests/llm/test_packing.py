import zlib

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from ivskyline.llm import packing


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 64), min_size=1, max_size=200), st.sampled_from([{}, {"documents": 3}, {"attention": 5000}, {"score": "dot"}, {"score": "dot", "documents": 5, "attention": 4500}]))
def test_every_capacity_holds(sizes, options):
    counts = {int(k): int(v) for k, v in zip(*np.unique(sizes, return_counts=True), strict=True)}
    plan = packing.plan_histogram(counts, 64, **options)
    length = np.concatenate([np.full(n, k) for k, n in counts.items()])
    rank = np.concatenate([np.arange(n) for n in counts.values()])
    sequence, offset = plan.place(length, rank)
    bins = {}
    for s, o, l in zip(sequence.tolist(), offset.tolist(), length.tolist(), strict=True):
        bins.setdefault(s, []).append((o, l))
    assert len(bins) == plan.sequences
    for items in bins.values():
        at = 0
        for o, l in sorted(items):
            assert o == at
            at += l
        assert at <= 64
        assert len(items) <= options.get("documents", 64)
        assert sum(l * l for _, l in items) <= options.get("attention", 64 * 64)


def test_nearly_full_sequences():
    sizes = np.random.default_rng(0).integers(1, 1025, 30_000)
    counts = {int(k): int(v) for k, v in zip(*np.unique(sizes, return_counts=True), strict=True)}
    assert packing.plan_histogram(counts).sequences <= sizes.sum() / 1024 * 1.005 + 1


def test_a_piece_beyond_a_capacity_is_refused():
    with pytest.raises(ValueError):
        packing.plan_histogram({60: 1}, 64, attention=100)


def test_cuts():
    assert packing.cut(5, 4) == [(0, 1), (1, 4)]
    assert packing.cut(8, 4) == [(0, 4), (4, 4)]
    assert packing.cut(3, 4) == [(0, 3)]


def test_fast_ids_are_the_tokenizers():
    slow = Tokenizer.from_file(packing.tokenizer_path())
    fast = packing.encoder(None, packing.tokenizer_path(packing.RANKS))
    blocks = ["".join(chr(c) + " a" for c in range(k, k + 512) if not 0xD800 <= c < 0xE000) for k in range(0, 0x3400, 512)]
    texts = [*blocks, "a  b\n\n c\t\td   ", "it's we'll I'd", "x<|endoftext|>y", "", "😀👩‍👩‍👧 ﬁ", "12345 67,8.9!!??"]
    for t in texts:
        assert fast(t).tolist() == slow.encode(t, add_special_tokens=False).ids, t[:40]


def test_pieces_and_places(spark, odd_docs, no_docs):
    slow = Tokenizer.from_file(packing.tokenizer_path())
    got = packing.pieces(odd_docs, ranks=packing.tokenizer_path(packing.RANKS)).collect()
    texts = {r.doc_id: r.text for r in odd_docs.collect()}
    for k in (1, 2, 6):
        ids = [*slow.encode(texts[k] or "", add_special_tokens=False).ids, 2]
        own = sorted((r for r in got if r.doc_id == k), key=lambda r: r.piece)
        assert [i for r in own for i in r.ids] == ids
        assert all(r.ids_crc32 == zlib.crc32(np.array(r.ids, dtype="<u4").tobytes()) for r in own)
        assert all(len(r.ids) == 1024 for r in own[1:])
    items = packing.written(packing.pieces(odd_docs, ids=False), "pieces")
    placed = packing.pack(items).collect()
    assert len(placed) == len(got)
    ends = {}
    for r in sorted(placed, key=lambda r: (r.sequence_id, r.offset)):
        assert r.offset == ends.get(r.sequence_id, 0)
        ends[r.sequence_id] = r.offset + r.length
    assert max(ends.values()) <= 1024
    assert packing.pack(packing.written(packing.pieces(no_docs, ids=False), "pieces")).count() == 0
