"""Exact removal of repeated substrings with suffix arrays by two-stage sorting.

A byte goes if some `length`-byte string over it also starts earlier, in a smaller document or at an earlier place of the same one. Texts
are UTF-8 bytes; a string never crosses documents. Equal segments are told by a 64-bit hash of their bytes beside their 48-bit owner, without a look at the bytes:
of m different segments of one owner two are taken for equal with a probability of m * m / 2**65.

Sharding. Each window of `length` bytes owns the least hash of its `GRAM`-byte strings. Equal windows own equal hashes, so windows dealt by that hash meet
their equals and nobody else need be sent; consecutive windows whose owner stands at one place travel as one segment, in which no two are equal. Segments whose
owner occurs once are done. Of segments with equal content only the first is looked at further: all windows of the others have started earlier. Where different
contents share an owner, the bytes of those segments are fetched and dealt by owner, and a suffix array decides which of their windows
are equal. Owners with more than `most` different contents are dealt window by window instead, so that no owner fills a task.

Sorting. Suffixes smaller than their successor are sorted directly on their first `length` bytes; each other suffix c.S follows from where S stands, by
one scan over the buckets of first bytes in order. Adjacent common prefixes then tell the groups of equal windows.

Null texts are empty: nothing removed. Texts shorter than `length` are kept whole. A null id sorts before all others. Rows that repeat an id
are documents of their own, in the order of their texts, and each has its row in the result. Very long texts are cut into blocks that overlap by a window. An empty table gives an empty result. Extra columns,
of any name, are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import numbered, partitions, shown_id, table, written

GRAM = 32
BLOCK = 1 << 15  # so that places in a block, at most two of these long, take 16 bits
FLUSH = 8 << 20
_BYTE = np.random.default_rng(3).integers(1, 2**63, 256, dtype=np.uint64) | np.uint64(1)
_STEP = [np.uint64(int(x) | 1) for x in np.random.default_rng(5).integers(1, 2**63, 5)]
_MIX = np.uint64(0x9E3779B97F4A7C15)
_PLACE = np.uint64(0xFFFF)


def owners(data: np.ndarray, length: int) -> np.ndarray:
    """For each window start, the least 48-bit hash of the GRAM-byte strings in its window, and in the low 16 bits where it first stands."""
    h = _BYTE[data]
    for k in range(5):
        h = h[: len(h) - (1 << k)] * _STEP[k] + h[1 << k :]
    h ^= h >> np.uint64(31)
    h *= _MIX
    h = (h & ~_PLACE) | np.arange(len(h), dtype=np.uint64)
    span = length - GRAM + 1
    size = 1
    while size * 2 <= span:
        h = np.minimum(h[: len(h) - size], h[size:])
        size *= 2
    if size < span:
        h = np.minimum(h[: len(h) - (span - size)], h[span - size :])
    return h


def blocks(texts: list[bytes], length: int):
    """(bytes, [(text number, place in the text, start in the bytes, window starts)]): whole texts together, long ones cut."""
    group, parts, at = [], [], 0
    for d, t in enumerate(texts):
        if len(t) < length:
            continue
        if len(t) <= BLOCK:
            group.append((d, 0, at, len(t) - length + 1))
            parts.append(t)
            at += len(t)
        else:
            for k in range(0, len(t) - length + 1, BLOCK):
                part = t[k : k + BLOCK + length - 1]
                yield part, [(d, k, 0, len(part) - length + 1)]
        if at >= BLOCK:
            yield b"".join(parts), group
            group, parts, at = [], [], 0
    if group:
        yield b"".join(parts), group


def segments(texts: list[bytes], length: int) -> tuple[np.ndarray, ...]:
    """(owner, content hash, text number, start, end) of each segment of these texts."""
    out: list[list] = [[], [], [], [], []]
    digest = xxhash.xxh3_64_intdigest
    for raw, group in blocks(texts, length):
        m = owners(np.frombuffer(raw, dtype=np.uint8), length)
        text, place, begin, count = (np.array(x, dtype=np.int64) for x in zip(*group, strict=True))
        ends = np.cumsum(count)
        starts = np.arange(ends[-1]) + np.repeat(begin - (ends - count), count)  # all window starts, text by text
        own = m[starts]
        first = np.empty(len(own), dtype=bool)
        first[0] = True
        np.not_equal(own[1:], own[:-1], out=first[1:])
        first[(ends - count)] = True
        k = np.flatnonzero(first)
        last = np.append(k[1:], len(own)) - 1
        a, e = starts[k], starts[last] + length
        of = np.searchsorted(ends, k, side="right")
        out[0].append(own[k] & ~_PLACE)
        out[1].append(np.array([digest(raw[s:t]) for s, t in zip(a.tolist(), e.tolist(), strict=True)], dtype=np.uint64))
        out[2].append(text[of])
        shift = place[of] - begin[of]
        out[3].append(a + shift)
        out[4].append(e + shift)
    if not out[0]:
        return tuple(np.empty(0, dtype=t) for t in (np.uint64, np.uint64, np.int64, np.int64, np.int64))
    return tuple(np.concatenate(x) for x in out)


def two_stage_order(data: np.ndarray, wanted: np.ndarray, length: int) -> np.ndarray:
    """The starts in `wanted` ordered by their suffixes' first `length` bytes.

    data: bytes from 1 on, a 0 after each string and `length` zeros at the end. Larger-than-successor suffixes are taken in only as far as
    a wanted one leads to them.
    """
    n = len(data)
    d = np.diff(data.astype(np.int16), append=0)
    # smaller than the successor: decided by the next differing byte
    at = np.where(d != 0, np.arange(n), n - 1)
    nearest = np.minimum.accumulate(at[::-1])[::-1]
    small = d[nearest] > 0
    small |= data == 0
    need = np.zeros(n, dtype=bool)
    need[wanted] = True
    # a larger suffix needs its successors up to the next smaller one
    next_small = np.minimum.accumulate(np.where(small, np.arange(n), n - 1)[::-1])[::-1]
    reach = np.zeros(n + 1, dtype=np.int64)
    large = wanted[~small[wanted]]
    np.add.at(reach, large, 1)
    np.add.at(reach, next_small[large] + 1, -1)
    need |= np.cumsum(reach[:n]) > 0
    direct = np.flatnonzero(need & small)
    strings = np.lib.stride_tricks.sliding_window_view(np.concatenate([data, np.zeros(length, np.uint8)]), length)[direct]
    order = direct[np.argsort(np.ascontiguousarray(strings).view(f"S{length}").ravel(), kind="stable")]
    del strings
    heads = data[order]
    bounds = np.searchsorted(heads, np.arange(257))
    induced: list[list[np.ndarray]] = [[] for _ in range(256)]
    result = []
    for c in range(256):
        tail = order[bounds[c] : bounds[c + 1]]
        front = np.concatenate(induced[c]) if induced[c] else np.empty(0, dtype=np.int64)
        induced[c] = []
        if not len(front) and not len(tail):
            continue
        rounds = [front]
        while len(front):  # runs of one byte: each round leads one place further to the left
            before = front - 1
            front = before[(before >= 0) & need[before] & ~small[before] & (data[before] == c)]
            rounds.append(front)
        whole = np.concatenate([*rounds, tail])
        result.append(whole)
        before = whole - 1
        before = before[(before >= 0) & need[before] & ~small[before]]
        firsts = data[before]
        # from the tail, a run of this byte is never larger than its successor, so only greater bytes are left
        up = firsts > c
        before, firsts = before[up], firsts[up]
        if len(before):
            by = np.argsort(firsts, kind="stable")
            before, firsts = before[by], firsts[by]
            cuts = np.flatnonzero(np.diff(firsts)) + 1
            for part in np.split(before, cuts):
                induced[int(data[part[0]])].append(part)
    order = np.concatenate(result)
    keep = np.zeros(n, dtype=bool)
    keep[wanted] = True
    return order[keep[order]]


def common_prefixes(data: np.ndarray, order: np.ndarray, length: int) -> np.ndarray:
    """Bytes that each suffix shares with the one before it in order, up to `length`."""
    out = np.zeros(len(order), dtype=np.int64)
    view = np.lib.stride_tricks.sliding_window_view(np.concatenate([data, np.zeros(length, np.uint8)]), length)
    for k in range(1, len(order), 1 << 15):
        a, b = view[order[k - 1 : k - 1 + (1 << 15)]], view[order[k : k + (1 << 15)]]
        differ = a[: len(b)] != b
        out[k : k + len(b)] = np.where(differ.any(axis=1), differ.argmax(axis=1), length)
    return out


def repeated_windows(strings: list[bytes], docs: np.ndarray, places: np.ndarray, length: int) -> np.ndarray:
    """(doc, start) of each window of these strings that an equal one precedes in (doc, start) order."""
    data = np.zeros(sum(map(len, strings)) + len(strings) + length, dtype=np.uint8)
    starts, owner, at = [], [], 0
    for k, s in enumerate(strings):
        data[at : at + len(s)] = np.frombuffer(s, dtype=np.uint8) + 1  # UTF-8 has no byte 255
        n = len(s) - length + 1
        if n > 0:
            starts.append(np.arange(at, at + n))
            owner.append(np.full(n, k))
        at += len(s) + 1
    if not starts:
        return np.empty((0, 2), dtype=np.int64)
    wanted, of = np.concatenate(starts), np.concatenate(owner)
    begin = np.concatenate([[0], np.cumsum([len(s) + 1 for s in strings])])
    order = two_stage_order(data, wanted, length)
    group = np.cumsum(common_prefixes(data, order, length) < length)
    k = of[np.searchsorted(wanted, order)]
    doc, place = docs[k], places[k] + order - begin[k]
    by = np.lexsort((place, doc, group))
    group, doc, place = group[by], doc[by], place[by]
    again = np.append(False, group[1:] == group[:-1])
    return np.stack([doc[again], place[again]], axis=1)


def merged(doc: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Overlapping or touching spans of one document as one."""
    if not len(doc):
        return doc, start, end
    by = np.lexsort((start, doc))
    doc, start, end = doc[by], start[by], end[by]
    new_doc = np.append(True, doc[1:] != doc[:-1])
    # running ends, document by document: shift each document's ends past those of the one before
    rank = np.cumsum(new_doc) - 1
    shift = rank * (int(end.max()) + 1)
    running = np.maximum.accumulate(end + shift) - shift
    cut = new_doc | np.append(True, start[1:] > running[:-1])
    k = np.flatnonzero(cut)
    return doc[k], start[k], running[np.append(k[1:], len(doc)) - 1]


SPANS = "doc_id long, kind int, owner long, start int, end int"
REMOVED, ASKED, ASKED_HOT = 0, 1, 2


def _span_rows(doc, kind, owner, start, end) -> pa.RecordBatch:
    n = len(doc)
    full = lambda v, t: pa.array(np.full(n, v) if np.isscalar(v) else v, t)
    return pa.RecordBatch.from_arrays([full(doc, pa.int64()), full(kind, pa.int32()), full(owner, pa.int64()), full(start, pa.int32()), full(end, pa.int32())], ["doc_id", "kind", "owner", "start", "end"])


def _sharded(docs: DataFrame, length: int, shards: int) -> DataFrame:
    """(shard, packed): segments by owner, packed a few thousand together; repeats within one packing go as removed spans."""
    schema = "shard int, kind int, packed binary"

    def pack(kind, shard, columns):
        by = np.argsort(shard, kind="stable")
        shard = shard[by]
        columns = [c[by] for c in columns]
        cuts = np.concatenate([[0], np.flatnonzero(np.diff(shard)) + 1, [len(shard)]]) if len(shard) else np.array([0])
        rows = [(int(shard[a]), kind, b"".join(c[a:b].tobytes() for c in columns)) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
        if rows:
            c = list(zip(*rows, strict=True))
            yield pa.RecordBatch.from_arrays([pa.array(c[0], pa.int32()), pa.array(c[1], pa.int32()), pa.array(c[2], pa.binary())], ["shard", "kind", "packed"])

    def flush(keys, texts):
        m, c, t, a, e = segments(texts, length)
        doc = np.array(keys, dtype=np.int64)[t] if len(t) else t
        by = np.lexsort((a, doc, c, m))
        again = np.append(False, (m[by][1:] == m[by][:-1]) & (c[by][1:] == c[by][:-1])) if len(m) else np.empty(0, bool)
        first, rest = np.sort(by[~again]), by[again]
        yield from pack(ASKED, ((m[first] >> np.uint64(16)) % np.uint64(shards)).astype(np.int64), [m[first], c[first], doc[first], a[first].astype(np.int32), e[first].astype(np.int32)])
        d, s, f = merged(doc[rest], a[rest], e[rest])
        yield from pack(REMOVED, (d.astype(np.uint64) * _MIX >> np.uint64(33)).astype(np.int64) % shards, [d, s.astype(np.int32), f.astype(np.int32)])

    def run(batches):
        keys, texts, size = [], [], 0
        for batch in batches:
            for key, value in zip(batch.column(0), batch.column(1), strict=True):
                data = value.as_py().encode("utf-8", "surrogatepass")
                keys.append(key.as_py())
                texts.append(data)
                size += len(data)
                if size >= FLUSH:
                    yield from flush(keys, texts)
                    keys, texts, size = [], [], 0
        if keys:
            yield from flush(keys, texts)

    return docs.mapInArrow(run, schema)


def _columns(packed: list[bytes], kinds) -> list[np.ndarray]:
    out: list[list] = [[] for _ in kinds]
    width = sum(np.dtype(k).itemsize for k in kinds)
    for p in packed:
        n, at = len(p) // width, 0
        for k, kind in enumerate(kinds):
            out[k].append(np.frombuffer(p, dtype=kind, count=n, offset=at))
            at += n * np.dtype(kind).itemsize
    return [np.concatenate(x) if x else np.empty(0, dtype=k) for x, k in zip(out, kinds, strict=True)]


def _first_pass(packed: DataFrame, most: int) -> DataFrame:
    """Spans that equal segments settle, and the segments whose bytes are needed."""

    def one(group: pa.Table) -> pa.Table:
        kinds, blobs = group["kind"].to_pylist(), group["packed"].to_pylist()
        m, c, doc, a, e = _columns([b for k, b in zip(kinds, blobs, strict=True) if k == ASKED], (np.uint64, np.uint64, np.int64, np.int32, np.int32))
        out = []
        d, s, f = _columns([b for k, b in zip(kinds, blobs, strict=True) if k == REMOVED], (np.int64, np.int32, np.int32))
        if len(d):
            out.append(_span_rows(d, REMOVED, 0, s, f))
        if len(m):
            alone = np.append(True, m[1:] != m[:-1])
            by = np.argsort(m, kind="stable")
            m = m[by]
            differs = np.append(True, m[1:] != m[:-1])
            alone = differs & np.append(differs[1:], True)
            by, m = by[~alone], m[~alone]
            c, doc, a, e = c[by], doc[by], a[by], e[by]
            by = np.lexsort((a, doc, c, m))
            m, c, doc, a, e = m[by], c[by], doc[by], a[by], e[by]
            again = np.append(False, (m[1:] == m[:-1]) & (c[1:] == c[:-1])) if len(m) else np.empty(0, bool)
            d, s, f = merged(doc[again], a[again], e[again])
            out.append(_span_rows(d, REMOVED, 0, s, f))
            m, doc, a, e = m[~again], doc[~again], a[~again], e[~again]
            if len(m):
                _, inverse, count = np.unique(m, return_inverse=True, return_counts=True)
                several = count[inverse] > 1
                kind = np.where(count[inverse] > most, ASKED_HOT, ASKED)[several].astype(np.int32)
                out.append(_span_rows(doc[several], kind, m[several].view(np.int64), a[several], e[several]))
        return pa.Table.from_batches(out or [_span_rows(np.empty(0, np.int64), np.empty(0, np.int32), np.empty(0, np.int64), np.empty(0, np.int32), np.empty(0, np.int32))])

    return packed.groupBy("shard").applyInArrow(one, SPANS)


def _fetched(texts: DataFrame, asked: DataFrame, length: int) -> DataFrame:
    """(owner, kind, doc_id, start, end, data): the bytes of each asked segment; for hot owners, each window under its own hash."""
    lists = asked.groupBy("doc_id").agg(F.collect_list(F.struct("kind", "owner", "start", "end")).alias("spans")).withColumnRenamed("doc_id", "d")
    joined = texts.join(lists, texts["doc_id"] == lists["d"]).select("doc_id", "text", "spans")
    names = ["owner", "kind", "doc_id", "start", "end", "data"]
    types = [pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int32(), pa.binary()]
    digest = xxhash.xxh3_64_intdigest

    def signed(x: int) -> int:
        return x - (1 << 64) if x >> 63 else x

    def run(batches):
        rows: list[tuple] = []
        size = 0
        hot: dict[bytes, tuple[int, int]] = {}  # window -> its first place so far
        held = 0

        def out():
            nonlocal rows, size
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names)
            rows, size = [], 0

        def drain():
            nonlocal hot, held
            for w, (doc, s) in hot.items():
                rows.append((signed(digest(w)), ASKED, doc, s, s + length, w))
                if len(rows) >= 20_000:
                    yield from out()
            hot, held = {}, 0
            yield from out()

        for batch in batches:
            for key, text, spans in zip(batch.column(0), batch.column(1), batch.column(2), strict=True):
                doc, data = key.as_py(), text.as_py().encode("utf-8", "surrogatepass")
                for s in spans.as_py():
                    a, e = s["start"], s["end"]
                    if s["kind"] == ASKED:
                        rows.append((s["owner"], ASKED, doc, a, e, data[a:e]))
                        size += e - a + 40
                        continue
                    for k in range(a, e - length + 1):
                        w = data[k : k + length]
                        old = hot.setdefault(w, (doc, k))
                        if old != (doc, k):
                            later = max(old, (doc, k))
                            hot[w] = min(old, (doc, k))
                            rows.append((signed(digest(str(later[0]))), REMOVED, later[0], later[1], later[1] + length, b""))
                            size += 40
                        held += 1
                if size > 4 << 20:
                    yield from out()
                if len(hot) > 200_000:
                    yield from drain()
        yield from drain()

    return joined.mapInArrow(run, "owner long, kind int, doc_id long, start int, end int, data binary")


def _second_pass(fetched: DataFrame, length: int, shards: int) -> DataFrame:
    """Removed spans of the windows that the suffix arrays find repeated."""

    def one(group: pa.Table) -> pa.Table:
        kind = group["kind"].to_numpy()
        doc, start, end = group["doc_id"].to_numpy(), group["start"].to_numpy().astype(np.int64), group["end"].to_numpy().astype(np.int64)
        passed = kind == REMOVED
        docs, starts, ends = [doc[passed]], [start[passed]], [end[passed]]
        own = np.flatnonzero(~passed)
        # whole owners at a time, up to some megabytes of text
        owner = group["owner"].to_numpy()[own]
        own = own[np.argsort(owner, kind="stable")]
        owner = np.sort(owner, kind="stable")
        data = group["data"].take(pa.array(own)).to_pylist()
        at = 0
        while at < len(own):
            to, size = at, 0
            while to < len(own) and (size < 4 << 20 or owner[to] == owner[to - 1]):
                size += len(data[to])
                to += 1
            found = repeated_windows(data[at:to], doc[own[at:to]], start[own[at:to]], length)
            docs.append(found[:, 0])
            starts.append(found[:, 1])
            ends.append(found[:, 1] + length)
            at = to
        d, s, f = merged(np.concatenate(docs), np.concatenate(starts), np.concatenate(ends))
        return pa.Table.from_batches([_span_rows(d, REMOVED, 0, s.astype(np.int32), f.astype(np.int32))])

    return fetched.withColumn("shard", F.pmod(F.xxhash64("owner"), F.lit(shards)).cast("int")).groupBy("shard").applyInArrow(one, SPANS)


def repeated_spans(texts: DataFrame, dealt: DataFrame, length: int = 100, most: int = 1000) -> DataFrame:
    """(doc_id, start, end): bytes to remove, perhaps overlapping. texts: (doc_id, text), one row to an id; dealt: the same by doc_id."""
    shards = 4 * partitions(texts.sparkSession, 2)
    first = written(_first_pass(_sharded(texts, length, shards), most), "spans")
    asked = first.where(F.col("kind") != REMOVED).select("doc_id", "kind", "owner", "start", "end")
    second = _second_pass(_fetched(dealt, asked, length), length, shards)
    return first.where(F.col("kind") == REMOVED).unionByName(second).select("doc_id", "start", "end")


def deduplicated(docs: DataFrame, doc: str = "doc_id", text: str = "text", length: int = 100, most: int = 1000, kept: bool = True) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256[, spans, kept]) of every document. `kept` is what stays, as bytes: a cut may fall inside a character."""
    spark = docs.sparkSession
    texts, own_names = numbered(docs, doc, text)
    texts = texts.select(F.col(doc).alias("doc_id"), F.col(text).alias("text"))
    dealt = texts.repartition(partitions(spark), "doc_id")
    spans = repeated_spans(texts, dealt, length, most)
    lists = spans.groupBy("doc_id").agg(F.collect_list(F.struct("start", "end")).alias("spans")).withColumnRenamed("doc_id", "d")
    joined = dealt.join(lists, dealt["doc_id"] == lists["d"], "left").select("doc_id", "text", "spans")
    names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"] + ["spans", "kept"] * kept
    types = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string()] + [pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())])), pa.binary()] * kept

    def run(batches):
        for batch in batches:
            rows = []
            for key, value, spans in zip(batch.column(0), batch.column(1), batch.column(2), strict=True):
                data = value.as_py().encode("utf-8", "surrogatepass")
                own = spans.as_py() or []
                a, e = np.array([s["start"] for s in own], dtype=np.int64), np.array([s["end"] for s in own], dtype=np.int64)
                _, a, e = merged(np.zeros(len(a), dtype=np.int64), a, e)
                at, parts = 0, []
                for s, f in zip(a.tolist(), e.tolist(), strict=True):
                    parts.append(data[at:s])
                    at = f
                parts.append(data[at:])
                rest = b"".join(parts)
                row = (key.as_py(), len(data), len(data) - len(rest), len(a), hashlib.sha256(rest).hexdigest())
                rows.append(row + (([{"start": s, "end": f} for s, f in zip(a.tolist(), e.tolist(), strict=True)], rest) if kept else ()))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names)

    out = joined.mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", spans array<struct<start:int,end:int>>, kept binary" * kept)
    if own_names is not None:
        out = out.join(own_names, out["doc_id"] == own_names["number"]).withColumn("doc_id", F.col("name")).drop("number", "name")
    return out


def op6_repeated_substrings(spark, sf_dir: str) -> DataFrame:
    out = deduplicated(table(spark, sf_dir, "documents"), kept=False)
    return out.select(shown_id("doc_id"), "n_bytes", "n_removed", "n_spans", "kept_sha256")


QUERIES = {"op6_repeated_substrings": op6_repeated_substrings}
ORACLES: dict[str, str] = {}
