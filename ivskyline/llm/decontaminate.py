"""Benchmark decontamination under edit distance.

A random-walk embedding reads a string with a pointer that moves on, or not, by a random bit for each step and byte. Two strings of small edit
distance fall back into step after an edit, so their embeddings differ in few places; Hamming distance stands in for edit distance.
Repeated bit sampling then finds close embeddings: each of `walks` walks yields `keys` keys of `sampled` places, and an item and a window of its size
meet if any key agrees. `tables_needed` says how many keys reach a target recall. What meets is verified exactly: edit distance of the item to the
best-fitting stretch of the window, at most `ratio` of the item's length.

Embedding a window at every byte of the corpus would cost hundreds of steps a byte. Windows are therefore laid where an item
could lie: where at least a share SHARE of the item's seeds stand, all on places (seed's place in the text less its place in the item)
no further apart than the edits allowed can move them. Seeds are strings of GRAM bytes, and pairs of strings of PART bytes that stand side by side in the one and a byte apart in the other, or
a byte apart in both: an edit of any kind between the two leaves them whole. A passage within r edits of an item of n bytes keeps at least n - GRAM + 1 - GRAM * r strings,
so up to about 11 % edits a window is laid wherever the edits are. Beyond that, edits set at random leave strings enough, and edits at even distances, down to one every five bytes, the densest
that the ratio allows, leave a pair for each edit or strings between them: an eighth of the item's length or more. What could still hide an item are edits that leave short and long runs in turn, such as of two and of six bytes.

Text is compared in lower case with all ASCII marks as blanks and runs of blanks as one; items that leave fewer than
LEAST bytes count only as whole words, exactly. The benchmark is taken in slices of bounded size, one at a time: the driver holds, and broadcasts, one slice; a larger benchmark takes more
passes over the text, never more memory. A phrase that many items share is worked on in stretches of text, so that no more than PAIRS places are held at a time beyond those of one stretch.

Null and empty texts hold nothing; null and empty items are ignored. Null ids are kept. Rows that repeat report alike; several items of one id report each. Very long
texts are read whole in blocks. Of ties for an item's closest place the first found stays. Empty tables give empty results. Extra columns, of any name, are kept by `clean` and ignored otherwise.
"""

from __future__ import annotations

import math
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import table, written

_BLANKS = bytes(c if c >= 128 or chr(c).isalnum() else 32 for c in range(256))
BLOCK = 1 << 16
#: Bytes of a string, and of each of a pair; items below LEAST bytes count only as whole words.
GRAM, PART, LEAST = 8, 4, 16
#: The share of an item's length in seeds, on places no further apart than its edits allow, that lays a window.
SHARE = 0.1
PAIRS = 1 << 22
#: Fewer pairs than these are verified one by one.
FEW = 24


def normal(text: str) -> bytes:
    return b" ".join(text.lower().encode("utf-8", "surrogatepass").translate(_BLANKS).split())


def tables_needed(recall: float, agreement: float, sampled: int) -> int:
    """Keys so that a pair whose embeddings agree in a share `agreement` of places meets with probability `recall`."""
    return math.ceil(math.log(1 - recall) / math.log(1 - agreement**sampled))


def edit_distance_within(item: bytes, window: bytes) -> tuple[int, int]:
    """(least edit distance of the item to any stretch of the window, where the stretch ends), bit-parallel over the item."""
    m = len(item)
    places: dict[int, int] = defaultdict(int)
    for k, c in enumerate(item):
        places[c] |= 1 << k
    mask, top = (1 << m) - 1, 1 << (m - 1)
    plus, minus, score, best, end = mask, 0, m, m, 0
    for j, c in enumerate(window):
        eq = places.get(c, 0)
        x = eq | minus
        d = ((((eq & plus) + plus) ^ plus) | x) & mask
        h_plus = minus | (~(d | plus) & mask)
        h_minus = plus & d
        if h_plus & top:
            score += 1
        elif h_minus & top:
            score -= 1
        h_plus = (h_plus << 1) & mask
        h_minus = (h_minus << 1) & mask
        plus = h_minus | (~(x | h_plus) & mask)
        minus = h_plus & x
        if score < best:
            best, end = score, j + 1
    return best, end


def edit_distances_within(pairs: list[tuple[bytes, bytes]]) -> list[tuple[int, int]]:
    """edit_distance_within of each (item, window): those whose items fill as many words of 64 bits go side by side, column by column."""
    out: list[tuple[int, int]] = [(0, 0)] * len(pairs)
    groups: dict[int, list[int]] = defaultdict(list)
    for k, (item, _) in enumerate(pairs):
        groups[-(-len(item) // 64)].append(k)
    for words, own in groups.items():
        own.sort(key=lambda k: -len(pairs[k][1]))
        most = max(1, 4096 // max(1, words))  # 8 MB of places
        for low in range(0, len(own), most):
            part = own[low : low + most]
            out_of = _side_by_side([pairs[k] for k in part], words) if words and len(part) >= FEW else [None] * len(part)
            for k, v in zip(part, out_of, strict=True):
                out[k] = v or edit_distance_within(*pairs[k])
    return out


def _side_by_side(pairs: list[tuple[bytes, bytes]], words: int) -> list[tuple[int, int] | None]:
    """For pairs whose windows come longest first. None for the last few whose windows go on when all others have ended."""
    one, bit = np.uint64(1), np.uint64(63)
    of: dict[bytes, int] = {}
    own = np.array([of.setdefault(item, len(of)) for item, _ in pairs]) * 256
    places = np.zeros((words, len(of) * 256), dtype=np.uint64)
    for item, n in of.items():
        at = np.arange(len(item))
        np.bitwise_or.at(places, (at // 64, 256 * n + np.frombuffer(item, dtype=np.uint8).astype(np.int64)), one << (at % 64).astype(np.uint64))
    sizes = [len(w) for _, w in pairs]
    text = np.ascontiguousarray(_padded([w for _, w in pairs]).T[: sizes[FEW - 1]])
    score = np.array([len(item) for item, _ in pairs], dtype=np.int64)
    top = ((score - 1) % 64).astype(np.uint64)
    best, end = score.copy(), np.zeros(len(pairs), dtype=np.int64)
    plus = [np.full(len(pairs), np.iinfo(np.uint64).max) for _ in range(words)]
    minus = [np.zeros(len(pairs), dtype=np.uint64) for _ in range(words)]
    none, n = np.zeros(len(pairs), dtype=np.uint64), len(pairs)
    for j in range(len(text)):
        while sizes[n - 1] <= j:
            n -= 1
        at, up, down = own[:n] + text[j, :n], none[:n], none[:n]
        for w in range(words):
            eq, p, m = places[w].take(at), plus[w][:n], minus[w][:n]
            x = eq | m
            eq |= down
            d = (((eq & p) + p) ^ p) | eq
            h_plus, h_minus = m | ~(d | p), p & d
            if w == words - 1:
                score[:n] += ((h_plus >> top[:n]) & one).view(np.int64)
                score[:n] -= ((h_minus >> top[:n]) & one).view(np.int64)
            else:
                after = h_plus >> bit, h_minus >> bit
            shifted, lower = (h_plus << one) | up, (h_minus << one) | down
            plus[w][:n], minus[w][:n] = lower | ~(x | shifted), shifted & x
            if w < words - 1:
                up, down = after
        less = np.flatnonzero(score[:n] < best[:n])
        if len(less):
            best[less], end[less] = score[less], j + 1
    return [v if size <= len(text) else None for v, size in zip(zip(best.tolist(), end.tolist(), strict=True), sizes, strict=True)]


#: Share of places in which the embeddings of an item and of a passage at the full ratio agree (measured), and windows to an item's length.
AGREEMENT, STRIDE = 0.3, 40


class Walks:
    """The embedding's random bits and sampled places, the same on every machine."""

    def __init__(self, walks: int, keys: int, sampled: int, seed: int):
        rng = np.random.default_rng(seed)
        self.walks, self.keys, self.sampled, self.seed = walks, keys, sampled, seed
        self.places = rng.random((walks, keys, sampled))
        self.salt = rng.integers(1, 2**62, (walks, keys, sampled), dtype=np.uint64) | np.uint64(1)

    def bits(self, walk: int, steps: int) -> np.ndarray:
        rng = np.random.default_rng((self.seed, walk))
        out = rng.integers(0, 2, (steps, 256), dtype=np.uint8)
        return out

    def of(self, rows: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """(rows, walks * keys) hashes of the sampled places of each embedding; row r holds sizes[r] bytes, then zeros."""
        steps = np.maximum(1, (1.8 * sizes).astype(np.int64))
        # zeros as far as a pointer can go, so it needs no stop at the string's end
        wide = np.zeros((len(rows), max(rows.shape[1], int(steps.max())) + 1), dtype=np.uint8)
        wide[:, : rows.shape[1]] = rows
        base = np.arange(len(rows)) * wide.shape[1]
        flat, each = wide.ravel(), np.arange(len(rows))[:, None, None]
        out = np.empty((len(rows), self.walks, self.keys), dtype=np.uint64)
        embedded = np.empty((int(steps.max()), len(rows)), dtype=np.uint8)
        for w in range(self.walks):
            bits = self.bits(w, len(embedded))
            at = base.copy()
            for j in range(len(embedded)):
                c = flat.take(at, out=embedded[j], mode="clip")
                at += bits[j].take(c, mode="clip")
            places = (self.places[w][None] * steps[:, None, None]).astype(np.int64)
            got = embedded[places, each].astype(np.uint64) + (places.astype(np.uint64) << np.uint64(8)) + np.uint64(1)
            out[:, w] = (got * self.salt[w][None]).sum(axis=2)
        out = out.reshape(len(rows), -1)
        return out + np.arange(out.shape[1], dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)


_TABLE = np.random.default_rng(20_240_101).integers(1, 2**32, 256, dtype=np.uint32) | np.uint32(1)
_STEPS = [np.uint32(int(x) | 1) for x in np.random.default_rng(7).integers(1, 2**32, 8)]


def seeds(data: np.ndarray, of_item: bool) -> list[np.ndarray]:
    """Hashes of the seeds from each place on: an item's and a text's agree for equal strings, for pairs a byte apart in both, and for pairs a byte apart in one of them."""
    two = _TABLE[data]
    two = two[:-1] * _STEPS[0] + two[1:]
    four = two[:-2] * _STEPS[1] + two[2:]
    string = four[:-4] * _STEPS[2] + four[4:]
    beside = four[:-PART] * _STEPS[3] + four[PART:]
    apart = four[: -PART - 1] * _STEPS[3] + four[PART + 1 :]
    return [string, apart, beside * _STEPS[4]] if of_item else [string, apart, beside, apart * _STEPS[4]]


def _padded(strings: list[bytes], width: int = 0) -> np.ndarray:
    width = max(width, *map(len, strings))
    return np.frombuffer(b"".join(x.ljust(width, b"\0") for x in strings), dtype=np.uint8).reshape(len(strings), width)


class Index:
    """Items, the hashes of their strings, and the keys of their embeddings."""

    def __init__(self, items: list[tuple[int, bytes]], ratio: float = 0.2, walks: int = 8, sampled: int = 3, seed: int = 11, recall: float = 0.99, agreement: float = AGREEMENT):
        self.ratio = ratio
        self.walks = Walks(walks, -(-tables_needed(recall, agreement, sampled) // walks), sampled, seed)
        self.short: dict[bytes, list[int]] = defaultdict(list)
        for k, t in items:
            if 0 < len(t) < LEAST:
                self.short[t].append(k)
        self.words = sorted({t.count(b" ") + 1 for t in self.short})
        self.items = [(k, t) for k, t in items if len(t) >= LEAST]
        hashes, owner, offset = [], [], []
        for n, (_, t) in enumerate(self.items):
            for h in seeds(np.frombuffer(t, dtype=np.uint8), True):
                hashes.append(h)
                owner.append(np.full(len(h), n))
                offset.append(np.arange(len(h)))
        h = np.concatenate(hashes) if hashes else np.empty(0, np.uint32)
        order = np.argsort(h, kind="stable")
        self.owner = np.concatenate(owner)[order] if hashes else np.empty(0, int)
        self.offset = np.concatenate(offset)[order] if hashes else np.empty(0, int)
        self.hashes, self.low, self.count = np.unique(h[order], return_index=True, return_counts=True)
        self.shift = np.uint32(32 - 22)
        self.seen = np.zeros(1 << 22, dtype=bool)
        self.seen[self.hashes >> self.shift] = True
        # where the hashes of each place of seen begin, and how many share one at most
        self.first = np.zeros(1 << 22, dtype=np.int32)
        beginning = np.flatnonzero(np.diff(self.hashes >> self.shift, prepend=np.uint32(1 << 22)))
        self.first[self.hashes[beginning] >> self.shift] = beginning
        self.most = int(np.diff(beginning, append=len(self.hashes)).max()) if len(beginning) else 0
        self.sizes = np.array([len(t) for _, t in self.items], dtype=np.int64)
        self.slack = (ratio * self.sizes).astype(np.int64)
        self.need = np.maximum(1, (SHARE * self.sizes).astype(np.int64))
        self.longest = int(self.sizes.max()) if len(self.sizes) else 0
        self.reach = int(self.slack.max()) if len(self.sizes) else 0
        parts = [[t for _, t in self.items[k : k + 4096]] for k in range(0, len(self.items), 4096)]
        self.keys = np.concatenate([self.walks.of(_padded(part), np.array([len(t) for t in part])) for part in parts]) if parts else None

    def _entry(self, h: np.ndarray) -> np.ndarray:
        """Where each of these hashes, all on places that are seen, stands among the index's if it is one of them."""
        if self.most > 8:
            return np.minimum(np.searchsorted(self.hashes, h), len(self.hashes) - 1)
        at = self.first.take(h >> self.shift)
        for _ in range(self.most - 1):
            at += self.hashes.take(at) < h
            np.minimum(at, len(self.hashes) - 1, out=at)
        return at

    def windows(self, data: np.ndarray, begins: np.ndarray) -> set[tuple[int, int, int]]:
        """(text, item, start in the text) of the windows that the seeds in data point to; text d lies from begins[d] on."""
        if len(data) <= 2 * PART or not len(self.items):
            return set()
        hits, entries = [], []
        for h in seeds(data, False):
            hit = np.flatnonzero(self.seen.take(h >> self.shift))
            at = self._entry(h[hit])
            own = self.hashes[at] == h[hit]
            hits.append(hit[own])
            entries.append(at[own])
        hit, at = np.concatenate(hits), np.concatenate(entries)
        order = np.argsort(hit, kind="stable")
        hit, at = hit[order], at[order]
        # stretches of text that overlap by the longest passage; most often all of data is one
        total, overlap, out, low = np.cumsum(self.count[at]), self.longest + self.reach, set(), 0
        while low < len(hit):
            held = total[low - 1] if low else 0
            high = max(int(np.searchsorted(total, held + PAIRS, side="right")), int(np.searchsorted(hit, hit[low] + 2 * overlap)))
            out |= self._laid(hit[low:high], at[low:high], begins, len(data))
            low = high if high == len(hit) else int(np.searchsorted(hit, hit[high] - overlap))
        return out

    def _laid(self, hit: np.ndarray, at: np.ndarray, begins: np.ndarray, size: int) -> set[tuple[int, int, int]]:
        count = self.count[at]
        k = np.repeat(self.low[at] - np.cumsum(count) + count, count) + np.arange(count.sum())
        text = np.searchsorted(begins, hit, side="right") - 1
        # one number for (text, item, where the item would begin), with room between items so that no two are near
        room = size + self.longest + self.reach + 1
        pairs = np.repeat(text * len(self.items), count) + self.owner[k]
        packed = np.sort(pairs * room + np.repeat(hit - begins[text] + self.longest, count) - self.offset[k])
        pairs = packed // room
        item = pairs % len(self.items)
        last = np.arange(len(packed)) + self.need[item] - 1
        full = np.flatnonzero(last < len(packed))
        full = full[packed[last[full]] - packed[full] <= self.slack[item[full]]]
        # the place moves along the passage with its edits: windows at the least, the middle and the greatest of the places
        full = np.concatenate([full, full, full]), np.concatenate([full, full + self.need[item[full]] // 2, last[full]])
        first, item = pairs[full[0]], item[full[0]]
        stride = np.maximum(1, self.sizes[item] // STRIDE)
        start = (packed[full[1]] - first * room - self.longest + stride // 2) // stride * stride
        return set(zip((first // len(self.items)).tolist(), item.tolist(), start.tolist(), strict=True))

    def whole_words(self, text: bytes) -> dict[int, tuple[int, int, int]]:
        """The items of few bytes that stand in the text as whole words, each where it first stands."""
        out: dict[int, tuple[int, int, int]] = {}
        if self.words:
            words = text.split(b" ")
            ends = np.cumsum([len(w) + 1 for w in words]).tolist()
            for n in self.words:
                for k in range(len(words) - n + 1):
                    for key in self.short.get(b" ".join(words[k : k + n]), ()):
                        out.setdefault(key, (0, ends[k] - len(words[k]) - 1, ends[k + n - 1] - 1))
        return out

    def found(self, texts: list[bytes]) -> list[list[tuple[int, int, int, int]]]:
        """For each text, (item, distance, start, end) of its contaminating items, the closest place of each."""
        out = [self.whole_words(t) for t in texts]
        laid: set[tuple[int, int, int]] = set()  # (text, item, start)
        # all texts of the block side by side, a zero byte between them, so none shares a string with its neighbour
        places, starts, at = [], [], 0
        group: list[int] = []

        def flush() -> None:
            nonlocal places, starts, at, group
            if group:
                data = np.frombuffer(b"\0".join(places), dtype=np.uint8)
                laid.update((group[d], n, start) for d, n, start in self.windows(data, np.array(starts, dtype=np.int64)))
            places, starts, at, group = [], [], 0, []

        for d, text in enumerate(texts):
            if len(text) <= BLOCK:
                starts.append(at)
                places.append(text)
                group.append(d)
                at += len(text) + 1
                if at > BLOCK:
                    flush()
            else:
                # blocks overlap by the longest passage, so that one of them holds all its strings
                for k in range(0, len(text), BLOCK):
                    part = np.frombuffer(text[k : k + BLOCK + self.longest + self.reach], dtype=np.uint8)
                    laid.update((d, n, start + k) for _, n, start in self.windows(part, np.zeros(1, dtype=np.int64)))
        flush()
        near: list[list[int]] = []  # [text, item, first start, last start], windows of one place together
        todo = sorted(laid, key=lambda x: self.sizes[x[1]])
        met: list[tuple[int, int, int]] = []
        for k in range(0, len(todo), 4096):
            part = todo[k : k + 4096]
            own = np.array([n for _, n, _ in part])
            sizes = self.sizes[own]
            strings = [bytes(max(0, -start)) + texts[d][max(0, start) : max(0, start + size)] for (d, _, start), size in zip(part, sizes.tolist(), strict=True)]
            agree = (self.walks.of(_padded(strings, int(sizes.max())), sizes) == self.keys[own]).any(axis=1)
            met += [x for x, any_key in zip(part, agree.tolist(), strict=True) if any_key]
        for d, n, start in sorted(met):
            if near and near[-1][:2] == [d, n] and start - near[-1][3] <= self.slack[n]:
                near[-1][3] = start
            else:
                near.append([d, n, start, start])
        for k in range(0, len(near), 4096):
            self._verify(near[k : k + 4096], texts, out)
        return [sorted((key, *v) for key, v in o.items()) for o in out]


    def _verify(self, near: list[list[int]], texts: list[bytes], out: list[dict[int, tuple[int, int, int]]]) -> None:
        """Puts the items that are within the ratio in these windows, each at its closest place, into out."""
        whole: set[tuple[int, int]] = {(d, key) for d in {x[0] for x in near} for key, v in out[d].items() if v[0] == 0}
        places, open_ = [], []
        for d, n, first, last in near:
            key, item = self.items[n]
            if (d, key) in whole:
                continue
            a = max(0, first - int(self.slack[n]))
            window = texts[d][a : last + len(item) + int(self.slack[n])]
            p = window.find(item)
            if p >= 0:
                whole.add((d, key))
                places.append((d, n, a, (0, p + len(item))))
            else:
                places.append((d, n, a, None))
                open_.append((item, window))
        distances = iter(edit_distances_within(open_))
        for d, n, a, exact in places:
            key, item = self.items[n]
            distance, end = exact or next(distances)
            best = out[d].get(key)
            if distance <= self.slack[n] and (best is None or distance < best[0]):
                out[d][key] = (distance, max(0, a + end - len(item)), a + end)


def benchmark_slices(benchmark: DataFrame, item: str, text: str, slice_bytes: int) -> Iterator[list[tuple[int, bytes]]]:
    """The items in lists of about slice_bytes each, one after another: the driver holds one at a time."""
    rows = benchmark.where(F.col(text).isNotNull() & F.col(item).isNotNull()).select(F.col(item).cast("long").alias("k"), F.col(text).alias("t")).distinct()
    total = rows.agg(F.sum(F.octet_length("t"))).first()[0] or 0
    n = -(-total // slice_bytes)
    for k in range(n):
        own = rows if n == 1 else rows.where(F.pmod(F.xxhash64("t"), F.lit(n)) == k)
        if part := sorted((r.k, normal(r.t)) for r in own.collect()):
            yield part


FOUND = "doc_id long, item_id long, distance long, start_byte long, end_byte long, start_word long"


def _scan(docs: DataFrame, parts: Iterator, text: str, keep_clean: bool, **options) -> DataFrame:
    spark = docs.sparkSession
    columns = docs.columns
    out, found = docs, None
    part = next(parts, None)
    while part is not None:
        shared = spark.sparkContext.broadcast(Index(part, **options))

        def run(batches, shared=shared):
            index = shared.value
            for batch in batches:
                at, size = 0, 0
                values = batch.column(columns.index(text) if keep_clean else 1)
                texts: list[bytes] = []
                for k in range(batch.num_rows):
                    texts.append(normal(values[k].as_py() or ""))
                    size += len(texts[-1])
                    if size > 128 * BLOCK or k == batch.num_rows - 1:
                        hits = index.found(texts)
                        if keep_clean:
                            kept = pa.array([not h for h in hits], pa.bool_())
                            yield batch.slice(at, len(texts)).filter(kept)
                        else:
                            keys = batch.column(0).slice(at, len(texts)).to_pylist()
                            rows = [(key, *h, texts[d][: h[2]].count(b" ")) for d, (key, own) in enumerate(zip(keys, hits, strict=True)) for h in own]
                            if rows:
                                c = list(zip(*rows, strict=True))
                                yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in c], ["doc_id", "item_id", "distance", "start_byte", "end_byte", "start_word"])
                        at, size, texts = k + 1, 0, []

        if keep_clean:
            out = one = out.mapInArrow(run, docs.schema)
        else:
            one = docs.select(F.col("doc_id").cast("long"), text).mapInArrow(run, FOUND)
        more = next(parts, None)
        if more is not None or found is not None:
            one = written(one, "slice")  # with several slices each pass ends before the next one's index is built
            shared.unpersist()
        if keep_clean:
            out = one
        else:
            found = one if found is None else found.unionByName(one)
        part = more
    if keep_clean:
        return out
    return found if found is not None else spark.createDataFrame([], FOUND)


def contamination(docs: DataFrame, benchmark: DataFrame, item: str = "item_id", item_text: str = "text", text: str = "text", slice_bytes: int = 16 << 20, **options) -> DataFrame:
    """(doc_id, item_id, distance, start_byte, end_byte, start_word) for each item found in each document, in the normal form's places."""
    return _scan(docs, benchmark_slices(benchmark, item, item_text, slice_bytes), text, False, **options)


def clean(docs: DataFrame, benchmark: DataFrame, item: str = "item_id", item_text: str = "text", text: str = "text", slice_bytes: int = 16 << 20, **options) -> DataFrame:
    """The rows of docs, all columns, whose text holds no item."""
    return _scan(docs, benchmark_slices(benchmark, item, item_text, slice_bytes), text, True, **options)


def op4_decontaminate(spark, sf_dir: str) -> DataFrame:
    return contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


QUERIES = {"op4_benchmark_decontamination": op4_decontaminate}
ORACLES: dict[str, str] = {}
