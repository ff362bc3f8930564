"""Near copies by word shingles: documents link when their sets of five-word shingles have a Jaccard similarity of 0.8 or more.

Texts of equal words, without regard to ASCII case and blanks, are one content. Contents meet in two ways. By SimHash, as in `simhash`: the majority fingerprints of their five-word shingles
within RADIUS bits, through covering tables, which finds close copies of any length. And, since texts of similarity 0.8 differ in some ten of 64 bits, which no number of covering tables
that one could write reaches, by min-hashing: BANDS bands of ROWS minima, so that two of similarity s
meet with probability 1 - (1 - s**ROWS)**BANDS, which is 0.9999 at 0.8. What meets is verified on the shingles' 64-bit hashes. Before that, parities part what is surely too different:
each set has MARKS * 64 bits, that of a place set if an odd number of its shingles fall there. Two sets differ in at least as many shingles as their parities differ in bits, so no
similar pair is parted, and mere relatives of a large group hardly ever stay together.

In each bucket all members are compared with its least one. The members of buckets that are then in more than one component are compared with those of other
components where their prefixes (their rarest shingles) share one, which all similar pairs do. So every pair that meets is compared, already in one component, or too different for
its prefixes to meet. Contents that many documents share and bands that many contents share are joined by broadcast.

Texts of at most five words have one shingle, their whole. Null and empty texts, and those of blanks only, are one content.
Null and repeated ids, very long texts, ties, extra columns and empty tables are treated as in `simhash`.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import joined, written
from .simhash import SEED, components, identified, links, majority, named, standing

WORDS, SIMILARITY = 5, 0.8
BANDS, ROWS, RADIUS, MARKS = 24, 5, 3, 8
_SALT = np.random.default_rng(SEED).integers(1, 2**63, BANDS * ROWS, dtype=np.uint64) | np.uint64(1)
_STEP, _MIX = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * _MIX
    return x ^ (x >> np.uint64(29))


def shingles(parts: list[bytes], words: int = WORDS) -> np.ndarray:
    """The distinct hashes of the shingles of these words, in order."""
    h = np.array([xxhash.xxh64_intdigest(p, SEED) for p in parts], dtype=np.uint64)
    n = min(words, len(parts))
    out = np.zeros(len(h) - n + 1 if n else 0, dtype=np.uint64)
    for k in range(n):
        out = out * _STEP + h[k : k + len(out)]
    return np.unique(mixed(out))


def bands(hashes: np.ndarray) -> np.ndarray:
    least = np.full(BANDS * ROWS, np.iinfo(np.uint64).max)
    for k in range(0, len(hashes), 2048):
        np.minimum(least, (hashes[k : k + 2048, None] * _SALT).min(axis=0), out=least)
    out = np.arange(BANDS, dtype=np.uint64)
    for row in least.reshape(BANDS, ROWS).T:
        out = mixed(out * _STEP + row)
    return out.view(np.int64)


def parities(hashes: np.ndarray) -> np.ndarray:
    odd = np.bincount((hashes & np.uint64(64 * MARKS - 1)).astype(np.int64), minlength=64 * MARKS) & 1
    return np.packbits(odd.astype(bool), bitorder="little").view("<i8")


def near(a: str, b: str, similarity: float, beside: Column | float = 0) -> Column:
    """Whether two sets may be similar. a, b: aliases of frames with size and parity; beside: how many shingles of either are known to be its own and stand in no parity.

    |A ^ B| is at most (|A| + |B|) (1 - s) / (1 + s) for similar sets.
    """
    differ = sum((F.bit_count(F.col(f"{a}.parity")[k].bitwiseXOR(F.col(f"{b}.parity")[k])) for k in range(MARKS)), F.lit(beside) if not isinstance(beside, Column) else beside)
    # a millionth more, so that no rounding parts a pair
    return differ <= (F.col(f"{a}.size") + F.col(f"{b}.size")) * F.lit((1 - similarity) / (1 + similarity)) + F.lit(1e-6)


def parted(value) -> tuple[int, np.ndarray]:
    """(hash of the content, its shingles) of a text."""
    parts = (value.as_py() or "").encode("utf-8", "surrogatepass").lower().split()
    return xxhash.xxh64_intdigest(b" ".join(parts), SEED), shingles(parts)


def _long(x) -> pa.Array:
    return pa.array(np.array(x, dtype=np.uint64).view(np.int64))


def sketches(docs: DataFrame, doc: str, text: str) -> DataFrame:
    """(doc_id, raw, node, fp, size, parity, bands): node is the content's hash, fp its fingerprint, size the number of shingles."""

    def run(batches):
        for whole in batches:
            for at in range(0, whole.num_rows, 512):
                batch = whole.slice(at, 512)
                node, fp, size, parity, keys = [], [], [], [], []
                for v in batch.column(2):
                    name, s = parted(v)
                    node.append(name)
                    fp.append(majority(s))
                    size.append(len(s))
                    parity.append(parities(s))
                    keys.append(bands(s) if len(s) else np.empty(0, np.int64))
                arrays = [batch.column(0), batch.column(1), _long(node), _long(fp), pa.array(size, pa.int64()), pa.array(parity, pa.list_(pa.int64())), pa.array(keys, pa.list_(pa.int64()))]
                yield pa.RecordBatch.from_arrays(arrays, ["doc_id", "raw", "node", "fp", "size", "parity", "bands"])

    return identified(docs, doc, text).mapInArrow(run, "doc_id long, raw long, node long, fp long, size long, parity array<long>, bands array<long>")


def _place(key: Column, bits: int) -> Column:
    return F.pmod(F.xxhash64(key), F.lit(bits))


def marks(keys: DataFrame, key: str, most: int = 1 << 26) -> tuple[np.ndarray, int]:
    """(words, number of bits) of a filter that lets all these keys pass, and few others: some 16 bits a key, summed by tasks, at most 8 MB. Its size changes the work, not the links."""
    bits = min(most, max(64, 1 << (16 * keys.count()).bit_length()))
    at = keys.select(_place(F.col(key), bits).alias("at"))
    rows = at.groupBy(F.shiftright("at", 6).alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, cast(at & 63 as int))")).alias("set")).toArrow()
    words = np.zeros(bits // 64, dtype=np.int64)
    words[rows["word"].to_numpy()] = rows["set"].to_numpy()
    return words, bits


def shingled(nodes: DataFrame, docs: DataFrame, firsts: DataFrame, doc: str, text: str) -> DataFrame:
    """(node, shingles) of these contents (node), each from one document that stands for it, so a content of many copies is not gathered.

    Shingles take more room than texts, so they are not stored with the sketches but made again, where the texts lie, for the documents that a filter lets pass.
    """
    wanted = written(firsts.select("node", "least").join(nodes, "node").select(F.col("node").alias("w"), "least"), "wanted")
    words, bits = marks(wanted, "least")
    shared = docs.sparkSession.sparkContext.broadcast(words)

    def run(batches):
        for whole in batches:
            at = whole.column(1).to_numpy()
            passed = whole.filter(pa.array((shared.value[at >> 6] >> (at & 63)) & 1 == 1))
            for k in range(0, passed.num_rows, 512):
                batch = passed.slice(k, 512)
                node, own = zip(*map(parted, batch.column(2)), strict=True)
                yield pa.RecordBatch.from_arrays([batch.column(0), _long(node), pa.array([s.view(np.int64) for s in own], pa.list_(pa.int64()))], ["doc_id", "node", "shingles"])

    rows = identified(docs, doc, text).select("doc_id", _place(F.col("doc_id"), bits).alias("at"), "text").mapInArrow(run, "doc_id long, node long, shingles array<long>")
    sets = rows.join(wanted, (F.col("node") == F.col("w")) & F.col("doc_id").eqNullSafe(F.col("least")), "left_semi")
    return written(sets.select("node", "shingles").dropDuplicates(["node"]), "shingles")


def likely(pairs: DataFrame, contents: DataFrame, similarity: float) -> DataFrame:
    """The pairs (u, v) that parities do not part. contents: (node, size, parity)."""
    a, b = contents.select("node", "size", "parity").alias("a"), contents.select("node", "size", "parity").alias("b")
    return pairs.join(a, F.col("u") == F.col("a.node")).join(b, F.col("v") == F.col("b.node")).where(near("a", "b", similarity)).select("u", "v")


def verified(pairs: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """The pairs (u, v) of contents whose shingle sets are similar. sets: (node, shingles)."""
    first, second = (sets.select(F.col("node").alias(k), F.col("shingles").alias(c)) for k, c in (("u", "a"), ("v", "b")))
    both = F.size(F.array_intersect("a", "b"))
    return pairs.join(second, "v").join(first, "u").where(both / (F.size("a") + F.size("b") - both) >= similarity).select("u", "v")


def sharing(labels: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """(u, v): the contents of different labels that share a shingle of their prefixes, as all do whose similarity is reached. labels: (node, label).

    Of two sets with |A & B| >= s |A|, whatever order shingles have, the first |A| - s |A| + 1 of each have one in common. Rare shingles come first, so those
    that only one content has use the prefix up, and what all of a large group of mere relatives share stays out of it. Parities are of the shingles that several have,
    beside which the rest count whole.
    """
    every = sets.select("node", F.size("shingles").alias("size"), F.explode("shingles").alias("shingle"))
    known = every.groupBy("shingle").agg(F.count("*").alias("n")).where("n > 1")
    place = F.shiftright("shingle", 6).bitwiseAND(F.lit(MARKS - 1))
    parity = F.array(*[F.bit_xor(F.when(place == k, F.expr("shiftleft(1L, cast(shingle & 63 as int))")).otherwise(F.lit(0).cast("long"))) for k in range(MARKS)]).alias("parity")
    held = every.join(known, "shingle").groupBy("node").agg(F.first("size").alias("size"), parity, F.sort_array(F.collect_list(F.struct("n", "shingle"))).alias("held"))
    # a millionth less, so that no rounding makes a prefix shorter
    length = F.col("size") - F.ceil(F.col("size") * F.lit(similarity) - F.lit(1e-6)) + 1
    left = F.greatest(length - (F.col("size") - F.size("held")), F.lit(0)).cast("int")
    prefix = held.join(labels, "node").select("node", "label", "size", "parity", F.size("held").alias("shared"), F.posexplode(F.slice("held.shingle", F.lit(1), left)).alias("at", "shingle"))
    # after is what a set has from this shingle on, so no more than the lesser of two is common if this is their first
    prefix = written(prefix.select("node", "label", "size", "parity", "shingle", (F.col("shared") - F.col("at")).alias("after"), (F.col("size") - F.col("shared")).alias("alone")), "prefixes")
    a, b = prefix.alias("a"), prefix.alias("b")
    fits = F.least("a.after", "b.after") >= (F.col("a.size") + F.col("b.size")) * F.lit(similarity / (1 + similarity)) - F.lit(1e-6)
    met = a.join(b, (F.col("a.shingle") == F.col("b.shingle")) & (F.col("a.node") < F.col("b.node")) & (F.col("a.label") != F.col("b.label")) & fits & near("a", "b", similarity, F.col("a.alone") + F.col("b.alone")))
    return met.select(F.col("a.node").alias("u"), F.col("b.node").alias("v")).distinct()


def by_fingerprint(contents: DataFrame, radius: int) -> DataFrame:
    """(u, v): contents of one fingerprint with the least of them, and the least of linked fingerprints with each other."""
    prints = written(contents.groupBy("fp").agg(F.min("node").alias("centre"), F.count("*").alias("n")), "fingerprints")
    alike = joined(contents.select("node", "fp"), "fp", prints.where("n > 1"), "n", contents.count()).where("node <> centre").select(F.col("centre").alias("u"), F.col("node").alias("v"))
    near = links(prints, radius)
    centre = lambda c: prints.select(F.col("fp").alias(c), F.col("centre").alias(f"{c}_node"))
    return alike.unionByName(near.join(centre("u"), "u").join(centre("v"), "v").select(F.col("u_node").alias("u"), F.col("v_node").alias("v")))


def near_copies(docs: DataFrame, doc: str = "doc_id", text: str = "text", similarity: float = SIMILARITY, radius: int = RADIUS) -> DataFrame:
    """(doc_id, raw, root, component_id): root names the component, component_id is the least doc_id that links reach."""
    sketched = written(sketches(docs, doc, text), "sketches")
    once = [F.first(c).alias(c) for c in ("fp", "size", "parity", "bands")]
    firsts = written(sketched.groupBy("node").agg(F.min("doc_id").alias("least"), F.count("*").alias("n"), *once), "contents")
    keyed = firsts.select("node", F.explode("bands").alias("band"))
    crowded = written(keyed.groupBy("band").agg(F.min("node").alias("centre"), F.count("*").alias("n")).where("n > 1"), "bands")
    members = written(joined(keyed, "band", crowded, "n", keyed.count()), "members")

    star = members.where("node <> centre").select(F.col("centre").alias("u"), F.col("node").alias("v")).unionByName(by_fingerprint(firsts, radius)).distinct()
    star = written(likely(star, firsts, similarity), "pairs")
    both = star.select(F.col("u").alias("node")).union(star.select(F.col("v").alias("node"))).distinct()
    edges = written(verified(star, shingled(both, docs, firsts, doc, text), similarity), "links")
    linked = components(edges)
    roots = linked.select(F.col("node").alias("r"), "root")
    labelled = members.join(roots, members["node"] == roots["r"], "left").select("band", "centre", "node", F.coalesce("root", "node").alias("label"))
    several = labelled.groupBy("band").agg(F.min("label").alias("x"), F.max("label").alias("y")).where("x <> y").select("band")
    rest = written(labelled.where("node <> centre").join(several, "band").select("node", "label").distinct(), "open")
    if not rest.isEmpty():
        sets = shingled(rest.select("node"), docs, firsts, doc, text)
        linked = components(edges.unionByName(verified(written(sharing(rest, sets, similarity), "pairs"), sets, similarity)))
    return named(sketched.select("doc_id", "raw", F.col("node").alias("content")), "content", firsts.select(F.col("node").alias("content"), "least", "n"), linked).select("doc_id", "raw", "root", "component_id")


def representatives(docs: DataFrame, doc: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """The rows of docs, all columns, that stand for their group: one row of its least id each."""
    return standing(docs, near_copies(docs, doc, text, **options), doc, text)
