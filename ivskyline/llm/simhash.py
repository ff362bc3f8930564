"""SimHash near-duplicates by covering locality-sensitive hashing.

Each text has a 64-bit fingerprint: the majority of the bits of its word shingles' hashes. Two fingerprints link when
they differ in at most `radius` bits. Bit i carries a nonzero vector m(i) of radius + 1 bits; table v (one for each
nonzero v) keeps the bits with odd <m(i), v>. Any `radius` vectors leave some v orthogonal to them all, so whatever the
differing bits are, some table keeps none of them and the pair meets there: no link is missed.

A bucket that holds more than `most` fingerprints is not compared in one task. Its members agree on the kept bits, so
they are dealt anew by the same construction over the free bits, until buckets are small; after three rounds no more
than a few bits are free. Buckets that a sample of the fingerprints shows to hold a share of all are dealt anew without being gathered first; which ones
those are changes the work, not the links. Inside a bucket only the edges of a spanning forest are emitted, never all pairs.

Fingerprints that many documents share, and nodes that many edges meet at, are joined by broadcast (`common.joined`), so no group of copies and no hub gathers in a task.

Null and empty texts, and those of blanks only, have fingerprint zero and link like any other. A null id stays null and
does not name a component unless all its members are null. Repeated rows link to each other; rows of one id and different texts, null ids among them, are documents of their own. Very long texts are
read whole; their shingles' hashes are summed in blocks. Ties need no rule: half the hashes are not over half. Extra columns, of any name, are ignored, and kept by `representatives`. An empty table gives an
empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import HOT, checkpointed, joined, partitions, shared_root, table, written

SEED = 42


def fingerprint(text: str | None, words: int = 3) -> int:
    """Unsigned 64-bit majority fingerprint of the shingles of `words` words."""
    parts = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not parts:
        return 0
    joined, digest = b" ".join(parts), xxhash.xxh64_intdigest
    if len(parts) <= words:
        hashes = [digest(joined, SEED)]
    else:
        ends = np.cumsum(np.fromiter(map(len, parts), dtype=np.int64, count=len(parts)) + 1) - 1
        starts = [0, *(ends[:-words] + 1).tolist()]
        hashes = [digest(joined[s:e], SEED) for s, e in zip(starts, ends[words - 1 :].tolist(), strict=True)]
    return majority(hashes)


def majority(hashes) -> int:
    """The bits that are set in over half of these unsigned 64-bit hashes."""
    votes = np.zeros(64, dtype=np.int64)
    for k in range(0, len(hashes), 1 << 15):
        block = np.array(hashes[k : k + (1 << 15)], dtype="<u8")
        votes += np.unpackbits(block.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(votes * 2 > len(hashes), bitorder="little").view("<u8")[0])


def identified(docs: DataFrame, doc: str, text: str) -> DataFrame:
    """(doc_id, raw, text): raw tells rows of one id apart by a hash of their texts."""
    body = F.coalesce(F.col(text), F.lit(""))
    return docs.select(F.col(doc).cast("long").alias("doc_id"), F.xxhash64(body).alias("raw"), F.col(text).alias("text"))


def fingerprints(docs: DataFrame, doc: str = "doc_id", text: str = "text", words: int = 3) -> DataFrame:
    """(doc_id, raw, fp): fp as a signed long."""

    def run(batches):
        for batch in batches:
            values = np.array([fingerprint(v.as_py(), words) for v in batch.column(2)], dtype=np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(values)], ["doc_id", "raw", "fp"])

    return identified(docs, doc, text).mapInArrow(run, "doc_id long, raw long, fp long")


def covering_masks(bits: list[int], radius: int) -> list[int]:
    """The kept bits of each table over these bit places, as unsigned masks."""
    tables = (1 << (radius + 1)) - 1
    vectors = {b: 1 + k % tables for k, b in enumerate(bits)}
    return [sum(1 << b for b, m in vectors.items() if (m & v).bit_count() % 2) for v in range(1, tables + 1)]


def signed(mask: int) -> int:
    return mask - (1 << 64) if mask >> 63 else mask


def forest(members: np.ndarray, radius: int) -> list[tuple[int, int]]:
    """Edges of a spanning forest of the links among these distinct fingerprints."""
    edges, rest, queue = [], members.view(np.uint64), []
    while len(rest) or queue:
        if not queue:
            queue, rest = [rest[0]], rest[1:]
        node = queue.pop()
        near = np.bitwise_count(rest ^ node) <= radius
        if near.any():
            got = rest[near]
            rest = rest[~near]
            edges += [(node, x) for x in got]
            queue += list(got)
    return edges


def bucket_links(keyed: DataFrame, radius: int, most: int) -> DataFrame:
    """Edges inside buckets, and the members of buckets beyond `most`, which are passed on as they stream by."""
    schema = "u long, v long, kept long, open boolean"

    def rows(u, v, kept, flag):
        n = len(u)
        arrays = [pa.array(np.ascontiguousarray(u)), pa.array(np.ascontiguousarray(v)), pa.array(np.full(n, kept)), pa.array(np.full(n, flag))]
        return pa.RecordBatch.from_arrays(arrays, ["u", "v", "kept", "open"])

    def close(fp, kept):
        members = np.unique(fp)
        if len(members) > most:
            yield rows(members, members, kept, True)
        elif len(members) > 1 and (edges := forest(members, radius)):
            e = np.array(edges, dtype=np.uint64).view(np.int64)
            yield rows(e[:, 0], e[:, 1], kept, False)

    def run(batches):
        """Rows come sorted by bucket. The last bucket of a batch waits for the next one, and at no more than 4 * most rows is passed on."""
        held, passing = None, None
        for batch in batches:
            kept, bucket, fp = (batch.column(k).to_numpy() for k in range(3))
            if passing is not None:
                same = (kept == passing[0]) & (bucket == passing[1])
                n = len(same) if same.all() else int(np.argmin(same))
                if n:
                    yield rows(fp[:n], fp[:n], passing[0], True)
                kept, bucket, fp = kept[n:], bucket[n:], fp[n:]
            if not len(fp):
                continue
            passing = None
            if held is not None:
                kept, bucket, fp = (np.concatenate(x) for x in zip(held, (kept, bucket, fp), strict=True))
            bounds = np.concatenate([[0], np.flatnonzero((np.diff(kept) != 0) | (np.diff(bucket) != 0)) + 1, [len(fp)]])
            for k in np.flatnonzero(np.diff(bounds[:-1]) > 1):
                yield from close(fp[bounds[k] : bounds[k + 1]], kept[bounds[k]])
            last = bounds[-2]
            held = kept[last:], bucket[last:], fp[last:]
            if len(held[2]) > 4 * most:
                yield rows(held[2], held[2], kept[last], True)
                held, passing = None, (kept[last], bucket[last])
        if held is not None and len(held[2]) > 1:
            yield from close(held[2], held[0][0])

    n = partitions(keyed.sparkSession)
    dealt = keyed.select("kept", "bucket", "fp").repartition(n, "kept", "bucket").sortWithinPartitions("kept", "bucket")
    return dealt.mapInArrow(run, schema)


def links(distinct: DataFrame, radius: int = 3, most: int = 2048, fp: str = "fp", one_in: int = 64) -> DataFrame:
    """(u, v): edges whose components are those of all links within the radius."""
    spark = distinct.sparkSession
    n = partitions(spark)

    def keyed(rows: DataFrame, fixed: list[int]) -> DataFrame:
        """(kept, bucket, fp): every row in each table over the bits that its own kept mask leaves free. rows: (kept, fp)."""
        tables = []
        for mask in fixed:
            own = mask % (1 << 64)
            free = [b for b in range(64) if not own >> b & 1]
            tables.append((mask, [signed(m | own) for m in covering_masks(free, radius)]))
        masks = spark.createDataFrame(tables, "from long, masks array<long>")  # one row to a mask, a number of the method alone
        dealt = rows.join(F.broadcast(masks), F.col("kept") == F.col("from")).select("fp", F.explode("masks").alias("kept"))
        return dealt.select("kept", F.col("fp").bitwiseAND(F.col("kept")).alias("bucket"), "fp")

    # rows are few bytes and each becomes one to a table, so they are dealt evenly first
    level, masks, found = distinct.select(F.lit(0).cast("long").alias("kept"), F.col(fp).alias("fp")).repartition(n), [0], []
    for _ in range(64):
        level = written(level, "level")
        total = level.count()
        rows = keyed(level, masks)
        sample = keyed(level.where(F.pmod(F.xxhash64("fp"), F.lit(one_in)) == 0), masks)
        # buckets that seem to hold one in HOT of the level's rows: some thousands at most, as each row is in one bucket to a table
        large = sample.groupBy("kept", "bucket").agg(F.count("*").alias("n")).where((F.col("n") * one_in * HOT > total) & (F.col("n") >= max(16, most // one_in)))
        marked = rows.join(F.broadcast(large.select(F.col("kept").alias("_k"), F.col("bucket").alias("_b"))), (F.col("kept") == F.col("_k")) & (F.col("bucket") == F.col("_b")), "left")
        passed = marked.where(F.col("_k").isNotNull()).select(F.col("fp").alias("u"), F.col("fp").alias("v"), "kept", F.lit(True).alias("open"))
        out = written(bucket_links(marked.where(F.col("_k").isNull()), radius, most).unionByName(passed), "buckets")
        found.append(out.where("not open").select("u", "v"))
        masks = sorted(r.kept for r in out.where("open").select("kept").distinct().collect())  # masks, not rows: at most 15 to each of the level before
        if not masks:
            break
        level = out.where("open").select("kept", F.col("u").alias("fp")).distinct()
    else:
        raise RuntimeError("buckets did not come apart")
    all_edges = found[0]
    for more in found[1:]:
        all_edges = all_edges.unionByName(more)
    return all_edges.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct()


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, root): root is the least node of the component; nodes without an edge have no row.

    Large-star and small-star steps in turn: each node links its larger neighbours, then its smaller ones, to the least
    node it knows. Minima are aggregated before they are joined back, and the hubs among the nodes by broadcast, so a hub's neighbours never meet in one task.
    """
    shared_root(edges.sparkSession)

    def star(e: DataFrame, larger: bool, total: int) -> DataFrame:
        both = e.select("u", "v").union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        if not larger:
            both = both.where("v < u")
        least = both.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n")).select("u", F.least("m", "u").alias("m"), "n")
        met = joined(both, "u", least, "n", total)
        if larger:
            moved = met.where("v > u").select(F.col("m").alias("u"), "v")
        else:
            moved = met.select(F.col("m").alias("u"), "v").union(least.select(F.col("m").alias("u"), F.col("u").alias("v")))
        return moved.where("u <> v").distinct()

    def state(e: DataFrame) -> tuple:
        r = e.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        return r.n, r.h

    now = checkpointed(edges.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).where("u <> v").distinct())
    before = state(now)
    for _ in range(rounds):
        if not before[0]:
            break
        now = checkpointed(star(checkpointed(star(now, True, before[0])), False, before[0]))
        after = state(now)
        if after == before:
            break
        before = after
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("v").alias("node"), F.col("u").alias("root")).union(now.select(F.col("u").alias("node"), F.col("u").alias("root"))).distinct()


def named(members: DataFrame, key: str, contents: DataFrame, roots: DataFrame) -> DataFrame:
    """members with root and component_id, the least doc_id that links reach. contents: (key, least, n), one row to a fingerprint or text; roots: (node, root) of those with links."""
    known = contents.join(roots, F.col(key) == F.col("node"), "left").select(key, "least", "n", F.coalesce("root", key).alias("root"))
    known = written(known, "known")
    names = written(known.groupBy("root").agg(F.min("least").alias("component_id"), F.count("*").alias("contents")), "names")
    of_content = written(joined(known.select(key, "n", "root"), "root", names, "contents", known.count()), "components")
    return joined(members, key, of_content, "n", members.count())


def near_duplicates(docs: DataFrame, doc: str = "doc_id", text: str = "text", words: int = 3, radius: int = 3, most: int = 2048) -> DataFrame:
    """(doc_id, raw, fp, root, component_id): root names the component, component_id is the least doc_id that links reach."""
    prints = written(fingerprints(docs, doc, text, words), "fingerprints")
    firsts = written(prints.groupBy("fp").agg(F.min("doc_id").alias("least"), F.count("*").alias("n")), "contents")
    return named(prints, "fp", firsts, components(links(firsts, radius, most)))


def standing(docs: DataFrame, found: DataFrame, doc: str, text: str) -> DataFrame:
    """The rows of docs that stand for their group in found (doc_id, raw, root): one row of its least id each; a null id only where no other is."""
    alike = found.groupBy("root", "doc_id", "raw").agg(F.count("*").alias("n"))
    first = F.min_by(F.struct("doc_id", "raw", "n"), F.struct(F.col("doc_id").isNull(), "doc_id", "raw"))
    keys = written(alike.groupBy("root").agg(first.alias("r")).select("r.*"), "representatives")
    # texts go to the keys by shuffle at every size; a hash of the keys needs no sort of the texts
    wanted = keys.select(F.col("doc_id").alias("_key"), F.col("raw").alias("_raw")).hint("shuffle_hash")
    body = F.coalesce(F.col(text), F.lit(""))
    kept = docs.join(wanted, F.col(doc).cast("long").eqNullSafe(F.col("_key")) & (F.xxhash64(body) == F.col("_raw")), "left_semi")
    return kept if keys.where("n > 1").isEmpty() else kept.dropDuplicates([doc, text])


def representatives(docs: DataFrame, doc: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """The rows of docs, all columns, that stand for their group: one row of its least id each."""
    return standing(docs, near_duplicates(docs, doc, text, **options), doc, text)


def op9_near_duplicates(spark, sf_dir: str) -> DataFrame:
    found = near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


QUERIES = {"op9_simhash_near_dedup": op9_near_duplicates}
ORACLES: dict[str, str] = {}
