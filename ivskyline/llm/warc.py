"""Deterministic sharded WARC writer with revisit records, and its reader.

Records are dealt into shards by ranges of (id, digest) and sorted. Shards are a property of the rows alone: their number follows from the payloads' total size, and
their bounds from the pages whose hash falls below a level, some SAMPLED to a shard, cut where equal shares of bytes lie. Each shard writes gzip members, one to a record, into files that
roll at a compressed size, each first under a temporary name, then renamed; a manifest row names every committed file with its
record count, size and SHA-256, and the manifest is published last. A task that runs twice writes the same bytes under a name of its own attempt
and renames over the same target, so a lost executor leaves nothing but a stray temporary file. Record ids and dates are derived from content. So two runs over
the same rows give the same archives, however the rows are partitioned and whatever the session's settings.

Of records with equal payloads that of the largest id is the response and the others revisit it; payloads below `least` bytes are all
responses. Which one that is comes from an aggregate over digests; digests that many pages share meet those pages by broadcast.

Null html is an empty payload, a null url an empty target. A null id sorts first and comes back as null. Of rows that repeat an
id with the same payload the first written is the response and the rest revisit it. An empty table writes an empty manifest. Extra columns, of any name, are ignored. A payload of any length is one
record and is held whole, once, by the task that writes or reads it; ids, urls and payloads may tie, and rows that agree in all three give equal records.
Paths must be of a store that pyarrow.fs opens (file, hdfs, s3, gs).
"""

from __future__ import annotations

import base64
import bisect
import hashlib
import io
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import NULL_ID, joined, partitions, publish, shared_path, table, written

DATE = "2000-01-01T00:00:00Z"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
SAMPLED = 64
MANIFEST = "partition int, part int, file string, records long, bytes long, sha256 string"


def _digest(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def _urn(*parts) -> str:
    h = hashlib.sha256("\x1f".join(map(str, parts)).encode()).hexdigest()
    return f"<urn:uuid:{h[:8]}-{h[8:12]}-5{h[13:16]}-8{h[17:20]}-{h[20:32]}>"


def _one_line(url: str) -> str:
    return "".join(c if c > " " else "%%%02X" % ord(c) for c in url)


def record(key: int, url: str, payload: bytes, digest: str, refers: int | None, repeat: int = 0) -> bytes:
    """One WARC/1.1 record: a response with its payload, or a revisit with the headers only."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if refers is not None else http + payload
    head = [
        "WARC/1.1",
        f"WARC-Type: {'response' if refers is None else 'revisit'}",
        f"WARC-Record-ID: {_urn(key, digest, repeat)}",
        f"WARC-Date: {DATE}",
        f"WARC-Target-URI: {_one_line(url)}",
        "Content-Type: application/http; msgtype=response",
        f"WARC-Payload-Digest: sha1:{digest}",
        f"WARC-Block-Digest: sha1:{_digest(block)}",
        f"X-Page-ID: {key}",
        f"X-Payload-Length: {len(payload)}",
    ]
    if refers is not None:
        head += [f"WARC-Refers-To: {_urn(refers, digest, 0)}", f"X-Refers-To-Page-ID: {refers}", f"WARC-Profile: {PROFILE}"]
    head.append(f"Content-Length: {len(block)}")
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def _member(data: bytes, level: int) -> bytes:
    packer = zlib.compressobj(level, zlib.DEFLATED, 31)  # the gzip header that zlib writes has no time in it
    return packer.compress(data) + packer.flush()


def parse(data: bytes) -> tuple[dict[str, str], bytes]:
    head, _, rest = data.partition(b"\r\n\r\n")
    fields = dict(line.split(": ", 1) for line in head.decode().split("\r\n")[1:])
    return fields, rest[: int(fields["Content-Length"])]


class _Roll:
    """Files of one partition: each takes members up to `most` compressed bytes, then is committed by renaming."""

    def __init__(self, uri: str, partition: int, attempt: str, most: int):
        self.fs, self.root = pafs.FileSystem.from_uri(uri)
        self.partition, self.attempt, self.most = partition, attempt, most
        self.part, self.out, self.done = 0, None, []

    def add(self, member: bytes) -> None:
        if self.out is not None and self.size + len(member) > self.most:
            self.close()
        if self.out is None:
            self.name = f"part-{self.partition:06d}-{self.part:05d}.warc.gz"
            self.temporary = f"{self.root}/_temporary/{self.name}.{self.attempt}"
            self.out, self.size, self.records, self.sha = self.fs.open_output_stream(self.temporary, compression=None), 0, 0, hashlib.sha256()
        self.out.write(member)
        self.size += len(member)
        self.records += 1
        self.sha.update(member)

    def close(self) -> None:
        if self.out is not None:
            self.out.close()
            publish(self.fs, self.temporary, f"{self.root}/{self.name}")
            self.done.append((self.partition, self.part, self.name, self.records, self.size, self.sha.hexdigest()))
            self.part, self.out = self.part + 1, None


def bounds(light: DataFrame, shards: int | None) -> list[tuple[int, str]]:
    """The least (id, digest) of every shard but the first. light: (k, d, n) of each page."""
    total = light.agg(F.count("*").alias("pages"), F.sum("n").alias("bytes")).first()
    if not total.pages:
        return []
    shards = shards or max(min(64, -(-total.bytes >> 19)), -(-total.bytes >> 30), 1)
    level = min(1.0, SAMPLED * shards / total.pages) * 2.0**64 - 2.0**63
    chosen = light.where(F.xxhash64("k", "d") < level).groupBy("k", "d").agg(F.sum("n").alias("n"))
    rows = sorted((r.k, r.d, r.n) for r in chosen.collect())  # about SAMPLED to a shard, whatever the table
    ends = np.cumsum([n + 1 for _, _, n in rows])
    cuts = np.searchsorted(ends, np.arange(1, shards) * (ends[-1] if len(ends) else 0) / shards, side="right")
    return sorted({rows[k][:2] for k in cuts.tolist() if k < len(rows)})


def shard_of(limits: list[tuple[int, str]]):
    """(id, digest) -> number of its shard."""
    keys = np.array([k for k, _ in limits], dtype=np.int64)

    @F.arrow_udf("int")
    def place(k: pa.Array, d: pa.Array) -> pa.Array:
        own = k.to_numpy()
        out = np.searchsorted(keys, own, side="right")
        for at in np.flatnonzero(np.searchsorted(keys, own, side="left") != out):  # ids that are bounds: the digest decides
            out[at] = bisect.bisect_right(limits, (int(own[at]), d[int(at)].as_py()))
        return pa.array(out, pa.int32())

    return place


def write_archives(pages: DataFrame, uri: str, key: str = "page_id", url: str = "url", html: str = "html", least: int = 0, most: int = 64 << 20, level: int = 6, shards: int | None = None) -> DataFrame:
    """Writes the archives under `uri` and publishes their manifest at uri/manifest, which is returned."""
    spark = pages.sparkSession
    fs, root = pafs.FileSystem.from_uri(uri)
    fs.create_dir(f"{root}/_temporary", recursive=True)
    body = F.coalesce(F.col(html), F.lit(""))
    rows = pages.select(F.coalesce(F.col(key).cast("long"), F.lit(NULL_ID)).alias("k"), F.sha1(body.cast("binary")).alias("d"), F.coalesce(F.col(url), F.lit("")).alias("url"), body.alias("html"))
    light = written(rows.select("k", "d", F.octet_length("html").cast("long").alias("n")), "digests")
    limits = bounds(light, shards)
    largest = written(light.where(F.col("n") >= least).groupBy("d").agg(F.max("k").alias("response"), F.count("*").alias("pages")).where("pages > 1"), "repeated")
    refers = joined(light.select("k", "d"), "d", largest, "pages", light.count()).where(F.col("k") != F.col("response")).distinct()
    # what a page refers to goes to the page's place in the order, just ahead of it
    both = refers.select("k", "d", F.lit(None).cast("string").alias("url"), F.lit(None).cast("string").alias("html"), "response").unionByName(rows.withColumn("response", F.lit(None).cast("long")))
    dealt = both.withColumn("shard", shard_of(limits)("k", "d")).repartitionById(len(limits) + 1, "shard")
    dealt = dealt.select("shard", "k", "d", F.col("response").isNull().alias("page"), "url", "html", "response").sortWithinPartitions("shard", "k", "d", "page", "url")

    def run(batches):
        task = TaskContext.get()
        files, current, refers, repeat = None, None, None, 0
        done: list[tuple] = []

        def close():
            files.close()
            done.extend(files.done)

        for batch in batches:
            for at in range(batch.num_rows):
                shard, k, d, page, target, text, response = (c[at].as_py() for c in batch.columns)
                if files is None or shard != files.partition:
                    if files is not None:
                        close()
                    files = _Roll(uri, shard, f"{task.stageId()}-{task.taskAttemptId()}", most)
                if (k, d) != current:
                    current, refers, repeat = (k, d), None, 0
                if not page:
                    refers = response
                    continue
                payload = text.encode("utf-8", "surrogatepass")
                to = k if refers is None and repeat and len(payload) >= least else refers
                files.add(_member(record(k, target, payload, base64.b32encode(bytes.fromhex(d)).decode(), to, repeat), level))
                repeat += 1
        if files is not None:
            close()
        if done:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*done), (pa.int32(), pa.int32(), pa.string(), pa.int64(), pa.int64(), pa.string()), strict=True)], ["partition", "part", "file", "records", "bytes", "sha256"])

    dealt.mapInArrow(run, MANIFEST).write.parquet(f"{uri}/manifest")
    fs.delete_dir(f"{root}/_temporary")
    return spark.read.schema(MANIFEST).parquet(f"{uri}/manifest")


def members(stream, block: int = 1 << 20):
    """The gzip members of a stream, each whole; only one is held at a time."""
    unpack, out = zlib.decompressobj(31), io.BytesIO()
    data = stream.read(block)
    while data:
        out.write(unpack.decompress(data))
        if unpack.eof:
            yield out.getvalue()
            data, unpack, out = unpack.unused_data or stream.read(block), zlib.decompressobj(31), io.BytesIO()
        else:
            data = stream.read(block)


def read_archives(spark: SparkSession, uri: str, payloads: bool = False) -> DataFrame:
    """The records of the files that the manifest names: what their headers say, checked against the payload as it is read."""
    schema = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long" + ", payload string" * payloads
    kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64()] + [pa.string()] * payloads
    names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to"] + ["payload"] * payloads
    manifest = spark.read.schema(MANIFEST).parquet(f"{uri}/manifest").select("file", "sha256", "records")

    def run(batches):
        fs, root = pafs.FileSystem.from_uri(uri)
        for batch in batches:
            for name, sha256, records in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                rows, size, seen = [], 0, 0
                with fs.open_input_stream(f"{root}/{name}", compression=None) as stream:
                    for data in members(stream):
                        seen += 1
                        head, block = parse(data)
                        digest = head["WARC-Payload-Digest"].removeprefix("sha1:")
                        if head["WARC-Block-Digest"] != f"sha1:{_digest(block)}":
                            raise ValueError(f"{name}: block digest of {head['WARC-Record-ID']}")
                        response, payload = head["WARC-Type"] == "response", None
                        n = int(head["X-Payload-Length"])
                        if response:
                            payload = block.partition(b"\r\n\r\n")[2]
                            n, found = len(payload), _digest(payload)
                            if found != digest:
                                raise ValueError(f"{name}: payload digest of {head['WARC-Record-ID']}")
                        row = (int(head["X-Page-ID"]), head["WARC-Target-URI"], n, digest, head["WARC-Type"], None if response else int(head["X-Refers-To-Page-ID"]))
                        rows.append(row + ((payload.decode("utf-8", "surrogatepass") if response else None,) if payloads else ()))
                        size += len(data) if payloads else 200
                        if size > 8 << 20:
                            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds, strict=True)], names)
                            rows, size = [], 0
                if seen != records:
                    raise ValueError(f"{name}: {seen} of {records} records")
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds, strict=True)], names)

    return manifest.repartition(partitions(spark), "file").mapInArrow(run, schema)


def op3_warc(spark, sf_dir: str) -> DataFrame:
    uri = shared_path(spark, "warc")
    write_archives(table(spark, sf_dir, "pages"), uri)
    shown = lambda c: F.when(F.col(c) != NULL_ID, F.col(c)).alias(c)
    return read_archives(spark, uri).select(shown("page_id"), "payload_bytes", "payload_digest", "record_type", shown("refers_to"))


# DuckDB gives SHA-1 in hexadecimal; five bits at a time make the base32 letters.
_DIGITS = "'ABCDEFGHIJKLMNOPQRSTUVWXYZ234567'"
ORACLES = {
    "op3_warc": "with p as (select page_id, coalesce(html, '') as h from pages), "
    "q as (select page_id, octet_length(encode(h)) as n, sha1(h) as x, max(page_id) over (partition by sha1(h)) as top from p), "
    "r as (select *, list_transform(range(0, 8), lambda i: ('0x' || substr(x, 5 * i + 1, 5))::bigint) as w from q) "
    f"select page_id, n::bigint as payload_bytes, array_to_string(list_transform(w, lambda v: array_to_string(list_transform(range(0, 4), lambda k: substr({_DIGITS}, ((v >> (15 - 5 * k)) & 31)::int + 1, 1)), '')), '') as payload_digest, "
    "case when page_id = top then 'response' else 'revisit' end as record_type, case when page_id = top then null else top end as refers_to from r"
}
QUERIES = {"op3_warc": op3_warc}
