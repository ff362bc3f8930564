import base64
import gzip
import hashlib
import pathlib

from ivskyline.llm import warc
from ivskyline.llm.common import shared_path


def b32(data):
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


ROWS = [(1, "http://a/1", "<p>same</p>"), (2, "http://a/2", "<p>same</p>"), (3, "http://a/ü 3", "<p>other é</p>"), (4, None, None), (5, "http://a/5", ""), (6, "u", "x" * 50_000)]


def archive(spark, rows, **options):
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    uri = shared_path(spark, "warc")
    return uri, warc.write_archives(pages, uri, **options)


def test_round_trip(spark):
    uri, _ = archive(spark, ROWS)
    got = {r.page_id: r for r in warc.read_archives(spark, uri, payloads=True).collect()}
    for key, _, html in ROWS:
        data = (html or "").encode()
        assert got[key].payload_bytes == len(data) and got[key].payload_digest == b32(data)
    assert [got[k].record_type for k in range(1, 7)] == ["revisit", "response", "response", "revisit", "response", "response"]
    assert got[1].refers_to == 2 and got[4].refers_to == 5 and got[2].refers_to is None
    assert got[2].payload == "<p>same</p>" and got[1].payload is None


def test_small_payloads_may_all_be_responses(spark):
    uri, _ = archive(spark, ROWS, least=12)
    got = {r.page_id: r.record_type for r in warc.read_archives(spark, uri).collect()}
    assert got == {1: "response", 2: "response", 3: "response", 4: "response", 5: "response", 6: "response"}


def test_files_roll_and_are_the_same_again(spark):
    rows = [(k, f"http://a/{k}", f"<p>{hashlib.sha256(str(k).encode()).hexdigest() * 20}</p>") for k in range(200)]
    uri, manifest = archive(spark, rows, most=4000, shards=3)
    first = sorted((r.file, r.records, r.bytes, r.sha256) for r in manifest.collect())
    assert len(first) > 10 and sum(r[1] for r in first) == 200
    assert first == sorted((r.file, r.records, r.bytes, r.sha256) for r in archive(spark, rows, most=4000, shards=3)[1].collect())
    root = pathlib.Path(uri.removeprefix("file://"))
    assert not (root / "_temporary").exists()
    for name, _, size, sha in first:
        data = (root / name).read_bytes()
        assert len(data) == size and hashlib.sha256(data).hexdigest() == sha
        text = gzip.decompress(data).decode()
        assert text.startswith("WARC/1.1\r\nWARC-Type: ")
    order = [r for name, *_ in first for r in [int(x.split("\r\n")[0]) for x in gzip.decompress((root / name).read_bytes()).decode().split("X-Page-ID: ")[1:]]]
    assert order == sorted(order)


def test_odd_rows(spark):
    rows = [(None, None, None), (7, "u", "a"), (7, "u", "a"), (8, "v", "a")]
    uri, _ = archive(spark, rows)
    got = warc.read_archives(spark, uri).collect()
    assert sorted((r.page_id, r.record_type) for r in got) == [(warc.NULL_ID, "response"), (7, "revisit"), (7, "revisit"), (8, "response")]
    uri, manifest = archive(spark, [])
    assert manifest.count() == 0 and warc.read_archives(spark, uri).count() == 0
    uri, _ = archive(spark, [(7, "u", "a"), (7, "u", "a")])
    assert sorted(r.record_type for r in warc.read_archives(spark, uri).collect()) == ["response", "revisit"]


def test_long_payloads_and_a_payload_that_most_pages_share(spark):
    long_page = "".join(f"<p>{k}</p>" for k in range(400_000))
    rows = [(1, "u", long_page), *[(k, f"u{k}", "<p>same</p>") for k in range(2, 1500)], *[(k, f"u{k}", f"<p>{k}</p>") for k in range(1500, 2000)]]
    uri, _ = archive(spark, rows)
    got = {r.page_id: r for r in warc.read_archives(spark, uri).collect()}
    assert len(got) == len(rows) and got[1].payload_bytes == len(long_page)
    assert {got[k].refers_to for k in range(2, 1499)} == {1499} and got[1499].record_type == "response" and got[1700].record_type == "response"


def test_many_rows_dealt_anew_give_the_same_files(spark):
    from pyspark.sql import functions as F

    def pages(parts):
        rows = spark.range(120_000).select(F.col("id").alias("page_id"), F.concat(F.lit("http://a/"), "id").alias("url"), F.concat(F.lit("<p>"), F.pmod(F.xxhash64("id"), F.lit(90_000)), F.lit("</p>")).alias("html"))
        return rows.repartition(parts, F.xxhash64("url"))

    def run(parts, partitions):
        before = spark.conf.get("spark.sql.shuffle.partitions")
        spark.conf.set("spark.sql.shuffle.partitions", partitions)
        try:
            manifest = warc.write_archives(pages(parts), shared_path(spark, "warc"), most=300_000, shards=7)
            return sorted((r.file, r.records, r.bytes, r.sha256) for r in manifest.collect())
        finally:
            spark.conf.set("spark.sql.shuffle.partitions", before)

    first = run(3, "4")
    assert sum(r[1] for r in first) == 120_000 and len({r[0][:11] for r in first}) == 7
    assert run(11, "9") == first


def test_shards_follow_from_the_rows(spark):
    light = spark.createDataFrame([(k, f"{k * 7919 % 1000:040x}", 250_000) for k in range(40)], "k long, d string, n long")
    limits = warc.bounds(light, None)
    assert limits == sorted(limits) and 5 < len(limits) < 20  # of half a megabyte each
    assert warc.bounds(light.repartition(5, "d"), None) == limits and warc.bounds(light.where("k < 0"), None) == []
