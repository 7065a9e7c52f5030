import hashlib
import zlib

from pyspark.sql import functions as F

from audience.llm import warc
from audience.llm.common import scratch

LONG, NASTY = "é" * 60, "a\r\n\r\nWARC/1.1\r\n\r\nb\n" + "z" * 120
ROWS = [(5, "http://a/1", LONG), (3, "http://a/2", LONG), (9, None, LONG), (7, "http://x y\r\nEvil: 1", "short"), (8, "u", "short"), (1, "u", None), (2, "u", ""), (11, "v", NASTY), (12, "v", NASTY), (3, "http://a/2", LONG), (None, "w", LONG), (None, None, "n" * 200)]


def frame(spark):
    return spark.createDataFrame([(*r, 1) for r in ROWS], "page_id bigint, url string, html string, digest int")


def test_round_trip(spark):
    path = scratch(spark)
    warc.write_archive(warc.resolve(warc.captures_of(frame(spark))), path)
    got = warc.with_originals(warc.read_archive(spark, path, with_payload=True)).collect()
    first = {LONG: 3, NASTY: 11}
    want = []
    for page, _, html in ROWS:
        raw = (html or "").encode()
        revisit = html in first and page != first[html]
        want.append((page, len(raw), hashlib.sha256(raw).hexdigest(), "revisit" if revisit else "response", first[html] if revisit else None, raw))
    assert sorted(((r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to, bytes(r.payload)) for r in got), key=str) == sorted(want, key=str)
    assert all(r.digest == r.payload_digest for r in got)


def test_files_members_and_shuffled_join(spark, monkeypatch):
    """Files are closed by bytes, every record starts a gzip member, and the way for many shared payloads finds the same."""
    path = scratch(spark)
    big = spark.range(40).select(F.col("id").alias("page_id"), F.lit("u").alias("url"), F.concat(F.lit("x" * 300), F.col("id") % 7).alias("html"))
    a, b = (warc.resolve(warc.captures_of(big), most_broadcast=n) for n in (1000, 0))
    assert "BroadcastHashJoin" in a._jdf.queryExecution().executedPlan().toString() and "SortMergeJoin" in b._jdf.queryExecution().executedPlan().toString()
    keys = ["page_id", "record_type", "refers_to"]
    assert sorted(map(tuple, a.select(*keys).collect()), key=str) == sorted(map(tuple, b.select(*keys).collect()), key=str)
    warc.write_archive(a.coalesce(1), path, file_bytes=2000)
    files = spark.read.format("binaryFile").load(path).where("length > 0").collect()
    assert len(files) > 3 and max(f.length for f in files) < 3000
    starts = 0
    for f in files:
        data, heads = bytes(f.content), []
        while data:
            d = zlib.decompressobj(31)
            heads.append(d.decompress(data)[:5])
            data = d.unused_data
        assert set(heads[::2]) == {b"WARC/"} and set(heads[1::2]) == {b"\r\n\r\n"}
        starts += len(heads) // 2
    assert starts == 40 == warc.read_archive(spark, path).count()


def test_rewrite_and_uncompressed(spark):
    a, b = scratch(spark), scratch(spark)
    every = warc.captures_of(frame(spark)).withColumn("record_type", F.lit("response")).withColumn("refers_to", F.lit(None).cast("bigint"))
    warc.write_archive(every, a, compression="")
    assert warc.read_archive(spark, a).where("record_type = 'revisit'").count() == 0
    after = warc.deduplicate(spark, a, b)
    assert after.count() == len(ROWS)
    assert after.where("record_type = 'revisit'").count() == 4


def test_empty(spark):
    path = scratch(spark)
    warc.write_archive(warc.resolve(warc.captures_of(frame(spark).limit(0))), path)
    assert warc.with_originals(warc.read_archive(spark, path)).count() == 0


def test_revisits_of_other_archives_stay(spark):
    a, b = scratch(spark), scratch(spark)
    every = warc.captures_of(frame(spark).where("page_id IN (5, 11)")).withColumns({"record_type": F.lit("response"), "refers_to": F.lit(None).cast("bigint"), "refers_to_record": F.lit(None).cast("string")})
    away = [(21, "e", b"", "ab" * 32, 500, "revisit", 4, None), (22, "f", b"", "cd" * 32, None, "revisit", None, "<urn:uuid:x>"), (None, None, b"", "sha1:QQ", 7, "revisit", None, None), (1, "g", b"", hashlib.sha256(LONG.encode()).hexdigest(), 120, "revisit", 77, None)]
    warc.write_archive(every.unionByName(spark.createDataFrame(away, "page_id bigint, url string, payload binary, digest string, n_bytes bigint, record_type string, refers_to bigint, refers_to_record string")), a)
    before = {r.page_id: r for r in warc.read_archive(spark, a).collect()}
    assert len(before) == 6
    after = {r.page_id: r for r in warc.deduplicate(spark, a, b).collect()}
    assert set(after) == set(before)
    for k in (21, 22, None):
        assert all(after[k][n] == before[k][n] for n in ("url", "record_type", "refers_to", "refers_to_record", "digest", "declared_bytes"))
    assert (after[1].record_type, after[1].refers_to, after[1].refers_to_record) == ("revisit", 5, after[5].record_id)
    assert after[22].refers_to_record == "<urn:uuid:x>" and after[21].declared_bytes == 500 and after[5].record_type == "response"
