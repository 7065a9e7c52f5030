"""WARC archives: writing, reading back, and resolution of revisit records by payload digest.

Each record is a gzip member of its own (so is its end of two line ends), and a file is closed after so many
bytes. Spark's text writer puts the members down, its line separator being the member of the end, so archives
land wherever Spark can write. Only headers are dealt by payload digest to tell responses from revisits; what
they find comes back to the payloads where these lie, while it is few enough to be sent to all tasks.
"""

from __future__ import annotations

import gzip
import hashlib
import io
import zlib

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from audience.llm.common import batch, materialize, scratch, ship, table

#: Shorter payloads are always kept as responses: a revisit record would be no shorter.
LEAST_BYTES = 100
#: Fixed values of the format.
VERSION, END, PROFILE = "WARC/1.1", "\r\n\r\n", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
WRITTEN_AT = "2024-01-01T00:00:00Z"
#: Bytes after which a file is closed; a reading task holds one file, so this and the longest record bound it.
FILE_BYTES = 64 << 20
#: Payloads that several captures share, as far as they are sent to all tasks (40 bytes each); more are joined by a shuffle.
MOST_BROADCAST = 1 << 17

_FIELDS = "record_id string, record_type string, page_id bigint, url string, refers_to bigint, refers_to_record string, digest string, payload_bytes bigint, payload_digest string, payload binary, declared_bytes bigint"


def resolve(captures: DataFrame, least_bytes: int = LEAST_BYTES, most_broadcast: int = MOST_BROADCAST) -> DataFrame:
    """captures (page_id, url, digest, n_bytes, ...) with record_type and refers_to.

    Of equal payloads of at least `least_bytes` the one with the smallest page_id is the response (every row
    with that page_id, if it repeats), the others revisit it. Rows without page_id are responses of their own
    unless another row has the payload. Only (digest, page_id) are shuffled, and reduced to what several rows
    share; that is sent to all tasks up to `most_broadcast` payloads, and else joined, where payloads move once.
    """
    first = captures.where(F.col("n_bytes") >= least_bytes).groupBy(F.unhex("digest").alias("raw")).agg(F.min("page_id").alias("first_id"), F.count("*").alias("n"))
    first = materialize(first.where("n > 1 AND first_id IS NOT NULL").drop("n"))
    few = first.limit(most_broadcast + 1).count() <= most_broadcast
    marked = captures.withColumn("raw", F.unhex("digest"))
    joined = marked.join(F.broadcast(first), "raw", "left") if few else marked.join(first.hint("merge"), "raw", "left")
    revisit = F.col("first_id").isNotNull() & (F.col("n_bytes") >= least_bytes) & ~F.col("page_id").eqNullSafe(F.col("first_id"))
    return joined.withColumn("record_type", F.when(revisit, "revisit").otherwise("response")).withColumn("refers_to", F.when(revisit, F.col("first_id"))).drop("first_id", "raw")


def _record_id(page_id, digest):
    h = F.md5(F.concat_ws("|", F.coalesce(page_id.cast("string"), F.lit("none")), digest))
    return F.concat(F.lit("<urn:uuid:"), F.substring(h, 1, 8), F.lit("-"), F.substring(h, 9, 4), F.lit("-"), F.substring(h, 13, 4), F.lit("-"), F.substring(h, 17, 4), F.lit("-"), F.substring(h, 21, 12), F.lit(">"))


def captures_of(pages: DataFrame) -> DataFrame:
    """page_id, url, payload (null html: empty), digest, n_bytes of every row of pages."""
    html = F.coalesce(F.col("html").cast("string").cast("binary"), F.lit("").cast("binary"))
    return pages.select(F.col("page_id").cast("bigint").alias("page_id"), F.col("url").cast("string").alias("url"), html.alias("payload")).withColumns({"digest": F.sha2("payload", 256), "n_bytes": F.octet_length("payload").cast("bigint")})


def write_archive(records: DataFrame, path: str, compression: str = "gzip", file_bytes: int = FILE_BYTES) -> None:
    """Write resolved captures; a revisit record has the digest and length of the payload that it leaves out.

    A column refers_to_record, where it is there and not null, names the original in place of the id made of
    refers_to. What isn't known of a revisit to another archive (page_id of the original, length) is left out.
    """
    line = lambda name, value: F.concat(F.lit(f"{name}: "), value, F.lit("\r\n"))
    when = lambda test, value: F.when(test, value).otherwise("")
    url = F.regexp_replace("url", r"[\x00-\x20\x7F]", "%20")
    revisit = F.col("record_type") == "revisit"
    length = F.col("n_bytes").cast("string")
    http = F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n"), when(length.isNotNull(), line("Content-Length", length)), F.lit("\r\n"))
    made = F.when(F.col("refers_to").isNotNull(), _record_id(F.col("refers_to"), F.col("digest")))
    original = F.coalesce("refers_to_record", made) if "refers_to_record" in records.columns else made
    digest = F.when(F.col("digest").contains(":"), F.col("digest")).otherwise(F.concat(F.lit("sha256:"), "digest"))
    head = F.concat(
        F.lit(f"{VERSION}\r\n"), line("WARC-Type", F.col("record_type")), line("WARC-Record-ID", _record_id(F.col("page_id"), F.col("digest"))), line("WARC-Date", F.lit(WRITTEN_AT)),
        when(F.col("url").isNotNull(), line("WARC-Target-URI", url)), when(F.col("page_id").isNotNull(), line("X-Page-ID", F.col("page_id").cast("string"))),
        line("WARC-Payload-Digest", digest), when(length.isNotNull(), line("X-Payload-Length", length)),
        when(revisit & original.isNotNull(), line("WARC-Refers-To", original)), when(revisit & F.col("refers_to").isNotNull(), line("X-Refers-To-Page-ID", F.col("refers_to").cast("string"))),
        when(revisit, line("WARC-Profile", F.lit(PROFILE))),
        line("Content-Type", F.lit("application/http; msgtype=response")),
        line("Content-Length", (F.octet_length(http) + F.when(revisit, 0).otherwise(F.coalesce("n_bytes", F.lit(0)))).cast("string")), F.lit("\r\n"), http,
    )
    spark = records.sparkSession
    ship(spark)
    rows = records.select(head.cast("binary").alias("head"), F.when(revisit, F.lit(None)).otherwise(F.col("payload")).alias("payload"))
    members = rows.mapInArrow(_Members(bool(compression), file_bytes), "value binary, chunk int").select(F.col("value").cast("string"), "chunk")
    end = _member(END.encode()) if compression else END.encode()
    name = "spark.sql.maxConcurrentOutputFileWriters"  # chunks come in order: no sort is needed to write one after the other
    before = spark.conf.get(name)
    spark.conf.set(name, "64")
    try:
        members.write.option("lineSep", end.decode("latin-1")).option("encoding", "ISO-8859-1").partitionBy("chunk").text(path)
    finally:
        spark.conf.set(name, before)


def _member(data: bytes) -> bytes:
    return zlib.compress(data, 6, 31)


class _Members:
    """A record's bytes, as a gzip member if asked for, and the number of the file within the task that takes it."""

    def __init__(self, compress: bool, file_bytes: int):
        self.compress, self.file_bytes = compress, file_bytes

    def __call__(self, batches):
        schema, written = pa.schema([("value", pa.binary()), ("chunk", pa.int32())]), 0
        for b in batches:
            values, chunks = [], []
            for head, payload in zip(b.column(0), b.column(1)):
                value = head.as_py() + (payload.as_py() or b"")
                value = _member(value) if self.compress else value
                values.append(value)
                chunks.append(written // self.file_bytes)
                written += len(value)
            yield batch(schema, values, chunks)


def parse(stream):
    """(headers, payload) of the records of one archive, one at a time."""
    while line := stream.readline():
        if not line.strip():
            continue
        if not line.startswith(b"WARC/"):
            raise ValueError(f"not a WARC record: {line[:80]!r}")
        headers = {}
        while (line := stream.readline()).strip():
            name, _, value = line.decode("utf-8", "replace").partition(":")
            headers[name.strip().lower()] = value.strip()
        left = int(headers["content-length"])
        start = stream.readline()
        left -= len(start)
        while start.strip():  # the HTTP head
            start = stream.readline()
            left -= len(start)
        yield headers, stream.read(left)


class _Read:
    def __init__(self, with_payload: bool):
        self.with_payload = with_payload

    def __call__(self, batches):
        types = {"bigint": pa.int64(), "string": pa.string(), "binary": pa.binary()}
        schema = pa.schema([(n, types[t]) for n, t in (f.split() for f in _FIELDS.split(", "))])
        for b in batches:
            for content in b.column(0):
                raw = content.as_buffer()
                stream = io.BufferedReader(pa.BufferReader(raw))
                if raw[:2].to_pybytes() == b"\x1f\x8b":
                    stream = io.BufferedReader(gzip.GzipFile(fileobj=stream))
                rows, held = [], 0
                for h, payload in parse(stream):
                    number = lambda k: int(h[k]) if k in h else None  # noqa: B023, E731
                    own = h["warc-type"] != "revisit"
                    rows.append((h["warc-record-id"], h["warc-type"], number("x-page-id"), h.get("warc-target-uri"), number("x-refers-to-page-id"), h.get("warc-refers-to"), h["warc-payload-digest"].removeprefix("sha256:"), len(payload) if own else None, hashlib.sha256(payload).hexdigest() if own else None, payload if own and self.with_payload else None, number("x-payload-length")))
                    held += len(payload) if self.with_payload else 0
                    if len(rows) >= 2048 or held > 16 << 20:
                        yield batch(schema, *zip(*rows))
                        rows, held = [], 0
                if rows:
                    yield batch(schema, *zip(*rows))


def read_archive(spark: SparkSession, path: str, with_payload: bool = False) -> DataFrame:
    """One row a record: its headers, and length and SHA-256 of the payload as it was found (null for revisits)."""
    ship(spark)
    return spark.read.format("binaryFile").load(path).where(F.col("length") > 0).select("content").mapInArrow(_Read(with_payload), _FIELDS)


def with_originals(records: DataFrame) -> DataFrame:
    """Records of an archive, revisits taking length, digest and payload from the response that they refer to."""
    found = records.where("record_type = 'response'").groupBy(F.col("record_id").alias("refers_to_record")).agg(F.first("payload_bytes").alias("payload_bytes"), F.first("payload_digest").alias("payload_digest"), F.first("payload").alias("payload"))
    revisits = records.where("record_type = 'revisit'").drop("payload_bytes", "payload_digest", "payload")
    whole = revisits.join(found, "refers_to_record", "left")
    return records.where("record_type = 'response'").unionByName(whole)


def deduplicate(spark: SparkSession, source: str, target: str) -> DataFrame:
    """Rewrite archives so that every payload is kept once, under fresh headers; returns the new archive's records.

    A revisit whose original isn't among the archives stays a revisit: of a response with its digest if there is
    one, else of what it referred to, under the digest and length that its own header has.
    """
    found = with_originals(read_archive(spark, source, with_payload=True))
    known = F.col("payload_digest").isNotNull()
    captures = found.where(known).select("page_id", "url", "payload", F.col("payload_digest").alias("digest"), F.col("payload_bytes").alias("n_bytes"))
    resolved = resolve(captures).withColumn("refers_to_record", F.lit(None).cast("string"))
    here = resolved.where("record_type = 'response'").groupBy("digest").agg(F.min("page_id").alias("first_id"), F.first("n_bytes").alias("n"))
    open_ = found.where(~known).join(here, "digest", "left").select(
        "page_id", "url", F.lit("").cast("binary").alias("payload"), "digest", F.coalesce("n", "declared_bytes").alias("n_bytes"), F.lit("revisit").alias("record_type"),
        F.coalesce("first_id", "refers_to").alias("refers_to"), F.when(F.col("first_id").isNull(), F.col("refers_to_record")).alias("refers_to_record"),
    )
    write_archive(resolved.unionByName(open_), target)
    return read_archive(spark, target)


def op6_warc_revisits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Write all pages as a deduplicated archive, read it back and resolve its revisits."""
    path = scratch(spark)
    write_archive(resolve(captures_of(table(spark, sf_dir, "pages"))), path)
    whole = with_originals(read_archive(spark, path).drop("payload").withColumn("payload", F.lit(None).cast("binary")))
    return whole.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


OP6_SQL = """
WITH p AS (SELECT page_id, strlen(coalesce(html, '')) AS b, sha256(coalesce(html, '')) AS d FROM pages),
f AS (SELECT d, min(page_id) AS first_id FROM p WHERE b >= 100 GROUP BY d)
SELECT page_id, CAST(b AS BIGINT) AS payload_bytes, d AS payload_digest,
       CASE WHEN first_id IS NOT NULL AND page_id IS DISTINCT FROM first_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN first_id IS NOT NULL AND page_id IS DISTINCT FROM first_id THEN first_id END AS refers_to
FROM p LEFT JOIN f USING (d)
"""
