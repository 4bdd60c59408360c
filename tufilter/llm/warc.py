"""Content-addressed WARC archive.

Payload bytes are stored once under their SHA-256; record headers are kept exactly, one per record, in a table of their
own; reading joins the two and rebuilds the records. Of records with equal payloads (of at least ``min_bytes`` bytes)
the one with the largest id is the response, the others are revisits that refer to it; smaller ones are all responses.
Every payload is verified against its digest when the archive is read; a mismatch stops the job.

Everything is built-in expressions and equi joins. Digests are computed in the scan; only ids, digests and lengths are
shuffled to find the owner of each payload. Rows that are certainly owners, because no revisit's id falls into their hash
bucket (a bounded table), are stored as they are read; the others are shuffled once and not sorted, for the hash join with
the owners. Reading rebuilds each record by a hash join of response headers with payloads and parses the rebuilt bytes; a
revisit's record is its headers. A payload shared by very many records is one digest with one partial aggregate per
task.

Nulls and edge cases: a null text is an empty payload; a null url gives a header without a target; a null id yields a
record without an id line, and is the owner of a payload only if no record with an id has it (all records without an id
that share such a payload are responses); rows that repeat the owner's id and payload are responses too, stored once;
an empty table gives empty archives; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tufilter.llm.common import materialize, scratch_path

CRLF = "\r\n"
# fixed values: digits of base 32 as `conv` writes them, and the RFC 4648 alphabet
CONV32 = "0123456789ABCDEFGHIJKLMNOPQRSTUV"
RFC32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
PICK = 1 << 18  #: hash buckets of ids by which rows that are certainly owners are known
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def base32_sha1(payload: Column) -> Column:
    """SHA-1 in upper-case base 32: five hex digits make four base-32 digits."""
    digest = F.sha1(payload)
    parts = [F.lpad(F.conv(F.substring(digest, 1 + 5 * i, 5), 16, 32), 4, "0") for i in range(8)]
    return F.translate(F.concat(*parts), CONV32, RFC32)


def _utf8(text: Column) -> Column:
    return F.encode(F.coalesce(text, F.lit("")), "UTF-8")


@dataclass(frozen=True)
class Archive:
    """Locations of an archive: ``headers`` has one row per record, ``payloads`` one row per distinct payload."""

    spark: SparkSession
    headers_path: str
    payloads_path: str

    def headers(self) -> DataFrame:
        return self.spark.read.schema("record_header string, http_header string, digest string").parquet(self.headers_path)

    def payloads(self) -> DataFrame:
        """Stored payloads; each is checked against the digest it is stored under."""
        stored = self.spark.read.schema("digest string, payload binary").parquet(self.payloads_path)
        right = F.sha2("payload", 256) == F.col("digest")
        return stored.withColumn("payload", F.when(right, F.col("payload")).otherwise(F.raise_error(F.concat(F.lit("payload does not match its digest "), F.col("digest"))).cast("binary")))


def _line(name: str, value: Column) -> Column:
    return F.when(value.isNotNull(), F.concat(F.lit(f"{name}: "), value, F.lit(CRLF))).otherwise(F.lit(""))


def _record_uri(record_id: Column) -> Column:
    return F.concat(F.lit("<urn:page:"), record_id.cast("string"), F.lit(">"))


def write_archive(pages: DataFrame, record_id: str = "page_id", uri: str = "url", text: str = "html", min_bytes: int = 0, date: str = "1970-01-01T00:00:00Z", path: str | None = None) -> Archive:
    """Write one record per row below ``path`` (default: the shared scratch folder) and return the archive."""
    spark = pages.sparkSession
    root = path or scratch_path(spark, "warc")
    rows = pages.select(F.col(record_id).cast("long").alias("id"), F.col(uri).cast("string").alias("uri"), _utf8(F.col(text)).alias("payload"))
    keyed = rows.withColumn("digest", F.sha2("payload", 256))
    narrow = materialize(
        keyed.select("id", "uri", "digest", base32_sha1(F.col("payload")).alias("sha1"), F.octet_length("payload").cast("long").alias("bytes")), "records"
    )
    # rows that repeat an id and a payload are counted, so that the usual case needs no second look at payloads
    repeats = narrow.groupBy("digest", "id").agg(F.count("*").alias("n"))
    owners = materialize(repeats.groupBy("digest").agg(F.max(F.struct("id", "n")).alias("top")).select("digest", F.col("top.id").alias("owner"), F.col("top.n").alias("n")), "owners")

    shared = narrow.join(owners.select("digest", "owner"), "digest")
    response = (F.col("bytes") < min_bytes) | F.col("id").eqNullSafe(F.col("owner"))
    target = F.translate(F.col("uri"), "\r\n", "")
    http = F.concat(
        F.lit(f"HTTP/1.1 200 OK{CRLF}Content-Type: text/html; charset=utf-8{CRLF}Content-Length: "), F.col("bytes").cast("string"), F.lit(CRLF + CRLF)
    )
    length = F.length("http_header") + F.when(response, F.col("bytes")).otherwise(0)
    header = F.concat(
        F.lit(f"WARC/1.1{CRLF}"),
        F.when(response, F.lit(f"WARC-Type: response{CRLF}")).otherwise(F.lit(f"WARC-Type: revisit{CRLF}")),
        _line("WARC-Record-ID", _record_uri(F.col("id"))),
        _line("WARC-Target-URI", target),
        F.lit(f"WARC-Date: {date}{CRLF}"),
        F.concat(F.lit("WARC-Payload-Digest: sha1:"), F.col("sha1"), F.lit(CRLF)),
        _line("WARC-Refers-To", F.when(~response, _record_uri(F.col("owner")))),
        _line("WARC-Profile", F.when(~response, F.lit(REVISIT_PROFILE))),
        F.lit(f"Content-Type: application/http; msgtype=response{CRLF}Content-Length: "),
        length.cast("string"),
        F.lit(CRLF + CRLF),
    )
    headers_path, payloads_path = f"{root}/headers", f"{root}/payloads"
    shared.withColumn("http_header", http).select(header.alias("record_header"), "http_header", "digest").write.option("compression", "zstd").parquet(headers_path)

    bucket = F.pmod(F.xxhash64("id"), F.lit(PICK)).cast("int")
    doubtful = shared.filter(~F.col("id").eqNullSafe(F.col("owner"))).select(bucket.alias("bucket"))
    doubtful = doubtful.unionByName(owners.filter("n > 1").select(F.pmod(F.xxhash64("owner"), F.lit(PICK)).cast("int").alias("bucket")))
    doubtful = F.broadcast(materialize(doubtful.distinct(), "buckets"))  # at most PICK numbers
    placed = keyed.withColumn("bucket", bucket)

    def stored(chosen: DataFrame) -> DataFrame:
        chosen = chosen.select(F.col("digest").alias("d"), "owner").hint("shuffle_hash")
        return placed.join(doubtful, "bucket", "left_semi").join(chosen, (F.col("digest") == F.col("d")) & F.col("id").eqNullSafe(F.col("owner")), "left_semi")

    once = placed.join(doubtful, "bucket", "left_anti").select("digest", "payload").unionByName(stored(owners.filter("n = 1")).select("digest", "payload"))
    if owners.filter("n > 1").take(1):
        once = once.unionByName(stored(owners.filter("n > 1")).dropDuplicates(["digest"]).select("digest", "payload"))
    once.write.option("compression", "zstd").parquet(payloads_path)
    return Archive(spark, headers_path, payloads_path)


def reconstruct(archive: Archive) -> DataFrame:
    """(record_header, record): the exact bytes of every record, payload included for responses, without the end mark.

    Headers of responses meet the verified payloads in a hash join, which builds on the narrow side.
    """
    is_response = F.col("record_header").contains(f"{CRLF}WARC-Type: response{CRLF}")
    headers = archive.headers()
    head = F.concat(F.encode("record_header", "UTF-8"), F.encode("http_header", "UTF-8"))
    full = archive.payloads().join(headers.filter(is_response).hint("shuffle_hash"), "digest")
    bare = headers.filter(~is_response)
    return full.select("record_header", F.concat(head, F.col("payload")).alias("record")).unionByName(bare.select("record_header", head.alias("record")))


def _field(of: Column, name: str) -> Column:
    """A field's value in a header that ends with a line end, null if the header lacks it."""
    value = F.regexp_extract(of, rf"\r\n{name}: ([^\r\n]*)\r\n", 1)
    return F.when(value != "", value)


def read_records(archive: Archive) -> DataFrame:
    """Facts of every record, parsed from its rebuilt bytes.

    Columns: record_id, uri, record_type, refers_to, payload_digest, payload_bytes. A response's digest and length are
    those of the bytes that follow its headers, and must agree with what the headers say; a revisit has no payload of its
    own, its headers tell the digest and length of the response's.
    """
    blank = CRLF + CRLF
    text = F.decode("record", "UTF-8")
    record = reconstruct(archive).select(text.alias("text")).withColumn("head", F.concat(F.substring_index("text", blank, 1), F.lit(CRLF)))
    record = record.withColumn("block", F.expr("substr(text, length(head) + 3)")).withColumn("http", F.concat(F.substring_index("block", blank, 1), F.lit(CRLF)))
    body = F.encode(F.expr("substr(block, length(http) + 3)"), "UTF-8")
    number = lambda name: F.regexp_extract(_field(F.col("head"), name), r"<urn:page:(-?[0-9]+)>", 1)
    as_id = lambda name: F.when(number(name) != "", number(name)).cast("long")
    kind = _field(F.col("head"), "WARC-Type")
    parsed = record.select(
        as_id("WARC-Record-ID").alias("record_id"), _field(F.col("head"), "WARC-Target-URI").alias("uri"), kind.alias("record_type"), as_id("WARC-Refers-To").alias("refers_to"),
        F.regexp_extract(_field(F.col("head"), "WARC-Payload-Digest"), "sha1:([A-Z2-7]+)", 1).alias("said_digest"), _field(F.col("http"), "Content-Length").cast("long").alias("said_bytes"),
        F.when(kind == "response", F.struct(base32_sha1(body).alias("digest"), F.octet_length(body).cast("long").alias("bytes"))).alias("own"),
    )
    agrees = F.col("own").isNull() | ((F.col("own.digest") == F.col("said_digest")) & (F.col("own.bytes") == F.col("said_bytes")))
    digest = F.when(agrees, F.col("said_digest")).otherwise(F.raise_error(F.lit("a header and its payload disagree")).cast("string"))
    return parsed.select("record_id", "uri", "record_type", "refers_to", digest.alias("payload_digest"), F.col("said_bytes").alias("payload_bytes"))


def write_warc_files(archive: Archive, path: str) -> None:
    """Plain WARC files: records one after another, each closed by two line ends."""
    reconstruct(archive).select(F.decode("record", "UTF-8").alias("value")).write.option("lineSep", CRLF + CRLF).text(path)


def parse_warc(raw: bytes) -> Iterator[tuple[str, bytes]]:
    """(header, block) of each record of a WARC file; the length in a header says where its block ends."""
    at = 0
    while at < len(raw):
        end = raw.index(b"\r\n\r\n", at) + 4
        header = raw[at:end].decode("utf-8")
        size = next(int(x.split(":", 1)[1]) for x in header.split(CRLF) if x.lower().startswith("content-length:"))
        yield header, raw[end : end + size]
        at = end + size + 4


def read_warc_files(spark: SparkSession, path: str) -> DataFrame:
    """(record_header, block) of WARC files; a file is parsed in one task, so keep files to some hundred MB."""

    def run(batches):
        for batch in batches:
            for content in batch.column(0):
                records = list(parse_warc(content.as_py()))
                yield pa.RecordBatch.from_arrays([pa.array([h for h, _ in records], pa.string()), pa.array([b for _, b in records], pa.binary())], ["record_header", "block"])

    return spark.read.format("binaryFile").load(path).select("content").mapInArrow(run, "record_header string, block binary")
