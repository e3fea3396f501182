"""WARC archives: writing page captures and assembling them again.

Writing: each page gives three records, a request, a response (or a revisit of an equal payload) and a metadata record; the
request and the metadata name the response in ``WARC-Concurrent-To``.  A record is built by expressions and the archives are written by Spark's
text writer with the record separator as line end, gzipped, so they go wherever Spark can write and no task holds more than a record.
Equal payloads are found by their SHA-1 from a narrow table (digest, largest page id, count); the join back to the pages is
an equi-join that adaptive execution splits when one payload has a third of all rows.

Reading: a streaming parser goes through each archive by ``Content-Length`` (payloads may hold anything, record separators too),
then request, response and metadata are joined by the concurrent-to identifiers and one nested row per capture comes out.

Defined results: a null html is an empty payload; payloads below ``min_bytes`` never become revisits; of equal payloads the
largest page id is the response (null is smallest); rows equal in id and payload are all written, with record ids of
their own, and share that verdict; an empty table gives empty archives and an empty result; other columns are ignored.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import io
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from chainframe.llm.common import let, shared_path, written

#: Fixed values of the format.
VERSION = "WARC/1.1"
CRLF = "\r\n"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
BASE32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
BASE32_BY_VALUE = "0123456789ABCDEFGHIJKLMNOPQRSTUV"

#: Records in an archive at most, so that a reader's task stays small.
RECORDS_PER_FILE = 3000
DATE = "2024-01-01T00:00:00Z"


def base32_sha1(data: Column) -> Column:
    """Upper-case base32 of the SHA-1: 40 hexadecimal digits, five of which make four base32 digits."""
    return let(F.sha1(data), lambda h: F.translate(F.concat(*[F.lpad(F.conv(F.substring(h, 5 * k + 1, 5), 16, 32), 4, "0") for k in range(8)]), BASE32_BY_VALUE, BASE32))


def urn(*parts: Column) -> Column:
    return let(F.md5(F.concat_ws("|", *parts)), lambda h: F.concat(F.lit("<urn:uuid:"), *[x for i, (a, n) in enumerate(((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))) for x in ([F.lit("-")] if i else []) + [F.substring(h, a, n)]], F.lit(">")))


def record(kind: str | Column, rid: Column, block: Column, *headers: Column) -> Column:
    """Text of a record without the closing separator.  Headers are whole lines; null ones are left out."""
    kind = F.lit(kind) if isinstance(kind, str) else kind
    head = F.concat_ws(CRLF, F.lit(VERSION), F.concat(F.lit("WARC-Type: "), kind), F.concat(F.lit("WARC-Record-ID: "), rid), F.lit(f"WARC-Date: {DATE}"), *headers, F.concat(F.lit("Content-Length: "), F.octet_length(block).cast("string")))
    return F.concat(head, F.lit(CRLF + CRLF), block)


def write_archives(pages: DataFrame, path: str, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", min_bytes: int = 0, records_per_file: int = RECORDS_PER_FILE) -> None:
    """Write the archives of ``pages`` to the folder ``path``."""
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.regexp_replace(F.coalesce(F.col(url_col).cast("string"), F.lit("")), r"[\r\n]", "").alias("url"), F.coalesce(F.col(html_col), F.lit("")).alias("html"))
    rows = rows.withColumn("digest", base32_sha1(F.encode("html", "UTF-8")))
    once = rows.select("page_id", "digest").groupBy("page_id", "digest").agg(F.count(F.lit(1)).alias("n"))
    best = once.groupBy("digest").agg(F.max("page_id").alias("keep"), F.sum("n").alias("n"), F.max("n").alias("same"))
    # only payloads that occur again need the join; the table is narrow and holds a row per such payload
    again = written(best.where("n > 1").select(F.col("digest").alias("of"), "keep", "same"), "warc_equal_payloads")
    d = rows.join(again, rows["digest"] == again["of"], "left")
    size = F.octet_length("html")
    page = F.coalesce(F.col("page_id").cast("string"), F.lit("null"))
    revisit = F.col("of").isNotNull() & (size >= min_bytes) & ~F.col("page_id").eqNullSafe(F.col("keep"))
    salt = F.when(F.col("same") > 1, F.uuid()).otherwise(F.lit("one"))
    d = d.withColumn("salt", salt).withColumn("identity", urn(F.lit("capture"), page, F.col("digest")))
    d = d.withColumn("rid", F.when(F.col("salt") == "one", F.col("identity")).otherwise(urn(F.lit("capture"), page, F.col("digest"), F.col("salt"))))
    d = d.withColumn("revisit", revisit)
    uri = F.concat(F.lit("WARC-Target-URI: "), F.col("url"))
    concurrent = F.concat(F.lit("WARC-Concurrent-To: "), F.col("rid"))
    http = F.concat(F.lit("HTTP/1.1 200 OK" + CRLF + "Content-Type: text/html; charset=utf-8" + CRLF + "Content-Length: "), size.cast("string"), F.lit(CRLF + CRLF))
    keep = F.coalesce(F.col("keep").cast("string"), F.lit("null"))
    answer = record(
        F.when(F.col("revisit"), F.lit("revisit")).otherwise(F.lit("response")), F.col("rid"), F.when(F.col("revisit"), http).otherwise(F.concat(http, F.col("html"))), uri,
        F.lit("Content-Type: application/http; msgtype=response"), F.concat(F.lit("WARC-Payload-Digest: sha1:"), F.col("digest")),
        F.when(F.col("revisit"), F.lit(f"WARC-Profile: {REVISIT_PROFILE}")), F.when(F.col("revisit"), F.concat(F.lit("WARC-Refers-To: "), urn(F.lit("capture"), keep, F.col("digest")))),
        F.when(~F.col("revisit") & (F.col("salt") != "one"), F.concat(F.lit("X-Shared-Identity: "), F.col("identity"))),
    )
    asked = record("request", urn(F.lit("request"), page, F.col("digest"), F.col("salt")), F.concat(F.lit("GET "), F.col("url"), F.lit(" HTTP/1.1" + CRLF + CRLF)), uri, F.lit("Content-Type: application/http; msgtype=request"), concurrent)
    about = record("metadata", urn(F.lit("metadata"), page, F.col("digest"), F.col("salt")), F.concat(F.lit("page-id: "), page, F.lit(CRLF)), uri, F.lit("Content-Type: application/warc-fields"), concurrent)
    records = d.select(F.explode(F.array(asked, answer, about)).alias("value"))
    records.write.option("lineSep", CRLF + CRLF).option("compression", "gzip").option("maxRecordsPerFile", records_per_file).text(path)


def parse(stream) -> Iterator[dict]:
    """Records of one open archive: header fields (lower-case names), block length, and for answers the payload."""
    while line := stream.readline():
        if not line.strip():
            continue
        if line.strip() != VERSION.encode():
            raise ValueError(f"not a record: {line[:60]!r}")
        fields = {}
        while (line := stream.readline()).strip():
            name, _, value = line.decode().rstrip(CRLF).partition(": ")
            fields[name.lower()] = value
        yield {"fields": fields, "block": stream.read(int(fields["content-length"]))}


RECORDS = pa.schema([("kind", pa.string()), ("record_id", pa.string()), ("concurrent_to", pa.string()), ("identity", pa.string()), ("refers_to", pa.string()), ("uri", pa.string()), ("declared_digest", pa.string()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("payload", pa.binary()), ("page_id", pa.int64())])
RECORDS_DDL = "kind string, record_id string, concurrent_to string, identity string, refers_to string, uri string, declared_digest string, payload_bytes long, payload_digest string, payload binary, page_id long"


def _record_rows(with_payload: bool):
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[dict] = []
        bytes_held = 0
        for batch in batches:
            for content in batch.column("content"):
                stream = io.BufferedReader(gzip.GzipFile(fileobj=io.BytesIO(content.as_py())))
                for x in parse(stream):
                    f, kind = x["fields"], x["fields"]["warc-type"]
                    row = {"kind": kind, "record_id": f["warc-record-id"], "concurrent_to": f.get("warc-concurrent-to"), "identity": f.get("x-shared-identity", f["warc-record-id"]), "refers_to": f.get("warc-refers-to"), "uri": f.get("warc-target-uri"), "declared_digest": f.get("warc-payload-digest", "").removeprefix("sha1:") or None}
                    if kind in ("response", "revisit"):
                        head, _, payload = x["block"].partition(b"\r\n\r\n")
                        row["payload_bytes"] = int(next(v for k, _, v in (h.partition(b": ") for h in head.split(b"\r\n")) if k.lower() == b"content-length"))
                        row["payload_digest"] = row["declared_digest"]
                        if kind == "response":
                            row |= {"payload_bytes": len(payload), "payload_digest": base64.b32encode(hashlib.sha1(payload).digest()).decode(), "payload": payload if with_payload else None}
                            bytes_held += len(payload) if with_payload else 0
                    elif kind == "metadata":
                        value = x["block"].decode().partition("page-id: ")[2].strip()
                        row["page_id"] = None if value == "null" else int(value)
                    held.append(row)
                    if len(held) >= 2000 or bytes_held > 8_000_000:
                        yield pa.RecordBatch.from_pylist(held, schema=RECORDS)
                        held, bytes_held = [], 0
        if held:
            yield pa.RecordBatch.from_pylist(held, schema=RECORDS)

    return rows


def read_records(spark: SparkSession, path: str, with_payload: bool = True) -> DataFrame:
    """One row per record of the archives below ``path``."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.gz").load(path).select("content")
    return files.mapInArrow(_record_rows(with_payload), RECORDS_DDL)


def assemble(records: DataFrame) -> DataFrame:
    """One nested row per capture: request, answer (response or revisit) and metadata, joined by concurrent-to identifiers."""
    answer = records.where(F.col("kind").isin("response", "revisit")).select(F.col("record_id").alias("capture_id"), F.struct("kind", "uri", "identity", "refers_to", "payload_bytes", "payload_digest", "declared_digest", "payload").alias("answer"))
    request = records.where("kind = 'request'").select(F.col("concurrent_to").alias("capture_id"), F.struct("record_id", "uri").alias("request"))
    about = records.where("kind = 'metadata'").select(F.col("concurrent_to").alias("capture_id"), F.struct("record_id", "page_id").alias("metadata"))
    return answer.join(request, "capture_id", "left").join(about, "capture_id", "left")


def archive_and_read(pages: DataFrame, with_payload: bool = False) -> DataFrame:
    """Write the archives of ``pages`` in the shared folder, read them back, and give one nested row per capture."""
    spark = pages.sparkSession
    path = shared_path(spark, "warc")
    write_archives(pages, path)
    return assemble(written(read_records(spark, path, with_payload), "warc_records"))


def captures(assembled: DataFrame) -> DataFrame:
    """Digest columns of assembled captures: page_id, payload_bytes, payload_digest, record_type, refers_to."""
    flat = assembled.select(F.col("metadata.page_id").alias("page_id"), "answer.payload_bytes", "answer.payload_digest", F.col("answer.kind").alias("record_type"), F.col("answer.identity").alias("identity"), F.col("answer.refers_to").alias("refers_id"))
    kept = flat.where("record_type = 'response'").groupBy(F.col("identity").alias("kept_identity")).agg(F.max("page_id").alias("kept_page"))
    return flat.join(kept, flat["refers_id"] == kept["kept_identity"], "left").select("page_id", "payload_bytes", "payload_digest", "record_type", F.col("kept_page").alias("refers_to"))
