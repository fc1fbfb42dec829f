"""WARC archives: a writer, a reader, and the assembly of captures from their records.

A capture is a request, a response (or a revisit) and a metadata record; request and
metadata name the response through WARC-Concurrent-To. Archives are written by Spark's
text writer: a record ends with two line ends, which is the writer's separator, so files
are committed like any other table in the shared store. Captures are written by classes of
size, each with its own number of captures a file, so that a file has about FILE_BYTES at most
or one capture. The reader gets whole files, frames records by Content-Length and joins them
again, one nested row for each capture; a revisit finds its response by WARC-Refers-To.

Of captures with equal payloads of at least ``min_revisit`` bytes the one with the largest
id is stored, the others are revisits that name it. A null html is an empty payload. Fully
equal rows are stored and answered once each; rows that share the largest id but differ in
url are all responses, and the revisits name that of the largest url. A null id counts as
smaller than any other, a null url is about:blank. An empty table gives no rows. Other columns
are not read.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from neardup.session import fresh_path, persist_table

END = "\r\n"
DATE = "2024-01-01T00:00:00Z"
#: Bytes of payload that a file should have at most, and the classes of size: upper bounds of a payload.
FILE_BYTES = 64 << 20
SIZE_CLASSES = (1 << 14, 1 << 18, 1 << 22)
RECORD = "record_id string, type string, concurrent_to string, refers_to string, uri string, capture_id string, declared_digest string, payload_bytes long, payload_digest string, payload string, fields string"


def base32(hex_digest: Column) -> Column:
    """Upper-case base32 of a hex string of 40 digits (20 bytes), without padding."""
    bits = F.concat(*[F.lpad(F.conv(F.substring(hex_digest, 1 + 10 * i, 10), 16, 2), 40, "0") for i in range(4)])
    digits = F.lit("ABCDEFGHIJKLMNOPQRSTUVWXYZ234567")
    return F.concat(*[F.substring(digits, (F.conv(F.substring(bits, 1 + 5 * i, 5), 2, 10).cast("int") + 1), F.lit(1)) for i in range(32)])


def urn(kind: str, *cs: Column) -> Column:
    h = F.md5(F.to_json(F.struct(F.lit(kind).alias("k"), *[F.coalesce(c.cast("string"), F.lit("\0")).alias(f"c{i}") for i, c in enumerate(cs)])))
    return F.concat(F.lit("<urn:uuid:"), F.regexp_replace(h, "^(.{8})(.{4})(.{4})(.{4})(.{12})$", "$1-$2-$3-$4-$5"), F.lit(">"))


def header(kind: str, length: Column, **more: Column) -> Column:
    """WARC header; fields with a null value are left out."""
    names = {"record_id": "WARC-Record-ID", "concurrent_to": "WARC-Concurrent-To", "refers_to": "WARC-Refers-To", "uri": "WARC-Target-URI", "digest": "WARC-Payload-Digest", "content": "Content-Type", "profile": "WARC-Profile"}
    lines = [F.lit(f"WARC/1.1{END}WARC-Type: {kind}{END}WARC-Date: {DATE}{END}")]
    lines += [F.coalesce(F.concat(F.lit(names[k] + ": "), v, F.lit(END)), F.lit("")) for k, v in more.items()]
    return F.concat(*lines, F.lit("Content-Length: "), length.cast("string"), F.lit(END + END))


def written_captures(pages: DataFrame, min_revisit: int = 0) -> DataFrame:
    """Each page with its digest and, for a revisit, the record id of the response it refers to."""
    rows = pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("html")).withColumn("hex", F.sha1("html"))
    # Only groups with more than one id can have revisits; payloads are not shuffled for this.
    slim = rows.select("page_id", "url", "hex", F.octet_length("html").alias("n"))
    stored = F.max(F.struct("page_id", "url"))
    largest = slim.filter(F.col("n") >= min_revisit).groupBy("hex").agg(stored.alias("target"), F.count(F.lit(1)).alias("copies")).filter("copies > 1").select("hex", "target")
    groups = persist_table(largest, "payload-groups")
    joined = rows.join(groups, "hex", "left").withColumn("digest", base32(F.col("hex")))
    revisit = F.col("target").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("target.page_id"))
    return joined.withColumn("refers_to", F.when(revisit, capture_urn(F.col("target.page_id"), F.col("target.url"), F.col("digest"))))


def capture_urn(page: Column, url: Column, digest: Column) -> Column:
    return urn("capture", page, url, digest)


def archive_records(captures: DataFrame) -> DataFrame:
    """One text column: the three records of a capture, ended by the writer's separator."""
    uri = F.regexp_replace(F.coalesce("url", F.lit("about:blank")), r"[\r\n]", "%0A")
    page, digest = F.col("page_id"), F.concat(F.lit("sha1:"), F.col("digest"))
    own = capture_urn(page, F.col("url"), F.col("digest"))
    body = F.col("html")
    n = F.octet_length(body)
    status = F.concat(F.lit(f"HTTP/1.1 200 OK{END}Content-Type: text/html; charset=utf-8{END}Content-Length: "), n.cast("string"), F.lit(END + END))
    request = F.concat(F.lit("GET "), uri, F.lit(f" HTTP/1.1{END}User-Agent: archive{END}{END}"))
    note = F.concat(F.lit("capture-id: "), F.coalesce(page.cast("string"), F.lit("")), F.lit(END))
    response = F.concat(header("response", F.octet_length(status) + n, record_id=own, uri=uri, digest=digest, content=F.lit("application/http; msgtype=response")), status, body)
    revisit = F.concat(header("revisit", F.octet_length(status), record_id=own, refers_to=F.col("refers_to"), uri=uri, digest=digest, content=F.lit("application/http; msgtype=response"), profile=F.lit("http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")), status)
    gap = F.lit(END + END)
    return captures.select(
        F.concat(
            header("request", F.octet_length(request), record_id=urn("request", page, F.col("url"), F.col("digest")), concurrent_to=own, uri=uri, content=F.lit("application/http; msgtype=request")), request, gap,
            F.when(F.col("refers_to").isNull(), response).otherwise(revisit), gap,
            header("metadata", F.octet_length(note), record_id=urn("metadata", page, F.col("url"), F.col("digest")), concurrent_to=own, uri=uri, content=F.lit("application/warc-fields")), note,
        ).alias("value")
    )


def write_archives(pages: DataFrame, path: str, min_revisit: int = 0, file_bytes: int = FILE_BYTES) -> None:
    """Writes the archives of ``pages`` below ``path``, a folder for each class of size that occurs."""
    captures = written_captures(pages, min_revisit)
    size = F.coalesce(F.octet_length("html"), F.lit(0))
    bounds = [-1, *SIZE_CLASSES, None]
    class_of = F.lit(0)
    for k, bound in enumerate(SIZE_CLASSES, 1):
        class_of = F.when(size > bound, k).otherwise(class_of)
    found = sorted(r[0] for r in pages.select(class_of.alias("k")).distinct().collect())  # a row for each class
    for k in found:
        inside = size > bounds[k] if bounds[k + 1] is None else (size > bounds[k]) & (size <= bounds[k + 1])
        most = max(1, file_bytes // bounds[k + 1]) if bounds[k + 1] else 1
        # The filter stands on the payload, so each class's scan keeps its own rows only.
        archive_records(captures.filter(inside)).write.option("lineSep", END + END).option("maxRecordsPerFile", most).text(f"{path}/class={k}")


def parse_records(data: bytes) -> Iterator[dict]:
    """The records of an archive's bytes."""
    view, at = memoryview(data), 0
    while at < len(data):
        head_end = data.index(b"\r\n\r\n", at)
        head = dict(x.split(": ", 1) for x in bytes(view[at:head_end]).decode("utf-8").split(END)[1:])
        start = head_end + 4
        stop = start + int(head["Content-Length"])
        yield head | {"block": view[start:stop]}
        at = stop + 4


def read_archives(spark, path: str) -> DataFrame:
    """A row for each record of the archives below ``path``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([(f.split()[0], pa.int64() if f.endswith("long") else pa.string()) for f in RECORD.split(", ")])
        for batch in batches:
            for content in batch.column(0):
                rows, size = [], 0
                for r in parse_records(content.as_py()):
                    kind, block = r["WARC-Type"], bytes(r["block"])
                    row = {"record_id": r["WARC-Record-ID"], "type": kind, "concurrent_to": r.get("WARC-Concurrent-To"), "refers_to": r.get("WARC-Refers-To"), "uri": r.get("WARC-Target-URI"), "declared_digest": (r.get("WARC-Payload-Digest") or "").removeprefix("sha1:") or None}
                    if kind == "response":
                        body = block[block.index(b"\r\n\r\n") + 4 :]
                        row |= {"payload_bytes": len(body), "payload_digest": base64.b32encode(hashlib.sha1(body).digest()).decode(), "payload": body.decode("utf-8", "replace")}
                    elif kind == "metadata":
                        row["fields"] = block.decode("utf-8", "replace")
                    rows.append(row)
                    size += len(block)
                    if size > 8 << 20:
                        yield pa.RecordBatch.from_pylist(rows, schema)
                        rows, size = [], 0
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, schema)

    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").option("recursiveFileLookup", "true").load(path).select("content")
    return files.mapInArrow(run, RECORD)


def assemble(records: DataFrame, payload: bool = True) -> DataFrame:
    """One nested row for each capture: its request, response (or revisit) and metadata.

    A capture's records share the id of its response. Equal captures come back as often as they
    were stored. The metadata gives the capture's own id.
    """
    rows = records.select(
        F.coalesce("concurrent_to", "record_id").alias("capture"), "type", "uri", "record_id", "refers_to", "declared_digest", "payload_bytes", "payload_digest",
        *(["payload"] if payload else []), F.regexp_extract("fields", r"(?m)^capture-id: (-?\d+)", 1).try_cast("long").alias("page_id"),
    )
    response, meta, request = F.col("type").isin("response", "revisit"), F.col("type") == "metadata", F.col("type") == "request"
    body = ["type", "record_id", "refers_to", "declared_digest", "payload_bytes", "payload_digest", *(["payload"] if payload else [])]
    one = rows.groupBy("capture").agg(
        F.first(F.when(request, F.struct("record_id", "uri")), True).alias("request"),
        F.first(F.when(response, F.struct(*body)), True).alias("response"),
        F.first(F.when(meta, F.struct("record_id", "page_id")), True).alias("metadata"),
        F.count_if(response).cast("int").alias("copies"),
    )
    return one.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.greatest("copies", F.lit(1))))).drop("_copy", "copies")


def round_trip(pages: DataFrame, min_revisit: int = 0) -> DataFrame:
    """Writes ``pages`` to archives in the shared folder, reads them and gives a row for each capture.

    Size and digest of a revisit are those of the response it refers to, computed from its bytes.
    """
    spark = pages.sparkSession
    path = fresh_path(spark, "archives")
    write_archives(pages, path, min_revisit)
    if pages.isEmpty():
        return spark.createDataFrame([], "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long")
    captures = persist_table(assemble(read_archives(spark, path), payload=False), "captures")
    flat = captures.select("metadata.page_id", "response.type", "response.record_id", "response.refers_to", "response.payload_bytes", "response.payload_digest")
    stored = flat.filter("type = 'response'")
    targets = stored.select(F.col("record_id").alias("refers_to"), F.struct("page_id", "payload_bytes", "payload_digest").alias("full")).dropDuplicates(["refers_to"])
    revisits = flat.filter("type = 'revisit'").select("page_id", "type", "refers_to").join(targets, "refers_to", "left")
    return stored.select("page_id", "payload_bytes", "payload_digest", F.col("type").alias("record_type"), F.lit(None).cast("long").alias("refers_to")).unionByName(
        revisits.select("page_id", "full.payload_bytes", "full.payload_digest", F.col("type").alias("record_type"), F.col("full.page_id").alias("refers_to"))
    )
