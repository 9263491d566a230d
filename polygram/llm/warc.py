"""WARC archives, index first.

Writing: the digest of each payload picks, per group of equal payloads, the record that holds it (the others are revisits);
each task appends its records to a WARC file of its own attempt, each record a gzip member, and yields an index row per
record: file, offset, length, URL, digest. The index is a table in the shared folder; what isn't in it was never written.

Reading: index rows are selected first, spread by file and stretch of the file, sorted by offset, and neighbouring records
are read with one request as long as the gap and the whole stay small. Everything returned comes from the records' bytes.

Groups of equal payloads: the pages are dealt by digest and a salt, and the small table of repeated digests is spread over
the salts, so one payload with a third of all rows isn't in one task.

Defined results: null html is the empty payload; null url is written as `urn:null`; a null page_id is larger than any other
and can't be referred to; rows that repeat the page_id of a response are responses too; an empty table gives no rows; other
columns are ignored.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import filesystem, scratch, table

REVISIT_BYTES = 100
SALTS = 32
#: Neighbouring records are read together over gaps of up to GAP bytes, up to SPAN bytes; a task gets stretches of STRETCH.
GAP, SPAN, STRETCH = 64 << 10, 4 << 20, 16 << 20
WARC_DATE = "2024-01-01T00:00:00Z"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
INDEX = "page_id long, file string, offset long, length long, url string, payload_digest string"
RECORDS = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long"


def with_roles(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """page_id, url, payload, digest and `response_id`: the page whose record holds the payload where that is another."""
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.encode(F.coalesce(F.col(html_col), F.lit("")), "UTF-8").alias("payload"))
    rows = rows.withColumn("digest", F.sha2("payload", 256))
    large = F.octet_length("payload") >= REVISIT_BYTES
    digests = rows.where(large).groupBy("digest").agg(F.count("*").alias("n"), F.min("page_id").alias("response_id")).where("n > 1").drop("n")
    spread = digests.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    salted = rows.withColumn("salt", F.pmod(F.xxhash64("page_id", "url"), F.lit(SALTS)).cast("int"))
    joined = salted.join(spread, ["digest", "salt"], "left").drop("salt")
    other = large & F.col("response_id").isNotNull() & ~F.coalesce(F.col("response_id") == F.col("page_id"), F.lit(False))
    return joined.withColumn("response_id", F.when(other, F.col("response_id")))


def _block(fields: list[tuple[str, str]], head: str) -> bytes:
    return (head + "\r\n" + "".join(f"{k}: {v}\r\n" for k, v in fields) + "\r\n").encode()


def record_id(page_id: int | None) -> str:
    return f"<urn:page:{'null' if page_id is None else page_id}>"


def to_record(page_id: int | None, url: str | None, payload: bytes, digest: str, response_id: int | None) -> bytes:
    """The gzip member of a response, or of a revisit that keeps the response's HTTP head."""
    http = _block([("Content-Type", "text/html; charset=utf-8"), ("Content-Length", str(len(payload)))], "HTTP/1.1 200 OK")
    body = http + payload if response_id is None else http
    target = "urn:null" if url is None else "".join(c if c > " " else "%%%02X" % ord(c) for c in url)
    fields = [("WARC-Type", "response" if response_id is None else "revisit"), ("WARC-Record-ID", record_id(page_id)), ("WARC-Date", WARC_DATE), ("WARC-Target-URI", target), ("WARC-Payload-Digest", f"sha256:{digest}")]
    if response_id is not None:
        fields += [("WARC-Profile", PROFILE), ("WARC-Refers-To", record_id(response_id))]
    fields += [("Content-Type", "application/http; msgtype=response"), ("Content-Length", str(len(body)))]
    packer = zlib.compressobj(1, zlib.DEFLATED, 31)
    return packer.compress(_block(fields, "WARC/1.1") + body + b"\r\n\r\n") + packer.flush()


def _fields(head: bytes) -> dict[str, str]:
    return {k.strip().lower(): v.strip() for k, _, v in (line.partition(":") for line in head.decode().split("\r\n")[1:])}


def from_record(member: bytes) -> dict:
    """Fields of a record and its payload (None in a revisit)."""
    raw = zlib.decompress(member, 31)
    head, _, rest = raw.partition(b"\r\n\r\n")
    fields = _fields(head)
    body = rest[: int(fields["content-length"])]
    http, _, payload = body.partition(b"\r\n\r\n")
    return fields | {"payload_length": int(_fields(http)["content-length"]), "payload": payload if fields["warc-type"] == "response" else None}


def _number(urn: str | None) -> int | None:
    return None if urn is None or (n := urn.strip("<>").rpartition(":")[2]) == "null" else int(n)


def write_archives(pages: DataFrame, path: str, **columns: str) -> DataFrame:
    """Writes the records of `pages` under `path` and returns the index."""
    spark = pages.sparkSession
    store, folder = filesystem(path)
    store.create_dir(folder, recursive=True)

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out, at, file = None, 0, f"{path}/part-{uuid.uuid4().hex}.warc.gz"
        for batch in batches:
            offsets, lengths = [], []
            for page_id, url, payload, digest, response_id in zip(*(c for c in batch.columns), strict=True):
                if out is None:
                    at_store, plain = filesystem(file)
                    out = at_store.open_output_stream(plain, compression=None)
                member = to_record(page_id.as_py(), url.as_py(), payload.as_py(), digest.as_py(), response_id.as_py())
                out.write(member)
                offsets.append(at)
                lengths.append(len(member))
                at += len(member)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([file] * len(offsets), pa.string()), pa.array(offsets, pa.int64()), pa.array(lengths, pa.int64()), batch.column(1), batch.column(3)], names=[x.split()[0] for x in INDEX.split(", ")])
        if out is not None:
            out.close()

    with_roles(pages, **columns).select("page_id", "url", "payload", "digest", "response_id").mapInArrow(write, INDEX).write.parquet(f"{path}/index")
    return read_index(spark, path)


def read_index(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(INDEX).parquet(f"{path}/index")


def spans(places: list[tuple[int, int]]) -> Iterator[tuple[int, int, list[tuple[int, int]]]]:
    """(start, end, places) of the ranges to read for (offset, length) in rising order."""
    held: list[tuple[int, int]] = []
    for offset, length in places:
        if held and (offset - sum(held[-1]) > GAP or offset + length - held[0][0] > SPAN):
            yield held[0][0], sum(held[-1]), held
            held = []
        held.append((offset, length))
    if held:
        yield held[0][0], sum(held[-1]), held


def read_records(selected: DataFrame) -> DataFrame:
    """The records of index rows: page_id, payload_bytes, payload_digest, record_type, refers_to, from the archives' bytes."""
    places = selected.select("file", "offset", "length").repartition("file", F.floor(F.col("offset") / STRETCH)).sortWithinPartitions("file", "offset")

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            files, offsets, lengths = (c.to_pylist() for c in batch.columns)
            start, rows = 0, []
            while start < len(files):
                end = start
                while end < len(files) and files[end] == files[start]:
                    end += 1
                store, plain = filesystem(files[start])
                with store.open_input_file(plain) as f:
                    for low, high, held in spans(list(zip(offsets[start:end], lengths[start:end], strict=True))):
                        raw = f.read_at(high - low, low)
                        for offset, length in held:
                            r = from_record(raw[offset - low : offset - low + length])
                            digest = r["warc-payload-digest"].rpartition(":")[2]
                            if r["payload"] is not None and (len(r["payload"]) != r["payload_length"] or hashlib.sha256(r["payload"]).hexdigest() != digest):
                                raise ValueError(f"{files[start]} at {offset}: the payload doesn't fit its digest")
                            rows.append((_number(r["warc-record-id"]), r["payload_length"], digest, r["warc-type"], _number(r.get("warc-refers-to"))))
                start = end
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True) if rows else [()] * 5, kinds, strict=True)], names=[x.split()[0] for x in RECORDS.split(", ")])

    return places.mapInArrow(read, RECORDS)


def op6_warc_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    index = write_archives(table(spark, sf_dir, "pages"), scratch(spark, "warc"))
    return read_records(index)


ORACLE_SQL = f"""
    WITH payloads AS (SELECT page_id, strlen(coalesce(html, '')) AS n, sha256(coalesce(html, '')) AS digest FROM pages),
    firsts AS (SELECT *, min(page_id) OVER (PARTITION BY digest) AS first_id FROM payloads)
    SELECT page_id, n::BIGINT AS payload_bytes, digest AS payload_digest,
      CASE WHEN n >= {REVISIT_BYTES} AND page_id <> first_id THEN 'revisit' ELSE 'response' END AS record_type,
      CASE WHEN n >= {REVISIT_BYTES} AND page_id <> first_id THEN first_id END AS refers_to
    FROM firsts
"""
