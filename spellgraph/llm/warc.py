"""WARC archives: writing with segmentation and chunked framing, reading with segment reassembly.

Records go to plain WARC files through Spark's text writer, so any file system that Spark opens will do: a record is valid
UTF-8, ends with CR LF CR LF, and payloads are cut between characters. A payload longer than a segment is spread over a first
record and continuation records that name its id, their number and, in the last, the total length.
"""

from __future__ import annotations

import base64
import hashlib
import re
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spellgraph.session import fresh_path, materialize

#: Payload bytes of one segment, and of one chunk of the transfer coding.
SEGMENT_BYTES, CHUNK_BYTES = 1 << 16, 1 << 13
#: Records of one file; with segments of bounded size this bounds what a reader holds.
RECORDS_A_FILE = 1024
#: Equal payloads of at least so many bytes are stored once.
LEAST_REVISIT = 1000
#: Distinct repeated payloads up to which their table is broadcast.
MOST_BROADCAST = 500_000
DATE = "2020-01-01T00:00:00Z"


def cut(data: bytes, size: int) -> list[bytes]:
    """Pieces of at most size bytes that end between UTF-8 characters; none for no data."""
    out, at = [], 0
    while at < len(data):
        end = min(at + size, len(data))
        while end < len(data) and end > at + 1 and data[end] & 0xC0 == 0x80:
            end -= 1
        out.append(data[at:end])
        at = end
    return out


def chunked(data: bytes, size: int = CHUNK_BYTES) -> bytes:
    """The chunked transfer coding of data."""
    return b"".join(b"%x\r\n%b\r\n" % (len(p), p) for p in cut(data, size)) + b"0\r\n\r\n"


def dechunked(data: bytes) -> bytes:
    """Decodes the chunked transfer coding; chunk extensions and trailers are skipped. ValueError if it is broken."""
    out, at = [], 0
    while True:
        line = data.find(b"\r\n", at)
        if line < 0:
            raise ValueError("chunk size line is missing")
        size = int(data[at:line].split(b";")[0].strip(), 16)
        if not size:
            return b"".join(out)
        at = line + 2 + size
        if at + 2 > len(data) or data[at : at + 2] != b"\r\n":
            raise ValueError("chunk is cut short")
        out.append(data[line + 2 : at])
        at += 2


def record(headers: list[tuple[str, str]], block: bytes) -> str:
    lines = ["WARC/1.1", *(f"{k}: {v}" for k, v in headers), f"Content-Length: {len(block)}", "", ""]
    return "\r\n".join(lines) + block.decode() + "\r\n\r\n"


def records(uid: str, url: str, payload: bytes, digest: bytes, refers_to: str | None, segment: int = SEGMENT_BYTES) -> Iterator[str]:
    """All records of one page: a response with its continuations, or a revisit of the record refers_to."""
    sha = "sha1:" + base64.b32encode(digest).decode()
    head = [("WARC-Record-ID", f"<{uid}>"), ("WARC-Date", DATE), ("WARC-Target-URI", re.sub(r"\s", "%20", url)), ("WARC-Payload-Digest", sha), ("Content-Type", "application/http; msgtype=response")]
    if refers_to is not None:
        block = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
        yield record([("WARC-Type", "revisit"), *head, ("WARC-Refers-To", f"<{refers_to}>"), ("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")], block)
        return
    block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nTransfer-Encoding: chunked\r\n\r\n" + chunked(payload)
    parts = cut(block, segment)
    if len(parts) == 1:
        yield record([("WARC-Type", "response"), *head], block)
        return
    yield record([("WARC-Type", "response"), *head, ("WARC-Segment-Number", "1")], parts[0])
    for k, part in enumerate(parts[1:], 2):
        last = [("WARC-Segment-Total-Length", str(len(block)))] if k == len(parts) else []
        yield record([("WARC-Type", "continuation"), ("WARC-Record-ID", f"<{uid}:{k}>"), ("WARC-Date", DATE), ("WARC-Segment-Origin-ID", f"<{uid}>"), ("WARC-Segment-Number", str(k)), *last], part)


def parse(data: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    """Records of an archive (headers by lower-case name, block), found by their Content-Length. ValueError if broken."""
    at = 0
    while at < len(data):
        end = data.find(b"\r\n\r\n", at)
        if end < 0 or not data.startswith(b"WARC/", at):
            raise ValueError(f"no record at byte {at}")
        headers = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in data[at:end].decode().split("\r\n")[1:])}
        stop = end + 4 + int(headers["content-length"])
        if data[stop : stop + 4] != b"\r\n\r\n":
            raise ValueError(f"record at byte {at} is cut short")
        yield headers, data[end + 4 : stop]
        at = stop + 4


def unpack(block: bytes) -> tuple[dict[str, str], bytes]:
    """HTTP headers and the payload of a whole block, transfer coding undone."""
    head, _, body = block.partition(b"\r\n\r\n")
    http = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in head.decode("latin-1").split("\r\n")[1:])}
    return http, dechunked(body) if http.get("transfer-encoding") == "chunked" else body


def write(pages: DataFrame, path: str, id_col: str = "page_id", url: str = "url", html: str = "html") -> None:
    """Writes a WARC record (with continuations) for each row.

    Null html is an empty payload, null url an empty URI; a null id is written as none. Of equal payloads of LEAST_REVISIT
    bytes or more, rows with the largest id (all of them, if several rows repeat it) are responses and the others revisit
    that id; where all ids are null, all are responses. Only digests and ids meet in the shuffle, summed before it.

    Every record has a name of its own, urn:page:<page_id> or, where that isn't unique, urn:page:<copy>:<page_id>: rows of a
    repeated id have their payload's digest as copy, all but one of equal payloads with a number added, and rows without an
    id a number. A revisit names the one that has the digest alone.
    """
    base = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url).alias("url"), F.coalesce(F.col(html), F.lit("")).alias("html"))
    base = base.withColumn("digest", F.unhex(F.sha1(F.col("html").cast("binary"))))
    large = base.where(F.octet_length("html") >= LEAST_REVISIT).select("digest", "page_id")
    small = lambda table: F.broadcast(table) if table.count() <= MOST_BROADCAST else table
    twice = base.where("page_id IS NOT NULL").groupBy("page_id").count().where("count > 1").select("page_id")
    twice = materialize(twice, "warc-repeated-ids")
    repeats = small(twice)
    heads = large.groupBy("digest").agg(F.max("page_id").alias("head"), F.count("*").alias("n")).where("n > 1").drop("n")
    heads = heads.join(repeats.select(F.col("page_id").alias("head"), F.lit(True).alias("shared")), "head", "left")
    heads = heads.select("digest", "head", F.when(F.col("shared"), F.lower(F.hex("digest"))).alias("head_copy"))
    heads = materialize(heads, "warc-heads")
    number = F.monotonically_increasing_id().cast("string")
    named = base.join(repeats, "page_id", "left_anti").withColumn("copy", F.when(F.col("page_id").isNull(), number))
    if twice.count():
        again = materialize(base.join(repeats, "page_id", "left_semi").withColumn("row", F.monotonically_increasing_id()), "warc-repeated")
        firsts = again.groupBy("page_id", "digest").agg(F.min("row").alias("row")).withColumn("is_first", F.lit(True))
        again = again.join(firsts, ["page_id", "digest", "row"], "left")
        rest = F.when(F.col("is_first"), "").otherwise(F.concat(F.lit("-"), F.col("row").cast("string")))
        named = named.unionByName(again.select("page_id", "url", "html", "digest", F.concat(F.lower(F.hex("digest")), rest).alias("copy")))
    plan = named.join(small(heads), "digest", "left")
    plan = plan.withColumn("refers_to", F.when(~F.col("page_id").eqNullSafe(F.col("head")), F.col("head")))

    def name(page, copy):
        return ":".join(["urn:page", *([] if copy is None else [copy]), "none" if page is None else str(page)])

    columns = ["page_id", "copy", "url", "html", "digest", "refers_to", "head_copy"]

    def render(batches):
        for batch in batches:
            out, held = [], 0
            for page, copy, link, text, digest, refers, head_copy in zip(*(batch.column(k) for k in columns)):
                refers = refers.as_py()
                for r in records(name(page.as_py(), copy.as_py()), link.as_py() or "", text.as_py().encode(), digest.as_py(), None if refers is None else name(refers, head_copy.as_py())):
                    out.append(r[:-1])  # the writer ends each with the line feed
                    held += len(r)
                if held > 1 << 22:
                    yield pa.RecordBatch.from_arrays([pa.array(out, pa.string())], ["value"])
                    out, held = [], 0
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(out, pa.string())], ["value"])

    plan.select(*columns).mapInArrow(render, "value string").write.option("maxRecordsPerFile", RECORDS_A_FILE).option("compression", "gzip").text(path)


HEAD = "id string, url string, type string, number int, origin string, total long, digest string, refers_to string"


def segments(spark: SparkSession, path: str) -> DataFrame:
    """Every record below path as it stands: its headers and its block."""
    names = [x.split()[0] for x in HEAD.split(", ")] + ["block"]
    types = [pa.string(), pa.string(), pa.string(), pa.int32(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.binary()]

    def read(batches):
        for batch in batches:
            for content in batch.column("content"):
                data = content.as_py()
                data = zlib.decompress(data, 31) if data[:2] == b"\x1f\x8b" else data
                rows, held = [], 0
                for h, block in parse(data):
                    rows.append((h["warc-record-id"], h.get("warc-target-uri"), h["warc-type"], int(h.get("warc-segment-number", 0)), h.get("warc-segment-origin-id"), int(h["warc-segment-total-length"]) if "warc-segment-total-length" in h else None, h.get("warc-payload-digest"), h.get("warc-refers-to"), block))
                    held += len(block)
                    if held > 1 << 22:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), types)], names)
                        rows, held = [], 0
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), types)], names)

    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(path)
    return files.select("content").mapInArrow(read, f"{HEAD}, block binary")


def reassembled(found: DataFrame) -> DataFrame:
    """Whole records: unsegmented ones pass, segments meet by origin id, in order of number, if numbers and total length agree.

    A group with a missing or repeated segment or another length than announced gives no block (null) and complete = false.
    Only segmented records are shuffled.
    """
    whole = found.where("number = 0").select("id", "url", "type", "digest", "refers_to", "block", F.lit(True).alias("complete"))
    parts = found.where("number > 0").withColumn("origin", F.coalesce("origin", "id"))
    parts = parts.groupBy("origin").agg(
        *(F.max(F.when(F.col("number") == 1, F.col(c))).alias(c) for c in ("url", "type", "digest", "refers_to")),
        F.max("total").alias("total"),
        F.array_sort(F.collect_list(F.struct("number", "block"))).alias("parts"),
    )
    joined = F.aggregate(F.col("parts.block"), F.lit(b""), lambda a, b: F.concat(a, b))
    in_order = F.col("parts.number") == F.sequence(F.lit(1), F.size("parts"))
    parts = parts.withColumn("block", joined).withColumn("complete", F.coalesce(in_order & (F.octet_length("block") == F.col("total")), F.lit(False)))
    parts = parts.select(F.col("origin").alias("id"), "url", "type", "digest", "refers_to", F.when(F.col("complete"), F.col("block")).alias("block"), "complete")
    return whole.unionByName(parts)


def read(spark: SparkSession, path: str) -> DataFrame:
    """Pages of the archives below path: id, url, record_type, refers_to, payload (null for revisits and incomplete records),
    payload_bytes, payload_digest (lower-case hex), complete."""
    names = ["id", "url", "record_type", "refers_to", "payload", "payload_bytes", "payload_digest", "complete"]
    types = [pa.string(), pa.string(), pa.string(), pa.string(), pa.binary(), pa.int64(), pa.string(), pa.bool_()]

    def decode(batches):
        for batch in batches:
            rows = []
            for i, u, kind, digest, refers, block, complete in zip(*(batch.column(k).to_pylist() for k in ("id", "url", "type", "digest", "refers_to", "block", "complete"))):
                payload = size = None
                stated = base64.b32decode(digest.partition(":")[2]).hex() if digest else None
                if block is not None:
                    http, body = unpack(block)
                    if kind == "revisit":
                        size = int(http["content-length"]) if "content-length" in http else None
                    else:
                        payload, size, found = body, len(body), hashlib.sha1(body).hexdigest()
                        complete, stated = complete and stated in (None, found), found
                rows.append((i, u, kind, refers, payload, size, stated, complete))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows) if rows else [[]] * 8, types)], names)

    schema = "id string, url string, record_type string, refers_to string, payload binary, payload_bytes long, payload_digest string, complete boolean"
    return reassembled(segments(spark, path)).mapInArrow(decode, schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op10: all pages written to archives in the shared folder and read back from them; a record that isn't whole is an error."""
    path = fresh_path(spark, "warc")
    write(spark.read.parquet(f"{sf_dir}/pages.parquet"), path)
    broken = F.raise_error(F.concat(F.lit("record is not whole: "), F.coalesce("id", F.lit("no id"))))
    back = read(spark, path).where(F.when(F.col("complete"), True).otherwise(broken.cast("boolean")))
    number = lambda c: F.regexp_extract(c, r"^<urn:page:(?:[^:>]+:)?(-?\d+)>$", 1)
    numbered = lambda c: F.when(number(c) != "", number(c)).cast("long")
    return back.select(numbered("id").alias("page_id"), "payload_bytes", "payload_digest", "record_type", numbered("refers_to").alias("refers_to"))


SQL = """
WITH p AS (
  SELECT page_id, coalesce(html, '') AS html, strlen(coalesce(html, ''))::BIGINT AS payload_bytes, sha1(coalesce(html, '')) AS payload_digest FROM pages
), h AS (
  SELECT html AS body, max(page_id) AS head FROM p WHERE payload_bytes >= 1000 GROUP BY html
)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN head IS NULL OR head = page_id THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN head <> page_id OR page_id IS NULL THEN head END AS refers_to
FROM p LEFT JOIN h ON p.html = h.body
"""
