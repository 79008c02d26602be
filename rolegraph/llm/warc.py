"""WARC archives: written by Spark's text writer, read back by boundary-chain verification.

A record is one text row that ends with the two line breaks between records, so Spark's committed,
parallel text writer lays down valid archives on any file system it can write. Reading cuts files of
any size into splits at the byte string that opens a record. Every cut is only a candidate, as a
payload may hold the same bytes. From a candidate's header its task computes where the record ends,
which is where its successor begins; pointer jumping from the start of each file over these
(record, successor) offsets, doubling the distance each round, keeps the records that the chain
reaches. Cuts that it does not reach are joined to the payload they lie in.

Edge cases: null html is an empty payload; null or odd URLs are left out or escaped; of equal
payloads the largest page_id is the response, rows that repeat that very id are responses too; a
null page_id counts as the least; an empty table writes no record and reads no row. Only page_id,
url and html are read, so other columns cannot clash.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from rolegraph.llm.common import load, require_columns, shared_dir, staged

#: Fixed values of the format.
CRLF = "\r\n"
OPENING = "\nWARC/1."
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
BROADCAST_ROWS = 50_000  # of about 60 bytes
SALTS = 16  # parts of the revisits of one payload, where sizes are joined by shuffle
BASE32_OF_CONV = ("0123456789ABCDEFGHIJKLMNOPQRSTUV", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567")


def sha1_base32(payload: Column) -> Column:
    """SHA-1 in base 32: each five hexadecimal digits are four digits of base 32."""
    digest = F.sha1(payload)
    quads = [F.lpad(F.conv(F.substring(digest, 5 * k + 1, 5), 16, 32), 4, "0") for k in range(8)]
    return F.translate(F.concat(*quads), *BASE32_OF_CONV)


def write_warc(pages: DataFrame, path: str, min_bytes: int = 0, date: str = "2024-01-01T00:00:00Z", id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> None:
    """One record a row; a payload of at least min_bytes that a larger id also has is a revisit of it."""
    require_columns(pages, id_col, url_col, html_col)
    payload = F.coalesce(F.col(html_col).cast("string"), F.lit(""))
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), payload.alias("payload"))
    rows = rows.withColumn("digest", sha1_base32(F.col("payload").cast("binary")))
    # Only payloads that occur again need their newest id; the payloads themselves stay where they are read
    # while those digests are within a checked bound.
    again = rows.groupBy("digest").agg(F.max("page_id").alias("newest"), F.count("*").alias("k")).where("k > 1").select("digest", "newest")
    again = staged(again)
    again = F.broadcast(again) if again.count() <= BROADCAST_ROWS else again
    rows = rows.join(again, "digest", "left").withColumn(
        "revisit", F.col("newest").isNotNull() & (F.octet_length("payload") >= min_bytes) & ~F.col("page_id").eqNullSafe(F.col("newest"))
    )
    urn = lambda c: F.concat(F.lit("<urn:page:"), F.coalesce(F.col(c).cast("string"), F.lit("none")), F.lit(">"))
    address = F.regexp_replace(F.trim("url"), r"[\x00-\x20\x7F]", "%20")
    block = F.concat(
        F.lit(f"HTTP/1.1 200 OK{CRLF}Content-Type: text/html; charset=utf-8{CRLF}Content-Length: "),
        F.octet_length("payload").cast("string"),
        F.lit(CRLF + CRLF),
        F.when(F.col("revisit"), F.lit("")).otherwise(F.col("payload")),
    )
    header = F.concat_ws(
        CRLF,
        F.lit("WARC/1.1"),
        F.concat(F.lit("WARC-Type: "), F.when(F.col("revisit"), "revisit").otherwise("response")),
        F.concat(F.lit("WARC-Record-ID: "), urn("page_id")),
        F.lit(f"WARC-Date: {date}"),
        F.when(F.length(address) > 0, F.concat(F.lit("WARC-Target-URI: "), address)),
        F.concat(F.lit("WARC-Payload-Digest: sha1:"), F.col("digest")),
        F.when(F.col("revisit"), F.concat(F.lit("WARC-Refers-To: "), urn("newest"))),
        F.when(F.col("revisit"), F.lit(f"WARC-Profile: {PROFILE}")),
        F.lit("Content-Type: application/http; msgtype=response"),
        F.concat(F.lit("Content-Length: "), F.octet_length("block").cast("string")),
    )
    record = rows.withColumn("block", block).select(F.concat(header, F.lit(CRLF + CRLF), F.col("block")).alias("value"))
    record.write.option("lineSep", CRLF + CRLF).text(path)


PART = "file string, block long, place long, size long, head long, length long, header binary, payload_bytes long, payload_digest string, bytes binary"


def _parts(with_blocks: bool):
    """Cuts of splits in file order -> place in the split, and what the header says if the cut is one.

    A record that its cut holds whole has its payload measured here, and without with_blocks its bytes
    go no further.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        file = block = None
        place = 0
        names = [c.split()[0] for c in PART.split(", ")]
        kinds = [{"string": pa.string(), "long": pa.int64(), "binary": pa.binary()}[c.split()[1]] for c in PART.split(", ")]
        for batch in batches:
            out = []
            for f, b, value in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                if (f, b) != (file, block):
                    file, block, place = f, b, 0
                value = value or b""
                head, length = _header(value, first=place == 0 and b == 0)
                n = digest = None
                whole = head is not None and head + length <= len(value)
                if whole:
                    body = value[head : head + length]
                    payload = body[body.find(b"\r\n\r\n") + 4 :]
                    n, digest = len(payload), base64.b32encode(hashlib.sha1(payload).digest()).decode()
                out.append((f, b, place, len(value), head, length, None if head is None else value[:head], n, digest, None if whole and not with_blocks else value))
                place += len(value) + len(OPENING)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True) if out else [[]] * len(names), kinds, strict=True)], names=names)

    return run


def _header(value: bytes, first: bool) -> tuple[int | None, int | None]:
    """Bytes of the header within this cut and its Content-Length, or nulls if it is no header."""
    if first and not value.startswith(OPENING[1:].encode()):
        return None, None
    end = value.find(b"\r\n\r\n")
    if end < 0:
        return None, None
    lines = value[:end].split(b"\r\n")
    if not lines[0][-1:].isdigit():
        return None, None
    for line in lines[1:]:
        name, _, said = line.partition(b":")
        if name.strip().lower() == b"content-length" and said.strip().isdigit():
            return end + 4, int(said)
    return None, None


def read_warc(spark: SparkSession, path: str, with_blocks: bool = True) -> DataFrame:
    """Records that the chains reach: file, offset, header, payload_bytes and payload_digest as far as one cut
    tells them, and block (binary; without with_blocks only where those two are null)."""
    cut = spark.read.option("lineSep", OPENING).text(path)
    cut = cut.select(F.col("_metadata.file_path").alias("file"), F.col("_metadata.file_block_start").alias("block"), F.col("value").cast("binary").alias("bytes"))
    parts = staged(cut.mapInArrow(_parts(with_blocks), PART))
    step = len(OPENING)
    # Where each split's first cut begins: all bytes of the file's earlier splits.
    blocks = parts.groupBy("file", "block").agg(F.sum(F.col("size") + step).alias("n"))
    base = blocks.select("file", "block", (F.sum("n").over(W.partitionBy("file").orderBy("block")) - F.col("n")).alias("base"))
    begin = F.col("base") + F.col("place")
    parts = parts.join(base, ["file", "block"]).withColumn("begin", begin).withColumn("at", F.greatest(F.lit(0), F.col("begin") - (step - 1)))
    # The version digit and what follows stand after the opening; at the start of a file the opening lacks its line break.
    after = F.col("begin") + F.col("head") + F.col("length") + 4
    chain = parts.where("head IS NOT NULL").select("file", "at", after.alias("next"))
    reached = staged(_reached(staged(chain)))
    if not with_blocks and not parts.where("bytes IS NULL").join(reached, ["file", "at"], "left_anti").isEmpty():
        return read_warc(spark, path)  # a payload holds what looks like a record: its bytes are needed after all
    owner = F.last(F.when(F.col("real"), F.col("at")), ignorenulls=True).over(W.partitionBy("file").orderBy("at"))
    marks = parts.select("file", "at").join(reached.withColumn("real", F.lit(True)), ["file", "at"], "left").select("file", "at", "real", owner.alias("record"))
    whole = parts.join(marks.where("record IS NOT NULL"), ["file", "at"])
    own = whole.where("real").select("file", "record", "head", "length", "header", "payload_bytes", "payload_digest", "bytes")
    # Cuts inside a payload matter only to records that their first cut does not hold whole.
    rest = whole.where("real IS NULL").groupBy("file", "record").agg(F.array_sort(F.collect_list(F.struct("at", "bytes"))).alias("rest"))
    joined = own.join(rest, ["file", "record"], "left")
    opening = F.lit(OPENING.encode())
    tail = F.aggregate(F.coalesce("rest", F.expr("CAST(array() AS array<struct<at:bigint,bytes:binary>>)")), F.lit(b""), lambda acc, x: F.concat(acc, opening, x["bytes"]))
    whole_bytes = F.concat("bytes", tail)
    return joined.select(
        "file",
        F.col("record").alias("offset"),
        F.col("header").cast("string").alias("header"),
        "payload_bytes",
        "payload_digest",
        F.substring(whole_bytes, (F.col("head") + 1).cast("int"), F.col("length").cast("int")).alias("block"),
    )


def _reached(chain: DataFrame) -> DataFrame:
    """Offsets that the chain from the start of each file reaches, by pointer jumping."""
    reached = staged(chain.where("at = 0").select("file", "at"))
    n = reached.count()
    jump = chain
    while True:
        landed = reached.join(jump, ["file", "at"]).select("file", F.col("next").alias("at")).join(chain.select("file", "at"), ["file", "at"], "left_semi")
        reached = staged(reached.unionByName(landed).distinct())
        was, n = n, reached.count()
        if n == was:
            return reached
        far = jump.select("file", F.col("at").alias("from"), F.col("next").alias("at"))
        jump = staged(far.join(jump, ["file", "at"]).select("file", F.col("from").alias("at"), "next"))


def field(name: str) -> Column:
    return F.nullif(F.regexp_extract("header", rf"(?i)\r\n{name}:[\x20\t]*([^\r\n]*)", 1), F.lit(""))


def page_records(records: DataFrame) -> DataFrame:
    """Per record: page_id, payload_bytes, payload_digest, record_type, refers_to.

    A revisit says its digest; its size is that of the response with the id it refers to and that digest,
    null if the archives hold none. Only revisits are joined, and only with the responses that some refer to.
    """
    number = lambda c: F.regexp_extract(c, r"<urn:page:(-?\d+)>", 1).try_cast("long")
    head = F.instr(F.col("block").cast("string"), CRLF + CRLF)  # the HTTP head is ASCII, so characters are bytes
    payload = F.substring(F.col("block"), (head + 4).cast("int"), F.octet_length("block").cast("int"))
    revisit = F.col("record_type") == "revisit"
    read = staged(
        records.select("*", field("WARC-Type").alias("record_type")).select(
            number(field("WARC-Record-ID")).alias("page_id"),
            "record_type",
            F.when(revisit, number(field("WARC-Refers-To"))).alias("refers_to"),
            F.when(revisit, F.lit(None).cast("long")).otherwise(F.coalesce("payload_bytes", F.octet_length(payload).cast("long"))).alias("payload_bytes"),
            F.when(revisit, F.regexp_replace(field("WARC-Payload-Digest"), "^sha1:", "")).otherwise(F.coalesce("payload_digest", sha1_base32(payload))).alias("payload_digest"),
        )
    )
    out = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"]
    revisits = read.where(revisit).drop("payload_bytes")
    named = revisits.select("refers_to", "payload_digest").distinct()
    known = read.where(~revisit).select(F.col("page_id").alias("refers_to"), "payload_digest", "payload_bytes").distinct()
    sizes = staged(named.join(known, ["refers_to", "payload_digest"]))
    salt = 1
    if sizes.count() <= BROADCAST_ROWS:
        sizes = F.broadcast(sizes)
    else:  # one payload may have most of the revisits
        salt = SALTS
        sizes = sizes.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salt - 1))))
    keys = ["refers_to", "payload_digest", *(["salt"] if salt > 1 else [])]
    revisits = revisits.withColumn("salt", F.pmod(F.hash("page_id"), F.lit(salt)))
    return read.where(~revisit).select(*out).unionByName(revisits.join(sizes, keys, "left").select(*out))


def op9_warc(spark, sf_dir: str) -> DataFrame:
    path = shared_dir(spark)
    write_warc(load(spark, sf_dir, "pages"), path)
    return page_records(read_warc(spark, path, with_blocks=False))


ORACLE = """
WITH p AS (SELECT page_id, COALESCE(html, '') AS html FROM pages),
d AS (
  SELECT page_id, strlen(html) AS payload_bytes, sha1(html) AS hex, max(page_id) OVER (PARTITION BY html) AS newest FROM p)
SELECT page_id, CAST(payload_bytes AS BIGINT) AS payload_bytes,
       array_to_string(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
         CAST(((CAST('0x' || substr(hex, CAST(5 * (i // 4) + 1 AS INTEGER), 5) AS BIGINT) >> CAST(5 * (3 - i % 4) AS INTEGER)) & 31) + 1 AS INTEGER), 1)), '') AS payload_digest,
       CASE WHEN page_id = newest THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN page_id = newest THEN NULL ELSE newest END AS refers_to
FROM d
"""
