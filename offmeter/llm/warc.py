"""Web archives: whole-file gzip streams rewritten as one gzip member a record, with a sidecar offset index.

Spark's text writer makes the files, so any store that Spark can write will do: records end in a blank line pair, which
serves as its line separator, and its gzip codec makes the monolithic stream.  The normaliser inflates such a stream
once, deflates every record alone and writes members and index in the same pass.  Between members stands an empty
gzip member (20 bytes, inflates to nothing), the separator that the writer needs; every gzip reader skips it.

Nulls: a null html is an empty payload, a null url an empty one; a null page_id is kept and revisits like any other.
Rows with the same payload and the same smallest page_id are all responses.  Empty tables give no archive and no row.
"""

from __future__ import annotations

import hashlib
import json
import re
import zlib

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

#: The empty gzip member, the end of a record.
EMPTY_MEMBER = bytes.fromhex("1f8b0800000000000003" "0300" "0000000000000000")
RECORD_END = b"\r\n\r\n"
URN = "urn:offmeter:page:"
MIN_REVISIT_BYTES = 100
INDEX_BLOCK = 2000
FEED = 1 << 16


def plan_records(pages: DataFrame, min_bytes: int = MIN_REVISIT_BYTES) -> DataFrame:
    """page_id, url, payload, payload_bytes, payload_digest, record_type, refers_to of every page."""
    payload = F.coalesce(F.col("html"), F.lit(""))
    base = pages.select("page_id", F.coalesce(F.col("url"), F.lit("")).alias("url"), payload.alias("payload"))
    base = base.withColumns({"payload_bytes": F.octet_length("payload").cast("long"), "payload_digest": F.sha2(F.col("payload").cast("binary"), 256)})
    repeated = common.cut(
        base.where(F.col("payload_bytes") >= min_bytes)
        .groupBy("payload_digest")
        .agg(F.min("page_id").alias("first_id"), F.count("*").alias("n"))
        .where("n > 1 and first_id is not null")
        .select(F.col("payload_digest").alias("digest"), "first_id")
    )
    if repeated.count() <= common.BROADCAST_ROWS:
        found = base.join(F.broadcast(repeated), F.col("payload_digest") == F.col("digest"), "left")
    else:  # a digest may be hot: salted on both sides
        salts = 16
        spread = repeated.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
        found = base.withColumn("s", F.pmod(F.xxhash64("page_id"), F.lit(salts)).cast("int")).join(spread, (F.col("payload_digest") == F.col("digest")) & (F.col("s") == F.col("salt")), "left")
    revisit = F.col("first_id").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first_id"))
    return found.select(
        "page_id", "url", "payload", "payload_bytes", "payload_digest",
        F.when(revisit, "revisit").otherwise("response").alias("record_type"), F.when(revisit, F.col("first_id")).alias("refers_to"),
    )


def write_monolithic(records: DataFrame, path: str, date: str = "2024-01-01T00:00:00Z", records_per_file: int = 20_000) -> None:
    """Each file one gzip stream of all its records."""
    revisit = F.col("record_type") == "revisit"
    end = F.lit("\r\n")
    name = lambda c: F.concat(F.lit(f"<{URN}"), F.coalesce(F.col(c).cast("string"), F.lit("null")), F.lit(">"))
    head = F.concat(
        F.lit("WARC/1.1\r\nWARC-Type: "), F.col("record_type"), F.lit("\r\nWARC-Record-ID: "), name("page_id"),
        F.lit("\r\nWARC-Target-URI: "), F.regexp_replace("url", r"[\r\n]+", " "), F.lit(f"\r\nWARC-Date: {date}\r\nWARC-Payload-Digest: sha256:"), F.col("payload_digest"),
        F.lit("\r\nX-Payload-Length: "), F.col("payload_bytes").cast("string"),
        F.when(revisit, F.concat(F.lit("\r\nWARC-Refers-To: "), name("refers_to"))).otherwise(F.lit("")),
        F.lit("\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), F.when(revisit, F.lit("0")).otherwise(F.col("payload_bytes").cast("string")), end, end,
    )
    row = F.concat(head, F.when(revisit, F.lit("")).otherwise(F.col("payload"))).alias("value")
    records.select(row).write.option("compression", "gzip").option("lineSep", RECORD_END.decode()).option("maxRecordsPerFile", records_per_file).text(path)


def inflate(content):
    """Pieces of an inflated gzip file of one member or many."""
    view, at, state = memoryview(content), 0, None
    while at < len(view):
        state = state or zlib.decompressobj(31)
        piece = view[at : at + FEED]
        out = state.decompress(piece)
        at += len(piece) - len(state.unused_data)
        if state.eof:
            state = None
        if out:
            yield out


def split_records(pieces):
    """(headers, body, raw record) of a stream of WARC bytes, holding one record at a time."""
    held = bytearray()
    for piece in pieces:
        held += piece
        while True:
            stop = held.find(RECORD_END)
            if stop < 0:
                break
            headers = parse_headers(bytes(held[:stop]))
            length = int(headers["content-length"])
            total = stop + 4 + length + 4
            if len(held) < total:
                break
            yield headers, bytes(held[stop + 4 : stop + 4 + length]), bytes(held[:total])
            del held[:total]
    if held.strip():
        raise ValueError("a WARC stream ends inside a record")


def parse_headers(block: bytes) -> dict[str, str]:
    lines = block.decode("utf-8").split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError(f"no WARC record here: {lines[0][:40]!r}")
    return {k.lower(): v for k, _, v in (x.partition(": ") for x in lines[1:])}


def member(raw: bytes, level: int = 6) -> bytes:
    packed = zlib.compressobj(level, zlib.DEFLATED, 31)
    return packed.compress(raw) + packed.flush()


def normalise(spark: SparkSession, monolithic: str, path: str, level: int = 6) -> None:
    """Rewrite every monolithic file under `monolithic` as members and a sidecar under `path` (kind=warc, kind=cdx)."""

    def rewrite(batches):
        from pyspark import TaskContext

        part, at, seq, lines = TaskContext.get().partitionId(), 0, 0, []

        def row(kind, n, data):
            return pa.RecordBatch.from_pydict({"kind": pa.array([kind]), "seq": pa.array([n], pa.int64()), "data": pa.array([data], pa.binary())})

        def index():
            return row("cdx", seq, member("".join(lines).encode()))

        for batch in batches:
            for content in batch.column("content"):
                for headers, _, raw in split_records(inflate(content.as_buffer())):
                    packed = member(raw, level)
                    lines.append(json.dumps({"part": part, "offset": at, "length": len(packed), "record": headers["warc-record-id"], "uri": headers.get("warc-target-uri", ""), "digest": headers.get("warc-payload-digest", "")}) + "\n")
                    yield row("warc", seq, packed)
                    at += len(packed) + len(EMPTY_MEMBER)
                    seq += 1
                    if len(lines) >= INDEX_BLOCK:
                        yield index()
                        lines = []
        if lines:
            yield index()

    files = spark.read.format("binaryFile").load(monolithic).where("length > 0").select("content")
    rows = files.mapInArrow(rewrite, "kind string, seq long, data binary").sortWithinPartitions("kind", "seq")
    rows.select("kind", F.col("data").cast("string").alias("value")).write.partitionBy("kind").option("lineSep", EMPTY_MEMBER.decode("latin-1")).option("encoding", "ISO-8859-1").option("maxRecordsPerFile", 0).text(path)


def _part(path: str) -> int:
    return int(re.search(r"/part-(\d+)", path)[1])


def _page(name: str | None) -> int | None:
    found = re.fullmatch(rf"<{URN}(-?\d+)>", name or "")
    return int(found[1]) if found else None


def read_index(spark: SparkSession, path: str) -> DataFrame:
    """part, offset, length, page_id, digest of every record, from the sidecars."""
    schema = "part int, offset long, length long, page_id long, uri string, digest string"
    if not common.exists(spark, f"{path}/kind=cdx"):
        return spark.createDataFrame([], schema)

    def lines(batches):
        for batch in batches:
            for content in batch.column("content"):
                rows = [json.loads(x) for x in b"".join(inflate(content.as_buffer())).splitlines()]
                yield pa.RecordBatch.from_pydict({"part": pa.array([r["part"] for r in rows], pa.int32()), "offset": pa.array([r["offset"] for r in rows], pa.int64()), "length": pa.array([r["length"] for r in rows], pa.int64()), "page_id": pa.array([_page(r["record"]) for r in rows], pa.int64()), "uri": pa.array([r["uri"] for r in rows]), "digest": pa.array([r["digest"] for r in rows])})

    return spark.read.format("binaryFile").load(f"{path}/kind=cdx").select("content").mapInArrow(lines, schema)


def members(content):
    """(offset, length, inflated bytes) of every member of a file that isn't empty."""
    view, at = memoryview(content), 0
    while at < len(view):
        start, state, out = at, zlib.decompressobj(31), []
        while not state.eof:
            piece = view[at : at + FEED]
            if not len(piece):
                raise ValueError("a member is cut short")
            out.append(state.decompress(piece))
            at += len(piece) - len(state.unused_data)
        if data := b"".join(out):
            yield start, at - start, data


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """Every record of the normalised archives, its payload digested anew where it has one."""
    schema = "part int, offset long, length long, page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long"
    if not common.exists(spark, f"{path}/kind=warc"):
        return spark.createDataFrame([], schema)

    def records(batches):
        for batch in batches:
            for name, content in zip(batch.column("path").to_pylist(), batch.column("content")):
                out = []
                for start, length, raw in members(content.as_buffer()):
                    ((headers, body, _),) = split_records([raw])
                    full = headers["warc-type"] == "response"
                    digest = hashlib.sha256(body).hexdigest() if full else headers["warc-payload-digest"].removeprefix("sha256:")
                    out.append((_part(name), start, length, _page(headers["warc-record-id"]), len(body) if full else int(headers["x-payload-length"]), digest, headers["warc-type"], _page(headers.get("warc-refers-to"))))
                kinds = (pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64())
                names = [x.split()[0] for x in schema.split(", ")]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out) if out else [[]] * 8, kinds)], names=names)

    return spark.read.format("binaryFile").load(f"{path}/kind=warc").select("path", "content").mapInArrow(records, schema)


def archive_pages(pages: DataFrame, path: str | None = None) -> tuple[DataFrame, str]:
    """Write the pages as archives and read them back through the sidecar; also the archives' path."""
    spark = pages.sparkSession
    path = path or common.scratch(spark, "warc")
    monolithic = common.scratch(spark, "monolithic")
    write_monolithic(plan_records(pages), monolithic)
    normalise(spark, monolithic, path)
    common.delete(spark, monolithic)
    return through_index(read_archives(spark, path), read_index(spark, path)), path


def through_index(records: DataFrame, index: DataFrame) -> DataFrame:
    """The records that the sidecar names, by offset; a record without an entry or an entry without a record fails the job."""
    keys = ["part", "offset", "length"]
    both = records.withColumn("held", F.lit(True)).join(index.select(*keys).withColumn("named", F.lit(True)), keys, "full_outer")
    odd = F.col("held").isNull() | F.col("named").isNull()
    checked = F.when(odd, F.raise_error(F.lit("the sidecar does not match the archives")).cast("long")).otherwise(F.col("page_id"))
    return both.withColumn("page_id", checked).drop("held", "named")


def op1_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every page as its WARC record says, read back through the sidecar."""
    found, _ = archive_pages(common.table(spark, sf_dir, "pages"))
    return found.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


OP1_SQL = """
with p as (select page_id, coalesce(html, '') as html from pages),
d as (select page_id, cast(octet_length(encode(html)) as bigint) as payload_bytes, sha256(html) as payload_digest from p),
r as (select *, case when payload_bytes >= 100 then min(page_id) over (partition by payload_digest) else page_id end as first_id from d)
select page_id, payload_bytes, payload_digest, case when page_id = first_id then 'response' else 'revisit' end as record_type,
  case when page_id <> first_id then first_id end as refers_to from r
"""
