"""WARC: records, monolithic archives, and a normaliser that gives every record its own gzip member.

Writing: one row a record, through the text writer with gzip, so that a file is one gzip stream, as crawlers that
compress whole files leave it. The writer's commit protocol covers lost executors, and any store that Spark reaches
takes the files.

Normalising: each such file is inflated once, as a stream; records are cut at their declared lengths, each is
written again as a member of its own, and a sidecar index says where: file, offset, length, record. A normalised
archive is a table of segments (file, number, members in order) beside its index table, both written by Spark's
committers; `export_archives` joins the segments of each file to a standard record-compressed archive. Memory is
bounded by the compressed file and a segment, not by the file's inflated size.

Reading back seeks by the entries kept with each segment, from which the sidecar index is made: a record is inflated
alone from its offset; `read_index` and `export_archives` serve readers of the sidecar. Of records with equal payloads of at
least MIN_REVISIT bytes the one with the smallest number is the response; the others are revisits that refer to it
and carry no payload.

Defined cases: a null payload is empty and a response; a null address is an empty target; a row with a null number
is a response that none refers to; repeated numbers keep their rows; no rows give empty archives; other columns are
ignored.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .state import looked_up, own_folder, settled

MIN_REVISIT = 100
#: Bytes of payload of one archive file, and of members in one segment.
FILE_BYTES = 24 << 20
SEGMENT_BYTES = 4 << 20
END = "\r\n\r\n"
DATE = "2024-01-01T00:00:00Z"
IDENTICAL = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def revisits(pages: DataFrame) -> DataFrame:
    """pages(page_id, html, ...) -> page_id, digest, n_bytes, refers_to: null for responses.

    The smallest number of a digest comes from a grouped minimum, combined before the exchange; only digests that
    come back are joined, the frequent ones by broadcast, so a payload of a third of all rows is no burden.
    """
    payload = F.coalesce("html", F.lit("")).cast("binary")
    rows = settled(pages.select("page_id", F.sha2(payload, 256).alias("digest"), F.octet_length(payload).cast("long").alias("n_bytes")))
    again = rows.filter(F.col("n_bytes") >= MIN_REVISIT).groupBy("digest").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).filter("n > 1")
    return looked_up(rows, settled(again), ["digest"]).select("page_id", "digest", "n_bytes", F.when(F.col("page_id") != F.col("first"), F.col("first")).alias("refers_to"))


def record_text(number: Column, url: Column, payload: Column, digest: Column, size: Column, refers_to: Column) -> Column:
    """A WARC/1.1 record without the closing empty lines. digest: hex SHA-256 of the whole payload."""
    line = "\r\n"
    revisit = refers_to.isNotNull()
    body = F.when(revisit, F.lit("")).otherwise(payload)
    name = lambda n: F.concat(F.lit("<urn:page:"), F.coalesce(n.cast("string"), F.lit("null")), F.lit(">"))
    return F.concat(
        F.lit("WARC/1.1" + line),
        F.lit("WARC-Type: "), F.when(revisit, F.lit("revisit")).otherwise(F.lit("response")), F.lit(line),
        F.lit("WARC-Record-ID: "), name(number), F.lit(line),
        F.lit("WARC-Target-URI: "), F.regexp_replace(F.coalesce(url, F.lit("")), r"[\r\n]", ""), F.lit(line),
        F.lit(f"WARC-Date: {DATE}{line}"),
        F.lit("WARC-Payload-Digest: sha256:"), digest, F.lit(line),
        F.lit("X-Payload-Length: "), size.cast("string"), F.lit(line),
        F.when(revisit, F.concat(F.lit("WARC-Refers-To: "), name(refers_to), F.lit(f"{line}WARC-Profile: {IDENTICAL}{line}"))).otherwise(F.lit("")),
        F.lit("Content-Type: text/html; charset=utf-8" + line),
        F.lit("Content-Length: "), F.octet_length(body).cast("string"), F.lit(line + line),
        body,
    )


def write_archives(pages: DataFrame, folder: str) -> None:
    """pages(page_id, url, html) as monolithic .gz archives under folder."""
    about = revisits(pages.select("page_id", "html")).dropDuplicates(["page_id", "digest"]).withColumnRenamed("page_id", "__id")
    rows = pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("html"), F.sha2(F.coalesce("html", F.lit("")).cast("binary"), 256).alias("__digest"))
    rows = rows.join(about, F.col("page_id").eqNullSafe(F.col("__id")) & (F.col("__digest") == F.col("digest")))
    text = record_text(F.col("page_id"), F.col("url"), F.col("html"), F.col("digest"), F.col("n_bytes"), F.col("refers_to"))
    mean = pages.agg(F.avg(F.octet_length("html")).alias("m")).first()["m"] or 1
    (
        rows.select(text.alias("value"))
        .write.mode("overwrite")
        .option("compression", "gzip")
        .option("lineSep", END)
        .option("maxRecordsPerFile", max(1, int(FILE_BYTES / max(mean, 1))))
        .text(folder)
    )


class Records:
    """Records of an inflated stream: feed bytes, take (header, record) pairs as they come whole."""

    def __init__(self):
        self.held = bytearray()

    def feed(self, data: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
        self.held += data
        at = 0
        while (head := self.held.find(b"\r\n\r\n", at)) >= 0:
            header = parse_header(bytes(self.held[at:head]))
            end = head + 4 + int(header["content-length"]) + len(END)
            if end > len(self.held):
                break
            yield header, bytes(self.held[at:end])
            at = end
        del self.held[:at]


def parse_header(data: bytes) -> dict[str, str]:
    lines = data.decode("utf-8").split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError(f"not a record: {lines[0][:40]!r}")
    return {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}


def member(record: bytes, level: int = 6) -> bytes:
    squeeze = zlib.compressobj(level, zlib.DEFLATED, 31)
    return squeeze.compress(record) + squeeze.flush()


ENTRY_DDL = "struct<record: string, start: long, length: long>"
SEGMENTS_DDL = f"file string, segment int, offset long, entries array<{ENTRY_DDL}>, members binary"
_ENTRY = pa.struct([("record", pa.string()), ("start", pa.int64()), ("length", pa.int64())])
_SEGMENTS = pa.schema([("file", pa.string()), ("segment", pa.int32()), ("offset", pa.int64()), ("entries", pa.list_(_ENTRY)), ("members", pa.binary())])


def _normalise(segment_bytes: int):
    def rows_of(path: str, content: bytes) -> Iterator[pa.RecordBatch]:
        name = hashlib.sha256(path.encode()).hexdigest()[:16]
        inflate, records = zlib.decompressobj(47), Records()
        entries, members, size, offset, number = [], [], 0, 0, 0

        def batch() -> pa.RecordBatch:
            row = (name, number, offset, entries, b"".join(members))
            return pa.RecordBatch.from_arrays([pa.array([c], f.type) for c, f in zip(row, _SEGMENTS, strict=True)], schema=_SEGMENTS)

        view = memoryview(content)
        for a in range(0, len(view), 1 << 16):
            data = view[a : a + (1 << 16)]
            while len(data):
                for header, record in records.feed(inflate.decompress(data)):
                    m = member(record)
                    entries.append({"record": header["warc-record-id"], "start": size, "length": len(m)})
                    members.append(m)
                    size += len(m)
                    if size >= segment_bytes:
                        yield batch()
                        entries, members, size, offset, number = [], [], 0, offset + size, number + 1
                data = inflate.unused_data if inflate.eof else b""
                if len(data):  # a stream may be followed by another
                    inflate = zlib.decompressobj(47)
        if records.held:
            raise ValueError(f"{path}: {len(records.held)} bytes of an unfinished record")
        if members:
            yield batch()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for path, content in zip(b.column("path").to_pylist(), b.column("content"), strict=True):
                yield from rows_of(path, content.as_buffer())

    return run


def normalise_archives(spark: SparkSession, source: str, target: str, segment_bytes: int = SEGMENT_BYTES) -> None:
    """Monolithic archives under source -> target/archives, record-wise members, and target/index, their offsets."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.gz").load(source).select("path", "content")
    files.mapInArrow(_normalise(segment_bytes), SEGMENTS_DDL).write.mode("overwrite").option("compression", "uncompressed").parquet(f"{target}/archives")
    held = spark.read.schema(SEGMENTS_DDL).parquet(f"{target}/archives")  # the members' column is not read
    index = held.select("file", "segment", "offset", F.explode("entries").alias("e")).select("file", "e.record", (F.col("offset") + F.col("e.start")).alias("offset"), "e.length", "segment", "e.start")
    index.write.mode("overwrite").parquet(f"{target}/index")


def read_index(spark: SparkSession, target: str) -> DataFrame:
    """file, record, offset and length in the file, segment and start in it."""
    return spark.read.parquet(f"{target}/index")


def export_archives(spark: SparkSession, target: str, folder: str) -> None:
    """The archives as standard files folder/<file>.warc.gz with a sidecar <file>.idx (record, offset, length a line).

    folder: a URI of a store that pyarrow reaches from the executors. A file's segments arrive in order, so a file
    streams through one task; it is written beside its final name and moved there, so a repeated task does no harm.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow import fs

        store, root = fs.FileSystem.from_uri(folder)
        store.create_dir(root)
        open_name, sinks = None, ()

        def close():
            if open_name:
                for sink, part, final in sinks:
                    sink.close()
                    store.move(part, final)

        for b in batches:
            for row in b.to_pylist():
                if row["file"] != open_name:
                    close()
                    open_name, mark = row["file"], uuid.uuid4().hex
                    names = [f"{root}/{open_name}.warc.gz", f"{root}/{open_name}.idx"]
                    sinks = [(store.open_output_stream(f"{n}.{mark}", compression=None), f"{n}.{mark}", n) for n in names]
                sinks[0][0].write(row["members"])
                sinks[1][0].write("".join(f"{e['record']}\t{row['offset'] + e['start']}\t{e['length']}\n" for e in row["entries"]).encode())
            yield pa.RecordBatch.from_arrays([pa.array([b.num_rows])], names=["n"])
        close()

    held = spark.read.schema(SEGMENTS_DDL).parquet(f"{target}/archives")
    held.repartition("file").sortWithinPartitions("file", "segment").mapInArrow(run, "n long").agg(F.sum("n")).collect()


def _read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for data, entries in zip(b.column("members"), b.column("entries").to_pylist(), strict=True):
            view = memoryview(data.as_buffer())
            rows = []
            for e in entries:
                record = zlib.decompress(view[e["start"] : e["start"] + e["length"]], 31)
                head = record.index(b"\r\n\r\n")
                h = parse_header(record[:head])
                payload = record[head + 4 : len(record) - len(END)]
                if len(payload) != int(h["content-length"]) or h["warc-record-id"] != e["record"]:
                    raise ValueError(f"{e['record']}: the index leads to {h['warc-record-id']} of {len(payload)} bytes")
                rows.append((h["warc-record-id"], h["warc-type"], h.get("warc-refers-to"), h["warc-target-uri"], h["warc-payload-digest"].partition(":")[2], payload, hashlib.sha256(payload).hexdigest()))
            columns = list(zip(*rows, strict=True)) if rows else [[]] * 7
            types = (pa.string(), pa.string(), pa.string(), pa.string(), pa.string(), pa.binary(), pa.string())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=["record", "record_type", "refers", "uri", "declared", "payload", "sha256"])


def read_archives(spark: SparkSession, target: str) -> DataFrame:
    """record, record_type, refers, uri, declared digest, payload, sha256 of the payload read: each record by its segment's entry."""
    held = spark.read.schema(SEGMENTS_DDL).parquet(f"{target}/archives").select("entries", "members")
    return held.mapInArrow(_read, "record string, record_type string, refers string, uri string, declared string, payload binary, sha256 string")


def _number(name: Column) -> Column:
    return F.regexp_extract(name, "^<urn:page:(.*)>$", 1).try_cast("bigint")


def resolved(records: DataFrame) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to: revisits take both figures from their response's payload as read.

    A revisit whose response is not there keeps its declared digest and has no payload_bytes.
    """
    rows = settled(records.select(_number(F.col("record")).alias("page_id"), F.octet_length("payload").cast("long").alias("n_bytes"), "sha256", "declared", "record_type", _number(F.col("refers")).alias("refers_to")))
    responses = rows.filter("record_type = 'response'")
    back = rows.filter("record_type = 'revisit'").select("page_id", "refers_to", "declared", "record_type")
    asked = back.groupBy("refers_to", "declared").agg(F.count("*").alias("n"))
    paid = responses.groupBy(F.col("page_id").alias("refers_to"), F.col("sha256").alias("declared")).agg(F.first("n_bytes").alias("n_bytes"))  # repeated rows give one
    met = looked_up(back, settled(asked.join(paid, ["refers_to", "declared"])), ["refers_to", "declared"]).withColumnRenamed("declared", "sha256")
    columns = ["page_id", F.col("n_bytes").alias("payload_bytes"), F.col("sha256").alias("payload_digest"), "record_type", "refers_to"]
    return responses.select(*columns).unionByName(met.select(*columns))


def op2_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html")
    folder = own_folder(spark, "warc")
    write_archives(pages, f"{folder}/monolithic")
    normalise_archives(spark, f"{folder}/monolithic", f"{folder}/members")
    return resolved(read_archives(spark, f"{folder}/members"))


QUERIES = {"op2_warc": op2_warc}
SQL = {
    "op2_warc": f"""
    WITH p AS (SELECT page_id, CAST(octet_length(encode(coalesce(html, ''))) AS BIGINT) AS payload_bytes, sha256(coalesce(html, '')) AS payload_digest FROM pages),
    f AS (SELECT *, min(page_id) OVER (PARTITION BY payload_digest) AS first FROM p)
    SELECT page_id, payload_bytes, payload_digest, CASE WHEN payload_bytes >= {MIN_REVISIT} AND page_id <> first THEN 'revisit' ELSE 'response' END AS record_type,
      CASE WHEN payload_bytes >= {MIN_REVISIT} AND page_id <> first THEN first END AS refers_to FROM f"""
}
