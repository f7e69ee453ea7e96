"""WARC archives in Zstandard, one frame per record, with a dictionary in a leading skippable frame.

Written and read through Spark's own file sources, so that any shared file system works and a lost executor's
task is simply run again: an archive is one row of the text sink, whose line separator is chosen as an empty
skippable frame and so is part of a valid stream. Archives are read by the binary-file source.
"""

from __future__ import annotations

import hashlib
import struct
import uuid
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import scratch_path, stored, table

#: Fixed values of the format: magic numbers of the dictionary frame and of an empty skippable frame.
DICTIONARY, FRAME = struct.pack("<I", 0x184D2A5D), struct.pack("<I", 0xFD2FB528)
EMPTY_FRAME = struct.pack("<II", 0x184D2A50, 0)
DATE = "2024-01-01T00:00:00Z"
#: Bytes of records after which an archive is closed, and from which its dictionary is trained, in slices.
ARCHIVE, SAMPLE, DICTIONARY_SIZE, SLICE = 8 << 20, 1 << 20, 16 << 10, 4 << 10
MANDATORY = ("WARC-Type", "WARC-Record-ID", "WARC-Date", "Content-Length")


def record(page_id: int | None, url: str | None, payload: bytes, length: int, digest: str, refers_to: int | None) -> bytes:
    """One record. A revisit has the response's HTTP head and no payload; its length is the full payload's."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {length}\r\n\r\n".encode()
    block = http + (payload if refers_to is None else b"")
    head = [
        "WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_OID, f'{page_id}:{digest}')}>",
        f"WARC-Date: {DATE}", f"WARC-Target-URI: {(url or 'about:blank').replace(chr(13), '').replace(chr(10), '')}", f"WARC-Payload-Digest: sha256:{digest}", f"WARC-Block-Digest: sha256:{hashlib.sha256(block).hexdigest()}",
        *([] if page_id is None else [f"X-Page-Id: {page_id}"]), *([f"WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"X-Refers-To-Page: {refers_to}"] if refers_to is not None else []),
        "Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}",
    ]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def archive(records: list[bytes], level: int = 3) -> bytes:
    """One archive: the dictionary frame, then a frame per record.

    The dictionary is trained on slices of the first SAMPLE bytes, so long records count like short ones. Where the
    trainer finds too little in common there is none.
    """
    head, total = [], 0
    for r in records:
        head.append(r[: SAMPLE - total])
        total += len(head[-1])
        if total >= SAMPLE:
            break
    sample = [r[at : at + SLICE] for r in head for at in range(0, len(r), SLICE)]
    try:
        trained = zstandard.train_dictionary(DICTIONARY_SIZE, sample)
    except zstandard.ZstdError:
        trained = None
    out = []
    if trained is not None:
        raw = trained.as_bytes()
        out.append(DICTIONARY + struct.pack("<I", len(raw)) + raw)
    packer = zstandard.ZstdCompressor(level=level, dict_data=trained, write_checksum=True, write_content_size=True)
    return b"".join([*out, *(packer.compress(r) for r in records)])


def frames(data: bytes) -> Iterator[tuple[int, int]]:
    """Start and end of each record's frame; skippable frames are passed over."""
    at = 0
    while at < len(data):
        magic = data[at : at + 4]
        if len(magic) == 4 and 0x184D2A50 <= struct.unpack("<I", magic)[0] <= 0x184D2A5F:
            at += 8 + struct.unpack("<I", data[at + 4 : at + 8])[0]
            continue
        if magic != FRAME:
            raise ValueError(f"no frame at byte {at}")
        end = _frame_end(data, at)
        yield at, end
        at = end


def _frame_end(data: bytes, at: int) -> int:
    """End of the frame at ``at``, from its block headers."""
    params = zstandard.get_frame_parameters(data[at : at + 18])
    at += zstandard.frame_header_size(data[at : at + 18])
    while True:
        head = int.from_bytes(data[at : at + 3], "little")
        last, kind, size = head & 1, head >> 1 & 3, head >> 3
        at += 3 + (1 if kind == 1 else size)
        if last:
            break
    at += 4 * params.has_checksum
    if at > len(data):
        raise ValueError("a frame is cut short")
    return at


def parse(raw: bytes) -> dict:
    """Fields of one record; raises ValueError where version, headers, lengths or digests are not right."""
    head, gap, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode("utf-8").split("\r\n")
    if lines[0] not in ("WARC/1.0", "WARC/1.1") or not gap:
        raise ValueError("no WARC version line")
    fields = dict(x.split(": ", 1) for x in lines[1:])
    if missing := [k for k in MANDATORY if k not in fields]:
        raise ValueError(f"headers missing: {missing}")
    length = int(fields["Content-Length"])
    if len(rest) != length + 4 or rest[length:] != b"\r\n\r\n":
        raise ValueError("the block's length is not Content-Length")
    block = rest[:length]
    if fields["WARC-Block-Digest"] != "sha256:" + hashlib.sha256(block).hexdigest():
        raise ValueError("the block's digest differs")
    http, _, payload = block.partition(b"\r\n\r\n")
    size = int(next(x for x in http.decode().split("\r\n") if x.startswith("Content-Length: "))[16:])
    digest = fields["WARC-Payload-Digest"].removeprefix("sha256:")
    revisit = fields["WARC-Type"] == "revisit"
    if not revisit and (len(payload) != size or hashlib.sha256(payload).hexdigest() != digest):
        raise ValueError("the payload differs from its length or digest")
    return {"page_id": int(fields["X-Page-Id"]) if "X-Page-Id" in fields else None, "payload_bytes": size, "payload_digest": digest, "record_type": fields["WARC-Type"], "refers_to": int(fields["X-Refers-To-Page"]) if revisit else None, "url": fields["WARC-Target-URI"], "payload": None if revisit else payload}


def records_of(pages: DataFrame, least: int = 100) -> DataFrame:
    """page_id, url, payload, length, digest, refers_to (null: a response).

    Among equal payloads of at least ``least`` bytes the smallest page_id is the response. Copies are found on
    digests alone: the smallest id of each digest that occurs twice is aggregated map-side and joined back,
    where a hot digest's rows are split over tasks by a salt. Null html is an empty payload. A page without an id is
    never the smallest: it revisits one that has an id, and is a response where none has. Rows that repeat the
    smallest page_id are responses all.
    """
    base = pages.select("page_id", "url", F.coalesce(F.col("html"), F.lit("")).cast("binary").alias("payload"))
    base = base.withColumns({"length": F.length("payload").cast("bigint"), "digest": F.sha2("payload", 256)})
    firsts = base.filter(F.col("length") >= least).groupBy("digest").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).filter("n > 1")
    firsts = stored(firsts, "firsts").select(F.col("digest").alias("_digest"), "first", F.explode(F.sequence(F.lit(0), F.lit(31))).alias("_salt"))
    salted = base.withColumn("salt", F.pmod(F.xxhash64("page_id", "url"), F.lit(32)).cast("int"))
    return (
        salted.join(firsts, (F.col("digest") == F.col("_digest")) & (F.col("salt") == F.col("_salt")), "left")
        .withColumn("refers_to", F.when(F.col("page_id").isNull() | (F.col("first") < F.col("page_id")), F.col("first")))
        .select("page_id", "url", F.when(F.col("refers_to").isNull(), F.col("payload")).otherwise(F.lit(b"")).alias("payload"), "length", "digest", "refers_to")
    )


def write(records: DataFrame, path: str) -> None:
    """Archives below ``path``, each of about 8 MB of records or one larger record."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        waiting, total = [], 0

        def closed() -> pa.RecordBatch:
            return pa.RecordBatch.from_pydict({"archive": pa.array([archive(waiting)], pa.binary())})

        for batch in batches:
            for i in range(batch.num_rows):
                own = [batch.column(k)[i].as_py() for k in ("page_id", "url", "payload", "length", "digest", "refers_to")]
                waiting.append(record(*own))
                total += len(waiting[-1])
                if total >= ARCHIVE:
                    yield closed()
                    waiting, total = [], 0
        if waiting:
            yield closed()

    made = records.mapInArrow(run, "archive binary").select(F.col("archive").cast("string").alias("value"))
    made.write.option("lineSep", EMPTY_FRAME.decode("latin-1")).option("maxRecordsPerFile", 1).text(path)


def read(spark: SparkSession, path: str, payloads: bool = False) -> DataFrame:
    """A row for each record of the archives below ``path``: page_id, payload_bytes, payload_digest, record_type,
    refers_to, url, and the payload where asked for. A damaged archive fails the job, with its path."""
    fields = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "url", *["payload"] * payloads]
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.binary()][: len(fields)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                data, out = batch.column("content")[i].as_py(), []
                trained = None
                if data[:4] == DICTIONARY:
                    raw = data[8 : 8 + struct.unpack("<I", data[4:8])[0]]
                    trained = zstandard.ZstdCompressionDict(zstandard.decompress(raw) if raw[:4] == FRAME else raw)
                unpacker = zstandard.ZstdDecompressor(dict_data=trained)
                try:
                    out = [parse(unpacker.decompress(data[a:b])) for a, b in frames(data)]
                except (ValueError, zstandard.ZstdError) as e:
                    raise ValueError(f"{batch.column('path')[i]}: {e}") from e
                yield pa.RecordBatch.from_arrays([pa.array([r[f] for r in out], k) for f, k in zip(fields, kinds)], fields)

    files = spark.read.format("binaryFile").load(path).select("path", "content")
    schema = "page_id bigint, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint, url string" + ", payload binary" * payloads
    return files.mapInArrow(run, schema)


def op4_warc_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages written by write() and read back. Null html is an empty payload; pages without an id are never the smallest; rows that repeat the smallest id are responses all."""
    path = scratch_path(spark, "warc")
    write(records_of(table(spark, sf_dir, "pages")), path)
    return read(spark, path).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


ORACLE = """
WITH p AS (SELECT page_id, coalesce(html, '') AS html, sha256(coalesce(html, '')) AS payload_digest, strlen(coalesce(html, '')) AS n FROM pages),
f AS (SELECT payload_digest, min(page_id) AS first FROM p WHERE n >= 100 GROUP BY 1)
SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, payload_digest, CASE WHEN first < page_id THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN first < page_id THEN first END AS refers_to
FROM p LEFT JOIN f USING (payload_digest)"""
