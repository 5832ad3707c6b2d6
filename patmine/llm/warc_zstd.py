"""Archives of web records, each record its own Zstandard frame under a dictionary that leads the file.

A file begins with a skippable frame (magic 0x184D2A5D) that holds the dictionary; every record follows as a frame of its
own, so any record can be read alone with the file's dictionary. Of records with equal payloads of at least
``LEAST_PAYLOAD`` bytes one is stored as a response and the others as revisits that name it.
"""

from __future__ import annotations

import hashlib
import io
import re
import struct
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialise, put_whole, scratch_path

#: Fixed values of the formats.
DICTIONARY_MAGIC = 0x184D2A5D
WARC_VERSION = "WARC/1.1"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
STAMP = "2024-01-01T00:00:00Z"

LEAST_PAYLOAD = 1000
DICTIONARY_BYTES = 64 * 1024
#: Records that the dictionary is built from, at most, and bytes of each: the bound of what reaches the driver.
MOST_SAMPLES = 1000
SAMPLE_BYTES = 8 * 1024
LEVEL = 3
#: Bytes of a file that are decompressed at a time.
READ_BYTES = 8 * 1024
#: A file is closed after this many bytes of payload, and read back whole by one task.
FILE_BYTES = 32 * 1024 * 1024


def build_dictionary(samples: list[bytes], size: int = DICTIONARY_BYTES) -> bytes:
    """A trained dictionary; where there is too little to train on, the samples' own end as a raw one."""
    size = min(size, max(256, sum(map(len, samples)) // 8))
    try:
        return zstandard.train_dictionary(size, samples).as_bytes()
    except zstandard.ZstdError:
        return b"".join(samples)[-size:]


def dictionary_frame(dictionary: bytes) -> bytes:
    return struct.pack("<II", DICTIONARY_MAGIC, len(dictionary)) + dictionary


def record_id(page_id: int | None) -> str:
    return f"urn:page:{'null' if page_id is None else page_id}"


def encode_record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None, revisit: bool) -> bytes:
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if revisit else http + payload
    head = [WARC_VERSION, f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: <{record_id(page_id)}>", f"WARC-Date: {STAMP}"]
    if url is not None:
        head.append("WARC-Target-URI: " + re.sub(r"[\r\n]+", " ", url))
    head += [f"WARC-Payload-Digest: sha1:{digest}", "Content-Type: application/http; msgtype=response"]
    if revisit:
        head += [f"WARC-Refers-To: <{record_id(refers_to)}>", f"WARC-Profile: {REVISIT_PROFILE}"]
    head.append(f"Content-Length: {len(block)}")
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def decode_record(record: bytes) -> dict:
    """What a record says: its fields, and the payload of a response."""
    head, _, rest = record.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if lines[0] != WARC_VERSION:
        raise ValueError("not a record")
    fields = dict(x.split(": ", 1) for x in lines[1:])
    block = rest[: int(fields["Content-Length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    size = int(re.search(rb"(?i)content-length: (\d+)", http)[1])
    number = lambda name: (None if (x := fields[name][10:-1]) == "null" else int(x)) if name in fields else None
    kind = fields["WARC-Type"]
    digest = fields["WARC-Payload-Digest"].removeprefix("sha1:")
    if kind == "response" and (len(payload) != size or hashlib.sha1(payload).hexdigest() != digest):
        raise ValueError("a record's payload doesn't match its digest")
    return {"page_id": number("WARC-Record-ID"), "url": fields.get("WARC-Target-URI"), "payload_bytes": size, "payload_digest": digest, "record_type": kind, "refers_to": number("WARC-Refers-To"), "payload": payload if kind == "response" else None}


def read_archive(data: bytes) -> Iterator[dict]:
    """Records of a file, with the dictionary of its leading frame."""
    magic, size = struct.unpack_from("<II", data)
    if magic != DICTIONARY_MAGIC:
        raise ValueError("the file doesn't begin with a dictionary")
    tool = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(data[8 : 8 + size]))
    at, view = 8 + size, memoryview(data)
    while at < len(data):
        one, parts = tool.decompressobj(), []
        while not one.eof:  # some bytes at a time: what lies behind a frame's end is copied
            if at >= len(data):
                raise ValueError("the file ends inside a record")
            given = view[at : at + READ_BYTES]
            parts.append(one.decompress(given))
            at += len(given)
        at -= len(one.unused_data)
        yield decode_record(b"".join(parts))


def with_revisits(pages: DataFrame, id_col: str = "page_id", html_col: str = "html") -> DataFrame:
    """(page_id, url, payload, digest, winner): winner is the page that stores an equal payload of enough bytes.

    Groups of equal payloads are found by digest and length over narrow rows, with a map-side combined maximum."""
    payload = F.coalesce(F.col(html_col), F.lit(""))
    slim = pages.select(F.col(id_col).alias("page_id"), F.sha1(F.encode(payload, "UTF-8")).alias("digest"), F.octet_length(payload).alias("n")).where(F.col("n") >= LEAST_PAYLOAD)
    best = slim.groupBy("digest").agg(F.max("page_id").alias("winner"), F.count(F.lit(1)).alias("c")).where("c > 1").drop("c")
    copies = slim.join(best, "digest").where("page_id is null or winner is null or page_id <> winner").select(F.col("page_id").alias("copy"), F.col("digest").alias("copy_digest"), "winner").distinct()
    whole = pages.select(F.col(id_col).alias("page_id"), F.col("url").alias("url"), payload.alias("payload"), F.sha1(F.encode(payload, "UTF-8")).alias("digest"))
    # a merge join keeps equal (page, digest) rows in one task, where the writer sees them side by side
    return whole.join(copies.hint("merge"), F.col("page_id").eqNullSafe(F.col("copy")) & (F.col("digest") == F.col("copy_digest")), "left").drop("copy", "copy_digest")


def write_archives(pages: DataFrame, path: str, id_col: str = "page_id", html_col: str = "html") -> DataFrame:
    """Writes every row as a record and returns the manifest: file, records, bytes.

    A null html is an empty payload; a null page is named null, and is never what others refer to unless all of its group
    are null. Of repeated rows that are a group's largest page, the first is the response. An empty table makes no file.
    """
    spark = pages.sparkSession
    # rows are chosen by a hash, so that about as many as are wanted, and no more of their texts, reach one task
    some = max(1, pages.count() // (2 * MOST_SAMPLES))
    chosen = F.xxhash64(id_col, html_col)
    picked = pages.where(F.col(html_col).isNotNull() & (F.pmod(chosen, F.lit(some)) == 0)).select(F.col(html_col).substr(1, SAMPLE_BYTES).alias("h"), chosen.alias("k")).orderBy("k", "h").limit(MOST_SAMPLES)
    samples = [r["h"].encode() for r in picked.select("h").toLocalIterator()]
    dictionary = spark.sparkContext.broadcast(build_dictionary(samples) if samples else b"\0" * 8)
    rows = with_revisits(pages, id_col, html_col)
    rows = rows.sortWithinPartitions("page_id", "digest", "url")
    manifest = rows.mapInArrow(_writer(path, dictionary), "file string, records long, bytes long")
    return manifest


def _writer(path: str, dictionary):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        lead = dictionary.value
        tool = zstandard.ZstdCompressor(level=LEVEL, dict_data=zstandard.ZstdCompressionDict(lead))
        buffer, held, count, number, last = io.BytesIO(dictionary_frame(lead)), 0, 0, 0, None
        buffer.seek(0, 2)

        def close():
            name = f"{path}/part-{part:06d}-{number:04d}.warc.zst"
            size = put_whole(name, [buffer.getvalue()])
            return pa.RecordBatch.from_pydict({"file": [name], "records": [count], "bytes": [size]}, schema=pa.schema([("file", pa.string()), ("records", pa.int64()), ("bytes", pa.int64())]))

        for batch in batches:
            cols = {n: batch.column(n) for n in batch.schema.names}
            for page, url, payload, digest, winner in zip(*(cols[n] for n in ("page_id", "url", "payload", "digest", "winner")), strict=True):
                page, url, digest, winner = page.as_py(), url.as_py(), digest.as_py(), winner.as_py()
                data = payload.as_buffer().to_pybytes()
                again = last == (page, digest) and len(data) >= LEAST_PAYLOAD
                revisit = again or winner is not None and page != winner
                buffer.write(tool.compress(encode_record(page, url, data, digest, (page if winner is None else winner) if revisit else None, revisit)))
                held, count, last = held + len(data), count + 1, (page, digest)
                if held >= FILE_BYTES:
                    yield close()
                    buffer, held, count, number = io.BytesIO(dictionary_frame(lead)), 0, 0, number + 1
                    buffer.seek(0, 2)
        if count:
            yield close()

    return run


READ_TYPE = "file string, page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long"


def read_archives(spark: SparkSession, files: str) -> DataFrame:
    """Every record of the archives, read by Spark as binary files; payloads are checked against their digests."""
    found = spark.read.format("binaryFile").load(files).select("path", "content")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [x.split()[0] for x in READ_TYPE.split(", ")]
        kinds = [pa.string(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64()]
        for batch in batches:
            for path, content in zip(batch.column(0), batch.column(1), strict=True):
                rows: list[list] = []
                for r in read_archive(content.as_buffer().to_pybytes()):
                    rows.append([path.as_py(), *(r[n] for n in names[1:])])
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)

    return found.mapInArrow(run, READ_TYPE)


def archive_round_trip(pages: DataFrame, id_col: str = "page_id", html_col: str = "html") -> DataFrame:
    """Writes archives into the shared folder and reads them back: one row a page, with its payload's size and digest.

    A null html is an empty payload, a null url leaves its field out, equal payloads of enough bytes are revisits of the
    largest page, repeated rows are records of their own, other columns are left out, and an empty table gives an empty
    result. A file is closed after FILE_BYTES, so only a single payload near the 2 GB of a binary value can be too long.
    """
    spark = pages.sparkSession
    path = scratch_path(spark, "warc")
    manifest = materialise(write_archives(pages, path, id_col, html_col), "warc-manifest")
    if manifest.isEmpty():
        return spark.createDataFrame([], READ_TYPE)
    return read_archives(spark, f"{path}/*.warc.zst")
