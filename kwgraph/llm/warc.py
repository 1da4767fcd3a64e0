"""WARC archives in Zstandard: one frame per record, a dictionary in the leading skippable frame.

Writing stays inside Spark's own file writers, so any store Spark can write serves: each record is a row holding one
Zstandard frame, and the line separator of the text writer is an empty skippable frame, which every
decoder passes over. Reading takes whole files from the binary source, loads the dictionary, walks the frames by
their block headers and validates headers, lengths and digests.

Of records with equal payloads of at least ``least`` bytes the one with the largest id is the response; the others
become revisits that name it and carry no payload. Null html counts as an empty payload. Repeated ids give a record
each (identical repeats of the largest id are all responses). An empty table gives archives without records.
"""

from __future__ import annotations

import hashlib
import struct
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kwgraph.llm.common import tidy
from kwgraph.storage import materialize, working_path

#: Fixed values of the archive format.
FRAME_MAGIC = b"\x28\xb5\x2f\xfd"
DICTIONARY_MAGIC = b"\x5d\x2a\x4d\x18"
EMPTY_SKIP = "P*M\x18\0\0\0\0"
RECORD_SCHEMA = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, uri string, payload binary"


# ---------------------------------------------------------------- frames
def dictionary_frame(content: bytes) -> bytes:
    return DICTIONARY_MAGIC + struct.pack("<I", len(content)) + content


def frame_end(data: memoryview, at: int) -> int:
    """End of the Zstandard frame that begins at ``at``, found from its header and block headers."""
    flags = data[at + 4]
    single, checksum = flags >> 5 & 1, flags >> 2 & 1
    sizes = (1 if single else 0, 2, 4, 8)
    pos = at + 5 + (0 if single else 1) + (0, 1, 2, 4)[flags & 3] + sizes[flags >> 6]
    while True:
        if pos + 3 > len(data):
            raise ValueError("the frame is cut off")
        head = data[pos] | data[pos + 1] << 8 | data[pos + 2] << 16
        kind, length = head >> 1 & 3, head >> 3
        if kind == 3:
            raise ValueError("reserved block type")
        pos += 3 + (1 if kind == 1 else length)
        if head & 1:
            return pos + 4 * checksum


def frames(data: bytes) -> Iterator[tuple[int, int, bool]]:
    """(start, end, skippable) of each frame of a file."""
    view, at = memoryview(data), 0
    while at < len(view):
        if view[at : at + 4] == FRAME_MAGIC:
            end = frame_end(view, at)
            yield at, end, False
        elif len(view) >= at + 8 and 0x50 <= view[at] <= 0x5F and view[at + 1 : at + 4] == b"\x2a\x4d\x18":
            end = at + 8 + struct.unpack("<I", view[at + 4 : at + 8])[0]
            yield at, end, True
        else:
            raise ValueError(f"no frame at byte {at}")
        if end > len(view):
            raise ValueError("the last frame is cut off")
        at = end


# ---------------------------------------------------------------- records
def record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None) -> bytes:
    """A WARC/1.1 record. Revisits have an empty block and name the response in WARC-Refers-To."""
    body = b"" if refers_to is not None else payload
    name = lambda i: f"<urn:page:{i}>"
    clean = "".join(c for c in (url or "") if c.isprintable())
    lines = [
        "WARC/1.1",
        f"WARC-Type: {'response' if refers_to is None else 'revisit'}",
        f"WARC-Record-ID: {name('' if page_id is None else page_id)}",
        f"WARC-Target-URI: {clean}",
        "WARC-Date: 1970-01-01T00:00:00Z",
        f"WARC-Payload-Digest: sha1:{digest}",
        f"X-Payload-Length: {len(payload)}",
        "Content-Type: text/html; charset=utf-8",
        f"Content-Length: {len(body)}",
    ]
    if refers_to is not None:
        lines.insert(3, f"WARC-Refers-To: {name(refers_to)}")
    return "\r\n".join(lines).encode() + b"\r\n\r\n" + body + b"\r\n\r\n"


def parse_record(data: bytes) -> dict:
    """Fields of one record; a ValueError names what is wrong with it."""
    head, found, rest = data.partition(b"\r\n\r\n")
    first, *lines = head.decode().split("\r\n")
    if not found or first != "WARC/1.1":
        raise ValueError("no WARC header")
    fields = {}
    for line in lines:
        key, colon, value = line.partition(":")
        if not colon:
            raise ValueError(f"bad header line {line!r}")
        fields[key.lower()] = value.strip()
    length = int(fields["content-length"])
    if len(rest) != length + 4 or rest[length:] != b"\r\n\r\n":
        raise ValueError("the block's length differs from Content-Length")
    kind = fields["warc-type"]
    digest = fields["warc-payload-digest"].removeprefix("sha1:")
    block, whole = rest[:length], int(fields["x-payload-length"])
    if kind == "response" and (whole != length or hashlib.sha1(block).hexdigest() != digest):
        raise ValueError("the payload differs from its digest")
    if kind == "revisit" and length:
        raise ValueError("a revisit has a block")
    number = lambda key: int(t) if (t := fields.get(key, "").removeprefix("<urn:page:").removesuffix(">")) else None
    return {"page_id": number("warc-record-id"), "payload_bytes": whole, "payload_digest": digest, "record_type": kind, "refers_to": number("warc-refers-to"), "uri": fields["warc-target-uri"], "payload": block}


# ---------------------------------------------------------------- tables
def with_targets(pages: DataFrame, least: int = 1000) -> DataFrame:
    """page_id, url, html, refers_to (null: a response). Groups are found by narrow partial aggregation on digest and
    length; only groups of two or more are joined back, which Spark broadcasts when they are small and splits
    when one is hot."""
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", F.coalesce("html", F.lit("")).alias("html"))
    rows = rows.withColumn("n", F.octet_length("html")).withColumn("key", F.when(F.col("n") >= least, F.sha2("html", 256)))
    groups = rows.filter("key is not null").groupBy("key").agg(F.max("page_id").alias("last"), F.count(F.lit(1)).alias("rows"))
    repeated = materialize(groups.filter("rows > 1").select("key", "last"), "repeated_payloads")
    target = F.when(F.col("page_id").eqNullSafe(F.col("last")), F.lit(None).cast("long")).otherwise(F.col("last"))
    keyed = rows.filter(F.col("n") >= least).join(repeated, "key", "left").select("page_id", "url", "html", target.alias("refers_to"))
    small = rows.filter(F.col("n") < least).select("page_id", "url", "html", F.lit(None).cast("long").alias("refers_to"))
    return keyed.unionByName(small)  # short pages have no key and so no part in the join


def train_dictionary(pages: DataFrame, samples: int = 200, size: int = 32_768) -> bytes:
    """A dictionary from at most ``samples`` payloads of the lowest id hash, 4,096 characters each (bounded)."""
    ids = pages.filter("html is not null and page_id is not null").select("page_id").orderBy(F.xxhash64("page_id"), "page_id").limit(samples)
    chosen = [r["page_id"] for r in ids.collect()]
    rows = pages.filter(F.col("page_id").isin(chosen)).select("page_id", F.substring("html", 1, 4096).alias("part"))
    parts = [r["part"].encode() for r in rows.orderBy("page_id", "part").limit(samples).collect() if r["part"]]
    try:
        return zstandard.train_dictionary(size, parts).as_bytes()
    except (zstandard.ZstdError, ValueError):
        return b"".join(parts)[:size]  # too few samples to train: their content alone serves as a dictionary


def _compressor(dictionary: bytes, level: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack = zstandard.ZstdCompressor(level=level, dict_data=zstandard.ZstdCompressionDict(dictionary), write_checksum=True) if dictionary else zstandard.ZstdCompressor(level=level, write_checksum=True)
        yield pa.RecordBatch.from_arrays([pa.array([dictionary_frame(dictionary)], pa.binary())], ["value"])
        for batch in batches:
            out, size = [], 0
            for page_id, url, html, refers in zip(*[batch.column(c).to_pylist() for c in ("page_id", "url", "html", "refers_to")], strict=True):
                payload = html.encode()
                out.append(pack.compress(record(page_id, url, payload, hashlib.sha1(payload).hexdigest(), refers)))
                size += len(out[-1])
                if size > 8_000_000:
                    yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary())], ["value"])
                    out, size = [], 0
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary())], ["value"])

    return run


def write_archives(targets: DataFrame, path: str, dictionary: bytes, level: int = 3) -> None:
    """Archive files under ``path``, one per partition of ``targets``; each begins with the dictionary."""
    rows = targets.mapInArrow(tidy("warc", _compressor(dictionary, level)), "value binary")
    rows.select(F.col("value").cast("string").alias("value")).write.option("lineSep", EMPTY_SKIP).text(path)


def _reader(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = [x.split()[0] for x in RECORD_SCHEMA.split(", ")]
    types = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.binary()]
    for batch in batches:
        for data in batch.column("content").to_pylist():
            unpack, out, size = None, [], 0
            for start, end, skippable in frames(data):
                if skippable:
                    if data[start : start + 4] == DICTIONARY_MAGIC:
                        content = data[start + 8 : end]
                        if content[:4] == FRAME_MAGIC:  # the dictionary may itself be compressed
                            content = zstandard.ZstdDecompressor().decompress(content)
                        unpack = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(content)) if content else zstandard.ZstdDecompressor()
                    continue
                unpack = unpack or zstandard.ZstdDecompressor()
                out.append(parse_record(unpack.decompress(data[start:end])))
                size += out[-1]["payload_bytes"]
                if size > 8_000_000:
                    yield _rows(out, names, types)
                    out, size = [], 0
            yield _rows(out, names, types)


def _rows(out: list[dict], names: list[str], types: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[n] for r in out], t) for n, t in zip(names, types, strict=True)], names)


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """Every record of the archives under ``path``, validated, with its payload."""
    return spark.read.format("binaryFile").load(path).select("content").mapInArrow(tidy("warc", _reader), RECORD_SCHEMA)


def archive_round_trip(spark: SparkSession, pages: DataFrame, path: str | None = None) -> DataFrame:
    """Writes every page to archives in the shared folder and reads them back. Payload digests of responses are
    checked against the bytes read; revisits carry the digest of their full payload in the header."""
    path = path or working_path(spark, "archives", "warc")
    write_archives(with_targets(pages), path, train_dictionary(pages))
    return read_archives(spark, path).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "uri")
