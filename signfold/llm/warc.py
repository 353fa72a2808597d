"""Web archives whose records are compressed one by one with a dictionary that the file carries.

A file starts with a skippable Zstandard frame that holds the dictionary, itself built from the
file's own records; then comes a frame for each record, so that each decompresses alone. Of
records with the same payload, the one with the greatest id is a response, the others revisit it.
"""

from __future__ import annotations

import base64
import hashlib
import re
import struct
from collections.abc import Iterator
from dataclasses import dataclass
from urllib.parse import quote

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import commit_file, fresh_path, hot_keys, in_small_batches, long_id, open_shared, pointed_at, salted_join, stored

#: The skippable frame that marks a dictionary, the frame that a compressed one starts with,
#: and the profile of revisits to an identical payload.
DICTIONARY_FRAME = 0x184D2A5D
ZSTD_FRAME = b"\x28\xb5\x2f\xfd"
SAME_PAYLOAD = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


@dataclass(frozen=True)
class Archive:
    """sample_records, sample_bytes: what of a file's first records is held back to build its dictionary.
    file_bytes: payload after which the next file begins. least_revisit: payloads with fewer bytes are
    never revisits. filter_bits: payloads that occur twice are told by a map of 2**filter_bits bits (8 MB).
    date: of every record, so that reruns agree."""

    level: int = 3
    dictionary_bytes: int = 64 << 10
    sample_records: int = 1000
    sample_bytes: int = 8 << 20
    file_bytes: int = 256 << 20
    least_revisit: int = 0
    filter_bits: int = 26
    date: str = "2024-01-01T00:00:00Z"


def digest32(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record_name(page_id: int | None) -> str:
    return f"<urn:page:{'none' if page_id is None else page_id}>"


def one_record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None, revisit: bool, a: Archive) -> bytes:
    """A whole record. A revisit's block is the HTTP head alone, which still tells the payload's length."""
    head = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = head if revisit else head + payload
    target = quote(url, safe=":/?#[]@!$&'()*+,;=%-._~") if url else record_name(page_id)[1:-1]
    lines = ["WARC/1.1", f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: {record_name(page_id)}", f"WARC-Date: {a.date}", f"WARC-Target-URI: {target}", f"WARC-Payload-Digest: sha1:{digest32(payload)}"]
    if revisit:
        lines += [f"WARC-Refers-To: {record_name(refers_to)}", f"WARC-Profile: {SAME_PAYLOAD}"]
    lines += ["Content-Type: application/http;msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(lines).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def build_dictionary(samples: list[bytes], size: int) -> bytes:
    """A trained dictionary; where there is too little to train on, the records' own last bytes."""
    try:
        return zstandard.train_dictionary(size, samples).as_bytes()
    except zstandard.ZstdError:
        return b"".join(samples)[-size:]


def write_archive(out, records: Iterator[bytes], a: Archive) -> None:
    """Writes records to a stream; holds what the dictionary is built from."""
    held, size = [], 0
    for record in records:
        held.append(record)
        size += len(record)
        if len(held) >= a.sample_records or size >= a.sample_bytes:
            break
    words = build_dictionary(held, a.dictionary_bytes)
    packed = zstandard.ZstdCompressor(level=19).compress(words)
    out.write(struct.pack("<II", DICTIONARY_FRAME, len(packed)) + packed)
    compressor = zstandard.ZstdCompressor(level=a.level, dict_data=zstandard.ZstdCompressionDict(words), write_checksum=True)
    for part in (held, records):
        for record in part:
            out.write(compressor.compress(record))


def read_archive(source, chunk: int = 1 << 20) -> Iterator[bytes]:
    """Records of a stream; holds one record and a chunk."""
    magic, size = struct.unpack("<II", source.read(8))
    if magic != DICTIONARY_FRAME:
        raise ValueError("no dictionary frame")
    words = source.read(size)
    if words[:4] == ZSTD_FRAME:
        words = zstandard.ZstdDecompressor().decompress(words)
    d = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(words))
    data = b""
    while True:
        data = data or source.read(chunk)
        if not data:
            return
        frame, parts = d.decompressobj(), []
        while True:
            parts.append(frame.decompress(data))
            if frame.eof:
                data = frame.unused_data
                break
            data = source.read(chunk)
            if not data:
                raise ValueError("a record's frame is cut off")
        yield b"".join(parts)


_FIELD = re.compile(rb"^([A-Za-z-]+): (.*?)\r?$", re.M)


def parsed(record: bytes) -> dict:
    """What a record says, the payload checked against its digest."""
    head, _, rest = record.partition(b"\r\n\r\n")
    said = {k.lower(): v.decode() for k, v in _FIELD.findall(head)}
    block = rest[: int(said[b"content-length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    stated = int(dict((k.lower(), v) for k, v in _FIELD.findall(http))[b"content-length"])
    digest = said[b"warc-payload-digest"].removeprefix("sha1:")
    if said[b"warc-type"] == "response" and (digest32(payload) != digest or len(payload) != stated):
        raise ValueError(f"payload differs: {said[b'warc-record-id']}")
    number = lambda name: None if name is None or name == "<urn:page:none>" else int(name[len("<urn:page:") : -1])
    return {"id": number(said[b"warc-record-id"]), "payload_bytes": stated, "payload_digest": digest, "record_type": said[b"warc-type"], "refers_to": number(said.get(b"warc-refers-to")), "target": said[b"warc-target-uri"], "payload": payload}


def with_revisits(pages: DataFrame, a: Archive = Archive(), id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(id, url, payload, original, revisit) of each row: which record it revisits, if any.

    The greatest id of each payload is found with partial maxima over ids and digests alone. Digests that occur
    twice set bits of a broadcast map of fixed size; only rows that it points at are shuffled to
    meet their original, those of a hot payload dealt to salts, and all others stay where they are. Null
    html is an empty payload. A null id is a response always; an id that is no number is null. Of rows
    with the same id and payload, all are responses if that is the greatest.
    """
    payload = F.encode(F.coalesce(F.col(f"`{html_col}`"), F.lit("")), "utf-8")
    rows = pages.select(long_id(id_col).alias("id"), F.col(f"`{url_col}`").alias("url"), payload.alias("payload"))
    rows = rows.withColumn("digest", F.unhex(F.sha1("payload")))
    wide = F.octet_length("payload") >= a.least_revisit
    greatest = rows.where(wide & F.col("id").isNotNull()).groupBy("digest").agg(F.max("id").alias("original"), F.count("*").alias("n")).where("n > 1")
    greatest = stored(greatest, "originals")
    hot = hot_keys(greatest.select("digest", "n"), greatest.agg(F.sum("n")).first()[0] or 0)
    pointed = pointed_at(rows, F.col("digest"), greatest.select("digest"), a.filter_bits)
    alone = pointed.where("not _hit").select("id", "url", "payload", F.lit(None).cast("long").alias("original"))
    copied = salted_join(pointed.where("_hit").select("id", "url", "payload", "digest"), greatest.select("digest", "original"), "digest", "id", hot, "left")
    every = alone.union(copied.select("id", "url", "payload", "original"))
    revisit = F.coalesce(F.octet_length("payload") >= a.least_revisit, F.lit(False)) & F.coalesce(F.col("original") > F.col("id"), F.lit(False))
    return every.select("id", "url", "payload", F.when(revisit, F.col("original")).alias("original"), revisit.alias("revisit"))


def write_warc(rows: DataFrame, path: str | None = None, a: Archive = Archive()) -> DataFrame:
    """Writes what with_revisits() gives, one file or more for each task, and returns (file, n_records)."""
    spark = rows.sparkSession
    folder = path or fresh_path(spark, "warc")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, files = TaskContext.get().partitionId(), []

        def each() -> Iterator[tuple[bytes, int]]:
            for batch in batches:
                ids, urls, originals, revisits = (batch.column(k).to_pylist() for k in (0, 1, 3, 4))
                for k in range(batch.num_rows):
                    payload = batch.column(2)[k].as_py()
                    yield one_record(ids[k], urls[k], payload, originals[k], revisits[k], a), len(payload)

        source = each()
        ahead = next(source, None)

        def until_full(counted: list[int]) -> Iterator[bytes]:
            nonlocal ahead
            size = 0
            while ahead is not None and size < a.file_bytes:
                record, n = ahead
                size += n
                counted[0] += 1
                yield record
                ahead = next(source, None)

        while ahead is not None:
            counted = [0]
            uri = f"{folder}/part-{part:06d}-{len(files):04d}.warc.zst"
            commit_file(uri, lambda out, counted=counted: write_archive(out, until_full(counted), a))
            files.append((uri, counted[0]))
        yield pa.RecordBatch.from_arrays([pa.array([f for f, _ in files], pa.string()), pa.array([n for _, n in files], pa.int64())], ["file", "n_records"])

    return stored(in_small_batches(rows).mapInArrow(run, "file string, n_records long"), "warc-files")


def read_warc(spark: SparkSession, files: DataFrame, with_payload: bool = False) -> DataFrame:
    """(id, payload_bytes, payload_digest, record_type, refers_to[, target, payload]) of every record."""
    schema = pa.schema([("id", pa.int64()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64())] + [("target", pa.string()), ("payload", pa.binary())] * with_payload)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for name in batch.column(0).to_pylist():
                filesystem, path = open_shared(name)
                rows, size = [], 0
                with filesystem.open_input_stream(path, compression=None) as source:
                    for record in read_archive(source):
                        rows.append(parsed(record))
                        size += len(record)
                        if len(rows) >= 2000 or size > 32 << 20:
                            yield pa.RecordBatch.from_pylist(rows, schema)
                            rows, size = [], 0
                yield pa.RecordBatch.from_pylist(rows, schema)

    kinds = "id long, payload_bytes long, payload_digest string, record_type string, refers_to long" + ", target string, payload binary" * with_payload
    return files.select("file").repartition(max(1, files.count()), "file").mapInArrow(run, kinds)
