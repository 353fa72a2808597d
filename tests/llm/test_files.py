"""Archives and Huffman files: round trips and the queries against direct encoding."""

import base64
import hashlib
import io
import zlib

import numpy as np
import pytest

from signfold.llm import queries as Q
from signfold.llm.huffman_ids import Layout, Table, canonical_codes, code_lengths, id_counts, pack, read_file, read_ids, write_file, write_ids
from signfold.llm.warc import Archive, one_record, parsed, read_archive, read_warc, with_revisits, write_archive, write_warc


def test_code_lengths_are_optimal_and_limited():
    rng = np.random.default_rng(2)
    for n, longest in ((0, 4), (1, 4), (2, 4), (16, 4), (300, 9), (300, 20)):
        counts = rng.zipf(1.4, n).astype(np.int64)
        lengths = code_lengths(counts, longest)
        used = lengths[lengths > 0].astype(float)
        assert n < 2 or abs((2.0**-used).sum() - 1) < 1e-12 and used.max() <= longest
    counts = np.array([40, 30, 20, 10, 0])
    assert code_lengths(counts).tolist() == [1, 2, 3, 3, 0]
    assert canonical_codes(code_lengths(counts)).tolist() == [0, 2, 6, 7, 0]
    assert code_lengths(np.array([1, 1, 2, 4, 8, 16]), 3).max() == 3
    with pytest.raises(ValueError, match="codes"):
        code_lengths(np.ones(9, np.int64), 3)


def test_pack_and_decode_from_any_checkpoint():
    rng = np.random.default_rng(3)
    symbols = rng.zipf(1.3, 5000) % 1000
    lengths = code_lengths(np.bincount(symbols, minlength=1000), 14)
    data, at = pack(symbols, canonical_codes(lengths), lengths)
    starts = np.arange(0, 5000, 77)
    got = Table(lengths, 14).decode(data, at[starts], np.minimum(77, 5000 - starts))
    assert (got == symbols).all()


@pytest.mark.parametrize("sizes", [[], [0], [1], [0, 5, 0, 3000, 0], [700] * 20, [64, 64, 128]])
def test_file_round_trip(sizes):
    rng, layout = np.random.default_rng(4), Layout(longest=12, block=256, step=32, gather=3)
    documents = [(None if k == 1 else k, rng.integers(0, 90, n).astype(np.uint32)) for k, n in enumerate(sizes)]
    lengths = code_lengths(np.bincount(np.concatenate([d for _, d in documents] or [np.zeros(0, np.int64)]).astype(np.int64), minlength=100), 12)
    out = io.BytesIO()
    assert write_file(out, iter(documents), lengths, layout) == (len(sizes), sum(sizes))
    got, part = [], []
    for name, size, ids, last in read_file(io.BytesIO(out.getvalue()), layout):
        part.append(ids)
        if last:
            whole = np.concatenate(part)
            assert len(whole) == size
            got.append((name, whole.tolist()))
            part = []
    assert got == [(n, d.tolist()) for n, d in documents]
    places = [-61, -60, -20] + [8 + 8 + 100] * bool(sum(sizes))  # footer, numbers, and the first block
    for place in places if sizes else []:
        broken = bytearray(out.getvalue())
        broken[place] ^= 1
        with pytest.raises(ValueError, match="whole"):
            list(read_file(io.BytesIO(bytes(broken)), layout))


def test_ids_query(spark, small):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(Q.tokenizer_path("byte_bpe_50k.json"))
    want, start = {}, 0
    for r in sorted(spark.read.parquet(f"{small}/documents.parquet").collect(), key=lambda r: r["doc_id"]):
        ids = t.encode(r["text"] or "", add_special_tokens=False).ids + [2]
        want[r["doc_id"]] = (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)
    assert {r["doc_id"]: (r["start"], r["n_tokens"], r["ids_crc32"]) for r in Q.op9_huffman_ids(spark, small).collect()} == want


def test_ids_edges(spark):
    from pyspark.sql import functions as F

    ids = lambda *x: bytearray(np.array(x, "<u4").tobytes())
    df = spark.createDataFrame([(None, ids(1)), (4, ids()), (2, ids(7, 7, 7)), (2, ids(7, 7, 7)), (9, ids(*range(50)))], "doc_id long, ids binary").withColumn("tie", F.xxhash64("ids"))
    assert id_counts(df, 60)[7] == 7
    got = sorted(((r["doc_id"], r["start"], r["n_tokens"]) for r in read_ids(spark, write_ids(df, 60)).collect()), key=lambda r: (r[1], r[2]))
    assert got == [(None, 0, 1), (2, 1, 3), (2, 4, 3), (4, 7, 0), (9, 7, 50)]
    assert read_ids(spark, write_ids(df.limit(0), 60)).count() == 0


def test_archive_round_trip():
    a = Archive(sample_records=5, dictionary_bytes=2048)
    records = [one_record(k, None if k % 3 else f"http://h/{k}\r\nx", f"<p>{'word ' * (k % 7)}{k}</p>".encode() * (k % 5), k - 1, k % 4 == 3, a) for k in range(60)]
    out = io.BytesIO()
    write_archive(out, iter(records), a)
    assert out.getvalue()[:4] == b"\x5d\x2a\x4d\x18" and list(read_archive(io.BytesIO(out.getvalue()), chunk=37)) == records
    with pytest.raises(ValueError, match="cut off"):
        list(read_archive(io.BytesIO(out.getvalue()[:-3])))
    said = parsed(records[6])
    assert said["id"] == 6 and said["record_type"] == "response" and said["payload_digest"] == base64.b32encode(hashlib.sha1(said["payload"]).digest()).decode()
    assert parsed(records[3])["refers_to"] == 2 and parsed(records[3])["payload_bytes"] == len("<p>word word word 3</p>") * 3
    empty = io.BytesIO()
    write_archive(empty, iter([]), a)
    assert list(read_archive(io.BytesIO(empty.getvalue()))) == []


def test_warc_edges(spark):
    rows = [(1, "u", "same", 1), (2, None, "same", 1), (5, "u", "same", 1), (5, "u", "same", 1), (3, "u", None, 1), (4, "u", "", 1), (None, "u", "same", 1), (7, "é /?q=1\n", "x" * 100_000, 1)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, digest int")
    for a in (Archive(), Archive(file_bytes=1)):
        got = sorted((str(r["id"]), r["record_type"], r["refers_to"], r["payload_bytes"]) for r in read_warc(spark, write_warc(with_revisits(df, a), a=a)).collect())
        assert got == sorted([("1", "revisit", 5, 4), ("2", "revisit", 5, 4), ("5", "response", None, 4), ("5", "response", None, 4), ("3", "revisit", 4, 0), ("4", "response", None, 0), ("None", "response", None, 4), ("7", "response", None, 100_000)])
    wide = Archive(least_revisit=5)
    assert {r["record_type"] for r in read_warc(spark, write_warc(with_revisits(df, wide), a=wide)).collect()} == {"response"}
    payloads = {r["id"]: bytes(r["payload"]).decode() for r in read_warc(spark, write_warc(with_revisits(df)), with_payload=True).collect() if r["record_type"] == "response"}
    assert payloads[7] == "x" * 100_000 and payloads[5] == "same"
    assert read_warc(spark, write_warc(with_revisits(df.limit(0)))).count() == 0
