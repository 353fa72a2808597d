"""Token ids in files of canonical length-limited Huffman codes.

Code lengths come from the counts of all ids (package-merge). A file holds documents in ascending id
order: the code lengths, blocks that decode alone, and a footer with the documents, the blocks
and, inside blocks, the bit offset of every `step`-th id. Decoding looks up `longest` bits in a
table, at all checkpoints at once.

Layout: magic, u32 longest, u32 vocabulary, lengths (u8 each), blocks, footer arrays (null ids, ids, sizes,
block offsets, checkpoints, block CRCs), then six u64 (documents, ids, blocks, checkpoints, block size, offset
of the footer), u32 CRC of the footer and these, magic.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import commit_file, fresh_path, open_shared, stored

MAGIC = b"HUFFIDS1"
_TAIL, _NUMBERS = "<6QI8s", "<6Q"


def code_lengths(counts: np.ndarray, longest: int = 18) -> np.ndarray:
    """The length of each symbol's code, none longer than `longest`, with the least total; symbols that
    don't occur have none."""
    used = np.flatnonzero(counts)
    lengths = np.zeros(len(counts), np.uint8)
    if len(used) < 2:
        lengths[used] = 1
        return lengths
    if len(used) > 1 << longest:
        raise ValueError("more symbols than codes")
    used = used[np.argsort(counts[used], kind="stable")]
    weights = counts[used].astype(np.int64)
    row, leaves = weights, [np.ones(len(weights), bool)]
    for _ in range(longest - 1):
        pairs = row[: len(row) // 2 * 2].reshape(-1, 2).sum(axis=1)
        both = np.concatenate([weights, pairs])
        order = np.argsort(both, kind="stable")
        row = both[order]
        leaves.append(order < len(weights))
    take, size = 2 * (len(used) - 1), np.zeros(len(used), np.uint8)
    for is_leaf in reversed(leaves):
        own = int(is_leaf[:take].sum())
        size[:own] += 1
        take = 2 * (take - own)
    lengths[used] = size
    return lengths


def canonical_codes(lengths: np.ndarray) -> np.ndarray:
    """Codes in order of length, then symbol."""
    codes, code, before = np.zeros(len(lengths), np.uint64), 0, 0
    used = np.flatnonzero(lengths)
    for s in used[np.argsort(lengths[used], kind="stable")].tolist():
        n = int(lengths[s])
        code <<= n - before
        codes[s], before = code, n
        code += 1
    return codes


def pack(symbols: np.ndarray, codes: np.ndarray, lengths: np.ndarray) -> tuple[bytes, np.ndarray]:
    """The bits of the symbols' codes and the bit at which each begins."""
    if not len(symbols):
        return b"", np.zeros(0, np.int64)
    size, code = lengths[symbols].astype(np.int64), codes[symbols]
    ends = np.cumsum(size)
    at = ends - size
    word, room = at >> 6, 64 - (at & 63) - size
    high = np.where(room >= 0, code << np.maximum(room, 0).astype(np.uint64), code >> np.maximum(-room, 0).astype(np.uint64))
    first = np.flatnonzero(np.diff(word, prepend=-1))
    words = np.zeros(int(word[-1]) + 2, np.uint64)
    words[word[first]] = np.bitwise_or.reduceat(high, first)
    over = np.flatnonzero(room < 0)
    words[word[over] + 1] |= code[over] << (64 + room[over]).astype(np.uint64)
    return words.astype(">u8").tobytes()[: int(ends[-1] + 7) // 8], at


class Table:
    """Decodes by `longest` bits at a time."""

    def __init__(self, lengths: np.ndarray, longest: int):
        codes = canonical_codes(lengths)
        self.longest = longest
        self.symbol, self.size = np.zeros(1 << longest, np.uint32), np.zeros(1 << longest, np.int64)
        used = np.flatnonzero(lengths)
        order = used[np.argsort(lengths[used], kind="stable")]
        spans = 1 << (longest - lengths[order].astype(np.int64))
        filled = int(spans.sum())  # canonical codes fill the table from its start, in this order
        self.symbol[:filled] = np.repeat(order, spans)
        self.size[:filled] = np.repeat(lengths[order], spans)
        assert not len(order) or int(codes[order[0]]) == 0

    def decode(self, data: bytes, begins: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """counts[k] symbols from bit begins[k] on, one run after the other."""
        raw = np.frombuffer(data + bytes(8), np.uint8).astype(np.uint32)
        window = (raw[:-3] << 24) | (raw[1:-2] << 16) | (raw[2:-1] << 8) | raw[3:]
        order = np.argsort(-counts, kind="stable")
        place, left = begins[order].astype(np.int64), counts[order]
        starts = (np.cumsum(counts) - counts)[order]
        out, mask = np.empty(int(counts.sum()), np.uint32), (1 << self.longest) - 1
        for k in range(int(counts.max(initial=0))):
            n = int(np.searchsorted(-left, -k, "left"))  # runs with more than k symbols
            p = place[:n]
            bits = (window[p >> 3] >> (32 - self.longest - (p & 7)).astype(np.uint32)) & mask
            out[starts[:n] + k] = self.symbol[bits]
            p += self.size[bits]
        return out


@dataclass(frozen=True)
class Layout:
    """longest: bits of a code at most (25 at most, for the decoder's window). block: ids of a block.
    step: ids from one checkpoint to the next. gather: blocks that are decoded at once. id_bytes: bytes of an id in the
    tables that are written from."""

    longest: int = 18
    block: int = 1 << 16
    step: int = 256
    gather: int = 32
    id_bytes: int = 4


def write_file(out, documents: Iterator[tuple[int | None, np.ndarray]], lengths: np.ndarray, layout: Layout) -> tuple[int, int]:
    """Writes one file to a stream; holds a block and the index. Returns its documents and ids."""
    codes = canonical_codes(lengths)
    out.write(MAGIC + struct.pack("<II", layout.longest, len(lengths)) + lengths.tobytes())
    at = len(MAGIC) + 8 + len(lengths)
    names, sizes, offsets, marks, sums, total = [], [], [at], [], [], 0
    waiting: list[np.ndarray] = []
    held = 0

    def flush(n: int) -> None:
        nonlocal waiting, held, at
        every = np.concatenate(waiting) if waiting else np.zeros(0, np.uint32)
        for k in range(0, n, layout.block):
            data, begins = pack(every[k : min(k + layout.block, n)], codes, lengths)
            out.write(data)
            at += len(data)
            offsets.append(at)
            sums.append(zlib.crc32(data))
            marks.append(begins[:: layout.step].astype("<u4"))
        waiting, held = [every[n:]], len(every) - n

    for name, ids in documents:
        names.append(name)
        sizes.append(len(ids))
        total += len(ids)
        waiting.append(ids)
        held += len(ids)
        if held >= layout.block:
            flush(held // layout.block * layout.block)
    if held:
        flush(held)
    parts = [np.array([n is None for n in names], "<u1"), np.array([n or 0 for n in names], "<i8"), np.array(sizes, "<i8"), np.array(offsets, "<u8"), np.concatenate(marks) if marks else np.zeros(0, "<u4"), np.array(sums, "<u4")]
    footer = b"".join(p.tobytes() for p in parts)
    numbers = struct.pack(_NUMBERS, len(names), total, len(offsets) - 1, len(parts[4]), layout.block, at)
    out.write(footer + numbers + struct.pack("<I8s", zlib.crc32(footer + numbers), MAGIC))
    return len(names), total


def read_file(source, layout: Layout = Layout()) -> Iterator[tuple[int | None, int, np.ndarray, bool]]:
    """(document, its ids in all, the next of these, whether they are its last) from a seekable
    stream; a long document comes in parts."""
    end = source.seek(0, 2)
    source.seek(end - struct.calcsize(_TAIL))
    tail = source.read(struct.calcsize(_TAIL))
    n_docs, total, n_blocks, n_marks, block, footer_at, crc, magic = struct.unpack(_TAIL, tail)
    source.seek(min(footer_at, end))
    footer = source.read(max(0, end - struct.calcsize(_TAIL) - footer_at))
    if magic != MAGIC or zlib.crc32(footer + tail[: struct.calcsize(_NUMBERS)]) != crc:
        raise ValueError("not a whole file of ids")
    source.seek(0)
    head = source.read(len(MAGIC) + 8)
    longest, vocabulary = struct.unpack("<II", head[len(MAGIC) :])
    table = Table(np.frombuffer(source.read(vocabulary), np.uint8), longest)
    cut = np.cumsum([0, n_docs, 8 * n_docs, 8 * n_docs, 8 * (n_blocks + 1), 4 * n_marks, 4 * n_blocks])
    get = lambda k, kind: np.frombuffer(footer[cut[k] : cut[k + 1]], kind)
    nulls, names, sizes, offsets, marks = get(0, "<u1"), get(1, "<i8"), get(2, "<i8"), get(3, "<u8").astype(np.int64), get(4, "<u4")
    sums = get(5, "<u4")
    per = -(-block // layout.step)
    doc, done = 0, 0

    def empty() -> Iterator:
        nonlocal doc
        while doc < n_docs and sizes[doc] == 0:
            yield (None if nulls[doc] else int(names[doc])), 0, np.zeros(0, np.uint32), True
            doc += 1

    yield from empty()
    for k in range(0, n_blocks, layout.gather):
        last = min(k + layout.gather, n_blocks)
        source.seek(int(offsets[k]))
        data = source.read(int(offsets[last] - offsets[k]))
        for b in range(k, last):
            if zlib.crc32(data[int(offsets[b] - offsets[k]) : int(offsets[b + 1] - offsets[k])]) != sums[b]:
                raise ValueError("not a whole file of ids: a block differs")
        here = marks[k * per : min(last * per, n_marks)].astype(np.int64)
        begins = here + 8 * (offsets[k + np.arange(len(here)) // per] - offsets[k])
        amount = min(last * block, total) - k * block
        counts = np.full(len(here), layout.step, np.int64)
        full, rest = divmod(amount, block)
        ends = np.minimum((np.arange(len(here)) % per + 1) * layout.step, np.where(np.arange(len(here)) // per < full, block, rest))
        counts = ends - (np.arange(len(here)) % per) * layout.step
        ids, used = table.decode(data, begins, counts), 0
        while used < len(ids):
            n = min(int(sizes[doc]) - done, len(ids) - used)
            done += n
            over = done == sizes[doc]
            yield (None if nulls[doc] else int(names[doc])), int(sizes[doc]), ids[used : used + n], bool(over)
            used += n
            if over:
                doc, done = doc + 1, 0
                yield from empty()


def id_counts(tokens: DataFrame, vocabulary: int, ids_col: str = "ids", id_bytes: int = 4) -> np.ndarray:
    """How often each id occurs in the whole table: one partial count for a task, then sums."""
    kind = f"<u{id_bytes}"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(vocabulary, np.int64)
        for batch in batches:
            for value in batch.column(0):
                if value.is_valid:
                    counts += np.bincount(np.frombuffer(value.as_buffer(), kind), minlength=vocabulary)
        used = np.flatnonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(used, pa.int64()), pa.array(counts[used])], ["id", "n"])

    out = np.zeros(vocabulary, np.int64)
    for row in tokens.select(ids_col).mapInArrow(run, "id long, n long").groupBy("id").agg(F.sum("n").alias("n")).collect():  # a row for each id of the vocabulary at most
        out[row["id"]] = row["n"]
    return out


def write_ids(tokens: DataFrame, vocabulary: int, path: str | None = None, layout: Layout = Layout(), id_col: str = "doc_id") -> DataFrame:
    """Writes tokens (id, ids binary, tie) in ascending id order, a file for each range of ids, and returns
    the files in order: (file, part, n_docs, n_ids, start).

    tokens is read twice, so it should be a written table. Null ids come first, equal ids in the order
    of tie. An empty table gives no documents.
    """
    spark = tokens.sparkSession
    folder = path or fresh_path(spark, "huffman")
    lengths = code_lengths(id_counts(tokens, vocabulary, id_bytes=layout.id_bytes), layout.longest)
    kind = f"<u{layout.id_bytes}"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        uri, got = f"{folder}/part-{part:06d}.huf", [(0, 0)]

        def documents():
            for batch in batches:
                for name, ids in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                    yield name, np.frombuffer(ids.as_buffer(), kind)

        commit_file(uri, lambda out: got.append(write_file(out, documents(), lengths, layout)))
        n_docs, n_ids = got[-1]
        yield pa.RecordBatch.from_pydict({"file": [uri], "part": [part], "n_docs": [n_docs], "n_ids": [n_ids]}, pa.schema([("file", pa.string()), ("part", pa.int32()), ("n_docs", pa.int64()), ("n_ids", pa.int64())]))

    ordered = tokens.select(F.col(f"`{id_col}`").alias("id"), "ids", "tie").repartitionByRange("id", "tie").sortWithinPartitions("id", "tie").select("id", "ids")
    files = stored(ordered.mapInArrow(run, "file string, part int, n_docs long, n_ids long"), "huffman-files")
    start, rows = 0, []
    for r in sorted(files.collect(), key=lambda r: r["part"]):  # a row for each file
        rows.append((r["file"], r["part"], r["n_docs"], r["n_ids"], start))
        start += r["n_ids"]
    return spark.createDataFrame(rows, "file string, part int, n_docs long, n_ids long, start long")


def read_ids(spark: SparkSession, files: DataFrame, layout: Layout = Layout(), id_col: str = "doc_id") -> DataFrame:
    """id, start, n_tokens and ids_crc32 of every document in the files."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                filesystem, path = open_shared(row["file"])
                rows, start, crc = [], row["start"], 0
                with filesystem.open_input_file(path) as source:
                    for name, size, ids, last in read_file(source, layout):
                        crc = zlib.crc32(ids.astype("<u4").tobytes(), crc)
                        if last:
                            rows.append((name, start, size, crc))
                            start, crc = start + size, 0
                        if len(rows) >= 20_000:
                            yield _rows(rows, id_col)
                            rows = []
                yield _rows(rows, id_col)

    parts = max(1, files.count())
    return files.repartition(parts, "part").mapInArrow(run, f"`{id_col}` long, start long, n_tokens long, ids_crc32 long")


def _rows(rows: list[tuple], id_col: str) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True)) or [[], [], [], []]
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], [id_col, "start", "n_tokens", "ids_crc32"])
