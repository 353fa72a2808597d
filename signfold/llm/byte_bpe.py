"""Token counts by the whole-token shortcut, and ids by the same route.

Offline, every string of the vocabulary is put through the merges; those that come out as one
token are whole. A text is cut into pre-tokens; those that are whole strings count one without any
merging, and only the rest are merged, by the library's model, each distinct one once.
"""

from __future__ import annotations

import json
import re
from array import array
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import in_small_batches, long_id, per_process

#: Fixed value: the pre-token pattern of byte-level BPE with contractions.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Fixed value: code points whose letter, number and space classes are the same in every version of Unicode
#: that the regex module and the library may hold; other texts are cut by the library itself.
SURE = re.compile("[\x00-՗֐-ת‐-⁞₠-₵←-⇿─-◿　-〿ぁ-ゖ゠-ヿ一-龥가-힣]*")
#: Letters, numbers and white space among the first 256 code points, as those classes have them.
_LETTER, _NUMBER, _WHITE = "A-Za-z\xaa\xb5\xba\xc0-\xd6\xd8-\xf6\xf8-\xff", "0-9\xb2\xb3\xb9\xbc-\xbe", "\t-\r \x85\xa0"
#: The pattern over these code points only; plain sets make it twice as fast.
LATIN = re.compile(f"'s|'t|'re|'ve|'m|'ll|'d| ?[{_LETTER}]+| ?[{_NUMBER}]+| ?[^{_WHITE}{_LETTER}{_NUMBER}]+|[{_WHITE}]+(?![^{_WHITE}])|[{_WHITE}]+")


#: Characters beyond which a pre-token isn't kept.
LONG = 256


def byte_letters() -> list[str]:
    """The letter of each byte: printable bytes are their own, the others follow from 256 on."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    out, n = [""] * 256, 0
    for b in range(256):
        out[b] = chr(b) if b in own else chr(256 + n)
        n += b not in own
    return out


class _Merged(dict):
    """Pre-token to whatever `of` makes of its ids; whole ones are there from the start. Others are kept until
    they hold `most` characters; those of over LONG characters are merged each time."""

    def __init__(self, whole: dict[str, int], tokenizer, of, most: int):
        self.held = 0
        letters = byte_letters()
        self.whole, self.of, self.most = {k: of([v]) for k, v in whole.items()}, of, most
        self.letters = {b: letters[b] for b in range(256)}
        self.model = tokenizer.model
        super().__init__(self.whole)

    def __missing__(self, pre: str):
        said = pre.encode("utf-8", "surrogatepass").decode("latin-1").translate(self.letters)
        value = self.of([t.id for t in self.model.tokenize(said)])
        if len(pre) <= LONG:
            self.held += len(pre) + 16
            if self.held > self.most:
                self.clear()
                self.update(self.whole)
                self.held = 0
            self[pre] = value
        return value


def whole_tokens(path: str) -> dict[str, int]:
    """Strings of the vocabulary that the merges bring to that one token, with its id."""
    from tokenizers import Tokenizer

    tokenizer, back = Tokenizer.from_file(path), {c: b for b, c in enumerate(byte_letters())}
    out = {}
    for said, number in tokenizer.get_vocab(with_added_tokens=False).items():
        try:
            text = bytes(back[c] for c in said).decode("utf-8")
        except (KeyError, UnicodeDecodeError):
            continue  # no text has it as a pre-token
        got = tokenizer.model.tokenize(said)
        if len(got) == 1 and got[0].id == number:
            out[text] = number
    return out


class Encoder:
    """Encodes texts as the library does without added special tokens. `of` turns a list of ids of one
    pre-token into what is kept of it; encode() gives these in order."""

    def __init__(self, path: str, whole: dict[str, int], of, most: int = 32_000_000):
        import regex
        from tokenizers import Tokenizer

        self.tokenizer, self.of = Tokenizer.from_file(path), of
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        added = spec["added_tokens"]
        pre = spec["pre_tokenizer"] or {}
        #: other layouts than plain byte-level BPE are left to the library as a whole
        self.plain = pre.get("type") == "ByteLevel" and pre.get("use_regex", True) and not pre["add_prefix_space"] and not spec["normalizer"] and not any(a[k] for a in added for k in ("single_word", "lstrip", "rstrip", "normalized"))
        self.special = {a["content"]: of([a["id"]]) for a in added}
        self.split = re.compile("(" + "|".join(sorted(map(re.escape, self.special), key=len, reverse=True)) + ")") if self.special else None
        self.find = regex.compile(PATTERN).findall
        self.merged = _Merged(whole, self.tokenizer, of, most)

    def _cutter(self, text: str):
        """What cuts this text into pre-tokens; None if only the library may."""
        if not self.plain:
            return None
        try:
            text.encode("latin-1")
            return LATIN.findall
        except UnicodeEncodeError:
            return self.find if SURE.fullmatch(text) else None

    def encode(self, text: str) -> list:
        cut = self._cutter(text)
        if cut is None:
            return [self.of(self.tokenizer.encode(text, add_special_tokens=False).ids)]
        if self.split is None or not any(s in text for s in self.special):
            return list(map(self.merged.__getitem__, cut(text)))
        out = []
        for k, part in enumerate(self.split.split(text)):
            out += [self.special[part]] if k % 2 else map(self.merged.__getitem__, cut(part))
        return out


def token_counts(docs: DataFrame, path: str, limit: int = 1024, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, n_bytes, n_tokens and over_limit of each row.

    A null text counts as an empty one. Repeated rows each give a row; an id that is no number is null; an
    empty table gives an empty one.
    """
    whole = docs.sparkSession.sparkContext.broadcast(whole_tokens(path))  # at most the vocabulary

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = per_process(("count", path), lambda: Encoder(path, whole.value, len))
        for batch in batches:
            sizes, counts = [], []
            for value in batch.column(1):
                text = value.as_py() or ""
                sizes.append(len(text) if text.isascii() else len(text.encode("utf-8", "surrogatepass")))
                counts.append(sum(encoder.encode(text)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes, pa.int64()), pa.array(counts, pa.int64())], [id_col, "n_bytes", "n_tokens"])

    rows = docs.select(long_id(id_col).alias(id_col), F.col(f"`{text_col}`"))
    out = in_small_batches(rows).mapInArrow(run, f"`{id_col}` long, n_bytes long, n_tokens long")
    return out.withColumn("over_limit", F.col("n_tokens") > limit)


def token_ids(docs: DataFrame, path: str, end_id: int | None = None, id_bytes: int = 4, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, n_tokens, ids (binary, little-endian unsigned ints of id_bytes 2 or 4) and tie (a hash of ids)
    of each row, end_id appended. Two bytes hold the ids of a vocabulary of up to 65536.

    A null text counts as an empty one and has end_id alone. Repeated rows each give a row; an id that is no
    number is null; an empty table gives an empty one."""
    whole = docs.sparkSession.sparkContext.broadcast(whole_tokens(path))
    letter = {2: "H", 4: "I"}[id_bytes]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = per_process((letter, path), lambda: Encoder(path, whole.value, lambda ids: array(letter, ids).tobytes()))
        end = b"" if end_id is None else array(letter, [end_id]).tobytes()
        for batch in batches:
            for k in range(0, batch.num_rows, 512):
                part = batch.slice(k, 512)
                ids = [b"".join(encoder.encode(value.as_py() or "")) + end for value in part.column(1)]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(x) // id_bytes for x in ids], pa.int64()), pa.array(ids, pa.binary())], [id_col, "n_tokens", "ids"])

    rows = docs.select(long_id(id_col).alias(id_col), F.col(f"`{text_col}`"))
    return in_small_batches(rows).mapInArrow(run, f"`{id_col}` long, n_tokens long, ids binary").withColumn("tie", F.xxhash64("ids"))
