"""Line-first cleaning with DataFrame functions only.

Each line of a text is judged alone: punctuation, symbols, shouting, navigation and boilerplate.
Lines that fail are removed; a document that loses too large a part of its words is rejected.
Beside this stand the base measures of a whole text (short texts, repeated 8-word windows).
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WORD

#: Patterns of the line rules. They hold to what Java and RE2 share.
ENDS_SENTENCE = r"[.!?:;…。！？؟।]['\")\]»”’]*[\x20\x09-\x0D]*$"
HAS_SENTENCE_END = r"[.!?…。！？؟।](['\")\]»”’]*)([\x20\x09-\x0D]|$)"
NAVIGATION = r"(\|[^|]*){3}|(»[^»]*){2}|(›[^›]*){2}|( > [^>]*){2}|(?i)^[\x20\x09-\x0D]*(home|menu|log ?in|sign (in|up)|register|search|next|previous|share|tweet|read more|back to top|skip to content|click here|subscribe)[\x20\x09-\x0D]*[.!:»>]?[\x20\x09-\x0D]*$"
BOILERPLATE = r"(?i)all rights reserved|(accept|use[sd]?|this site) (all )?cookies|cookie policy|privacy policy|terms of (use|service)|enable javascript|lorem ipsum|powered by wordpress|^[\x20\x09-\x0D]*(copyright|©)|^[\x20\x09-\x0D]*(this work is )?(licensed|released) under "
SYMBOL = r"[#*$%&|<>]"
UPPER = r"\p{Lu}"
LOWER = r"\p{Ll}"


@dataclass(frozen=True)
class LineRules:
    """min_words: a text with fewer words fails. repeat_percent: so does one with more of its words
    in repeated windows. symbol_percent: a line fails with more symbols than that share of words.
    shout_letters: a line fails with so many capitals and no small letter. open_words: a line that
    doesn't end like a sentence needs so many words and a sentence end inside. lost_percent: a
    document is rejected when it loses more of its words."""

    min_words: int = 20
    repeat_window: int = 8
    repeat_percent: int = 30
    symbol_percent: int = 30
    shout_letters: int = 12
    open_words: int = 8
    lost_percent: int = 50


def _let(value: Column, body) -> Column:
    """body(value) with value computed once for each row."""
    return F.transform(F.array(value), body)[0]


def _n_words(text: Column) -> Column:
    return F.size(F.regexp_extract_all(text, F.lit(WORD), F.lit(0)))


def _count(text: Column, pattern: str) -> Column:
    return F.size(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)))


def line_passes(line: Column, r: LineRules = LineRules()) -> Column:
    """Whether a line stays; a line without a word does."""
    words, symbols = _n_words(line), _count(line, SYMBOL)
    sentence = line.rlike(ENDS_SENTENCE) | (line.rlike(HAS_SENTENCE_END) & (words >= r.open_words))
    shouted = ~line.rlike(LOWER) & (_count(line, UPPER) >= r.shout_letters)
    plain = ~line.rlike(SYMBOL) | (100 * symbols <= r.symbol_percent * words)
    good = sentence & plain & ~shouted & ~line.rlike(NAVIGATION) & ~line.rlike(BOILERPLATE)
    return good | ~line.rlike(WORD)


def repeated_words(words: Column, hashes: Column, width: int) -> Column:
    """Words inside windows of `width` words that are found twice or more.

    Distinct hashes prove that nothing repeats. Otherwise windows are sorted as text with their
    places, equal neighbours are repeats, and their places are merged into covered words.
    """
    places = F.sequence(F.lit(1), F.size(words) - (width - 1))
    windows = F.array_sort(F.transform(places, lambda i: F.struct(F.array_join(F.slice(words, i, F.lit(width)), " ").alias("t"), i.alias("i"))))

    def twice(s: Column) -> Column:
        same = lambda x, j: F.coalesce(x["t"] == F.get(s, j - 1)["t"], F.lit(False)) | F.coalesce(x["t"] == F.get(s, j + 1)["t"], F.lit(False))
        return F.array_sort(F.transform(F.filter(s, same), lambda x: x["i"]))

    start = F.struct(F.lit(-width).alias("last"), F.lit(0).cast("long").alias("n"))
    step = lambda acc, i: F.struct(i.alias("last"), (acc["n"] + F.least(F.lit(width), i - acc["last"])).alias("n"))
    covered = F.aggregate(_let(windows, twice), start, step, lambda acc: acc["n"])
    return F.when(F.size(F.array_distinct(hashes)) < F.size(hashes), covered).otherwise(F.lit(0).cast("long"))


def _measured(df: DataFrame, r: LineRules) -> DataFrame:
    """df (text and columns that don't begin with _lq_) with columns _lq_*: the measures, the cleaned text and
    the verdict."""
    w = r.repeat_window
    text = F.coalesce(F.col("text"), F.lit(""))
    df = df.withColumns({"_lq_text": text, "_lq_words": F.regexp_extract_all(text, F.lit(WORD), F.lit(0)), "_lq_lines": F.split(text, "\n")})
    words, lines = F.col("_lq_words"), F.col("_lq_lines")
    windows = F.when(F.size(words) > w, F.transform(F.sequence(F.lit(1), F.size(words) - (w - 1)), lambda i: F.xxhash64(F.slice(words, i, F.lit(w))))).otherwise(F.array().cast("array<bigint>"))
    df = df.withColumns({"_lq_windows": windows, "_lq_full": F.filter(lines, lambda x: x.rlike(WORD)), "_lq_judged": F.transform(lines, lambda x: F.struct(x.alias("line"), line_passes(x, r).alias("stays")))})
    full, judged = F.col("_lq_full"), F.col("_lq_judged")
    chosen = lambda stays: F.transform(F.filter(judged, lambda x: x["stays"] == stays), lambda x: x["line"])
    df = df.withColumns(
        {
            "_lq_n_words": F.size(words).cast("long"),
            "_lq_word_chars": F.length(F.array_join(words, "")).cast("long"),
            "_lq_n_symbols": _count(F.col("_lq_text"), SYMBOL).cast("long"),
            "_lq_n_dup_lines": (F.size(full) - F.size(F.array_distinct(full))).cast("long"),
            "_lq_n_repeat_words": repeated_words(words, F.col("_lq_windows"), w),
            "_lq_cleaned": F.array_join(chosen(True), "\n"),
            "_lq_n_lines": F.size(lines).cast("long"),
            "_lq_lines_removed": F.size(F.filter(judged, lambda x: ~x["stays"])).cast("long"),
            "_lq_words_left": (F.size(words) - _n_words(F.array_join(chosen(False), "\n"))).cast("long"),
        }
    )
    n, left = F.col("_lq_n_words"), F.col("_lq_words_left")
    df = df.withColumn("_lq_base_failed", (n < r.min_words) | (100 * F.col("_lq_n_repeat_words") > r.repeat_percent * n))
    return df.withColumn("_lq_kept", ~F.col("_lq_base_failed") & (100 * (n - left) <= r.lost_percent * n) & (left >= r.min_words))


MEASURES = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "n_lines", "lines_removed", "words_left"]


def line_quality(docs: DataFrame, rules: LineRules = LineRules(), id_col: str = "doc_id", text_col: str = "text", with_text: bool = False) -> DataFrame:
    """id and MEASURES for each row of docs, and with with_text the cleaned text.

    A null text counts as an empty one: no words, base_failed. Repeated rows each give a row.
    """
    out = _measured(docs.select(F.col(f"`{id_col}`").alias("id"), F.col(f"`{text_col}`").alias("text")), rules)
    names = MEASURES + ["cleaned"] * with_text
    return out.select(F.col("id").alias(id_col), *[F.col(f"_lq_{n}").alias(n) for n in names])


def clean_documents(docs: DataFrame, rules: LineRules = LineRules(), text_col: str = "text", length_col: str | None = "n_chars") -> DataFrame:
    """docs without the rejected rows, each text without its failed lines; every other column stays, whatever
    its name, and length_col, if docs has it, follows the text.

    Null and wordless texts are rejected; repeated rows stay or go together; an empty table gives an empty one.
    """
    # columns get names that clash with none; the text is the only one that the rules read
    own = ["text" if c == text_col else f"own_{k}" for k, c in enumerate(docs.columns)]
    rows = docs.toDF(*own)
    # the row number keeps Catalyst from moving the filter, with all that it rests on, into the expressions below
    out = _measured(rows, rules).withColumn("_lq_row", F.monotonically_increasing_id()).where("_lq_kept and _lq_row >= 0")
    new = {text_col: F.col("_lq_cleaned")}
    if length_col in docs.columns:
        new[length_col] = F.length("_lq_cleaned").cast(docs.schema[length_col].dataType)
    return out.select(*[(new[c] if c in new else F.col(n)).alias(c) for c, n in zip(docs.columns, own, strict=True)])
