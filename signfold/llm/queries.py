"""The queries of this subpackage, each over a whole table, and SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .byte_bpe import token_counts, token_ids
from .common import stored, table
from .compress_quality import Fit, fit_quality, quality_scores
from .embedding_dedup import RangeJoin, near_embeddings
from .huffman_ids import Layout, read_ids, write_ids
from .line_quality import BOILERPLATE, ENDS_SENTENCE, HAS_SENTENCE_END, NAVIGATION, line_quality
from .minhash_dedup import SketchParams, near_duplicates
from .mixing import Mix, mix_plan, pieces
from .piece_sampling import Sampling, sampled_pieces
from .ring_sharding import Ring, sharded
from .warc import Archive, read_warc, with_revisits, write_warc


def tokenizer_path(name: str) -> str:
    """Where a public tokenizer's file lies; it lies there on every machine."""
    from signfold import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_pivot_range_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_embeddings(table(spark, sf_dir, "embeddings").select("vec_id", "embedding", "label"), RangeJoin(cosine=0.93))


def op2_curriculum_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    plan = mix_plan(table(spark, sf_dir, "documents").select("doc_id", "text", "source"), Mix())
    first = F.get("passes", F.lit(0))["position"]
    return plan.select(F.col("id").alias("doc_id"), "size", "source_size", "target", "taken", first.alias("position")).orderBy("position", "doc_id")


def op3_gumbel_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return sampled_pieces(docs, tokenizer_path("piece_bpe_32k.model"), Sampling(k=2))


def op4_setsketch_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return near_duplicates(docs, SketchParams(shingle=4, percent=80)).withColumnRenamed("id", "doc_id")


def op5_compression_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return quality_scores(docs, fit_quality(docs, table(spark, sf_dir, "labels").select("doc_id", "quality"), Fit()))


def op6_line_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_quality(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op7_whole_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts(table(spark, sf_dir, "documents").select("doc_id", "text"), tokenizer_path("byte_bpe_50k.json"), limit=1024)


def op8_dictionary_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    archive = Archive(least_revisit=0)
    files = write_warc(with_revisits(table(spark, sf_dir, "pages").select("page_id", "url", "html"), archive), a=archive)
    return read_warc(spark, files).withColumnRenamed("id", "page_id")


def op9_huffman_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    tokens = stored(token_ids(docs, tokenizer_path("byte_bpe_50k.json"), end_id=2, id_bytes=2), "ids")
    return read_ids(spark, write_ids(tokens, 50_257, layout=Layout(id_bytes=2)))


def op10_ring_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    raw = F.encode(F.coalesce("text", F.lit("")), "utf-8")
    docs = table(spark, sf_dir, "documents").select("doc_id", (F.octet_length("text").cast("long")).alias("size"), F.crc32(raw).alias("text_crc32"))
    docs = docs.withColumn("size", F.coalesce("size", F.lit(0).cast("long")) + 8)
    return sharded(docs, Ring(shards=24), law="rows").withColumn("law", F.lit("rows"))


def queries() -> dict:
    return {f.__name__: f for f in (op1_pivot_range_join, op2_curriculum_mix, op3_gumbel_pieces, op4_setsketch_dedup, op5_compression_quality, op6_line_quality, op7_whole_token_counts, op8_dictionary_warc, op9_huffman_ids, op10_ring_sharding)}


_OP2 = r"""
WITH sized AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         md5('mix:' || coalesce(doc_id::VARCHAR, '')) AS digest FROM documents),
sources AS (
  SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY source IS NULL, encode(source)) - 1 AS rank FROM sized GROUP BY source),
weighed AS (
  SELECT *, CASE rank % 3 WHEN 0 THEN 3.0::DOUBLE WHEN 1 THEN 1.0::DOUBLE ELSE 2.0::DOUBLE END AS weight, (2 * source_size)::DOUBLE AS cap FROM sources),
levels AS (
  SELECT *, cap / weight AS full_at, 1.5::DOUBLE * (sum(source_size) OVER ())::DOUBLE AS total,
         coalesce(sum(cap) OVER (ORDER BY cap / weight, rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0.0::DOUBLE) AS taken_up,
         sum(weight) OVER (ORDER BY cap / weight, rank ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS open FROM weighed),
targets AS (
  SELECT source, rank, source_size,
         coalesce(least(weight * (SELECT (total - taken_up) / open FROM levels WHERE (total - taken_up) / open <= full_at ORDER BY full_at, rank LIMIT 1), cap), cap) AS target FROM levels),
placed AS (
  SELECT d.*, t.source_size, t.target, floor(t.target)::BIGINT AS quota, t.rank,
         coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY d.digest, d.doc_id, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS start
  FROM sized d JOIN targets t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target,
       (greatest(least(start + size, quota) - start, 0) + greatest(least(start + size, quota - source_size) - start, 0))::BIGINT AS taken,
       CASE WHEN least(start + size, quota) - start > 0 THEN CASE rank % 3 @TIMES@ END END AS position
FROM (SELECT *, least(start::DOUBLE / quota, 1.0::DOUBLE) AS share FROM placed)
"""


def _times() -> str:
    """The time at which each schedule's demand reaches share, as SQL."""
    exact = lambda v: f"{float(v)!r}::DOUBLE"
    said = ""
    for k, knots in enumerate(Mix().schedules):
        parts = pieces(knots)
        said += f"WHEN {k} THEN CASE WHEN share IS NULL THEN NULL "
        for p in parts:
            y = f"(share - {exact(p['before'])})"
            w = exact(p["w0"])
            at = f"{exact(p['t0'])} + CASE WHEN {y} <= 0 THEN 0.0::DOUBLE ELSE 2.0::DOUBLE * {y} / ({w} + sqrt(greatest({w} * {w} + {exact(2 * p['slope'])} * {y}, 0.0::DOUBLE))) END"
            said += f"WHEN share <= {exact(p['after'])} THEN {at} " if p is not parts[-1] else f"ELSE {at} "
        said += "END "
    return said

_OP8 = r"""
WITH hashed AS (SELECT page_id, coalesce(html, '') AS html, sha1(coalesce(html, '')) AS h FROM pages),
digests AS (
  SELECT page_id, octet_length(encode(html))::BIGINT AS payload_bytes, h, max(page_id) OVER (PARTITION BY h) AS top,
         list_aggregate(list_transform(range(0, 32), lambda k: 'ABCDEFGHIJKLMNOPQRSTUVWXYZ234567'[
           (((('0x' || substr(h, (1 + 5 * (k // 4))::BIGINT, 5))::BIGINT) >> (15 - 5 * (k % 4))) & 31) + 1]), 'string_agg', '') AS payload_digest FROM hashed)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN top > page_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN top > page_id THEN top END AS refers_to
FROM digests
"""

_OP6 = r"""
WITH base AS (
  SELECT doc_id, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w,
         string_split(coalesce(text, ''), chr(10)) AS lines FROM documents),
rowed AS (SELECT *, row_number() OVER () AS rid FROM base),
windows AS (
  SELECT rid, p, count(*) OVER (PARTITION BY rid, g) AS n FROM (
    SELECT rid, p, array_to_string(w[p:p + 7], ' ') AS g FROM (SELECT rid, w, unnest(range(1, len(w) - 6)) AS p FROM rowed WHERE len(w) >= 8))),
covered AS (
  SELECT rid, count(DISTINCT q) AS n_repeat_words FROM (SELECT rid, unnest(range(p, p + 8)) AS q FROM windows WHERE n >= 2) GROUP BY rid),
cleaned AS (
  SELECT *, list_filter(lines, lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS full_lines,
    list_filter(lines, lambda x: NOT regexp_matches(x, '[^\x20\x09-\x0D]') OR (
      (regexp_matches(x, '@ENDS@') OR (len(regexp_extract_all(x, '[^\x20\x09-\x0D]+')) >= 8 AND regexp_matches(x, '@HAS@')))
      AND 100 * len(regexp_extract_all(x, '[#*$%&|<>]')) <= 30 * len(regexp_extract_all(x, '[^\x20\x09-\x0D]+'))
      AND NOT (NOT regexp_matches(x, '\p{Ll}') AND len(regexp_extract_all(x, '\p{Lu}')) >= 12)
      AND NOT regexp_matches(x, '@NAV@') AND NOT regexp_matches(x, '@BOILER@'))) AS stay FROM rowed),
measured AS (
  SELECT doc_id, len(w)::BIGINT AS n_words, length(regexp_replace(text, '[\x20\x09-\x0D]+', '', 'g'))::BIGINT AS word_chars,
         len(regexp_extract_all(text, '[#*$%&|<>]'))::BIGINT AS n_symbols,
         (len(full_lines) - len(list_distinct(full_lines)))::BIGINT AS n_dup_lines,
         coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words, len(lines)::BIGINT AS n_lines, (len(lines) - len(stay))::BIGINT AS lines_removed,
         len(regexp_extract_all(array_to_string(stay, chr(10)), '[^\x20\x09-\x0D]+'))::BIGINT AS words_left
  FROM cleaned LEFT JOIN covered USING (rid))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AS base_failed,
       NOT (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AND 100 * (n_words - words_left) <= 50 * n_words AND words_left >= 20 AS kept,
       n_lines, lines_removed, words_left
FROM measured
"""


def oracle_sql() -> dict[str, str]:
    quoted = {k: v.replace("'", "''") for k, v in (("@ENDS@", ENDS_SENTENCE), ("@HAS@", HAS_SENTENCE_END), ("@NAV@", NAVIGATION), ("@BOILER@", BOILERPLATE))}
    op6 = _OP6
    for k, v in quoted.items():
        op6 = op6.replace(k, v)
    return {"op2_curriculum_mix": _OP2.replace("@TIMES@", _times()), "op6_line_quality": op6, "op8_dictionary_warc": _OP8}
