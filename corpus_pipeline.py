"""A corpus from raw documents to sampled pieces: each stage calls one operator of signfold.llm."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from signfold.llm.common import forget, stored, table
from signfold.llm.compress_quality import Fit, fit_quality, keep_good
from signfold.llm.line_quality import LineRules, clean_documents
from signfold.llm.minhash_dedup import SketchParams, without_near_duplicates
from signfold.llm.mixing import Mix, mixed
from signfold.llm.piece_sampling import Sampling, sampled_pieces
from signfold.llm.queries import tokenizer_path


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Failed lines go from the texts, and documents that fail or lose too much go."""
    return clean_documents(docs, LineRules())


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents below the threshold go; the model is fitted on labelled rows of the raw table."""
    raw = table(spark, sf_dir, "documents").select("doc_id", "text")
    return keep_good(docs, fit_quality(raw, table(spark, sf_dir, "labels").select("doc_id", "quality"), Fit()))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The least id of each group of near-duplicates stays (five words, 0.8)."""
    return without_near_duplicates(docs, SketchParams())


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often, as far and in the order that the curriculum takes them."""
    return mixed(docs, Mix())


def sample_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Two distinct segmentations of each row's text."""
    return sampled_pieces(docs, tokenizer_path("piece_bpe_32k.model"), Sampling(k=2))


STAGES = [
    ("quality rules", quality_rules),
    ("quality classifier", quality_classifier),
    ("MinHash near-dedup", near_dedup),
    ("mixing sources to target weights", mix_sources),
    ("SentencePiece encoding and decoding", sample_pieces),
]

#: SQL can express neither the classifier nor the samples; the stages are tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        before, docs = docs, stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = stored(docs, f"stage-{k}")
            if k:
                forget(before)  # a stage's rows are those of the next one now
    return docs
