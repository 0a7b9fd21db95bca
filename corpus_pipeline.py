"""Corpus preparation in stages; each one reads what its predecessor kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bucketjoin.llm.decontaminate import contaminated
from bucketjoin.llm.personal import redact, train_from_documents
from bucketjoin.llm.pieces_viterbi import encode_documents
from bucketjoin.llm.quality import score_quality, train_quality
from bucketjoin.llm.set_join import near_duplicates
from bucketjoin.llm.shared import stage, table

SENTENCE_MODEL = "piece_bpe_32k.model"


def _without(docs: DataFrame, ids: DataFrame) -> DataFrame:
    return docs.join(ids.select("doc_id").distinct(), "doc_id", "left_anti").select(*docs.columns)


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents the classifier accepts."""
    model = train_quality(docs, table(spark, sf_dir, "labels"))
    return _without(docs, score_quality(docs, model).where("predicted = 0"))


def ngram_jaccard_join(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of the smallest id of each group of near copies."""
    return _without(docs, near_duplicates(docs, percent=75).where("component_id <> doc_id"))


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item."""
    return _without(docs, contaminated(docs, table(spark, sf_dir, "benchmark")))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with personal data replaced by its kind."""
    return redact(docs, train_from_documents(docs)).withColumn("n_chars", F.coalesce(F.length("text"), F.lit(0)).cast("long")).select(*docs.columns)


def sentencepiece(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Piece ids' count and checksum of each document left."""
    from bucketjoin import _tokenizer_assets

    return encode_documents(docs, str(_tokenizer_assets.path(SENTENCE_MODEL)))


STAGES: list = [
    ("quality_classifier", quality_classifier),
    ("ngram_jaccard_join", ngram_jaccard_join),
    ("benchmark_decontamination", benchmark_decontamination),
    ("personal_data", personal_data),
    ("sentencepiece", sentencepiece),
]

# The classifier, the tagger and the encoder have no SQL form; tests compare the stages with plain versions.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply all stages to ``documents``; each result is written as Parquet and reread."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source", "n_chars")
    for name, step in STAGES:
        docs, _ = stage(step(spark, docs, sf_dir), name)
    return docs
