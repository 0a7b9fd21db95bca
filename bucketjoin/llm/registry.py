"""Queries of the text operators and, where SQL can express them, their oracles."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .shared import table

__all__ = ["QUERIES", "ORACLES"]


def _tokenizer(name: str) -> str:
    from bucketjoin import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .token_counts import token_counts

    return token_counts(table(spark, sf_dir, "documents"), _tokenizer("byte_bpe_50k.json"), limit=512)


def op2_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .repeats import remove_repeats

    return remove_repeats(table(spark, sf_dir, "documents"))


def op7_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .hidden_markov import language_model_scores

    return language_model_scores(table(spark, sf_dir, "documents"))


def op8_packed_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .packed_ids import ids_digest, new_path, write_ids

    path = new_path(spark)
    write_ids(table(spark, sf_dir, "documents"), path, _tokenizer("byte_bpe_50k.json"), vocabulary=50257, end_id=2)
    return ids_digest(spark, path)


def op3_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .set_join import near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents"), percent=75)


def op4_nearest_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .neighbours import search

    rows = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return search(rows, rows.where("vec_id % 20 = 0"), k=20)


def op5_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .decontaminate import contaminated

    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op6_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .pieces_viterbi import encode_documents

    return encode_documents(table(spark, sf_dir, "documents"), _tokenizer("piece_bpe_32k.model"))


def op9_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .personal import find_personal_data, train_from_documents

    docs = table(spark, sf_dir, "documents")
    return find_personal_data(docs, train_from_documents(docs))


def op10_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import score_quality, train_quality

    docs = table(spark, sf_dir, "documents")
    return score_quality(docs, train_quality(docs, table(spark, sf_dir, "labels")))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_token_counts": op1_token_counts,
    "op2_suffix_array_dedup": op2_suffix_array_dedup,
    "op3_ngram_jaccard_join": op3_ngram_jaccard_join,
    "op4_nearest_neighbours": op4_nearest_neighbours,
    "op5_benchmark_decontamination": op5_benchmark_decontamination,
    "op6_sentencepiece": op6_sentencepiece,
    "op7_language_model": op7_language_model,
    "op8_packed_ids": op8_packed_ids,
    "op9_personal_data": op9_personal_data,
    "op10_quality": op10_quality,
    "pipeline": pipeline,
}

_OP3 = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws
  FROM documents),
s AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) >= 5 THEN list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i+4], ' '))
                                      WHEN len(ws) > 0 THEN [array_to_string(ws, ' ')] ELSE [] END) AS sh
  FROM w),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (
  SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS both_n
  FROM s a JOIN s b ON a.sh = b.sh AND a.doc_id < b.doc_id GROUP BY ALL),
l AS (
  SELECT x, y FROM p JOIN n nx ON nx.doc_id = x JOIN n ny ON ny.doc_id = y
  WHERE 100 * both_n >= 75 * (nx.n + ny.n - both_n)),
e AS (SELECT x, y FROM l UNION ALL SELECT y, x FROM l),
reach AS (
  SELECT x, y FROM e
  UNION
  SELECT r.x, e.y FROM reach r JOIN e ON e.x = r.y),
c AS (SELECT x AS doc_id, min(y) AS least FROM reach GROUP BY x)
SELECT d.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, CAST(least(d.doc_id, coalesce(c.least, d.doc_id)) AS BIGINT) AS component_id
FROM documents d LEFT JOIN n USING (doc_id) LEFT JOIN c USING (doc_id)
"""

ORACLES: dict[str, str] = {"op3_ngram_jaccard_join": _OP3}
