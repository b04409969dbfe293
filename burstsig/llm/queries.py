"""Registered queries of the ten operators, and SQL where it can state them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/labels.parquet")


def byte_bpe_file() -> str:
    from burstsig import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .packing import pack_documents

    out = pack_documents(documents(spark, sf_dir), tokenizer=byte_bpe_file())
    return out.select(F.col("id").alias("doc_id"), "piece", "start", F.col("length").cast("long").alias("length"), F.crc32("ids").alias("ids_crc32"), F.col("sequence_id").cast("long").alias("sequence_id"), "offset")


def op2_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .fingerprints import edit_study

    return edit_study(documents(spark, sf_dir)).withColumnRenamed("id", "doc_id")


def op3_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .media import media_features, store_texts

    return media_features(store_texts(documents(spark, sf_dir))).withColumnRenamed("id", "doc_id").drop("error")


def piece_file() -> str:
    from burstsig import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def op4_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ids of every text, and whether they decode to the same text."""
    from .pieces import decode_documents, encode_documents

    out = decode_documents(encode_documents(documents(spark, sf_dir), model=piece_file()), model=piece_file())
    return out.select(F.col("id").alias("doc_id"), F.length("text").cast("long").alias("n_chars"), "n_ids", "ids_crc32", (F.sha2(F.encode("text", "utf-8"), 256) == F.col("text_sha256")).alias("exact"))


def op5_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every candidate of every text with the forest's score and decision; values only as digests."""
    from .secrets import labelled_findings, scan, train_forest

    out = scan(documents(spark, sf_dir), train_forest(labelled_findings(spark)))
    return out.select(F.col("id").alias("doc_id"), "start", "length", F.sha2(F.encode("value", "utf-8"), 256).alias("value_sha256"), "score", "secret")


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import fit, held_out, score_quality

    docs = documents(spark, sf_dir)
    out = score_quality(docs, fit(docs, labels(spark, sf_dir), docs_each=800, epochs=16))
    return out.select(F.col("id").alias("doc_id"), held_out("id").alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def op7_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .langid import fit, held_out, identify

    docs = documents(spark, sf_dir)
    out = identify(docs, fit(docs))
    return out.select(F.col("id").alias("doc_id"), held_out("id").alias("held_out"), "lang_pred", "score", F.round("cross_entropy", 6).alias("cross_entropy"), "rejected")


def op8_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .lmscore import score_corpus

    return score_corpus(documents(spark, sf_dir)).withColumnRenamed("id", "doc_id")


def op9_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .sharding import histogram_shards

    out = histogram_shards(documents(spark, sf_dir), shards=16)
    text = F.coalesce("text", F.lit(""))
    size = F.octet_length(text).cast("long") + 1
    return out.select("doc_id", size.alias("size"), F.crc32(F.encode(text, "utf-8")).alias("text_crc32"), F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op10_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .minhash import near_duplicates

    out = near_duplicates(documents(spark, sf_dir), words_each=2, least=80)
    return out.select(F.col("id").alias("doc_id"), "n_shingles", "component_id", F.coalesce(F.col("id") == F.col("component_id"), F.col("component_id").isNull()).alias("kept"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_packing, op2_fingerprints, op3_media, op4_sentencepiece, op5_secrets, op6_quality, op7_language, op8_lm_score, op9_sharding, op10_near_dedup)}


#: The near-duplicate contract by exact joins on shingles, and links followed to a fixed point.
NEAR_DEDUP_SQL = r"""
WITH RECURSIVE w AS MATERIALIZED (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws FROM documents),
s AS MATERIALIZED (
  SELECT doc_id, CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) = 1 THEN [ws[1]] ELSE list_distinct(list_transform(range(1, len(ws)), lambda i: ws[i] || ' ' || ws[i + 1])) END AS sh FROM w),
c AS MATERIALIZED (SELECT min(doc_id) AS rep, sh, len(sh) AS n FROM (SELECT doc_id, list_sort(sh) AS sh FROM s) WHERE len(sh) > 0 GROUP BY sh),
u AS MATERIALIZED (SELECT rep, n, unnest(sh) AS x FROM c),
p AS MATERIALIZED (
  SELECT a.rep AS a, z.rep AS b FROM u a JOIN u z ON a.x = z.x AND a.rep < z.rep AND 100 * least(a.n, z.n) >= 80 * greatest(a.n, z.n)
  GROUP BY a.rep, z.rep, a.n, z.n HAVING 100 * count(*) >= 80 * (a.n + z.n - count(*))),
e AS MATERIALIZED (SELECT a, b FROM p UNION SELECT b, a FROM p),
r AS (SELECT rep AS a, rep AS b FROM c UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a),
m AS (SELECT a AS rep, min(b) AS component_id FROM r GROUP BY 1)
SELECT s.doc_id, len(s.sh)::BIGINT AS n_shingles, coalesce(component_id, s.doc_id) AS component_id, coalesce(component_id, s.doc_id) = s.doc_id AS kept
FROM s LEFT JOIN c ON list_sort(s.sh) = c.sh LEFT JOIN m USING (rep)
"""


def oracle_sql() -> dict[str, str]:
    """Only the near-duplicate query can be stated in SQL; tests/llm holds the others against brute force."""
    return {"op10_near_dedup": NEAR_DEDUP_SQL}
