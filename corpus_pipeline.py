"""A training corpus from ``documents``: five stages, each written as Parquet and read by the next.

Language ID drops what no learned language explains; the quality classifier drops
what it rejects; near-duplicate groups (five-word shingles, likeness 0.8 or more)
keep one document; secrets are masked in the text; best-fit packing lays the rest
into sequences.  Rows that a filter cannot judge (null or empty texts) follow the
rules in the stages' docstrings.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops texts without a letter (null and empty too) and texts that no learned language explains.

    Repeated rows and rows without an id are judged each by its text.  Null languages
    are not learned from; without any language everything goes.  Other columns pass as
    they are.  An empty table gives no rows.
    """
    from burstsig.llm import langid

    return langid.keep_identified(docs, langid.fit(docs))


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops texts whose probability of good quality is below 0.3; learns from the labels of the documents that are left.

    Null and empty texts are scored like any text, equal texts equally, so repeated
    rows and ties stay or go together.  Null labels and ids are not learned from.
    Other columns pass as they are.  An empty table gives no rows.
    """
    from burstsig.llm import quality

    marks = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return quality.keep_good(docs, quality.fit(docs, marks, docs_each=800, epochs=16), least=0.3)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps of each near-duplicate group the document of the smallest id.

    Rows that share a doc_id are one document: the first in the order of its text
    stays.  Rows without an id count as the largest ids, equal texts as one.  Texts
    without a word are like nothing and stay.  Other columns, of any name, pass as they
    are.  An empty table gives no rows.
    """
    from burstsig.llm.minhash import near_duplicates

    text = F.coalesce(F.col("text"), F.lit(""))
    key = F.coalesce(F.col("doc_id").cast("long"), F.lit(1 << 62) + F.pmod(F.xxhash64(text), F.lit(1 << 61)))
    keyed = docs.select(F.struct(*docs.columns).alias("row"), key.alias("key"), text.alias("text"))
    groups = near_duplicates(keyed, id_col="key", words_each=5, least=80)
    stay = groups.where("id = component_id").select(F.col("id").alias("key")).distinct()
    # rows of one id meet in a partial aggregation, so any number of them is no single task
    least = keyed.select("key", "row").join(stay, "key", "left_semi").groupBy("key").agg(F.min_by("row", F.struct(F.coalesce(F.col("row.text"), F.lit("")), F.xxhash64("row"))).alias("row"))
    return least.select("row.*")


def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Masks confirmed secrets in the text; no document is dropped.

    Null and empty texts pass as they are, repeated rows are masked each by their own
    source.  Other columns pass, ``n_chars`` is counted anew where a text changed.  An
    empty table gives no rows.
    """
    from burstsig.llm import secrets

    return secrets.mask(docs, secrets.train_forest(secrets.labelled_findings(spark)))


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packs what is left into sequences of at most 2048 tokens, one row for each piece with its ids and their checksum.

    Null and empty texts are the end id alone; null ids, ties and repeated rows are
    packed like any row.  Other columns are not read.  An empty table gives no rows.
    """
    from burstsig.llm.packing import pack_documents
    from burstsig.llm.queries import byte_bpe_file

    out = pack_documents(docs, tokenizer=byte_bpe_file())
    return out.withColumnRenamed("id", "doc_id").withColumn("length", F.col("length").cast("long")).withColumn("ids_crc32", F.crc32("ids"))


STAGES = [
    ("language ID", language_id),
    ("quality classifier", quality_classifier),
    ("MinHash near-dedup", near_dedup),
    ("secret scans", secret_scan),
    ("best-fit packing", best_fit_packing),
]

#: SQL can state neither the models nor the near-duplicate groups; tests/llm holds the run against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    from burstsig.llm.common import stash

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = stash(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return docs
