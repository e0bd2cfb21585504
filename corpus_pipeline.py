"""From raw documents to token ids: each stage reads what the one before it has written.

``STAGES`` lists (name, function); a function takes (spark, docs, sf_dir) and returns a DataFrame. All
but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from listrank.llm import bpe, exact_dedup, mixing, near_copies, quality, simhash
from listrank.llm.common import materialise, table


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the line field rejects go."""
    return quality.keep_good(docs, table(spark, sf_dir, "labels"))


def exact_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the row of least id stays."""
    return exact_dedup.keep_first(docs)


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each class of near copies the row of least id stays.

    Candidates are the classes of SimHash fingerprints, as ``simhash`` finds them, and the min-hash buckets of
    texts that lie farther apart than fingerprints tell; a link is a similarity of 0.8 or more on five-word shingles.
    """
    found = lambda texts: simhash.near_duplicates(texts, "h", "text").select("h", F.col("component_id").alias("of"))
    return near_copies.keep_one(docs, also=found)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources at their target weights; a document may come several times or not at all."""
    packed = docs.select(F.struct("*").alias("row"))
    return mixing.mix(packed, "row.doc_id", "row.source", "row.text").select("row.*")


def encoding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, n_tokens, ids, decoded_sha256): the rows ready for training; ids that do not decode to their text stop the run."""
    digest = F.sha2(F.coalesce(F.col("text").cast("string"), F.lit("")).cast("binary"), 256)
    full = bpe.encode(docs.select(F.struct("doc_id", digest.alias("sha")).alias("key"), "text"), "key", decode_too=True)
    decoded = full.withColumn("decoded_sha256", F.sha2("decoded", 256))
    checked = F.when(F.col("decoded_sha256") == F.col("key.sha"), F.col("decoded_sha256")).otherwise(F.raise_error(F.lit("subword ids do not decode to their text")))
    return decoded.select("key.doc_id", F.size("ids").cast("long").alias("n_tokens"), "ids", checked.alias("decoded_sha256"))


STAGES = [
    ("quality", quality_stage),
    ("exact_dedup", exact_stage),
    ("near_dedup", near_stage),
    ("mixing", mixing_stage),
    ("encoding", encoding_stage),
]

#: A field trained in numpy, fingerprint classes and subword ids have no SQL form; tests hold the stages against plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written and read again."""
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir))
    return docs
