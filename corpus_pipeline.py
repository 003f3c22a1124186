"""A training-data pipeline over ``documents``: quality, near duplicates, repeated units, mixing, tokens.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, written as Parquet and reread as the next one's docs.
All but the last return the columns of ``documents`` in their order; columns beyond those are dropped.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spark_influence.llm import bpe, line_dedup, mixing, ngram_join, quality_classifier
from spark_influence.llm.common import row_key, spill, table

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep what the compression classifier does not reject: documents likelier good than bad.

    It learns from the labels of the documents it is given, but for the held-out ones. The cut is 0.5 here, not the
    query's 0.7: a filter should err on the side of keeping. With no usable labels every score is 0.5 and all stay.
    """
    model = quality_classifier.fit(docs, table(spark, sf_dir, "labels"))
    scored = quality_classifier.score(docs.select(*COLUMNS), model, out="__score")
    return scored.where(F.col("__score") >= 0.5).select(*COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each component stays, that of the smallest id; five-word shingles, Jaccard 0.8 and up.

    Texts without words are linked with nothing and stay. Rows equal in id and text are one document and stay or go
    together; a component without any id keeps the row of the smallest text hash.
    """
    found = spill(ngram_join.similarity_components(docs, k=5, percent=80), "similar")
    order = F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "key")
    linked = found.where("n_shingles > 0")
    first = linked.groupBy("component").agg(F.min(order).alias("first")).select(F.col("first.key").alias("key"))
    stay = first.unionByName(found.where("n_shingles = 0").select("key")).distinct()
    rows = docs.select(*COLUMNS).withColumn("__key", row_key("doc_id", "text"))
    return rows.join(stay, rows["__key"] == stay["key"], "left_semi").select(*COLUMNS)


def repeated_units(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Remove repeated lines and sentences; a document that nothing is left of goes, one that had no text stays."""
    out = line_dedup.dedup_units(docs.select(*COLUMNS))
    left = (F.col("n_removed") == 0) | F.col("text").rlike(r"[^\x20\x09-\x0D]")
    return out.where(left).withColumn("n_chars", F.when(F.col("n_removed") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*COLUMNS)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """As many copies of each document as the mix takes, whole documents only; documents without words stay out."""
    sizes = spill(docs.select(row_key("doc_id", "text").alias("key"), "doc_id", "source", mixing.n_words(F.col("text")).alias("words")), "sizes")
    plan = mixing.mix(sizes, size=F.col("words"), text="key").where("times > 0")
    copies = plan.groupBy("key").agg(F.min("times").alias("__times"))  # rows equal in id and text are taken alike
    rows = docs.select(*COLUMNS).withColumn("__key", row_key("doc_id", "text"))
    joined = rows.join(copies, rows["__key"] == copies["key"])
    return joined.withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("__times")))).select(*COLUMNS)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Encode every text, decode it again, and return ids, counts and digests."""
    return bpe.encode_decode(docs.select(*COLUMNS), bpe.vocabulary_file(), extra=("ids",)).drop("n_chars")


STAGES = [
    ("quality classifier", quality),
    ("n-gram Jaccard join", near_duplicates),
    ("substring dedup", repeated_units),
    ("mixing sources to target weights", mix),
    ("BPE encoding and decoding", tokens),
]

#: Compression and token automata have no SQL form; tests hold the pipeline against a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on the documents of ``sf_dir``, each one's rows written to the shared folder before the next."""
    docs = table(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = spill(docs, f"stage-{i + 1}")
    return docs
