"""Corpus pipeline: quality rules, line dedup, near-dedup, repeated-passage removal, packing.

Each stage takes and returns whole tables; all but the last keep the columns of ``documents``.
"""

from __future__ import annotations

from treecorr import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treecorr.llm import line_dedup, minhash, packing, quality_rules, suffix_dedup
from treecorr.llm.common import materialize, table

ORACLE_SQL = None
#: Bytes of a repeated passage, and of the grams that lead to it.
PASSAGE, PASSAGE_GRAM = 256, 160


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base thresholds or a learned rule reject go."""
    rules = quality_rules.fit(docs, table(spark, sf_dir, "labels"))
    judged = quality_rules.apply_rules(docs.select(F.struct(*docs.columns).alias("_row"), "text"), rules)
    return judged.filter("kept").select("_row.*")


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Boilerplate lines of a source go; the document stays."""
    cleaned = line_dedup.drop_boilerplate(docs)
    return cleaned.withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each class of near-duplicates stays: the one with the least id, of those the one with the least text key.

    A row is known by its id and text key, as ids may be null or shared; null ids come last.
    """
    found = materialize(minhash.near_duplicates(docs.select("doc_id", "text"), with_place=True).groupBy("root", "doc_id", "place").agg(F.count(F.lit(1)).alias("n")))
    least = found.groupBy("root").agg(F.min(F.struct(F.col("doc_id").isNull().alias("unnamed"), "doc_id", "place")).alias("own"))
    stays = F.col("doc_id").eqNullSafe(F.col("own.doc_id")) & (F.col("place") == F.col("own.place"))
    judged = materialize(found.join(least, "root").select("doc_id", "place", "n", stays.alias("stays")))
    gone = judged.filter("NOT stays").select(F.col("doc_id").alias("gone_id"), F.col("place").alias("gone_place"))
    gone = F.broadcast(gone) if gone.count() * 24 <= suffix_dedup.BROADCAST_BYTES else gone
    kept = docs.withColumn("_place", minhash.place_of("text"))
    kept = kept.join(gone, F.col("doc_id").eqNullSafe(F.col("gone_id")) & (F.col("_place") == F.col("gone_place")), "left_anti")
    if judged.filter("stays AND n > 1").limit(1).count():  # rows alike in id and text
        kept = kept.dropDuplicates(["doc_id", "_place"])
    return kept.select(*docs.columns)


def passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages that repeat anywhere in what is left are cut out; the document stays.

    256 bytes, so that a passage of more than fifty short words is long enough.
    """
    return suffix_dedup.remove_repeats(docs, length=PASSAGE, gram=PASSAGE_GRAM).withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Where each piece of each document lies in the training sequences."""
    return packing.pack_documents(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [("quality_rules", quality), ("line_dedup", lines), ("minhash_near_dedup", near_dedup), ("suffix_dedup", passages), ("best_fit_packing", pack)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = materialize(docs)
    return docs
