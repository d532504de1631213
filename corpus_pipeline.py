"""A corpus from documents: five stages, each a training-data operator on all that its predecessor kept.

Run as STAGES, with each result written and reread, or as run(), which cuts lineage between stages.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grovespan.llm import bpe, decontaminate, host_rules, pii, simhash
from grovespan.llm.common import cut, table


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that their own rules or their host's verdict reject go."""
    judged, names = host_rules.judge(docs)
    return judged.where(F.col(names["kept"])).select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays, the one with the smallest id.

    Near copies are texts within three fingerprint bits or of a similarity of 0.8 in shingles of five words.
    """
    return simhash.keep_first(docs, similarity=0.8).select(*docs.columns)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go."""
    return decontaminate.without_leaks(docs, table(spark, sf_dir, "benchmark")).select(*docs.columns)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data in texts gives way to pseudonyms; n_chars follows the new text."""
    out, count = pii.pseudonymise(docs, pii.DEMO_KEY)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col(count) > 0, F.length("text").cast("long")).otherwise(F.col("n_chars")))
    return out.select(*docs.columns)


def encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The token ids of each text, their number, and whether decoding gives the text back."""
    keep = [c for c in docs.columns if c != "text"]
    out, ids, same = bpe.encode_texts(docs, bpe.public_tokenizer(), "text", keep, compare=True)
    return out.select(*keep, F.col(ids).alias("ids"), F.size(ids).cast("long").alias("n_tokens"), F.col(same).alias("round_trip"))


STAGES = [
    ("quality_rules", quality_rules),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("personal_data", personal_data),
    ("encoding", encoding),
]

#: SQL can't express the fingerprints, pseudonyms and ids; tests hold the stages against plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = cut(docs)
    return docs
