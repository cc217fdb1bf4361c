"""A corpus pipeline in stages; each stage is written as Parquet and read again for the next.

language_id         drops documents without a letter in them (label ``und``) and those whose words fit
                    no learned language (score under ``LEAST_SCORE``)
line_dedup          takes repeated multi-line chunks out of the texts (no chunk of one line); all documents stay
simhash_near_dedup  keeps the smallest id of each group of near copies (five-word shingles, Jaccard 0.8 or more)
decontamination     drops documents that hold a benchmark item
best_fit_packing    packs what is left into bins (one row for each piece of a document)
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ballgraph.llm import decontaminate, language, line_dedup, near_copies, packing
from ballgraph.llm.texts import fresh
from ballgraph.plans.state import Scratch

LEAST_SCORE = 0.3


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    field = language.fit(docs.where(~language.held_out("doc_id", 4, 2)))
    lang, score = fresh(docs.columns, "lang_pred", "score")
    labelled = language.label_languages(docs, field, carry=docs.columns, names=(lang, score, "spans"))
    return labelled.where((F.col(lang) != language.UNKNOWN) & (F.col(score) >= LEAST_SCORE)).select(*docs.columns)


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    lines, removed = fresh(docs.columns, "n_lines", "n_removed")
    out = line_dedup.dedup_lines(docs, shortest=2, names=(lines, removed))
    n_chars = F.when(F.col(removed) > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))
    return out.withColumn("n_chars", n_chars).select(*docs.columns)


def simhash_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return near_copies.one_of_each_group(docs)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.clean_documents(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.best_fit(docs)


STAGES = [
    ("language_id", language_stage),
    ("line_dedup", line_stage),
    ("simhash_near_dedup", simhash_stage),
    ("decontamination", decontamination_stage),
    ("best_fit_packing", packing_stage),
]
#: The field of the first stage and the packing can't be said in SQL; tests/llm/test_pipeline.py holds run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "corpus")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = scratch.write(stage(spark, docs, sf_dir), name)
    return docs
