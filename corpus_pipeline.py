"""A corpus, stage by stage: quality, near-duplicates, repeated passages, benchmark leaks, packing.

Every stage takes documents (doc_id, text, lang, source, n_chars) and reads no other column, whatever its name. What each
does with nulls, empty and very long texts, ties, repeated rows and empty tables stands in its own docstring; an empty
table stays empty in all of them, and texts of any length are taken whole.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privnn.llm import decontamination, packing, quality_classifier, simhash_dedup, suffix_dedup
from privnn.llm.common import checkpoint, remove

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose score reaches the threshold; the classifier learns from the labels of the documents it is given.

    Null and empty texts are judged by the share of good labels alone; repeated rows share a score and stay or go
    together; rows without an id are judged like others.
    """
    model = quality_classifier.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    scored = quality_classifier.score(docs.select(*COLUMNS), model, score_col="_score")
    return scored.where(F.col("_score") >= quality_classifier.THRESHOLD).select(*COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of least id of each group of near-duplicates.

    Rows without an id all stay; of equal rows with an id one stays; null and empty texts, and those of white space
    alone, are one group.
    """
    groups = simhash_dedup.near_duplicate_components(docs)
    later = groups.where("doc_id <> component").select("doc_id")
    kept = docs.select(*COLUMNS).join(later, "doc_id", "left_anti")
    numbered = kept.where("doc_id is not null").withColumn("_k", F.md5(F.col("text"))).dropDuplicates(["doc_id", "_k"]).drop("_k")
    return numbered.unionByName(kept.where("doc_id is null")).select(*COLUMNS)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document without the bytes that repeat an earlier string of 100; cut characters go whole.

    No row goes: a text that repeats entirely comes back empty, a null text too. Rows without an id come first in the
    order that "earlier" means, rows that share an id are judged as one document.
    """
    out = suffix_dedup.dedup_suffixes(docs, carry=["lang", "source"])
    text = F.try_validate_utf8(F.col("kept").cast("string"))
    whole = F.coalesce(text, F.replace(F.make_valid_utf8(F.col("kept").cast("string")), F.lit("\ufffd"), F.lit("")))
    return out.withColumn("text", whole).withColumn("n_chars", F.char_length("text").cast("long")).select(*COLUMNS)


def benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that leak no benchmark item. Null and empty texts and rows without an id stay; repeated rows go together."""
    leaks = decontamination.contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet")).select("doc_id").distinct()
    return docs.select(*COLUMNS).join(leaks, "doc_id", "left_anti").select(*COLUMNS)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents with their sequence and place.

    Null and empty texts are one token, the end; rows without an id and repeated rows are packed like others.
    """
    return packing.pack_documents(docs, packing.default_vocabulary())


STAGES = [("quality", quality), ("near_duplicates", near_duplicates), ("repeated_passages", repeated_passages), ("benchmark_leaks", benchmark_leaks), ("packing", packed)]
#: No stage but the fourth can be put in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each result is a written table before the next stage reads it.

    A table goes as soon as the next stage is written; the last stage keeps what it needs in a checkpoint, so nothing of
    the folder is left.
    """
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        for _, stage in STAGES[:-1]:
            docs = checkpoint(stage(spark, docs, sf_dir))
        return STAGES[-1][1](spark, docs, sf_dir)
    folder = f"{base.rstrip('/')}/corpus-{uuid.uuid4().hex}"
    try:
        for number, (_, stage) in enumerate(STAGES[:-1]):
            stage(spark, docs, sf_dir).write.parquet(f"{folder}/{number}")
            docs = spark.read.parquet(f"{folder}/{number}")
            if number:
                remove(spark, f"{folder}/{number - 1}")
        return STAGES[-1][1](spark, docs, sf_dir)
    finally:
        remove(spark, folder)
