"""A pipeline over documents; each stage calls one operator of bridgerec.llm.

Stages work on what the stage before kept. All but the last return the columns
of documents; a row is a document. Operators see the columns that they work on
and everything else in one struct, so no column of the input is replaced or
lost, whatever its name.

Defined results: rows with null or empty text fail the quality rules; at the
join rows that repeat a doc_id belong to one group, and if that group keeps the
doc_id, its rows with different texts all stay, and of rows with equal texts the
first in the order of all their columns; a row without doc_id is in no group and
stays; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from bridgerec.llm import language, ngram_join, packing, pii, quality
from bridgerec.llm.common import release, stage_path, table, tidy

#: Near-duplicate stages take five words and a similarity of 0.8.
WIDTH, PERCENT = 5, 80


def carried(docs: DataFrame, *used: str) -> DataFrame:
    """The used columns, and all others in the struct ``carried``."""
    return docs.select(*used, F.struct(*(F.col(f"`{c}`") for c in docs.columns if c not in used)).alias("carried"))


def restored(df: DataFrame, docs: DataFrame, *used: str) -> DataFrame:
    """The columns of ``docs``: the used ones as they are now, the others as they were."""
    return df.select(*(F.col(c) if c in used else F.col("carried")[c].alias(c) for c in docs.columns))


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rule or the likelihood ratio rejects go."""
    model = quality.fit(docs, table(spark, sf_dir, "labels"))
    return restored(quality.rate(carried(docs, "text"), model).where("kept"), docs, "text")


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a clear language go; the others carry the predicted language."""
    found = language.identify(carried(docs, "text"), language.learn(docs)).where("accepted")
    return restored(found.withColumn("lang", F.col("lang_pred")), docs, "text", "lang")


def ngram_jaccard_join(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near-duplicates the document with the smallest id stays."""
    comps = ngram_join.similar_documents(docs, width=WIDTH, percent=PERCENT)
    goes = comps.where("doc_id <> component_id").select(F.col("doc_id").alias("id")).distinct()
    mine = docs.select(F.col("doc_id").cast("long").alias("id"), "text", F.struct(*(F.col(f"`{c}`") for c in docs.columns if c != "text")).alias("carried"))
    kept = mine.join(goes, "id", "left_anti")
    # Only doc_ids that repeat are looked at row by row.
    often = docs.groupBy(F.col("doc_id").cast("long").alias("id")).agg(F.count("*").alias("n")).where("n > 1 and id is not null").select("id")
    first = Window.partitionBy("id", F.sha2(F.coalesce("text", F.lit("")), 256)).orderBy(F.to_json("carried"))
    repeated = kept.join(often, "id", "left_semi").withColumn("nth", F.row_number().over(first)).where("nth = 1").drop("nth")
    return restored(kept.join(often, "id", "left_anti").unionByName(repeated), docs, "text")


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Spans of personal data give way to their kind in brackets."""
    clean = pii.redact(pii.find_spans(carried(docs, "text"))).withColumn("n_chars", F.length("text").cast("long"))
    return restored(clean, docs, "text", "n_chars")


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sequences of at most 2048 tokens: a row for each piece of a document."""
    packed = packing.pack_documents(docs)
    return packed.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


STAGES = [
    ("quality rules", quality_rules),
    ("language ID", language_id),
    ("n-gram Jaccard join", ngram_jaccard_join),
    ("PII", personal_data),
    ("best-fit packing", best_fit_packing),
]
#: SQL cannot express the stages; tests hold them against brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows. The tables of the others are emptied once the next is written."""
    docs, before = table(spark, sf_dir, "documents"), None
    for name, stage in STAGES:
        path = stage_path(spark, f"stage-{name.replace(' ', '-')}")
        with tidy(spark):
            stage(spark, docs, sf_dir).write.parquet(path)
        if before is not None:
            release(before)
        docs = before = spark.read.parquet(path)
        before._stage_path = path
    return docs
