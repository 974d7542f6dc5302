"""A corpus pipeline of five stages, each of which calls one operator of ``latentspark.llm``.

Every stage takes all that the one before it kept and, but for the last, returns the columns of
``documents``.  Rejections: toxic documents, repeated lines, all but the smallest doc_id of a
near-duplicate group, documents that hold a benchmark item.  The last stage replicates documents to
target source weights.  Rows without doc_id pass the near-duplicate and benchmark stages.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from latentspark.llm.decontaminate import contaminated
from latentspark.llm.kernel import materialise, table
from latentspark.llm.line_dedup import line_dedup
from latentspark.llm.mixing import mix_sources
from latentspark.llm.ngram_join import near_classes
from latentspark.llm.queries import fold
from latentspark.llm.toxicity import toxicity

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
TOXIC_AT = 0.7


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    labels = table(spark, sf_dir, "labels").where(F.coalesce(fold(3) != 1, F.lit(False)))
    return toxicity(docs.select(*COLUMNS), labels).where(F.col("score") < TOXIC_AT).select(*COLUMNS)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return line_dedup(docs.select(*COLUMNS)).withColumn("n_chars", F.length("text").cast("long")).select(*COLUMNS)


def keep_one_of_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    goes = near_classes(docs.select("doc_id", "text")).where("doc_id <> component_id").select("doc_id").distinct()
    return docs.select(*COLUMNS).join(goes, "doc_id", "left_anti").select(*COLUMNS)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    goes = materialise(contaminated(docs.select("doc_id", "text"), table(spark, sf_dir, "benchmark")).select("doc_id").distinct())
    return docs.select(*COLUMNS).join(goes, "doc_id", "left_anti").select(*COLUMNS)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mix_sources(docs.select(*COLUMNS))


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_repeated_lines),
    ("ngram_join", keep_one_of_group),
    ("decontamination", drop_contaminated),
    ("mixing", mix),
]

# Trained fields and similarity classes have no SQL form; tests compare the stages with plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = materialise(docs)
    return docs
