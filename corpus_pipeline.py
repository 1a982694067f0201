"""A corpus pipeline of five stages, each handing its documents on as a written table.

Every stage takes (spark, docs, sf_dir) and works on all that its predecessor
kept. All but the last return the columns of ``documents``; the last returns
what the written token files say of each document, in the order that the mixing
stage gave.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hopfold.llm import decontaminate, mixing, near_dedup, quality, simple8b
from hopfold.llm.common import new_path, part_count, table

#: Similarity in percent from which documents are near duplicates in the pipeline (the query of operator 7 has 85).
NEAR_PERCENT = 80


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 4: documents that fail the base rule or a rule of the table go."""
    return quality.keep_good(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 7 at a similarity of 0.8 or more: the document with the smallest id of each group stays."""
    return near_dedup.drop_near_duplicates(docs, percent=NEAR_PERCENT)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 2: contaminated documents go."""
    return decontaminate.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 10: all documents, in the order of the mix (file after file, row after row)."""
    return mixing.mixed(docs, part_count(spark))


def token_output(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 9: token files in the order of the rows of ``docs``: of its files by name, then of the rows in each."""
    if not docs.inputFiles():
        return simple8b.encode_and_read(docs)
    placed = docs.select("doc_id", "text", F.col("_metadata.file_name").alias("__hf_file"), F.col("_metadata.row_index").alias("__hf_row"))
    return simple8b.encode_and_read(placed, [F.col("__hf_file"), F.col("__hf_row")])


STAGES = [
    ("quality rules", quality_rules),
    ("near duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("mixing", mixing_stage),
    ("token ids", token_output),
]

#: SQL has no tokenizer and no scheduler; tests compare run() with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each stage's result is written and read again."""
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        out = stage(spark, docs, sf_dir)
        path = new_path(spark, f"{k}-{name.replace(' ', '-')}")
        out.write.parquet(path)
        docs = spark.read.schema(out.schema).parquet(path)
    return docs
