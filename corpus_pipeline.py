"""The corpus pipeline: quality, line dedup, near duplicates, decontamination, tokens.

Each stage takes ``(spark, docs, sf_dir)`` with the rows that its predecessor kept, and returns a DataFrame; all but the last return
the columns of ``documents``, and further columns of ``docs`` are left out. Stages read their ``docs`` from files.

In every stage ids may be null or repeated, also with other texts: rows are judged by their own text. Null text is taken as empty
and stays null in what is kept. An empty table gives an empty table. Texts are looked at whole, however long.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from recurra.llm import byte_bpe, decontaminate, line_templates, quality_trees
from recurra.llm.common import ensure_checkpoint_dir, table, write
from recurra.llm.jaccard_join import first_of_group
from recurra.shipping import ship

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of score 0.3 or more, by trees learned from the labels that are not held out. Repeated rows, as well as null
    and empty texts, have one score each and fare alike; without any label the score is 0.5, and all stay."""
    model = quality_trees.train(docs, table(spark, sf_dir, "labels"))
    return quality_trees.accepted(docs.select(*COLUMNS), model)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Recurring lines go; a document of which nothing but them was left goes, too. ``n_chars`` follows the text. Null and empty texts
    stay as they are; rows that repeat id and text count once and fare alike."""
    ship(spark)
    kept = line_templates.drop_lines(docs, keep=("lang", "source", "n_chars"))
    some = kept.where((F.col("n_dropped") == 0) | F.rlike("text", F.lit(r"[^\x20\x09-\x0D]")))
    n_chars = F.when(F.col("n_dropped") > 0, F.char_length("text").cast("long")).otherwise(F.col("n_chars"))
    return some.withColumn("n_chars", n_chars).select(*COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of linked documents stays, the first by its place in the files. Wordless and null texts are linked
    with nothing and stay, each of them."""
    ship(spark)
    return first_of_group(docs.select(*COLUMNS))


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a verified test item go; null and empty texts hold none. Items that are null or wordless match nothing."""
    return decontaminate.without_leaks(docs.select(*COLUMNS), table(spark, sf_dir, "benchmark"))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every row, packed as little-endian 32-bit integers, with their digest and that of what they decode to. Null text
    has no ids."""
    ship(spark)
    # Workers serve other stages, too: they give the tokenizer's memory back after each task.
    coded = byte_bpe.round_trip(docs, kept=40_000, batch=1 << 20, hold=False)
    return coded.select("doc_id", "n_tokens", "ids", F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


STAGES = [("quality", quality), ("line_dedup", line_dedup), ("near_duplicates", near_duplicates), ("decontamination", decontamination), ("tokens", tokens)]

#: SQL can express neither the trees nor the tokenizer; tests hold the stages against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each stage's rows are written to the shared folder and read again."""
    ensure_checkpoint_dir(spark)
    home = f"{spark.sparkContext.getCheckpointDir()}/pipeline-{uuid.uuid4().hex}"
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        write(stage(spark, docs, sf_dir), f"{home}/{name}")
        docs = spark.read.parquet(f"{home}/{name}")
    return docs
