"""From documents to token ids: five stages, each written as Parquet and read again.

Every stage works on all that the one before kept. Documents without a
language go, one of each group of near duplicates stays, strings that repeat
are cut out, documents that hold a benchmark item go, and what is left is
encoded. Decisions are made for each row, named by a hash of its id and text:
rows that share an id but not a text are different documents, rows without an
id are looked at like all others, and rows equal in id and text are one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathshape.llm import bpe, decontaminate, langid, ngram_join, suffixes
from pathshape.llm.shared import dropped, made_folders, settled, work_folder
from pathshape.plans.ship import ship


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep documents in which some language is found."""
    model = langid.learn_filter(docs.where(~langid.held_out(F.col("doc_id"))))
    told = langid.identify(docs, model, carry=tuple(c for c in docs.columns if c != "doc_id"))
    return told.where("lang_pred <> 'und'").select(*docs.columns)


def with_row_names(docs: DataFrame) -> tuple[DataFrame, str]:
    """The documents with a column that names each different pair of id and text, and that column."""
    name = "row_name"
    while name in docs.columns:
        name += "_"
    return docs.withColumn(name, F.xxhash64("doc_id", "text")), name


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep the document of the least id of each component, once; one without an id only if no other has one.

    Of rows equal in id and text the one with the least other columns stays.
    """
    named, row = with_row_names(docs)
    groups = ngram_join.near_duplicates(named, id_col=row, count=False).select(F.col("doc_id").alias(row), "component_id").distinct()
    ids = named.select(row, "doc_id").distinct().join(groups, row)
    kept = ids.groupBy("component_id").agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", row)).alias("one")).select(F.col(f"one.{row}").alias(row))
    rest = [c for c in docs.columns if c not in ("doc_id", "text")]
    once = named.join(kept, row, "left_semi").groupBy(row).agg(F.first("doc_id").alias("doc_id"), F.first("text").alias("text"), F.min(F.struct(*rest) if rest else F.lit(0)).alias("least"))
    return once.select(*(F.col("least")[c].alias(c) if c in rest else F.col(c) for c in docs.columns))


def without_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Cut out every byte that a repeated 200-byte string covers; counts follow the text."""
    rest = tuple(c for c in docs.columns if c not in ("doc_id", "text", "n_chars"))
    cut = suffixes.dedup_substrings(docs, keep="text", carry=rest)
    return cut.withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents that hold a benchmark item."""
    items = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    named, row = with_row_names(docs)
    held = decontaminate.contaminated(named, items, id_col=row).select(F.col("doc_id").alias(row)).distinct()
    return named.join(held, row, "left_anti").select(*docs.columns)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of the ids and of the text that they decode to."""
    return bpe.encode_decode(docs)


STAGES = [
    ("language_id", known_language),
    ("near_duplicates", one_of_each_group),
    ("suffix_dedup", without_repeats),
    ("decontamination", without_benchmark),
    ("bpe", encoded),
]

#: No SQL expresses these stages; tests/llm compares them with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``."""
    ship(spark)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    at, before = work_folder(spark, "pipeline"), None
    for k, (name, stage) in enumerate(STAGES):
        with made_folders() as made:
            docs = settled(stage(spark, docs, sf_dir), here := f"{at}/{k}-{name}")
        for folder in [*made, *([before] if before else [])]:
            dropped(spark, folder)
        before = here
    return docs
