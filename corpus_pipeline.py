"""Corpus pipeline: quality, near-duplicates, benchmark decontamination, personal data, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet and read
again as the next stage's ``docs``. All but the last return the columns of documents. Rows are told
apart by a number of their own, written once for each stage that needs it, so repeated or null
identifiers are safe and a stage drops the rows it judged, however often its input is read.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from domrank.llm import common, decontam, overlap, packing, pii, quality

#: Rejected rows up to which their numbers (8 bytes each) are broadcast to filter the texts.
BROADCAST_ROWS = 2_000_000


def _fresh(name: str, docs: DataFrame) -> str:
    """A column name that ``docs`` does not have."""
    while name in docs.columns:
        name += "_"
    return name


def _numbered(docs: DataFrame) -> tuple[DataFrame, str]:
    """``docs`` with a row number in a column of a fresh name. The numbers are written with the rows:
    files can be split otherwise each time they are read, as executors come and go."""
    name = _fresh("_row", docs)
    return common.materialize(docs.withColumn(name, F.monotonically_increasing_id()), "numbered"), name


def _without(docs: DataFrame, row: str, rejected: DataFrame) -> DataFrame:
    """Rows of ``docs`` whose number is not among the rejected."""
    rejected = common.materialize(rejected.select(row), "rejected")
    few = rejected.count() <= BROADCAST_ROWS
    return docs.join(F.broadcast(rejected) if few else rejected, row, "left_anti").drop(row)


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier accepts."""
    forest = quality.fit(docs, common.table(spark, sf_dir, "labels"))
    score = _fresh("_score", docs)
    return quality.scored(docs, forest, score).where(F.col(score) >= quality.THRESHOLD).drop(score)


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of texts whose five-word shingles have Jaccard 0.8 or more: that of
    the smallest identifier. Texts meet by the segment popcounts of their fingerprints, and by bands of
    minima where fingerprints of similar texts differ in more bits; the exact similarity decides."""
    plain, row = _numbered(docs)
    found = common.materialize(overlap.near_duplicates(plain, row), "groups")
    rank = F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", row)
    first = found.groupBy("root").agg(F.min(rank)[row].alias(row))
    return _without(plain, row, found.join(first, row, "left_anti")).select(docs.columns)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the benchmark does not contaminate."""
    plain, row = _numbered(docs)
    judged = decontam.contamination(plain.select(F.col(row).alias("doc_id"), "text"), common.table(spark, sf_dir, "benchmark"))
    return _without(plain, row, judged.where("contaminated").select(F.col("doc_id").alias(row))).select(docs.columns)


def personal_data_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with personal data replaced by its kind; ``n_chars`` follows the new text."""
    out = pii.redacted(docs)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col("n_chars").isNotNull(), F.char_length("text")).cast(docs.schema["n_chars"].dataType))
    return out.select(docs.columns)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sequences of token ids: their pieces and places."""
    return packing.pack(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"))


STAGES = [
    ("quality", quality_stage),
    ("near_duplicates", near_duplicate_stage),
    ("decontamination", decontamination_stage),
    ("personal_data", personal_data_stage),
    ("packing", packing_stage),
]

#: Trees, tagger and tokenizer are beyond SQL; tests compare with plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages in turn over ``documents``."""
    docs = common.table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = common.materialize(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
