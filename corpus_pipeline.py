"""A corpus pipeline of five training-data operators: each stage works on all that the one before it kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from driftrange.llm import jaccard, line_dedup, packing, quality, substring
from driftrange.llm.shared import ship, staged

#: Below this score the quality classifier rejects a document.
LEAST_QUALITY = 0.5


def _with_length(docs: DataFrame, columns: list[str]) -> DataFrame:
    """The columns of documents, with the length of the text as it is now."""
    if "n_chars" in columns:
        docs = docs.withColumn("n_chars", F.length("text").cast("long"))
    return docs.select(*columns)


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the line classifier does not reject."""
    ship(spark)
    return quality.keep(docs, quality.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")), LEAST_QUALITY)


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without later copies of any line, alone or in a run. Texts left empty stay as rows."""
    return _with_length(line_dedup.dedup(docs, gram=1, window=1, counts=False), docs.columns)


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near copies, and all rows without words. Of a group the row of the least doc_id stays,
    null last; rows of one doc_id follow by their set of shingles and their place."""
    ship(spark)
    row = "_row"
    while any(c.lower() == row for c in docs.columns):
        row += "_"
    # written with the rows: a place that is counted again may differ
    placed = staged(docs.withColumn(row, F.monotonically_increasing_id()), "rows")
    groups = staged(jaccard.join(placed, row=row).select("doc_id", "set_id", "row_id", "root"), "members")
    first = F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "set_id", "row_id"))
    kept = groups.filter("root is not null").groupBy("root").agg(first.alias("first")).select("first.row_id")
    kept = kept.unionByName(groups.filter("root is null").select("row_id"))
    return placed.join(kept, placed[row] == kept.row_id, "left_semi").drop(row)


def substring_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without words that a repeated window of 35 words covers."""
    ship(spark)
    return _with_length(substring.remove(docs), docs.columns)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents' token ids, in sequences of at most 2048."""
    ship(spark)
    return packing.pack_documents(docs)


STAGES = [
    ("quality", quality_stage),
    ("line_dedup", line_stage),
    ("near_duplicates", near_duplicate_stage),
    ("substring_dedup", substring_stage),
    ("packing", packing_stage),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = staged(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs


#: The classifier is fitted by gradient steps, which SQL cannot express; tests hold the stages against brute force.
ORACLE_SQL = None
