"""A corpus from raw documents: quality rules, near duplicates, source weights, packing."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ranklens.llm import mixing, packing, quality, triejoin
from ranklens.llm.common import read_table, staged


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the rules keep."""
    return quality.keep(docs, read_table(spark, sf_dir, "labels"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: that of the least doc_id, and one row of it. Rows under one doc_id are
    one document, so of several texts under it the row of least digest stays; rows without an id all stay."""
    found = staged(triejoin.shingle_components(docs, 5, 80, 100), "components")
    drop = few(found.where("doc_id <> component_id").select(F.col("doc_id").alias("_id")).distinct())
    again = found.where("doc_id is not null").groupBy(F.col("doc_id").alias("_id")).agg(F.count("*").alias("n")).where("n > 1").select("_id")
    ids = docs["doc_id"].cast("long") == F.col("_id")
    kept = docs.join(drop, ids, "left_anti")
    again = staged(again, "again")
    if again.isEmpty():
        return kept
    row = F.struct(*[F.col(c) for c in docs.columns])
    once = kept.join(few(again), ids, "left_semi").groupBy("doc_id").agg(F.min_by(row, mixing.row_digest(docs)).alias("_row")).select("_row.*")
    return kept.join(few(again), ids, "left_anti").unionByName(once)


def few(ids: DataFrame, most: int = 2_000_000) -> DataFrame:
    """Ids marked for broadcast if there are few enough; else the join shuffles."""
    return F.broadcast(ids) if ids.count() <= most else ids


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it."""
    return mixing.resample(docs)


def best_two_fit(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents with their places in sequences."""
    return packing.pack_documents(docs)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality_rules", quality_rules),
    ("ngram_jaccard", near_duplicates),
    ("source_mix", source_mix),
    ("best_two_fit", best_two_fit),
]
#: Calibration and sampling have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = staged(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
