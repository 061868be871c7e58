"""Support of a list: the base rows of its entities."""

from __future__ import annotations

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranklens.sources.ranked import entities
from ranklens.sources.relations import RelationProfile


#: Entities up to this many become a literal IN list.
IN_LIST = 1000


def fetch_support(base: DataFrame, ranked: DataFrame, profile: RelationProfile, strategy: str = "auto") -> DataFrame:
    """Rows of base whose entity is listed, with list_id and epos; a row serves each list that names its entity.

    Lists are short by definition, so their entities are broadcast. 'inlist' (with 'auto', where all lists together
    name at most IN_LIST) turns them into a literal IN, which reaches Parquet and prunes row groups of a base that lies
    by entity; 'join' doesn't."""
    ents = entities(ranked)
    if strategy != "join":
        names = [r[0] for r in ranked.select("entity").distinct().limit(IN_LIST + 1).collect()] if strategy == "auto" else [r[0] for r in ranked.select("entity").distinct().collect()]
        if strategy == "inlist" or len(names) <= IN_LIST:
            base = base.where(F.col(profile.entity).isin(sorted(names)))
    listed = F.broadcast(ents.withColumnRenamed("entity", "_entity"))
    return base.join(listed, F.col(profile.entity) == F.col("_entity")).drop("_entity")


def pin(df: DataFrame, level: StorageLevel = StorageLevel.MEMORY_AND_DISK) -> DataFrame:
    """Column-wise copy in memory (and on disk what doesn't fit)."""
    return df.persist(level)


def profile_support(support: DataFrame, base: DataFrame, ranked: DataFrame, entity: str) -> DataFrame:
    """list_id, support rows, least, most and mean rows of an entity, and the share of base's entities that is listed."""
    per = support.groupBy("list_id", "epos").agg(F.count("*").alias("n"))
    total = base.agg(F.count_distinct(entity).alias("all_entities"))
    k = ranked.groupBy("list_id").agg(F.count("*").alias("k"))
    return (
        per.groupBy("list_id")
        .agg(F.sum("n").alias("support_rows"), F.min("n").alias("min_rows"), F.max("n").alias("max_rows"), F.avg("n").alias("mean_rows"))
        .join(k, "list_id")
        .crossJoin(F.broadcast(total))
        .withColumn("expected_share", F.col("k") / F.col("all_entities"))
    )
