"""Cost and accuracy measures of discoveries."""

from __future__ import annotations

import time
from contextlib import contextmanager

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranklens.sources.relations import RelationProfile


def expected_unordered(candidates: float, valid: float) -> tuple[float, float]:
    """Executions until the first valid query in a random order: the ratio, and exactly without replacement."""
    return candidates / valid, (candidates + 1) / (valid + 1)


def share_with(executions: DataFrame, *counts: int) -> DataFrame:
    """Share of lists that needed exactly so many executions."""
    return executions.agg(*[F.avg((F.col("executions") == n).cast("double")).alias(f"share_{n}") for n in counts])


def filters_by_size(filters: DataFrame) -> DataFrame:
    return filters.groupBy("list_id", "size").agg(F.count("*").alias("filters"), F.count_distinct("sig1", "sig2", "rows").alias("footprints"))


def discovery(found: DataFrame, lists: DataFrame) -> DataFrame:
    """list_id, found: whether any valid query was found for a list."""
    hit = found.where("valid").select("list_id").distinct().withColumn("found", F.lit(1))
    return lists.select("list_id").distinct().join(hit, "list_id", "left").withColumn("found", F.coalesce("found", F.lit(0)))


def discovery_rate(found: DataFrame, lists: DataFrame) -> DataFrame:
    return discovery(found, lists).agg(F.avg("found").alias("discovery_rate"), F.count("*").alias("lists"))


def false_pos_neg(candidates: DataFrame, valid: DataFrame) -> DataFrame:
    """list_id, false_positives, false_negatives of candidates (list_id, sql) against the valid queries."""
    fp = candidates.join(valid, ["list_id", "sql"], "left_anti").groupBy("list_id").agg(F.count("*").alias("false_positives"))
    fn = valid.join(candidates, ["list_id", "sql"], "left_anti").groupBy("list_id").agg(F.count("*").alias("false_negatives"))
    every = candidates.select("list_id").union(valid.select("list_id")).distinct()
    return every.join(fp, "list_id", "left").join(fn, "list_id", "left").na.fill(0)


def relation_profile(base: DataFrame, profile: RelationProfile) -> DataFrame:
    """Rows, entities, textual and numeric columns, mean and largest number of rows of an entity."""
    per = base.groupBy(profile.entity).agg(F.count("*").alias("n"))
    return per.agg(F.sum("n").alias("rows"), F.count("*").alias("entities"), F.avg("n").alias("mean_rows"), F.max("n").alias("max_rows")).withColumns(
        {"text_columns": F.lit(len(profile.predicates)), "numeric_columns": F.lit(len(profile.measures))}
    )


def selectivity(base: DataFrame, condition) -> DataFrame:
    return base.agg(F.avg(condition.cast("double")).alias("selectivity"))


def placement(cands: DataFrame, truth_filter: str, truth_criterion: str) -> DataFrame:
    """list_id, filter_place, criterion_place: ranks of the hidden query's filter by risk and criterion by distance."""
    by_risk = cands.groupBy("list_id", "filter").agg(F.min("risk").alias("x"))
    by_dist = cands.groupBy("list_id", "criterion").agg(F.min("distance").alias("x"))

    def place(df: DataFrame, column: str, value: str, name: str) -> DataFrame:
        mine = df.where(F.col(column) == value).select("list_id", F.col("x").alias("own"))
        return df.join(mine, "list_id").groupBy("list_id").agg((F.count_if(F.col("x") < F.col("own")) + 1).alias(name))

    return place(by_risk, "filter", truth_filter, "filter_place").join(place(by_dist, "criterion", truth_criterion, "criterion_place"), "list_id", "full_outer")


class Clock:
    """Wall clock by step."""

    def __init__(self) -> None:
        self.seconds: dict[str, float] = {}

    @contextmanager
    def step(self, name: str):
        began = time.perf_counter()
        yield
        self.seconds[name] = self.seconds.get(name, 0.0) + time.perf_counter() - began


def cached_mb(df: DataFrame) -> float:
    """MB that Spark's storage holds of persisted frames."""
    info = df.sparkSession.sparkContext._jsc.sc().getRDDStorageInfo()
    return sum(x.memSize() + x.diskSize() for x in info) / 1e6
