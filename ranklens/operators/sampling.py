"""Samples of a support relation."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def lot(key: str, seed: int | Column) -> Column:
    """A number from md5 that both this engine and plain SQL get."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", F.col(key), seed.cast("string") if isinstance(seed, Column) else F.lit(str(seed)))), 1, 8), 16, 10).cast("long")


def by_list(given: dict) -> Column:
    """A value for each list, looked up by list_id."""
    return F.element_at(F.create_map(*[F.lit(x) for pair in given.items() for x in pair]), F.col("list_id"))


def sample_support(support: DataFrame, rate: float | dict[str, float], scheme: str = "per_entity", seed: int | dict[str, int] = 42, key: str = "tkey") -> DataFrame:
    """Rows of support: 'per_entity' the first ceil(rate * n) of each entity in a seeded order (an exact-size draw, so
    hypergeometric); 'entities' all rows of that share of entities; 'tuples' each row with probability rate. Rates and
    seeds may differ by list ('per_entity')."""
    if isinstance(rate, dict):
        rate, seed = by_list(rate), by_list(seed) if isinstance(seed, dict) else seed
    elif rate >= 1:
        return support
    if scheme == "tuples":
        return support.sample(rate, seed)
    if scheme == "entities":
        ents = support.select("list_id", "epos", "m", F.col("epos").cast("string").alias("_e")).distinct()
        order = Window.partitionBy("list_id").orderBy(lot("_e", seed), "epos")
        kept = ents.withColumn("r", F.row_number().over(order)).where(F.col("r") <= F.ceil(F.round(F.col("m") * rate, 9)))
        return support.join(F.broadcast(kept.select("list_id", "epos")), ["list_id", "epos"], "left_semi")
    by = Window.partitionBy("list_id", "epos")
    ranked = support.withColumn("_r", F.row_number().over(by.orderBy(lot(key, seed), key))).withColumn("_n", F.count("*").over(by))
    return ranked.where(F.col("_r") <= F.ceil(F.round(F.col("_n") * rate, 9))).drop("_r", "_n")


def full_counts(support: DataFrame) -> DataFrame:
    return support.groupBy("list_id", "epos").agg(F.count("*").alias("total"))
