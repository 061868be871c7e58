"""Changed states of a base: updates, deletes, inserts, amplification, and states as of a time."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ranklens.sources.relations import RelationProfile

SPAN = 1 << 32


def below(key: str, seed: int, rate: float) -> Column:
    """Whether sampling.lot(key, seed) is less than that share of SPAN, told from its eight hex digits: as texts they are ordered as numbers."""
    least = int(SPAN * rate)
    if not 0 <= least < SPAN:
        return F.lit(least > 0)
    return F.substring(F.md5(F.concat_ws("|", F.col(key), F.lit(str(seed)))), 1, 8) < F.lit(f"{least:08x}")


def delete(base: DataFrame, rate: float, seed: int = 1, key: str = "tkey") -> DataFrame:
    return base.where(~below(key, seed, rate))


def update(base: DataFrame, column: str, rate: float, seed: int = 2, key: str = "tkey", value: str = "CHANGED") -> DataFrame:
    """A share of rows gets another value of a predicate column; _changed marks them."""
    hit = below(key, seed, rate)
    return base.withColumn(column, F.when(hit, F.lit(value)).otherwise(F.col(column))).withColumn("_changed", hit)


def insert(base: DataFrame, rate: float, profile: RelationProfile, seed: int = 3, key: str = "tkey") -> DataFrame:
    """A share of rows comes again as new rows with doubled measures."""
    new = base.where(below(key, seed, rate)).withColumn(key, F.concat(F.col(key), F.lit("+")))
    new = new.withColumns({m: (F.col(m) * 2).cast(base.schema[m].dataType) for m in profile.measures} | {profile.tid: F.xxhash64(key)})
    return base.unionByName(new)


def unseen_by_change(changed: DataFrame, ranked_entities: DataFrame, entity: str) -> DataFrame:
    """list_id, epos, total, seen, unseen of a modified base: changed rows can't be trusted."""
    rows = changed.join(F.broadcast(ranked_entities), F.col(entity) == ranked_entities["entity"])
    return rows.groupBy("list_id", "epos").agg(F.count("*").alias("total"), F.count("*").alias("seen"), F.count_if("_changed").alias("unseen"))


def uniform(key: Column, seed: int) -> Column:
    """In (0, 1), from md5."""
    n = F.conv(F.substring(F.md5(F.concat_ws("|", key, F.lit(str(seed)))), 1, 8), 16, 10).cast("long").cast("double")
    return (n + 0.5) / F.lit(float(SPAN))


def normal(key: Column, seed: int) -> Column:
    """Standard normal by Box-Muller."""
    return F.sqrt(-2 * F.log(uniform(key, seed))) * F.cos(2 * math.pi * uniform(key, seed + 1))


def amplify(rows: DataFrame, profile: RelationProfile, mean: float = 200, std: float = 50, m_mean: float = 0.5, m_std: float = 0.5, seed: int = 11, key: str = "tkey") -> DataFrame:
    """Each row with about N(mean, std) more of its text and with measures larger by 1 + |N(m_mean, m_std)|."""
    n = F.greatest(F.lit(0), F.round(normal(F.col(key), seed) * std + mean)).cast("int")
    copies = rows.withColumn("_c", F.explode(F.sequence(F.lit(0), n)))
    name = F.concat_ws("#", F.col(key), F.col("_c").cast("string"))
    grown = {m: F.when(F.col("_c") == 0, F.col(m)).otherwise((F.col(m).cast("double") * (1 + F.abs(normal(F.concat_ws("/", name, F.lit(m)), seed + 7) * m_std + m_mean))).cast(rows.schema[m].dataType)) for m in profile.measures}
    return copies.withColumns(grown).withColumn(key, F.when(F.col("_c") == 0, F.col(key)).otherwise(name)).withColumn(profile.tid, F.xxhash64(key)).drop("_c")


def as_of(states: DataFrame, asks: DataFrame, key: str, ts: str, ask_ts: str = "ask_ts") -> DataFrame:
    """For each row of asks(key, ask_ts) the last state at or before that time: one shuffle by key, no pairs kept."""
    met = asks.join(states, key, "left").where(F.col(ts).isNull() | (F.col(ts) <= F.col(ask_ts)))
    values = [c for c in states.columns if c != key]
    return met.groupBy(key, ask_ts).agg(F.max_by(F.struct(*values), F.col(ts)).alias("s")).select(key, ask_ts, "s.*")
