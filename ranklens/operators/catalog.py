"""Statistics of the base, gathered once: top entries, histograms, ranges and distinct counts."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ranklens.sources.relations import RelationProfile
from ranklens.sources.session import literal

#: Values of a column that a task remembers.
SEEN = 100_000


def _measures_long(base: DataFrame, profile: RelationProfile) -> DataFrame:
    slim = base.select(F.col(profile.entity).cast("string").alias("entity"), *[F.col(m).cast("double").alias(m) for m in profile.measures])
    return slim.unpivot(["entity"], list(profile.measures), "measure", "value").where("value is not null")


def top_entries(base: DataFrame, profile: RelationProfile, n: int = 1000, descending: bool = True, distinct_entities: bool = True) -> DataFrame:
    """measure, pos, entity, value: the n best entities of each measure (or rows), ties by entity.

    The aggregate by (measure, entity) combines before the shuffle, and the window keeps n a group before it sorts."""
    rows = _measures_long(base, profile)
    if distinct_entities:
        rows = rows.groupBy("measure", "entity").agg((F.max if descending else F.min)("value").alias("value"))
    first = F.desc("value") if descending else F.asc("value")
    return rows.withColumn("pos", F.row_number().over(Window.partitionBy("measure").orderBy(first, "entity"))).where(F.col("pos") <= n).select("measure", "pos", "entity", "value")


def column_stats(base: DataFrame, profile: RelationProfile, approx: bool = True) -> DataFrame:
    """measure, min_value, max_value, ndv."""
    count = F.approx_count_distinct if approx else F.count_distinct
    return _measures_long(base, profile).groupBy("measure").agg(F.min("value").alias("min_value"), F.max("value").alias("max_value"), count("value").alias("ndv"))


def histograms(base: DataFrame, profile: RelationProfile, cells: int = 1000) -> DataFrame:
    """measure, cell, lo, hi, freq: equi-width cells that have rows."""
    ranges = column_stats(base, profile).select("measure", "min_value", "max_value")
    rows = _measures_long(base, profile).join(F.broadcast(ranges), "measure")
    width = (F.col("max_value") - F.col("min_value")) / cells
    cell = F.when(width == 0, 0).otherwise(F.least(F.lit(cells - 1), F.floor(F.try_divide(F.col("value") - F.col("min_value"), width)))).cast("int")
    found = rows.groupBy("measure", cell.alias("cell"), "min_value", "max_value").agg(F.count("*").alias("freq"))
    return found.select("measure", "cell", (F.col("min_value") + F.col("cell") * width).alias("lo"), (F.col("min_value") + (F.col("cell") + 1) * width).alias("hi"), "freq")


def _values(columns: list[str]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """attr, val: a task's values of each column. What it has passed on it knows up to SEEN values a column; others may come again."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[str, set] = {c: set() for c in columns}
        for batch in batches:
            attrs, vals = [], []
            for c, column in zip(columns, batch.columns, strict=True):
                new = [v for v in column.unique().to_pylist() if v is not None and v not in seen[c]]
                if len(seen[c]) < SEEN:
                    seen[c].update(new)
                attrs += [c] * len(new)
                vals += new
            if vals:
                yield pa.RecordBatch.from_arrays([pa.array(attrs, pa.string()), pa.array(vals, pa.string())], names=["attr", "val"])

    return run


def predicate_cardinality(base: DataFrame, profile: RelationProfile, approx: bool = False) -> DataFrame:
    """attr, ndv. Exact counts come from values by column, of which a task passes on distinct ones alone."""
    if not approx:
        slim = base.select(*[F.col(c).cast("string").alias(c) for c in profile.predicates])
        values = slim.mapInArrow(_values(list(profile.predicates)), "attr string, val string").distinct()
        every = literal(base.sparkSession, [(c,) for c in profile.predicates], "attr string")  # columns without a value too
        return every.join(values.groupBy("attr").agg(F.count("*").alias("ndv")), "attr", "left").select("attr", F.coalesce("ndv", F.lit(0).cast("long")).alias("ndv"))
    wide = base.agg(*[F.approx_count_distinct(c).alias(c) for c in profile.predicates]).withColumn("_", F.lit(1))
    return wide.unpivot(["_"], list(profile.predicates), "attr", "ndv").drop("_")


def value_frequencies(base: DataFrame, profile: RelationProfile) -> DataFrame:
    """attr, val, share: how much of base each predicate value covers."""
    slim = base.select(F.lit(1).alias("_"), *[F.col(c).cast("string").alias(c) for c in profile.predicates])
    long = slim.unpivot(["_"], list(profile.predicates), "attr", "val").groupBy("attr", "val").agg(F.count("*").alias("n"))
    return long.select("attr", "val", (F.col("n") / F.sum("n").over(Window.partitionBy("attr"))).alias("share"))


def entity_totals(base: DataFrame, entity: str) -> DataFrame:
    return base.groupBy(F.col(entity).cast("string").alias("entity")).agg(F.count("*").alias("total"))


def build(base: DataFrame, profile: RelationProfile, path: str | None = None, top_n: int = 1000, cells: int = 1000) -> dict[str, DataFrame]:
    """All statistics; with a path they are written there and reread."""
    made = {
        "top_entries": top_entries(base, profile, top_n),
        "histogram": histograms(base, profile, cells),
        "column_stats": column_stats(base, profile),
        "predicate_cardinality": predicate_cardinality(base, profile, approx=True),
        "entity_counts": entity_totals(base, profile.entity),
    }
    if path is None:
        return made
    for name, df in made.items():
        df.write.mode("overwrite").parquet(f"{path}/{name}")
    return {name: base.sparkSession.read.parquet(f"{path}/{name}") for name in made}
