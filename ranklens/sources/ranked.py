"""Ranked lists: short tables of (entity, score), and the hidden queries that make them for experiments."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ranklens.sources.session import literal

LIST_SCHEMA = "list_id string, rank int, entity string, score double"


@dataclass(frozen=True)
class Criterion:
    """An aggregate (or none) of a measure or of a pair of measures."""

    agg: str
    a: str = ""
    b: str = ""
    op: str = ""

    @property
    def text(self) -> str:
        inner = f"{self.a} {self.op} {self.b}" if self.b else self.a or "*"
        return inner if self.agg == "none" else f"{self.agg}({inner})"

    def row_value(self) -> Column:
        """The ranked number of one row."""
        if not self.b:
            return F.col(self.a)
        a, b = F.col(self.a), F.col(self.b)
        return a + b if self.op == "+" else a * b if self.op == "*" else a - b

    def aggregate(self) -> Column:
        """The ranked number of a group, as double; sums run over decimals, so order of rows can't show."""
        if self.agg == "count":
            return F.count("*").cast("double")
        value = self.row_value()
        if self.agg == "avg":
            return F.try_divide(F.sum(value).cast("double"), F.count(value))
        return {"max": F.max, "min": F.min, "sum": F.sum}[self.agg](value).cast("double")


@dataclass(frozen=True)
class Spec:
    """A query of the template: conjunction, criterion, direction."""

    where: tuple[tuple[str, str], ...]
    criterion: Criterion
    descending: bool = True

    def condition(self) -> Column:
        cond = F.lit(True)
        for attr, val in self.where:
            cond = cond & (F.col(attr) == F.lit(val))
        return cond


def run_spec(base: DataFrame, entity: str, spec: Spec, k: int) -> DataFrame:
    """entity, score: the first k rows, ties by entity."""
    rows = base.where(spec.condition())
    if spec.criterion.agg == "none":
        found = rows.select(F.col(entity).alias("entity"), spec.criterion.row_value().cast("double").alias("score"))
    else:
        found = rows.groupBy(F.col(entity).alias("entity")).agg(spec.criterion.aggregate().alias("score"))
    order = F.col("score").desc() if spec.descending else F.col("score").asc()
    return found.where("score is not null").orderBy(order, "entity").limit(k)


def make_list(base: DataFrame, entity: str, spec: Spec, k: int, list_id: str = "L") -> DataFrame:
    """The list of a hidden query. It is small (k rows), so it is kept as literal rows."""
    rows = run_spec(base, entity, spec, k).collect()
    return from_rows(base.sparkSession, [(list_id, i + 1, r["entity"], r["score"]) for i, r in enumerate(rows)])


def from_rows(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return literal(spark, [(str(a), int(b), str(c), float(d)) for a, b, c, d in rows], LIST_SCHEMA)


def read_list(spark: SparkSession, path: str, fmt: str = "csv") -> DataFrame:
    """A list from CSV (with a header), JSON, ORC or Parquet."""
    reader = spark.read.schema(T._parse_datatype_string(LIST_SCHEMA))
    return reader.csv(path, header=True) if fmt == "csv" else reader.format(fmt).load(path)


def entities(ranked: DataFrame) -> DataFrame:
    """list_id, entity, epos (0, 1, ... by first rank), m: distinct entities of each list."""
    rows = ranked.groupBy("list_id", "entity").agg(F.min("rank").alias("first"))
    sets = rows.groupBy("list_id").agg(F.sort_array(F.collect_list(F.struct("first", "entity"))).alias("es"))
    return sets.select("list_id", F.size("es").alias("m"), F.posexplode("es").alias("epos", "e")).select("list_id", "epos", F.col("e.entity").alias("entity"), "m")


def summary(ranked: DataFrame) -> DataFrame:
    """list_id, k, m, hi, lo, distinct_scores, descending."""
    first, last = F.min_by("score", "rank"), F.max_by("score", "rank")
    return ranked.groupBy("list_id").agg(
        F.count("*").alias("k"),
        F.count_distinct("entity").alias("m"),
        F.max("score").alias("hi"),
        F.min("score").alias("lo"),
        F.count_distinct("score").alias("distinct_scores"),
        (first >= last).alias("descending"),
    )
