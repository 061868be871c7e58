"""Candidate queries: surviving filters with their criteria, as rows, SQL text and plans."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ranklens.operators.ranking import criteria_frame
from ranklens.sources.ranked import Criterion, Spec, run_spec, summary


def assemble(filters: DataFrame, groups: DataFrame, matches: DataFrame, crits: list[Criterion], entity: str, table: str = "base", ranked: DataFrame | None = None) -> DataFrame:
    """list_id, qid, filter_id, group_id, size, atoms, anchor, filter, crit_id, criterion, descending, sql, and what else matches has."""
    members = groups.select("list_id", "group_id", F.explode("filter_ids").alias("filter_id"))
    named = F.broadcast(criteria_frame(filters.sparkSession, crits))
    rows = matches.join(members, ["list_id", "group_id"]).join(filters.select("list_id", "filter_id", "size", "atoms", "anchor", "filter", "atom_ids"), ["list_id", "filter_id"]).join(named, "crit_id")
    if ranked is not None:
        rows = rows.join(F.broadcast(summary(ranked).select("list_id", "k", "descending")), "list_id")
    else:
        rows = rows.withColumns({"k": F.lit(0), "descending": F.lit(True)})
    rows = rows.withColumn("sql", render_sql(F.lit(entity), F.col("criterion"), F.col("agg"), F.col("filter"), F.col("k"), table, F.col("descending")))
    return rows.withColumn("qid", F.row_number().over(Window.partitionBy("list_id").orderBy("size", "sql")) - 1)


def render_sql(entity, criterion, agg, filter_, k, table: str = "base", descending=None):
    """The query's text, as a column."""
    where = F.when(filter_ != "", F.concat(F.lit(" WHERE "), filter_)).otherwise("")
    group = F.when(agg != "none", F.concat(F.lit(" GROUP BY "), entity)).otherwise("")
    way = F.lit("DESC") if descending is None else F.when(descending, "DESC").otherwise("ASC")
    return F.concat(F.lit("SELECT "), entity, F.lit(", "), criterion, F.lit(f" AS score FROM {table}"), where, group, F.lit(" ORDER BY score "), way, F.lit(", "), entity, F.lit(" LIMIT "), k.cast("string"))


def spec_of(row) -> Spec:
    """The query of a collected candidate row."""
    return Spec(tuple((a["attr"], a["val"]) for a in row["atoms"]), Criterion(row["agg"], row["a"], row["b"], row["op"]), row["descending"])


def to_df(base: DataFrame, entity: str, row, k: int) -> DataFrame:
    return run_spec(base, entity, spec_of(row), k)
