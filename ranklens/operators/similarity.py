"""How close a result is to a list: Jaccard, footrule, Kendall, L1/L2 and earth mover's distance.

Frames: list and result have id, rank, entity, score; functions return one row for each id."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def _both(want: DataFrame, got: DataFrame) -> DataFrame:
    w = want.select("id", "entity", F.col("rank").alias("rw"), F.col("score").alias("sw"))
    g = got.select("id", "entity", F.col("rank").alias("rg"), F.col("score").alias("sg"))
    return w.join(g, ["id", "entity"], "full_outer")


def jaccard(want: DataFrame, got: DataFrame, column: str = "entity") -> DataFrame:
    sets = lambda df, n: df.groupBy("id").agg(F.collect_set(column).alias(n))
    met = sets(want, "a").join(sets(got, "b"), "id", "full_outer")
    a, b = (F.coalesce(c, F.array().cast("array<string>" if column == "entity" else "array<double>")) for c in ("a", "b"))
    return met.select("id", F.when(F.size(F.array_union(a, b)) == 0, 1.0).otherwise(F.size(F.array_intersect(a, b)) / F.size(F.array_union(a, b))).alias("jaccard"))


def footrule(want: DataFrame, got: DataFrame) -> DataFrame:
    """Sum of rank differences; an entity that a list lacks has the rank after its last."""
    met = _both(want, got)
    met = met.withColumn("kw", F.max("rw").over(Window.partitionBy("id"))).withColumn("kg", F.max("rg").over(Window.partitionBy("id")))
    return met.groupBy("id").agg(F.sum(F.abs(F.coalesce("rw", F.col("kw") + 1) - F.coalesce("rg", F.col("kg") + 1))).alias("footrule"))


def kendall(want: DataFrame, got: DataFrame, p: float = 0.5) -> DataFrame:
    """Pairs that the lists order differently; p for pairs that only one list has, both of them, and the other neither.

    Lists are short (k entities), so the pairs of a list are k squared at most."""
    met = _both(want, got).select("id", "entity", "rw", "rg")
    a, b = met.alias("a"), met.alias("b")
    pairs = a.join(b, "id").where(F.col("a.entity") < F.col("b.entity"))
    c = {n: F.col(n) for n in ("a.rw", "a.rg", "b.rw", "b.rg")}
    in_w, in_g = c["a.rw"].isNotNull() & c["b.rw"].isNotNull(), c["a.rg"].isNotNull() & c["b.rg"].isNotNull()
    both = F.when((c["a.rw"] - c["b.rw"]) * (c["a.rg"] - c["b.rg"]) < 0, 1.0).otherwise(0.0)
    # One list has both; the other has just one of them, which there is ahead of the one it lacks.
    w_only = F.when(c["a.rg"].isNotNull(), F.when(c["a.rw"] > c["b.rw"], 1.0).otherwise(0.0)).when(c["b.rg"].isNotNull(), F.when(c["b.rw"] > c["a.rw"], 1.0).otherwise(0.0)).otherwise(F.lit(float(p)))
    g_only = F.when(c["a.rw"].isNotNull(), F.when(c["a.rg"] > c["b.rg"], 1.0).otherwise(0.0)).when(c["b.rw"].isNotNull(), F.when(c["b.rg"] > c["a.rg"], 1.0).otherwise(0.0)).otherwise(F.lit(float(p)))
    cost = F.when(in_w & in_g, both).when(in_w, w_only).when(in_g, g_only).otherwise(1.0)
    every = want.select("id").union(got.select("id")).distinct()
    return every.join(pairs.groupBy("id").agg(F.sum(cost).alias("kendall")), "id", "left").select("id", F.coalesce("kendall", F.lit(0.0)).alias("kendall"))


def l1_l2(want: DataFrame, got: DataFrame, by: str = "entity") -> DataFrame:
    """Distances of scores, entity by entity or rank by rank; what is missing counts as 0."""
    if by == "entity":
        met = _both(want, got)
    else:
        met = want.select("id", "rank", F.col("score").alias("sw")).join(got.select("id", "rank", F.col("score").alias("sg")), ["id", "rank"], "full_outer")
    d = F.abs(F.coalesce("sw", F.lit(0.0)) - F.coalesce("sg", F.lit(0.0)))
    return met.groupBy("id").agg(F.sum(d).alias("l1"), F.sqrt(F.sum(d * d)).alias("l2"))


def emd_1d(a: DataFrame, b: DataFrame) -> DataFrame:
    """Histograms (id, cell, freq) of equal cells -> id, emd in cells: the area between the cumulative shares."""
    met = a.select("id", "cell", F.col("freq").alias("fa")).join(b.select("id", "cell", F.col("freq").alias("fb")), ["id", "cell"], "full_outer")
    w, upto = Window.partitionBy("id"), Window.partitionBy("id").orderBy("cell")
    ca = F.sum(F.coalesce("fa", F.lit(0))).over(upto) / F.sum("fa").over(w)
    cb = F.sum(F.coalesce("fb", F.lit(0))).over(upto) / F.sum("fb").over(w)
    gap = F.coalesce(F.lead("cell").over(upto) - F.col("cell"), F.lit(0))
    return met.select("id", (F.abs(ca - cb) * gap).alias("g")).groupBy("id").agg(F.sum("g").alias("emd"))
