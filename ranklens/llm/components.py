"""Connected components of an edge table, by alternating star contractions.

Every round re-hangs each vertex on a smaller neighbour with joins and partial aggregates only; no vertex, edge or
component ever comes to the driver but two checksums a round. Rounds grow with the logarithm of the longest path.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranklens.llm.common import shared_root


def _checksum(edges: DataFrame) -> tuple:
    row = edges.agg(F.count("*"), F.bit_xor(F.xxhash64("a", "b")), F.bit_xor(F.xxhash64("b", "a", F.lit(7)))).first()
    return tuple(row)


def _hang(pairs: DataFrame, strict: bool) -> DataFrame:
    """pairs(u, v): each v hangs on the least of u's closed neighbourhood; strict: only those above u."""
    least = pairs.groupBy("u").agg(F.min("v").alias("least")).select("u", F.least("u", "least").alias("m"))
    met = pairs.join(least, "u")
    if strict:
        return met.where("v > u").select(F.col("v").alias("a"), F.col("m").alias("b"))
    return met.select(F.col("v").alias("a"), F.col("m").alias("b")).union(least.select("u", "m"))


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """edges(a long, b long) -> (node, root): root is the least node reachable. Nulls, loops and repeats are ignored;
    vertices without an edge to another don't appear."""
    shared_root(edges.sparkSession)
    stars = edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct().checkpoint()
    before = _checksum(stars)
    for _ in range(max_rounds):
        if not before[0]:
            break
        both = stars.select(F.col("a").alias("u"), F.col("b").alias("v")).union(stars.select("b", "a"))
        large = _hang(both, True).distinct()
        down = large.select(F.col("a").alias("u"), F.col("b").alias("v"))
        stars = _hang(down, False).where("a <> b").distinct().checkpoint()
        now = _checksum(stars)
        if now == before:
            break
        before = now
    else:
        raise RuntimeError("components did not settle")
    pairs = stars.select(F.col("a").alias("node"), F.col("b").alias("root"))
    return pairs.union(stars.select("b", "b").distinct())
