"""Probabilities for samples and changed tables: risk of filters, scaled sums, suitability, inclusion."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Share of a sample -> share of entities that a filter has to hit.
SCHEDULE = {0.05: 0.5, 0.10: 0.6, 0.20: 0.7, 0.30: 0.8, 1.0: 1.0}


def coverage_for(rate: float) -> float:
    """The schedule at a sampling rate, linear in between."""
    points = sorted(SCHEDULE.items())
    if rate <= points[0][0]:
        return points[0][1]
    for (x0, y0), (x1, y1) in zip(points, points[1:], strict=False):
        if rate <= x1:
            return y0 + (y1 - y0) * (rate - x0) / (x1 - x0)
    return 1.0


def log_choose(n: int, k: int) -> float:
    return math.lgamma(n + 1) - math.lgamma(k + 1) - math.lgamma(n - k + 1) if 0 <= k <= n else -math.inf


def hypergeom_pmf(K: int, N: int, n: int, k: int) -> float:
    """Chance of k of the K matching rows among n drawn of N."""
    if k < max(0, n - (N - K)) or k > min(K, n):
        return 0.0
    return math.exp(log_choose(K, k) + log_choose(N - K, n - k) - log_choose(N, n))


def p_at_least_one(K: int, N: int, n: int) -> float:
    return 1.0 - hypergeom_pmf(K, N, n, 0)


def p_all(K: int, N: int, n: int, m: int) -> float:
    """All of m such entities have a matching row drawn."""
    return p_at_least_one(K, N, n) ** m


def coverage_theory(p_seen: float, m: int = 10, sure: float = 0.95) -> float:
    """The largest share of m entities that is hit with probability `sure` when each is with p_seen."""
    tail, best = 1.0, 0
    for j in range(1, m + 1):
        tail -= math.comb(m, j - 1) * p_seen ** (j - 1) * (1 - p_seen) ** (m - j + 1)
        if tail >= sure:
            best = j
    return best / m


def p_tuple(distinct: list[int]) -> float:
    """A random row satisfies atoms on columns of these distinct counts."""
    return math.exp(-math.fsum(math.log(d) for d in distinct))


def p_miss(p: float, unseen: int) -> float:
    """None of the unseen rows satisfies the filter."""
    return math.exp(unseen * math.log1p(-p)) if p < 1 else float(unseen == 0)


def combine_risk(misses: list[float]) -> float:
    out = 1.0
    for w in misses:
        out *= 1 - w
    return 1 - out if misses else 0.0


def entity_counts(full: DataFrame, partial: DataFrame) -> DataFrame:
    """list_id, epos, total, seen, unseen: from full counts (list_id, epos, total) and the rows at hand."""
    seen = partial.groupBy("list_id", "epos").agg(F.count("*").alias("seen"))
    return full.join(seen, ["list_id", "epos"], "left").select("list_id", "epos", "total", F.coalesce("seen", F.lit(0)).alias("seen")).withColumn("unseen", F.col("total") - F.col("seen"))


def filter_risk(filters: DataFrame, covered: DataFrame, cards: DataFrame, counts: DataFrame, frequencies: DataFrame | None = None) -> DataFrame:
    """list_id, filter_id, p_tuple, risk.

    filters(list_id, filter_id, atoms); covered(list_id, filter_id, epos); cards(attr, ndv); counts as of
    entity_counts. frequencies(attr, val, share) replace the uniform guess 1/ndv where given."""
    atoms = filters.select("list_id", "filter_id", F.explode("atoms").alias("a")).select("list_id", "filter_id", "a.attr", "a.val")
    if frequencies is None:
        chance = atoms.join(F.broadcast(cards), "attr").withColumn("p", 1 / F.col("ndv"))
    else:
        chance = atoms.join(frequencies, ["attr", "val"], "left").withColumn("p", F.coalesce("share", F.lit(1e-12)))
    p = chance.groupBy("list_id", "filter_id").agg(F.exp(F.sum(F.log("p"))).alias("p_tuple"))
    p = filters.select("list_id", "filter_id").join(p, ["list_id", "filter_id"], "left").withColumn("p_tuple", F.coalesce("p_tuple", F.lit(1.0)))
    open_ = p.join(F.broadcast(counts), "list_id").join(covered.select("list_id", "filter_id", "epos").distinct(), ["list_id", "filter_id", "epos"], "left_anti")
    miss = F.when(F.col("p_tuple") >= 1, F.when(F.col("unseen") == 0, 1.0).otherwise(0.0)).otherwise(F.exp(F.col("unseen") * F.log1p(-F.col("p_tuple"))))
    risk = open_.withColumn("w", miss).groupBy("list_id", "filter_id").agg(F.when(F.max("w") >= 1, 1.0).otherwise(1 - F.exp(F.sum(F.log1p(-F.when(F.col("w") < 1, F.col("w")).otherwise(0.0))))).alias("risk"))
    return p.join(risk, ["list_id", "filter_id"], "left").withColumn("risk", F.coalesce("risk", F.lit(0.0)))


def scale_factor(variation: str = "sampled"):
    """What a sum over the rows at hand is multiplied by: total rows over intact rows ('sampled': rows at hand are what
    was drawn; 'modified': changed rows are still among those at hand)."""
    if variation == "sampled":
        return F.try_divide(F.col("total").cast("double"), F.col("total") - F.col("unseen"))
    return F.try_divide(F.col("seen").cast("double"), F.col("seen") - F.col("unseen"))


def suitability(cands: DataFrame, order: str = "suitability", scope: str = "list") -> DataFrame:
    """Adds nd (distance over the largest), suitability and position (1 first) to rows (list_id, qid, risk, distance,
    size, sql)."""
    by = ["list_id"] if scope == "list" else ["list_id", "group_id"]
    far = F.round("distance", 6)  # what sums of doubles leave beside an exact match is no distance
    most = F.max(far).over(Window.partitionBy(*by))
    out = cands.withColumn("nd", F.when(most > 0, far / most).otherwise(0.0))
    out = out.withColumn("suitability", (1 - F.col("risk")) * (1 - F.col("nd")))
    # Rounded, so that sums in another order of rows can't part what is equal.
    by = lambda c: F.round(c, 9)
    first = {"suitability": [by("suitability").desc()], "risk": [by("risk").asc()], "distance": [by("nd").asc()], "random": [F.md5("sql")]}[order]
    rank = Window.partitionBy("list_id").orderBy(*first, F.round("distance", 4), "size", "sql")
    return out.withColumn("position", F.row_number().over(rank))
