"""Baselines and ablations that the methods are compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranklens.operators import filters as flt
from ranklens.operators.ranking import criteria_frame
from ranklens.operators.validate import run_batch
from ranklens.sources.ranked import Criterion
from ranklens.sources.relations import RelationProfile


def every_filter(base: DataFrame, profile: RelationProfile, max_size: int) -> DataFrame:
    """All conjunctions of values that occur together in base: one pseudo-list over the whole relation."""
    whole = base.select("*", F.lit("ALL").alias("list_id"), F.lit(0).alias("epos"), F.lit(1).alias("m"))
    return flt.mine_filters(whole, profile, "all", max_size, plan="expand")


def enumerate_all(base: DataFrame, ranked: DataFrame, profile: RelationProfile, crits: list[Criterion], max_size: int = 2) -> DataFrame:
    """Exhaustive search: every occurring conjunction with every criterion, run on base. -> the valid ones."""
    found = every_filter(base, profile, max_size).drop("list_id")
    lists = ranked.select("list_id").distinct()
    cands = found.crossJoin(F.broadcast(lists)).crossJoin(F.broadcast(criteria_frame(base.sparkSession, crits)))
    cands = cands.withColumn("qid", (F.col("filter_id") * len(crits) + F.col("crit_id")).cast("int"))
    verdict = run_batch(base, profile, cands, ranked, crits)
    return cands.join(verdict.where("valid").select("list_id", "qid"), ["list_id", "qid"]).select("list_id", "filter", "criterion", "size")


def support_apriori(support: DataFrame, profile: RelationProfile, max_size: int = 3) -> DataFrame:
    """list_id, atom_ids, rows, covered: conjunctions of at least m rows (frequency), whatever entities they hit."""
    atoms = flt.atomic_filters(support, profile, "none")
    rows = flt.atom_rows(support, profile, atoms)
    return flt._summary(flt.expand_rows(rows, max_size)).where("rows >= m")


def fp_growth(support: DataFrame, profile: RelationProfile, min_rows: int):
    """The same by the library's frequent-pattern miner."""
    from pyspark.ml.fpm import FPGrowth

    baskets = support.select(F.array(*[F.concat(F.lit(f"{c}="), F.col(c).cast("string")) for c in profile.predicates]).alias("items"))
    n = baskets.count()
    return FPGrowth(itemsCol="items", minSupport=max(min_rows / max(n, 1), 1e-12)).fit(baskets).freqItemsets


def ungrouped(filters: DataFrame) -> DataFrame:
    """Each filter as a group of its own (no sharing of footprints)."""
    return filters.select("list_id", F.array("filter_id").alias("filter_ids"), F.col("filter_id").alias("rep_filter"), "rows", F.col("size").alias("min_size"), F.col("filter_id").alias("group_id"))
