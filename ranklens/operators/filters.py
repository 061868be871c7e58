"""Candidate filters: conjunctions of column = constant that every (or enough of the) listed entities satisfies.

All functions serve many lists at once, keyed by list_id. A filter is the ascending array of its atoms' numbers.
"""

from __future__ import annotations

import logging
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ranklens.operators.uncertainty import coverage_for, coverage_theory
from ranklens.sources.relations import RelationProfile
from ranklens.sources.session import cut

#: Rows that the one-shuffle plan may make before the level-wise plan is taken.
EXPAND_BUDGET = 20_000_000


def need(m: Column, coverage: float | str | Column, rate: float = 1.0, p_seen: float = 1.0, of: int = 10) -> Column:
    """How many of m entities a filter has to hit; the share may be a column of list_id."""
    if isinstance(coverage, Column):
        return F.greatest(F.lit(1), F.ceil(F.round(m * coverage, 9)))
    if coverage == "all":
        return m
    if coverage == "none":
        return F.lit(1)
    if coverage == "majority":
        return F.floor(m / 2) + 1
    share = coverage_for(rate) if coverage == "schedule" else coverage_theory(p_seen, of) if coverage == "theory" else float(coverage)
    return F.greatest(F.lit(1), F.ceil(F.round(m * F.lit(share), 9)))


def long_form(support: DataFrame, profile: RelationProfile) -> DataFrame:
    """list_id, m, epos, tid, attr, val: one row for each predicate column of each support row; nulls have no atoms."""
    cols = [F.col(c).cast("string").alias(c) for c in profile.predicates]
    slim = support.select("list_id", "m", "epos", F.col(profile.tid).alias("tid"), *cols)
    return slim.unpivot(["list_id", "m", "epos", "tid"], list(profile.predicates), "attr", "val").where("val is not null")


def atomic_filters(support: DataFrame, profile: RelationProfile, coverage: float | str | Column = "all", **how) -> DataFrame:
    """list_id, m, atom_id, attr, val, covered, rows. Uncovering atoms go right after their one aggregate."""
    found = long_form(support, profile).groupBy("list_id", "attr", "val").agg(F.max("m").alias("m"), F.count_distinct("epos").alias("covered"), F.count("*").alias("rows"))
    kept = found.where(F.col("covered") >= need(F.col("m"), coverage, **how))
    return kept.withColumn("atom_id", F.row_number().over(Window.partitionBy("list_id").orderBy("attr", "val")) - 1)


def atom_rows(support: DataFrame, profile: RelationProfile, atoms: DataFrame) -> DataFrame:
    """list_id, m, epos, tid, atoms: the surviving atoms of each support row, ascending."""
    hit = long_form(support, profile).join(F.broadcast(atoms.select("list_id", "attr", "val", "atom_id")), ["list_id", "attr", "val"])
    return hit.groupBy("list_id", "m", "epos", "tid").agg(F.sort_array(F.collect_list("atom_id")).alias("atoms"))


def _longer(atoms: str, shorter: str) -> Column:
    """Each subset with one more, later atom."""
    return F.flatten(F.transform(shorter, lambda s: F.transform(F.filter(atoms, lambda a: a > F.element_at(s, -1)), lambda a: F.concat(s, F.array(a)))))


def _summary(rows: DataFrame) -> DataFrame:
    return rows.groupBy("list_id", "atom_ids").agg(
        F.max("m").alias("m"),
        F.count_distinct("epos").alias("covered"),
        F.count("*").alias("rows"),
        F.bit_xor(F.xxhash64("tid")).alias("sig1"),
        F.bit_xor(F.xxhash64("tid", F.lit(17))).alias("sig2"),
    )


def expand_rows(rows: DataFrame, max_size: int) -> DataFrame:
    """Each row once for every non-empty subset of its ascending atoms, of at most max_size."""
    out = rows.select("list_id", "m", "epos", "tid", "atoms", F.transform("atoms", lambda a: F.array(a)).alias("s1"))
    for size in range(2, max_size + 1):
        out = out.withColumn(f"s{size}", _longer("atoms", f"s{size - 1}"))
    every = F.concat(*[F.col(f"s{i}") for i in range(1, max_size + 1)])
    return out.select("list_id", "m", "epos", "tid", F.explode(every).alias("atom_ids"))


def mine_filters(support: DataFrame, profile: RelationProfile, coverage: float | str | Column = "all", max_size: int = 3, plan: str = "auto", prune: str = "prefix", include_empty: bool = False, max_filters: int | None = None, **how) -> DataFrame:
    """list_id, filter_id, atom_ids, size, covered, rows, sig1, sig2, filter (text), atoms, anchor (its rarest atom on the support): all covering conjunctions up to max_size.

    plan 'expand': subsets of each row's surviving atoms, one shuffle. 'levels': one atom more a level, only from
    survivors. 'bitmap': tuples as bitmaps, intersected with bit operations."""
    atoms = cut(atomic_filters(support, profile, coverage, **how))
    rows = cut(atom_rows(support, profile, atoms))
    if plan == "auto":
        plan = "expand"
        most = rows.agg(F.sum(F.pow(F.size("atoms"), max_size))).first()[0] or 0
        if most > EXPAND_BUDGET:
            plan = "levels"
    ok = F.col("covered") >= need(F.col("m"), coverage, **how)
    if plan == "expand":
        found = _summary(expand_rows(rows, max_size)).where(ok)
    elif plan == "levels":
        found = _levels(rows, ok, max_size, prune)
    else:
        found = _bitmaps(rows, ok, max_size)
    found = found.withColumn("size", F.size("atom_ids"))
    if include_empty:
        none = support.groupBy("list_id").agg(F.max("m").alias("m"), F.count_distinct("epos").alias("covered"), F.count("*").alias("rows"), F.bit_xor(F.xxhash64(profile.tid)).alias("sig1"), F.bit_xor(F.xxhash64(profile.tid, F.lit(17))).alias("sig2"))
        found = found.unionByName(none.withColumn("atom_ids", F.array().cast("array<int>")).withColumn("size", F.lit(0)))
    text = F.concat_ws(" = ", "attr", F.concat(F.lit("'"), F.replace(F.col("val"), F.lit("'"), F.lit("''")), F.lit("'")))
    names = atoms.groupBy("list_id").agg(F.map_from_entries(F.collect_list(F.struct("atom_id", F.struct("rows", "attr", "val", text.alias("text"))))).alias("names"))
    named = found.join(F.broadcast(names), "list_id", "left").withColumn("_a", F.transform("atom_ids", lambda i: F.col("names")[i]))
    named = named.withColumn("filter", F.array_join(F.transform("_a", lambda a: a["text"]), " AND "))
    rarest = F.array_min(F.transform("_a", lambda a: F.struct(a["rows"], a["attr"], a["val"])))
    named = named.withColumn("anchor", F.when(F.size("_a") > 0, F.struct(rarest["attr"].alias("attr"), rarest["val"].alias("val"))))
    named = named.withColumn("atoms", F.transform("_a", lambda a: F.struct(a["attr"].alias("attr"), a["val"].alias("val")))).drop("_a", "names")
    order = Window.partitionBy("list_id").orderBy("size", "filter")
    numbered = named.withColumn("filter_id", F.row_number().over(order) - 1)
    if not max_filters:
        return numbered
    numbered = cut(numbered)
    over = numbered.where(F.col("filter_id") >= max_filters).count()
    if over:
        logging.getLogger(__name__).warning("max_filters = %d leaves out %d filters", max_filters, over)
    return numbered.where(F.col("filter_id") < max_filters)


def _levels(rows: DataFrame, ok: Column, max_size: int, prune: str) -> DataFrame:
    flat = rows.select("list_id", "m", "epos", "tid", F.explode("atoms").alias("atom"))
    members = flat.select("list_id", "m", "epos", "tid", F.array("atom").alias("atom_ids"))
    found = cut(_summary(members).where(ok))
    levels = [found]
    for size in range(2, max_size + 1):
        next_atom = flat.select("list_id", "tid", "atom")
        grown = members.join(next_atom, ["list_id", "tid"]).where(F.col("atom") > F.element_at("atom_ids", -1))
        grown = grown.select("list_id", "m", "epos", "tid", F.concat("atom_ids", F.array("atom")).alias("atom_ids"))
        if prune == "all_subsets" and size > 2:
            for drop in range(size - 1):
                part = F.concat(F.slice("atom_ids", 1, drop), F.slice("atom_ids", drop + 2, size))
                grown = grown.withColumn("_p", part).join(found.select("list_id", F.col("atom_ids").alias("_p")), ["list_id", "_p"], "left_semi").drop("_p")
        grown = cut(grown)
        found = cut(_summary(grown).where(ok))
        if found.isEmpty():
            break
        levels.append(found)
        members = grown.join(F.broadcast(found.select("list_id", "atom_ids")), ["list_id", "atom_ids"], "left_semi")
    return reduce(DataFrame.unionByName, levels)


def _bitmaps(rows: DataFrame, ok: Column, max_size: int) -> DataFrame:
    """Each atom's tuples as bitmaps of 4 KB blocks over dense numbers within the list's support."""
    number = rows.withColumn("t", F.row_number().over(Window.partitionBy("list_id").orderBy("epos", "tid")))
    flat = number.select("list_id", "m", "epos", "tid", "t", F.explode("atoms").alias("atom"))
    bucket, place = F.bitmap_bucket_number("t"), F.bitmap_bit_position("t")
    maps = flat.groupBy("list_id", bucket.alias("bucket"), F.col("atom")).agg(F.bitmap_construct_agg(place).alias("bits"))
    level = maps.select("list_id", "bucket", F.array("atom").alias("atom_ids"), F.col("bits"))
    all_levels = level
    for _ in range(1, max_size):
        met = level.join(maps.select("list_id", "bucket", "atom", F.col("bits").alias("more")), ["list_id", "bucket"]).where(F.col("atom") > F.element_at("atom_ids", -1))
        both = met.select("list_id", "bucket", F.concat("atom_ids", F.array("atom")).alias("atom_ids"), F.array("bits", "more").alias("pair"))
        level = both.select("list_id", "bucket", "atom_ids", F.explode("pair").alias("bits")).groupBy("list_id", "bucket", "atom_ids").agg(F.bitmap_and_agg("bits").alias("bits")).where(F.bitmap_count("bits") > 0)
        all_levels = all_levels.union(level)
    sizes = all_levels.groupBy("list_id", "atom_ids").agg(F.sum(F.bitmap_count("bits")).alias("_n")).where("_n > 0")
    # Coverage and signatures come from the rows that the surviving sets select.
    return _summary(expand_rows(rows, max_size).join(sizes.select("list_id", "atom_ids"), ["list_id", "atom_ids"], "left_semi")).where(ok)


def filter_rows(support: DataFrame, profile: RelationProfile, filters: DataFrame, max_size: int = 3) -> DataFrame:
    """list_id, filter_id, epos, tid: the support rows that each given filter selects."""
    exploded = filters.select("list_id", "filter_id", "size", F.explode_outer("atoms").alias("a"))
    atoms = exploded.where("a is not null").select("list_id", F.col("a.attr").alias("attr"), F.col("a.val").alias("val"), "filter_id", "size")
    hits = long_form(support, profile).join(F.broadcast(atoms), ["list_id", "attr", "val"])
    full = hits.groupBy("list_id", "filter_id", "epos", "tid").agg(F.count("*").alias("n"), F.max("size").alias("size")).where("n = size").drop("n", "size")
    empty = filters.where("size = 0").select("list_id", "filter_id")
    return full.unionByName(support.select("list_id", "epos", F.col(profile.tid).alias("tid")).join(F.broadcast(empty), "list_id").select("list_id", "filter_id", "epos", "tid"))


def group_footprints(filters: DataFrame) -> DataFrame:
    """list_id, group_id, filter_ids, rep_filter, rows, min_size: filters that select the same support rows."""
    groups = filters.groupBy("list_id", "rows", "sig1", "sig2").agg(F.sort_array(F.collect_list("filter_id")).alias("filter_ids"), F.min("filter_id").alias("rep_filter"), F.min("size").alias("min_size"))
    return groups.withColumn("group_id", F.row_number().over(Window.partitionBy("list_id").orderBy("rep_filter")) - 1)


def to_column(atoms: list[tuple[str, str]]) -> Column:
    return reduce(lambda a, b: a & b, [F.col(c) == F.lit(v) for c, v in atoms], F.lit(True))


def bitmap_coverage(support: DataFrame, profile: RelationProfile) -> DataFrame:
    """list_id, attr, val, covered: coverage as the population count of OR-ed entity bits (lists of at most 63 entities)."""
    bit = F.expr("shiftleft(1L, epos)")
    return long_form(support, profile).groupBy("list_id", "attr", "val").agg(F.bit_count(F.bit_or(bit)).alias("covered"))
