"""Ranking criteria: which aggregate of which measure orders the list."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ranklens.operators.filters import filter_rows
from ranklens.sources.ranked import Criterion, entities, summary
from ranklens.sources.relations import RelationProfile
from ranklens.sources.session import literal

REL_TOL = 1e-9
#: Search order: (criterion type, techniques from cheap to costly).
SEARCH_ORDER = [("max", ("top", "histogram", "support")), ("avg", ("support",)), ("sum", ("support",)), ("sum+", ("support",)), ("sum*", ("support",)), ("none", ("top", "histogram", "support"))]
PAIRS_AT_ONCE = 32


def criteria(measures: tuple[str, ...], kinds: tuple[str, ...] = ("max", "avg", "sum", "sum+", "sum*", "none")) -> list[Criterion]:
    out: list[Criterion] = []
    for kind in kinds:
        if kind == "count":
            out.append(Criterion("count"))
        elif len(kind) > 3 and kind[:3] == "sum":
            out += [Criterion("sum", a, b, kind[3]) for a, b in combinations(measures, 2)]
        else:
            out += [Criterion(kind, a) for a in measures]
    return out


def kind_of(c: Criterion) -> str:
    return c.agg + c.op


def may_match(c: Criterion, row, stats: dict) -> bool:
    """The cheap rejects for one criterion and one list's summary (lo, hi, distinct_scores), on column statistics: the
    range and enough values for max, min and none; the range for avg; for sums over columns without negative values that
    no score is below the least one (pairs: sum or product of the least ones). ndv may be approximate, so it has slack."""
    slack = REL_TOL * max(1.0, abs(row["lo"]), abs(row["hi"]))
    s, t = stats.get(c.a), stats.get(c.b)
    if c.agg in ("max", "min", "none", "avg") and not c.b and s is not None:
        inside = row["lo"] >= s["min_value"] - slack and row["hi"] <= s["max_value"] + slack
        return inside and (c.agg == "avg" or row["distinct_scores"] <= 1.2 * s["ndv"] + 1)
    if c.agg == "sum" and c.op != "-" and s is not None and s["min_value"] >= 0 and (t is None or t["min_value"] >= 0):
        least = s["min_value"] if t is None else s["min_value"] + t["min_value"] if c.op == "+" else s["min_value"] * t["min_value"]
        return row["lo"] >= least - slack
    return True


def near(a: Column, b: Column) -> Column:
    return F.abs(a - b) <= F.lit(REL_TOL) * F.greatest(F.lit(1.0), F.abs(a), F.abs(b))


def admissible(stats: DataFrame, ranked: DataFrame, agg: str = "max", strict: bool = False) -> DataFrame:
    """list_id, measure, in_range, enough_values, admissible: cheap rejects on column statistics.

    Which checks are sound depends on the aggregate: all for max and none; the range for avg; for a sum only that no
    score is below the least value of a column without negative values. strict applies all of them always."""
    joined = F.broadcast(summary(ranked)).crossJoin(F.broadcast(stats))
    above, below = F.col("lo") >= F.col("min_value"), F.col("hi") <= F.col("max_value")
    in_range, enough = above & below, F.col("distinct_scores") <= F.col("ndv")
    if not strict:
        if agg.startswith("sum"):
            in_range, enough = (F.col("min_value") < 0) | above, F.lit(True)
        elif agg == "avg":
            enough = F.lit(True)
    return joined.select("list_id", "measure", in_range.alias("in_range"), enough.alias("enough_values"), (in_range & enough).alias("admissible"))


def match_top_entries(top: DataFrame, ranked: DataFrame, match_on: str = "entity", min_overlap: int = 1) -> DataFrame:
    """list_id, measure, overlap: how many of the list's entities (values, or both) a measure's top entries hold."""
    tops = top.select("measure", F.col("entity").alias("t_entity"), F.col("value").cast("double").alias("t_value"))
    cond = {"entity": F.col("entity") == F.col("t_entity"), "value": F.col("score") == F.col("t_value"), "pair": (F.col("entity") == F.col("t_entity")) & (F.col("score") == F.col("t_value"))}[match_on]
    what = {"entity": F.col("entity"), "value": F.col("score"), "pair": F.struct("entity", "score")}[match_on]
    met = tops.join(F.broadcast(ranked), cond)
    return met.groupBy("list_id", "measure").agg(F.count_distinct(what).alias("overlap")).where(F.col("overlap") >= min_overlap)


def by_overlap(matched: DataFrame) -> DataFrame:
    """Adds place: columns by falling overlap within a list, the order in which they are tried."""
    return matched.withColumn("place", F.row_number().over(Window.partitionBy("list_id").orderBy(F.desc("overlap"), "measure")))


def histogram_draws(hist: DataFrame, n_draws: int = 1000, seed: int | None = None) -> DataFrame:
    """measure, value: draws from each histogram by inverting its cumulative shares; without a seed at the midpoints of
    n_draws quantiles. Draws meet cells by a range join whose sides are fixed in size (draws x cells a measure)."""
    upto = F.sum("freq").over(Window.partitionBy("measure").orderBy("cell"))
    total = F.sum("freq").over(Window.partitionBy("measure"))
    cum = hist.withColumn("c1", upto / total).withColumn("c0", (upto - F.col("freq")) / total)
    draws = hist.sparkSession.range(n_draws)
    u = (F.col("id") + 0.5) / n_draws if seed is None else F.rand(seed)
    draws = draws.select(u.alias("u"))
    met = cum.join(F.broadcast(draws), (F.col("u") > F.col("c0")) & (F.col("u") <= F.col("c1")))
    return met.select("measure", (F.col("lo") + (F.col("hi") - F.col("lo")) * (F.col("u") - F.col("c0")) / (F.col("c1") - F.col("c0"))).alias("value"))


def rank_by_histogram(hist: DataFrame, ranked: DataFrame, n_draws: int = 1000, keep: float = 0.30, seed: int | None = None, distance: str = "l1") -> DataFrame:
    """list_id, measure, distance, place, kept: top-k of a column's draws against the list's scores."""
    drawn = histogram_draws(hist, n_draws, seed)
    best = drawn.withColumn("r", F.row_number().over(Window.partitionBy("measure").orderBy(F.desc("value"))))
    scores = ranked.withColumn("r", F.row_number().over(Window.partitionBy("list_id").orderBy(F.desc("score"))))
    met = best.join(F.broadcast(scores.select("list_id", "r", "score")), "r")
    if distance == "l1":
        dist = met.groupBy("list_id", "measure").agg(F.sum(F.abs(F.col("value") - F.col("score"))).alias("distance"))
    else:  # earth mover's distance of the list to all draws: mean gap between equal quantiles
        k = scores.groupBy("list_id").agg(F.max("r").alias("k"))
        n = best.withColumn("n", F.count("*").over(Window.partitionBy("measure")))
        at = n.crossJoin(F.broadcast(k)).withColumn("r2", F.floor((F.col("r") - 1) * F.col("k") / F.col("n")) + 1)
        dist = at.join(F.broadcast(scores.select("list_id", F.col("r").alias("r2"), "score")), ["list_id", "r2"]).groupBy("list_id", "measure").agg(F.avg(F.abs(F.col("value") - F.col("score"))).alias("distance"))
    order = Window.partitionBy("list_id").orderBy("distance", "measure")
    placed = dist.withColumn("place", F.row_number().over(order)).withColumn("of", F.count("*").over(Window.partitionBy("list_id")))
    return placed.withColumn("kept", F.col("place") <= F.greatest(F.lit(1), F.ceil(F.col("of") * keep))).drop("of")


def propose_columns(catalog: dict[str, DataFrame], ranked: DataFrame, agg: str = "max") -> DataFrame:
    """list_id, measure, technique: from top entries, else (lists without any) from histograms, among admissible ones."""
    fit = admissible(catalog["column_stats"], ranked, agg).where("admissible").select("list_id", "measure")
    if agg not in ("max", "none"):
        return fit.withColumn("technique", F.lit("support"))
    # Top entries and draws are the largest values; lists that rise are left to the support.
    falls = summary(ranked).where("descending").select("list_id")
    rising = fit.join(F.broadcast(falls), "list_id", "left_anti").withColumn("technique", F.lit("support"))
    ranked = ranked.join(F.broadcast(falls), "list_id", "left_semi")
    top = match_top_entries(catalog["top_entries"], ranked).join(fit, ["list_id", "measure"], "left_semi").select("list_id", "measure", F.lit("top").alias("technique"))
    rest = ranked.join(top, "list_id", "left_anti")
    hist = rank_by_histogram(catalog["histogram"], rest).where("kept").join(fit, ["list_id", "measure"], "left_semi")
    return top.union(hist.select("list_id", "measure", F.lit("histogram"))).union(rising)


def group_values(support: DataFrame, profile: RelationProfile, groups: DataFrame, filters: DataFrame, crits: list[Criterion]) -> DataFrame:
    """list_id, group_id, epos, crit_id, value, n: every criterion's value of each entity in each footprint group.

    One aggregate over the groups' representative rows computes the parts (max, sum, count and products of pairs); sums
    of a + b are put together from single sums."""
    reps = groups.select("list_id", "group_id", F.col("rep_filter").alias("filter_id"))
    chosen = filters.join(reps, ["list_id", "filter_id"]).withColumn("filter_id", F.col("group_id"))
    rows = filter_rows(support, profile, chosen).withColumnRenamed("filter_id", "group_id")
    measures = sorted({x for c in crits for x in (c.a, c.b) if x})
    slim = support.select("list_id", F.col(profile.tid).alias("tid"), *measures)
    met = rows.join(slim, ["list_id", "tid"])
    keys = ["list_id", "group_id", "epos"]
    grouped = [c for c in crits if c.agg != "none"]
    parts = [F.count("*").alias("n")]
    for m in sorted({c.a for c in grouped if c.a and not (c.op == "*")} | {c.b for c in grouped if c.op in ("+", "-")}):
        parts += [F.max(m).cast("double").alias(f"max_{m}"), F.min(m).cast("double").alias(f"min_{m}"), F.sum(m).alias(f"sum_{m}"), F.count(m).alias(f"cnt_{m}")]
    out = []
    base = met.groupBy(*keys).agg(*parts)

    def value(c: Criterion) -> Column:
        if c.agg == "count":
            return F.col("n").cast("double")
        if c.agg == "avg":
            return F.try_divide(F.col(f"sum_{c.a}").cast("double"), F.col(f"cnt_{c.a}"))
        if c.agg in ("max", "min"):
            return F.col(f"{c.agg}_{c.a}")
        if c.b:
            one, two = F.col(f"sum_{c.a}"), F.col(f"sum_{c.b}")
            return (one + two if c.op == "+" else one - two).cast("double")
        return F.col(f"sum_{c.a}").cast("double")

    plain = [(i, c) for i, c in enumerate(crits) if c.agg != "none" and c.op != "*"]
    if plain:
        pairs = F.array(*[F.struct(F.lit(i).alias("crit_id"), value(c).alias("value")) for i, c in plain])
        out.append(base.select(*keys, "n", F.explode(pairs).alias("v")).select(*keys, "v.crit_id", "v.value", "n"))
    products = [(i, c) for i, c in enumerate(crits) if c.op == "*" and c.agg != "none"]
    for at in range(0, len(products), PAIRS_AT_ONCE):
        part = products[at : at + PAIRS_AT_ONCE]
        sums = met.groupBy(*keys).agg(F.count("*").alias("n"), *[c.aggregate().alias(f"p{i}") for i, c in part])
        pairs = F.array(*[F.struct(F.lit(i).alias("crit_id"), F.col(f"p{i}").alias("value")) for i, _ in part])
        out.append(sums.select(*keys, "n", F.explode(pairs).alias("v")).select(*keys, "v.crit_id", "v.value", "n"))
    if not out:
        return met.sparkSession.createDataFrame([], "list_id string, group_id int, epos int, crit_id int, value double, n long")
    result = out[0]
    for x in out[1:]:
        result = result.union(x)
    return result


def _row_distance(support: DataFrame, profile: RelationProfile, groups: DataFrame, filters: DataFrame, ranked: DataFrame, crits: list[Criterion], total: DataFrame) -> DataFrame:
    """list_id, group_id, crit_id, distance of criteria without aggregate: the group's first rows against the list, rank by rank."""
    met = _first_rows(support, profile, groups, filters, ranked, crits).join(F.broadcast(ranked), ["list_id", "rank"])
    dist = met.groupBy("list_id", "group_id", "crit_id").agg(F.sum(F.abs(F.col("value") - F.col("score")) - F.abs("score")).alias("d"))
    return dist.join(F.broadcast(total), "list_id").select("list_id", "group_id", "crit_id", (F.col("all") + F.col("d")).alias("distance"))


def _row_matches(support: DataFrame, profile: RelationProfile, groups: DataFrame, filters: DataFrame, ranked: DataFrame, crits: list[Criterion]) -> DataFrame:
    """Criteria without aggregate: the group's first k rows are the list's rows."""
    placed = _first_rows(support, profile, groups, filters, ranked, crits)
    hit = placed.join(F.broadcast(ranked), ["list_id", "rank"]).groupBy("list_id", "group_id", "crit_id").agg(F.count_if((F.col("got") == F.col("entity")) & near(F.col("value"), F.col("score"))).alias("hits"), F.max("k").alias("k"))
    return hit.where("hits = k").select("list_id", "group_id", "crit_id")


def _first_rows(support: DataFrame, profile: RelationProfile, groups: DataFrame, filters: DataFrame, ranked: DataFrame, crits: list[Criterion]) -> DataFrame:
    """list_id, group_id, crit_id, rank, got, value, k: the first k rows of each group by each criterion without aggregate."""
    plain = [(i, c) for i, c in enumerate(crits) if c.agg == "none"]
    reps = groups.select("list_id", "group_id", F.col("rep_filter").alias("filter_id"))
    rows = filter_rows(support, profile, filters.join(reps, ["list_id", "filter_id"]).withColumn("filter_id", F.col("group_id"))).withColumnRenamed("filter_id", "group_id")
    values = F.array(*[F.struct(F.lit(i).alias("crit_id"), c.row_value().cast("double").alias("value")) for i, c in plain])
    slim = support.select("list_id", F.col(profile.tid).alias("tid"), F.col(profile.entity).cast("string").alias("got"), values.alias("vs"))
    each = rows.join(slim, ["list_id", "tid"]).select("list_id", "group_id", "got", F.explode("vs").alias("v")).select("list_id", "group_id", "got", "v.*").where("value is not null")
    each = each.join(F.broadcast(summary(ranked).select("list_id", "k", "descending")), "list_id")
    first = F.when(F.col("descending"), -F.col("value")).otherwise(F.col("value"))
    return each.withColumn("rank", F.row_number().over(Window.partitionBy("list_id", "group_id", "crit_id").orderBy(first, "got"))).where("rank <= k")


def verify_on_support(support: DataFrame, profile: RelationProfile, groups: DataFrame, filters: DataFrame, ranked: DataFrame, crits: list[Criterion]) -> DataFrame:
    """list_id, group_id, crit_id: the criteria whose values in the group are exactly the list's scores."""
    found = []
    # A grouped query lists an entity once; other lists can only come from queries without aggregate.
    once = ranked.groupBy("list_id").agg(F.count("*").alias("k"), F.count_distinct("entity").alias("m")).where("k = m").select("list_id")
    if any(c.agg != "none" for c in crits):
        values = group_values(support, profile, groups, filters, crits)
        want = entities(ranked).join(ranked, ["list_id", "entity"]).join(once, "list_id", "left_semi").select("list_id", "epos", "m", "score")
        met = values.join(F.broadcast(want), ["list_id", "epos"])
        right = met.groupBy("list_id", "group_id", "crit_id").agg(F.count_if(near(F.col("value"), F.col("score"))).alias("hits"), F.max("m").alias("m"))
        found.append(right.where("hits = m").select("list_id", "group_id", "crit_id"))
    if any(c.agg == "none" for c in crits):
        found.append(_row_matches(support, profile, groups, filters, ranked, crits))
    return found[0] if len(found) == 1 else found[0].union(found[1])


def score_on_support(support: DataFrame, profile: RelationProfile, groups: DataFrame, filters: DataFrame, ranked: DataFrame, crits: list[Criterion], counts: DataFrame | None = None, variation: str = "sampled") -> DataFrame:
    """list_id, group_id, crit_id, distance: L1 between the list and a criterion's values on partial support.

    Entities without a row cost their whole score. With counts (total, seen, unseen), sums are scaled up."""
    from ranklens.operators.uncertainty import scale_factor

    total = ranked.groupBy("list_id").agg(F.sum(F.abs("score")).alias("all"))
    if any(c.agg == "none" for c in crits):
        grouped, plain = [c for c in crits if c.agg != "none"], _row_distance(support, profile, groups, filters, ranked, crits, total)
        if not grouped:
            return plain
        rest = score_on_support(support, profile, groups, filters, ranked, grouped, counts, variation)
        return rest.withColumn("crit_id", F.element_at(F.array(*[F.lit(crits.index(c)) for c in grouped]), F.col("crit_id") + 1)).union(plain)
    values = group_values(support, profile, groups, filters, crits)
    if counts is not None:
        sums = [i for i, c in enumerate(crits) if c.agg in ("sum", "count")]
        factor = F.when(F.col("crit_id").isin(sums), F.coalesce(scale_factor(variation), F.lit(1.0))).otherwise(1.0) if sums else F.lit(1.0)
        values = values.join(F.broadcast(counts), ["list_id", "epos"]).withColumn("value", F.col("value") * factor)
    want = entities(ranked).join(ranked, ["list_id", "entity"]).groupBy("list_id", "epos").agg(F.max("score").alias("score"))
    met = values.join(F.broadcast(want), ["list_id", "epos"])
    dist = met.groupBy("list_id", "group_id", "crit_id").agg(F.sum(F.coalesce(F.abs(F.col("value") - F.col("score")) - F.abs("score"), F.lit(0.0))).alias("d"))
    return dist.join(F.broadcast(total), "list_id").select("list_id", "group_id", "crit_id", (F.col("all") + F.col("d")).alias("distance"))


def surviving_groups(groups: DataFrame, matches: DataFrame) -> DataFrame:
    return groups.join(matches.select("list_id", "group_id").distinct(), ["list_id", "group_id"], "left_semi")


def pair_sums_by_join(sums: DataFrame, ranked_scores: DataFrame) -> DataFrame:
    """Pairs a < b with sum(a) + sum(b) = score for all entities, by an equi-join on what the other measure must sum to.

    sums(list_id, group_id, epos, measure, total decimal); ranked_scores(list_id, epos, score decimal, m)."""
    left = sums.join(F.broadcast(ranked_scores), ["list_id", "epos"]).select("list_id", "group_id", "epos", "m", F.col("measure").alias("a"), (F.col("score") - F.col("total")).cast("decimal(28,2)").alias("rest"))
    right = sums.select("list_id", "group_id", "epos", F.col("measure").alias("b"), F.col("total").cast("decimal(28,2)").alias("rest"))
    met = left.join(right, ["list_id", "group_id", "epos", "rest"]).where("a < b")
    return met.groupBy("list_id", "group_id", "a", "b").agg(F.count("*").alias("hits"), F.max("m").alias("m")).where("hits = m").select("list_id", "group_id", "a", "b")


def criteria_frame(spark: SparkSession, crits: list[Criterion]) -> DataFrame:
    return literal(spark, [(i, c.agg, c.a, c.b, c.op, c.text) for i, c in enumerate(crits)], "crit_id int, agg string, a string, b string, op string, criterion string")
