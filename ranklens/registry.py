"""Registered queries of the methods, variants, baselines and measures on the given tables, each with the SQL that gives
the same rows where SQL can. registry_ops, registry_study and registry_more add the operators around them, the sampling
study, and the workloads of full supports, other directions, partial matches and changed states."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ranklens.operators import baselines, catalog, measures, ranking, sampling, similarity, uncertainty, validate, variation
from ranklens.operators import filters as flt
from ranklens.operators import support as sup
from ranklens.oracles import BASE, Sql, agg_sql, spec_sql, workload
from ranklens.plans.candidates import assemble
from ranklens.plans.discover import Config, discover, search
from ranklens.plans.workloads import EVENT_WORKLOADS, WORKLOADS
from ranklens.sources.ranked import Criterion, Spec, make_list
from ranklens.sources.relations import EVENTS, SALES, events_wide, load, sales_base, sales_wide
from ranklens.sources.session import cut, literal

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def register(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def base_of(spark, sf_dir, name):
    return (events_wide(spark, sf_dir), EVENTS, EVENT_WORKLOADS[name]) if name in EVENT_WORKLOADS else (sales_base(spark, sf_dir), SALES, WORKLOADS[name])


def setting(spark, sf_dir, name, k):
    """base, profile, list, support of a workload."""
    base, profile, spec = base_of(spark, sf_dir, name)
    ranked = make_list(base, profile.entity, spec, k, name)
    return base, profile, ranked, cut(sup.fetch_support(base, ranked, profile))


def r4(c, name=None):
    return F.round(c if not isinstance(c, str) else F.col(c), 4).alias(name or c)


# --- base and lists

@register("base_profile", Sql().select("SELECT sum(n)::BIGINT AS rows, count(*)::BIGINT AS entities, round(avg(n), 4) AS mean_rows, max(n)::BIGINT AS max_rows, 15 AS text_columns, 9 AS numeric_columns FROM (SELECT c_name, count(*) AS n FROM base GROUP BY 1)"))
def _(spark, d):
    return measures.relation_profile(sales_wide(spark, d), SALES).withColumn("mean_rows", F.round("mean_rows", 4))


@register("sales_wide_rows", Sql().select("SELECT c_r_name, s_r_name, l_returnflag, count(*)::BIGINT AS n, sum(l_extendedprice)::DOUBLE AS total FROM base GROUP BY ALL"))
def _(spark, d):
    return sales_wide(spark, d).groupBy("c_r_name", "s_r_name", "l_returnflag").agg(F.count("*").alias("n"), F.sum("l_extendedprice").cast("double").alias("total"))


LISTS = {"max": ("WL1", 10), "avg": ("WL5", 10), "sum": ("WL7", 10), "sum_pair_add": ("WL4", 10), "sum_pair_mul": ("WL6", 10), "none": ("WL8", 10)}


def _list_query(name, k):
    def f(spark, d):
        base, profile, spec = base_of(spark, d, name)
        return make_list(base, profile.entity, spec, k).select("rank", "entity", r4("score"))

    return f


for _kind, (_wl, _k) in LISTS.items():
    register(f"ranked_list_{_kind}", workload(_wl, _k).select("SELECT rank::INT AS rank, entity, round(score, 4) AS score FROM L"))(_list_query(_wl, _k))

_ASC = Spec(WORKLOADS["WL2"].where, Criterion("min", "o_totalprice"), descending=False)


@register("ranked_list_asc", Sql(_ASC, 10).select("SELECT rank::INT AS rank, entity, round(score, 4) AS score FROM L"))
def _(spark, d):
    return make_list(sales_base(spark, d), "c_name", _ASC, 10).select("rank", "entity", r4("score"))


@register("query_selectivity", "WITH " + BASE + " " + " UNION ALL ".join(f"SELECT '{n}' AS workload, round(avg(({' AND '.join(f'{a} = ' + chr(39) + v + chr(39) for a, v in s.where)})::INT), 6) AS selectivity FROM base" for n, s in WORKLOADS.items()))
def _(spark, d):
    base = sales_base(spark, d)
    one = base.agg(*[F.avg(s.condition().cast("double")).alias(n) for n, s in WORKLOADS.items()]).withColumn("_", F.lit(1))
    return one.unpivot(["_"], list(WORKLOADS), "workload", "selectivity").select("workload", F.round("selectivity", 6).alias("selectivity"))


# --- support

_SUPPORT = "SELECT c_name AS entity, count(*)::BIGINT AS n, sum(l_extendedprice)::DOUBLE AS total FROM S GROUP BY 1"


@register("support_rows", workload("WL1", 10).select(_SUPPORT))
def _(spark, d):
    base, profile, ranked, support = setting(spark, d, "WL1", 10)
    return support.groupBy(F.col("c_name").alias("entity")).agg(F.count("*").alias("n"), F.sum("l_extendedprice").cast("double").alias("total"))


@register("support_inlist", workload("WL1", 10).select(_SUPPORT))
def _(spark, d):
    base, profile, spec = base_of(spark, d, "WL1")
    support = sup.fetch_support(base, make_list(base, "c_name", spec, 10), profile, "inlist")
    return support.groupBy(F.col("c_name").alias("entity")).agg(F.count("*").alias("n"), F.sum("l_extendedprice").cast("double").alias("total"))


@register("support_profile", workload("WL1", 10).select("SELECT sum(n)::BIGINT AS support_rows, min(n)::BIGINT AS min_rows, max(n)::BIGINT AS max_rows, round(avg(n), 4) AS mean_rows, round(10.0 / (SELECT count(DISTINCT c_name) FROM base), 6) AS expected_share FROM (SELECT epos, count(*) AS n FROM S GROUP BY 1)"))
def _(spark, d):
    base, profile, ranked, support = setting(spark, d, "WL1", 10)
    return sup.profile_support(support, base, ranked, "c_name").select("support_rows", "min_rows", "max_rows", r4("mean_rows"), F.round("expected_share", 6).alias("expected_share"))


# --- filters

@register("atomic_filters", workload("WL1", 10).mined(sizes=1).select("SELECT attr, val, covered::BIGINT AS covered, n::BIGINT AS rows FROM A"))
def _(spark, d):
    _, profile, _, support = setting(spark, d, "WL1", 10)
    return flt.atomic_filters(support, profile).select("attr", "val", "covered", "rows")


def _filter_query(name, k, sizes=None, plan="expand", max_size=3, coverage="all", **how):
    def f(spark, d):
        _, profile, _, support = setting(spark, d, name, k)
        out = flt.mine_filters(support, profile, coverage, max_size, plan, **how).select("filter", "size", "covered", "rows")
        return out.where(F.col("size").isin(sizes)) if sizes else out

    return f


_FL = "SELECT filter, size, covered::BIGINT AS covered, n::BIGINT AS rows FROM FL"
register("filters_size2", workload("WL1", 10).mined(sizes=2).select(_FL + " WHERE size = 2"))(_filter_query("WL1", 10, [2], max_size=2))
register("filters_size3", workload("WL1", 10).mined().select(_FL + " WHERE size = 3"))(_filter_query("WL1", 10, [3]))
register("filters_all_levels", workload("WL4", 5).mined().select(_FL))(_filter_query("WL4", 5))
register("filters_levelwise", workload("WL1", 5).mined().select(_FL))(_filter_query("WL1", 5, plan="levels", prune="all_subsets"))
register("filters_bitmap", workload("WL1", 10).mined().select(_FL))(_filter_query("WL1", 10, plan="bitmap"))
register("filters_relaxed_06", workload("WL1", 10).mined("ceil(round(max(m) * 0.6, 9))", 2).select(_FL))(_filter_query("WL1", 10, max_size=2, coverage=0.6))
register("filters_majority", workload("WL1", 10).mined("floor(max(m) / 2) + 1", 2).select(_FL))(_filter_query("WL1", 10, max_size=2, coverage="majority"))
register("filters_no_evict", workload("WL1", 5).mined("1", 2).select(_FL))(_filter_query("WL1", 5, max_size=2, coverage="none"))


@register("footprint_groups", workload("WL1", 10).mined().select("SELECT count(*)::BIGINT AS members, min(size) AS min_size, any_value(n)::BIGINT AS rows, string_agg(filter, ' ; ' ORDER BY size, filter) AS filters FROM FL GROUP BY sig"))
def _(spark, d):
    _, profile, _, support = setting(spark, d, "WL1", 10)
    mined = cut(flt.mine_filters(support, profile, plan="expand"))
    groups = flt.group_footprints(mined)
    members = groups.select("list_id", "group_id", "rows", "min_size", F.explode("filter_ids").alias("filter_id")).join(mined.select("list_id", "filter_id", "filter"), ["list_id", "filter_id"])
    one = members.groupBy("list_id", "group_id").agg(F.count("*").alias("members"), F.min("min_size").alias("min_size"), F.max("rows").alias("rows"), F.sort_array(F.collect_list(F.struct("filter_id", "filter"))).alias("fs"))
    return one.select("members", "min_size", "rows", F.array_join(F.transform("fs", lambda x: x["filter"]), " ; ").alias("filters"))


def _many_lists(spark, d, ks=(5, 10, 20)):
    base = sales_base(spark, d)
    lists = None
    for k in ks:
        one = make_list(base, "c_name", WORKLOADS["WL1"], k, f"k{k:03d}")
        lists = one if lists is None else lists.union(one)
    return base, lists


@register("filters_by_size_k", " UNION ALL ".join("SELECT * FROM (" + workload("WL1", k).mined().select(f"SELECT 'k{k:03d}' AS list_id, size, count(*)::BIGINT AS filters, count(DISTINCT sig)::BIGINT AS footprints FROM FL GROUP BY size") + ")" for k in (5, 10, 20)))
def _(spark, d):
    base, lists = _many_lists(spark, d)
    support = cut(sup.fetch_support(base, lists, SALES))
    return measures.filters_by_size(flt.mine_filters(support, SALES, plan="expand")).select("list_id", "size", "filters", "footprints")


@register("support_apriori", workload("WL1", 10).mined("1", 2).select("SELECT size, count(*)::BIGINT AS frequent, count(*) FILTER (WHERE covered = 10)::BIGINT AS covering FROM FL WHERE n >= 10 GROUP BY 1"))
def _(spark, d):
    _, profile, _, support = setting(spark, d, "WL1", 10)
    found = baselines.support_apriori(support, profile, 2)
    return found.groupBy(F.size("atom_ids").alias("size")).agg(F.count("*").alias("frequent"), F.count_if(F.col("covered") == F.col("m")).alias("covering"))


# --- catalog

_LONG = "ML AS MATERIALIZED (SELECT c_name AS entity, measure, value FROM (SELECT c_name, " + ", ".join(f"{m}::DOUBLE AS {m}" for m in SALES.measures) + " FROM base) UNPIVOT (value FOR measure IN (" + ", ".join(SALES.measures) + ")))"
_TOP = "TE AS MATERIALIZED (SELECT measure, entity, value, row_number() OVER (PARTITION BY measure ORDER BY value DESC, entity) AS pos FROM (SELECT measure, entity, max(value) AS value FROM ML GROUP BY 1, 2))"
_HIST = "HG AS MATERIALIZED (SELECT measure, cell, mn + cell * w AS lo, mn + (cell + 1) * w AS hi, count(*) AS freq FROM (SELECT measure, mn, w, CASE WHEN w = 0 THEN 0 ELSE least({c} - 1, floor((value - mn) / w)::INT) END AS cell FROM (SELECT ML.measure, value, mn, (mx - mn) / {c} AS w FROM ML JOIN (SELECT measure, min(value) AS mn, max(value) AS mx FROM ML GROUP BY 1) r USING (measure))) GROUP BY measure, cell, mn, w)"


@register("top_entries", f"WITH {BASE}, {_LONG}, {_TOP} SELECT measure, pos::INT AS pos, entity, value FROM TE WHERE pos <= 100")
def _(spark, d):
    return catalog.top_entries(sales_base(spark, d), SALES, 100)


@register("histogram_cells", f"WITH {BASE}, {_LONG}, {_HIST.format(c=100)} SELECT measure, cell::INT AS cell, freq::BIGINT AS freq FROM HG")
def _(spark, d):
    return catalog.histograms(sales_base(spark, d), SALES, 100).select("measure", "cell", "freq")


@register("column_stats", f"WITH {BASE}, {_LONG} SELECT measure, min(value) AS min_value, max(value) AS max_value, count(DISTINCT value)::BIGINT AS ndv FROM ML GROUP BY 1")
def _(spark, d):
    return catalog.column_stats(sales_base(spark, d), SALES, approx=False)


@register("predicate_cardinality", "WITH " + BASE + " " + " UNION ALL ".join(f"SELECT '{c}' AS attr, count(DISTINCT {c})::BIGINT AS ndv FROM base" for c in SALES.predicates))
def _(spark, d):
    return catalog.predicate_cardinality(sales_base(spark, d), SALES)


@register("approx_ndv")
def _(spark, d):
    return catalog.predicate_cardinality(sales_base(spark, d), SALES, approx=True)


# --- ranking

_ADM = "SELECT measure, (lo >= mn AND hi <= mx) AS in_range, ds <= ndv AS enough_values, (lo >= mn AND hi <= mx AND ds <= ndv) AS admissible FROM (SELECT measure, min(value) AS mn, max(value) AS mx, count(DISTINCT value) AS ndv FROM ML GROUP BY 1), (SELECT min(score) AS lo, max(score) AS hi, count(DISTINCT score) AS ds FROM L)"


def _plus(sql: Sql, *ctes: str) -> Sql:
    for i, c in enumerate(ctes):
        sql.parts[f"_{i}"] = c
    return sql


@register("admissible_columns", _plus(workload("WL1", 10), _LONG).select(_ADM))
def _(spark, d):
    base, profile, ranked, _ = setting(spark, d, "WL1", 10)
    return ranking.admissible(catalog.column_stats(base, profile, approx=False), ranked).drop("list_id")


def _overlap(match_on):
    def f(spark, d):
        base, profile, ranked, _ = setting(spark, d, "WL1", 10)
        return ranking.match_top_entries(catalog.top_entries(base, profile, 1000), ranked, match_on).drop("list_id")

    return f


for _on, _cond in {"entity": "TE.entity = L.entity", "value": "TE.value = L.score", "pair": "TE.entity = L.entity AND TE.value = L.score"}.items():
    register(f"top_entry_overlap_{_on}", _plus(workload("WL1", 10), _LONG, _TOP).select(f"SELECT measure, count(DISTINCT {'L.score' if _on == 'value' else 'L.entity'})::BIGINT AS overlap FROM TE JOIN L ON {_cond} WHERE pos <= 1000 GROUP BY 1"))(_overlap(_on))

_DRAW = "DR AS (SELECT measure, lo + (hi - lo) * (u - c0) / (c1 - c0) AS value FROM (SELECT *, sum(freq) OVER (PARTITION BY measure ORDER BY cell) / sum(freq) OVER (PARTITION BY measure) AS c1, (sum(freq) OVER (PARTITION BY measure ORDER BY cell) - freq) / sum(freq) OVER (PARTITION BY measure) AS c0 FROM HG) h JOIN (SELECT (i + 0.5::DOUBLE) / 1000 AS u FROM range(1000) t(i)) ON u > c0 AND u <= c1)"


def _hist(distance):
    def f(spark, d):
        base, profile, ranked, _ = setting(spark, d, "WL1", 10)
        out = ranking.rank_by_histogram(catalog.histograms(base, profile), ranked, distance=distance)
        return out.select("measure", F.round("distance", 3).alias("distance"), F.col("place").cast("int").alias("place"), "kept")

    return f


register("histogram_rank", _plus(workload("WL1", 10), _LONG, _HIST.format(c=1000), _DRAW).select("SELECT measure, round(d, 3) AS distance, row_number() OVER (ORDER BY d, measure)::INT AS place, row_number() OVER (ORDER BY d, measure) <= greatest(1, ceil(count(*) OVER () * 0.3)) AS kept FROM (SELECT measure, sum(abs(value - score)) AS d FROM (SELECT measure, value, row_number() OVER (PARTITION BY measure ORDER BY value DESC) AS r FROM DR) JOIN (SELECT score, row_number() OVER (ORDER BY score DESC) AS r FROM L) USING (r) GROUP BY 1)"))(_hist("l1"))
register("histogram_emd", _plus(workload("WL1", 10), _LONG, _HIST.format(c=1000), _DRAW).select("SELECT measure, round(d, 3) AS distance, row_number() OVER (ORDER BY d, measure)::INT AS place, row_number() OVER (ORDER BY d, measure) <= greatest(1, ceil(count(*) OVER () * 0.3)) AS kept FROM (SELECT measure, avg(abs(value - score)) AS d FROM (SELECT measure, value, floor((row_number() OVER (PARTITION BY measure ORDER BY value DESC) - 1) * (SELECT count(*) FROM L) / count(*) OVER (PARTITION BY measure)) + 1 AS r FROM DR) JOIN (SELECT score, row_number() OVER (ORDER BY score DESC) AS r FROM L) USING (r) GROUP BY 1)"))(_hist("emd"))

CRITERIA_RUNS = {"max": ("WL1", "max"), "avg": ("WL5", "avg"), "sum": ("WL7", "sum"), "sum_add": ("WL4", "sum+"), "sum_mul": ("WL6", "sum*"), "none": ("WL8", "none")}


def _criteria_query(name, kind):
    def f(spark, d):
        base, profile, ranked, support = setting(spark, d, name, 10)
        mined = cut(flt.mine_filters(support, profile, max_size=2, plan="expand"))
        groups = cut(flt.group_footprints(mined))
        crits = ranking.criteria(profile.measures, (kind,))
        got = ranking.verify_on_support(support, profile, groups, mined, ranked, crits)
        return assemble(mined, groups, got, crits, profile.entity).select("filter", "criterion")

    return f


for _kind, (_wl, _c) in CRITERIA_RUNS.items():
    register(f"criteria_{_kind}", workload(_wl, 10).mined(sizes=2).matched(ranking.criteria(SALES.measures, (_c,))).select("SELECT filter, criterion FROM CM"))(_criteria_query(_wl, _c))


@register("criteria_fallback", workload("WL7", 10).mined(sizes=2).matched(ranking.criteria(SALES.measures, ("max", "sum"))).select("SELECT filter, criterion FROM CM"))
def _(spark, d):
    base, profile, ranked, support = setting(spark, d, "WL7", 10)
    mined = cut(flt.mine_filters(support, profile, max_size=2, plan="expand"))
    groups = cut(flt.group_footprints(mined))
    crits = ranking.criteria(profile.measures, ("max", "sum"))
    got = search(support, profile, groups, mined, ranked, crits, catalog.build(base, profile))
    return assemble(mined, groups, got, crits, profile.entity).select("filter", "criterion")


@register("surviving_footprints", workload("WL1", 10).mined(sizes=2).matched(ranking.criteria(SALES.measures, ("max",))).select("SELECT count(DISTINCT sig)::BIGINT AS footprints, (SELECT count(DISTINCT sig) FROM FL SEMI JOIN CM ON FL.filter = CM.filter)::BIGINT AS surviving FROM FL"))
def _(spark, d):
    base, profile, ranked, support = setting(spark, d, "WL1", 10)
    mined = cut(flt.mine_filters(support, profile, max_size=2, plan="expand"))
    groups = cut(flt.group_footprints(mined))
    got = ranking.verify_on_support(support, profile, groups, mined, ranked, ranking.criteria(profile.measures, ("max",)))
    return groups.agg(F.count("*").alias("footprints")).crossJoin(ranking.surviving_groups(groups, got).agg(F.count("*").alias("surviving")))


# --- discovery: valid queries among all of the given kinds

def _discover_query(name, k, kinds, config=None, stats=False):
    def f(spark, d):
        base, profile, spec = base_of(spark, d, name)
        ranked = make_list(base, profile.entity, spec, k, name)
        found = discover(base, ranked, profile, config or Config(kinds=kinds), catalog.build(base, profile) if stats else None).found
        return found.select("filter", "criterion", "size")

    return f


def _discover_sql(name, k, kinds):
    sql = workload(name, k)
    crits = ranking.criteria(sql.profile.measures, kinds)
    return sql.mined().matched(crits).validated(crits, k=k).select("SELECT VD.filter, VD.criterion, FL.size FROM VD JOIN FL USING (filter) WHERE valid")


for _name, _wl, _k, _kinds in [
    ("discover_max", "WL2", 5, ("max",)), ("discover_avg", "WL5", 5, ("avg", "max", "sum")), ("discover_sum", "WL7", 10, ("sum",)), ("discover_sum_add", "WL4", 5, ("sum+",)),
    ("discover_sum_mul", "WL6", 10, ("sum*",)), ("discover_none", "WL8", 10, ("none",)), ("discover_events", "EV1", 5, ("max", "sum")), ("discover_events_sum", "EV2", 10, ("sum",)),
]:
    register(_name, _discover_sql(_wl, _k, _kinds))(_discover_query(_wl, _k, _kinds))
register("discover_with_catalog", _discover_sql("WL1", 10, ("max", "sum")))(_discover_query("WL1", 10, ("max", "sum"), stats=True))
register("discover_intruder", _discover_sql("WL1", 5, ("max",)))(_discover_query("WL1", 5, ("max",), Config(kinds=("max",), strategy="intruder")))
register("discover_ungrouped", _discover_sql("WL1", 10, ("max",)))(_discover_query("WL1", 10, ("max",), Config(kinds=("max",), group_footprints=False)))


# --- validation

def _found(spark, d, name="WL1", k=5, kinds=("max",), **more):
    base, profile, spec = base_of(spark, d, name)
    ranked = make_list(base, profile.entity, spec, k, name)
    return base, profile, ranked, discover(base, ranked, profile, Config(kinds=kinds, **more))


def _checked(name="WL1", k=5, kinds=("max",)):
    sql = workload(name, k)
    crits = ranking.criteria(sql.profile.measures, kinds)
    return sql.mined().matched(crits).validated(crits, k=k)


@register("candidate_queries", workload("WL1", 5).mined().matched(ranking.criteria(SALES.measures, ("max",))).select("SELECT 'SELECT c_name, ' || criterion || ' AS score FROM base WHERE ' || filter || ' GROUP BY c_name ORDER BY score DESC, c_name LIMIT 5' AS sql FROM CM"))
def _(spark, d):
    return _found(spark, d)[3].candidates.select("sql")


@register("validation_verdicts", _checked().select("SELECT filter, criterion, valid, round(ge / (gn + 5 - ge), 4) AS j_entity, round(l1, 4) AS l1 FROM VD"))
def _(spark, d):
    got = _found(spark, d)[3]
    return got.candidates.select("list_id", "qid", "filter", "criterion").join(got.verdicts, ["list_id", "qid"]).select("filter", "criterion", "valid", r4("j_entity"), r4("l1"))


@register("intruders", _checked().select("SELECT filter, count(*) FILTER (WHERE got NOT IN (SELECT entity FROM L))::BIGINT AS intruders FROM (SELECT BM.filter, c_name AS got, max(o_totalprice)::DOUBLE AS v FROM BM JOIN base USING (tkey) GROUP BY 1, 2) WHERE true AND (v > (SELECT min(score) FROM L) OR got IN (SELECT entity FROM L)) GROUP BY 1"))
def _(spark, d):
    base, profile, ranked, got = _found(spark, d)
    out = validate.intruders(base, profile, got.candidates, ranked, got.criteria)
    return got.candidates.select("list_id", "qid", "filter").join(out, ["list_id", "qid"]).select("filter", "intruders")


_POSITION = "SELECT filter, criterion, valid, row_number() OVER (ORDER BY size, sql) AS position FROM (SELECT VD.*, FL.size, 'SELECT c_name, ' || criterion || ' AS score FROM base WHERE ' || filter || ' GROUP BY c_name ORDER BY score DESC, c_name LIMIT 5' AS sql FROM VD JOIN FL USING (filter))"


@register("ranked_executions", _checked().select("SELECT coalesce(min(position) FILTER (WHERE valid), count(*))::BIGINT AS executions FROM P", P=_POSITION))
def _(spark, d):
    got = _found(spark, d)[3]
    return validate.first_valid(got.candidates.join(got.verdicts, ["list_id", "qid"])).select(F.col("executions").cast("long").alias("executions"))


@register("unordered_expected", _checked().select("SELECT count(*)::BIGINT AS candidates, count(*) FILTER (WHERE valid)::BIGINT AS valid, round(count(*) / count(*) FILTER (WHERE valid), 4) AS by_ratio, round((count(*) + 1) / (count(*) FILTER (WHERE valid) + 1), 4) AS exact FROM VD"))
def _(spark, d):
    v = _found(spark, d)[3].verdicts.agg(F.count("*").alias("candidates"), F.count_if("valid").alias("valid"))
    return v.select("candidates", "valid", r4(F.col("candidates") / F.col("valid"), "by_ratio"), r4((F.col("candidates") + 1) / (F.col("valid") + 1), "exact"))


@register("unordered_random", _checked().select("SELECT coalesce(min(p) FILTER (WHERE valid), count(*))::BIGINT AS executions FROM (SELECT valid, row_number() OVER (ORDER BY md5('SELECT c_name, ' || criterion || ' AS score FROM base WHERE ' || filter || ' GROUP BY c_name ORDER BY score DESC, c_name LIMIT 5' || '|1')) AS p FROM VD)"))
def _(spark, d):
    got = _found(spark, d)[3]
    line = validate.shuffled(got.candidates.drop("position"), 1).join(got.verdicts, ["list_id", "qid"])
    return validate.first_valid(line).select(F.col("executions").cast("long").alias("executions"))


def _trace_sql() -> str:
    sql = _checked().judged(5)
    sql.parts["P"] = "P AS MATERIALIZED (SELECT JD.*, FL.size, FL.atoms, row_number() OVER (ORDER BY size, 'SELECT c_name, ' || criterion || ' AS score FROM base WHERE ' || filter || ' GROUP BY c_name ORDER BY score DESC, c_name LIMIT 5') AS position FROM JD JOIN FL USING (filter))"
    return sql.smart().select("SELECT row_number() OVER (ORDER BY pass, position)::INT AS step, pass, filter, criterion, executed FROM SM JOIN P USING (position)")


@register("smart_trace", _trace_sql())
def _(spark, d):
    got = _found(spark, d, strategy="smart", mode="first")[3]
    rows = [(i, *row) for i, t in got.traces.items() for row in t.rows]
    steps = literal(spark, rows, "list_id string, step int, pass int, qid int, action string, valid boolean")
    return steps.join(got.candidates.select("list_id", "qid", "filter", "criterion"), ["list_id", "qid"]).select("step", "pass", "filter", "criterion", (F.col("action") == "execute").alias("executed"))


_FEW = SALES.only(("p_type", "c_r_name", "l_returnflag"))


@register("exhaustive_queries", Sql(WORKLOADS["WL2"], 5, _FEW).support("(SELECT *, 0 AS epos, 1 AS m FROM base)").mined("1", 2).select("SELECT filter, 'max(o_totalprice)' AS criterion, size FROM (SELECT filter, any_value(size) AS size, count(*) FILTER (WHERE got = entity AND v = score) AS hits FROM (SELECT FR.filter, any_value(FR.size) AS size, c_name AS got, max(o_totalprice)::DOUBLE AS v, row_number() OVER (PARTITION BY FR.filter ORDER BY max(o_totalprice) DESC, c_name) AS rank FROM FR JOIN base USING (tkey) GROUP BY FR.filter, c_name) JOIN L USING (rank) GROUP BY filter) WHERE hits = 5"))
def _(spark, d):
    base = sales_base(spark, d)
    ranked = make_list(base, "c_name", WORKLOADS["WL2"], 5)
    return baselines.enumerate_all(base, ranked, _FEW, [Criterion("max", "o_totalprice"), Criterion("sum", "l_quantity")], 2).select("filter", "criterion", "size")


@register("partial_match_scores", _checked("WL1", 10).select("SELECT filter, round(ge / (gn + 10 - ge), 4) AS j_entity, ge / (gn + 10 - ge) >= 0.4 AS accepted FROM VD"))
def _(spark, d):
    got = _found(spark, d, "WL1", 10)[3]
    out = got.candidates.select("list_id", "qid", "filter").join(got.verdicts, ["list_id", "qid"])
    return out.select("filter", r4("j_entity"), validate.accept(out, j_entity=0.4).alias("accepted"))


# --- samples, changes, probabilities

_LOT = "('0x' || substr(md5({0} || '|{1}'), 1, 8))::BIGINT"
_SAMPLED = "SP AS MATERIALIZED (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY epos ORDER BY " + _LOT.format("tkey", 42) + ", tkey) AS _r, count(*) OVER (PARTITION BY epos) AS _n FROM S) WHERE _r <= ceil(round(_n * {0}, 9)))"


@register("sample_per_entity", _plus(workload("WL1", 10), _SAMPLED.format(0.3)).select("SELECT c_name AS entity, count(*)::BIGINT AS n, sum(l_extendedprice)::DOUBLE AS total FROM SP GROUP BY 1"))
def _(spark, d):
    support = setting(spark, d, "WL1", 10)[3]
    return sampling.sample_support(support, 0.3).groupBy(F.col("c_name").alias("entity")).agg(F.count("*").alias("n"), F.sum("l_extendedprice").cast("double").alias("total"))


@register("sample_entities", workload("WL1", 10).select("SELECT c_name AS entity, count(*)::BIGINT AS n FROM S WHERE epos IN (SELECT epos FROM E ORDER BY " + _LOT.format("epos::VARCHAR", 42) + ", epos LIMIT 6) GROUP BY 1"))
def _(spark, d):
    support = setting(spark, d, "WL1", 10)[3]
    return sampling.sample_support(support, 0.6, "entities").groupBy(F.col("c_name").alias("entity")).agg(F.count("*").alias("n"))


@register("sample_tuples")
def _(spark, d):
    return sampling.sample_support(setting(spark, d, "WL1", 10)[3], 0.3, "tuples").groupBy("epos").count()


def _partial(sql: Sql, need: str, sizes: int = 2) -> Sql:
    _plus(sql, _SAMPLED.format(0.3))
    del sql.parts["LG"]
    return sql.support("SP").mined(need, sizes)


_RISK = """SELECT filter, round(p, 8) AS p_tuple, round(risk, 8) AS risk FROM RK"""
_RISK_CTES = dict(
    CN="SELECT epos, _n - count(*) AS unseen FROM SP GROUP BY epos, _n",
    ND="SELECT attr, count(DISTINCT val) AS ndv FROM (SELECT * FROM (SELECT " + ", ".join(SALES.predicates) + " FROM base) UNPIVOT (val FOR attr IN (" + ", ".join(SALES.predicates) + "))) GROUP BY 1",
    PT="SELECT filter, exp(sum(-ln(ndv))) AS p FROM (SELECT filter, unnest(atoms, recursive := true) FROM FL) JOIN ND USING (attr) GROUP BY 1",
    RK="SELECT PT.filter, any_value(p) AS p, 1 - coalesce(product(1 - pow(1 - p, unseen)) FILTER (WHERE f.epos IS NULL), 1) AS risk FROM PT CROSS JOIN CN LEFT JOIN (SELECT DISTINCT filter, epos FROM FR) f ON f.filter = PT.filter AND f.epos = CN.epos GROUP BY 1",
)


def _sampled_setting(spark, d, name="WL1", k=10, rate=0.3, size=2):
    base, profile, ranked, support = setting(spark, d, name, k)
    part = cut(sampling.sample_support(support, rate))
    mined = cut(flt.mine_filters(part, profile, "schedule", size, "expand", rate=rate))
    return base, profile, ranked, part, mined, cut(uncertainty.entity_counts(sampling.full_counts(support), part))


@register("filter_risk", _partial(workload("WL1", 10), "ceil(round(max(m) * 0.8, 9))").select(_RISK, **_RISK_CTES))
def _(spark, d):
    base, profile, _, part, mined, counts = _sampled_setting(spark, d)
    cover = flt.filter_rows(part, profile, mined)
    risk = uncertainty.filter_risk(mined, cover, catalog.predicate_cardinality(base, profile), counts)
    return mined.select("list_id", "filter_id", "filter").join(risk, ["list_id", "filter_id"]).select("filter", F.round("p_tuple", 8).alias("p_tuple"), F.round("risk", 8).alias("risk"))


def _distance_sql(crit: Criterion, factor: str) -> str:
    sql = _partial(workload("WL1" if crit.agg == "max" else "WL7", 10), "ceil(round(max(m) * 0.8, 9))", 1)
    return sql.select(f"SELECT filter, round((SELECT sum(abs(score)) FROM L) + sum(abs(v * {factor} - score) - abs(score)), 3) AS distance FROM (SELECT f.filter, f.epos, {agg_sql(crit)} AS v FROM FR f SEMI JOIN FL ON f.filter = FL.filter JOIN SP s ON s.tkey = f.tkey GROUP BY 1, 2) JOIN E USING (epos) JOIN L USING (entity) JOIN CN USING (epos) GROUP BY 1", CN="SELECT epos, _n AS total, count(*) AS seen FROM SP GROUP BY epos, _n")


def _distance_query(name, crit):
    def f(spark, d):
        _, profile, ranked, part, mined, counts = _sampled_setting(spark, d, name, size=1)
        groups = cut(flt.group_footprints(mined))
        got = ranking.score_on_support(part, profile, groups, mined, ranked, [crit], counts)
        members = groups.select("list_id", "group_id", F.explode("filter_ids").alias("filter_id")).join(mined.select("list_id", "filter_id", "filter"), ["list_id", "filter_id"])
        return members.join(got, ["list_id", "group_id"]).select("filter", F.round("distance", 3).alias("distance"))

    return f


register("nonsum_distance", _distance_sql(Criterion("max", "o_totalprice"), "1.0"))(_distance_query("WL1", Criterion("max", "o_totalprice")))
register("scaled_sum_distance", _distance_sql(Criterion("sum", "l_quantity"), "(total::DOUBLE / seen)"))(_distance_query("WL7", Criterion("sum", "l_quantity")))


@register("suitability_order", _partial(workload("WL1", 10), "ceil(round(max(m) * 0.8, 9))", 1).select(
    "SELECT filter, round((1 - risk) * (1 - CASE WHEN max(dist) OVER () > 0 THEN dist / max(dist) OVER () ELSE 0 END), 6) AS suitability FROM RK JOIN DS USING (filter)", **_RISK_CTES,
    DS="SELECT filter, (SELECT sum(abs(score)) FROM L) + sum(abs(v - score) - abs(score)) AS dist FROM (SELECT f.filter, f.epos, max(o_totalprice)::DOUBLE AS v FROM FR f SEMI JOIN FL ON f.filter = FL.filter JOIN SP s ON s.tkey = f.tkey GROUP BY 1, 2) JOIN E USING (epos) JOIN L USING (entity) GROUP BY 1"))
def _(spark, d):
    base, profile, ranked, part, mined, counts = _sampled_setting(spark, d, size=1)
    groups = cut(flt.group_footprints(mined))
    crits = [Criterion("max", "o_totalprice")]
    dist = ranking.score_on_support(part, profile, groups, mined, ranked, crits, counts)
    risk = uncertainty.filter_risk(mined, flt.filter_rows(part, profile, mined), catalog.predicate_cardinality(base, profile), counts)
    cands = assemble(mined, groups, dist.select("list_id", "group_id", "crit_id"), crits, "c_name", ranked=ranked).join(dist, ["list_id", "group_id", "crit_id"]).join(risk.select("list_id", "filter_id", "risk"), ["list_id", "filter_id"])
    return uncertainty.suitability(cands).select("filter", F.round("suitability", 6).alias("suitability"))


_CURVE = """WITH o AS (SELECT count(*)::BIGINT AS total, count(*) FILTER (WHERE l_returnflag = 'R')::BIGINT AS matching FROM lineitem GROUP BY l_orderkey),
g AS (SELECT total, matching, count(*)::BIGINT AS orders FROM o GROUP BY 1, 2),
lf AS (SELECT i, sum(ln(greatest(i, 1))) OVER (ORDER BY i) AS v FROM range(0, (SELECT max(total) FROM o) + 1) t(i)),
e AS (SELECT total, matching, orders, drawn, unnest(range(greatest(0, drawn - total + matching), least(matching, drawn) + 1)) AS seen FROM (SELECT *, unnest(range(1, total + 1)) AS drawn FROM g))
SELECT total, matching, orders, drawn, seen, round(exp(a.v - b.v - c.v + d.v - f.v - h.v - t.v + p.v + q.v), 8) AS pmf
FROM e JOIN lf a ON a.i = matching JOIN lf b ON b.i = seen JOIN lf c ON c.i = matching - seen JOIN lf d ON d.i = total - matching JOIN lf f ON f.i = drawn - seen
JOIN lf h ON h.i = total - matching - drawn + seen JOIN lf t ON t.i = total JOIN lf p ON p.i = drawn JOIN lf q ON q.i = total - drawn"""


@register("hypergeom_curve", _CURVE)
def _(spark, d):
    """How many of an order's returned lines a draw of its lines holds: a curve for each number of lines and of returned
    ones that orders have."""
    from ranklens.functions.udfs import log_choose

    of = load(spark, d, "lineitem", ["l_orderkey", "l_returnflag"]).groupBy("l_orderkey").agg(F.count("*").alias("total"), F.count_if(F.col("l_returnflag") == "R").alias("matching"))
    g = of.groupBy("total", "matching").agg(F.count("*").alias("orders")).withColumn("drawn", F.explode(F.sequence(F.lit(1).cast("long"), "total")))
    rest = F.col("total") - F.col("matching")
    g = g.withColumn("seen", F.explode(F.sequence(F.greatest(F.lit(0).cast("long"), F.col("drawn") - rest), F.least("matching", "drawn"))))
    p = F.exp(log_choose(F.col("matching"), F.col("seen")) + log_choose(rest, F.col("drawn") - F.col("seen")) - log_choose(F.col("total"), F.col("drawn")))
    return g.select("total", "matching", "orders", "drawn", "seen", F.round(p, 8).alias("pmf"))


@register("coverage_schedule", " UNION ALL ".join(f"SELECT {k} AS m, percent, greatest(1, ceil(round({k} * share, 9)))::INT AS entities FROM (VALUES (5, 0.5), (10, 0.6), (20, 0.7), (30, 0.8), (100, 1.0)) t(percent, share)" for k in (5, 10, 20)))
def _(spark, d):
    sizes = _many_lists(spark, d)[1].groupBy("list_id").agg(F.count_distinct("entity").cast("int").alias("m"))
    each = [sizes.select("m", F.lit(p).alias("percent"), flt.need(F.col("m"), "schedule", p / 100).cast("int").alias("entities")) for p in (5, 10, 20, 30, 100)]
    return reduce(DataFrame.unionByName, each)


_COUNTED = "SELECT p_type, count(*)::BIGINT AS n, sum(l_extendedprice)::DOUBLE AS total FROM {0} GROUP BY 1"


def _counted(df):
    return df.groupBy("p_type").agg(F.count("*").alias("n"), F.sum("l_extendedprice").cast("double").alias("total"))


def _hit(seed, rate):
    return f"{_LOT.format('tkey', seed)} < {int((1 << 32) * rate)}"


@register("variation_update", Sql().select(_COUNTED.format(f"(SELECT * REPLACE (CASE WHEN {_hit(2, 0.1)} THEN 'CHANGED' ELSE p_type END AS p_type) FROM base)")))
def _(spark, d):
    return _counted(variation.update(sales_base(spark, d), "p_type", 0.1))


@register("variation_delete", Sql().select(_COUNTED.format(f"(SELECT * FROM base WHERE NOT {_hit(1, 0.1)})")))
def _(spark, d):
    return _counted(variation.delete(sales_base(spark, d), 0.1))


@register("variation_insert", Sql().select(_COUNTED.format(f"(SELECT p_type, l_extendedprice FROM base UNION ALL SELECT p_type, (l_extendedprice * 2)::DECIMAL(12,2) FROM base WHERE {_hit(3, 0.05)})")))
def _(spark, d):
    return _counted(variation.insert(sales_base(spark, d), 0.05, SALES))


@register("amplified_rows", workload("WL2", 5).select("SELECT tkey, greatest(0, round(sqrt(-2 * ln((" + _LOT.format("tkey", 11) + " + 0.5) / 4294967296.0)) * cos(2 * pi() * ((" + _LOT.format("tkey", 12) + " + 0.5) / 4294967296.0)) * 5 + 20))::BIGINT + 1 AS copies FROM S"))
def _(spark, d):
    support = setting(spark, d, "WL2", 5)[3]
    grown = variation.amplify(support, SALES, 20, 5)
    return grown.groupBy(F.substring_index("tkey", "#", 1).alias("tkey")).agg(F.count("*").alias("copies"))


# --- measures on lists

def _state_lists(spark, d):
    """The same query on the base and on a state without a tenth of its rows."""
    base = sales_base(spark, d)
    one = make_list(base, "c_name", WORKLOADS["WL1"], 20, "WL1").withColumnRenamed("list_id", "id")
    two = make_list(variation.delete(base, 0.1), "c_name", WORKLOADS["WL1"], 20, "WL1").withColumnRenamed("list_id", "id")
    return one, two


_STATES = _plus(workload("WL1", 20), f"del AS (SELECT * FROM base WHERE NOT {_hit(1, 0.1)})", f"M AS ({spec_sql(WORKLOADS['WL1'], 20, 'c_name', 'del')})", "U AS (SELECT coalesce(L.entity, M.entity) AS entity, L.rank AS rw, M.rank AS rg, L.score AS sw, M.score AS sg FROM L FULL JOIN M ON L.entity = M.entity)")


@register("jaccard_lists", _STATES.select("SELECT round(count(*) FILTER (WHERE rw IS NOT NULL AND rg IS NOT NULL) / count(*), 6) AS entities, round((SELECT count(DISTINCT L.score) FROM L JOIN M ON L.score = M.score) / (SELECT count(*) FROM (SELECT score FROM L UNION SELECT score FROM M)), 6) AS scores FROM U"))
def _(spark, d):
    one, two = _state_lists(spark, d)
    by = lambda column: similarity.jaccard(one, two, column).select("id", F.round("jaccard", 6).alias("scores" if column == "score" else "entities"))
    return by("entity").join(by("score"), "id").select("entities", "scores")


@register("footrule_lists", _STATES.select("SELECT sum(abs(coalesce(rw, 21) - coalesce(rg, 21)))::BIGINT AS footrule FROM U"))
def _(spark, d):
    return similarity.footrule(*_state_lists(spark, d)).select(F.col("footrule").cast("long").alias("footrule"))


@register("kendall_lists", _STATES.select("SELECT sum(CASE WHEN a.rw IS NOT NULL AND b.rw IS NOT NULL AND a.rg IS NOT NULL AND b.rg IS NOT NULL THEN ((a.rw - b.rw) * (a.rg - b.rg) < 0)::INT::DOUBLE WHEN a.rw IS NOT NULL AND b.rw IS NOT NULL AND a.rg IS NULL AND b.rg IS NULL THEN 0.5 WHEN a.rg IS NOT NULL AND b.rg IS NOT NULL AND a.rw IS NULL AND b.rw IS NULL THEN 0.5 WHEN (a.rw IS NULL) <> (b.rw IS NULL) AND (a.rg IS NULL) <> (b.rg IS NULL) THEN 1.0 ELSE ((coalesce(a.rw, 99) - coalesce(b.rw, 99)) * (coalesce(a.rg, 99) - coalesce(b.rg, 99)) < 0)::INT::DOUBLE END)::DOUBLE AS kendall FROM U a JOIN U b ON a.entity < b.entity"))
def _(spark, d):
    return similarity.kendall(*_state_lists(spark, d)).select("kendall")


@register("l1_l2_lists", _STATES.select("SELECT round(sum(abs(coalesce(sw, 0) - coalesce(sg, 0))), 4) AS l1, round(sqrt(sum(pow(coalesce(sw, 0) - coalesce(sg, 0), 2))), 4) AS l2 FROM U"))
def _(spark, d):
    return similarity.l1_l2(*_state_lists(spark, d)).select(r4("l1"), r4("l2"))


_KS = (5, 10, 20)


@register("discovery_rate", "SELECT avg(found)::DOUBLE AS discovery_rate, count(*)::BIGINT AS lists FROM (" + " UNION ALL ".join("SELECT * FROM (" + _checked("WL1", k).select("SELECT (count(*) FILTER (WHERE valid) > 0)::INT AS found FROM VD") + ")" for k in _KS) + ")")
def _(spark, d):
    base, lists = _many_lists(spark, d, _KS)
    got = discover(base, lists, SALES, Config(kinds=("max",)))
    return measures.discovery_rate(got.verdicts, lists)


def _all_checked(name="WL1", k=5, kinds=("max",)):
    """Verdicts of every covering filter with every criterion, and the candidates among them."""
    sql = workload(name, k)
    crits = ranking.criteria(sql.profile.measures, kinds)
    sql.mined(sizes=2).matched(crits)
    sql.parts["CA"] = "CA AS MATERIALIZED (SELECT filter, unnest([" + ", ".join(f"'{c.text}'" for c in crits) + "]) AS criterion FROM FL)"
    return sql.validated(crits, "CA", k)


@register("false_pos_neg", _all_checked().select("SELECT (SELECT count(*) FROM CM ANTI JOIN (SELECT * FROM VD WHERE valid) v ON v.filter = CM.filter AND v.criterion = CM.criterion)::BIGINT AS false_positives, (SELECT count(*) FROM (SELECT * FROM VD WHERE valid) v ANTI JOIN CM ON v.filter = CM.filter AND v.criterion = CM.criterion)::BIGINT AS false_negatives"))
def _(spark, d):
    base, profile, spec = base_of(spark, d, "WL1")
    ranked = make_list(base, profile.entity, spec, 5, "WL1")
    exact = discover(base, ranked, profile, Config(kinds=("max",), max_size=2))
    every = discover(base, ranked, profile, Config(kinds=("max",), max_size=2, plan="expand", approximate=True))
    return measures.false_pos_neg(exact.candidates.select("list_id", "sql"), every.found.select("list_id", "sql")).drop("list_id")


def queries() -> dict[str, Query]:
    from ranklens import registry_more, registry_ops, registry_study  # noqa: F401

    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    from ranklens import registry_more, registry_ops, registry_study  # noqa: F401

    return dict(ORACLES)

