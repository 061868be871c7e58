"""Registered queries: rising lists, partial matches, changed states, coverage of what is present, full-support executions,
list sizes, joins by hint, sketches, grouped functions and standing queries."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranklens.operators import filters as flt
from ranklens.operators import measures, ranking, validate, variation
from ranklens.operators import support as sup
from ranklens.oracles import Sql, spec_sql, workload
from ranklens.plans.candidates import to_df
from ranklens.plans.discover import Config, discover
from ranklens.plans.workloads import WORKLOADS
from ranklens.registry import _LOT, _RISK_CTES, _hit, base_of, register
from ranklens.sources.ranked import Criterion, Spec, from_rows, make_list
from ranklens.sources.relations import SALES, load, sales_base

# --- rising lists

_LOWEST = Spec(WORKLOADS["WL2"].where, Criterion("min", "l_extendedprice"), descending=False)
_TEXT = "'SELECT c_name, ' || criterion || ' AS score FROM base WHERE ' || filter || ' GROUP BY c_name ORDER BY score ASC, c_name LIMIT 10'"


def _rising_sql() -> str:
    crits = ranking.criteria(SALES.measures, ("min",))
    return Sql(_LOWEST, 10).mined().matched(crits).validated(crits, k=10).select(f"SELECT filter, criterion, {_TEXT} AS sql FROM VD WHERE valid")


def _rising(config):
    def f(spark, d):
        base = sales_base(spark, d)
        return discover(base, make_list(base, "c_name", _LOWEST, 10), SALES, config).found.select("filter", "criterion", "sql")

    return f


register("discover_asc", _rising_sql())(_rising(Config(kinds=("min",))))
register("discover_asc_intruder", _rising_sql())(_rising(Config(kinds=("min",), plan="expand", strategy="intruder")))


@register("replay_found", Sql(_LOWEST, 10).select("SELECT rank::INT AS rank, entity, round(score, 4) AS score FROM L"))
def _(spark, d):
    """A discovered query run again from its row gives its list."""
    base = sales_base(spark, d)
    found = discover(base, make_list(base, "c_name", _LOWEST, 10), SALES, Config(kinds=("min",))).found
    row = found.orderBy(F.desc("size"), "sql").first()
    again = [(r["entity"], r["score"]) for r in to_df(base, "c_name", row, 10).collect()]  # k rows
    return from_rows(spark, [("L", i + 1, e, s) for i, (e, s) in enumerate(again)]).select("rank", "entity", F.round("score", 4).alias("score"))


# --- partial matches and changed states

_CRITS = ranking.criteria(SALES.measures, ("max",))
_NOISY = f"L AS MATERIALIZED (SELECT CASE rank WHEN 2 THEN 3 WHEN 3 THEN 2 ELSE rank END AS rank, CASE rank WHEN 10 THEN 'nobody' ELSE entity END AS entity, CASE rank WHEN 5 THEN score * 1.01 ELSE score END AS score FROM ({spec_sql(WORKLOADS['WL1'], 10, 'c_name')}))"
_FOOTRULE = "FT AS (SELECT RS.filter, RS.criterion, sum(CASE WHEN L.rank IS NULL THEN 11 - RS.rank ELSE abs(RS.rank - L.rank) END) + (SELECT sum(11 - rank) FROM L) - sum(CASE WHEN L.rank IS NULL THEN 0 ELSE 11 - L.rank END) AS footrule FROM RS LEFT JOIN L ON RS.got = L.entity GROUP BY 1, 2)"


def _near_sql(sql: Sql, need: str, text: str, **ctes: str) -> str:
    sql.mined(need, 2)
    sql.parts["CA"] = "CA AS MATERIALIZED (SELECT filter, unnest([" + ", ".join(f"'{c.text}'" for c in _CRITS) + "]) AS criterion FROM FL)"
    sql.validated(_CRITS, "CA", 10).judged(10)
    sql.parts["FT"] = _FOOTRULE
    return sql.select(text, **ctes)


def _noisy_sql() -> str:
    sql = workload("WL1", 10)
    sql.parts["L"] = _NOISY
    return _near_sql(sql, "ceil(round(max(m) * 0.8, 9))", "SELECT JD.filter, JD.criterion, round(je, 4) AS j_entity, footrule::DOUBLE AS footrule FROM JD JOIN FT USING (filter, criterion) WHERE je >= 0.6 AND footrule <= 20")


@register("discover_partial", _noisy_sql())
def _(spark, d):
    """A list with two ranks swapped, a score off by a hundredth and an unknown entity: what comes near it."""
    base = sales_base(spark, d)
    rows = [(r["rank"], r["entity"], r["score"]) for r in make_list(base, "c_name", WORKLOADS["WL1"], 10).collect()]
    noisy = [("L", {2: 3, 3: 2}.get(i, i), "nobody" if i == 10 else e, s * 1.01 if i == 5 else s) for i, e, s in rows]
    config = Config(kinds=("max",), max_size=2, plan="expand", coverage=0.8, accept={"j_entity": 0.6, "footrule": 20})
    return discover(base, from_rows(spark, noisy), SALES, config).found.select("filter", "criterion", F.round("j_entity", 4).alias("j_entity"), "footrule")


def _changed_sql() -> str:
    sql = workload("WL1", 10)
    changed = f"SELECT * REPLACE (CASE WHEN {_hit(2, 0.1)} THEN 'CHANGED' ELSE p_type END AS p_type), {_hit(2, 0.1)} AS _changed"
    # The list is of the old state; support and validation read the changed one.
    parts = sql.parts
    parts["base"] = parts["base"].replace("base AS MATERIALIZED", "old AS MATERIALIZED", 1)
    parts["L"] = parts["L"].replace("FROM base", "FROM old")
    made = {"base": parts["base"], "new": f"base AS MATERIALIZED ({changed} FROM old)"}
    sql.parts = made | {k: v for k, v in parts.items() if k != "base"}
    ctes = {k: v for k, v in _RISK_CTES.items() if k != "CN"} | {"CN": "SELECT epos, count(*) FILTER (WHERE _changed) AS unseen FROM S GROUP BY epos"}
    ctes = {k: ctes[k] for k in ("CN", "ND", "PT", "RK")}
    return _near_sql(sql, "floor(max(m) / 2) + 1", "SELECT JD.filter, JD.criterion, round(je, 4) AS j_entity, round(risk, 8) AS risk FROM JD JOIN RK USING (filter) WHERE je >= 0.3", **ctes)


@register("discover_modified", _changed_sql())
def _(spark, d):
    """A list of the old state, explained on a state in which a tenth of the rows changed their type."""
    old = sales_base(spark, d)
    new = variation.update(old, "p_type", 0.1)
    config = Config(kinds=("max",), max_size=2, plan="expand", coverage="majority", variation="modified", accept={"j_entity": 0.3})
    from ranklens.operators import catalog

    found = discover(new, make_list(old, "c_name", WORKLOADS["WL1"], 10), SALES, config, {"predicate_cardinality": catalog.predicate_cardinality(new, SALES)}).found
    return found.select("filter", "criterion", F.round("j_entity", 4).alias("j_entity"), F.round("risk", 8).alias("risk"))


# --- coverage of the entities present, and by theory

def _present_sql() -> str:
    sql = workload("WL1", 10)
    sql.parts["SP"] = "SP AS MATERIALIZED (SELECT * FROM S WHERE epos IN (SELECT epos FROM E ORDER BY " + _LOT.format("epos::VARCHAR", 42) + ", epos LIMIT 6))"
    del sql.parts["LG"]
    return sql.support("SP").mined("(SELECT count(DISTINCT epos) FROM SP)", 2).select("SELECT filter, covered::BIGINT AS covered, n::BIGINT AS rows FROM FL")


@register("filters_present", _present_sql())
def _(spark, d):
    from ranklens.plans.discover import support_side

    base = sales_base(spark, d)
    support, _ = support_side(base, make_list(base, "c_name", WORKLOADS["WL1"], 10), SALES, Config(scheme="entities", rate=0.6, coverage_base="present"))
    return flt.mine_filters(support, SALES, "all", 2, "expand").select("filter", "covered", "rows")


# --- executions on full supports, by list size

_GRID = {"max": ("WL1", "WL2", "WL3"), "sum+": ("WL4",)}
_SIZES = (5, 10, 20, 50, 100)


def _grid_sql(kind: str, name: str, k: int) -> str:
    sql = workload(name, k)
    crits = ranking.criteria(SALES.measures, (kind,))
    sql.mined().matched(crits).validated(crits, k=k)
    text = f"'SELECT c_name, ' || criterion || ' AS score FROM base WHERE ' || filter || ' GROUP BY c_name ORDER BY score DESC, c_name LIMIT ' || (SELECT count(*) FROM L)"
    return sql.select(
        f"SELECT '{name}' AS workload, {k} AS k, (SELECT count(*) FROM FL)::BIGINT AS filters, count(*)::BIGINT AS candidates, count(*) FILTER (WHERE valid)::BIGINT AS valid, coalesce(min(position) FILTER (WHERE valid), count(*))::BIGINT AS executions, "
        f"round((count(*) + 1) / (count(*) FILTER (WHERE valid) + 1), 4) AS unordered FROM (SELECT VD.*, row_number() OVER (ORDER BY FL.size, {text}) AS position FROM VD JOIN FL USING (filter))"
    )


def full_sql(kind: str) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({_grid_sql(kind, name, k)})" for name in _GRID[kind] for k in _SIZES)


def full_support(spark, d, kind: str) -> DataFrame:
    """workload, k, filters, candidates, valid, executions (in order), unordered: all lists of a type in one discovery."""
    base = sales_base(spark, d)
    lists = reduce(DataFrame.union, [make_list(base, "c_name", WORKLOADS[name], k, f"{name}/{k}") for name in _GRID[kind] for k in _SIZES])
    found = discover(base, lists, SALES, Config(kinds=(kind,)))
    judged = found.candidates.join(found.verdicts.select("list_id", "qid", "valid"), ["list_id", "qid"])
    per = judged.groupBy("list_id").agg(F.count("*").alias("candidates"), F.count_if("valid").alias("valid"))
    met = lists.select("list_id").distinct().join(found.filters.groupBy("list_id").agg(F.count("*").alias("filters")), "list_id").join(per, "list_id").join(validate.first_valid(judged), "list_id")
    cell = F.split("list_id", "/")
    return met.select(cell[0].alias("workload"), cell[1].cast("int").alias("k"), "filters", "candidates", "valid", "executions", F.round((F.col("candidates") + 1) / (F.col("valid") + 1), 4).alias("unordered"))


register("full_support_max", full_sql("max"))(lambda spark, d: full_support(spark, d, "max"))
register("full_support_sum_add", full_sql("sum+"))(lambda spark, d: full_support(spark, d, "sum+"))


@register("share_of_lists", f"SELECT round(avg((executions = 1)::INT), 6) AS share_1, round(avg((executions = 2)::INT), 6) AS share_2 FROM ({full_sql('sum+')})")
def _(spark, d):
    got = measures.share_with(full_support(spark, d, "sum+"), 1, 2)
    return got.select(F.round("share_1", 6).alias("share_1"), F.round("share_2", 6).alias("share_2"))


# --- ablations of the order, one registered run each

def _ordered(order):
    def f(spark, d):
        from ranklens.plans.study import STUDY, Case, executions, run_cases, study_base

        case = [Case("max", 2, 0.1)]
        return executions(run_cases(study_base(spark, d), STUDY, case, order=order), case).select(F.lit(order).alias("by"), "candidates", "found", "ranked")

    return f


for _order in ("risk", "distance", "random"):
    register(f"study_by_{_order}")(_ordered(_order))


# --- operators around

@register("op_merge_hint", "SELECT o_orderpriority, count(*)::BIGINT AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def _(spark, d):
    line, orders = load(spark, d, "lineitem", ["l_orderkey"]), load(spark, d, "orders", ["o_orderkey", "o_orderpriority"])
    return line.join(orders.hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n"))


@register("op_shuffle_hash_hint", "SELECT c_mktsegment, count(*)::BIGINT AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def _(spark, d):
    orders, customer = load(spark, d, "orders", ["o_custkey"]), load(spark, d, "customer", ["c_custkey", "c_mktsegment"])
    return orders.join(customer.hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"))


@register("op_sketches")
def _(spark, d):
    """Distinct counts by two sketches and quantiles by another: within their error of the exact ones, which tests check."""
    base = sales_base(spark, d)
    return base.agg(F.hll_sketch_estimate(F.hll_sketch_agg("s_name")).alias("hll"), F.theta_sketch_estimate(F.theta_sketch_agg("s_name")).alias("theta"), F.approx_percentile(F.col("l_extendedprice").cast("double"), 0.5).alias("middle"), F.count_distinct("s_name").alias("exact"))


@register("op_correlation", "SELECT p_type, round(corr(p_size, p_retailprice), 6) AS r, round(stddev_pop(p_retailprice), 4) AS spread FROM part GROUP BY 1")
def _(spark, d):
    part = load(spark, d, "part", ["p_type", "p_size", "p_retailprice"])
    return part.groupBy("p_type").agg(F.round(F.corr("p_size", "p_retailprice"), 6).alias("r"), F.round(F.stddev_pop("p_retailprice"), 4).alias("spread"))


@register("op_self_join_pairs", workload("WL1", 10).mined(sizes=2).select("SELECT filter, covered::BIGINT AS covered FROM FL WHERE size = 2"))
def _(spark, d):
    """Pairs of atoms by a self-join of the long form on the row's id."""
    base, profile, spec = base_of(spark, d, "WL1")
    support = sup.fetch_support(base, make_list(base, "c_name", spec, 10), profile)
    long = flt.long_form(support, profile)
    text = lambda t: F.concat(F.col(f"{t}.attr"), F.lit(" = '"), F.col(f"{t}.val"), F.lit("'"))
    met = long.alias("a").join(long.alias("b"), (F.col("a.tid") == F.col("b.tid")) & (F.col("a.list_id") == F.col("b.list_id")) & (F.col("a.attr") < F.col("b.attr")))
    pairs = met.groupBy(F.concat(text("a"), F.lit(" AND "), text("b")).alias("filter")).agg(F.count_distinct("a.epos").alias("covered"), F.max("a.m").alias("m"))
    return pairs.where("covered = m").select("filter", "covered")


@register("op_grouped_udaf", "SELECT p_type, count(*) FILTER (WHERE a.p_retailprice > b.p_retailprice)::BIGINT AS inversions FROM part a JOIN part b USING (p_type) WHERE a.p_size < b.p_size GROUP BY 1")
def _(spark, d):
    """Pairs that two orders disagree on, by a grouped aggregate over Arrow."""
    from ranklens.functions.udfs import inversions

    part = load(spark, d, "part", ["p_type", "p_size", "p_retailprice"])
    return part.groupBy("p_type").agg(inversions("p_size", "p_retailprice").alias("inversions"))


@register("stream_revalidate", "SELECT round(count(*) FILTER (WHERE a.user_id = b.user_id) / nullif(20 - count(*) FILTER (WHERE a.user_id = b.user_id), 0), 6) AS jaccard FROM (SELECT user_id FROM (SELECT user_id, max(value) AS v FROM events WHERE event_type = 'purchase' GROUP BY 1 ORDER BY v DESC, user_id LIMIT 10)) a JOIN (SELECT user_id FROM (SELECT user_id, max(value) AS v FROM events GROUP BY 1 ORDER BY v DESC, user_id LIMIT 10)) b USING (user_id)")
def _(spark, d):
    """A list of all events against the standing query over purchases, at each batch."""
    from ranklens.registry_ops import _open_stream
    from ranklens.sources.session import literal, shared_folder
    from ranklens.streaming import stream

    events = load(spark, d, "events", ["user_id", "value"])
    top = events.groupBy("user_id").agg(F.max("value").alias("v")).orderBy(F.desc("v"), "user_id").limit(10)
    wanted, sink = [str(r["user_id"]) for r in top.collect()], []  # k rows
    stream.revalidate(_open_stream(spark, d), wanted, F.col("event_type") == "purchase", f"{shared_folder(spark, 'standing')}/checkpoint", 10, sink)
    return literal(spark, [(round(sink[-1][1], 6),)], "jaccard double")

