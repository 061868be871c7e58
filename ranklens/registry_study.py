"""Registered queries of the sampling study, with SQL that samples, mines, scores, orders, validates and skips on its own."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranklens.operators import ranking
from ranklens.operators.uncertainty import coverage_for
from ranklens.oracles import BASE, MONEY, Sql
from ranklens.plans.study import GROWTH, QUERIES, RATES, STUDY, TAU_LOW, K, all_cases, count_filters, run_study, study_base
from ranklens.registry import register
from ranklens.sources.session import literal


def _lot(key: str, seed: int) -> str:
    return f"('0x' || substr(md5({key} || '|{seed}'), 1, 8))::BIGINT"


def _normal(key: str, seed: int) -> str:
    u = lambda s: f"(({_lot(key, s)} + 0.5) / 4294967296.0)"
    return f"(sqrt(-2 * ln({u(seed)})) * cos(2 * pi() * {u(seed + 1)}))"


_NAME = "CASE WHEN c = 0 THEN tkey ELSE tkey || '#' || c END"
_GROWN = ", ".join(f"CASE WHEN c = 0 THEN {m} ELSE ({m}::DOUBLE * (1 + abs({_normal(f'(tkey || {chr(39)}#{chr(39)} || c || {chr(39)}/{m}{chr(39)})', 18)} * 0.5 + 0.5)))::{MONEY.get(m, 'DECIMAL(12,2)')} END AS {m}" for m in STUDY.measures)
AMPLIFIED = (
    BASE.replace("base AS MATERIALIZED", "raw AS MATERIALIZED")
    + f", base AS MATERIALIZED (SELECT {_NAME} AS tkey, c_name, {', '.join(STUDY.predicates)}, {_GROWN} FROM (SELECT *, unnest(range(greatest(0, round({_normal('tkey', 11)} * {GROWTH[1]} + {GROWTH[0]}))::BIGINT + 1)) AS c FROM raw))"
)


def case_sql(kind: str, size: int, rate: float, seed: int = 42) -> str:
    """One case, over a relation `base` defined outside."""
    sql, share = Sql(QUERIES[kind, size], K, STUDY, AMPLIFIED), coverage_for(rate)
    del sql.parts["base"], sql.parts["LG"]
    sql.parts["SP"] = f"SP AS MATERIALIZED (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY epos ORDER BY {_lot('tkey', seed)}, tkey) AS _r, count(*) OVER (PARTITION BY epos) AS _n FROM S) WHERE _r <= ceil(round(_n * {rate}, 9)))"
    sql.support("SP").mined(f"greatest(1, ceil(round(max(m) * {share}, 9)))", 3)
    preds = ", ".join(STUDY.predicates)
    sql.parts["CN"] = "CN AS MATERIALIZED (SELECT epos, _n - count(*) AS unseen, _n::DOUBLE / count(*) AS factor FROM SP GROUP BY epos, _n)"
    sql.parts["ND"] = f"ND AS (SELECT attr, count(DISTINCT val) AS ndv FROM (SELECT * FROM (SELECT {preds} FROM base) UNPIVOT (val FOR attr IN ({preds}))) GROUP BY 1)"
    sql.parts["PT"] = "PT AS (SELECT filter, exp(sum(-ln(ndv))) AS p FROM (SELECT filter, unnest(atoms, recursive := true) FROM FL) JOIN ND USING (attr) GROUP BY 1)"
    sql.parts["RK"] = "RK AS MATERIALIZED (SELECT PT.filter, 1 - coalesce(product(1 - pow(1 - p, unseen)) FILTER (WHERE f.epos IS NULL), 1) AS risk FROM PT CROSS JOIN CN LEFT JOIN (SELECT DISTINCT filter, epos FROM FR) f ON f.filter = PT.filter AND f.epos = CN.epos GROUP BY 1)"
    crits = ranking.criteria(STUDY.measures, (kind,))
    # One aggregate of all measures for each filter and entity; pairs are put together from it.
    one = "max" if kind == "max" else "sum"
    parts = ", ".join(f"{one}({m}) AS a_{m}" for m in STUDY.measures)
    value = lambda c: f"(a_{c.a}{' + a_' + c.b if c.b else ''})::DOUBLE"
    factor = "1.0" if kind == "max" else "factor"
    sql.parts["SA"] = f"SA AS MATERIALIZED (SELECT f.filter, f.epos, {parts} FROM FR f SEMI JOIN FL ON f.filter = FL.filter JOIN SP s ON s.tkey = f.tkey GROUP BY 1, 2)"
    made = [f"SELECT filter, '{c.text}' AS criterion, (SELECT sum(abs(score)) FROM L) + sum(abs({value(c)} * {factor} - score) - abs(score)) AS dist FROM SA JOIN E USING (epos) JOIN L USING (entity) JOIN CN USING (epos) GROUP BY 1" for c in crits]
    sql.parts["CA"] = "CA AS MATERIALIZED (SELECT * FROM (" + " UNION ALL ".join(made) + ")" + (" WHERE round(dist, 4) = 0" if rate >= 1 else "") + ")"
    sql.validated(crits, "CA", K).judged(K)
    sql.parts["BG"] = f"BG AS MATERIALIZED (SELECT BM.filter, base.c_name AS got, {parts} FROM BM JOIN base ON BM.tkey = base.tkey GROUP BY 1, 2)"
    made = [f"SELECT BG.filter, '{c.text}' AS criterion, got, {value(c)} AS v FROM BG SEMI JOIN (SELECT * FROM CA WHERE criterion = '{c.text}') q ON BG.filter = q.filter" for c in crits]
    sql.parts["RS"] = f"RS AS MATERIALIZED (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY filter, criterion ORDER BY v DESC, got) AS rank FROM ({' UNION ALL '.join(made)})) WHERE rank <= {K})"
    sql.parts |= {n: sql.parts.pop(n) for n in ("RS", "VD", "JD")}  # after what they read
    text = f"'SELECT c_name, ' || criterion || ' AS score FROM base WHERE ' || filter || ' GROUP BY c_name ORDER BY score DESC, c_name LIMIT {K}'"
    sql.parts["P"] = (
        f"P AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY round((1 - risk) * (1 - nd), 9) DESC, round(dist, 4), size, {text}) AS position FROM "
        "(SELECT JD.*, FL.size, FL.atoms, risk, dist, CASE WHEN max(round(dist, 6)) OVER () > 0 THEN round(dist, 6) / max(round(dist, 6)) OVER () ELSE 0 END AS nd FROM JD JOIN CA USING (filter, criterion) JOIN FL USING (filter) JOIN RK USING (filter)))"
    )
    sql.smart().smart(TAU_LOW, 10, "SO")
    return sql.select(
        f"SELECT '{kind}' AS kind, {size} AS size, {round(rate * 100)} AS percent, {seed} AS seed, (SELECT count(*) FROM FL)::BIGINT AS filters, count(*)::BIGINT AS candidates, count(*) FILTER (WHERE valid)::BIGINT AS valid, "
        "(count(*) FILTER (WHERE valid) > 0)::INT AS found, (CASE WHEN count(*) FILTER (WHERE valid) = 0 THEN count(*) ELSE (SELECT count(*) FROM SM WHERE executed) END)::BIGINT AS smart, (CASE WHEN count(*) FILTER (WHERE valid) = 0 THEN count(*) ELSE (SELECT count(*) FROM SO WHERE executed) END)::BIGINT AS smart_any, coalesce(min(position) FILTER (WHERE valid), count(*))::BIGINT AS ranked, "
        "round((count(*) + 1) / (count(*) FILTER (WHERE valid) + 1), 4) AS unordered FROM P"
    )


def study_sql(kind: str, sizes=(1, 2, 3), rates=RATES, seeds=(42,)) -> str:
    return f"WITH {AMPLIFIED} " + " UNION ALL ".join(f"SELECT * FROM ({case_sql(kind, size, rate, seed)})" for size in sizes for rate in rates for seed in seeds)


_KEPT: dict[tuple, tuple[list[tuple], str]] = {}


def kept_study(spark, d, kind: str, **which) -> DataFrame:
    """A study's few rows, run once for an application."""
    key = (spark.sparkContext.applicationId, d, kind, str(which))
    if key not in _KEPT:
        got = run_study(spark, d, kind, **which)
        _KEPT[key] = [tuple(r) for r in got.collect()], ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in got.schema)
    return literal(spark, *_KEPT[key])


for _name, _kind in {"study_max": "max", "study_sum_add": "sum+"}.items():
    register(_name, study_sql(_kind))(lambda spark, d, kind=_kind: kept_study(spark, d, kind))


@register("study_discovery_rate", f"SELECT kind, size, percent, avg(found)::DOUBLE AS discovery_rate FROM ({study_sql('sum+', rates=(0.05, 0.3))}) GROUP BY ALL")
def _(spark, d):
    return kept_study(spark, d, "sum+").where("percent in (5, 30)").groupBy("kind", "size", "percent").agg(F.avg("found").alias("discovery_rate"))


@register("study_filters", f"SELECT size, percent, filters FROM ({study_sql('max', sizes=(1, 3))})")
def _(spark, d):
    if (spark.sparkContext.applicationId, d, "max", "{}") in _KEPT:
        return kept_study(spark, d, "max").where("size <> 2").select("size", "percent", "filters")
    return count_filters(study_base(spark, d), STUDY, all_cases("max", sizes=(1, 3))).select("size", "percent", "filters")


@register("improvement_factors", f"SELECT kind, size, percent, round(ranked / smart_any, 4) AS ranked_by_smart_any, round(unordered / smart, 4) AS unordered_by_smart FROM ({study_sql('sum+', rates=(0.1,))}) WHERE smart > 0")
def _(spark, d):
    got = kept_study(spark, d, "sum+").where("smart > 0 and percent = 10")
    return got.select("kind", "size", "percent", F.round(F.col("ranked") / F.col("smart_any"), 4).alias("ranked_by_smart_any"), F.round(F.col("unordered") / F.col("smart"), 4).alias("unordered_by_smart"))


_SEEDS = dict(sizes=(2,), rates=(0.05,), seeds=(1, 2, 3, 4, 5))


@register("study_variability", f"SELECT size, percent, count(*)::BIGINT AS runs, min(smart)::BIGINT AS best, median(smart)::DOUBLE AS middle, max(smart)::BIGINT AS worst, sum(found)::BIGINT AS found FROM ({study_sql('sum+', **_SEEDS)}) GROUP BY ALL")
def _(spark, d):
    got = kept_study(spark, d, "sum+", **_SEEDS)
    return got.groupBy("size", "percent").agg(F.count("*").alias("runs"), F.min("smart").alias("best"), F.median("smart").alias("middle"), F.max("smart").alias("worst"), F.sum("found").alias("found"))
