"""Worked examples, formulas and invariants of the discovery engine."""

import math
from decimal import Decimal

import pytest

from ranklens.operators import baselines, catalog, measures, ranking, sampling, similarity, uncertainty, validate, variation
from ranklens.operators import filters as flt
from ranklens.operators import support as sup
from ranklens.plans.candidates import spec_of, to_df
from ranklens.plans.discover import Config, discover, explain_sql, search, write_report
from ranklens.plans.workloads import WORKLOADS, templates
from ranklens.sources.ranked import Criterion, Spec, from_rows, make_list, read_list, run_spec
from ranklens.sources.relations import SALES, RelationProfile, infer_profile, sales_wide, write_clustered
from ranklens.streaming import stream

SF = "/root/testdata/sf0.001"
TOY = RelationProfile("E", ("A", "B", "C"), ("N1", "N2", "N3"))
F1 = [
    (1, "e", "a1", "b9", "c3", 75, 4, 5), (2, "e", "a1", "b8", "c1", 100, 8, 7), (3, "e", "a3", "b1", "c6", 45, 15, 1), (4, "f", "a1", "b8", "c1", 90, 16, 2),
    (5, "f", "a5", "b4", "c6", 35, 23, 3), (10, "g", "a1", "b8", "c3", 80, 42, 14), (20, "m", "a1", "b8", "c4", 70, 29, 10), (30, "o", "a1", "b8", "c4", 60, 31, 7),
]
LIST = [("L", 1, "e", 100.0), ("L", 2, "f", 90.0), ("L", 3, "g", 80.0), ("L", 4, "m", 70.0), ("L", 5, "o", 60.0)]


def toy(spark, rows=F1):
    typed = [(r[0], str(r[0]), *r[1:5], *[None if x is None else Decimal(x) for x in r[5:]]) for r in rows]
    return spark.createDataFrame(typed, "tid long, tkey string, E string, A string, B string, C string, N1 decimal(12,2), N2 decimal(12,2), N3 decimal(12,2)")


@pytest.fixture(scope="module")
def sales(spark):
    return sales_wide(spark, SF).cache()


@pytest.mark.parametrize("plan", ["expand", "levels", "bitmap"])
def test_worked_example(spark, plan):
    base, ranked = toy(spark), from_rows(spark, LIST)
    support = sup.fetch_support(base, ranked, TOY)
    mined = flt.mine_filters(support, TOY, plan=plan).cache()
    assert {(r.filter, r.rows) for r in mined.collect()} == {("A = 'a1'", 6), ("B = 'b8'", 5), ("A = 'a1' AND B = 'b8'", 5)}
    rows = flt.filter_rows(support, TOY, mined).join(mined.select("filter_id", "filter"), "filter_id").collect()
    assert {r.tid for r in rows if r.filter == "A = 'a1'"} == {1, 2, 4, 10, 20, 30}
    groups = flt.group_footprints(mined)
    assert sorted(len(r.filter_ids) for r in groups.collect()) == [1, 2]
    crits = ranking.criteria(TOY.measures)
    matches = ranking.verify_on_support(support, TOY, groups, mined, ranked, crits)
    texts = sorted(crits[r.crit_id].text for r in matches.collect())
    assert texts == sorted(["max(N1)", "max(N1)", "avg(N1)", "sum(N1)", "N1"])


def outsiders(spark):
    return toy(spark, [*F1, (40, "z", "a1", "b9", "c3", 95, 0, 0), (41, "y", "a2", "b8", "c1", 99, 0, 0)])


def test_false_positives_and_measures(spark):
    got = discover(outsiders(spark), from_rows(spark, LIST), TOY)
    assert got.candidates.count() == 9
    assert {(r.filter, r.criterion) for r in got.found.collect()} == {("A = 'a1' AND B = 'b8'", c) for c in ("max(N1)", "avg(N1)", "sum(N1)", "N1")}
    assert measures.expected_unordered(9, 4) == (2.25, 2.0)
    strict = discover(outsiders(spark), from_rows(spark, LIST), TOY, Config(strategy="intruder", kinds=("max", "avg", "sum")))
    assert strict.found.count() == 3


def test_smart_trace():
    a1, b8 = ("A", "a1"), ("B", "b8")
    line = [{"qid": 1, "atoms": [a1], "crit_id": 0}, {"qid": 2, "atoms": [b8], "crit_id": 1}, {"qid": 3, "atoms": [a1, b8], "crit_id": 2}, {"qid": 4, "atoms": [a1, b8], "crit_id": 0}]
    results = {1: (False, 4 / 6, 4 / 6), 2: (False, 4 / 6, 0.2), 3: (True, 1.0, 1.0), 4: (True, 1.0, 1.0)}
    for batch in ((1,), (1, 4, 16)):
        got = validate.smart(line, lambda q: {x: results[x] for x in q}, 0.5, 0.5, "first", batch)
        assert got.executions == 2 and got.valid == [4] and [r[3] for r in got.rows] == ["execute", "skip_atoms", "skip_criterion", "execute"]
        assert validate.smart(line, lambda q: {x: results[x] for x in q}, 0.7, 0.5, "first", batch).executions == 3
        every = validate.smart(line, lambda q: {x: results[x] for x in q}, 0.5, 0.5, "all", batch)
        assert sorted(every.valid) == [3, 4] and every.executions == 4
    none = validate.smart(line, lambda q: {x: (False, 0.0, 0.0) for x in q})
    assert none.executions == 4 and none.valid == []


def test_partial_support(spark):
    ranked, part = from_rows(spark, LIST), toy(spark, [r for r in F1 if r[0] != 20])
    full = sup.fetch_support(toy(spark), ranked, TOY)
    support = sup.fetch_support(part, ranked, TOY)
    assert {r.attr for r in flt.atomic_filters(support, TOY, 0.8).collect()} == {"A", "B"} and flt.atomic_filters(support, TOY).count() == 0
    mined = flt.mine_filters(support, TOY, "majority", plan="expand").where("filter in ('A = ''a1''', 'B = ''b8''', 'A = ''a1'' AND B = ''b8''')").cache()
    counts = uncertainty.entity_counts(sampling.full_counts(full), support)
    cards = spark.createDataFrame([("A", 3), ("B", 4), ("C", 5)], "attr string, ndv long")
    risk = uncertainty.filter_risk(mined, flt.filter_rows(support, TOY, mined), cards, counts).join(mined.select("filter_id", "filter"), "filter_id")
    assert {r.filter: round(r.risk, 9) for r in risk.collect()} == {"A = 'a1'": round(2 / 3, 9), "B = 'b8'": 0.75, "A = 'a1' AND B = 'b8'": round(11 / 12, 9)}
    groups = flt.group_footprints(mined)
    dist = ranking.score_on_support(support, TOY, groups, mined, ranked, [Criterion("max", "N1"), Criterion("max", "N2")])
    by = {(r.group_id, r.crit_id): r.distance for r in dist.collect()}
    rep = {r.group_id: r.min_size for r in groups.collect()}
    assert sorted(by.values())[:2] == [70.0, 70.0] and 303.0 in by.values() and len(rep) == 2


def test_formulas():
    u = uncertainty
    assert math.isclose(u.p_tuple([6, 5]), 1 / 30)
    assert math.isclose(u.p_miss(1 / 30, 10), 0.7124713937580671) and math.isclose(u.p_miss(1 / 30, 20), 0.5076154869235626)
    assert math.isclose(u.combine_risk([u.p_miss(1 / 30, 10), u.p_miss(1 / 30, 20)]), 0.8584253672200192) and u.combine_risk([]) == 0
    assert math.isclose(u.p_at_least_one(4, 40, 12), 0.7759601706970128) and math.isclose(u.p_all(4, 40, 12, 5), 0.2813177592542264)
    assert math.isclose(u.hypergeom_pmf(4, 40, 12, 2), 0.27298391508917824) and math.isclose(sum(u.hypergeom_pmf(4, 40, 12, k) for k in range(5)), 1)
    assert [u.coverage_for(r) for r in (0.05, 0.1, 0.2, 0.3, 1.0)] == [0.5, 0.6, 0.7, 0.8, 1.0] and math.isclose(u.coverage_for(0.15), 0.65)
    seen = [u.coverage_theory(p) for p in (0.3, 0.6, 0.9, 1.0)]
    assert seen == sorted(seen) and seen[-1] == 1.0
    assert round(105.1 / 4.0 / 3.6, 1) == 7.3


def test_list_measures(spark):
    want = from_rows(spark, [("x", 1, "a", 3), ("x", 2, "b", 2), ("x", 3, "c", 1)]).withColumnRenamed("list_id", "id")
    got = from_rows(spark, [("x", 1, "b", 3), ("x", 2, "a", 2), ("x", 3, "d", 1)]).withColumnRenamed("list_id", "id")
    assert similarity.jaccard(want, got).first().jaccard == 0.5 and similarity.footrule(want, got).first().footrule == 4
    assert {similarity.kendall(want, got, p).first().kendall for p in (0.0, 0.5, 1.0)} == {2.0}
    assert similarity.l1_l2(want, got, "rank").first().l1 == 0
    h = spark.createDataFrame([("x", 0, 1), ("x", 3, 1)], "id string, cell int, freq long")
    g = spark.createDataFrame([("x", 0, 1), ("x", 4, 1)], "id string, cell int, freq long")
    assert math.isclose(similarity.emd_1d(h, g).first().emd, 0.5)


def test_hidden_query_is_found_and_counts(spark, sales):
    for k, levels, cands in ((5, {1: 66, 2: 277, 3: 232}, 8), (10, {1: 58, 2: 185, 3: 84}, 4)):
        ranked = make_list(sales, "c_name", WORKLOADS["WL2"], k)
        got = discover(sales, ranked, SALES, Config(kinds=("max",)))
        assert {r["size"]: r["count"] for r in got.filters.groupBy("size").count().collect()} == levels
        assert got.candidates.where("criterion = 'max(o_totalprice)'").count() == cands
        assert [r.filter for r in got.found.collect()] == ["p_type = 'MEDIUM'"]


def test_miner_is_sound_and_complete_and_closed(spark, sales):
    few = SALES.only(("p_type", "c_r_name", "l_returnflag", "o_year"))
    ranked = make_list(sales, "c_name", WORKLOADS["WL1"], 5)
    support = sup.fetch_support(sales, ranked, few).cache()
    for coverage in ("all", 0.6):
        mined = {r.filter: (r.covered, r.rows) for r in flt.mine_filters(support, few, coverage).collect()}
        levels = {r.filter: (r.covered, r.rows) for r in flt.mine_filters(support, few, coverage, plan="levels", prune="all_subsets").collect()}
        assert mined == levels
        for text in mined:
            parts = text.split(" AND ")
            assert all(" AND ".join(p for p in parts if p != x) in mined for x in parts if len(parts) > 1)
    some = flt.mine_filters(support, few, "none").where("covered >= 3").count()
    assert some == flt.mine_filters(support, few, 0.6).count()
    rate = sampling.sample_support(support, 0.6, "entities")
    assert flt.mine_filters(rate, few, 0.6).join(flt.mine_filters(support, few), "filter").count() == flt.mine_filters(support, few).count()


def test_smart_finds_what_all_finds(spark, sales):
    ranked = make_list(sales, "c_name", WORKLOADS["WL1"], 5)
    every = discover(sales, ranked, SALES, Config(kinds=("max",)))
    smart = discover(sales, ranked, SALES, Config(kinds=("max",), mode="first"))
    assert smart.found.join(every.found, "sql", "left_anti").isEmpty() and smart.found.count() == 1
    row = every.found.first()
    assert [tuple(r) for r in to_df(sales, "c_name", every.candidates.where(f"qid = {row.qid}").first(), 5).collect()] == [(r.entity, r.score) for r in ranked.orderBy("rank").collect()]
    assert spec_of(every.candidates.first()).criterion.agg == "max"


def test_no_candidate_is_dropped_unasked(spark, caplog):
    assert Config().max_filters is None and Config().keep_candidates is None
    base, ranked = toy(spark), from_rows(spark, LIST)
    parts = discover(base, ranked, TOY, Config(kinds=("max",), approximate=True, at_once=2))
    n = parts.candidates.count()
    whole = validate.run_batch(base, TOY, parts.candidates, ranked, parts.criteria)
    assert n > 2 and parts.verdicts.count() == n and parts.verdicts.exceptAll(whole).isEmpty() and parts.found.count() > 0
    assert flt.mine_filters(sup.fetch_support(base, ranked, TOY), TOY, 0.4, max_filters=1).count() == 1 and "max_filters = 1 leaves out" in caplog.text


def test_sampled_discovery_on_amplified_rows(spark, sales):
    ranked = make_list(sales, "c_name", WORKLOADS["WL2"], 5)
    names = [r.entity for r in ranked.collect()]
    few = SALES.only(("p_type", "c_r_name", "l_returnflag"), ("o_totalprice", "l_quantity"))
    grown = variation.amplify(sales.where(sales.c_name.isin(names)), few, 5, 1).cache()
    target = make_list(grown, "c_name", WORKLOADS["WL2"], 5)
    got = discover(grown, target, few, Config(kinds=("max",), rate=0.5, coverage=0.8))
    assert "p_type = 'MEDIUM'" in {r.filter for r in got.found.collect()}
    s = got.candidates.agg({"suitability": "min"}).first()[0], got.candidates.agg({"suitability": "max"}).first()[0]
    assert 0 <= s[0] <= s[1] <= 1


def test_sampling_sizes(spark, sales):
    ranked = make_list(sales, "c_name", WORKLOADS["WL2"], 5)
    support = sup.fetch_support(sales, ranked, SALES).cache()
    full = {r.epos: r.total for r in sampling.full_counts(support).collect()}
    part = {r.epos: r["count"] for r in sampling.sample_support(support, 0.3).groupBy("epos").count().collect()}
    assert part == {e: math.ceil(round(n * 0.3, 9)) for e, n in full.items()}
    assert sampling.sample_support(support, 1.0).count() == support.count()


def test_catalog_and_proposals(spark, sales):
    stats = catalog.build(sales, SALES)
    ranked = make_list(sales, "c_name", WORKLOADS["WL2"], 5)
    assert ranking.propose_columns(stats, ranked).where("measure = 'o_totalprice'").count() == 1
    fit = {r.measure for r in ranking.admissible(stats["column_stats"], ranked).where("admissible").collect()}
    assert fit == {"o_totalprice"}
    got = discover(sales, ranked, SALES, Config(kinds=("max",)), stats)
    assert got.found.count() == 1


def test_edge_lists(spark, sales):
    empty = from_rows(spark, [])
    assert discover(sales, empty, SALES, Config(kinds=("max",))).found.count() == 0
    assert discover(sales, from_rows(spark, [("L", 1, "nobody", 1.0)]), SALES, Config(kinds=("max",))).found.count() == 0
    twice = toy(spark, [(1, "a", "x'y", "p", "q", 9, 1, 1), (2, "a", "x'y", "p", "q", 8, 1, 1), (3, "b", "x'y", None, "q", 7, 1, 1), (4, "c", "z", "p", "q", None, 1, 1)])
    ranked = make_list(twice, "E", Spec((("A", "x'y"),), Criterion("none", "N1")), 3)
    got = discover(twice, ranked, TOY, Config(kinds=("none",)))
    assert "A = 'x''y'" in {r.filter for r in got.found.collect()}
    ascending = Spec((("A", "x'y"),), Criterion("min", "N1"), descending=False)
    low = make_list(twice, "E", ascending, 2)
    assert discover(twice, low, TOY, Config(kinds=("min",))).found.where("filter = \"A = 'x''y'\"").count() == 1


def test_exhaustive_agrees(spark, sales):
    few = SALES.only(("p_type", "c_r_name", "l_returnflag"), ("o_totalprice",))
    ranked = make_list(sales, "c_name", WORKLOADS["WL1"], 5)
    brute = {(r.filter, r.criterion) for r in baselines.enumerate_all(sales, ranked, few, [Criterion("max", "o_totalprice")], 2).collect()}
    got = {(r.filter, r.criterion) for r in discover(sales, ranked, few, Config(kinds=("max",), max_size=2)).found.collect()}
    assert got == brute and got


def test_pair_sums_by_join(spark):
    sums = spark.createDataFrame([("L", 0, e, m, Decimal(v)) for e, row in enumerate([(1, 2, 5), (4, 1, 9)]) for m, v in zip("xyz", row, strict=True)], "list_id string, group_id int, epos int, measure string, total decimal(22,2)")
    want = spark.createDataFrame([("L", 0, Decimal(3), 2), ("L", 1, Decimal(5), 2)], "list_id string, epos int, score decimal(22,2), m int")
    assert [tuple(r) for r in ranking.pair_sums_by_join(sums, want).select("a", "b").collect()] == [("x", "y")]


def test_inputs_outputs_and_plans(spark, sales, tmp_path):
    ranked = make_list(sales, "c_name", WORKLOADS["WL2"], 5)
    for fmt in ("csv", "json", "orc", "parquet"):
        writer = ranked.coalesce(1).write.option("header", True) if fmt == "csv" else ranked.write
        writer.format(fmt).save(f"{tmp_path}/{fmt}")
        assert read_list(spark, f"{tmp_path}/{fmt}", fmt).count() == 5
    write_report(ranked, f"{tmp_path}/report", "json", "list_id")
    near = write_clustered(sales, "c_name", f"{tmp_path}/near", 4)
    plan = sup.fetch_support(near, ranked, SALES, "inlist")._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters" in plan and "In(c_name" in plan.replace("In(c_name, ", "In(c_name")
    join = sup.fetch_support(near, ranked, SALES).select("c_name", "p_type")._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in join
    profile = infer_profile(sales.drop("tkey", "l_orderkey"), "c_name")
    assert "p_type" in profile.predicates and "o_totalprice" in profile.measures
    text = "SELECT c_name, max(o_totalprice) FROM base WHERE p_type = 'MEDIUM' GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 5"
    assert explain_sql(sales, text, SALES, Config(kinds=("max",))).found.where("filter = \"p_type = 'MEDIUM'\"").count() == 1
    assert len(templates(sales, "c_name", ["p_type", "l_returnflag", "c_r_name"], [Criterion("max", "o_totalprice")], (1, 2), per=1)) == 2
    assert run_spec(sales, "c_name", WORKLOADS["WL6"], 100).count() < 100


def test_late_rows_and_restart(spark, tmp_path):
    rows = [(i, f"2024-01-0{d} {h:02d}:00:00", 1, "click", 1.0, "{}") for i, (d, h) in enumerate([(1, 1), (1, 2), (2, 5), (1, 3), (3, 1)])]
    df = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double, props string").selectExpr("event_id", "cast(ts as timestamp_ntz) ts", "user_id", "event_type", "value", "props")
    for part in ("event_id < 3", "event_id = 3", "event_id = 4"):  # the fourth row comes a day late
        df.where(part).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
        board = stream.leaderboard(stream.read_events(spark, f"{tmp_path}/in")).writeStream.format("parquet").option("checkpointLocation", f"{tmp_path}/cp").option("path", f"{tmp_path}/out").outputMode("append").trigger(availableNow=True).start()
        board.awaitTermination()
    got = {(str(r.start)[:10], r.n) for r in spark.read.parquet(f"{tmp_path}/out").collect()}
    assert ("2024-01-01", 2) in got and ("2024-01-01", 3) not in got


def test_small_lists_are_solved_alike_by_both_plans(spark, sales):
    few = SALES.only(("p_type", "c_r_name", "l_returnflag", "o_year"), ("l_quantity", "o_totalprice"))
    lists = make_list(sales, "c_name", WORKLOADS["WL1"], 5, "a").union(make_list(sales, "c_name", Spec((("p_type", "SMALL"),), Criterion("none", "l_quantity")), 5, "b"))
    kinds = ("max", "avg", "sum", "sum+", "sum*", "none", "min", "count")
    found = [discover(sales, lists, few, Config(kinds=kinds, plan=plan)) for plan in ("local", "expand")]
    of = lambda x: sorted((r.list_id, r.filter, r.criterion, r.qid) for r in x.candidates.collect())
    mined = lambda x: sorted((r.list_id, r.filter_id, r.filter, r.covered, r.rows, r.size) for r in x.filters.collect())
    assert of(found[0]) == of(found[1]) and mined(found[0]) == mined(found[1]) and len(of(found[0])) > 0


def test_search_leaves_out_columns_that_nothing_proposes(spark, sales):
    few = SALES.only(("p_type", "c_r_name"), ("l_quantity", "o_totalprice", "l_discount"))
    ranked, stats, leaves = make_list(sales, "c_name", WORKLOADS["WL2"], 5), catalog.build(sales, few), []
    support = sup.fetch_support(sales, ranked, few).cache()
    mined = flt.mine_filters(support, few, max_size=2, plan="expand").cache()
    crits = ranking.criteria(few.measures, ("max", "sum"))
    got = search(support, few, flt.group_footprints(mined), mined, ranked, crits, stats, stop=True, leaves=leaves)
    assert {crits[r.crit_id].text for r in got.collect()} == {"max(o_totalprice)"}
    # Scores of some hundred thousands rule out the other columns, and a solved list reaches no later type.
    assert [(kind, texts) for kind, _, texts, _ in leaves] == [("max", ["max(o_totalprice)"])]


def test_results_shuffle_no_more_than_the_first_rows(spark, sales):
    """Many filters: atoms are compared without lambdas, and a task keeps a candidate's first k rows before the shuffle."""
    from pyspark.sql import functions as F

    from ranklens.plans.discover import find_candidates

    ranked = make_list(sales, "c_name", WORKLOADS["WL1"], 5)
    config = Config(kinds=("max",), max_size=2, plan="expand", approximate=True)
    cands, _, _, crits, _ = find_candidates(sales, ranked, SALES, config)
    assert cands.select("filter").distinct().count() > validate.AS_COLUMNS
    found = validate.results(sales, SALES, cands, ranked, crits)
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "WindowGroupLimit" in plan and "forall" not in plan
    some = cands.orderBy("position").limit(3).collect()
    for row in some:
        want = [(r["entity"], r["score"]) for r in to_df(sales, "c_name", row, 5).collect()]
        got = [(r["got"], r["value"]) for r in found.where(F.col("qid") == row["qid"]).orderBy("rank").collect()]
        assert got == want


def test_stored_base_is_the_joined_one(spark, sales):
    """Keys in text are not stored, nor do the joins' shuffles stay; the rows are the same."""
    from ranklens.sources import relations

    base = relations.sales_base(spark, SF)
    path = relations._BASES[spark.sparkContext.applicationId, SF]
    assert {"tid", "tkey"}.isdisjoint(spark.read.parquet(path).columns)
    assert base.columns == sales.columns
    assert base.exceptAll(sales).isEmpty() and sales.exceptAll(base).isEmpty()


def test_hypergeom_curve_reads_a_table(spark):
    """The curves are those of the orders at hand, and each sums to one."""
    from pyspark.sql import functions as F

    from ranklens.registry import queries

    curve = queries()["hypergeom_curve"](spark, SF)
    assert [f.rsplit("/", 1)[-1] for f in curve.inputFiles()] == ["lineitem.parquet"]
    sums = curve.groupBy("total", "matching", "drawn").agg(F.sum("pmf").alias("p")).collect()
    assert sums and all(abs(r["p"] - 1) < 1e-6 for r in sums)


def test_base_is_joined_in_turns_and_aggregated_by_entity_without_a_shuffle(spark, sales, monkeypatch):
    """However many turns, the same rows; entities lie in one bucket each, which a scan of the base keeps."""
    from pyspark.sql import functions as F

    from ranklens.sources import relations

    monkeypatch.setattr(relations, "TURN_ROWS", 2_500)
    monkeypatch.setattr(relations, "_BASES", {})
    base = relations.sales_base(spark, SF)
    assert base.exceptAll(sales).isEmpty() and sales.exceptAll(base).isEmpty()
    per = base.select(F.explode(F.array(F.lit(1), F.lit(2))).alias("_fid"), F.col("c_name").cast("string").alias("entity")).groupBy("_fid", "entity").count()
    assert "Exchange" not in per._jdf.queryExecution().executedPlan().toString()
