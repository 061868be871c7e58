"""Amplified relations folded as they are read, against their rows made one by one."""

import glob

import pytest
from pyspark.sql import functions as F

from ranklens.operators import grown, validate, variation
from ranklens.plans import study
from ranklens.sources.ranked import Criterion, Spec, make_list
from ranklens.sources.relations import RelationProfile, sales_base
from ranklens.sources.session import shared_root

FEW = RelationProfile("who", ("kind", "place"), ("price", "size"))
GROWTH = (9.0, 3.0)  # copies of one and of two digits


@pytest.fixture(scope="module")
def small(spark):
    rows = spark.range(300).select(
        F.xxhash64("id").alias("tid"),
        F.concat(F.col("id").cast("string"), F.repeat(F.lit("x"), (F.col("id") % 3 * 30).cast("int"))).alias("tkey"),  # keys of one block and of two
        F.when(F.col("id") % 11 > 0, F.concat(F.lit("é"), (F.col("id") % 11).cast("string"))).alias("who"),
        F.when(F.col("id") % 5 > 0, (F.col("id") % 5).cast("string")).alias("kind"),
        (F.col("id") % 3).cast("string").alias("place"),
        F.when(F.col("id") % 7 > 0, (F.col("id") * 7 % 90) - 20 + F.col("id") % 10 / 10).cast("decimal(12,2)").alias("price"),
        (F.col("id") % 13).cast("decimal(12,2)").alias("size"),
    )
    return rows.cache()


def wanted(spark, base, crits):
    """Every filter of one or two atoms with every criterion, as candidates of a list that falls and of one that rises."""
    whole = variation.amplify(base, FEW, *GROWTH)
    one, two = make_list(whole, "who", Spec((), crits[0]), 4, "falling"), make_list(whole, "who", Spec((), crits[0], False), 4, "rising")
    atoms = [[("kind", "1")], [("place", "2")], [("kind", "3"), ("place", "0")], [("kind", "none")]]
    rows = [(i, n * len(crits) + c, [{"attr": a, "val": v} for a, v in x], {"attr": x[0][0], "val": x[0][1]}, c) for i in ("falling", "rising") for n, x in enumerate(atoms) for c in range(len(crits))]
    cands = spark.createDataFrame(rows, "list_id string, qid int, atoms array<struct<attr string, val string>>, anchor struct<attr string, val string>, crit_id int")
    return whole, cands, one.union(two)


@pytest.mark.parametrize("crits", [[Criterion("max", "price"), Criterion("max", "size")], [Criterion("sum", "price", "size", "+"), Criterion("sum", "size")]])
@pytest.mark.parametrize("bucketed", [True, False])
def test_results_are_those_of_the_rows(spark, small, crits, bucketed):
    if bucketed:
        small.repartition(5, "who").write.mode("overwrite").bucketBy(5, "who").saveAsTable("grown_small")
        base = spark.table("grown_small")
    else:
        base = small
    whole, cands, ranked = wanted(spark, small, crits)
    tuples = lambda df: sorted(((r["list_id"], r["qid"], r["rank"], r["got"], r["value"]) for r in df.collect()), key=str)
    want = tuples(validate.results(whole, FEW, cands, ranked, crits))
    assert tuples(grown.results(grown.Growth(*GROWTH))(base, FEW, cands, ranked, crits)) == want and len(want) > 30


def test_hidden_lists_are_those_of_the_rows(spark, small):
    whole = variation.amplify(small, FEW, *GROWTH)
    specs = [Spec((("kind", "2"),), Criterion("max", "size")), Spec((("place", "1"), ("kind", "4")), Criterion("max", "price"), False)]
    for spec, got in zip(specs, grown.hidden(small.where("who is not null"), FEW, grown.Growth(*GROWTH), specs, 5), strict=True):
        assert got == [(r["rank"], r["entity"], r["score"]) for r in make_list(whole.where("who is not null"), "who", spec, 5).collect()]


def test_other_criteria_are_refused(small):
    with pytest.raises(ValueError):
        grown.hidden(small, FEW, grown.Growth(*GROWTH), [Spec((), Criterion("avg", "size"))], 5)


def test_study_stores_no_amplified_row(spark):
    """The study's relation holds the rows of lineitem and no copy of them, and its lists are those of the copies."""
    d = "/root/testdata/sf0.001"
    base = study.study_base(spark, d)
    assert base.count() == sales_base(spark, d).count()
    assert not glob.glob(f"{shared_root(spark)}/ranklens/study-*")
    spec = study.QUERIES["sum+", 2]
    whole = variation.amplify(base, study.STUDY, *study.GROWTH)
    got = grown.hidden(base, study.STUDY, grown.Growth(*study.GROWTH), [spec], 10)[0]
    assert got == [(r["rank"], r["entity"], r["score"]) for r in make_list(whole, "c_name", spec, 10).collect()]


def test_cardinalities_are_those_of_the_copies(spark, small):
    got = {r["attr"]: r["ndv"] for r in study.cardinality(small, FEW).collect()}
    assert got == {"kind": 4, "place": 3}
