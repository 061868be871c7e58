"""Greatest and least values of many filters, bucket by bucket, against the rows that the filters select."""

from itertools import combinations

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from ranklens.operators import catalog, extremes, validate, variation
from ranklens.operators.sampling import lot
from ranklens.sources.ranked import Criterion, Spec, make_list
from ranklens.sources.relations import RelationProfile
from ranklens.sources.session import shared_folder

MANY = RelationProfile("who", ("kind", "place", "shade"), ("price", "size"))
CRITS = [Criterion("max", "price"), Criterion("min", "size"), Criterion("min", "price"), Criterion("max", "size"), Criterion("sum", "size")]


@pytest.fixture(scope="module")
def stored(spark):
    rows = spark.range(2_000).select(
        F.xxhash64("id").alias("tid"),
        F.col("id").cast("string").alias("tkey"),
        F.when(F.col("id") % 41 > 0, F.concat(F.lit("é"), (F.col("id") * 7 % 41).cast("string"))).alias("who"),
        F.when(F.col("id") % 6 > 0, (F.col("id") % 6).cast("string")).alias("kind"),
        (F.col("id") % 7).cast("string").alias("place"),
        (F.xxhash64("id") % 5).cast("string").alias("shade"),
        F.when(F.col("id") % 9 > 0, (F.xxhash64("id") % 500) / 10).cast("decimal(12,2)").alias("price"),
        (F.col("id") % 13).cast("decimal(12,2)").alias("size"),
    )
    path = shared_folder(spark, "extremes")  # a folder of its own, so that an earlier run's is not in the way
    rows.repartition(5, "who").write.bucketBy(5, "who").option("path", path).saveAsTable("extremes_small")
    return spark.table("extremes_small")


def candidates(spark, base):
    atoms = sorted({(c, r[c]) for c in MANY.predicates for r in base.select(c).distinct().collect() if r[c] is not None})
    filters = [[a] for a in atoms] + [[a, b] for a, b in combinations(atoms, 2) if a[0] != b[0]] + [[("kind", "none")]]
    rows = [(i, n * len(CRITS) + c, [{"attr": a, "val": v} for a, v in x], {"attr": x[0][0], "val": x[0][1]}, c) for i in ("falling", "rising") for n, x in enumerate(filters) for c in range(len(CRITS))]
    cands = spark.createDataFrame(rows, "list_id string, qid int, atoms array<struct<attr string, val string>>, anchor struct<attr string, val string>, crit_id int")
    assert len(filters) > validate.AS_COLUMNS
    return cands, make_list(base, "who", Spec((), CRITS[0]), 4, "falling").union(make_list(base, "who", Spec((), CRITS[0], False), 6, "rising"))


def test_results_of_many_filters_are_those_of_their_rows(spark, stored, monkeypatch):
    """Rows changed as they are read; a sum still meets the rows of its filters, and only it does."""
    changed = variation.update(stored, "kind", 0.3)
    cands, ranked = candidates(spark, stored)
    tuples = lambda df: sorted(((r["list_id"], r["qid"], r["rank"], r["got"], r["value"]) for r in df.collect()), key=str)
    want = tuples(validate.results(changed.repartition(3).cache(), MANY, cands, ranked, CRITS))
    met, asked = validate.matched_rows, []
    monkeypatch.setattr(validate, "matched_rows", lambda base, profile, need: asked.append([c.agg for _, c in need.crits]) or met(base, profile, need))
    assert tuples(validate.results(changed, MANY, cands, ranked, CRITS)) == want and len(want) > 3_000
    assert asked == [["sum"]]
    other = stored.select("tid", F.concat("who", F.lit("")).alias("who"), *MANY.predicates, *MANY.measures)
    assert tuples(validate.results(other, MANY, cands, ranked, CRITS)) == tuples(validate.results(stored, MANY, cands, ranked, CRITS))
    assert len(asked) == 3 and len(asked[1]) == 5  # rows that don't lie by the entity meet their filters


@pytest.mark.parametrize("prefix, rare", [(4_096, 500), (40, 5), (40, 1_000), (7, 0)])
def test_first_entities_whatever_is_looked_at_first(monkeypatch, prefix, rare):
    monkeypatch.setattr(extremes, "PREFIX", prefix)
    monkeypatch.setattr(extremes, "RARE", rare)
    draw = np.random.default_rng(prefix + rare)
    crits = {0: Criterion("max", "m"), 1: Criterion("min", "m"), 4: Criterion("max", "t")}
    filters = {7: (("a", "0"),), 8: (("a", "1"), ("b", "2")), 9: (("b", "0"), ("a", "3")), 10: (), 11: (("b", "9"),), 12: (("a", "3"), ("a", "1"))}
    firsts, every = extremes.Firsts(filters, {f: list(crits) for f in filters}, crits, 3, (True, False)), []
    for bucket in range(6):
        n = int(draw.integers(1, 400))
        rows = [(None if e == 0 else f"{bucket}/{e}", str(a), str(b), None if m == 0 else float(m), float(t)) for e, a, b, m, t in zip(*(draw.integers(0 if bucket == 0 else 1, hi, n) for hi in (30, 12, 9, 200, 4)), strict=True)]
        every += rows
        firsts.take(pa.table([pa.array(c, kind) for c, kind in zip(zip(*rows, strict=True), [pa.string()] * 3 + [pa.float64()] * 2, strict=True)], names=["_entity", "a", "b", "m", "t"]))
    got: dict = {}
    for fid, i, name, value, falling in firsts.rows():
        got.setdefault((fid, i, falling), []).append((name, value))
    for fid, atoms in filters.items():
        for i, c in crits.items():
            best: dict = {}
            for e, a, b, m, t in every:
                value = m if c.a == "m" else t
                if value is not None and all({"a": a, "b": b}[x] == v for x, v in atoms):
                    best[e] = value if e not in best else max(best[e], value) if c.agg == "max" else min(best[e], value)
            for falling in (True, False):
                want = sorted(best.items(), key=lambda x: (-x[1] if falling else x[1], x[0] is not None, x[0] or ""))[:3]
                assert got.get((fid, i, falling), []) == want


def test_changed_rows_and_cardinalities_are_as_before(spark, stored):
    for rate in (0.0, 0.1, 0.37, 1.0):
        both = stored.select(variation.below("tkey", 2, rate).alias("x"), (lot("tkey", 2) < F.lit(int(variation.SPAN * rate))).alias("y"))
        assert both.where("x <> y OR x IS NULL").isEmpty()
    new = variation.update(stored, "kind", 0.3).withColumn("shade", F.lit(None).cast("string"))
    want = new.agg(*[F.count_distinct(c).alias(c) for c in MANY.predicates]).first().asDict()
    assert {r["attr"]: r["ndv"] for r in catalog.predicate_cardinality(new, MANY).collect()} == want
    assert {r["ndv"] for r in catalog.predicate_cardinality(new.limit(0), MANY).collect()} == {0}
    assert "Expand" not in catalog.predicate_cardinality(new, MANY)._jdf.queryExecution().executedPlan().toString()
