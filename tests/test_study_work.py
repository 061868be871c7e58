"""What the sampling study leaves out because no result hangs on it, and that results stay the same."""

import numpy as np
import pyarrow as pa

import __spark_entry__ as entry_points
from ranklens import registry_study
from ranklens.operators import grown
from ranklens.plans import study
from ranklens.sources import relations
from ranklens.sources.ranked import Criterion
from ranklens.sources.relations import SALES, RelationProfile


def test_copies_that_reach_no_place_are_not_worked_out(monkeypatch):
    draw, n = np.random.default_rng(3), 6_000
    table = lambda at: pa.table({"_entity": [f"e{at}-{x}" for x in draw.integers(0, 500, n)], "_key": [f"{at}|{i * 37}" for i in range(n)], "kind": [str(x) for x in draw.integers(0, 4, n)], "price": draw.integers(-500, 90_000, n), "size": draw.integers(1, 50, n) * 100})
    tables, crits, growth = [table(0), table(1)], [Criterion("max", "price"), Criterion("max", "size")], grown.Growth(4.0, 1.0)
    filters = {1: (("kind", "1"),), 2: (("kind", "3"),), 3: ()}
    hashed, lots = [0], grown.Keys.lots
    monkeypatch.setattr(grown.Keys, "lots", lambda self, end: (hashed.__setitem__(0, hashed[0] + self.n), lots(self, end))[1])

    def run(ways):
        best, hashed[0] = {}, 0
        for t in tables:
            grown.answer(t, RelationProfile("who", ("kind",), ("price", "size")), growth, filters, {f: [0, 1] for f in filters}, crits, 10, best, ways)
        return {x: rows for x, rows in best.items() if x[2]}, hashed[0]

    want, all_of_them = run((True, False))  # a rising list needs every copy
    got, some = run((True,))
    assert got == want and len(got) == 6 and 2 * some < all_of_them


def test_filters_are_counted_without_candidates(spark, monkeypatch):
    def none(*_, **__):
        raise AssertionError("validated")

    monkeypatch.setattr(registry_study, "_KEPT", {})
    monkeypatch.setattr(grown, "results", none)
    rows = entry_points.queries()["study_filters"](spark, "/root/testdata/sf0.001").collect()
    assert sorted((r["size"], r["percent"]) for r in rows) == [(s, p) for s in (1, 3) for p in (5, 10, 20, 30, 100)] and all(r["filters"] > 0 for r in rows)


def test_cardinalities_come_from_one_scan(spark):
    base = study.study_base(spark, "/root/testdata/sf0.001")
    found = study.cardinality(base, study.STUDY)
    assert found._jdf.queryExecution().optimizedPlan().toString().count("Relation ") == 1
    assert {r["attr"]: r["ndv"] for r in found.collect()} == {c: base.select(c).distinct().count() for c in study.STUDY.predicates}


def test_narrow_base_takes_half_of_the_turns(spark, monkeypatch):
    turns, joined = [], relations._joined
    monkeypatch.setattr(relations, "_BASES", {})
    monkeypatch.setattr(relations, "TURN_ROWS", 500)
    monkeypatch.setattr(relations, "_joined", lambda s, d, part_of=(0, 1): (turns.append(part_of), joined(s, d, part_of))[1])
    narrow = study.study_base(spark, "/root/testdata/sf0.001")
    assert turns == [(i, 4) for i in range(4)] and narrow.count() == spark.read.parquet("/root/testdata/sf0.001/lineitem.parquet").count()
    assert relations.TURNS == 8 and 2 * len(study.STUDY.predicates + study.STUDY.measures) <= len(SALES.predicates + SALES.measures)
