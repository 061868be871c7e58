"""What joining the base works out once a table, not once a line."""

from pyspark.sql import functions as F

from ranklens.sources import relations

SF = "/root/testdata/sf0.001"


def test_numbers_become_decimals_in_their_own_table(spark):
    plan = relations._joined(spark, SF)._jdf.queryExecution().optimizedPlan().toString()
    assert "cast(" not in plan[: plan.index("Join")] and plan.count("as decimal(") == len(relations.SALES.measures)


def test_whole_numbers_are_those_of_round(spark):
    rows = spark.range(60_000).select(F.when(F.col("id") % 3 == 0, F.col("id") / 8 - 3000).when(F.col("id") % 3 == 1, F.rand(1) * F.pow(F.lit(10.0), F.col("id") % 16) - F.col("id")).otherwise(F.round(F.rand(2) * 1e6, 2) * 100).alias("d"))
    assert rows.where(~relations.whole(F.col("d")).eqNullSafe(F.round("d").cast("long"))).isEmpty()
    assert spark.range(1).select(relations.whole(F.lit(None).cast("double")).alias("x")).first()["x"] is None
