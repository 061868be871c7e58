"""Reading a base bucket by bucket, each on its own in Python: an entity's rows lie in one bucket, so nothing is shuffled by entity."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ranklens.sources.ranked import summary
from ranklens.sources.session import conf_set, cut

#: Buckets a task takes in turn.
BUCKETS = 16
_AS_STORED = ("spark.sql.sources.bucketing.autoBucketedScan.enabled", "false")


def lies_by(base: DataFrame, entity: str) -> bool:
    """Whether a scan of base gives each entity's rows in one partition, by a hash of the entity alone."""
    with conf_set(base.sparkSession, *_AS_STORED):
        plan = base.select(entity)._jdf.queryExecution().executedPlan()
        return "Bucketed: true" in plan.toString() and "Exchange" not in plan.toString() and plan.outputPartitioning().toString().startswith(f"hashpartitioning({entity}#") and plan.outputPartitioning().expressions().size() == 1


def tables(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """The rows of one bucket after another, by their first column."""
    held, bucket, done = [], None, set()
    for batch in batches:
        column = batch.column(0).to_numpy()
        for lo, hi in zip(edges := [0, *(np.flatnonzero(np.diff(column)) + 1), len(column)], edges[1:], strict=False):
            if lo == hi:
                continue
            if column[lo] != bucket:
                if held:
                    yield pa.Table.from_batches(held).drop_columns(["_bucket"])
                    held = []
                bucket = column[lo]
                if bucket in done:
                    raise ValueError(f"bucket {bucket} lies in several places")
                done.add(bucket)
            held.append(batch.slice(lo, hi - lo))
    if held:
        yield pa.Table.from_batches(held).drop_columns(["_bucket"])


def each(rows: DataFrame, entity: str, columns: list[Column], run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], ddl: str) -> DataFrame:
    """What run makes of the columns of rows, which come bucket by bucket with the bucket's number first. Rows that don't
    lie in buckets are shuffled by entity first."""
    spark = rows.sparkSession
    with conf_set(spark, *_AS_STORED):
        plan = rows.select(*columns)._jdf.queryExecution().executedPlan()
        buckets = plan.outputPartitioning().numPartitions()
        if "Bucketed: true" not in plan.toString():
            buckets = int(spark.conf.get("spark.sql.shuffle.partitions"))
            rows = rows.repartition(buckets, entity)
        tasks = min(buckets, max(4 * spark.sparkContext.defaultParallelism, -(-buckets // BUCKETS)))
        numbered = rows.select(F.pmod(F.hash(entity), F.lit(buckets)).alias("_bucket"), *columns).coalesce(tasks)
        return cut(numbered.mapInArrow(run, ddl))


def placed(top: DataFrame, named: DataFrame, ranked: DataFrame, most: int) -> DataFrame:
    """list_id, qid, rank, got, value: the first k rows of each candidate, of the tasks' first entities by filter,
    criterion and direction (_fid, crit_id, got, value, falling)."""
    order = Window.partitionBy("_fid", "crit_id", "falling").orderBy(F.when(F.col("falling"), -F.col("value")).otherwise(F.col("value")), "got")
    first = top.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= F.lit(most))
    asked = named.select("list_id", "qid", "_fid", "crit_id").join(F.broadcast(summary(ranked).select("list_id", "k", F.col("descending").alias("falling"))), "list_id")
    return first.join(asked, ["_fid", "crit_id", "falling"]).where("rank <= k").select("list_id", "qid", "rank", "got", "value")
