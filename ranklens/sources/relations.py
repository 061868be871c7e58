"""Base relations: one wide table with an entity column, predicate columns and measures."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ranklens.sources.session import shared_folder, shuffles_dropped


@dataclass(frozen=True)
class RelationProfile:
    """Roles of a relation's columns. Keys are never measures."""

    entity: str
    predicates: tuple[str, ...]
    measures: tuple[str, ...]
    tid: str = "tid"
    types: dict[str, str] = field(default_factory=dict)

    def only(self, predicates: tuple[str, ...] | None = None, measures: tuple[str, ...] | None = None) -> RelationProfile:
        return replace(self, predicates=predicates or self.predicates, measures=measures or self.measures)


SALES = RelationProfile(
    "c_name",
    ("c_mktsegment", "c_n_name", "c_r_name", "o_orderstatus", "o_orderpriority", "p_name", "p_brand", "p_type", "s_name", "s_n_name", "s_r_name", "l_returnflag", "l_linestatus", "o_year", "l_year"),
    ("l_quantity", "l_extendedprice", "l_discount", "l_tax", "o_totalprice", "c_acctbal", "s_acctbal", "p_retailprice", "p_size"),
)
EVENTS = RelationProfile("user_id", ("event_type", "k", "hour", "weekday", "day"), ("value", "k_num"))


def infer_profile(df: DataFrame, entity: str, tid: str = "tid", max_distinct: int = 100) -> RelationProfile:
    """Roles by type, name and approximate distinct counts: strings, booleans and integers of few values may stand in
    atoms; numbers that aren't keys are measures."""
    numeric = [f.name for f in df.schema if isinstance(f.dataType, T.NumericType) and f.name not in (entity, tid) and not f.name.endswith(("key", "_id"))]
    textual = [f.name for f in df.schema if isinstance(f.dataType, (T.StringType, T.BooleanType)) and f.name != entity]
    whole = [f.name for f in df.schema if isinstance(f.dataType, T.IntegralType) and f.name in numeric]
    seen = df.agg(*[F.approx_count_distinct(c).alias(c) for c in textual + whole]).first() if textual + whole else {}
    small = [c for c in whole if seen[c] <= max_distinct]
    return RelationProfile(entity, tuple(textual + small), tuple(numeric), tid)


def load(spark: SparkSession, sf_dir: str, table: str, columns: list[str] | None = None, where: Column | None = None) -> DataFrame:
    """A table's columns; projection and filter reach the Parquet scan."""
    df = spark.read.parquet(f"{sf_dir}/{table}.parquet")
    df = df.where(where) if where is not None else df
    return df.select(*columns) if columns else df


def money(column: str, scale: int = 12) -> Column:
    return F.col(column).cast(f"decimal({scale},2)").alias(column)


def whole(value: Column) -> Column:
    """round(value) of a double as long: the same halves away from zero, without the way through decimal text where there is none."""
    near = F.rint(value)
    return F.when(F.abs(value - near) == 0.5, F.round(value)).otherwise(near).cast("long")


#: A dimension of at most this many rows is broadcast.
BROADCAST_ROWS = 200_000


def _dimension(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def _joined(spark: SparkSession, sf_dir: str, part_of: tuple[int, int] = (0, 1)) -> DataFrame:
    """lineitem with its order, customer, part and supplier, and the nations and regions of the latter two.

    Nation and region are broadcast, other dimensions up to BROADCAST_ROWS. Beyond, the narrowest rows are shuffled
    first: lineitem meets part before it meets orders that have their customer already. Numbers become decimals in the
    table they come from, not once a line. part_of (i, n): the lines of every n-th order alone, by a hash."""
    narrow = {"l_discount": 4, "l_tax": 4}

    def t(name: str, *cols: str) -> DataFrame:
        df = load(spark, sf_dir, name, list(cols))
        cents = [whole(F.col("l_extendedprice") * 100).alias("_cents")] if name == "lineitem" else []
        return df.select(*[money(c, narrow.get(c, 12)) if c in SALES.measures else F.col(c) for c in cols], *cents)

    mine = lambda df, c: df.where(F.pmod(F.xxhash64(c), F.lit(part_of[1])) == part_of[0]) if part_of[1] > 1 else df
    place = t("nation", "n_nationkey", "n_name", "n_regionkey").join(F.broadcast(t("region", "r_regionkey", "r_name")), F.col("n_regionkey") == F.col("r_regionkey"))
    of = lambda p: F.broadcast(place.select(F.col("n_nationkey").alias(f"{p}_nationkey"), F.col("n_name").alias(f"{p}_n_name"), F.col("r_name").alias(f"{p}_r_name")))
    customer = _dimension(t("customer", "c_custkey", "c_name", "c_nationkey", "c_acctbal", "c_mktsegment"))
    supplier = _dimension(t("supplier", "s_suppkey", "s_name", "s_nationkey", "s_acctbal"))
    part = _dimension(t("part", "p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice"))
    orders = mine(t("orders", "o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority"), "o_orderkey").withColumn("o_year", F.year("o_orderdate").cast("string")).drop("o_orderdate")
    line = mine(t("lineitem", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"), "l_orderkey").withColumn("l_year", F.year("l_shipdate").cast("string")).drop("l_shipdate")
    bought = orders.join(customer, F.col("o_custkey") == F.col("c_custkey")).join(of("c"), "c_nationkey")
    wide = (
        line.join(part, F.col("l_partkey") == F.col("p_partkey"))
        .join(bought, F.col("l_orderkey") == F.col("o_orderkey"))
        .join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
        .join(of("s"), "s_nationkey")
    )
    return wide.select("c_name", *SALES.predicates, *SALES.measures, "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "_cents")


def _keyed(joined: DataFrame, profile: RelationProfile = SALES) -> DataFrame:
    """With the row's key in text and its hash, which follow from its keys and price."""
    key = F.concat_ws("|", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "_cents")
    return joined.select(F.xxhash64(key).alias("tid"), key.alias("tkey"), "c_name", *profile.predicates, *profile.measures, "l_orderkey", "l_linenumber")


def sales_wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _keyed(_joined(spark, sf_dir))


def events_wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events with the number in its JSON and parts of its time."""
    df = load(spark, sf_dir, "events", ["event_id", "ts", "user_id", "event_type", "value", "props"])
    k = F.from_json("props", "k int")["k"]
    return df.select(
        F.col("event_id").alias("tid"),
        F.col("event_id").cast("string").alias("tkey"),
        F.col("user_id").cast("string").alias("user_id"),
        "event_type",
        k.cast("string").alias("k"),
        F.hour("ts").cast("string").alias("hour"),
        F.dayofweek("ts").cast("string").alias("weekday"),
        F.dayofmonth("ts").cast("string").alias("day"),
        money("value"),
        k.cast("decimal(12,2)").alias("k_num"),
        "ts",
    )


_BASES: dict[tuple[str, str, tuple], str] = {}
#: Rows of a bucket of the stored base; rows joined and shuffled at once, and in how many turns at most (half as many where at most half of the columns are stored).
BUCKET_ROWS, TURN_ROWS, TURNS = 200_000, 1_200_000, 8


def _table(path: str) -> str:
    return path.rsplit("/", 1)[-1].replace("-", "_")


def sales_base(spark: SparkSession, sf_dir: str, profile: RelationProfile = SALES) -> DataFrame:
    """sales_wide, with the columns of profile, joined once for an application and stored in buckets of entities, sorted by entity: what every
    discovery over it scans.

    A list's support reads its entities' buckets alone, and of these the row groups that can hold them; aggregates by
    entity need no shuffle. Large inputs are joined in turns, and what a turn shuffled goes at its end, so the disk holds
    the shuffles of one. Keys in text are made when they are read."""
    app = spark.sparkContext.applicationId
    whole, few = ((app, sf_dir, (*p.predicates, *p.measures)) for p in (SALES, profile))
    key = whole if whole in _BASES else few
    if key not in _BASES:
        path, slim = shared_folder(spark, "sales"), ("c_name", *profile.predicates, *profile.measures, "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "_cents")
        lines = load(spark, sf_dir, "lineitem").count()
        share = 1 if 2 * (len(profile.predicates) + len(profile.measures)) > len(SALES.predicates) + len(SALES.measures) else 2
        buckets, turns = max(8, -(-lines // BUCKET_ROWS)), min(TURNS // share, max(1, -(-lines // TURN_ROWS)))
        for i in range(turns):
            with shuffles_dropped(spark):
                part = _joined(spark, sf_dir, (i, turns)).select(*slim).repartition(buckets, SALES.entity)
                part.write.mode("append").bucketBy(buckets, SALES.entity).sortBy(SALES.entity).option("path", path).option("parquet.block.size", 32 << 20).option("compression", "zstd").saveAsTable(_table(path))
        _BASES[key] = path
    return _keyed(spark.table(_table(_BASES[key])), profile)


def write_clustered(base: DataFrame, entity: str, path: str, files: int = 8) -> DataFrame:
    """base by entity in Parquet: row groups' least and greatest entities stand in for an index."""
    base.repartitionByRange(files, entity).sortWithinPartitions(entity).write.mode("overwrite").parquet(path)
    return base.sparkSession.read.parquet(path)


def write_bucketed(base: DataFrame, entity: str, table: str, buckets: int = 8) -> DataFrame:
    base.write.mode("overwrite").bucketBy(buckets, entity).sortBy(entity).saveAsTable(_table(path))
    return base.sparkSession.table(table)
