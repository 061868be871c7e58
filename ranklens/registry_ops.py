"""Registered queries of the operators around the methods, other relations, reports and streams."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from ranklens.functions import udfs
from ranklens.operators import filters as flt
from ranklens.operators import ranking, variation
from ranklens.operators.measures import filters_by_size
from ranklens.oracles import BASE, Sql, workload
from ranklens.plans.workloads import WORKLOADS
from ranklens.registry import _HIST, _LONG, _STATES, _checked, _found, _many_lists, _plus, _state_lists, register, setting
from ranklens.sources.ranked import make_list
from ranklens.sources.relations import SALES, load, sales_base
from ranklens.sources.session import cut
from ranklens.streaming import stream


@register("op_scan_pruned", "SELECT l_returnflag, count(*)::BIGINT AS n FROM lineitem WHERE l_quantity > 25 AND l_discount BETWEEN 0.02 AND 0.05 GROUP BY 1")
def _(spark, d):
    rows = load(spark, d, "lineitem", ["l_returnflag"], (F.col("l_quantity") > 25) & F.col("l_discount").between(0.02, 0.05))
    return rows.groupBy("l_returnflag").agg(F.count("*").alias("n"))


@register("op_sql_view", "SELECT o_orderpriority, count(*)::BIGINT AS n, max(o_totalprice) AS top FROM orders WHERE o_orderstatus = 'O' GROUP BY 1")
def _(spark, d):
    load(spark, d, "orders").createOrReplaceTempView("ranklens_orders")
    return spark.sql("SELECT o_orderpriority, count(*) AS n, max(o_totalprice) AS top FROM ranklens_orders WHERE o_orderstatus = :status GROUP BY 1", args={"status": "O"})


@register("op_atoms_filter", Sql().select("SELECT count(*)::BIGINT AS n, sum(l_quantity)::DOUBLE AS total FROM base WHERE p_type = 'MEDIUM' AND c_r_name = 'AMERICA'"))
def _(spark, d):
    return sales_base(spark, d).where(flt.to_column([("p_type", "MEDIUM"), ("c_r_name", "AMERICA")])).agg(F.count("*").alias("n"), F.sum("l_quantity").cast("double").alias("total"))


@register("op_filters_misc", "SELECT p_brand, count(*)::BIGINT AS n FROM part WHERE (p_brand IN ('Brand#1', 'Brand#4', 'Brand#12') OR regexp_matches(p_type, '^S')) AND p_size BETWEEN 5 AND 20 AND p_name IS NOT NULL AND p_type IS NOT DISTINCT FROM p_type GROUP BY 1")
def _(spark, d):
    p = load(spark, d, "part", ["p_brand", "p_type", "p_size", "p_name"])
    keep = (p.p_brand.isin("Brand#1", "Brand#4", "Brand#12") | p.p_type.rlike("^S")) & p.p_size.between(5, 20) & p.p_name.isNotNull() & p.p_type.eqNullSafe(p.p_type)
    return p.where(keep).groupBy("p_brand").agg(F.count("*").alias("n"))


@register("op_unpivot_atoms", workload("WL2", 5).select("SELECT attr, count(*)::BIGINT AS n, count(DISTINCT val)::BIGINT AS distinct_values FROM LG GROUP BY 1"))
def _(spark, d):
    _, profile, _, support = setting(spark, d, "WL2", 5)
    return flt.long_form(support, profile).groupBy("attr").agg(F.count("*").alias("n"), F.count_distinct("val").alias("distinct_values"))


@register("op_pivot_types", "SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'O')::BIGINT AS o, count(*) FILTER (WHERE l_linestatus = 'F')::BIGINT AS f FROM lineitem GROUP BY 1")
def _(spark, d):
    got = load(spark, d, "lineitem", ["l_returnflag", "l_linestatus"]).groupBy("l_returnflag").pivot("l_linestatus", ["O", "F"]).count()
    return got.select("l_returnflag", F.coalesce("O", F.lit(0)).alias("o"), F.coalesce("F", F.lit(0)).alias("f"))


@register("op_explode_subsets", workload("WL2", 5).mined(sizes=2).select("SELECT size, count(*)::BIGINT AS n FROM FR GROUP BY 1"))
def _(spark, d):
    _, profile, _, support = setting(spark, d, "WL2", 5)
    rows = flt.atom_rows(support, profile, cut(flt.atomic_filters(support, profile)))
    return flt.expand_rows(rows, 2).groupBy(F.size("atom_ids").alias("size")).agg(F.count("*").alias("n"))


@register("op_udtf_subsets", "SELECT subset, size, count(*)::BIGINT AS n FROM (SELECT unnest([s, m, s || ',' || m]) AS subset, unnest([1, 1, 2]) AS size FROM (SELECT least(o_orderstatus, o_orderpriority) AS s, greatest(o_orderstatus, o_orderpriority) AS m FROM orders)) GROUP BY ALL")
def _(spark, d):
    udfs.register(spark)
    load(spark, d, "orders", ["o_orderstatus", "o_orderpriority"]).createOrReplaceTempView("ranklens_atoms")
    return spark.sql("SELECT subset, size, count(*) AS n FROM ranklens_atoms, LATERAL subsets_of(least(o_orderstatus, o_orderpriority) || ',' || greatest(o_orderstatus, o_orderpriority), 2) GROUP BY ALL")


@register("op_uncovered_entities", workload("WL1", 10).mined("ceil(round(max(m) * 0.6, 9))", 1).select("SELECT FL.filter, count(*)::BIGINT AS uncovered FROM FL CROSS JOIN E ANTI JOIN (SELECT DISTINCT filter, epos FROM FR) c ON c.filter = FL.filter AND c.epos = E.epos GROUP BY 1"))
def _(spark, d):
    from ranklens.sources.ranked import entities

    _, profile, ranked, support = setting(spark, d, "WL1", 10)
    mined = cut(flt.mine_filters(support, profile, 0.6, 1, "expand"))
    cover = flt.filter_rows(support, profile, mined).select("list_id", "filter_id", "epos").distinct()
    every = mined.select("list_id", "filter_id", "filter").join(F.broadcast(entities(ranked).select("list_id", "epos")), "list_id")
    return every.join(cover, ["list_id", "filter_id", "epos"], "left_anti").groupBy("filter").agg(F.count("*").alias("uncovered"))


@register("op_draws_to_cells", f"WITH {BASE}, {_LONG}, {_HIST.format(c=50)}, C AS (SELECT *, sum(freq) OVER (PARTITION BY measure ORDER BY cell) / sum(freq) OVER (PARTITION BY measure) AS c1, (sum(freq) OVER (PARTITION BY measure ORDER BY cell) - freq) / sum(freq) OVER (PARTITION BY measure) AS c0 FROM HG) SELECT measure, count(*)::BIGINT AS draws, count(DISTINCT cell)::BIGINT AS cells FROM C JOIN (SELECT (i + 0.5::DOUBLE) / 100 AS u FROM range(100) t(i)) ON u > c0 AND u <= c1 GROUP BY 1")
def _(spark, d):
    from ranklens.operators import catalog

    hist = cut(catalog.histograms(sales_base(spark, d), SALES, 50))
    drawn = ranking.histogram_draws(hist, 100)
    met = drawn.join(F.broadcast(hist), "measure").where("value > lo and value <= hi or (value = lo and lo = hi)")
    return met.groupBy("measure").agg(F.count("*").alias("draws"), F.count_distinct("cell").alias("cells"))


@register("op_as_of_events", "SELECT a.user_id, a.ask::BIGINT AS ask, e.event_id, e.value FROM (SELECT DISTINCT user_id, unnest([10, 20]) AS ask FROM events) a LEFT JOIN LATERAL (SELECT event_id, value FROM events e WHERE e.user_id = a.user_id AND e.ts <= TIMESTAMP '2024-01-01' + to_days(a.ask::INT) ORDER BY ts DESC, event_id DESC LIMIT 1) e ON true WHERE e.event_id IS NOT NULL")
def _(spark, d):
    e = load(spark, d, "events", ["user_id", "ts", "event_id", "value"]).withColumn("at", F.struct("ts", "event_id"))
    asks = e.select("user_id").distinct().select("user_id", F.explode(F.array(F.lit(10), F.lit(20))).alias("ask")).withColumn("ask_ts", F.struct(F.expr("timestamp_ntz'2024-01-01' + make_dt_interval(ask)").alias("ts"), F.lit(1 << 62).alias("event_id")))
    got = variation.as_of(e.select("user_id", "at", "event_id", "value"), asks.select("user_id", "ask_ts"), "user_id", "at")
    days = F.datediff(F.col("ask_ts.ts"), F.lit("2024-01-01").cast("date")).cast("long")
    return got.where("event_id is not null").select("user_id", days.alias("ask"), "event_id", "value")


@register("op_interval_events", "SELECT a.user_id, count(*)::BIGINT AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'purchase' AND b.event_type = 'click' AND b.ts BETWEEN a.ts - INTERVAL 6 HOUR AND a.ts GROUP BY 1")
def _(spark, d):
    e = load(spark, d, "events", ["user_id", "ts", "event_type"])
    a, b = e.where("event_type = 'purchase'").alias("a"), e.where("event_type = 'click'").alias("b")
    met = a.join(b, (F.col("a.user_id") == F.col("b.user_id")) & F.expr("b.ts between a.ts - interval 6 hours and a.ts"))
    return met.groupBy(F.col("a.user_id").alias("user_id")).agg(F.count("*").alias("pairs"))


@register("op_exists_intruder", workload("WL1", 5).select("SELECT EXISTS (SELECT 1 FROM base WHERE p_type = 'MEDIUM' AND o_totalprice > (SELECT min(score) FROM L) AND c_name NOT IN (SELECT entity FROM L)) AS found"))
def _(spark, d):
    base, _, ranked, _ = setting(spark, d, "WL1", 5)
    kth = ranked.agg(F.min("score").alias("kth"))
    rows = base.where(F.col("p_type") == "MEDIUM").join(F.broadcast(kth), F.col("o_totalprice").cast("double") > F.col("kth"))
    rows = rows.join(F.broadcast(ranked.select(F.col("entity").alias("c_name"))), "c_name", "left_anti")
    return rows.limit(1).agg((F.count("*") > 0).alias("found"))


@register("op_bitmap_coverage", workload("WL1", 10).select("SELECT attr, val, count(DISTINCT epos)::INT AS covered FROM LG GROUP BY 1, 2"))
def _(spark, d):
    _, profile, _, support = setting(spark, d, "WL1", 10)
    return flt.bitmap_coverage(support, profile).select("attr", "val", F.col("covered").cast("int").alias("covered"))


@register("op_conditional_agg", "SELECT user_id, count(*) FILTER (WHERE event_type = 'purchase')::BIGINT AS purchases, bool_and(value > 0) AS positive, round(sum(CASE WHEN event_type = 'click' THEN value::DECIMAL(12,2) ELSE 0 END)::DOUBLE, 4) AS clicked FROM events GROUP BY 1")
def _(spark, d):
    e = load(spark, d, "events", ["user_id", "event_type", "value"])
    clicked = F.sum(F.when(F.col("event_type") == "click", F.col("value").cast("decimal(12,2)")).otherwise(0)).cast("double")
    return e.groupBy("user_id").agg(F.count_if(F.col("event_type") == "purchase").alias("purchases"), F.bool_and(F.col("value") > 0).alias("positive"), F.round(clicked, 4).alias("clicked"))


@register("op_best_value", "SELECT o_orderpriority, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS best, arg_min(o_orderkey, (o_totalprice, o_orderkey)) AS worst FROM orders GROUP BY 1")
def _(spark, d):
    key = F.struct("o_totalprice", "o_orderkey")
    return load(spark, d, "orders", ["o_orderpriority", "o_orderkey", "o_totalprice"]).groupBy("o_orderpriority").agg(F.max_by("o_orderkey", key).alias("best"), F.min_by("o_orderkey", key).alias("worst"))


@register("op_median_repeats", "SELECT p_type, round(median(p_retailprice), 4) AS middle, round(quantile_cont(p_retailprice, 0.9), 4) AS p90, round(stddev_samp(p_size), 4) AS spread FROM part GROUP BY 1")
def _(spark, d):
    return load(spark, d, "part", ["p_type", "p_retailprice", "p_size"]).groupBy("p_type").agg(F.round(F.median("p_retailprice"), 4).alias("middle"), F.round(F.percentile("p_retailprice", 0.9), 4).alias("p90"), F.round(F.stddev("p_size"), 4).alias("spread"))


@register("rollup_sales", Sql().select("SELECT coalesce(c_r_name, 'ALL') AS region, coalesce(p_type, 'ALL') AS type, grouping(c_r_name, p_type)::INT AS level, count(*)::BIGINT AS n FROM base GROUP BY ROLLUP (c_r_name, p_type)"))
def _(spark, d):
    got = sales_base(spark, d).rollup("c_r_name", "p_type").agg(F.grouping_id().cast("int").alias("level"), F.count("*").alias("n"))
    return got.select(F.coalesce("c_r_name", F.lit("ALL")).alias("region"), F.coalesce("p_type", F.lit("ALL")).alias("type"), "level", "n")


@register("cube_filters", " UNION ALL ".join(["SELECT list_id, size, sum(filters)::BIGINT AS filters FROM (" + " UNION ALL ".join("SELECT * FROM (" + workload("WL1", k).mined(sizes=2).select(f"SELECT 'k{k:03d}' AS list_id, size, count(*) AS filters FROM FL GROUP BY size") + ")" for k in (5, 10)) + ") GROUP BY CUBE (list_id, size)"]))
def _(spark, d):
    from ranklens.operators.support import fetch_support

    base, lists = _many_lists(spark, d, (5, 10))
    mined = flt.mine_filters(cut(fetch_support(base, lists, SALES)), SALES, max_size=2, plan="expand")
    return filters_by_size(mined).cube("list_id", "size").agg(F.sum("filters").alias("filters"))


@register("grouping_sets_verdicts", _checked("WL1", 10).select("SELECT size, valid, count(*)::BIGINT AS n FROM VD JOIN FL USING (filter) GROUP BY GROUPING SETS ((size), (valid), ())"))
def _(spark, d):
    got = _found(spark, d, "WL1", 10)[3]
    got.candidates.select("list_id", "qid", "size").join(got.verdicts, ["list_id", "qid"]).createOrReplaceTempView("ranklens_verdicts")
    return spark.sql("SELECT size, valid, count(*) AS n FROM ranklens_verdicts GROUP BY GROUPING SETS ((size), (valid), ())")


@register("op_rank_family", "SELECT c_custkey, rank() OVER w AS rank, dense_rank() OVER w AS dense, ntile(4) OVER w AS quarter, round(percent_rank() OVER w, 6) AS share, round(cume_dist() OVER w, 6) AS cume FROM customer WINDOW w AS (PARTITION BY c_mktsegment ORDER BY c_acctbal DESC, c_custkey)")
def _(spark, d):
    w = Window.partitionBy("c_mktsegment").orderBy(F.desc("c_acctbal"), "c_custkey")
    c = load(spark, d, "customer", ["c_custkey", "c_mktsegment", "c_acctbal"])
    return c.select("c_custkey", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"), F.ntile(4).over(w).alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("share"), F.round(F.cume_dist().over(w), 6).alias("cume"))


@register("op_score_gaps", workload("WL1", 20).select("SELECT rank::INT AS rank, round(score - lead(score) OVER (ORDER BY rank), 4) AS gap, first_value(entity) OVER (ORDER BY rank) AS leader FROM L"))
def _(spark, d):
    w = Window.partitionBy("list_id").orderBy("rank")
    ranked = make_list(sales_base(spark, d), "c_name", WORKLOADS["WL1"], 20)
    return ranked.select("rank", F.round(F.col("score") - F.lead("score").over(w), 4).alias("gap"), F.first_value("entity").over(w).alias("leader"))


@register("op_cumulative_hist", f"WITH {BASE}, {_LONG}, {_HIST.format(c=20)} SELECT measure, cell::INT AS cell, sum(freq) OVER (PARTITION BY measure ORDER BY cell)::BIGINT AS upto FROM HG")
def _(spark, d):
    from ranklens.operators import catalog

    w = Window.partitionBy("measure").orderBy("cell").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return catalog.histograms(sales_base(spark, d), SALES, 20).select("measure", "cell", F.sum("freq").over(w).alias("upto"))


@register("op_moving_sum", "SELECT event_id, round(sum(value::DECIMAL(12,2)) OVER (PARTITION BY user_id ORDER BY epoch(ts) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW)::DOUBLE, 4) AS day_total FROM events")
def _(spark, d):
    w = Window.partitionBy("user_id").orderBy("s").rangeBetween(-86400, 0)
    e = load(spark, d, "events", ["event_id", "user_id", "ts", "value"]).withColumn("s", F.col("ts").cast("timestamp").cast("double"))
    return e.select("event_id", F.round(F.sum(F.col("value").cast("decimal(12,2)")).over(w).cast("double"), 4).alias("day_total"))


@register("op_result_equal", _STATES.select("SELECT (SELECT count(*) FROM (SELECT rank, entity, score FROM L EXCEPT ALL SELECT rank, entity, score FROM M))::BIGINT AS missing, (SELECT count(*) FROM (SELECT rank, entity, score FROM M EXCEPT ALL SELECT rank, entity, score FROM L))::BIGINT AS extra"))
def _(spark, d):
    one, two = _state_lists(spark, d)
    return one.exceptAll(two).agg(F.count("*").alias("missing")).crossJoin(two.exceptAll(one).agg(F.count("*").alias("extra")))


@register("op_distinct_filters", Sql().select("SELECT DISTINCT p_type, c_r_name FROM base INTERSECT SELECT DISTINCT p_type, s_r_name FROM base"))
def _(spark, d):
    b = sales_base(spark, d)
    return b.select("p_type", "c_r_name").intersect(b.select("p_type", F.col("s_r_name").alias("c_r_name")))


@register("op_date_atoms", "SELECT year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, count(*)::BIGINT AS n, max(date_diff('day', date_trunc('month', o_orderdate), o_orderdate))::INT AS last_day FROM orders GROUP BY 1, 2")
def _(spark, d):
    t = F.col("o_orderdate")
    o = load(spark, d, "orders", ["o_orderdate"])
    return o.groupBy(F.year(t).alias("y"), F.month(t).alias("m")).agg(F.count("*").alias("n"), F.max(F.datediff(t, F.trunc(t.cast("date"), "month"))).alias("last_day"))


@register("op_map_scores", "SELECT user_id, count(DISTINCT event_type)::BIGINT AS kinds, round(max(t)::DOUBLE, 4) AS top FROM (SELECT user_id, event_type, sum(value::DECIMAL(12,2)) AS t FROM events GROUP BY 1, 2) GROUP BY 1")
def _(spark, d):
    e = load(spark, d, "events", ["user_id", "event_type", "value"]).groupBy("user_id", "event_type").agg(F.sum(F.col("value").cast("decimal(12,2)")).alias("t"))
    m = e.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "t"))).alias("by"))
    return m.select("user_id", F.size(F.map_keys("by")).cast("long").alias("kinds"), F.round(F.array_max(F.map_values("by")).cast("double"), 4).alias("top"))


@register("op_props_json", "SELECT (props->>'$.k')::INT AS k, count(*)::BIGINT AS n FROM events GROUP BY 1")
def _(spark, d):
    return load(spark, d, "events", ["props"]).groupBy(F.from_json("props", "k int")["k"].alias("k")).agg(F.count("*").alias("n"))


@register("op_sql_udf", "SELECT p_type, round((p_type = p_brand)::INT / 2.0 + (p_type = p_name)::INT / 2.0, 6) AS j, round(exp(max(p_size) * ln(1 - 1.0::DOUBLE / (1 + count(*)))), 6) AS miss FROM part GROUP BY ALL")
def _(spark, d):
    udfs.register(spark)
    load(spark, d, "part", ["p_type", "p_brand", "p_name", "p_size"]).createOrReplaceTempView("ranklens_part")
    return spark.sql("SELECT p_type, j, round(miss_chance(1D / (1 + n), most), 6) AS miss FROM (SELECT p_type, round(jaccard_of(array(p_type, p_type), array(p_brand, p_name)), 6) AS j, count(*) AS n, max(p_size) AS most FROM ranklens_part GROUP BY ALL)")


# --- other relations

@register("documents_rank", "SELECT source AS entity, max(n_chars)::DOUBLE AS score FROM documents JOIN labels USING (doc_id) WHERE lang = 'en' AND quality = 1 GROUP BY 1 ORDER BY score DESC, entity LIMIT 10")
def _(spark, d):
    rows = load(spark, d, "documents", ["doc_id", "source", "lang", "n_chars"]).where("lang = 'en'").join(load(spark, d, "labels", ["doc_id", "quality"]).where("quality = 1"), "doc_id")
    return rows.groupBy(F.col("source").alias("entity")).agg(F.max("n_chars").cast("double").alias("score")).orderBy(F.desc("score"), "entity").limit(10)


@register("pages_rank", "SELECT regexp_extract(url, '://([^/?#]*)', 1) AS entity, max(length(html))::DOUBLE AS score FROM pages WHERE starts_with(url, 'https') GROUP BY 1 ORDER BY score DESC, entity LIMIT 10")
def _(spark, d):
    rows = load(spark, d, "pages", ["url", "html"]).where(F.parse_url("url", F.lit("PROTOCOL")) == "https")
    return rows.groupBy(F.regexp_extract("url", "://([^/?#]*)", 1).alias("entity")).agg(F.max(F.length("html")).cast("double").alias("score")).orderBy(F.desc("score"), "entity").limit(10)


@register("conversations_rank", "SELECT conv_id AS entity, sum(length(text))::DOUBLE AS score FROM conversations WHERE role = 'user' GROUP BY 1 ORDER BY score DESC, entity LIMIT 10")
def _(spark, d):
    rows = load(spark, d, "conversations", ["conv_id", "role", "text"]).where("role = 'user'")
    return rows.groupBy(F.col("conv_id").alias("entity")).agg(F.sum(F.length("text")).cast("double").alias("score")).orderBy(F.desc("score"), "entity").limit(10)


@register("embeddings_rank", "SELECT label AS entity, round(max(embedding[1]::DOUBLE), 6) AS score FROM embeddings WHERE embedding[2] > 0 GROUP BY 1 ORDER BY score DESC, entity LIMIT 5")
def _(spark, d):
    rows = load(spark, d, "embeddings", ["label", "embedding"]).where(F.col("embedding")[1] > 0)
    return rows.groupBy(F.col("label").alias("entity")).agg(F.round(F.max(F.col("embedding")[0].cast("double")), 6).alias("score")).orderBy(F.desc("score"), "entity").limit(5)


# --- streams, run over all rows there are

def _events_folder(d):
    return f"{d}/events.parquet"


def _open_stream(spark, d):
    # A single file can't be a stream's folder; its parent with a name filter can.
    return spark.readStream.schema(stream.EVENT_SCHEMA).option("pathGlobFilter", "events.parquet").parquet(d).withColumn("ts", F.col("ts").cast("timestamp")) if not _is_folder(spark, d) else stream.read_events(spark, _events_folder(d))


def _is_folder(spark, d):
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(_events_folder(d))
    return path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(path).isDirectory()


@register("stream_windows", "SELECT date_trunc('day', ts)::DATE AS day, user_id, round(sum(value::DECIMAL(12,2))::DOUBLE, 4) AS score FROM events GROUP BY 1, 2")
def _(spark, d):
    board = stream.leaderboard(_open_stream(spark, d))
    got = stream.run(board, f"windows_{uuid.uuid4().hex}", mode="complete")
    return got.select(F.col("start").cast("date").alias("day"), "user_id", F.round("score", 4).alias("score"))


@register("stream_session", "SELECT user_id, count(*)::BIGINT AS sessions, max(n)::BIGINT AS longest FROM (SELECT user_id, s, count(*) AS n FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, coalesce((ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) >= INTERVAL 30 MINUTE)::INT, 1) AS new FROM events)) GROUP BY 1, 2) GROUP BY 1")
def _(spark, d):
    board = stream.leaderboard(_open_stream(spark, d), "session")
    got = stream.run(board, f"sessions_{uuid.uuid4().hex}", mode="complete")
    return got.groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


@register("stream_catalog", "SELECT user_id::VARCHAR AS entity, max(value) AS value, min(value) AS low, count(*)::BIGINT AS n FROM events GROUP BY 1")
def _(spark, d):
    from ranklens.sources.session import shared_folder

    path = shared_folder(spark, "stream")
    stream.catalog_stream(_open_stream(spark, d), f"{path}/state", f"{path}/checkpoint")
    return stream.catalog_state(spark, f"{path}/state")
