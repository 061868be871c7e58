"""URL filters by hashed host-suffix and path-prefix expressions.

A rule's text is host + path. Each URL is expanded into the expressions that could be a rule: every suffix of its host
at a label border, with every prefix of its path whose length some rule has. Expressions meet rules by an equi-join on
the first bytes of their SHA-256; the whole digest then confirms, and the longest rule wins.

Defined cases: a null url, or one without `://`, has an empty host and path, fits no rule and gets the default
verdict; equal urls are judged once and repeated rows all get the verdict; an empty table gives no rows; an empty rule
table leaves the default everywhere.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ranklens.llm.common import staged

#: The rules of the registered query (verdict, host, path).
RULES = [
    ("allow", "com", "/"),
    ("block", "example.com", "/en/"),
    ("allow", "www.example.com", "/en/"),
    ("block", "net", "/es/"),
    ("block", "net", "/fr/"),
]
#: Rules up to this many are broadcast; beyond it the join shuffles.
BROADCAST_RULES = 200_000
PREFIX_HEX = 8


def url_host(url: Column) -> Column:
    """What follows the first :// up to / ? # or the end, with A-Z lower-cased; empty without ://."""
    found = F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1)
    return F.translate(F.coalesce(found, F.lit("")), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def url_path(url: Column) -> Column:
    """What follows the host up to ? # or the end; empty without ://."""
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_table(spark, rules: list[tuple[str, str, str]]) -> DataFrame:
    return spark.createDataFrame(rules, "verdict string, host string, path string")


def judge(pages: DataFrame, rules: DataFrame, url: str = "url", default: str = "allow") -> DataFrame:
    """Adds host, path, rule (text of the winning rule or null) and verdict to every row of pages."""
    named = rules.groupBy(F.concat("host", "path").alias("rule")).agg(
        F.min_by("verdict", F.when(F.col("verdict") == "block", 0).otherwise(1)).alias("verdict"),
        F.min("host").alias("host"),
        F.min("path").alias("path"),
    )
    hashed = named.select("rule", F.col("verdict").alias("_verdict"), F.sha2("rule", 256).alias("_digest")).withColumn("_key", F.substring("_digest", 1, PREFIX_HEX))
    n_rules = hashed.count()
    lengths = [r[0] for r in rules.where("path is not null").select(F.length("path")).distinct().collect()]  # path lengths: bounded by a URL's length
    if n_rules <= BROADCAST_RULES:
        hashed = F.broadcast(hashed)
    urls = pages.select(F.col(url).alias("_url")).where("_url is not null").distinct()
    parts = urls.select("_url", url_host(F.col("_url")).alias("_host"), url_path(F.col("_url")).alias("_path"))
    labels = F.split("_host", r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    known = F.array(*[F.lit(n) for n in sorted(lengths)]) if lengths else F.array().cast("array<int>")
    prefixes = F.transform(F.filter(known, lambda n: n <= F.length("_path")), lambda n: F.expr("_path").substr(F.lit(1), n))
    tried = (
        parts.select("_url", F.explode(suffixes).alias("_suffix"), prefixes.alias("_prefixes"))
        .select("_url", F.explode("_prefixes").alias("_prefix"), "_suffix")
        .select("_url", F.length("_suffix").alias("_host_len"), F.length("_prefix").alias("_path_len"), F.sha2(F.concat("_suffix", "_prefix"), 256).alias("_digest"))
        .withColumn("_key", F.substring("_digest", 1, PREFIX_HEX))
    )
    met = tried.join(hashed.withColumnRenamed("_digest", "_full"), "_key").where(F.col("_digest") == F.col("_full"))
    won = met.groupBy("_url").agg(F.max_by(F.struct("rule", "_verdict"), F.struct(F.col("_host_len") + F.col("_path_len"), "_host_len", "rule")).alias("_won"))
    won = staged(won, "won")
    if won.count() <= BROADCAST_RULES:
        won = F.broadcast(won)
    kept = [c for c in pages.columns if c not in {"host", "path", "rule", "verdict"}]
    rows = pages.select(*kept, F.col(url).alias("_url"))
    # Null urls fit no rule; kept out of the join, they can't gather in one task.
    met = rows.where("_url is not null").join(won, "_url", "left")
    none = rows.where("_url is null").withColumn("_won", F.lit(None).cast(won.schema["_won"].dataType))
    return (
        met.unionByName(none)
        .select(*kept, url_host(F.col("_url")).alias("host"), url_path(F.col("_url")).alias("path"), F.col("_won.rule").alias("rule"), F.coalesce("_won._verdict", F.lit(default)).alias("verdict"))
    )
