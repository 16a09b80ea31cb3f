"""URL rules by a sort-merge range join, in DataFrame operations only.

A rule (host, path) fits its host, all subdomains, and paths that start with its own.  For one rule
path the fitting hosts are an interval of reversed-host keys ("net.example." up to "net.example/"),
and such intervals nest.  Rule boundaries and URL probes are sorted together by (rule path, key); a
boundary carries the stack of rules that are active from there on, and a sweep hands every probe the
last stack before it.  The sort is a range partitioning, salted by page, so that a host with a third of all pages spreads; each range starts with the stack that its
predecessors left.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import materialise

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: The contract's rules (fixed values): host, path, action.
RULES = [("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow")]


def host_of(url: Column) -> Column:
    return F.translate(F.regexp_extract(_rest(url), r"^([^/?#]*)", 1), UPPER, LOWER)


def path_of(url: Column) -> Column:
    return F.regexp_extract(_rest(url), r"^[^/?#]*([^?#]*)", 1)


def _rest(url: Column) -> Column:
    """What follows the first ://; empty without one and for null."""
    at = F.instr(url, "://")
    return F.coalesce(F.when(at > 0, F.substring(url, at + 3, F.length(url))), F.lit(""))


def key_of(host: Column) -> Column:
    """Labels reversed, each closed by a dot: a suffix of labels becomes a prefix of characters."""
    return F.concat(F.array_join(F.reverse(F.split(host, r"\.", -1)), "."), F.lit("."))


def rule_table(spark: SparkSession, rules=None) -> DataFrame:
    return spark.createDataFrame(RULES if rules is None else rules, "host string, path string, action string")


def boundaries(rules: DataFrame) -> DataFrame:
    """(cls, key, stack): what is active from key on within a rule path's class; the stack's last entry is innermost.

    Enclosing rules are found by an equality join with each host's own suffixes, so no class is gathered in one place.
    """
    own = rules.filter("host is not null and path is not null").select(F.translate("host", UPPER, LOWER).alias("host"), "path", "action")
    own = own.groupBy("path", "host").agg(F.max("action").alias("action"))  # of two actions for one rule, block
    rule = F.struct(F.concat("host", "path").alias("rule"), "action", F.length("host").alias("host_length"))
    labels = F.split("host", r"\.", -1)
    suffixes = F.transform(F.sequence(F.lit(2), F.size(labels)), lambda k: F.array_join(F.slice(labels, k, F.size(labels)), "."))
    around = own.select("path", "host", F.explode(F.when(F.size(labels) > 1, suffixes).otherwise(F.array().cast("array<string>"))).alias("outer"))
    outer = around.join(own.select("path", F.col("host").alias("outer"), rule.alias("r")), ["path", "outer"]).groupBy("path", "host").agg(
        F.sort_array(F.collect_list(F.struct(F.col("r.host_length").alias("n"), F.col("r").alias("r")))).alias("nested")
    )  # at most one for each label of the host
    stacked = own.join(outer, ["path", "host"], "left").select(
        F.col("path").alias("cls"), key_of(F.col("host")).alias("key"), F.coalesce(F.col("nested.r"), F.array().cast("array<struct<rule:string,action:string,host_length:int>>")).alias("outer"), rule.alias("rule")
    )
    opened = stacked.select("cls", "key", F.concat("outer", F.array("rule")).alias("stack"))
    closed = stacked.select("cls", F.concat(F.expr("substring(key, 1, length(key) - 1)"), F.lit("/")).alias("key"), F.col("outer").alias("stack"))
    return opened.union(closed)


def judge(pages: DataFrame, rules: DataFrame) -> DataFrame:
    """(page_id, host, path, rule, verdict) for every row of pages.

    The longest fitting rule wins (ties: the longer host); without one the page is allowed.  Null
    urls and urls without :// have an empty host and path, which no rule with a path fits; repeated
    rows are judged once and returned each; empty tables of pages or rules give no rows or no rules.
    """
    lengths = sorted(r[0] for r in rules.filter("path is not null").select(F.length("path")).distinct().collect())  # at most the longest rule path
    urls = pages.select("page_id", F.col("url").cast("string").alias("url")).groupBy("page_id", "url").agg(F.count("*").alias("copies"))
    urls = urls.select("page_id", "copies", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"), F.xxhash64("page_id", "url").alias("salt"))
    classes = F.filter(F.array(*[F.when(F.length("path") >= n, F.substring("path", 1, n)) for n in lengths]) if lengths else F.array().cast("array<string>"), lambda c: c.isNotNull())
    probes = urls.select("*", key_of(F.col("host")).alias("key"), F.explode_outer(classes).alias("cls"))
    columns = ["cls", "key", "kind", "salt", "page_id", "copies", "host", "path", "stack"]
    edges = boundaries(rules)
    none = [F.lit(None).cast(t).alias(c) for c, t in (("page_id", probes.schema["page_id"].dataType), ("copies", "long"), ("host", "string"), ("path", "string"))]
    sweep = probes.withColumn("kind", F.lit(1)).withColumn("stack", F.lit(None).cast(edges.schema["stack"].dataType)).select(columns).union(
        edges.select("cls", "key", F.lit(0).alias("kind"), F.lit(0).cast("long").alias("salt"), *none, "stack").select(columns)
    )
    parts = int(pages.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = materialise(sweep.repartitionByRange(parts, "cls", "key", "kind", "salt").withColumn("pid", F.spark_partition_id()))
    ends = ranged.groupBy("pid").agg(F.max_by("stack", F.when(F.col("kind") == 0, F.struct("cls", "key"))).alias("left"))  # one row for each range
    before = Window.orderBy("pid").rowsBetween(Window.unboundedPreceding, -1)
    carried = ends.select("pid", F.last("left", True).over(before).alias("carried"))
    within = Window.partitionBy("pid").orderBy("cls", "key", "kind").rowsBetween(Window.unboundedPreceding, 0)
    active = ranged.withColumn("active", F.last("stack", True).over(within)).filter("kind = 1").join(F.broadcast(carried), "pid")  # bounded by the number of ranges
    top = F.try_element_at(F.coalesce("active", "carried"), F.lit(-1))
    won = F.struct(F.length(top["rule"]).alias("n"), top["host_length"].alias("h"), top["rule"].alias("rule"), top["action"].alias("action"))
    best = active.groupBy("salt", "page_id", "host", "path").agg(F.max(F.when(top.isNotNull(), won)).alias("best"), F.max("copies").alias("copies"))
    return best.select(
        "page_id", "host", "path", F.col("best.rule").alias("rule"), F.coalesce("best.action", F.lit("allow")).alias("verdict"), F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))).alias("copy")
    ).drop("copy")
