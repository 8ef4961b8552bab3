"""Event relations derived from the given tables; times are microseconds since a fixed day, or plain integers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from chronorank.sources.tables import inline_events, table

DAY = 86_400_000_000
HOUR = DAY // 24


def _micros(column: str, day: str):
    return F.expr(f"timestampdiff(MICROSECOND, timestamp_ntz'{day} 00:00:00', {column})")


def handover(spark: SparkSession, sf_dir: str, rule: str | None = None) -> DataFrame:
    """User to the next user of the same event type and date; loops dropped."""
    order = Window.partitionBy("event_type", F.to_date("ts")).orderBy("ts", "event_id")
    e = table(spark, sf_dir, "events").select("event_id", "event_type", "ts", F.col("user_id").alias("src"))
    e = e.withColumn("dst", F.lead("src").over(order)).where("dst is not null and src <> dst")
    e = e.select("event_id", "src", "dst", _micros("ts", "2024-01-01").alias("ts"))
    return (e.where(rule) if rule else e).select("src", "dst", "ts")


#: Rows of the hand-over log that each thinning keeps; day = whole days since the start.
THINNINGS = {
    "growth": f"event_id % 30 <= ts div {DAY}",
    "burst": f"ts div {DAY} between 9 and 11 or event_id % 10 = 0",
    "spiky": f"ts div {DAY} % 5 = 0 or event_id % 2 = 0",
}


def growth(spark, sf_dir):
    return handover(spark, sf_dir, THINNINGS["growth"])


def burst(spark, sf_dir):
    return handover(spark, sf_dir, THINNINGS["burst"])


def spiky(spark, sf_dir):
    return handover(spark, sf_dir, THINNINGS["spiky"])


def succession(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Part to the next part of the same order; loops dropped."""
    order = Window.partitionBy("l_orderkey").orderBy("l_shipdate", "l_linenumber", "l_partkey", "l_suppkey")
    e = table(spark, sf_dir, "lineitem").withColumn("dst", F.lead("l_partkey").over(order))
    return e.where("dst is not null and dst <> l_partkey").select(F.col("l_partkey").alias("src"), "dst", _micros("l_shipdate", "1995-01-01").alias("ts"))


def _shipped(spark, sf_dir):
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    return table(spark, sf_dir, "lineitem").join(o, F.expr("l_orderkey = o_orderkey")).withColumn("t", _micros("l_shipdate", "1995-01-01"))


def review(spark, sf_dir):
    """Customer to part, sides kept apart as even and odd numbers."""
    return _shipped(spark, sf_dir).select(F.expr("2 * o_custkey").alias("src"), F.expr("2 * l_partkey + 1").alias("dst"), F.col("t").alias("ts"))


def trade(spark, sf_dir):
    """Customer to supplier."""
    return _shipped(spark, sf_dir).select(F.expr("2 * o_custkey").alias("src"), F.expr("2 * l_suppkey + 1").alias("dst"), F.col("t").alias("ts"))


def nation_flow(spark, sf_dir):
    """Customer's nation to supplier's nation; loops stay."""
    c = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    s = table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    e = _shipped(spark, sf_dir).join(c, F.expr("o_custkey = c_custkey")).join(s, F.expr("l_suppkey = s_suppkey"))
    return e.select(F.col("c_nationkey").cast("long").alias("src"), F.col("s_nationkey").cast("long").alias("dst"), F.col("t").alias("ts"))


def topic(spark, sf_dir):
    """User to the k of the event's properties."""
    k = F.get_json_object("props", "$.k").cast("long")
    return table(spark, sf_dir, "events").select((2 * F.col("user_id")).alias("src"), (2 * k + 1).alias("dst"), _micros("ts", "2024-01-01").alias("ts"))


def links(spark, sf_dir):
    """Page host to link path, at page_id; vertices are 48-bit hashes of their names."""
    p = table(spark, sf_dir, "pages").select("page_id", "html", F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host"))
    p = p.select("page_id", "host", F.explode(F.expr("regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)")).alias("path"))
    number = lambda side, c: F.conv(F.substring(F.md5(F.concat(F.lit(side), F.col(c))), 1, 12), 16, 10).cast("long")
    return p.select(number("h", "host").alias("src"), number("p", "path").alias("dst"), F.col("page_id").alias("ts"))


def turns(spark, sf_dir):
    """Role of a turn to the role of the next one; roles are numbered by name."""
    w = Window.partitionBy("conv_id").orderBy("turn")
    number = lambda c: F.expr(f"case {c} when 'assistant' then 0L when 'system' then 1L when 'tool' then 2L when 'user' then 3L else 4L end")
    e = table(spark, sf_dir, "conversations").withColumn("next", F.lead("role").over(w)).where("next is not null and next <> role")
    return e.select(number("role").alias("src"), number("next").alias("dst"), F.col("turn").alias("ts"))


#: The worked example's edges, in days since 2021-06-01.
EXAMPLE = [(1, 2, 20), (3, 5, 24), (4, 6, 40), (2, 3, 61), (2, 4, 71), (5, 6, 104), (2, 7, 123), (4, 7, 126), (5, 7, 127), (6, 7, 130), (1, 2, 157), (1, 3, 158), (2, 5, 161), (3, 5, 164)]
#: Its three windows, in the same days.
EXAMPLE_WINDOWS = [(0, 106), (30, 136), (61, 228)]


def example(spark: SparkSession, sf_dir: str | None = None) -> DataFrame:
    return inline_events(spark, EXAMPLE)


RELATIONS = {f.__name__: f for f in (handover, growth, burst, spiky, succession, review, trade, nation_flow, topic, links, turns, example)}
