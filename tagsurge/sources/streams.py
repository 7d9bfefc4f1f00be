"""Adapters: each maps a table to tagged documents (doc long, ts timestamp, tags array<string>)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Start of the made-up time line of tables without timestamps.
ORIGIN = "2024-01-01 00:00:00"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def minutes_after_origin(minutes: Column) -> Column:
    return F.timestamp_seconds(F.unix_seconds(F.lit(ORIGIN).cast("timestamp")) + minutes * 60)


def event_tags() -> list[Column]:
    return [
        F.col("event_type"),
        F.concat(F.lit("k"), F.get_json_object("props", "$.k")),
        F.concat(F.lit("band"), F.floor(F.col("value") / 10).cast("string")),
    ]


def events_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "events")
    return rows.select(F.col("event_id").alias("doc"), F.col("ts").cast("timestamp").alias("ts"), F.array_compact(F.array(*event_tags())).alias("tags"))


def user_day_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One document a user and day, with all event types and keys of that day."""
    rows = load(spark, sf_dir, "events").select("user_id", F.date_trunc("day", F.col("ts").cast("timestamp")).alias("ts"), F.array_compact(F.array(*event_tags()[:2])).alias("tags"))
    return rows.groupBy("user_id", "ts").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("tags")))).alias("tags")).select((F.col("user_id") * 100_000 + F.floor(F.unix_seconds("ts") / 86_400)).alias("doc"), "ts", "tags")


def orders_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One document an order; tags are brands, types and name words of its parts."""
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    parts = load(spark, sf_dir, "part").select(F.col("p_partkey"), F.array_compact(F.concat(F.array("p_brand", "p_type"), F.split("p_name", " "))).alias("tags"))
    tags = lines.join(parts, lines.l_partkey == parts.p_partkey).groupBy("l_orderkey").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_set("tags")))).alias("tags"))
    orders = load(spark, sf_dir, "orders").select("o_orderkey", F.col("o_orderdate").cast("timestamp").alias("ts"))
    return orders.join(tags, orders.o_orderkey == tags.l_orderkey).select(F.col("o_orderkey").alias("doc"), "ts", "tags")


def long_words(text: Column, least: int) -> Column:
    """Distinct words of at least so many letters, lower-cased, other characters dropped; whole text."""
    words = F.transform(F.split(F.lower(text), "[ \\t\\n\\r]+"), lambda w: F.regexp_replace(w, "[^\\p{L}]", ""))
    return F.array_distinct(F.filter(words, lambda w: F.length(w) >= least))


def documents_stream(spark: SparkSession, sf_dir: str, least: int = 7) -> DataFrame:
    """One document a row, a minute apart; tags are its long words."""
    rows = load(spark, sf_dir, "documents").where("text is not null")
    return rows.select(F.col("doc_id").alias("doc"), minutes_after_origin(F.col("doc_id")).alias("ts"), long_words(F.col("text"), least).alias("tags"))


def pages_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One document a page; tags are its anchors' targets, its host and language."""
    rows = load(spark, sf_dir, "pages").where("html is not null")
    host = F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1)
    lang = F.concat(F.lit("lang:"), F.regexp_extract("html", '<html lang="([a-z]+)"', 1))
    anchors = F.regexp_extract_all("html", F.lit('<a href="/([^"]*)"'), 1)
    return rows.select(F.col("page_id").alias("doc"), minutes_after_origin(F.col("page_id")).alias("ts"), F.array_distinct(F.concat(anchors, F.array(host, lang))).alias("tags"))


def conversations_stream(spark: SparkSession, sf_dir: str, least: int = 4) -> DataFrame:
    """One document a turn, a minute apart; tags are its role and words."""
    rows = load(spark, sf_dir, "conversations").where("text is not null")
    number = F.col("conv_id") * 10 + F.col("turn")
    return rows.select(number.alias("doc"), minutes_after_origin(number).alias("ts"), F.array_distinct(F.concat(F.array_compact(F.array("role")), long_words(F.col("text"), least))).alias("tags"))


def planted_stream(base: DataFrame, onset: int, cycle: int = 10, first: int = 3, second: int = 7, day: int = 86_400) -> DataFrame:
    """Two markers on disjoint documents that from evaluation ``onset`` on sit on the same ones: a known emergence."""
    r, e = F.col("doc") % cycle, F.floor(F.unix_seconds("ts") / day)
    marks = F.array_compact(F.array(F.when(r == first, F.lit("evt_a")), F.when(r == F.when(e < onset, second).otherwise(first), F.lit("evt_b"))))
    return base.withColumn("tags", F.concat("tags", marks))


def planted_hot(base: DataFrame, peak: int, day: int = 86_400) -> DataFrame:
    """A tag that peaks in one evaluation while its overlap with a calm one stays: no emergence."""
    r, e = F.col("doc") % 10, F.floor(F.unix_seconds("ts") / day)
    hot = (r == 4) | ((e == peak) & r.isin(0, 2, 6, 8))
    marks = F.array_compact(F.array(F.when(r.isin(3, 4), F.lit("calm")), F.when(hot, F.lit("hot"))))
    return base.withColumn("tags", F.concat("tags", marks))
