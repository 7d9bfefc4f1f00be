"""Sources, sinks, tagging and plan helpers."""

from dataclasses import replace

import pytest
from conftest import SF
from pyspark.sql import functions as F

from tagsurge.config import DetectorConfig
from tagsurge.functions.sqlsurface import pairs_sql, register_functions
from tagsurge.operators.pairs import pair_stats
from tagsurge.operators.tagging import add_tags, block_tags, extract_hashtags, phrases, tag_entities
from tagsurge.plans.inspect import pushed_filters, read_columns, summary
from tagsurge.sources.files import changed_topics, read_documents, write_ranking
from tagsurge.sources.streams import events_stream


def test_files_and_rankings(spark, tmp_path):
    docs = spark.createDataFrame([(1, "a b"), (2, None)], "doc bigint, text string").withColumn("ts", F.timestamp_seconds(F.lit(5)))
    for kind in ("parquet", "json", "csv"):
        docs.select("doc", "ts", "text").write.format(kind).save(f"{tmp_path}/{kind}")
        assert {r.doc for r in read_documents(spark, f"{tmp_path}/{kind}", kind).collect()} == {1, 2}
    one = spark.createDataFrame([(1, "a", "b"), (2, "a", "c")], "e bigint, t1 string, t2 string")
    write_ranking(one, f"{tmp_path}/r")
    write_ranking(one.where("e = 2").withColumn("t2", F.lit("d")), f"{tmp_path}/r")
    assert {(r.e, r.t2) for r in spark.read.parquet(f"{tmp_path}/r").collect()} == {(1, "b"), (2, "d")}
    new, gone = changed_topics(one.where("e = 2"), one.where("e = 1"))
    assert [r.t2 for r in new.collect()] == ["c"] and [r.t2 for r in gone.collect()] == ["b"]


def test_text_source(spark, tmp_path):
    (tmp_path / "lines.txt").write_text("one #a\n\ntwo")
    assert [r.value for r in read_documents(spark, f"{tmp_path}/lines.txt", "text").collect()] == ["one #a", "", "two"]


def test_stored_tables(spark, monkeypatch, tmp_path):
    from tagsurge.plans.stored import drop_stored, shared_folder, stored

    table = stored(spark.range(5).withColumn("e", F.col("id") % 2), "x", "e")
    assert sorted(r.id for r in table.where("e = 1").collect()) == [1, 3] and table._stored_path.startswith(shared_folder(spark))
    drop_stored(table)


def test_tagging(spark):
    docs = spark.createDataFrame([(1, "The Red  sea is #Blue #blue"), (2, "")], "doc bigint, text string")
    names = spark.createDataFrame([("red sea",), ("sea is #blue",)], "phrase string")
    assert [r.tags for r in tag_entities(docs, names, 3).collect()] == [["red sea", "sea is #blue"]]
    assert docs.select(extract_hashtags("text")).first()[0] == ["blue"]
    assert set(docs.select(phrases(F.lit("a b c"), 2)).first()[0]) == {"a", "b", "c", "a b", "b c"}
    tagged = docs.select("doc", F.timestamp_seconds(F.lit(1)).alias("ts"), F.array(F.lit("x"), F.lit("y")).alias("tags"))
    more = add_tags(tagged, tag_entities(docs, names, 3))
    assert {r.doc: len(r.tags) for r in more.collect()} == {1: 4, 2: 2}
    assert block_tags(tagged, ["x"]).first().tags == ["y"]


def test_sql_surface_equals_the_functions(spark):
    cfg = DetectorConfig(min_docs=1)
    events = events_stream(spark, SF)
    cols = ("e", "t1", "t2", "n12", "c1", "c2", "n")
    assert sorted(pairs_sql(spark, events, cfg).select(*cols).collect()) == sorted(pair_stats(events, cfg).select(*cols).collect())
    for other in (replace(cfg, seed_percent=20), replace(cfg, seed_count=4, corr_kind="jaccard"), replace(cfg, window=2 * 86_400, slide=86_400, corr_kind="support", seed_percent=30)):
        for columns in ((*cols, "corr"), cols):
            assert sorted(pairs_sql(spark, events, other).select(*columns).collect()) == sorted(pair_stats(events, other).select(*columns).collect())
    with pytest.raises(ValueError):
        pairs_sql(spark, events, replace(cfg, seed_mode="mix", seed_percent=5))
    register_functions(spark)
    assert [tuple(r) for r in spark.sql("SELECT * FROM tag_pairs(array('b', 'a', 'c'))").collect()] == [("a", "b"), ("a", "c"), ("b", "c")]


def test_plan_summary(spark):
    scan = spark.read.parquet(f"{SF}/events.parquet").where("user_id = 3").groupBy("event_type").count()
    assert summary(scan)["Exchange hashpartitioning"] == 1
    assert "EqualTo(user_id,3)" in pushed_filters(scan)[0] and "value" not in read_columns(scan)[0]
