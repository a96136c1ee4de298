"""Formats, generators and streams."""

import pytest

from absentia.sources import objects as S
from absentia.types import OBJECTS, SpatialQuery


@pytest.fixture
def objs(spark):
    return spark.createDataFrame([(1, 0.5, -1.25, ["a", "b"], 2), (2, 3.0, 4.0, ["c"], 1)], OBJECTS)


@pytest.mark.parametrize("fmt", ["parquet", "json", "orc", "csv", "text"])
def test_round_trip(spark, objs, tmp_path, fmt):
    S.write_objects(objs, str(tmp_path / fmt), fmt)
    got = sorted(map(tuple, S.read_objects(spark, str(tmp_path / fmt), fmt).collect()))
    assert got == sorted(map(tuple, objs.collect()))


def test_question_source(spark):
    spark.dataSource.register(S.QuestionSource)
    df = spark.read.format("questions").options(count=7, words="a,b,c,d,e", n_keywords=3).load()
    rows = df.collect()
    assert sorted(r.qid for r in rows) == list(range(7)) and all(len(r.keywords) == 3 for r in rows)
    assert sorted(map(str, df.collect())) == sorted(map(str, rows))


def test_stream_restart_adds_nothing(spark, tiny, tmp_path):
    from absentia.streaming import streams

    counts = streams.keyword_counts(streams.events(spark, tiny))
    where = {"checkpoint": str(tmp_path / "c"), "out": str(tmp_path / "o")}
    first = sorted(map(str, streams.final_state(counts, **where).collect()))
    again = sorted(map(str, streams.final_state(counts, **where).collect()))
    assert first == again and first


def test_growing_tree_equals_batch(spark, tiny, tmp_path):
    from absentia.index import tree as index
    from absentia.sources.tables import corpus, table
    from absentia.sources.tables import event_objects
    from absentia.streaming import streams

    e = table(spark, tiny, "events")
    cut = 600
    e.where(f"event_id < {cut}").write.parquet(str(tmp_path / "old"))
    e.where(f"event_id >= {cut}").repartition(2).write.parquet(str(tmp_path / "new.parquet"))
    from absentia.functions.scoring import space_of

    space = space_of(corpus("events", spark, tiny))
    start = index.build(event_objects(spark.read.parquet(str(tmp_path / "old"))), space, 10)
    versions = streams.grow_tree(streams.events(spark, str(tmp_path / "new.parquet")), start)
    total = {r.keyword: r.n for r in versions[-1].kcm.where(f"level = {versions[-1].height}").groupBy("keyword").sum("n").withColumnRenamed("sum(n)", "n").collect()}
    from absentia.operators.topk import keyword_counts

    assert total == {r.keyword: r.n for r in keyword_counts(corpus("events", spark, tiny)).collect()}
    assert len(versions) > 1 and all(r.n == 0 for r in index.violations(versions[-1]).collect())


def test_topk_statement(spark, objs):
    from absentia.sql import topk_sql

    objs.createOrReplaceTempView("some_objects")
    rows = topk_sql(spark, "some_objects", 0.0, 0.0, ["a"], 1, 0.5, (3.0, 4.0, 2.0**0.5)).collect()
    assert rows[0].obj_id == 1
    assert SpatialQuery(0, 0, ("a",)).validate()


def test_count_map_udf(spark, objs):
    from absentia.sql import kw_count_map

    assert objs.agg(kw_count_map("doc").alias("m")).first().m == {"a": 1, "b": 1, "c": 1}


def test_stream_joins(spark, tiny):
    from pyspark.sql import functions as F

    from absentia.sources.tables import table
    from absentia.streaming import streams

    e = table(spark, tiny, "events")
    kinds = e.select("event_type").distinct().withColumn("kind", F.upper("event_type"))
    joined = streams.final_state(streams.with_dimension(streams.events(spark, tiny), kinds, "event_type").select("event_id", "kind"), "append")
    assert joined.where("kind IS NOT NULL").count() == e.count()
    pairs = streams.final_state(streams.near_in_time(streams.events(spark, tiny), streams.events(spark, tiny), 600), "append")
    a, b = e.alias("a"), e.alias("b")
    want = a.join(b, F.expr("a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 600 SECONDS")).count()
    assert pairs.count() == want


def test_late_rows_are_counted(spark, tmp_path):
    from absentia.streaming import streams

    def events(ids_hours):
        return spark.createDataFrame([(i, f"2024-01-0{1 + h // 24} {h % 24:02d}:10:00", 1, "view", 1.0, "{}") for i, h in ids_hours], "event_id long, t string, user_id long, event_type string, value double, props string").selectExpr("event_id", "cast(t as timestamp) ts", "user_id", "event_type", "value", "props").coalesce(1)

    import time

    folder = str(tmp_path / "events.parquet")
    for rows in ([(1, 1), (2, 30)], [(3, 40)], [(4, 2), (5, 41)], [(6, 60)]):
        events(rows).write.mode("append").parquet(folder)
        time.sleep(1.1)  # files are taken in the order of their times
    counts, dropped = streams.late_rows(streams.events(spark, folder))
    assert dropped == 1 and counts.agg({"n": "sum"}).first()[0] == 4
