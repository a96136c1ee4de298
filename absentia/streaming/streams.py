"""Streams of events: keyword counts over time, sessions, a growing index, and standing questions.

Every function has a batch meaning: the final state of a run over all files equals the batch result over the
same rows.  Checkpoints and results go to the shared folder, so a restart goes on where the run ended.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.scoring import Space, blend, sdist, tsim
from ..index import tree as index
from ..sources.shared import fresh
from ..sources.tables import event_objects
from ..types import SpatialQuery

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def events(spark: SparkSession, folder: str, name: str = "events.parquet", per_trigger: int = 1) -> DataFrame:
    """The event files of a folder as a stream."""
    if folder.endswith(".parquet"):
        return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", per_trigger).parquet(folder)
    path = f"{folder}/{name}"
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    if p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(p).isDirectory():
        return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", per_trigger).parquet(path)
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", per_trigger).option("pathGlobFilter", name).parquet(folder)


def postings(stream: DataFrame) -> DataFrame:
    """(ts, user_id, event_id, keyword) of every event."""
    doc = F.array("event_type", F.concat(F.lit("u:"), (F.col("user_id") % 10).cast("string")))
    return stream.select("ts", "user_id", "event_id", F.explode(doc).alias("keyword"))


def keyword_counts(stream: DataFrame, window: str = "1 day", slide: str | None = None, watermark: str = "1 hour") -> DataFrame:
    """How many events carry each keyword in tumbling or sliding windows."""
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    return postings(stream.withWatermark("ts", watermark)).groupBy(w.alias("w"), "keyword").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "keyword", "n")


def sessions(stream: DataFrame, gap: str = "30 minutes", watermark: str = "1 hour") -> DataFrame:
    """Sessions of a user with the union of their keywords."""
    s = stream.withWatermark("ts", watermark)
    return s.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"), F.array_join(F.array_sort(F.collect_set("event_type")), ",").alias("keywords")).select(F.col("w.start").alias("start"), "user_id", "n", "keywords")


def deduplicated(stream: DataFrame, watermark: str = "1 hour") -> DataFrame:
    """Events without repeats of an id inside the watermark."""
    return stream.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])


def final_state(stream: DataFrame, mode: str = "complete", checkpoint: str | None = None, out: str | None = None) -> DataFrame:
    """Run over what is there and return the result: in complete mode the last state, in append mode all rows.

    Each batch is written under its own number, so a batch that is run again replaces itself.
    """
    spark = stream.sparkSession
    out, checkpoint = out or fresh(spark, "stream"), checkpoint or fresh(spark, "stream-state")

    def keep(df: DataFrame, batch: int) -> None:
        df.write.mode("overwrite").parquet(f"{out}/last" if mode == "complete" else f"{out}/batch={batch}")

    q = stream.writeStream.outputMode(mode).option("checkpointLocation", checkpoint).foreachBatch(keep).trigger(availableNow=True).start()
    q.awaitTermination()
    schema = T.StructType(stream.schema.fields + ([] if mode == "complete" else [T.StructField("batch", T.LongType())]))
    return spark.read.schema(schema).parquet(f"{out}/last" if mode == "complete" else out).drop(*([] if mode == "complete" else ["batch"]))


def late_rows(stream: DataFrame, watermark: str = "1 hour", checkpoint: str | None = None) -> tuple[DataFrame, int]:
    """Counts per hour in append mode, and how many rows came after the watermark had passed their window."""
    spark = stream.sparkSession
    counts = stream.withWatermark("ts", watermark).groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")
    out = fresh(spark, "late")
    q = counts.writeStream.outputMode("append").option("checkpointLocation", checkpoint or fresh(spark, "late-state")).format("parquet").option("path", out).trigger(availableNow=True).start()
    q.awaitTermination()
    dropped = sum(int(s.get("numRowsDroppedByWatermark", 0)) for p in q.recentProgress for s in p["stateOperators"])
    return spark.read.schema(counts.schema).parquet(out), dropped


STATE = "qid long, seen long, dominators long"
STATUS = "qid long, seen long, dominators long, rank long, alarm boolean"


def standing_questions(stream: DataFrame, questions: list[tuple[int, SpatialQuery, float]], space: Space) -> DataFrame:
    """Rank so far of each standing question's expected score, with an alarm once it falls out of the top k.

    questions: (qid, query, score of the expected object).  The state of a question is two counters, so it
    does not grow with the stream.
    """
    objects = event_objects(stream)
    scored = None
    for qid, q, bar in questions:
        st = blend(sdist(F.col("x"), F.col("y"), q.x, q.y, space), tsim(F.col("doc"), list(q.keywords)), q.alpha)
        one = objects.select(F.lit(qid).cast("long").alias("qid"), F.lit(q.k).alias("k"), (st > F.lit(bar)).alias("beats"))
        scored = one if scored is None else scored.unionByName(one)

    def count(key, frames: Iterator, state):
        import pandas as pd

        _, seen, beats = state.get if state.exists else (key[0], 0, 0)
        k = 0
        for f in frames:
            seen, beats, k = seen + len(f), beats + int(f["beats"].sum()), int(f["k"].iloc[0])
        state.update((int(key[0]), int(seen), int(beats)))
        yield pd.DataFrame({"qid": [key[0]], "seen": [seen], "dominators": [beats], "rank": [beats + 1], "alarm": [beats + 1 > k]})

    return scored.groupBy("qid").applyInPandasWithState(count, STATUS, STATE, "update", "NoTimeout")


def grow_tree(stream: DataFrame, start: index.Tree, checkpoint: str | None = None) -> list[index.Tree]:
    """Append every batch of objects to the tree; returns the versions, the last one current."""
    versions = [start]

    def add(df: DataFrame, batch: int) -> None:
        if not df.isEmpty():
            versions.append(index.append(versions[-1], df.persist()))

    q = event_objects(stream).writeStream.option("checkpointLocation", checkpoint or fresh(stream.sparkSession, "tree-state")).foreachBatch(add).trigger(availableNow=True).start()
    q.awaitTermination()
    return versions


def with_dimension(stream: DataFrame, dimension: DataFrame, key: str) -> DataFrame:
    """Stream rows with the attributes of a static table."""
    return stream.join(dimension, key, "left")


def near_in_time(a: DataFrame, b: DataFrame, seconds: int = 600, watermark: str = "1 hour") -> DataFrame:
    """Pairs of events of two streams of one user within a time span; both sides are kept to the watermark only."""
    l = a.select(F.col("ts").alias("a_ts"), "user_id", F.col("event_id").alias("a_id")).withWatermark("a_ts", watermark)  # noqa: E741
    r = b.select(F.col("ts").alias("b_ts"), F.col("user_id").alias("b_user"), F.col("event_id").alias("b_id")).withWatermark("b_ts", watermark)
    cond = (F.col("user_id") == F.col("b_user")) & (F.col("b_ts") >= F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr(f"INTERVAL {seconds} SECONDS"))
    return l.join(r, cond).select("a_id", "b_id")
