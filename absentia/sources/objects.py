"""Reading and writing objects and answers in other formats, streams of objects, and a generator of questions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..types import OBJECTS


def read_objects(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """User objects as rows of OBJECTS.

    csv: obj_id, x, y, doc with keywords split by ``;``.  json, parquet, orc: the fields of OBJECTS without
    doc_len.  text: ``id <tab> POINT (x y) <tab> word;word``.  Malformed lines give null points and are left out.
    """
    if fmt == "csv":
        raw = spark.read.schema("obj_id long, x double, y double, words string").option("header", True).csv(path)
        df = raw.withColumn("doc", F.split("words", ";"))
    elif fmt == "text":
        cut = F.split("value", "\t")
        point = F.regexp_extract_all(cut[1], F.lit(r"(-?[0-9.]+(?:[eE][-+]?[0-9]+)?)"), 1)
        df = spark.read.text(path).select(cut[0].cast("long").alias("obj_id"), F.get(point, F.lit(0)).cast("double").alias("x"), F.get(point, F.lit(1)).cast("double").alias("y"), F.split(cut[2], ";").alias("doc"))
    else:
        df = spark.read.schema("obj_id long, x double, y double, doc array<string>").format(fmt).load(path)
    doc = F.array_sort(F.array_distinct(F.filter(F.coalesce("doc", F.array().cast("array<string>")), lambda w: w.isNotNull() & (w != ""))))
    return df.where("x IS NOT NULL AND y IS NOT NULL").select("obj_id", "x", "y", doc.alias("doc")).withColumn("doc_len", F.size("doc"))


def write_objects(df: DataFrame, path: str, fmt: str = "parquet") -> None:
    if fmt == "csv":
        df.select("obj_id", "x", "y", F.array_join("doc", ";").alias("words")).write.option("header", True).csv(path)
    elif fmt == "text":
        df.select(F.format_string("%d\tPOINT (%s %s)\t%s", "obj_id", F.col("x").cast("string"), F.col("y").cast("string"), F.array_join("doc", ";"))).write.text(path)
    else:
        df.select("obj_id", "x", "y", "doc").write.format(fmt).save(path)


def write_refined(df: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Answers (flat columns) to Parquet, CSV, JSON or ORC."""
    w = df.write.mode("overwrite")
    (w.option("header", True) if fmt == "csv" else w).format(fmt).save(path)


def stream_objects(spark: SparkSession, folder: str, files_per_trigger: int | None = None) -> DataFrame:
    """A folder of Parquet object files as a stream."""
    reader = spark.readStream.schema(OBJECTS)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(folder)


class QuestionSource(DataSource):
    """Random questions as a table: ``spark.read.format("questions").options(count=, seed=, words=).load()``.

    Points are uniform in the unit square, keywords drawn from ``words`` (comma-joined); partitions generate
    their own rows from the seed, so a million questions need no driver memory.
    """

    @classmethod
    def name(cls) -> str:
        return "questions"

    def schema(self) -> str:
        return "qid long, x double, y double, keywords array<string>, k int, alpha double, lam double"

    def reader(self, schema) -> DataSourceReader:
        return _QuestionReader(self.options)


class _QuestionReader(DataSourceReader):
    def __init__(self, options):
        self.count, self.seed = int(options.get("count", "20")), int(options.get("seed", "42"))
        self.words = [w for w in options.get("words", "").split(",") if w]
        self.n_keywords, self.k = int(options.get("n_keywords", "4")), int(options.get("k", "10"))
        self.alpha, self.lam = float(options.get("alpha", "0.5")), float(options.get("lam", "0.5"))
        self.parts = max(1, int(options.get("partitions", "4")))

    def partitions(self):
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition):
        import random

        for qid in range(partition.value, self.count, self.parts):
            rng = random.Random(self.seed * 1_000_003 + qid)
            words = sorted(rng.sample(self.words, min(self.n_keywords, len(self.words))))
            yield (qid, rng.random(), rng.random(), words, self.k, self.alpha, self.lam)
