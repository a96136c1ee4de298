"""Shared-folder stashes, and connected components by alternating star contraction."""

from __future__ import annotations

import atexit
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_folder(spark: SparkSession) -> str:
    """The folder that the cluster names for checkpoints; a machine's own only where driver and executors are one process (tests)."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        master = spark.sparkContext.master or ""
        if master != "local" and not master.startswith("local["):
            raise RuntimeError("name a folder that all machines share in spark.checkpoint.dir")
        folder = "file:///tmp/checkpoints"
        spark.sparkContext.setCheckpointDir(folder)
    return folder.rstrip("/")


def _delete(spark: SparkSession, path: str) -> None:
    try:
        jvm = spark.sparkContext._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
    except Exception:  # noqa: BLE001  the session may be gone at exit
        pass


#: Rows that go to a Python worker at once while a stash is written: its rows can hold texts or whole sets.
BATCH_ROWS = 1_000


class Stashes:
    """Tables written to the shared folder: they cut lineage and survive lost executors.

    ``drop`` removes one that nothing reads any more; the rest go when the driver ends.
    """

    def __init__(self, spark: SparkSession):
        self.spark, self.root = spark, f"{shared_folder(spark)}/stash-{uuid.uuid4().hex}"
        self.count, self.paths = 0, {}
        atexit.register(_delete, spark, self.root)

    def put(self, df: DataFrame) -> DataFrame:
        self.count += 1
        path = f"{self.root}/{self.count}"
        conf, key = self.spark.conf, "spark.sql.execution.arrow.maxRecordsPerBatch"
        before = conf.get(key)
        conf.set(key, str(min(int(before), BATCH_ROWS) if int(before) > 0 else BATCH_ROWS))
        try:
            df.write.parquet(path)
        finally:
            conf.set(key, before)
        out = self.spark.read.schema(df.schema).parquet(path)
        self.paths[id(out)] = (path, out)
        return out

    def drop(self, *frames: DataFrame) -> None:
        for f in frames:
            if id(f) in self.paths:
                _delete(self.spark, self.paths.pop(id(f))[0])


class Forest:
    """Union-find over integers with the least member as root."""

    def __init__(self):
        self.parent: dict[int, int] = {}

    def find(self, x: int) -> int:
        parent = self.parent
        root = parent.setdefault(x, x)
        while parent[root] != root:
            root = parent[root]
        while parent[x] != root:
            parent[x], x = root, parent[x]
        return root

    def union(self, a: int, b: int) -> bool:
        a, b = self.find(a), self.find(b)
        if a == b:
            return False
        self.parent[max(a, b)] = min(a, b)
        return True

    def edges(self) -> tuple[np.ndarray, np.ndarray]:
        pairs = [(x, r) for x in self.parent if (r := self.find(x)) != x]
        return np.array([p[0] for p in pairs], np.int64), np.array([p[1] for p in pairs], np.int64)


def spanning(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Edges (hi, lo) of one partition to a star forest with the same components; bounded buffers."""
    forest = Forest()

    def out():
        hi, lo = forest.edges()
        return pa.RecordBatch.from_arrays([pa.array(hi), pa.array(lo)], ["hi", "lo"])

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            forest.union(a, b)
        if len(forest.parent) > 500_000:
            yield out()
            forest = Forest()
    yield out()


def components(edges: DataFrame, stashes: Stashes, limit: int = 60) -> DataFrame:
    """(node, component) of every node that has an edge (columns a, b); component is its least node.

    Each task first reduces its own edges to stars; then every node's larger neighbours, and its smaller
    ones, are re-hung on the least neighbour in turn until only stars are left.  Minima are written before
    they are joined back, so a much-connected node is a skewed join that adaptive execution can split.
    """
    pairs = edges.where(F.col("a") != F.col("b")).select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo"))
    now = stashes.put(pairs.mapInArrow(spanning, "hi long, lo long").distinct())
    for _ in range(limit):
        tally = now.agg(F.count("*").alias("n"), F.count_distinct("hi").alias("h")).first()
        if tally.n == tally.h and now.join(now.select(F.col("hi").alias("lo")), "lo", "left_semi").isEmpty():
            return now.select(F.col("hi").alias("node"), F.col("lo").alias("component")).unionByName(now.select(F.col("lo").alias("node"), F.col("lo").alias("component")).distinct())
        both = now.select(F.col("hi").alias("u"), F.col("lo").alias("v")).unionByName(now.select(F.col("lo").alias("u"), F.col("hi").alias("v")))
        least = stashes.put(both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")))
        large = stashes.put(both.where("v > u").join(least, "u").where("v != m").select(F.col("v").alias("hi"), F.col("m").alias("lo")).mapInArrow(spanning, "hi long, lo long").distinct())
        least2 = stashes.put(large.groupBy("hi").agg(F.min("lo").alias("m")))
        joined = large.join(least2, "hi")
        small = joined.select(F.explode(F.array(F.struct(F.col("hi"), F.col("m").alias("lo")), F.struct(F.col("lo").alias("hi"), F.col("m").alias("lo")))).alias("e")).select("e.hi", "e.lo").where("hi != lo")
        after = stashes.put(small.mapInArrow(spanning, "hi long, lo long").distinct())
        stashes.drop(now, least, large, least2)
        now = after
    raise RuntimeError("components did not settle")
