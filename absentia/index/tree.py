"""A packed R-tree with keyword counts in every node, as tables.

``objects``  obj_id, x, y, doc, doc_len, leaf_id      sorted by leaf
``nodes``    level, node_id, parent_id, x0, x1, y0, y1, cnt, min_len, max_len, other_hist (count -> keywords)
``kcm``      level, node_id, keyword, n               the count map in long form

The union of a node's keyword sets is its kcm keywords; the intersection those with n = cnt, so the tree
that keeps both sets is read off the same tables.  A question reads only the rows of kcm whose keyword it
knows; the others are summed up in other_hist.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.scoring import Space, space_of

CAPACITY = 100
PAGE = 4096


def _spread(v: Column) -> Column:
    """Bits of a 16-bit number moved to the even places."""
    for by, mask in ((8, 0x00FF00FF), (4, 0x0F0F0F0F), (2, 0x33333333), (1, 0x55555555)):
        v = v.bitwiseOR(F.shiftleft(v, by)).bitwiseAND(F.lit(mask).cast("long"))
    return v


def morton(x: Column, y: Column, space: Space) -> Column:
    """Place on the Z-order curve of a 65536 x 65536 grid over the bounding box."""
    w, h = (space.x1 - space.x0) or 1.0, (space.y1 - space.y0) or 1.0
    cell = lambda c, lo, size: F.least(F.lit(65535), F.floor((c - F.lit(lo)) / F.lit(size) * F.lit(65536.0))).cast("long")
    return _spread(cell(x, space.x0, w)).bitwiseOR(F.shiftleft(_spread(cell(y, space.y0, h)), 1))


def numbered(df: DataFrame, order: list[str], name: str = "seq") -> DataFrame:
    """A gapless global number by the given order, without a global window: range-partition, sort, add offsets.

    Rows are numbered inside sorted partitions; the partitions' sizes, one row each, give the offsets.
    """
    placed = df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_at", F.monotonically_increasing_id()).persist()
    sizes = placed.groupBy(F.shiftright("_at", 33).alias("p")).agg(F.count("*").alias("n")).orderBy("p").collect()
    offset, total = {}, 0
    for r in sizes:
        offset[r.p] = total
        total += r.n
    spark = df.sparkSession
    offsets = spark.createDataFrame([(int(p), int(o)) for p, o in offset.items()] or [(0, 0)], "_p long, _o long")
    out = placed.join(F.broadcast(offsets), F.shiftright("_at", 33) == F.col("_p"))
    return out.withColumn(name, F.col("_o") + F.col("_at").bitwiseAND(F.lit((1 << 33) - 1))).drop("_at", "_p", "_o")


@dataclass
class Tree:
    objects: DataFrame
    nodes: DataFrame
    kcm: DataFrame
    space: Space
    height: int
    capacity: int = CAPACITY
    counts: dict[int, int] = field(default_factory=dict)  # nodes by level


def pack(objects: DataFrame, space: Space, capacity: int = CAPACITY) -> DataFrame:
    """Objects with their leaf: Z-order, full leaves."""
    z = objects.withColumn("zkey", morton(F.col("x"), F.col("y"), space))
    return numbered(z, ["zkey", "obj_id"]).withColumn("leaf_id", F.floor(F.col("seq") / capacity).cast("long"))


def str_pack(objects: DataFrame, space: Space, capacity: int = CAPACITY) -> DataFrame:
    """Objects with their leaf by sort-tile-recursive: vertical slices of equal size, then by y."""
    slices_ = max(1, int(np.ceil(np.sqrt(max(space.n, 1) / capacity))))
    per = -(-max(space.n, 1) // slices_)
    by_x = numbered(objects, ["x", "obj_id"], "sx").withColumn("slice", F.floor(F.col("sx") / per))
    return numbered(by_x, ["slice", "y", "obj_id"]).drop("sx", "slice").withColumn("leaf_id", F.floor(F.col("seq") / capacity).cast("long"))


def text_pack(objects: DataFrame, space: Space, capacity: int = CAPACITY, share: float = 0.6) -> DataFrame:
    """Objects with their leaf by keywords, then place: the keywords that halve the corpus best split it first, Z-order goes on inside.

    ``share`` of the bits that tell leaves apart are keywords, so leaves agree in keywords and still are boxes.
    Objects with equal keywords and places are ordered by id, as in ``pack``.
    """
    leaves = max(1, -(-space.n // capacity))
    bits_ = min(int(round(share * np.log2(leaves))) if leaves > 1 else 0, 30)
    words = [r.k for r in objects.select(F.explode("doc").alias("k")).groupBy("k").count().orderBy(F.abs(2 * F.col("count") - F.lit(space.n)), "k").limit(bits_).collect()] if bits_ else []
    key = F.lit(0).cast("long")
    for w in words:
        key = key * 2 + F.array_contains("doc", w).cast("long")
    placed = objects.withColumn("tkey", key).withColumn("zkey", morton(F.col("x"), F.col("y"), space))
    return numbered(placed, ["tkey", "zkey", "obj_id"]).drop("tkey").withColumn("leaf_id", F.floor(F.col("seq") / capacity).cast("long"))


PACKINGS = {"morton": pack, "str": str_pack, "text": text_pack}


def build(objects: DataFrame, space: Space | None = None, capacity: int = CAPACITY, curve: str = "morton") -> Tree:
    """Bulk-load: one range shuffle for the leaves, one aggregation per level for boxes and counts."""
    space = space or space_of(objects)
    placed = PACKINGS[curve](objects, space, capacity).persist()
    height, width, counts = 1, -(-max(space.n, 1) // capacity), {1: -(-max(space.n, 1) // capacity)}
    while width > 1:
        width, height = -(-width // capacity), height + 1
        counts[height] = width
    leaf_box = placed.groupBy(F.col("leaf_id").alias("node_id")).agg(
        F.min("x").alias("x0"), F.max("x").alias("x1"), F.min("y").alias("y0"), F.max("y").alias("y1"), F.count("*").alias("cnt"), F.coalesce(F.min(F.when(F.col("doc_len") > 0, F.col("doc_len"))), F.lit(0)).alias("min_len"), F.max("doc_len").alias("max_len")
    )
    leaf_kw = placed.select(F.col("leaf_id").alias("node_id"), F.explode("doc").alias("keyword")).groupBy("node_id", "keyword").agg(F.count("*").alias("n"))
    boxes, kws = [leaf_box.withColumn("level", F.lit(1))], [leaf_kw.withColumn("level", F.lit(1))]
    up = F.floor(F.col("node_id") / capacity).cast("long")
    for level in range(2, height + 1):
        below, below_kw = boxes[-1], kws[-1]
        boxes.append(
            below.groupBy(up.alias("node_id"))
            .agg(F.min("x0").alias("x0"), F.max("x1").alias("x1"), F.min("y0").alias("y0"), F.max("y1").alias("y1"), F.sum("cnt").alias("cnt"), F.coalesce(F.min(F.when(F.col("min_len") > 0, F.col("min_len"))), F.lit(0)).alias("min_len"), F.max("max_len").alias("max_len"))
            .withColumn("level", F.lit(level))
        )
        kws.append(below_kw.groupBy(up.alias("node_id"), "keyword").agg(F.sum("n").alias("n")).withColumn("level", F.lit(level)))
    kcm = kws[0].select("level", "node_id", "keyword", "n")
    for k in kws[1:]:
        kcm = kcm.unionByName(k.select("level", "node_id", "keyword", "n"))
    kcm = kcm.persist()
    box = boxes[0]
    for b in boxes[1:]:
        box = box.unionByName(b)
    hist = kcm.groupBy("level", "node_id", "n").agg(F.count("*").alias("many")).groupBy("level", "node_id").agg(F.map_from_entries(F.collect_list(F.struct(F.col("n").cast("long"), F.col("many").cast("long")))).alias("other_hist"))
    empty = F.map_from_arrays(F.array().cast("array<bigint>"), F.array().cast("array<bigint>"))
    parent = F.when(F.col("level") < height, up).otherwise(F.lit(None).cast("long"))
    nodes = box.join(hist, ["level", "node_id"], "left").select("level", "node_id", parent.alias("parent_id"), "x0", "x1", "y0", "y1", "cnt", "min_len", "max_len", F.coalesce("other_hist", empty).alias("other_hist")).persist()
    return Tree(placed, nodes, kcm, space, height, capacity, counts)


def write(tree: Tree, path: str) -> None:
    """Three Parquet tables and the parameters; nodes and counts by level, sorted for row-group skipping."""
    tree.objects.repartitionByRange("leaf_id").sortWithinPartitions("leaf_id", "obj_id").write.parquet(f"{path}/objects")
    tree.nodes.repartition("level").sortWithinPartitions("parent_id", "node_id").write.partitionBy("level").parquet(f"{path}/nodes")
    tree.kcm.repartitionByRange("level", "keyword", "node_id").sortWithinPartitions("level", "keyword", "node_id").write.partitionBy("level").parquet(f"{path}/kcm")
    s = tree.space
    tree.nodes.sparkSession.createDataFrame([(s.x0, s.x1, s.y0, s.y1, s.n, str(s.norm), tree.height, tree.capacity)], "x0 double, x1 double, y0 double, y1 double, n long, norm string, height int, capacity int").write.parquet(f"{path}/meta")


def read(spark: SparkSession, path: str) -> Tree:
    m = spark.read.parquet(f"{path}/meta").first()
    norm = m.norm if m.norm in ("bbox", "raw_bbox") else float(m.norm)
    counts, width = {}, m.n
    for level in range(1, m.height + 1):
        width = -(-width // m.capacity)
        counts[level] = max(width, 1)
    return Tree(spark.read.parquet(f"{path}/objects"), spark.read.parquet(f"{path}/nodes"), spark.read.parquet(f"{path}/kcm"), Space(m.x0, m.x1, m.y0, m.y1, m.n, norm), m.height, m.capacity, counts)


def ui_sets(tree: Tree) -> DataFrame:
    """(level, node_id, union_set, inter_set): the keyword sets of the union/intersection tree; small data only as arrays."""
    k = tree.kcm.join(tree.nodes.select("level", "node_id", "cnt"), ["level", "node_id"])
    return k.groupBy("level", "node_id").agg(F.array_sort(F.collect_list("keyword")).alias("union_set"), F.array_sort(F.collect_list(F.when(F.col("n") == F.col("cnt"), F.col("keyword")))).alias("inter_set"))


def append(tree: Tree, delta: DataFrame) -> Tree:
    """New objects as further leaves of the packed tree; only the touched nodes' boxes and counts change.

    Counts and boxes are mergeable, so the new leaves' rows are aggregated and merged with the old rows of their
    ancestors.  Appending that would need a higher root rebuilds.
    """
    total = tree.objects.count()
    new = numbered(delta.withColumn("zkey", morton(F.col("x"), F.col("y"), tree.space)), ["zkey", "obj_id"]).withColumn("seq", F.col("seq") + total)
    new = new.withColumn("leaf_id", F.floor(F.col("seq") / tree.capacity).cast("long")).select(*tree.objects.columns)
    merged = tree.objects.unionByName(new)
    grown = new.count()
    if -(-(total + grown) // tree.capacity**tree.height) > 1:
        return build(merged.select("obj_id", "x", "y", "doc", "doc_len"), tree.space, tree.capacity)
    box_rows, kw_rows = [], []
    for level in range(1, tree.height + 1):
        node = F.floor(F.col("seq") / tree.capacity**level).cast("long")
        box_rows.append(new.groupBy(F.lit(level).alias("level"), node.alias("node_id")).agg(F.min("x").alias("x0"), F.max("x").alias("x1"), F.min("y").alias("y0"), F.max("y").alias("y1"), F.count("*").alias("cnt"), F.min(F.when(F.col("doc_len") > 0, F.col("doc_len"))).alias("min_len"), F.max("doc_len").alias("max_len")))
        kw_rows.append(new.select(F.lit(level).alias("level"), node.alias("node_id"), F.explode("doc").alias("keyword")).groupBy("level", "node_id", "keyword").agg(F.count("*").alias("n")))
    boxes, kws = box_rows[0], kw_rows[0]
    for b, k in zip(box_rows[1:], kw_rows[1:]):
        boxes, kws = boxes.unionByName(b), kws.unionByName(k)
    kcm = tree.kcm.unionByName(kws).groupBy("level", "node_id", "keyword").agg(F.sum("n").alias("n")).persist()
    old = tree.nodes.select("level", "node_id", "x0", "x1", "y0", "y1", "cnt", F.when(F.col("min_len") > 0, F.col("min_len")).alias("min_len"), "max_len")
    box = old.unionByName(boxes).groupBy("level", "node_id").agg(F.min("x0").alias("x0"), F.max("x1").alias("x1"), F.min("y0").alias("y0"), F.max("y1").alias("y1"), F.sum("cnt").alias("cnt"), F.coalesce(F.min("min_len"), F.lit(0)).alias("min_len"), F.max("max_len").alias("max_len"))
    hist = kcm.groupBy("level", "node_id", "n").agg(F.count("*").alias("many")).groupBy("level", "node_id").agg(F.map_from_entries(F.collect_list(F.struct(F.col("n").cast("long"), F.col("many").cast("long")))).alias("other_hist"))
    parent = F.when(F.col("level") < tree.height, F.floor(F.col("node_id") / tree.capacity).cast("long"))
    nodes = box.join(hist, ["level", "node_id"], "left").withColumn("parent_id", parent).select("level", "node_id", "parent_id", "x0", "x1", "y0", "y1", "cnt", "min_len", "max_len", F.coalesce("other_hist", F.map_from_arrays(F.array().cast("array<bigint>"), F.array().cast("array<bigint>"))).alias("other_hist")).persist()
    s = tree.space
    counts, width = {}, total + grown
    for level in range(1, tree.height + 1):
        width = -(-width // tree.capacity)
        counts[level] = width
    return Tree(merged, nodes, kcm, Space(s.x0, s.x1, s.y0, s.y1, total + grown, s.norm), tree.height, tree.capacity, counts)


def violations(tree: Tree) -> DataFrame:
    """Rows (rule, n) of broken invariants; all n are 0 in a sound tree."""
    n = tree.nodes.select("level", "node_id", "parent_id", "x0", "x1", "y0", "y1", "cnt")
    up = n.select(F.col("level").alias("pl"), F.col("node_id").alias("pid"), F.col("x0").alias("px0"), F.col("x1").alias("px1"), F.col("y0").alias("py0"), F.col("y1").alias("py1"))
    boxes = n.join(up, (F.col("pl") == F.col("level") + 1) & (F.col("pid") == F.col("parent_id"))).where("x0 < px0 OR x1 > px1 OR y0 < py0 OR y1 > py1")
    orphans = n.where("parent_id IS NOT NULL").join(up, (F.col("pl") == F.col("level") + 1) & (F.col("pid") == F.col("parent_id")), "left_anti")
    k = tree.kcm.join(n, ["level", "node_id"])
    sums = k.where("parent_id IS NOT NULL").groupBy((F.col("level") + 1).alias("level"), F.col("parent_id").alias("node_id"), "keyword").agg(F.sum("n").alias("s")).join(tree.kcm, ["level", "node_id", "keyword"], "full_outer").where("level > 1 AND NOT (s <=> n)")
    rules = [("box outside its parent", boxes), ("parent missing", orphans), ("count above cardinality", k.where("n > cnt")), ("parent count is not its children's sum", sums)]
    out = None
    for name, rows in rules:
        r = rows.agg(F.count("*").alias("n")).select(F.lit(name).alias("rule"), "n")
        out = r if out is None else out.unionByName(r)
    return out


def pages(n_entries: np.ndarray, words: np.ndarray | int) -> np.ndarray:
    """4 KB pages of nodes: 40 bytes an entry, 8 a keyword count."""
    return np.maximum(1, -(-(40 * n_entries + 8 * words) // PAGE))
