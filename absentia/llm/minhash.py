"""Near-duplicate documents by circulant MinHash, banding and exact Jaccard verification.

Two permutations make a whole signature: the first scatters shingles over a circle of 2**32 places, the
second is read off at circularly shifted places, one shift per coordinate.  Coordinates are cut into bands;
texts that agree on a band share a bucket.

No bucket is expanded into rows of all its pairs.  Texts with equal shingle sets are one class, named by a hash
of the set; ids play no part in it, so rows that repeat an id with other texts stay apart.  In each bucket a hub
(the least member) is checked exactly against every other member; verified links form components.  Buckets that
still hold several components are cut into chunks of bounded size, and their members outside the bucket's largest
component into blocks of queries; a cell of one chunk and one block counts the common shingles through an inverted
list and returns links between components only.  So every pair that shares a bucket is either linked through
verified links or was itself compared on full sets, and a large group goes once through its chunks for every
block of those that were left outside of it.

With ``rows`` = 6 and ``bands`` = 20 a pair at Jaccard 0.85 misses every bucket with a chance of 8e-5, one
at 0.8 with 2e-3 (``bands`` = 32: 3e-5).

Joins that carry texts or sets are merge joins at every size, so a small run does what a large one does.

Defined cases: a null text, or one without words, has an empty set and links with nothing; repeated rows
link with each other; rows of one id and unlike texts are documents of their own (each has its component and is
kept if its id is the component's least); a null id links with nothing; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import NONBLANK, U64, Words, map_rows, mix, shingle_sets, slices, table
from .graph import Forest, Stashes, components

ROWS, BANDS = 6, 20
CELL_GRAMS = 100_000
NAME = 0xA0761D6478BD642F


def signature(hashes: np.ndarray, offsets: np.ndarray, size: int) -> np.ndarray:
    """Circulant MinHash coordinates, texts x size, for texts that have shingles; hashes by text."""
    place = (mix(hashes ^ U64(0x5851F42D4C957F2D)) >> U64(32)).astype(np.uint32)
    out = np.zeros((len(offsets) - 1, size), np.uint32)
    full = np.flatnonzero(np.diff(offsets) > 0)
    if not len(full):
        return out
    starts, t, u = offsets[:-1][full], np.empty_like(place), np.empty_like(place)
    for k in range(size):
        np.add(place, np.uint32((k * 0x9E3779B1) & 0xFFFFFFFF), out=t)  # the shift
        for by, factor in ((16, 0x85EBCA6B), (13, 0xC2B2AE35)):
            np.right_shift(t, np.uint32(by), out=u)
            np.bitwise_xor(t, u, out=t)
            np.multiply(t, np.uint32(factor), out=t)
        np.right_shift(t, np.uint32(16), out=u)
        np.bitwise_xor(t, u, out=t)
        out[full, k] = np.minimum.reduceat(t, starts)
    return out


def band_keys(sig: np.ndarray, rows: int) -> np.ndarray:
    n, bands = len(sig), sig.shape[1] // rows
    out = np.empty((n, bands), U64)
    for b in range(bands):
        h = np.full(n, b + 1, U64)
        for r in range(rows):
            h = mix(h * U64(0xD1342543DE82EF95) + sig[:, b * rows + r].astype(U64))
        out[:, b] = h
    return out.view(np.int64)


_SIGNED = [T.StructField("n_shingles", T.LongType()), T.StructField("node", T.LongType()), T.StructField("bands", T.ArrayType(T.LongType()))]


def signed(docs: DataFrame, words: int, rows: int, bands: int, id_col: str, text_col: str, chars: np.ndarray) -> DataFrame:
    """id, text_hash, n_shingles, the class of the shingle set, and the band keys (null for empty sets)."""

    def run(part: pa.RecordBatch) -> dict:
        hashes, offsets = shingle_sets(Words(part.column(text_col), chars), words)
        n = np.diff(offsets)
        keys = band_keys(signature(hashes, offsets, rows * bands), rows)
        at = np.arange(len(n) + 1, dtype=np.int32) * bands
        lists = pa.ListArray.from_arrays(pa.array(at, pa.int32(), mask=np.append(n == 0, False)), pa.array(keys.ravel()))
        return {"n_shingles": n.astype(np.int64), "node": set_names(hashes, offsets, NAME), "bands": lists}

    return map_rows(docs.withColumn("text_hash", F.xxhash64(F.col(f"`{text_col}`"))), run, _SIGNED, text_col, [id_col, "text_hash"])


def set_names(hashes: np.ndarray, offsets: np.ndarray, salt: int) -> np.ndarray:
    """A 64-bit hash of each shingle set, by which its class is named."""
    total = np.zeros(len(hashes) + 1, U64)
    np.cumsum(mix(hashes + U64(salt)), out=total[1:])
    return (total[offsets[1:]] - total[offsets[:-1]]).view(np.int64)


def full_sets(docs: DataFrame, ids: DataFrame, words: int, id_col: str, text_col: str, chars: np.ndarray) -> DataFrame:
    """(node, grams): class and sorted 64-bit shingle hashes of the documents among ids, each class of an id once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, done = None, set()
        for batch in batches:
            for part in slices(batch, "_t"):
                hashes, offsets = shingle_sets(Words(part.column("_t"), chars), words)
                node, raw = set_names(hashes, offsets, NAME), hashes.astype("<u8").tobytes()
                rows = []
                for d, k, a, b in zip(part.column("doc").to_pylist(), node.tolist(), offsets[:-1].tolist(), offsets[1:].tolist()):
                    if d != now:  # the rows of an id follow each other
                        now, done = d, set()
                    if b > a and k not in done:
                        done.add(k)
                        rows.append((k, raw[8 * a : 8 * b]))
                k, g = zip(*rows) if rows else ((), ())
                yield pa.RecordBatch.from_arrays([pa.array(k, pa.int64()), pa.array(g, pa.binary())], ["node", "grams"])

    own = docs.select(F.col(f"`{id_col}`").cast("long").alias("doc"), F.col(f"`{text_col}`").alias("_t")).join(ids.hint("merge"), "doc", "left_semi")
    return own.sortWithinPartitions("doc").mapInArrow(run, "node long, grams binary")


def _sets(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The hashes of a column of sets one after another, and the n+1 offsets of the rows."""
    column = column.cast(pa.large_binary())
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    raw = column.buffers()[2]
    data = np.frombuffer(raw, np.uint8)[offsets[0] : offsets[-1]].tobytes() if raw is not None and len(column) else b""
    return np.frombuffer(data, "<u8"), (offsets - offsets[0]) // 8


def alike(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    """100 * intersection >= percent * union of two sets without repeats."""
    both = np.concatenate([x, y])
    both.sort(kind="stable")
    same = int(np.count_nonzero(both[1:] == both[:-1]))
    return 100 * same >= percent * (len(both) - same)


def verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) with 100 * intersection >= percent * union."""
    one, two = (sets.select(F.col("node").alias(n), F.col("grams").alias(f"g{n}")).hint("merge") for n in "ab")
    with_sets = pairs.join(one, "a").join(two, "b")

    def run(batches):
        for batch in batches:
            (x, xo), (y, yo) = (_sets(batch.column(batch.schema.get_field_index(n))) for n in ("ga", "gb"))
            nx, ny = np.diff(xo), np.diff(yo)
            ok = 100 * np.minimum(nx, ny) >= percent * np.maximum(nx, ny)
            for k in np.flatnonzero(ok):
                ok[k] = alike(x[xo[k] : xo[k + 1]], y[yo[k] : yo[k + 1]], percent)
            yield batch.select(["a", "b"]).filter(pa.array(ok))

    return with_sets.select("a", "b", "ga", "gb").mapInArrow(run, "a long, b long")


def _cell(percent: int):
    """Links from the queries of a cell to members of other components (at most one for each two components joined)."""

    def run(group: pa.Table) -> pa.Table:
        group = group.combine_chunks()
        node, label, query = (group[n].to_numpy() for n in ("node", "label", "query"))
        grams, offsets = _sets(group["grams"].combine_chunks())
        size = np.diff(offsets)
        member = np.flatnonzero(~query)
        lists = np.repeat(np.arange(len(member)), size[member])
        own = np.concatenate([grams[offsets[k] : offsets[k + 1]] for k in member]) if len(member) else grams[:0]
        order = np.argsort(own, kind="stable")
        own, lists = own[order], lists[order]
        forest, out = Forest(), []
        for i in np.flatnonzero(query):
            asked = grams[offsets[i] : offsets[i + 1]]
            lo = np.searchsorted(own, asked)
            n = np.searchsorted(own, asked, side="right") - lo
            at = np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(n.sum())
            same = np.bincount(lists[at], minlength=len(member))
            for j in member[(100 * same >= percent * (size[member] + size[i] - same)) & (label[member] != label[i])]:
                if forest.union(int(label[i]), int(label[j])):
                    out.append((max(node[i], node[j]), min(node[i], node[j])))
        a, b = zip(*out) if out else ((), ())
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return run


def _cells(labelled: DataFrame, sets: DataFrame, stashes: Stashes) -> DataFrame:
    """(band, i, j, node, label, query, grams): the members of mixed buckets in chunks i, those outside the largest component also as queries in blocks j.

    The buckets' figures are written before they are joined back, so that a large bucket is a skewed join that
    adaptive execution can split; the same holds for the least ids of components below.
    """
    by_label = labelled.groupBy("band", "label").agg(F.sum("size").alias("s"))
    bands = by_label.groupBy("band").agg(F.max(F.struct("s", "label")).alias("top"), F.sum("s").alias("all"), F.count("*").alias("labels")).where("labels > 1")
    parts = lambda n: F.greatest(F.ceil(n / CELL_GRAMS), F.lit(1)).cast("int")
    bands = stashes.put(bands.select("band", F.col("top.label").alias("top"), parts(F.col("all")).alias("chunks"), parts(F.col("all") - F.col("top.s")).alias("blocks")))
    of = lambda n, salt: F.pmod(F.xxhash64("node", F.lit(salt)), F.col(n)).cast("int")
    every = lambda n: F.sequence(F.lit(0), F.col(n) - 1)
    as_member = F.transform(every("blocks"), lambda j: F.struct(of("chunks", 1).alias("i"), j.alias("j"), F.lit(False).alias("query")))
    as_query = F.transform(every("chunks"), lambda i: F.struct(i.alias("i"), of("blocks", 2).alias("j"), F.lit(True).alias("query")))
    seats = labelled.join(bands, "band").select("band", "node", "label", F.explode(F.when(F.col("label") == F.col("top"), as_member).otherwise(F.concat(as_member, as_query))).alias("seat"))
    return seats.select("band", "seat.*", "node", "label").join(sets.hint("merge"), "node")


def near_duplicates(docs: DataFrame, words: int = 5, percent: int = 80, rows: int = ROWS, bands: int = BANDS, id_col: str = "doc_id", text_col: str = "text", chars: np.ndarray = NONBLANK, with_hash: bool = False) -> DataFrame:
    """A row per document: id, n_shingles, component_id (least id reachable by links) and kept (its own).

    with_hash adds text_hash, the xxhash64 of the text, which tells rows of one id apart.
    """
    spark = docs.sparkSession
    stashes = Stashes(spark)
    table_ = stashes.put(signed(docs, words, rows, bands, id_col, text_col, chars).withColumnRenamed(id_col, "doc"))
    usable = (F.col("n_shingles") > 0) & F.col("doc").isNotNull()
    # classes of equal sets: the bands go on with the row of the least id
    twins = stashes.put(table_.where(usable).groupBy("node").agg(F.min("doc").cast("long").alias("rep"), F.count("*").alias("n")).where("n > 1").drop("n"))
    classed = stashes.put(
        table_.withColumn("node", F.when(usable, F.col("node"))).join(twins, "node", "left").withColumn("rep", F.coalesce("rep", F.col("doc").cast("long"))).select("doc", "text_hash", "n_shingles", "node", "rep", F.when(F.col("node").isNotNull() & (F.col("rep") == F.col("doc")), F.col("bands")).alias("bands"))
    )
    stashes.drop(table_, twins)
    bucket_rows = classed.where("bands IS NOT NULL").select(F.explode("bands").alias("band"), "node", "rep", F.col("n_shingles").alias("size"))
    hubs = stashes.put(bucket_rows.groupBy("band").agg(F.min("node").alias("hub"), F.max("node").alias("most"), F.count("*").alias("n")).where("hub != most").drop("most"))
    shared = stashes.put(bucket_rows.join(hubs, "band"))
    stashes.drop(hubs)
    sets = stashes.put(full_sets(docs, shared.select(F.col("rep").alias("doc")).distinct(), words, id_col, text_col, chars))
    links = stashes.put(verified(shared.where("node != hub").select(F.col("node").alias("a"), F.col("hub").alias("b")).distinct(), sets, percent))
    # what the hubs left apart: buckets of more than a pair that still hold several components
    found = stashes.put(components(links, stashes))
    labelled = stashes.put(shared.where("n > 2").select("band", "node", "size").join(found, "node", "left").select("band", "node", "size", F.coalesce("component", "node").alias("label")))
    more = stashes.put(_cells(labelled, sets, stashes).groupBy("band", "i", "j").applyInArrow(_cell(percent), "a long, b long").distinct())
    links = stashes.put(links.unionByName(more))
    stashes.drop(labelled, more)
    found = components(links, stashes)
    reps = stashes.put(shared.select("node", "rep").distinct().join(found, "node"))
    least = stashes.put(reps.groupBy("component").agg(F.min("rep").alias("least")))
    found = stashes.put(reps.join(least, "component").select("node", "least"))
    stashes.drop(sets, shared, links, reps, least)
    out = classed.join(found, "node", "left").select(F.col("doc").alias(id_col), *(["text_hash"] if with_hash else []), "n_shingles", F.coalesce("least", "rep").alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col(id_col) == F.col("component_id"), F.lit(True)))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), words=3, percent=85)


def _sql(words: int, percent: int) -> str:
    return rf"""
WITH RECURSIVE w AS (SELECT doc_id, coalesce(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+'), []) AS w FROM documents),
g AS MATERIALIZED (SELECT DISTINCT doc_id, array_to_string(w[s : s + {words - 1}], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - {words - 1}, 1) + 1)) AS s FROM w WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
i AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS i FROM g a JOIN g b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL),
l AS MATERIALIZED (SELECT x, y FROM i JOIN n p ON p.doc_id = x JOIN n q ON q.doc_id = y WHERE 100 * i >= {percent} * (p.n + q.n - i)),
e AS MATERIALIZED (SELECT x, y FROM l UNION ALL SELECT y, x FROM l),
r AS (SELECT doc_id AS v, doc_id AS c FROM documents UNION SELECT e.y, r.c FROM r JOIN e ON e.x = r.v WHERE r.c < e.y)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, m.c AS component_id, m.c = d.doc_id AS kept
FROM documents d LEFT JOIN n USING (doc_id) JOIN (SELECT v, min(c) AS c FROM r GROUP BY v) m ON m.v = d.doc_id
"""


ORACLE = _sql(3, 85)
