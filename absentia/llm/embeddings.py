"""Near-duplicate vectors by sorted projection passes.

Each pass draws random hyperplanes, orders all vectors lexicographically by the concatenated sign bits, and
compares every vector with the next ``window`` ones in that order, in double precision.  Sorted partitions
hand their last and first rows to a border group, so windows cross partition bounds.  The number of passes
follows from the number of vectors, the window and the wanted recall at the threshold angle, were vectors
spread evenly.  How crowded the order really is shows in the leading bits a key shares with the keys
``window`` rows away: they give each vector's chance, over the passes, of meeting a partner at the threshold.
Vectors below the wanted recall are crowded; they go through further passes among themselves while they are
many (more than ``exact_rows``, for up to ``ROUNDS`` rounds), and those still crowded are compared exactly with
each other.  A pair with one vector that isn't crowded has that vector's chance.  Pairs verified in any pass
are united into components.  Inside each component every pair is then compared exactly, in blocks of bounded
size, so a vector's number of links misses none that its component holds.

Equal vectors are one class before anything is compared; a class counts once and its size is added.

Vectors of unlike lengths have no cosine: each pass orders them by length first, and only equal lengths are compared.

Defined cases: vectors that are null, zero, or hold a null or a non-finite component link with nothing; vectors
of every length link with those of the same length; repeated rows link with each other; a null id links with
nothing; an empty table gives no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark import TaskContext

from .common import U64, spark_to_arrow, table
from .graph import Forest, Stashes, components

BITS = 62
#: Rounds of passes at most, before the vectors still crowded are compared exactly.
ROUNDS = 8


def passes_for(n: int, window: int, threshold: float, recall: float) -> int:
    """Passes that find a pair at the threshold with the wanted chance, were vectors spread evenly.

    Two vectors at angle t agree on a leading bit with chance 1 - t / pi and are in one window once the bits
    they share leave about ``window`` vectors.
    """
    same = 1.0 - math.acos(threshold) / math.pi
    once = same ** max(0.0, math.log2(max(n, 1) / window))
    return 1 if once >= recall else math.ceil(math.log(1.0 - recall) / math.log(1.0 - once))


def _matrix(column: pa.Array) -> np.ndarray:
    """Unit rows in double precision from packed float64 vectors."""
    raw = b"".join(column.to_pylist())
    return np.frombuffer(raw, "<f8").reshape(len(column), -1)


def _valid(vectors: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """(class, vec, n): one row per distinct usable vector with its least id and number of rows; vec is its unit vector, packed."""
    v = vectors.select(F.col(f"`{id_col}`").cast("long").alias("id"), F.col(f"`{vec_col}`").cast("array<double>").alias("v"))
    finite = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))
    return v.where(F.col("id").isNotNull() & F.col("v").isNotNull() & finite & F.exists("v", lambda x: x != 0.0))


def _packed(classes: DataFrame) -> DataFrame:
    out = T.StructType([T.StructField("id", T.LongType()), T.StructField("n", T.LongType()), T.StructField("k1", T.LongType()), T.StructField("k2", T.LongType()), T.StructField("vec", T.BinaryType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            packed = []
            for v in b.column(4).to_pylist():
                x = np.array(v, np.float64)
                x = x / np.abs(x).max()  # neither overflow nor underflow in the square
                packed.append((x / np.sqrt(x @ x)).astype("<f8").tobytes())
            yield pa.RecordBatch.from_arrays([*(b.column(k) for k in range(4)), pa.array(packed, pa.binary())], schema=spark_to_arrow(out.fields))

    return classes.select("id", "n", "k1", "k2", "v").mapInArrow(run, out)


def _shared(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Leading bits that keys share."""
    return BITS - np.frexp((a ^ b).astype(np.float64))[1]


def chances(keys: np.ndarray, window: int, threshold: float, opens: bool = True, ends: bool = True) -> np.ndarray:
    """The chance of each row of one pass's order to have a partner at the threshold angle in its window.

    A partner that first differs at a bit stands after the row if the row's bit is 0, else before it, and is
    in the window if the row shares fewer bits with the key ``window`` rows that way.  Where the rows given
    don't reach that far, the order ends there or the other side stands for this one.
    """
    n, same = len(keys), 1.0 - math.acos(threshold) / math.pi
    if n <= window:
        after = before = np.full(n, -1 if opens and ends else _shared(keys[:1], keys[-1:])[0])
    else:
        step = _shared(keys[:-window], keys[window:])
        after, before = np.full(n, -1), np.full(n, -1)
        after[:-window], before[window:] = step, step
        if not ends:
            after[-window:] = before[-window:]
        if not opens:
            before[:window] = after[:window]
    at, weight = np.arange(BITS), same ** np.arange(BITS) * (1.0 - same)
    out = np.empty(n)
    for k in range(0, n, 4096):
        part = slice(k, k + 4096)
        bit = (keys[part, None] >> (BITS - 1 - at)) & 1
        out[part] = (at > np.where(bit == 0, after[part, None], before[part, None])) @ weight
    return out + same**BITS * (np.minimum(after, before) < BITS)


def _runs(*columns: np.ndarray) -> list[tuple[int, int]]:
    """(from, to) of the stretches of rows on which all columns stay the same."""
    n = len(columns[0])
    cuts = np.flatnonzero(np.any([c[1:] != c[:-1] for c in columns], axis=0)) + 1 if n else []
    return list(zip([0, *cuts], [*cuts, n])) if n else []


def _keyed(units: DataFrame, turns: range, seed: int) -> DataFrame:
    """One row per vector and pass with the pass's ordering key."""
    out = T.StructType([T.StructField("turn", T.IntegerType()), T.StructField("dim", T.IntegerType()), T.StructField("key", T.LongType()), T.StructField("id", T.LongType()), T.StructField("vec", T.BinaryType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weight = (U64(1) << np.arange(BITS - 1, -1, -1).astype(U64)).astype(np.int64)
        planes: dict[int, list[np.ndarray]] = {}
        for b in batches:
            sizes = pc.binary_length(b.column(1)).to_numpy() // 8
            for dim in np.unique(sizes).tolist():
                if dim not in planes:
                    if len(planes) > 16:
                        planes.clear()
                    planes[dim] = [np.random.default_rng((seed, t)).normal(size=(dim, BITS)) for t in turns]
                own = b if (sizes == dim).all() else b.filter(pa.array(sizes == dim))
                for at in range(0, own.num_rows, 4096):
                    part = own.slice(at, 4096)
                    x = _matrix(part.column(1))
                    for t, plane in zip(turns, planes[dim]):
                        key = (x @ plane > 0) @ weight
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(key), t, np.int32)), pa.array(np.full(len(key), dim, np.int32)), pa.array(key), part.column(0), part.column(1)], schema=spark_to_arrow(out.fields))

    return units.select("id", "vec").mapInArrow(run, out)


def _windows(vecs: pa.Array, ids: np.ndarray, dims: np.ndarray, turns: np.ndarray, window: int, threshold: float) -> Iterator[tuple[int, int]]:
    """Verified pairs among rows at most ``window`` apart in the given order, within a pass and a length; in blocks."""
    block = max(window, 256)
    for lo, hi in _runs(turns, dims):
        x, own = _matrix(vecs.slice(lo, hi - lo)), ids[lo:hi]
        for at in range(0, len(x), block):
            to = min(len(x), at + block + window)
            i, j = np.nonzero(x[at : at + block] @ x[at:to].T >= threshold)
            ok = (j > i) & (j - i <= window)
            yield from zip(own[at + i[ok]].tolist(), own[at + j[ok]].tolist())


_SCAN = T.StructType([T.StructField("a", T.LongType()), T.StructField("b", T.LongType()), T.StructField("border", T.LongType()), T.StructField("seat", T.LongType()), T.StructField("turn", T.IntegerType()), T.StructField("dim", T.IntegerType()), T.StructField("vec", T.BinaryType()), T.StructField("miss", T.DoubleType())])


def _scan(window: int, threshold: float):
    """Links found inside a sorted partition as a spanning forest, its first and last rows for the border groups, and the log of each row's chance to miss a partner."""

    types = spark_to_arrow(_SCAN.fields)

    def rows(**given):
        """A batch of the given columns (arrays, or one value for all rows); the others are null."""
        n = len(given["a"])
        columns = []
        for t in types:
            v = given.get(t.name)
            columns.append(pa.nulls(n, t.type) if v is None else v.cast(t.type) if isinstance(v, pa.Array) else pa.array(np.broadcast_to(v, n).copy(), t.type))
        return pa.RecordBatch.from_arrays(columns, schema=types)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, forest, held = TaskContext.get().partitionId(), Forest(), None
        opened, seen = False, []
        for b in batches:
            if not b.num_rows:
                continue
            seen.append([b.column(name).to_numpy() for name in ("turn", "dim", "key", "id")])
            b = b.select(["turn", "dim", "id", "vec"])
            if held is not None:
                b = pa.concat_batches([held, b])
            turns, dims, ids = (b.column(k).to_numpy() for k in range(3))
            if not opened:  # the first rows meet the last ones of the partition before
                n = min(window, len(ids))
                yield rows(a=ids[:n], border=part - 1, seat=np.arange(n) + window, turn=turns[:n], dim=dims[:n], vec=b.column(3).slice(0, n))
                opened = True
            for p, q in _windows(b.column(3), ids, dims, turns, window, threshold):
                forest.union(p, q)
            held = b.slice(max(0, b.num_rows - window))
            if len(forest.parent) > 500_000:
                hi, lo = forest.edges()
                yield rows(a=hi, b=lo)
                forest = Forest()
        if held is not None:
            n = len(held)
            yield rows(a=held.column(2), border=part, seat=np.arange(n) + window - n, turn=held.column(0), dim=held.column(1), vec=held.column(3))
        hi, lo = forest.edges()
        if len(hi):
            yield rows(a=hi, b=lo)
        if seen:
            turns, dims, keys, ids = map(np.concatenate, zip(*seen))
            for at, to in _runs(turns, dims):
                yield rows(a=ids[at:to], miss=np.log1p(-np.minimum(chances(keys[at:to], window, threshold, at > 0, to < len(turns)), 1 - 1e-9)))

    return run


def _border(window: int, threshold: float):
    def run(group: pa.Table) -> pa.Table:
        group = group.sort_by("seat").combine_chunks()
        ids, dims, turns = (group[n].to_numpy() for n in ("a", "dim", "turn"))
        forest = Forest()
        for p, q in _windows(group["vec"].combine_chunks(), ids, dims, turns, window, threshold):
            forest.union(p, q)
        hi, lo = forest.edges()
        return pa.table({"a": pa.array(hi, pa.int64()), "b": pa.array(lo, pa.int64())})

    return run


def _degrees(threshold: float):
    """Links of each class to the members of the other chunk (or of its own), counted in rows of the table."""

    def run(group: pa.Table) -> pa.Table:
        group = group.combine_chunks()
        chunk, i, j = group["chunk"].to_numpy(), group["i"][0].as_py(), group["j"][0].as_py()
        x, ids, n = _matrix(group["vec"].combine_chunks()), group["id"].to_numpy(), group["n"].to_numpy()
        left, right = np.flatnonzero(chunk == i), np.flatnonzero(chunk == j)
        out_ids, out = [], []
        step = max(1, (8 << 20) // max(1, len(right)))
        back = np.zeros(len(right), np.int64)
        for at in range(0, len(left), step):
            own = left[at : at + step]
            near = x[own] @ x[right].T >= threshold
            near &= ids[own][:, None] != ids[right][None, :]
            out_ids.append(ids[own])
            out.append(near @ n[right])
            back += n[own] @ near
        if i != j:
            out_ids.append(ids[right])
            out.append(back)
        return pa.table({"id": np.concatenate(out_ids), "degree": np.concatenate(out).astype(np.int64)}) if out else pa.table({"id": pa.array([], pa.int64()), "degree": pa.array([], pa.int64())})

    return run


def _between(threshold: float):
    """Linked pairs of components, by all pairs of two chunks of crowded vectors (or of one)."""

    def run(group: pa.Table) -> pa.Table:
        group = group.combine_chunks()
        chunk, i, j = group["chunk"].to_numpy(), group["i"][0].as_py(), group["j"][0].as_py()
        x, own = _matrix(group["vec"].combine_chunks()), group["component"].to_numpy()
        left, right = np.flatnonzero(chunk == i), np.flatnonzero(chunk == j)
        step, pairs = max(1, (8 << 20) // max(1, len(right))), [np.zeros((0, 2), np.int64)]
        for at in range(0, len(left), step):
            part = left[at : at + step]
            near = x[part] @ x[right].T >= threshold
            near &= own[part][:, None] != own[right][None, :]
            p, q = np.nonzero(near)
            pairs.append(np.unique(np.stack([own[part][p], own[right][q]], 1), axis=0))
        a, b = np.unique(np.concatenate(pairs), axis=0).T
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return run


def _joined(found: DataFrame, crowd: DataFrame, units: DataFrame, n: int, threshold: float, chunk_rows: int, stashes: Stashes) -> DataFrame:
    """The components (node, component) with those united that a link between two crowded vectors joins."""
    rows = units.select("id", "vec").join(crowd, "id").join(found.withColumnRenamed("node", "id"), "id", "left")
    chunks = max(min(8, math.ceil(n / 1024)), math.ceil(n / chunk_rows))
    rows = rows.select("vec", F.coalesce("component", "id").alias("component"), F.pmod(F.xxhash64("id", F.lit(5)), F.lit(chunks)).cast("int").alias("chunk"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(chunks - 1)))).select("vec", "component", "chunk", F.least("chunk", "other").alias("i"), F.greatest("chunk", "other").alias("j"), F.length("vec").alias("dim"))
    links = stashes.put(rows.groupBy("dim", "i", "j").applyInArrow(_between(threshold), "a long, b long"))
    if links.isEmpty():
        return found
    over = components(links, stashes).select(F.col("node").alias("component"), F.col("component").alias("whole"))
    lone = over.join(found.select("component").distinct(), "component", "left_anti").select(F.col("component").alias("node"), F.col("whole").alias("component"))
    return stashes.put(found.join(over, "component", "left").select("node", F.coalesce("whole", "component").alias("component")).unionByName(lone))


def near_vectors(vectors: DataFrame, threshold: float = 0.95, window: int = 256, recall: float = 0.99, id_col: str = "vec_id", vec_col: str = "embedding", seed: int = 20, chunk_rows: int = 8192, exact_rows: int = 65_536) -> DataFrame:
    """A row per vector: id, n_links, component_id and kept."""
    spark = vectors.sparkSession
    stashes = Stashes(spark)
    usable = _valid(vectors, id_col, vec_col)
    usable = usable.select("id", "v", F.xxhash64("v").alias("k1"), F.xxhash64(F.lit(7), F.reverse("v")).alias("k2"))
    classes = usable.groupBy("k1", "k2").agg(F.min("id").alias("id"), F.count("*").alias("n"), F.min("v").alias("v"))
    units = stashes.put(_packed(classes))
    rows, crowd, edges, scans, turns = units, None, None, [], 0
    passes = most = passes_for(units.count(), window, threshold, recall)
    for _ in range(ROUNDS):
        order = _keyed(rows, range(turns, turns + passes), seed).repartitionByRange("turn", "dim", "key", "id").sortWithinPartitions("turn", "dim", "key", "id")
        scans.append(scanned := stashes.put(order.mapInArrow(_scan(window, threshold), _SCAN)))
        borders = scanned.where("border IS NOT NULL AND border >= 0").groupBy("border").applyInArrow(_border(window, threshold), "a long, b long")
        links = scanned.where("b IS NOT NULL").select("a", "b").unionByName(borders)
        edges = links if edges is None else edges.unionByName(links)
        turns += passes
        miss = scanned.where("miss IS NOT NULL").select(F.col("a").alias("id"), "miss")
        miss = miss if crowd is None else miss.unionByName(crowd)
        crowd = stashes.put(miss.groupBy("id").agg(F.sum("miss").alias("miss")).where(F.col("miss") > math.log(1.0 - recall)))
        need = F.coalesce(turns * (math.log(1.0 - recall) / F.nullif("miss", F.lit(0.0)) - 1.0), F.lit(float(most)))
        tally = crowd.agg(F.count("*").alias("n"), F.percentile_approx(need, 0.5).alias("need")).first()
        if tally.n <= exact_rows:
            break
        passes = max(1, min(most, math.ceil(tally.need)))
        rows = units.join(crowd.select("id"), "id", "left_semi")
    found = stashes.put(components(edges, stashes))
    stashes.drop(*scans)
    if tally.n > 1:
        found = _joined(found, crowd.select("id"), units, tally.n, threshold, chunk_rows, stashes)
    # exact degrees inside each component, by pairs of chunks
    share = stashes.put(found.groupBy("component").agg(F.count("*").alias("size")))
    many = F.greatest(F.least(F.lit(16), F.ceil(F.col("size") / 64)), F.ceil(F.col("size") / chunk_rows)).cast("int")
    seated = found.join(share, "component").select(F.col("node").alias("id"), "component", many.alias("chunks"))
    seated = seated.withColumn("chunk", F.pmod(F.xxhash64("id", F.lit(3)), F.col("chunks")).cast("int"))
    spread = seated.join(units.select("id", "n", "vec"), "id").withColumn("other", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)))
    spread = spread.select("component", F.least("chunk", "other").alias("i"), F.greatest("chunk", "other").alias("j"), "chunk", "id", "n", "vec")
    degree = spread.groupBy("component", "i", "j").applyInArrow(_degrees(threshold), "id long, degree long").groupBy("id").agg(F.sum("degree").alias("degree"))
    result = stashes.put(
        units.select("id", "n", "k1", "k2").join(degree, "id", "left").join(found.withColumnRenamed("node", "id"), "id", "left").select("k1", "k2", (F.coalesce("degree", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("component", "id").alias("component"))
    )
    stashes.drop(found, share, units)
    v = vectors.select(F.col(f"`{id_col}`").alias("id"), F.col(f"`{vec_col}`").cast("array<double>").alias("v"))
    keyed = v.withColumn("_ok", F.coalesce(F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x)), F.lit(False)) & F.col("id").isNotNull())
    keyed = keyed.select("id", F.when(F.col("_ok"), F.xxhash64("v")).alias("k1"), F.when(F.col("_ok"), F.xxhash64(F.lit(7), F.reverse("v"))).alias("k2"))
    out = keyed.join(result, ["k1", "k2"], "left")
    component = F.coalesce(F.col("component"), F.col("id").cast("long"))
    return out.select(F.col("id").alias(id_col), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(component == F.col("id"), F.lit(True)).alias("kept"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_vectors(table(spark, sf_dir, "embeddings"))


ORACLE = """
WITH RECURSIVE v AS MATERIALIZED (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings
 WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
l AS MATERIALIZED (SELECT a.vec_id AS x, b.vec_id AS y FROM v a JOIN v b ON a.vec_id <> b.vec_id WHERE list_cosine_similarity(a.e, b.e) >= 0.95),
r AS (SELECT vec_id AS i, vec_id AS c FROM embeddings UNION SELECT l.y, r.c FROM r JOIN l ON l.x = r.i WHERE r.c < l.y),
n AS (SELECT x, count(*) AS n FROM l GROUP BY x)
SELECT d.vec_id, coalesce(n.n, 0) AS n_links, m.c AS component_id, m.c = d.vec_id AS kept
FROM embeddings d LEFT JOIN n ON n.x = d.vec_id JOIN (SELECT i, min(c) AS c FROM r GROUP BY i) m ON m.i = d.vec_id
"""
