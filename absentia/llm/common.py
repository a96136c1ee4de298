"""Shared pieces of the text operators: Arrow batch plumbing, byte-level words, bounded label samples.

Texts travel as Arrow batches.  ``map_rows`` cuts every batch into slices of a bounded number of text
bytes, so a worker's memory depends on the slice bound and on the longest single text, not on the table.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

SLICE_BYTES = 1 << 20
FOLDS = 5

U64 = np.uint64
_ODD = 0x9E3779B97F4A7C15
_POWER = 0xD1342543DE82EF95
_INVERSE = pow(_POWER, -1, 1 << 64)


# ---------------------------------------------------------------- Arrow plumbing


def slices(batch: pa.RecordBatch, column: str | None, limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut a batch so that each piece holds at most ``limit`` bytes of ``column`` (or one row)."""
    n = batch.num_rows
    if not n or column is None:
        yield batch
        return
    sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    total, at = np.cumsum(sizes), 0
    while at < n:
        base = total[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(total, base + limit, side="right")))
        yield batch.slice(at, to - at)
        at = to


def spark_to_arrow(fields: Sequence[T.StructField]) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema

    return to_arrow_schema(T.StructType(list(fields)))


def map_rows(
    df: DataFrame,
    fn: Callable[[pa.RecordBatch], dict],
    added: Sequence[T.StructField],
    text: str | None,
    keep: Sequence[str],
    where: str | None = None,
    slice_bytes: int = SLICE_BYTES,
    reads: Sequence[str] = (),
) -> DataFrame:
    """Append ``added`` columns computed by ``fn`` to the columns ``keep`` of ``df``.

    ``fn`` gets a slice of rows and returns one array per added column.  An input column that has the
    name of an added one gives way to it.  With ``where`` only rows whose boolean array of that name
    (returned by ``fn``, not emitted unless added) is true are kept.  ``reads`` names further columns that
    ``fn`` reads.
    """
    names = [f.name for f in added]
    keep = [c for c in keep if c not in names]
    need = list(dict.fromkeys([*keep, *([text] if text else []), *reads]))
    fields = [df.schema[c] for c in keep] + list(added)
    out_types = spark_to_arrow(fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, text, slice_bytes):
                if not part.num_rows:
                    continue
                got = fn(part)
                cols = [part.column(c) for c in keep] + [pa.array(got[c]) if not isinstance(got[c], pa.Array) else got[c] for c in names]
                table = pa.RecordBatch.from_arrays([c if c.type == t else c.cast(t) for c, t in zip(cols, out_types.types)], schema=out_types)
                yield table.filter(pa.array(got[where])) if where else table

    return df.select(*[F.col(f"`{c}`") for c in need]).mapInArrow(run, T.StructType(fields))


def strings(column: pa.Array) -> list[str]:
    """Texts of a column; null counts as empty."""
    return ["" if x is None else x for x in column.to_pylist()]


def flat_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All UTF-8 bytes of a string column in one array, and the n+1 offsets of its rows; null: empty."""
    column = pc.fill_null(column, "").cast(pa.large_string())
    offsets = np.frombuffer(column.buffers()[1], dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    data = column.buffers()[2]
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


# ---------------------------------------------------------------- byte-level words and their hashes


def byte_class(spec: Callable[[int], bool]) -> np.ndarray:
    return np.array([spec(b) for b in range(256)], dtype=bool)


#: Words of digits, letters and everything beyond ASCII.
ALNUM = byte_class(lambda b: 0x30 <= b <= 0x39 or 0x61 <= b <= 0x7A or b >= 0x80 or 0x41 <= b <= 0x5A)
#: Words between blanks.
NONBLANK = byte_class(lambda b: not (b == 0x20 or 0x09 <= b <= 0x0D))

LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 32
_LOWER64 = (LOWER.astype(U64) + U64(1)) * U64(_ODD)
_SAME64 = (np.arange(256).astype(U64) + U64(1)) * U64(_ODD)
_tables: dict[str, np.ndarray] = {}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd factor and of its inverse modulo 2**64, at least n+1 of each."""
    have = _tables.get("p")
    if have is None or len(have) <= n:
        size = 1 << max(16, int(n).bit_length())
        for name, base in (("p", _POWER), ("i", _INVERSE)):
            t = np.full(size, base & (2**64 - 1), dtype=U64)
            t[0] = 1
            _tables[name] = np.multiply.accumulate(t)
    return _tables["p"], _tables["i"]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit integers that spreads every input bit over all output bits."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U64(27))
    x = x * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


class Words:
    """Words of a slice of texts.

    ``start``/``end`` are byte positions in ``raw``, ``hash`` the 64-bit hash of each (lower-cased) word,
    ``first`` the n+1 offsets of the texts' words, ``doc`` the row of each word.
    """

    def __init__(self, column: pa.Array, chars: np.ndarray, lower: bool = True):
        self.raw, self.offsets = raw, offsets = flat_bytes(column)
        n = len(raw)
        if not n:
            self.start = self.end = self.doc = np.zeros(0, np.int64)
            self.hash = np.zeros(0, U64)
            self.first = np.zeros(len(offsets), np.int64)
            return
        inside = chars[raw]
        before = np.empty(n, bool)
        before[0] = False
        before[1:] = inside[:-1]
        heads = offsets[:-1][offsets[:-1] < n]
        before[heads] = False
        self.start = np.flatnonzero(inside & ~before)
        after = np.empty(n, bool)
        after[-1] = False
        after[:-1] = inside[1:]
        tails = offsets[1:][offsets[1:] > 0] - 1
        after[tails] = False
        self.end = np.flatnonzero(inside & ~after) + 1
        self.first = np.searchsorted(self.start, offsets)
        self.doc = np.repeat(np.arange(len(offsets) - 1), np.diff(self.first))
        self.hash = self.span_hash(self.start, self.end, lower)

    def span_hash(self, start: np.ndarray, end: np.ndarray, lower: bool = True) -> np.ndarray:
        key = "prefix_l" if lower else "prefix"
        prefix = self.__dict__.get(key)
        power, inverse = _powers(len(self.raw))
        if prefix is None:
            prefix = np.zeros(len(self.raw) + 1, U64)
            np.cumsum((_LOWER64 if lower else _SAME64)[self.raw] * power[: len(self.raw)], out=prefix[1:])
            self.__dict__[key] = prefix
        return mix((prefix[end] - prefix[start]) * inverse[start] + (end - start).astype(U64))

    def slim(self) -> Words:
        """Without what only further hashes of spans need."""
        for name in ("raw", "start", "end", "prefix", "prefix_l"):
            self.__dict__.pop(name, None)
        return self

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)


def ngram_hash(h: np.ndarray, n: int) -> np.ndarray:
    """Hash of each n consecutive entries of h (len(h)-n+1 of them)."""
    m = max(0, len(h) - n + 1)
    out = np.full(m, n, dtype=U64)
    for k in range(n):
        out = mix(out * U64(_POWER) + h[k : k + m])
    return out


def shingle_sets(words: Words, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct word n-grams of every text: sorted hashes, and the offsets of the texts.

    A text of fewer than n words (not none) has its whole word sequence as its one shingle.
    """
    counts = words.counts
    grams = ngram_hash(words.hash, n)
    doc_last = words.first[1:]
    at = np.arange(len(grams))
    doc = words.doc[: len(grams)]
    ok = at + n <= doc_last[doc] if len(grams) else np.zeros(0, bool)
    hashes, docs = grams[ok], doc[ok]
    few = np.flatnonzero((counts > 0) & (counts < n))
    if len(few):
        whole = []
        for d in few:
            h = words.hash[words.first[d] : words.first[d + 1]]
            whole.append(ngram_hash(h, len(h))[0])
        hashes, docs = np.concatenate([hashes, np.array(whole, dtype=U64)]), np.concatenate([docs, few])
    order = np.lexsort((hashes, docs))
    hashes, docs = hashes[order], docs[order]
    if len(hashes):
        new = np.r_[True, (hashes[1:] != hashes[:-1]) | (docs[1:] != docs[:-1])]
        hashes, docs = hashes[new], docs[new]
    return hashes, np.searchsorted(docs, np.arange(len(counts) + 1))


# ---------------------------------------------------------------- folds and bounded label samples


def fold_of(column: pa.Array) -> np.ndarray:
    """crc32 of the id as text, modulo FOLDS; a null id counts as the empty text."""
    return np.array([zlib.crc32(b"" if x is None else str(x).encode()) % FOLDS for x in column.to_pylist()], dtype=np.int64)


def fold_column(name: str):
    return F.crc32(F.coalesce(F.col(f"`{name}`").cast("string"), F.lit("")).cast("binary")) % FOLDS


@dataclass
class Labelled:
    """A labelled text; place: its rank among the sample of all labels, None if only in a sample of one label."""

    text: str
    y: int
    place: int | None


def labelled_rows(docs: DataFrame, labels: DataFrame, label: str, bounds: dict[int | None, int], id_col: str = "doc_id", text_col: str = "text") -> list[Labelled]:
    """Labelled texts outside the held-out fold (fold 0), in the order of a hash of the id.

    bounds: how many rows at most with a label, or of all labels (None).  The ids of all samples come from
    top-k's by hash over the labels, and their texts from one scan of the documents, so the driver and the
    broadcast hold no more rows than the bounds whatever the tables' size.  Rows with a null label or id are
    left out; of an id that is labelled more than once the largest label counts.
    """
    rows = labels.where(F.col(label).isNotNull() & F.col(id_col).isNotNull() & (fold_column(id_col) != 0))
    rows = rows.groupBy(F.col(id_col).alias("_id")).agg(F.max(F.col(label).cast("int")).alias("_y")).withColumn("_h", F.xxhash64(F.col("_id"), F.lit(17)))
    picked = None
    for value, bound in bounds.items():
        part = (rows if value is None else rows.where(F.col("_y") == value)).orderBy("_h", "_id").limit(bound).withColumn("_all", F.lit(value is None))
        picked = part if picked is None else picked.unionByName(part)
    picked = picked.groupBy("_id", "_y", "_h").agg(F.max("_all").alias("_all"))
    got = (
        docs.select(F.col(f"`{id_col}`").alias("_id"), F.col(f"`{text_col}`").alias("_t"))
        .join(F.broadcast(picked), "_id")
        .select("_id", "_y", "_t", "_h", "_all")
        .toArrow()
        .combine_chunks()
        .sort_by([("_h", "ascending"), ("_id", "ascending"), ("_t", "ascending")])
    )
    every = got["_all"].to_pylist()
    place = np.cumsum(every) - 1
    return [Labelled(t, y, int(k) if ok else None) for t, y, ok, k in zip(strings(got["_t"]), got["_y"].to_pylist(), every, place)]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


# ---------------------------------------------------------------- sets of small integers per row


def distinct_rows(parts: list[tuple[np.ndarray, np.ndarray, np.ndarray]], size: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values of each row, ascending, and the row offsets.

    Each part is (values below ``size``, starts, ends): row d owns values[starts[d]:ends[d]] of it.  One
    reusable array of flags stands in for a sort.
    """
    n = len(parts[0][1])
    flags, found, counts = np.zeros(size, bool), [], np.zeros(n + 1, np.int64)
    for d in range(n):
        for values, start, end in parts:
            if end[d] > start[d]:
                flags[values[start[d] : end[d]]] = True
        own = np.flatnonzero(flags)
        flags[own] = False
        found.append(own.astype(np.int32))
        counts[d + 1] = len(own)
    return (np.concatenate(found) if found else np.zeros(0, np.int32)), np.cumsum(counts)


def buckets(h: np.ndarray, salt: int, bits: int) -> np.ndarray:
    return (mix(h + U64(salt)) >> U64(64 - bits)).astype(np.int32)


def row_sums(values: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    total = np.concatenate([[0.0], np.cumsum(values, dtype=np.float64)])
    return total[offsets[1:]] - total[offsets[:-1]]
