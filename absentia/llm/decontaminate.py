"""Benchmark decontamination by Wu-Manber multi-pattern search over words.

Patterns are windows of consecutive item words (items shorter than a window are one pattern).  Patterns
of one length share a search: a shift table over hashed blocks of words says how far the scan may jump,
blocks with shift 0 open a suffix bucket of test strings, a test of the first word thins it, and a direct
word-by-word comparison confirms each occurrence.  Texts are cut into lanes (runs of window ends) that
advance together, each by its own shift, so the skipping scan runs vectorised.

The benchmark is read in slabs of at most ``slab_bytes`` of text; each slab's tables are one broadcast of some
30 bytes a word (four to five times the slab's text), and the documents flow through one narrow map, so nothing is shuffled and a
worker holds one slab whatever the benchmark's size.  Words are compared by 64-bit hashes.

Defined cases: null or wordless texts have no words and no hits; null or wordless items match nothing;
an item that is repeated counts once per distinct item id; items with a null id are left out; an empty
benchmark contaminates nothing; an empty document table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import ALNUM, U64, Words, slices, spark_to_arrow, table

WINDOW = 10
LANE = 256
_TABLE_BITS = 18
_PAIRS = 1 << 20


class _Search:
    """Wu-Manber tables for distinct patterns of one length: words[at : at + length] for each start ``at`` (word numbers 1..)."""

    def __init__(self, words: np.ndarray, starts: np.ndarray, length: int):
        self.words, self.starts, self.length = words, starts.astype(np.int32), length
        m, self.block = length, min(2, length)
        b = self.block
        self.shift = np.full(1 << _TABLE_BITS, m - b + 1, np.uint8 if m < 250 else np.int32)
        for at in range(m - b + 1):  # later blocks allow smaller shifts, and the smallest is set last
            tail = self.key(np.stack([words[starts + at + k] for k in range(b)], 1))
            self.shift[tail] = m - b - at
        self.order = np.argsort(tail, kind="stable").astype(np.int32)
        self.tails = tail[self.order].astype(np.int32)

    def key(self, block: np.ndarray) -> np.ndarray:
        h = block[:, 0].astype(np.int64)
        for k in range(1, block.shape[1]):
            h = h * 1_000_003 + block[:, k]
        return (h * 0x9E3779B1 >> 7) & ((1 << _TABLE_BITS) - 1)

    def ends(self, ids: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(position of the last word, pattern) of every occurrence; ids: word numbers of all texts."""
        m, b = self.length, self.block
        counts = np.diff(first)
        lanes = np.maximum(0, -(-(counts - m + 1) // LANE))
        text = np.repeat(np.arange(len(counts)), lanes)
        nth = np.arange(len(text)) - np.repeat(np.cumsum(lanes) - lanes, lanes)
        pos = first[:-1][text] + m - 1 + nth * LANE
        stop = np.minimum(pos + LANE, first[1:][text])
        hits = []
        while len(pos):
            key = self.key(np.stack([ids[pos - (b - 1) + k] for k in range(b)], 1))
            jump = self.shift[key]
            zero = jump == 0
            if zero.any():
                hits.append(np.stack([pos[zero], key[zero]]))
            pos = pos + np.maximum(jump, 1)
            live = pos < stop
            pos, stop = pos[live], stop[live]
        if not hits:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        at, key = np.concatenate(hits, 1)
        lo, hi = np.searchsorted(self.tails, key), np.searchsorted(self.tails, key, side="right")
        found_at, found = [], []
        size = hi - lo
        total = np.cumsum(size)
        i = 0
        while i < len(at):
            j = max(i + 1, int(np.searchsorted(total, (total[i - 1] if i else 0) + _PAIRS, side="right")))
            n = size[i:j]
            where = np.repeat(at[i:j], n)
            which = self.order[np.repeat(lo[i:j], n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)]
            ok = ids[where - m + 1] == self.words[self.starts[which]]
            where, which = where[ok], which[ok]
            for k in range(1, m):
                ok = ids[where - m + 1 + k] == self.words[self.starts[which] + k]
                where, which = where[ok], which[ok]
            found_at.append(where)
            found.append(which)
            i = j
        return np.concatenate(found_at), np.concatenate(found)


class Matcher:
    """All windows of a slab of items."""

    def __init__(self, item_ids: list, texts: list[str], window: int = WINDOW):
        words = Words(pa.array(texts, pa.large_string()), ALNUM)
        self.vocabulary = np.unique(words.hash)
        ids = (np.searchsorted(self.vocabulary, words.hash) + 1).astype(np.int32)
        self.filter = np.zeros(1 << 16, bool)
        self.filter[(self.vocabulary >> U64(48)).astype(np.int64)] = True
        self.names = sorted({str(x) for x in item_ids})
        number = {x: k for k, x in enumerate(self.names)}
        where: dict[int, list[tuple[np.ndarray, int]]] = {}
        for k, item in enumerate(item_ids):
            first, last = words.first[k], words.first[k + 1]
            m = int(min(window, last - first))
            if m:
                where.setdefault(m, []).append((np.arange(first, last - m + 1), number[str(item)]))
        self.searches = []
        for m, parts in where.items():
            starts = np.concatenate([p for p, _ in parts])
            owner = np.repeat([o for _, o in parts], [len(p) for p, _ in parts])
            rows = np.lib.stride_tricks.sliding_window_view(ids, m)[starts]
            _, first, which = np.unique(np.ascontiguousarray(rows).view(np.dtype((np.void, 4 * m))).ravel(), return_index=True, return_inverse=True)
            pairs = np.unique(np.stack([which, owner], 1), axis=0)
            self.searches.append((_Search(ids, starts[first], m), np.searchsorted(pairs[:, 0], np.arange(len(first) + 1)).astype(np.int32), pairs[:, 1].astype(np.int32)))

    def search(self, words: Words) -> tuple[np.ndarray, list[list[str]]]:
        """Which words are hit, and the sorted items with occurrences in each text."""
        covered = np.zeros(len(words.hash) + 1, np.int32)
        items: list[list[str]] = [[] for _ in range(len(words.first) - 1)]
        if not len(words.hash) or not self.searches:
            return covered[:-1] > 0, items
        ids = np.zeros(len(words.hash), np.int32)
        maybe = np.flatnonzero(self.filter[(words.hash >> U64(48)).astype(np.int64)])
        at = np.minimum(np.searchsorted(self.vocabulary, words.hash[maybe]), len(self.vocabulary) - 1)
        same = self.vocabulary[at] == words.hash[maybe]
        ids[maybe[same]] = at[same] + 1
        pairs = []
        for search, start, owner in self.searches:
            end, which = search.ends(ids, words.first)
            np.add.at(covered, end - search.length + 1, 1)
            np.add.at(covered, end + 1, -1)
            seen = np.unique(np.stack([words.doc[end], which], 1), axis=0)
            n = start[seen[:, 1] + 1] - start[seen[:, 1]]
            nth = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            pairs.append(np.stack([np.repeat(seen[:, 0], n), owner[np.repeat(start[seen[:, 1]], n) + nth]], 1))
        for d, k in np.unique(np.concatenate(pairs), axis=0).tolist():
            items[d].append(self.names[k])
        return np.cumsum(covered)[:-1] > 0, items


def slabs(benchmark: DataFrame, id_col: str, text_col: str, slab_bytes: int) -> Iterator[tuple[list, list[str]]]:
    """The benchmark's items in groups of at most slab_bytes of text (or one item), through the driver one partition at a time."""
    ids, texts, held = [], [], 0
    rows = benchmark.where(F.col(id_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(id_col).alias("i"), F.col(text_col).alias("t"))
    for row in rows.toLocalIterator():
        if ids and held + len(row.t) > slab_bytes:
            yield ids, texts
            ids, texts, held = [], [], 0
        ids.append(row.i)
        texts.append(row.t)
        held += len(row.t)
    yield ids, texts


def _groups(batches: Iterator[pa.RecordBatch], column: str, limit: int) -> Iterator[list[pa.RecordBatch]]:
    """Slices of the batches, together at most ``limit`` bytes of the column (or one slice)."""
    held, size = [], 0
    for batch in batches:
        for part in slices(batch, column):
            own = pc.sum(pc.binary_length(part.column(column))).as_py() or 0
            if held and size + own > limit:
                yield held
                held, size = [], 0
            held.append(part)
            size += own
    if held:
        yield held


def mark(docs: DataFrame, benchmark: DataFrame, keep: list[str] | None = None, window: int = WINDOW, slab_bytes: int = 8 << 20, group_bytes: int = 8 << 20, text_col: str = "text", bench_id: str = "item_id", bench_text: str = "text", only_clean: bool = False) -> DataFrame:
    """Columns ``keep`` of docs with n_words, n_hit, n_items, items_sha256 and contaminated.

    With only_clean just the uncontaminated rows, unchanged.  With several slabs a worker takes ``group_bytes`` of
    texts through one slab after the other and holds one at a time.
    """
    context = docs.sparkSession.sparkContext
    keep = [c for c in (docs.columns if keep is None else keep)]
    shared = [context.broadcast(Matcher(i, t, window)) for i, t in slabs(benchmark, bench_id, bench_text, slab_bytes)]
    added = [] if only_clean else [T.StructField(n, t()) for n, t in (("n_words", T.LongType), ("n_hit", T.LongType), ("n_items", T.LongType), ("items_sha256", T.StringType), ("contaminated", T.BooleanType))]
    keep = [c for c in keep if c not in [f.name for f in added]]
    fields = [docs.schema[c] for c in keep] + added
    schema = spark_to_arrow(fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # one slab stays loaded; of several, each is read from the worker's broadcast file when its turn comes
        load = (lambda b: b.value) if len(shared) == 1 else (lambda b: b.load_from_path(b._path))
        for group in _groups(batches, text_col, group_bytes if len(shared) > 1 else 1):
            words = [Words(part.column(text_col), ALNUM).slim() for part in group]
            found: list = [None] * len(group)
            for one in shared:
                matcher = load(one)
                for k, w in enumerate(words):
                    hit, items = matcher.search(w)
                    if found[k] is not None:
                        hit |= found[k][0]
                        items = [sorted({*a, *b}) if a and b else a or b for a, b in zip(items, found[k][1])]
                    found[k] = (hit, items)
            for part, w, (hit, items) in zip(group, words, found):
                total = np.concatenate([[0], np.cumsum(hit)])
                n_hit = total[w.first[1:]] - total[w.first[:-1]]
                columns = [part.column(c) for c in keep]
                if added:
                    digests = [hashlib.sha256(",".join(x).encode()).hexdigest() for x in items]
                    columns += [pa.array(w.counts.astype(np.int64)), pa.array(n_hit.astype(np.int64)), pa.array([len(x) for x in items], pa.int64()), pa.array(digests, pa.string()), pa.array(n_hit > 0)]
                out = pa.RecordBatch.from_arrays([c if c.type == t else c.cast(t) for c, t in zip(columns, schema.types)], schema=schema)
                yield out.filter(pa.array(n_hit == 0)) if only_clean else out

    need = list(dict.fromkeys([*keep, text_col]))
    return docs.select(*[F.col(f"`{c}`") for c in need]).mapInArrow(run, T.StructType(fields))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mark(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"), keep=["doc_id"])


_WORDS = r"""regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"""
ORACLE = rf"""
WITH d AS (SELECT doc_id, coalesce({_WORDS}, []) AS w FROM documents),
b AS (SELECT item_id, {_WORDS} AS w FROM benchmark),
bw AS (SELECT DISTINCT item_id, array_to_string(w[s : s + least(len(w), {WINDOW}) - 1], ' ') AS g, least(len(w), {WINDOW}) AS m
       FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - {WINDOW} + 1, 1) + 1)) AS s FROM b WHERE len(w) > 0)),
sizes AS (SELECT DISTINCT m FROM bw),
dw AS (SELECT doc_id, s, m, array_to_string(w[s : s + m - 1], ' ') AS g
       FROM (SELECT doc_id, w, m, unnest(range(1, len(w) - m + 2)) AS s FROM d, sizes WHERE len(w) >= m)),
hits AS (SELECT dw.doc_id, dw.s, dw.m, bw.item_id FROM dw JOIN bw USING (m, g)),
covered AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(s, s + m)) AS p FROM hits) GROUP BY doc_id),
found AS (SELECT doc_id, count(DISTINCT item_id) AS n_items, string_agg(DISTINCT CAST(item_id AS VARCHAR), ',' ORDER BY CAST(item_id AS VARCHAR)) AS names FROM hits GROUP BY doc_id)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(names, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN covered USING (doc_id) LEFT JOIN found USING (doc_id)
"""
