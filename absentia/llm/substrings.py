"""Repeated substrings by a suffix array with bucket-pointer refinement.

Every byte that lies in a ``length``-byte string which also starts earlier (smaller id, or earlier in the
same text) is removed; matches never cross texts.  The work is split so that no task sees the corpus:

1. Each window of ``length`` bytes has an anchor, the leftmost of its q-grams with the least hash.  Equal
   windows have the same anchor at the same place, so the q-gram of the anchor is their initial bucket.
   Windows in a row that share an anchor are one run.  A task folds its own equal runs before the shuffle.
2. Runs of equal content (64-bit hash beside the q-gram's own) meet and repeat the first of them; no bucket has
   to meet whole.  Buckets with several contents keep the first run of each for the next step.
3. The bytes of those runs are fetched from their texts and sorted as suffixes: initial buckets of 8-byte
   grams are refined by the bucket pointers at offset 8, 16, 32 and 64 in turn.  Buckets are refined in batches
   from the least on, and each batch sorts by the pointers that the batches before it have already updated.
   Neighbours in the resulting order are compared in full; all but the first of equal strings repeat it.
   Buckets of more runs than a sort should hold (``bucket_runs``) are refined across tasks instead: each of
   their windows sorts by the identifiers of its q-grams' buckets at offset 0, q, 2q, ... (128 bits in all),
   folded in each task before the shuffle.

Removed runs and the rest are exact unions over all three steps.  Steps 1 and 2 and the buckets refined across
tasks rest on hashes of 128 bits, all else on bytes.

Defined cases: a null text is empty; texts shorter than ``length`` lose nothing; rows that repeat an id and
text are one document and each row gets its result; rows that repeat an id with other texts are documents of
their own, ordered by a hash of the text; rows of a null id come before all others, in the same way; an empty
table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common
from .common import U64, flat_bytes, mix, slices, spark_to_arrow, table
from .graph import Stashes

LENGTH, GRAM = 100, 32
NO_ID = -(1 << 63)
_SLICE, _HOLD, _SORT = 1 << 20, 150_000, 1 << 20


def prefix_hash(raw: np.ndarray) -> np.ndarray:
    power, _ = common._powers(len(raw))
    out = np.zeros(len(raw) + 1, U64)
    np.cumsum(common._SAME64[raw] * power[: len(raw)], out=out[1:])
    return out


def span_hash(prefix: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    _, inverse = common._powers(len(prefix))
    return mix((prefix[end] - prefix[start]) * inverse[start] + (end - start).astype(U64))


def anchored_runs(raw: np.ndarray, offsets: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, ...]:
    """(q-gram hash, content hash, text, start in text, windows) of every run."""
    wide = length - gram + 1
    if len(raw) < length:
        return tuple(np.zeros(0, t) for t in (U64, U64, np.int64, np.int64, np.int64))
    prefix = prefix_hash(raw)
    at = np.arange(len(raw) - gram + 1)
    h = span_hash(prefix, at, at + gram)
    least, where, span = h, np.zeros(len(h), np.uint8), 1
    while span < wide:  # leftmost least of span, then of more q-grams in a row
        step = min(span, wide - span)
        a, b = least[:-step], least[step:]
        right = b < a
        where = np.where(right, where[step:] + np.uint8(step), where[:-step])
        least = np.where(right, b, a)
        span += step
    n = len(least)
    text = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))[:n]
    ok = np.arange(n) + length <= offsets[1:][text]
    anchor = np.arange(n) + where
    head = ok.copy()
    head[1:] &= (anchor[1:] != anchor[:-1]) | (text[1:] != text[:-1]) | ~ok[:-1]
    start = np.flatnonzero(head)
    last = ok.copy()
    last[:-1] &= head[1:] | ~ok[1:]
    end = np.flatnonzero(last) + 1
    return h[anchor[start]], span_hash(prefix, start, end + length - 1), text[start], start - offsets[:-1][text[start]], end - start


#: Rows on the way: a run (key: q-gram, c: content, at: start * 256 + windows) or a span (at: start * 256, c: length).
#: A document is its id (doc) and the hash of its text (h).
_ROWS = T.StructType([T.StructField(n, T.LongType()) for n in ("key", "c", "doc", "h", "at")])
_ORDER = ["key", "c", "doc", "h", "at"]


def _arrow(schema: T.StructType, *columns: np.ndarray) -> pa.RecordBatch:
    types = spark_to_arrow(schema.fields)
    return pa.RecordBatch.from_arrays([pa.array(c).cast(t) for c, t in zip(columns, types.types)], schema=types)


def _joined(doc: np.ndarray, h: np.ndarray, start: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, ...]:
    """Spans that touch or overlap in a document become one."""
    if not len(doc):
        return doc, h, start, size
    order = np.lexsort((start, h, doc))
    doc, h, start, end = doc[order], h[order], start[order], (start + size)[order]
    other = np.r_[True, (doc[1:] != doc[:-1]) | (h[1:] != h[:-1])]
    # sizes within one call differ little, yet a later span may end before an earlier one
    lift = (np.cumsum(other) - 1) * (int(end.max()) + 1)
    reach = np.maximum.accumulate(end + lift) - lift
    new = other.copy()
    new[1:] |= start[1:] > reach[:-1]
    at = np.flatnonzero(new)
    return doc[at], h[at], start[at], np.r_[reach[at[1:] - 1], reach[-1]] - start[at]


def _spans(doc: np.ndarray, h: np.ndarray, start: np.ndarray, size: np.ndarray) -> pa.RecordBatch:
    """Joined spans as rows; their keys spread them evenly."""
    doc, h, start, size = _joined(doc, h, start, size)
    return _arrow(_ROWS, mix(doc.view(U64) + start.view(U64)).view(np.int64), size, doc, h, start * 256)


def _first_in_class(cls: tuple[np.ndarray, ...], *place: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Order by class, then place (major first); head marks each class's first row, later those at another place than the first."""
    order = np.lexsort((*reversed(place), *reversed(cls)))
    return order, *_heads([c[order] for c in cls], [p[order] for p in place])


def _heads(cls: list[np.ndarray], place: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Of rows in order: heads of classes, and the rows at another place than their class's head."""
    n = len(cls[0])
    head = np.ones(n, bool)
    if n:
        head[1:] = np.any([c[1:] != c[:-1] for c in cls], axis=0)
    first = np.maximum.accumulate(np.where(head, np.arange(n), 0))
    return head, ~head & np.any([p != p[first] for p in place], axis=0)


def _folded(held: list[tuple[np.ndarray, ...]], length: int) -> Iterator[pa.RecordBatch]:
    """Runs of one task: the first of each content goes on as a run, the others as spans."""
    if not held:
        return
    key, c, doc, h, start, n = (np.concatenate(x) for x in zip(*held))
    order, head, later = _first_in_class((key, c), doc, h, start * 256 + n)
    first, again = order[head], order[later]
    yield _arrow(_ROWS, key[first].view(np.int64), c[first].view(np.int64), doc[first], h[first], start[first] * 256 + n[first])
    yield _spans(doc[again], h[again], start[again], n[again] + length - 1)


def _map(length: int, gram: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], 0
        for batch in batches:
            for part in slices(batch, "text", _SLICE):
                ids, h = (part.column(n).to_numpy(zero_copy_only=False).astype(np.int64) for n in ("did", "h"))
                key, c, text, start, n = anchored_runs(*flat_bytes(part.column("text")), length, gram)
                held.append((key, c, ids[text], h[text], start, n))
                rows += len(key)
                if rows > _HOLD:
                    yield from _folded(held, length)
                    held, rows = [], 0
        yield from _folded(held, length)

    return run


def _by_key(batches: Iterator[pa.RecordBatch], rows: int) -> Iterator[pa.Table]:
    """Sorted batches regrouped so that no key is split over two tables; keys are of fewer rows than ``rows``."""
    held, n = [], 0
    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        n += batch.num_rows
        if n < rows:
            continue
        whole = pa.Table.from_batches(held)
        key = whole["key"].to_numpy()
        cut = int(np.searchsorted(key, key[-1]))
        if cut:
            yield whole.slice(0, cut)
        held, n = whole.slice(cut).to_batches(), whole.num_rows - cut
    if held:
        yield pa.Table.from_batches(held)


def _classes(length: int, heads: bool):
    """Runs in the order of _ORDER: repeats of a content become spans, and its first run goes on (with ``heads``).

    Only the first row of the class at hand is carried from batch to batch.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        carried: list[np.ndarray] | None = None
        for batch in batches:
            cols = [batch.column(batch.schema.get_field_index(n)).to_numpy() for n in _ORDER]
            span = cols[4] & 255 == 0
            if span.any():
                yield _arrow(_ROWS, *(x[span] for x in cols))
                cols = [x[~span] for x in cols]
            if not len(cols[0]):
                continue
            if carried is not None:
                cols = [np.concatenate([a, b]) for a, b in zip(carried, cols)]
            key, c, doc, h, at = cols
            head, later = _heads([key, c], [doc, h, at])
            last = int(np.flatnonzero(head)[-1])
            if heads:
                first = np.flatnonzero(head)[carried is not None :]
                yield _arrow(_ROWS, *(x[first] for x in cols))
            yield _spans(doc[later], h[later], at[later] >> 8, (at[later] & 255) + length - 1)
            carried = [x[last : last + 1] for x in cols]

    return run


_PIECE = T.StructType([*[T.StructField(n, T.LongType()) for n in ("key", "doc", "h", "at")], T.StructField("body", T.BinaryType())])


def _bodies(length: int):
    """The bytes of each wanted run of a text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        types = spark_to_arrow(_PIECE.fields)
        for batch in batches:
            for part in slices(batch, "text", _SLICE):
                rows = []
                for doc, h, text, wants in zip(*(part.column(n).to_pylist() for n in ("did", "h", "text", "wants"))):
                    raw = (text or "").encode()
                    for w in wants:
                        start, n = w["at"] >> 8, w["at"] & 255
                        rows.append((w["key"], doc, h, w["at"], raw[start : start + n + length - 1]))
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows) if rows else [[]] * 5, types.types)], schema=types)

    return run


def _grams(raw: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """The 8 bytes from every position on as a number; bytes beyond the position's end are 0."""
    n = len(raw)
    gram = np.zeros(n, U64)
    padded = np.concatenate([raw, np.zeros(8, np.uint8)]).astype(U64)
    for k in range(8):
        gram |= padded[k : k + n] << U64(56 - 8 * k)
    room = ends - np.arange(n)
    few = np.flatnonzero(room < 8)
    gram[few] &= ~U64(0) << (U64(64) - U64(8) * room[few].astype(U64))
    return gram


def bucket_pointers(gram: np.ndarray, ends: np.ndarray, depth: int, batches: int = 4) -> np.ndarray:
    """The place of every suffix's bucket (of its last member) in the order by ``depth`` bytes or more.

    Suffixes of one bucket start equal, 8 bytes at first; a bucket is sorted by its members' pointers as many bytes
    on.  Batches of buckets follow each other, and pointers that one batch has refined serve the next ones, so
    the order can reach further than the round asks.  A suffix alone in its bucket has its final place.
    """
    n = len(gram)
    order = np.argsort(gram, kind="stable")
    pointer = np.empty(n, np.int64)
    live = _settle(pointer, order, gram[order], np.full(n, n - 1), np.full(n, n))
    reach = 8
    while reach < depth and len(live):
        own, kept = pointer[live], []
        cuts = np.unique(np.searchsorted(own, own[np.arange(0, len(live), -(-len(live) // batches))]))
        for a, b in zip(cuts, [*cuts[1:], len(live)]):
            part = live[a:b]
            bucket, on = pointer[part], part + reach
            key = bucket * (n + 1) + np.where(on < ends[part], pointer[np.minimum(on, n - 1)] + 1, 0)
            turn = np.argsort(key, kind="stable")
            start = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]])
            size = np.diff(np.r_[start, len(part)])
            kept.append(_settle(pointer, part[turn], key[turn], bucket, np.repeat(size, size)))
        live = np.concatenate(kept)
        reach *= 2
    return pointer


def _settle(pointer: np.ndarray, order: np.ndarray, key: np.ndarray, bucket: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Give suffixes (ordered, in buckets that end at the places ``bucket`` and hold ``size``) the pointers of their parts; the ones that still share theirs."""
    n = len(order)
    if not n:
        return order
    new = np.r_[True, key[1:] != key[:-1]]
    start = np.flatnonzero(new)
    many = np.diff(np.r_[start, n])
    head = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]])
    begin = np.repeat(head, np.diff(np.r_[head, n]))  # where the bucket begins among these rows
    place = bucket - size + 1 + (np.arange(n) - begin)
    pointer[order] = np.repeat(place[start + many - 1], many)
    return order[np.repeat(many > 1, many)]


def equal_strings(raw: np.ndarray, ends: np.ndarray, depth: int) -> np.ndarray:
    """A number for every position whose next ``depth`` bytes occur at another one too, the same for equal bytes; else -1.

    raw: strings one after another; ends: of each position, where its string ends.
    """
    gram, out = _grams(raw, ends), np.full(len(raw), -1)
    place = bucket_pointers(gram, ends, depth)
    whole = np.flatnonzero(ends - np.arange(len(raw)) >= depth)
    whole = whole[np.argsort(place[whole], kind="stable")]
    same = np.arange(len(whole) - 1)
    for k in [*range(0, depth - 8, 8), depth - 8]:
        same = same[gram[whole[same] + k] == gram[whole[same + 1] + k]]
    joins = np.zeros(len(whole) + 1, bool)
    joins[same + 1] = True
    shared = joins[:-1] | joins[1:]
    out[whole[shared]] = np.cumsum(~joins[:-1])[shared]
    return out


_SPANS = T.StructType([T.StructField(n, T.LongType()) for n in ("doc", "h", "start", "size")])


def repeats(docs: np.ndarray, hashes: np.ndarray, starts: np.ndarray, windows: np.ndarray, bodies: list[bytes], length: int) -> tuple[np.ndarray, ...]:
    """Spans of the runs covered by strings that start earlier, through the suffixes of the runs' bytes."""
    raw = np.frombuffer(b"".join(bodies), np.uint8)
    sizes = windows + length - 1
    begin = np.cumsum(sizes) - sizes
    number = equal_strings(raw, np.repeat(begin + sizes, sizes), length)
    place = np.repeat(begin, windows) + np.arange(windows.sum()) - np.repeat(np.cumsum(windows) - windows, windows)
    run = np.repeat(np.arange(len(docs)), windows)
    shared = np.flatnonzero(number[place] >= 0)
    run, place = run[shared], place[shared]
    doc, h, start = docs[run], hashes[run], starts[run] - begin[run] + place
    order, _, later = _first_in_class((number[place],), doc, h, start)
    again = order[later]
    return _joined(doc[again], h[again], start[again], np.full(len(again), length))


def _refine(length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _by_key(batches, _SORT // (length + 31)):
            at = t["at"].to_numpy()
            yield _arrow(_SPANS, *repeats(t["doc"].to_numpy(), t["h"].to_numpy(), at >> 8, at & 255, t["body"].to_pylist(), length))

    return run


def _apart(length: int, gram: int):
    """Every window of the runs as a run of its own, keyed by the identifiers of its q-grams' buckets.

    Windows that repeat inside the task are folded before they are dealt out, so a window that very many
    texts hold reaches the next step a bounded number of times per task.
    """
    offsets = [*range(0, length - gram, gram), length - gram]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], 0
        for batch in batches:
            doc, h, at = (batch.column(k).to_numpy() for k in (1, 2, 3))
            bodies = batch.column(4).to_pylist()
            for lo in range(0, len(bodies), 2000):
                own = slice(lo, lo + 2000)
                raw = np.frombuffer(b"".join(bodies[own]), np.uint8)
                n = at[own] & 255
                begin = np.cumsum(n + length - 1) - (n + length - 1)
                nth = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
                place, prefix = np.repeat(begin, n) + nth, prefix_hash(raw)
                one, two = np.zeros(len(nth), U64), np.zeros(len(nth), U64)
                for k in offsets:
                    bucket = span_hash(prefix, place + k, place + k + gram)
                    one, two = mix(one + bucket), mix(two * U64(0xD1342543DE82EF95) + mix(bucket + U64(0x9E3779B97F4A7C15)))
                held.append((one, two, np.repeat(doc[own], n), np.repeat(h[own], n), np.repeat(at[own] >> 8, n) + nth, np.ones(len(nth), np.int64)))
                rows += len(nth)
                if rows > _HOLD:
                    yield from _folded(held, length)
                    held, rows = [], 0
        yield from _folded(held, length)

    return run


_OUT = [T.StructField("n_bytes", T.LongType()), T.StructField("n_removed", T.LongType()), T.StructField("n_spans", T.LongType()), T.StructField("kept_sha256", T.StringType())]


def _finish(with_text: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        types = spark_to_arrow([T.StructField("did", T.LongType()), *_OUT, *([T.StructField("kept", T.BinaryType())] if with_text else [])])
        for batch in batches:
            for part in slices(batch, "text", _SLICE):
                rows = []
                for did, text, spans in zip(*(part.column(n).to_pylist() for n in ("did", "text", "spans"))):
                    raw = (text or "").encode()
                    kept, at, end, n = [], 0, -1, 0
                    for start, size in sorted((s["start"], s["size"]) for s in spans or ()):
                        if start > end:
                            n += 1
                            kept.append(raw[at:start])
                        end = max(end, start + size)
                        at = end
                    kept.append(raw[at:] if at else raw)
                    rest = b"".join(kept)
                    rows.append((did, len(raw), len(raw) - len(rest), n, hashlib.sha256(rest).hexdigest(), *([rest] if with_text else [])))
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), types.types)], schema=types)

    return run


def remove_repeats(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, bucket_runs: int = 2_000, id_col: str = "doc_id", text_col: str = "text", with_text: bool = False) -> DataFrame:
    """A row per document: id, n_bytes, n_removed, n_spans and kept_sha256 (with_text: also the remaining bytes, ``kept``)."""
    spark = docs.sparkSession
    stashes = Stashes(spark)
    plain = docs.select(F.coalesce(F.col(f"`{id_col}`").cast("long"), F.lit(NO_ID)).alias("did"), F.xxhash64(F.col(f"`{text_col}`")).alias("h"), F.col(f"`{text_col}`").alias("text"))
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1)

    def met(runs: DataFrame, heads: bool) -> DataFrame:
        return runs.repartition(parts, "key", "c").sortWithinPartitions(*_ORDER).mapInArrow(_classes(length, heads), _ROWS)

    known = stashes.put(met(plain.mapInArrow(_map(length, gram), _ROWS), True))
    is_span = F.col("at").bitwiseAND(F.lit(255)) == 0
    # buckets of several contents, with their number of runs: counted in the tasks first, joined by merging (a much-met bucket can be split)
    several = known.where(~is_span).groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
    wanted = stashes.put(known.where(~is_span).join(several.hint("merge"), "key").select("key", "doc", "h", "at", (F.col("n") > bucket_runs).alias("large")))

    def pieces(large: bool) -> DataFrame:
        wants = wanted.where(F.col("large") == large).groupBy("doc", "h").agg(F.collect_list(F.struct("key", "at")).alias("wants")).withColumnRenamed("h", "wh")
        return plain.join(wants.hint("merge"), (plain.did == wants.doc) & (plain.h == wants.wh)).select("did", "h", "text", "wants").mapInArrow(_bodies(length), _PIECE)

    as_span = [F.col("doc"), F.col("h"), F.shiftright("at", 8).alias("start"), F.col("c").alias("size")]
    spans = known.where(is_span).select(*as_span).unionByName(pieces(False).repartition(parts, "key").sortWithinPartitions("key").mapInArrow(_refine(length), _SPANS))
    if not wanted.where("large").isEmpty():
        spans = spans.unionByName(met(pieces(True).mapInArrow(_apart(length, gram), _ROWS), False).select(*as_span))
    # merge joins at every size: the texts are dealt out by document once and that exchange serves all uses
    spans = spans.groupBy("doc", F.col("h").alias("sh")).agg(F.collect_list(F.struct("start", "size")).alias("spans"))
    joined = plain.join(spans.hint("merge"), (plain.did == spans.doc) & (plain.h == spans.sh), "left").select("did", "text", "spans")
    fields = [T.StructField("did", T.LongType()), *_OUT] + ([T.StructField("kept", T.BinaryType())] if with_text else [])
    out = joined.mapInArrow(_finish(with_text), T.StructType(fields))
    return out.select(F.when(F.col("did") != NO_ID, F.col("did")).cast(docs.schema[id_col].dataType).alias(id_col), *[f.name for f in fields[1:]])


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(table(spark, sf_dir, "documents"))
