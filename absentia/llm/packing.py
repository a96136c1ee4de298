"""Cost-balanced packing of tokenised documents into fixed-length sequences.

A document is its token ids and an end id.  Whole sequences' worth of a long document go out at once as
pieces of their own; what remains is gathered, up to ``group_tokens`` at a time, and packed by estimated
cost ``linear * length + quadratic * length**2``: documents in descending cost go to the sequence of lowest
cost that still has room; one that fits nowhere is cut over the sequences with room.  A group gets just the
room it needs: full sequences, and for the rest sequences of power-of-two sizes, so nothing is padded.

Each task packs its own rows: no shuffle, memory bounded by the group and the longest single text.
Sequence ids are the task's number in the upper bits and a counter below, so they are the same when a lost
task is run again.

Defined cases: a null or empty text is the end id alone; repeated rows are packed each; an empty table
gives no rows.
"""

from __future__ import annotations

import json
import re
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import slices, spark_to_arrow, strings, table

LENGTH = 1024
#: Characters on which both libraries split texts alike; others go through the slower one.
_SAME = re.compile("[\t\n\r -~¡-ɏ‐-‧€]*")
_loaded: dict[tuple[str, str], Encoder] = {}


class Encoder:
    """Token ids as the tokenizers library gives them for ``path``.

    ``ranks_path`` names the same vocabulary as ranks; the faster library encodes with it texts of
    characters on which both agree and that hold no special string.  ``same_ids`` proves that it may.
    """

    def __init__(self, path: str, ranks_path: str | None):
        from tokenizers import Tokenizer

        self.slow = Tokenizer.from_file(path)
        self.special = [t.content for t in self.slow.get_added_tokens_decoder().values()]
        self.fast = None
        if ranks_path:
            import base64

            from absentia import _tokenizer_assets
            import tiktoken

            with open(ranks_path, "rb") as f:
                self.ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
            self.fast = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=self.ranks, special_tokens={})

    def ids(self, text: str) -> np.ndarray:
        if self.fast is not None and _SAME.fullmatch(text) and not any(s in text for s in self.special):
            return np.asarray(self.fast.encode_to_numpy(text, disallowed_special=()), np.uint32)
        return np.array(self.slow.encode(text, add_special_tokens=False).ids, np.uint32)


def _byte_names() -> dict[str, int]:
    """The byte that each character of a byte-level vocabulary string stands for."""
    shown = [b for b in range(256) if 0x21 <= b <= 0x7E or 0xA1 <= b <= 0xAC or 0xAE <= b]
    other = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + k): b for k, b in enumerate(other)}


@lru_cache(maxsize=4)
def same_ids(path: str, ranks_path: str) -> bool:
    """Whether both libraries give equal ids to every text of the characters ``_SAME`` without special strings.

    Both merge neighbours of least rank first, one by listed pairs, the other whenever the joined bytes are a
    token.  Pieces that tile a token's bytes were merged inside of them only, so both do the same if, for each
    token, the merges of lower rank bring its bytes to just the listed pair, and ranks follow the list.  Texts are
    split by one pattern whose only classes are letters, numbers, blanks and others, so probes of every
    character of ``_SAME`` beside each class show whether the splits agree.
    """
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    model, names = spec["model"], _byte_names()
    plain = model["type"] == "BPE" and not any(model.get(k) for k in ("dropout", "unk_token", "continuing_subword_prefix", "end_of_word_suffix", "byte_fallback", "ignore_merges")) and spec["normalizer"] is None
    plain = plain and spec["pre_tokenizer"] == {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": True}
    if not plain:
        return False
    both = Encoder(path, ranks_path)
    special = set(both.special)
    rank = {bytes(names[c] for c in t): k for t, k in model["vocab"].items() if t not in special}
    ranks = {t: k for t, k in both.ranks.items() if t.decode("utf-8", "replace") not in special}
    pairs = [tuple(bytes(names[c] for c in x) for x in (m.split(" ") if isinstance(m, str) else m)) for m in model["merges"]]
    order = [rank.get(a + b, -1) for a, b in pairs]
    if rank != ranks or any(x >= y for x, y in zip(order, order[1:])) or len(rank) != 256 + len(pairs) or not all(bytes([b]) in rank for b in range(256)):
        return False
    for (a, b), own in zip(pairs, order):
        parts = [bytes([x]) for x in a + b]
        while len(parts) > 2:
            best, k = min((rank.get(x + y, own), k) for k, (x, y) in enumerate(zip(parts, parts[1:])))
            if best >= own:
                return False
            parts[k : k + 2] = [parts[k] + parts[k + 1]]
        if tuple(parts) != (a, b):
            return False
    chars = [c for c in map(chr, range(0x2100)) if _SAME.fullmatch(c)]
    probes = [f"a{c} {c}{c}1{c}!{c}\n{c} {c}a{c} 1{c} !{c}  {c}" for c in chars] + ["I'm you're they've he'd she'll it's 'twas x't", "'S'T'RE"]
    return all(both.slow.encode(p, add_special_tokens=False).ids == both.ids(p).tolist() for p in probes)


def encoder(path: str, ranks_path: str | None) -> Encoder:
    if (path, ranks_path) not in _loaded:
        _loaded[path, ranks_path] = Encoder(path, ranks_path)
    return _loaded[path, ranks_path]


def room_for(tokens: int, length: int) -> np.ndarray:
    """Capacities that hold exactly so many tokens: full sequences, then powers of two below the length."""
    full, rest = divmod(tokens, length)
    sizes = [length] * full
    while rest:
        size = 1 << (rest.bit_length() - 1)
        sizes.append(size)
        rest -= size
    return np.array(sizes, np.int64)


def balance(lengths: np.ndarray, room: np.ndarray, linear: float = 1.0, quadratic: float = 1.0 / 4096) -> list[tuple[int, int, int, int, int]]:
    """Pieces (item, start in item, length, sequence, offset) that place every item in sequences of the given room."""
    import heapq

    left, cost, used = room.copy(), np.zeros(len(room)), np.zeros(len(room), np.int64)
    queue = [(-int(n), k, 0) for k, n in enumerate(lengths) if n]
    heapq.heapify(queue)
    pieces = []
    while queue:
        n, item, start = heapq.heappop(queue)
        n = -n
        at = int(np.argmin(np.where(left >= n, cost, np.inf)))
        size = n
        if left[at] < n:  # fits nowhere: fill the cheapest sequence that has room, the rest queues again
            at = int(np.argmin(np.where(left > 0, cost, np.inf)))
            size = int(left[at])
            heapq.heappush(queue, (size - n, item, start + size))
        pieces.append((item, start, size, at, int(used[at])))
        left[at] -= size
        used[at] += size
        cost[at] += linear * size + quadratic * size * size
    return pieces


_FIELDS = [T.StructField(n, T.LongType()) for n in ("start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")]


def pack(docs: DataFrame, path: str, ranks_path: str | None = None, length: int = LENGTH, end_id: int = 0, group_tokens: int = 1 << 19, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """A row per piece: id, start, length, ids_crc32, doc_tokens, sequence_id, offset (with_ids: also the ids).

    ``ranks_path`` is used only if it is proven, once on the driver, to give the ids of ``path``.
    """
    fields = [docs.schema[id_col], *_FIELDS] + ([T.StructField("ids", T.BinaryType())] if with_ids else [])
    schema = spark_to_arrow(fields)
    if ranks_path is not None and not same_ids(path, ranks_path):
        ranks_path = None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path, ranks_path)
        task = TaskContext.get()
        number = ((task.partitionId() if task else 0) << 40)
        rows: list[tuple] = []
        rest: list[tuple[object, np.ndarray, int, int]] = []
        held = 0

        def row(doc, ids, start, total, sequence, offset):
            raw = ids.astype("<u4").tobytes()
            rows.append((doc, start, len(ids), zlib.crc32(raw), total, sequence, offset, *([raw] if with_ids else [])))

        def flush() -> Iterator[pa.RecordBatch]:
            nonlocal number, rest, held, rows
            room = room_for(held, length)
            for item, start, size, at, offset in balance(np.array([len(r[1]) for r in rest], np.int64), room):
                doc, ids, before, total = rest[item]
                row(doc, ids[start : start + size], before + start, total, number + at, offset)
            number, rest, held = number + len(room), [], 0
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), schema.types)], schema=schema)
            rows = []

        for batch in batches:
            for part in slices(batch, text_col):
                for doc, text in zip(part.column(id_col).to_pylist(), strings(part.column(text_col))):
                    ids = np.append(enc.ids(text), np.uint32(end_id))
                    n = len(ids)
                    full = n - n % length
                    for at in range(0, full, length):
                        row(doc, ids[at : at + length], at, n, number, 0)
                        number += 1
                    if full < n:
                        rest.append((doc, ids[full:], full, n))
                        held += n - full
                    if held >= group_tokens or len(rows) > 50_000:
                        yield from flush()
        yield from flush()

    return docs.select(F.col(f"`{id_col}`"), F.col(f"`{text_col}`")).mapInArrow(run, T.StructType(fields))


def padding(pieces: DataFrame, length: int = LENGTH, linear: float = 1.0, quadratic: float = 1.0 / 4096) -> DataFrame:
    """Measure: sequences, tokens, padding to ``length`` of sequences that are not a power of two, and mean and deviation of full sequences' costs."""
    cost = F.sum(F.lit(linear) * F.col("length") + F.lit(quadratic) * F.col("length") * F.col("length"))
    size = pieces.groupBy("sequence_id").agg(F.sum("length").alias("n"), cost.alias("cost"))
    pad = F.when(F.expr("bit_count(n) = 1"), 0).otherwise(length - F.col("n"))
    full = F.when(F.col("n") == length, F.col("cost"))
    return size.agg(F.count("*").alias("sequences"), F.sum("n").alias("tokens"), F.sum(pad).alias("padding"), F.avg(full).alias("cost"), F.stddev_pop(full).alias("cost_deviation"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    from absentia import _tokenizer_assets

    return pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"))
