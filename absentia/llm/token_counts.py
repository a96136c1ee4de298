"""Token counts with a whole-token shortcut.

A piece model whose pieces hold the blank mark only at their start never merges across the start of a
blank run, so a text splits there into units that encode alone.  At load time every vocabulary string is
encoded by the library; those that come back as the one piece are proven whole tokens and count 1
wherever they appear as a unit.  Only other units are merged by the library, each distinct one once per
worker (up to ``CACHE`` remembered units).  A text that holds the blank mark itself is encoded whole, as
pieces of several marks can cross its blanks.  A model without that property is encoded text by text.

Defined cases: a null text is empty and has 0 tokens; repeated rows and special strings inside texts count
as the library counts them; an empty table gives no rows.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from .common import map_rows, strings, table

CACHE = 400_000
MARK = "▁"
_UNIT = re.compile(" +[^ ]*")
_loaded: dict[str, PieceCounter] = {}


class PieceCounter:
    """Counts tokens of texts as the piece model at ``path`` does."""

    def __init__(self, path: str):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        self.whole = self._whole_tokens() if self._splits_at_blanks(path) else None
        self.known: dict[str, int] = dict(self.whole or {})

    def _splits_at_blanks(self, path: str) -> bool:
        """Whether units are independent: plain normalisation, a blank put before the text, no piece with an inner blank mark."""
        from sentencepiece import sentencepiece_model_pb2 as pb

        proto = pb.ModelProto()
        with open(path, "rb") as f:
            proto.ParseFromString(f.read())
        norm, trained = proto.normalizer_spec, proto.trainer_spec
        plain = not norm.precompiled_charsmap and norm.add_dummy_prefix and not norm.remove_extra_whitespaces and norm.escape_whitespaces
        return plain and trained.model_type == 2 and not trained.treat_whitespace_as_suffix and all(MARK not in p.piece.lstrip(MARK) and " " not in p.piece and p.type != 4 for p in proto.pieces)

    def _whole_tokens(self) -> dict[str, int]:
        names = [(k, self.model.id_to_piece(k)) for k in range(self.model.get_piece_size())]
        units = [(k, p[1:].replace(MARK, " ")) for k, p in names if p.startswith(MARK)]
        coded = self.model.encode([u for _, u in units], num_threads=1)
        whole = {u: 1 for (k, u), ids in zip(units, coded) if ids == [k]}
        # A lone blank mark (a text's last blank) can't be given to the library alone: count it behind a word.
        return whole | {"": len(self.model.encode("a ")) - len(self.model.encode("a"))}

    def count(self, texts: list[str]) -> np.ndarray:
        if self.whole is None:
            return np.array([len(x) for x in self.model.encode(texts, num_threads=1)], np.int64)
        split = []
        marked = [k for k, t in enumerate(texts) if MARK in t]
        for t in texts:
            if marked and MARK in t:
                split.append([])
                continue
            units = t.split(" ")
            if "" in units:  # blank runs, or no text at all
                units = [u[1:] for u in _UNIT.findall(" " + t)] if t else []
            split.append(units)
        new = list(set().union(*split).difference(self.known))
        if len(self.known) + len(new) > CACHE:
            self.known = dict(self.whole)
            new = list(set().union(*split).difference(self.known))
        self.known.update(zip(new, map(len, self.model.encode(new, num_threads=1))))
        get = self.known.__getitem__
        out = np.array([sum(map(get, units)) for units in split], np.int64)
        for k in marked:
            out[k] = len(self.model.encode(texts[k]))
        return out


def counter(path: str) -> PieceCounter:
    """One counter per worker process."""
    if path not in _loaded:
        _loaded[path] = PieceCounter(path)
    return _loaded[path]


def count_tokens(docs: DataFrame, path: str, limit: int = 4096, keep: list[str] | None = None, text_col: str = "text") -> DataFrame:
    """Columns ``keep`` of docs (all by default) with n_bytes, n_tokens and over_limit."""

    def count(part: pa.RecordBatch) -> dict:
        n = counter(path).count(strings(part.column(text_col)))
        return {"n_bytes": pc.fill_null(pc.binary_length(part.column(text_col)), 0).cast(pa.int64()), "n_tokens": n, "over_limit": n > limit}

    added = [T.StructField("n_bytes", T.LongType()), T.StructField("n_tokens", T.LongType()), T.StructField("over_limit", T.BooleanType())]
    return map_rows(docs, count, added, text_col, docs.columns if keep is None else keep)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    from absentia import _tokenizer_assets

    return count_tokens(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"), keep=["doc_id"])
