"""Training-data pipeline: each stage calls one operator of absentia.llm and hands its rows to the next.

1. ``quality``: documents that the classifier rejects go.
2. ``near_duplicates``: of each group of near copies (five-word shingles, similarity 0.8 or more, linked
   directly or through others) the document of the least id stays.
3. ``decontaminate``: documents that hold a window of a benchmark item go.
4. ``secrets``: spans of secrets are replaced by a mark; n_chars follows the new text.
5. ``packing``: the documents that are left are tokenised, cut and packed into sequences.

All but the last return the columns they were given.  Models are fitted on bounded samples of the labelled
rows; nothing else depends on a sample.  Null texts are empty ones; rows that repeat an id and text share one fate;
an empty table goes through every stage; extra columns are carried along.
"""

from __future__ import annotations

from absentia import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from absentia.llm.common import table
from absentia.llm.decontaminate import mark
from absentia.llm.graph import Stashes
from absentia.llm.minhash import near_duplicates
from absentia.llm.packing import pack
from absentia.llm.quality import fit_quality_model, score_quality
from absentia.llm.secrets import redact


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that score at least 0.3, unchanged."""
    return score_quality(docs, fit_quality_model(docs, table(spark, sf_dir, "labels")), threshold=0.3, only_good=True)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies; of an id with unlike texts each row is judged by its own."""
    found = near_duplicates(docs, words=5, percent=80, bands=28, with_hash=True)
    gone = found.where(~F.col("kept")).select(F.col("doc_id").alias("_id"), F.col("text_hash").alias("_hash")).hint("merge")
    return docs.join(gone, (F.col("doc_id") == F.col("_id")) & (F.xxhash64("text") == F.col("_hash")), "left_anti").select(*docs.columns)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents in which no benchmark window occurs, unchanged."""
    return mark(docs, table(spark, sf_dir, "benchmark"), only_clean=True)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document, with secrets masked."""
    return redact(docs)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents in their sequences."""
    return pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"))


STAGES = [("quality", quality), ("near_duplicates", near_dedup), ("decontaminate", decontaminate), ("secrets", secrets), ("packing", packing)]

#: Learned scores and tokenizers are beyond SQL; tests hold run() against a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, stashes = table(spark, sf_dir, "documents"), Stashes(spark)
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = stashes.put(docs)
    return docs
