"""A training-corpus pipeline over ``documents``: five stages, each written as Parquet and read again by the next.

Each stage is ``(name, function)`` and first frees what the one before has kept; a function takes ``(spark, docs, sf_dir)``.
All but the last return the columns of ``documents``. ``ORACLE_SQL`` is None: SQL can't express the stages, so the tests hold them against brute force.
"""

from __future__ import annotations

from spanjoin import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spanjoin.llm import bpe, common, decontam, langmix, nearcopies, substrings

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
#: A document stays if one language has at least this share of it.
LEAST_SHARE = 0.5


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep documents in a known language; the labels of four fifths of them teach the model."""
    common.release(spark)
    model = langmix.fit(docs.where(~langmix.held_out()))
    judged = langmix.predict(docs, model, COLUMNS)
    return judged.where((F.col("lang_pred") != "und") & (F.col("score") >= LEAST_SHARE)).select(*COLUMNS)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep the document with the smallest id of each group of near copies (five-word similarity of 0.8 or more)."""
    common.release(spark)
    return nearcopies.dedup(docs).select(*COLUMNS)


def passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Cut passages of 35 words or more that occur more than once; other texts stay as they are, and emptied ones go."""
    common.release(spark)
    cut = substrings.remove_repeated(docs, COLUMNS, ["n_words", "n_removed", "kept"])
    cut = cut.where((F.col("n_removed") == 0) | (F.col("n_removed") < F.col("n_words")))
    text = F.when(F.col("n_removed") > 0, F.col("kept")).otherwise(F.col("text"))
    sized = F.when(F.col("n_removed") > 0, F.char_length("kept").cast("long")).otherwise(F.col("n_chars"))
    return cut.select("doc_id", text.alias("text"), "lang", "source", sized.alias("n_chars"))


def leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents that hold a benchmark item."""
    common.release(spark)
    return decontam.clean(docs.select(*COLUMNS), common.table(spark, sf_dir, "benchmark"))


def token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Add token ids, their number and the digest of the decoded bytes."""
    common.release(spark)
    return bpe.encode(docs, _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), COLUMNS, ["n_tokens", "ids", "decoded_sha256"])


STAGES = [
    ("language ID", language),
    ("SimHash near-dedup", near_copies),
    ("substring dedup", passages),
    ("benchmark decontamination", leaks),
    ("byte-level BPE", token_ids),
]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs, path = common.written(docs, f"stage{i}")
            if i:
                common.discard(spark, before)
            before = path
    return docs
