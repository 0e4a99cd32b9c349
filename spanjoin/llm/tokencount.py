"""Token counts by a digest cache.

A count belongs to a text's digest and to the tokenizer's version (the digest of its file). Texts whose digest the cache
lacks are encoded once each, however many rows share them, and appended to the cache; every row then takes its count by
a join on the digest.

The only normalisation is null to empty: the tokenizers count blanks and letter case, so anything further would change
counts. Rows: nulls count as empty texts, repeated rows each get a row, other columns are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

from spanjoin import _tokenizer_assets
import pyarrow as pa
import sentencepiece
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from . import common as C

CACHE_SCHEMA = "digest binary, version string, n_tokens long"


def version(path: str) -> str:
    with open(path, "rb") as file:
        return hashlib.sha256(file.read()).hexdigest()


def counter(path: str):
    """A function from texts to their counts, by the library that the file belongs to."""
    if path.endswith(".model"):
        piece = sentencepiece.SentencePieceProcessor(model_file=path)
        return lambda texts: [len(x) for x in piece.encode(texts, num_threads=1)]
    tokens = Tokenizer.from_file(path)
    tokens.no_truncation()
    tokens.no_padding()
    return lambda texts: [len(x.ids) for x in tokens.encode_batch(texts, add_special_tokens=False)]


def count_tokens(docs: DataFrame, path: str, cache: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id_col``, ``n_bytes``, ``n_tokens``. ``cache`` is a folder that all executors share; it is made if absent."""
    spark, edition = docs.sparkSession, version(path)
    rows = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).withColumn("digest", F.unhex(F.sha2("text", 256)))
    spark.createDataFrame([], CACHE_SCHEMA).write.mode("append").parquet(cache)

    def stored() -> DataFrame:
        return spark.read.schema(CACHE_SCHEMA).parquet(cache).where(F.col("version") == edition).groupBy("digest").agg(F.max("n_tokens").alias("n_tokens"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = counter(path)
        for batch in C.slices(batches, most_bytes=2 << 20):
            made = pa.array(count(C.texts(batch)), pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column("digest"), pa.array([edition] * len(made)), made], ["digest", "version", "n_tokens"])

    misses = rows.select("digest", "text").join(stored().select("digest"), "digest", "left_anti") if not stored().isEmpty() else rows.select("digest", "text")
    C.map_arrow(misses.groupBy("digest").agg(F.first("text").alias("text")), run, CACHE_SCHEMA).write.mode("append").parquet(cache)
    sized = rows.select("id", "digest", F.octet_length("text").cast("long").alias("n_bytes"))
    counts, _ = C.materialise(stored(), "counts")  # so that the join's sides are plain exchanges, whose hot digests Spark can split
    return sized.join(counts, "digest", "left").select(F.col("id").alias(id_col), "n_bytes", "n_tokens")


def op3_token_counts(spark, sf_dir: str) -> DataFrame:
    found = count_tokens(C.table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"), C.fresh_path(spark, "token-counts"))
    return found.withColumn("over_limit", F.col("n_tokens") > 4096)
