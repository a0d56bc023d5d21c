"""Token counts from a digest cache: only texts that the cache doesn't know are encoded."""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Iterator

from cube_explorer import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import as_texts, materialise, shared_dir, slices

LIMIT = 4096
CACHE_SCHEMA = "version string, digest binary, n_tokens long"
_loaded: dict[str, object] = {}


def tokenizer_version(name: str) -> str:
    """Digest of the tokenizer's file: counts of another vocabulary are never reused."""
    with open(_tokenizer_assets.path(name), "rb") as f:
        return f"{name}:{hashlib.sha256(f.read()).hexdigest()}"


def _counter(name: str):
    """Counts for a list of texts, by the library that the file's ending names; loaded once a worker."""
    if name not in _loaded:
        path = _tokenizer_assets.path(name)
        if name.endswith(".model"):
            import sentencepiece

            model = sentencepiece.SentencePieceProcessor(model_file=path)
            _loaded[name] = lambda texts: [len(x) for x in model.encode(texts, num_threads=1)]
        else:
            import os

            os.environ["TOKENIZERS_PARALLELISM"] = "false"
            import tokenizers

            own = tokenizers.Tokenizer.from_file(path)
            own.no_truncation()
            own.no_padding()
            _loaded[name] = lambda texts: [len(x.ids) for x in own.encode_batch_fast(texts, add_special_tokens=False)]
    return _loaded[name]


def normalised(text: Column) -> Column:
    """Null counts as empty. Nothing else is folded, since any other change of a text can change its count."""
    return F.coalesce(text, F.lit(""))


def digest(text: Column) -> Column:
    return F.unhex(F.sha2(normalised(text).cast("binary"), 256))


def encode_misses(misses: DataFrame, name: str, version: str) -> DataFrame:
    """``misses(digest, text)`` with distinct digests to cache rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = _counter(name)
        for batch in slices(batches, "text"):
            n = count(as_texts(batch.column("text")))
            yield pa.RecordBatch.from_arrays([pa.array([version] * len(n)), batch.column("digest").cast(pa.binary()), pa.array(n, pa.int64())], ["version", "digest", "n_tokens"])

    return misses.select("digest", "text").mapInArrow(run, CACHE_SCHEMA)


def read_cache(spark: SparkSession, cache: str, version: str) -> DataFrame:
    """The cache's rows of this version, one for each digest even if two runs have added it; empty if there's no cache yet."""
    path = spark._jvm.org.apache.hadoop.fs.Path(cache)
    if not path.getFileSystem(spark._jsc.hadoopConfiguration()).exists(path):
        return spark.createDataFrame([], CACHE_SCHEMA)
    return spark.read.schema(CACHE_SCHEMA).parquet(cache).where(F.col("version") == version)


def update_cache(docs: DataFrame, cache: str, name: str, text_col: str = "text") -> str:
    """Encodes each distinct text that the cache lacks, appends the counts, and returns the tokenizer's version.

    The texts of one digest meet after a partial aggregate, so that a text with very many copies moves once a task.
    """
    version = tokenizer_version(name)
    known = read_cache(docs.sparkSession, cache, version).select("digest")
    texts = docs.select(normalised(F.col(text_col)).alias("text")).withColumn("digest", digest(F.col("text")))
    missing = texts.groupBy("digest").agg(F.first("text").alias("text")).join(known, "digest", "left_anti")
    encode_misses(missing, name, version).write.mode("append").parquet(cache)
    return version


def token_counts(docs: DataFrame, name: str = "piece_bpe_32k.model", cache: str | None = None, limit: int = LIMIT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_bytes, n_tokens, over_limit`` for every row of ``docs``.

    ``cache`` is a Parquet folder that later calls with the same path reuse; None starts an empty one in the shared
    folder. Null and empty texts: 0 bytes, and what the library gives for an empty text (0). Repeated rows and ids
    give one row each; null ids stay null; an empty table gives none; other columns are ignored.
    """
    spark = docs.sparkSession
    cache = cache or f"{shared_dir(spark)}/token_counts-{uuid.uuid4().hex}"
    version = update_cache(docs, cache, name, text_col)
    # a written table beside plain rows: Spark can split the join of a text with very many copies
    counts = materialise(read_cache(spark, cache, version).groupBy("digest").agg(F.max("n_tokens").alias("n_tokens")), "counts")
    rows = docs.select(F.col(id_col).alias("doc_id"), F.octet_length(normalised(F.col(text_col))).cast("long").alias("n_bytes"), digest(F.col(text_col)).alias("digest"))
    return rows.join(counts, "digest").select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))
