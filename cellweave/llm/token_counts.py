"""Token counts through a digest cache: only texts that no earlier run has counted are encoded."""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cellweave.llm.common import own_names, path_exists, scratch_path, settle, slices, text_or_empty, tidy, worker_cache

CACHE_SCHEMA = "digest binary, version string, n_tokens bigint"


def tokenizer_version(path: str) -> str:
    """Digest of the tokenizer's file: another vocabulary never meets this one's counts."""
    with open(path, "rb") as f:
        return hashlib.sha256(f.read()).hexdigest()


def counter(path: str):
    """A function from texts to token counts, as the file's own library gives them."""
    if path.endswith(".json"):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        t = Tokenizer.from_file(path)
        t.no_truncation()
        t.no_padding()
        batch = getattr(t, "encode_batch_fast", t.encode_batch)
        return lambda texts: [len(e) for e in batch(texts, add_special_tokens=False)]
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    return lambda texts: [len(x) for x in sp.encode(texts, num_threads=1)]


def encode_misses(misses: DataFrame, path: str, version: str) -> DataFrame:
    def run(batches):
        import pyarrow as pa

        cache = worker_cache()
        count = cache.get(("counter", version)) or cache.setdefault(("counter", version), counter(path))
        for batch in batches:
            for part in slices(batch, 1 << 20):
                texts = part.column("text").to_pylist()
                yield pa.RecordBatch.from_arrays([part.column("digest"), pa.array([version] * len(texts), pa.string()), pa.array(count(texts), pa.int64())], ["digest", "version", "n_tokens"])

    return misses.mapInArrow(tidy(run), CACHE_SCHEMA)


def cached_counts(spark: SparkSession, cache_dir: str, version: str) -> DataFrame | None:
    if not path_exists(spark, cache_dir):
        return None
    rows = spark.read.schema(CACHE_SCHEMA).parquet(cache_dir).where(F.col("version") == version)
    return rows.groupBy("digest").agg(F.max("n_tokens").alias("n_tokens"))


def count_tokens(docs: DataFrame, tokenizer_path: str, cache_dir: str, text_col: str = "text") -> DataFrame:
    """Adds n_bytes (UTF-8) and n_tokens to docs, in place of columns of these names; all others stay, whatever their names.

    The content is normalised only in ways that cannot change a count: null becomes the empty text, which has 0
    tokens. Content digest and tokenizer digest together key the cache, a Parquet folder that is appended to.
    Each distinct missing text is encoded once: copies are first dropped within a task, then across tasks.
    Repeated rows and null ids are counted like any other row; an empty table gives an empty result.
    """
    spark = docs.sparkSession
    version = tokenizer_version(tokenizer_path)
    digest = F.unhex(F.sha2(text_or_empty(text_col), 256))
    content = docs.select(digest.alias("digest"), text_or_empty(text_col).alias("text"))
    known = cached_counts(spark, cache_dir, version)
    misses = content if known is None else content.join(known, "digest", "left_anti")
    encode_misses(misses.dropDuplicates(["digest"]), tokenizer_path, version).write.mode("append").parquet(cache_dir)
    o = own_names(docs)
    counts = cached_counts(spark, cache_dir, version).select(F.col("digest").alias(f"{o}digest"), F.col("n_tokens").alias(f"{o}count"))
    # Copies meet their one count by a join of two plain shuffles, whose large parts Spark splits.
    joined = docs.withColumn(f"{o}key", digest).join(settle(counts, "token-counts"), F.col(f"{o}key") == F.col(f"{o}digest"), "left")
    kept = [F.col(c) for c in docs.columns if c not in ("n_bytes", "n_tokens")]
    return joined.select(*kept, F.octet_length(text_or_empty(text_col)).cast("long").alias("n_bytes"), F.col(f"{o}count").alias("n_tokens"))


def op2_token_counts(spark: SparkSession, sf_dir: str, limit: int = 1024) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit. The cache of this query starts empty, so every distinct text is encoded."""
    from cellweave import _tokenizer_assets

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = count_tokens(docs, _tokenizer_assets.path("byte_bpe_50k.json"), scratch_path(spark, "token-cache"))
    return out.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))
