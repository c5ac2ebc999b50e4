"""From raw documents to token ids: language ID, line dedup, n-gram Jaccard join, mixing sources, SentencePiece encoding."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cellweave.llm import language_id, line_dedup, ngram_join, piece_sampling, source_mix
from cellweave.llm.common import scratch_path, write_freeing

MIN_SCORE = 0.3  # mean probability of the likeliest language under which a text is of none


def identify_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in a language that the labels of docs teach; null texts, texts without letters and texts of no language go."""
    model = language_id.train(docs.select("text", "lang"))
    found = language_id.identify(docs, model, docs.columns)
    return found.where((F.col("lang_pred") != language_id.UNKNOWN) & (F.col("score") >= MIN_SCORE)).select(*docs.columns)


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of lines alike, one stays; documents left without any go."""
    return line_dedup.dedup_lines(docs)


def join_ngrams(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate class stays."""
    return ngram_join.keep_one_of_each(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix holds them: weights 1, 2, 3 by source, no document more than three times."""
    return source_mix.mix_sources(docs)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, source, n_pieces, ids_sha256, lossless, piece_ids."""
    from cellweave import _tokenizer_assets

    out = piece_sampling.sample_pieces(docs, _tokenizer_assets.path("piece_bpe_32k.model"), ["doc_id", "source"])
    return out.select("doc_id", "source", F.size("piece_ids").cast("long").alias("n_pieces"), "ids_sha256", "lossless", "piece_ids")


STAGES = [
    ("language_id", identify_languages),
    ("line_dedup", dedup_lines),
    ("ngram_join", join_ngrams),
    ("source_mix", mix_sources),
    ("piece_encoding", encode_pieces),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each one's rows written and read again as the next one's."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        out = stage(spark, docs, sf_dir)
        path = scratch_path(spark, f"stage-{name}")
        write_freeing(out, path)
        docs = spark.read.schema(out.schema).parquet(path)
    return docs
