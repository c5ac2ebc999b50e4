"""N-gram Jaccard join of documents: links, and the classes that they connect."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cellweave.llm.common import own_names, settle, text_or_empty
from cellweave.llm.minhash import Bands, near_texts

BANDS = Bands.tuned(similarity=0.8, recall=0.9995, rows=8)


def ngram_classes(docs: DataFrame, bands: Bands = BANDS) -> DataFrame:
    """doc_id, copy_id, class_id, n_copies, n_links by row of docs.

    Words are runs of other than ASCII white space; a text's n-grams are the set of its runs of five words (a shorter
    text with words is one). Rows of equal text are copies: copy_id is their smallest doc_id, n_copies their number.
    n_links counts the other distinct texts with Jaccard 0.8 or more. Classes are what links connect, copies included;
    class_id is the smallest doc_id of one. Null text is empty, and texts without words link to nothing but are copies of
    their like. Null ids are rows too (a class of nothing else has a null id), repeated rows are copies, and an empty table
    gives none. Texts are told apart by a 64-bit hash. Columns of docs beside doc_id and text are not read.
    """
    rows = docs.select("doc_id", F.xxhash64(text_or_empty()).alias("uid"))
    classed = distinct_texts(docs, bands)
    names = classed.groupBy("root").agg(F.min("copy_id").alias("class_id"))
    named = classed.join(names, "root").select("uid", "copy_id", "class_id", "n_copies", "n_links")
    return rows.join(named, "uid").select("doc_id", "copy_id", "class_id", "n_copies", "n_links")


def distinct_texts(docs: DataFrame, bands: Bands) -> DataFrame:
    """uid, root (of its class), copy_id, n_copies, n_links by distinct text."""
    rows = docs.select("doc_id", F.xxhash64(text_or_empty()).alias("uid"), text_or_empty().alias("text"))
    copies = rows.groupBy("uid").agg(F.min("doc_id").alias("copy_id"), F.count("*").alias("n_copies"))
    copies = settle(copies, "copies")
    near = near_texts(rows.select("uid", "text"), bands)
    classed = copies.join(near, "uid", "left").withColumn("root", F.coalesce("root", "uid"))
    return settle(classed.select("uid", "root", "copy_id", "n_copies", F.coalesce("links", F.lit(0)).alias("n_links")), "classed")


def keep_one_of_each(docs: DataFrame, bands: Bands = BANDS) -> DataFrame:
    """docs without all but one row of each class: the one of the smallest id stays (nulls last; of texts with one id, that of the smallest hash; of rows with one id and text, any)."""
    o = own_names(docs)
    one = F.struct(F.col("copy_id").isNull().alias("none"), F.col("copy_id").cast("long").alias("id"), "uid")
    first = distinct_texts(docs, bands).groupBy("root").agg(F.min(one).alias("least"))
    mark = lambda uid, i: F.xxhash64(uid, i)  # noqa: E731  of id and text, so that many copies of a text are no hot key
    first = first.select(mark(F.col("least.uid"), F.col("least.id")).alias(f"{o}key"), F.col("least.id").alias(f"{o}id"), F.col("least.uid").alias(f"{o}uid"))
    uid = F.xxhash64(text_or_empty())
    kept = docs.withColumn(f"{o}key", mark(uid, F.col("doc_id").cast("long"))).join(first, f"{o}key")
    kept = kept.where((uid == F.col(f"{o}uid")) & F.col("doc_id").eqNullSafe(F.col(f"{o}id")))
    return kept.dropDuplicates([f"{o}key", f"{o}uid"]).select(*docs.columns)


def op10_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, copy_id, class_id, n_copies, n_links."""
    return ngram_classes(spark.read.parquet(f"{sf_dir}/documents.parquet"))
