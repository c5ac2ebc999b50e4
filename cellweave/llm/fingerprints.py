"""Bottom-k sketches of shingle hashes, as built-in column expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from cellweave.llm.common import text_or_empty

K = 128  # hashes kept
WIDTH = 5  # words of a shingle
WHITE = r"[\x20\x09-\x0D]+"
SPACE_OF_HASHES = 2.0**63
CUTS, FANOUT = 16384, 128  # of the ids in order, which the driver reads; they are searched in two steps of FANOUT


def let(value: Column, use) -> Column:
    """use(value), with value computed once a row: inside a lambda a plain expression would be computed for each element."""
    return F.element_at(F.transform(F.array(value), use), 1)


def words(text: Column) -> Column:
    return F.filter(F.split(text, WHITE), lambda w: w != "")


def shingle_hashes(text: Column, width: int = WIDTH) -> Column:
    """Hashes (0 to 2^63 - 1) of the runs of `width` words; fewer words, but some, make one shingle; none make none."""

    def of(w: Column) -> Column:
        runs = F.transform(F.sequence(F.lit(1), F.size(w) - (width - 1)), lambda i: F.xxhash64(F.slice(w, i, width)).bitwiseAND(F.lit(0x7FFFFFFFFFFFFFFF)))
        whole = F.array(F.xxhash64(w).bitwiseAND(F.lit(0x7FFFFFFFFFFFFFFF)))
        return F.when(F.size(w) >= width, runs).when(F.size(w) > 0, whole).otherwise(F.array().cast("array<bigint>"))

    return let(F.transform(words(text), lambda x: F.xxhash64(x)), of)


def bottom_k(hashes: Column, k: int = K) -> Column:
    """The k smallest distinct hashes, sorted: the sketch. With fewer than k it is the whole set."""
    return F.slice(F.sort_array(F.array_distinct(hashes)), 1, k)


def sketch(text: Column, k: int = K, width: int = WIDTH) -> Column:
    return bottom_k(shingle_hashes(text, width), k)


def merge(a: Column, b: Column, k: int = K) -> Column:
    """The sketch of the union, from two sketches."""
    return F.slice(F.sort_array(F.array_union(a, b)), 1, k)


def distinct_shingles(s: Column, k: int = K) -> Column:
    """Estimated size of the sketched set: exact below k, else from the k-th smallest hash."""
    return F.when(F.size(s) < k, F.size(s).cast("double")).otherwise(F.lit(k - 1) * F.lit(SPACE_OF_HASHES) / F.element_at(s, -1).cast("double"))


def resemblance(a: Column, b: Column, k: int = K) -> Column:
    """Estimated Jaccard: the share of the union's sketch that both sketches hold. 1 for two empty ones."""
    both = merge(a, b, k)
    shared = lambda u: F.size(F.array_intersect(F.array_intersect(a, b), u)) / F.greatest(F.size(u), F.lit(1))
    return F.when((F.size(a) == 0) & (F.size(b) == 0), F.lit(1.0)).otherwise(let(both, shared))


def containment(a: Column, b: Column, k: int = K) -> Column:
    """Estimated share of a's shingles that b has: resemblance and both sizes give the intersection. 1 for an empty a."""
    r = resemblance(a, b, k)
    return F.when(F.size(a) == 0, F.lit(1.0)).otherwise(F.least(F.lit(1.0), r * (distinct_shingles(a, k) + distinct_shingles(b, k)) / (1 + r) / distinct_shingles(a, k)))


def merged_sketches(sketches: DataFrame, key_cols: list[str], sketch_col: str = "sketch", k: int = K) -> DataFrame:
    """One sketch by key, of all parts' shingles: their hashes are exploded, made distinct and ranked by key; only k a task and key are shuffled."""
    parts = sketches.select(*key_cols, F.explode(sketch_col).alias("h")).distinct()
    first = parts.withColumn("rank", F.row_number().over(W.partitionBy(*key_cols).orderBy("h"))).where(F.col("rank") <= k)
    return first.groupBy(*key_cols).agg(F.sort_array(F.collect_list("h")).alias(sketch_col))


def spelled(s: Column) -> Column:
    """A sketch as text: 16 hexadecimal digits a hash."""
    return F.array_join(F.transform(s, lambda h: F.lpad(F.lower(F.hex(h)), 16, "0")), "")


def with_next(docs: DataFrame, own: Column, rows_per_bucket: int = 4000) -> DataFrame:
    """doc_id, text (null: empty), own, next_text and next: the text and the value of `own` (an expression over text) of the next row.

    Rows follow by (doc_id, hash of text), null ids first; the first follows the last.

    Ids are cut into buckets of near equal size at their quantiles, whatever their range; the texts are shuffled once, by
    bucket, and the row that begins a bucket is sent to the one before as well. So no task sees more than a bucket (of up
    to 1/16384 of all rows where there are very many; rows of one id share one).
    """
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))
    n, first = base.agg(F.count("*"), F.min(F.struct(F.col("doc_id").isNotNull().alias("known"), "doc_id", F.xxhash64("text").alias("h")))).first()
    if first is None:
        return base.select("doc_id", "text", own.alias("own"), F.col("text").alias("next_text"), own.alias("next"))
    parts = min(CUTS, -(-n // rows_per_bucket))
    cuts = base.agg(F.percentile_approx("doc_id", [k / parts for k in range(1, parts)], 10 * CUTS).alias("c")).first()["c"] if parts > 1 else None
    cuts = sorted(set(cuts or []))
    groups = [cuts[i : i + FANOUT] for i in range(0, len(cuts), FANOUT)]
    listed = lambda xs: F.split(F.lit(",".join(map(str, xs))), ",").cast("array<bigint>")
    passed = lambda xs: F.size(F.filter(xs, lambda c: c <= F.col("doc_id")))
    group = passed(listed([g[0] for g in groups])) if groups else F.lit(0)
    inner = F.array(*[listed(g) for g in groups]) if groups else None
    bucket = F.lit(0) if not groups else F.coalesce(F.when(group > 0, (group - 1) * FANOUT + passed(F.element_at(inner, group))), F.lit(0))
    bucket = F.when(F.col("doc_id").isNull(), F.lit(0)).otherwise(bucket)
    rows = base.groupBy(bucket.alias("b")).agg(F.min("doc_id").alias("least")).orderBy("b").collect()  # CUTS + 1 rows at most
    firsts = [r["least"] or 0 for r in rows]
    place = {r["b"]: k for k, r in enumerate(rows)}
    number = F.element_at(listed([place.get(b, 0) for b in range(len(cuts) + 1)]), bucket + 1).cast("int")
    begins = F.element_at(listed(firsts), F.col("b") + 1) == F.col("doc_id")
    h = F.xxhash64("text")
    wraps = F.col("doc_id").eqNullSafe(F.lit(first["doc_id"])) & (h == F.lit(first["h"]))
    last = len(firsts) - 1
    placed = base.withColumn("b", number)
    targets = F.array(
        F.struct(F.col("b").alias("at"), F.lit(0).alias("kind")),
        F.when((F.col("b") > 0) & begins, F.struct((F.col("b") - 1).alias("at"), F.lit(1).alias("kind"))),
        F.when(wraps, F.struct(F.lit(last).alias("at"), F.lit(2).alias("kind"))),
    )
    sent = placed.select("doc_id", "text", F.explode(F.filter(targets, lambda t: t.isNotNull())).alias("t")).select("doc_id", "text", "t.at", "t.kind")
    order = W.partitionBy("at").orderBy("kind", F.col("doc_id").asc_nulls_first(), F.xxhash64("text"))
    seen = sent.repartition("at").withColumn("own", own)
    return seen.withColumn("next_text", F.lead("text").over(order)).withColumn("next", F.lead("own").over(order)).where("kind = 0").select("doc_id", "text", "own", "next_text", "next")


def edited_fingerprints(docs: DataFrame, k: int = K, keep_text: bool = False) -> DataFrame:
    """doc_id, n_chars, edited (sha256, sketch and, if wanted, text), and the sketches own and next, by row of docs.

    The edited text has its last quarter (rounded down) replaced by the first as many code points of the next document.
    Null text is empty; ids that repeat or are null have their place in the order; one row is its own next; an empty
    table gives none; other columns are not read.
    """
    pairs = with_next(docs, sketch(F.col("text"), k)).withColumn("n_chars", F.char_length("text").cast("long"))

    def row(edited: Column) -> Column:
        return F.struct(F.sha2(edited, 256).alias("sha256"), sketch(edited, k).alias("sketch"), *([edited.alias("text")] if keep_text else []))

    cut = F.floor(F.col("n_chars") / 4)
    edited = F.concat(F.substring(F.col("text"), F.lit(1), (F.col("n_chars") - cut).cast("int")), F.substring(F.col("next_text"), F.lit(1), cut.cast("int")))
    return pairs.select("doc_id", "n_chars", let(edited, row).alias("edited"), "own", "next")


def op6_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next."""
    both = edited_fingerprints(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return both.select(
        "doc_id",
        "n_chars",
        F.col("edited.sha256").alias("edited_sha256"),
        spelled(F.col("own")).alias("fingerprint"),
        spelled(F.col("edited.sketch")).alias("edited_fingerprint"),
        resemblance(F.col("own"), F.col("edited.sketch")).alias("near_edited"),
        resemblance(F.col("own"), F.col("next")).alias("near_next"),
        distinct_shingles(F.col("own")).alias("n_shingles"),
    )
