"""Mixing sources to target weights by weighted fair queueing."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from cellweave.llm.common import WORD, own_names, settle, text_or_empty

MAX_REPEATS = 3
CELLS = 4096  # cells of the virtual-time axis whose sums the driver reads


def shuffle_key(seed: int, doc_id: str = "doc_id", text: str = "text") -> Column:
    """A reproducible position: rows of one seed are in random but fixed order. A null id takes the text's place."""
    return F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col(doc_id).cast("string"), F.md5(text_or_empty(text)))))


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = (1, 2, 3), max_repeats: int = MAX_REPEATS) -> DataFrame:
    """source, source_size, target from rows (source, source_size).

    Sources in code-point order, null last, take the weights in turn; the targets share the whole size by weight,
    and what a source cannot give in max_repeats passes is shared anew. Sorted by size/weight, the sources that are
    capped form a prefix, so the water level follows from running sums over one row per source.
    """
    order = W.orderBy(F.col("source").isNull(), F.encode("source", "UTF-8"))
    ranked = sizes.withColumn("rank", F.row_number().over(order)).withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), (F.pmod(F.col("rank") - 1, F.lit(len(weights))) + 1).cast("int")).cast("double"))
    by_ratio = W.orderBy(F.col("source_size") / F.col("weight"), "rank")
    all_rows = W.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    caps = F.col("source_size") * F.lit(max_repeats)
    level = (
        ranked.withColumn("total", F.sum("source_size").over(all_rows))
        .withColumn("given", F.coalesce(F.sum(caps).over(by_ratio.rowsBetween(W.unboundedPreceding, -1)), F.lit(0)))
        .withColumn("open", F.sum("weight").over(by_ratio.rowsBetween(0, W.unboundedFollowing)))
        .withColumn("level", (F.col("total") - F.col("given")) / F.col("open"))
    )
    # The level at the first source that its cap does not bind.
    free = F.min(F.when(F.col("level") * F.col("weight") <= caps, F.struct(F.col("source_size") / F.col("weight"), "rank", "level"))).over(all_rows)
    return level.select("source", "source_size", F.least(caps.cast("double"), F.coalesce(free["level"] * F.col("weight"), caps.cast("double"))).alias("target"))


def _cut(entries: DataFrame, budget: int, rows_per_bucket: int):
    """The last entry that the budget admits, as (at, key, pass): entries start in order of (at, key, pass) while under it.

    All entries with finish time 1 or less fit, as each source's do. Beyond, cells of virtual time are summed and the
    one the budget ends in is cut up again until a single task can sort it.
    """
    low, high, used = entries.agg(F.lit(1.0), F.max("at"), F.sum(F.when(F.col("at") <= 1, F.col("size")).otherwise(0))).first()
    cut = (1.0, "~", MAX_REPEATS)
    while high is not None and high > low and used < budget:
        width = (high - low) / CELLS
        inside = entries.where((F.col("at") > low) & (F.col("at") <= high))
        cell = F.least(F.floor((F.col("at") - low) / F.lit(width)), F.lit(CELLS - 1)).cast("int")
        found = None
        for row in inside.groupBy(cell.alias("cell")).agg(F.sum("size").alias("s"), F.count("*").alias("n"), F.max("at").alias("top"), F.min("at").alias("bottom")).orderBy("cell").collect():  # CELLS rows at most
            if used + row["s"] >= budget:
                found = row
                break
            used, cut = used + row["s"], (row["top"], "~", MAX_REPEATS)
        if found is None:
            break
        if found["n"] > rows_per_bucket and found["bottom"] < found["top"]:
            low, high = max(low, cut[0]), found["top"]
            continue
        edge = inside.where((F.col("at") >= found["bottom"]) & (F.col("at") <= found["top"]))
        start = F.coalesce(F.sum("size").over(W.orderBy("at", "_key", "pass", "doc_id").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
        last = edge.withColumn("start", start).where(F.col("start") + F.lit(used) < budget).agg(F.max(F.struct("at", "_key", "pass"))).first()[0]
        cut = tuple(last) if last is not None else cut
        break
    return cut


def mix_decisions(docs: DataFrame, weights: tuple[int, ...] = (1, 2, 3), seed: int = 7, rows_per_bucket: int = 20_000) -> DataFrame:
    """doc_id, source, size, _key, source_size, target, passes (how often the mix holds the row) and taken (its words in the mix), by row.

    A document's virtual finish time is the size of its source up to and with it, in shuffled order, over the
    source's target; pass after pass goes on in the same order. Entries sorted by finish time are taken while the
    mix is under the total size. Running sums never gather a source: positions are cut into buckets by the leading
    digits of the shuffle key, bucket sums give offsets, and of the virtual times only the cell that the budget ends in is sorted.
    Null sources are one source; null text has size 0; an empty table gives an empty result and no words at all give
    taken 0; repeated rows are rows of their own, and ties between them change no result.
    """
    ranks = docs.select("doc_id", "source", F.regexp_count(text_or_empty(), F.lit(WORD)).cast("long").alias("size"), shuffle_key(seed).alias("_key"))
    ranks = settle(ranks, "mix")
    totals = ranks.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("n"))
    stats = settle(source_targets(totals.select("source", "source_size"), weights), "targets")
    largest, budget = (x or 0 for x in totals.agg(F.max("n"), F.sum("source_size")).first())
    digits = 1
    while 16**digits * rows_per_bucket < largest and digits < 8:
        digits += 1
    # Prefix sums by source over buckets, then within a bucket.
    ranks = ranks.withColumn("_bucket", F.substring("_key", 1, digits))
    sums = ranks.groupBy("source", "_bucket").agg(F.sum("size").alias("s"))
    before = sums.select("source", "_bucket", F.coalesce(F.sum("s").over(W.partitionBy("source").orderBy("_bucket").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    offsets = before.join(stats, before.source.eqNullSafe(stats.source)).select(before.source.alias("_s"), F.col("_bucket").alias("_b"), "before", "source_size", "target")
    inner = W.partitionBy("source", "_bucket").orderBy("_key", "doc_id", "size").rowsBetween(W.unboundedPreceding, 0)
    placed = ranks.withColumn("cum", F.sum("size").over(inner)).join(offsets, F.col("source").eqNullSafe(F.col("_s")) & (F.col("_bucket") == F.col("_b")))
    placed = settle(placed.select("doc_id", "source", "size", "_key", (F.col("cum") + F.col("before")).alias("cum"), "source_size", "target"), "placed")

    def finish(k: int) -> Column:
        return (F.col("cum") + F.col("source_size") * F.lit(k)) / F.col("target")

    passes = [F.struct(finish(k).alias("at"), F.lit(k).alias("pass")) for k in range(MAX_REPEATS)]
    entries = placed.where("size > 0").select("doc_id", "size", "_key", F.explode(F.array(*passes)).alias("e")).select("doc_id", "size", "_key", "e.at", "e.pass")
    at, key, last = _cut(entries, budget, rows_per_bucket)

    def taken(k: int) -> Column:
        here = F.struct(finish(k).alias("at"), F.col("_key").alias("key"), F.lit(k).alias("pass"))
        return F.when((F.col("size") > 0) & (here <= F.struct(F.lit(float(at)).alias("at"), F.lit(key).alias("key"), F.lit(int(last)).alias("pass"))), 1).otherwise(0)

    count = sum((F.when(F.col("size") > 0, taken(k)).otherwise(0) for k in range(1, MAX_REPEATS)), F.when(F.col("size") > 0, taken(0)).otherwise(0))
    return placed.withColumn("passes", count.cast("int")).withColumn("taken", F.col("size") * F.col("passes")).drop("cum")


def mix_sources(docs: DataFrame, weights: tuple[int, ...] = (1, 2, 3), seed: int = 7) -> DataFrame:
    """The mix: rows of docs, each as often as mix_decisions says, with the columns of docs.

    Rows equal in doc_id and size share one decision, the larger one.
    """
    o = own_names(docs)
    made = mix_decisions(docs.select("doc_id", "text", "source"), weights, seed).where("passes > 0")
    made = made.groupBy(F.col("_key").alias(f"{o}k"), F.col("size").alias(f"{o}n")).agg(F.max("passes").alias(f"{o}passes"))
    keyed = docs.withColumns({f"{o}key": shuffle_key(seed), f"{o}size": F.regexp_count(text_or_empty(), F.lit(WORD)).cast("long")})
    out = keyed.join(made, (F.col(f"{o}key") == F.col(f"{o}k")) & (F.col(f"{o}size") == F.col(f"{o}n")))
    return out.withColumn(f"{o}copy", F.explode(F.array_repeat(F.lit(1), F.col(f"{o}passes")))).select(*docs.columns)


def op3_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, size, source_size, target, taken, source."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source")
    return mix_decisions(docs).select("doc_id", "size", "source_size", "target", "taken", "source")


OP3_SQL = r"""
WITH d AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size, md5('7:' || CAST(doc_id AS VARCHAR)) AS k
  FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY 1),
w AS (SELECT *, CAST(1 + (row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3 AS DOUBLE) AS weight, row_number() OVER (ORDER BY source IS NULL, source) AS rank FROM s),
v AS (
  SELECT *, sum(source_size) OVER () AS total,
    coalesce(sum(3 * source_size) OVER (ORDER BY source_size / weight, rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS given,
    sum(weight) OVER (ORDER BY source_size / weight, rank ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS open
  FROM w),
u AS (SELECT *, CAST(total - given AS DOUBLE) / open AS level FROM v),
f AS (SELECT arg_min(level, (source_size / weight, rank)) AS level FROM u WHERE level * weight <= 3 * source_size),
t AS (SELECT source, source_size, CAST(total AS BIGINT) AS total, least(CAST(3 * source_size AS DOUBLE), (SELECT level FROM f) * weight) AS target FROM u),
c AS (
  SELECT d.*, t.source_size, t.target, t.total, CAST(sum(size) OVER (PARTITION BY d.source ORDER BY k, doc_id, size ROWS UNBOUNDED PRECEDING) AS BIGINT) AS cum
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source),
e AS (SELECT doc_id, k, size, total, pass, CAST(cum + source_size * pass AS DOUBLE) / target AS at_ FROM c, range(3) p(pass) WHERE size > 0),
o AS (SELECT *, coalesce(sum(size) OVER (ORDER BY at_, k, pass ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start FROM e),
n AS (SELECT doc_id, count(*) AS passes FROM o WHERE start < total GROUP BY 1)
SELECT c.doc_id, c.size, c.source_size, c.target, CAST(c.size * coalesce(n.passes, 0) AS BIGINT) AS taken, c.source FROM c LEFT JOIN n USING (doc_id)
"""
