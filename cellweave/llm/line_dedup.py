"""Fuzzy line dedup in built-in expressions: MinHash of character shingles, bands, exact Jaccard, distributed union-find."""

from __future__ import annotations

import random
from contextlib import contextmanager
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cellweave.llm.common import components, discard, likely_among, own_names, repeats, settle, text_or_empty

SHINGLE = 10  # UTF-16 code units
SIMILARITY = 0.8
ROWS, BANDS = 3, 10  # a pair at 0.8 meets in some band with probability 0.999
STEP = 8  # shingles that one generated row holds
SKETCH = 24  # minimum hashes of which a line keeps a byte, eight to a BIGINT
LIKELY = 9  # equal bytes without which a pair is not compared exactly: at similarity 0.8 that happens once in 10^6 pairs
BLOCK = 1024  # lines of a block of a bucket; every two blocks meet in the join
WORDS = 32  # BIGINTs of the bitmap of a line's shingles, by which pairs of large buckets are bounded
HUBS = 2  # lines of a large bucket, on average, with which all others are compared before all pairs are
PASSES = 2  # over the bands: the rows of one pass are on disk at a time


def lines_of(docs: DataFrame) -> DataFrame:
    """doc_id, text_hash, start (the line's number from 0), uid (64-bit hash of the line) and line, for lines that hold more than white space."""
    text = text_or_empty()
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(text).alias("text_hash"), F.posexplode(F.split(text, "\n")).alias("start", "line"))
    return rows.where(F.col("line").rlike(r"\S")).withColumn("uid", F.xxhash64("line"))


def units(line: Column) -> Column:
    """The line with two bytes a code unit, so that a shingle is a slice at a known place."""
    return F.encode(line, "UTF-16BE")


def shingle_at(units: Column, i: Column) -> Column:
    """64-bit hash of the shingle that starts at code unit i."""
    return F.xxhash64(F.substring(units, 2 * i + 1, F.lit(2 * SHINGLE)))


@contextmanager
def unchecked(spark: SparkSession):
    """Products made within wrap around and are not checked for overflow."""
    before = spark.conf.get("spark.sql.ansi.enabled")
    spark.conf.set("spark.sql.ansi.enabled", "false")
    try:
        yield
    finally:
        spark.conf.set("spark.sql.ansi.enabled", before)


def signatures(lines: DataFrame) -> DataFrame:
    """uid and minimum hashes m0, m1, ... over all shingles of lines (uid, line), by distinct line of one shingle or more.

    A generated row holds STEP shingles and takes their least value for each hash function before the aggregate, so all stays
    in generated code and a line is looked up once a row. Equal lines have one signature; partial minima combine before the
    shuffle, so they are no hot key.
    """
    held = lines.select("uid", units(F.col("line")).alias("u")).where(F.octet_length("u") >= 2 * SHINGLE).withColumn("n", (F.octet_length("u") / 2).cast("int") - (SHINGLE - 1))
    rows = held.select("uid", "u", "n", F.explode(F.sequence(F.lit(0), F.col("n") - 1, F.lit(STEP))).alias("i"))
    # Places beyond the last shingle repeat it, which changes no minimum.
    each = rows.select("uid", *[shingle_at(F.col("u"), F.least(F.col("i") + k, F.col("n") - 1)).alias(f"h{k}") for k in range(STEP)])
    rng = random.Random(4)
    with unchecked(lines.sparkSession):  # h * odd modulo 2^64 is a random order of its own for each hash function
        factors = [F.lit(rng.getrandbits(62) | 1) for _ in range(ROWS * BANDS)]
        # The shift keeps the sign, and so the order by which the least of a row was taken.
        least = [F.min(F.shiftright(F.least(*[F.col(f"h{k}") * c for k in range(STEP)]), 32)).alias(f"m{i}") for i, c in enumerate(factors)]
        return each.groupBy("uid").agg(*least)


def band_keys(lines: DataFrame) -> DataFrame:
    """uid, keys (of bands) and sketch (packed bytes of minimum hashes), by distinct line of one shingle or more. Written to the shared folder."""
    byte = lambda i, k: F.shiftleft(F.col(f"m{i}").bitwiseAND(F.lit(255)), 8 * k)
    sketch = [reduce(lambda a, b: a.bitwiseOR(b), [byte(i + k, k) for k in range(8)]).alias(f"s{i // 8}") for i in range(0, SKETCH, 8)]
    keys = F.array(*[F.xxhash64(F.lit(b), *[f"m{b * ROWS + r}" for r in range(ROWS)]) for b in range(BANDS)])
    return settle(signatures(lines).select("uid", keys.alias("keys"), *sketch), "line-keys")


def candidates(keys: DataFrame) -> tuple[DataFrame, DataFrame]:
    """First pairs (a, b) to verify, from the bands' keys, and the members (uid, key, n) of buckets of more than two lines.

    A bucket pairs each member with its member of the smallest uid, in buckets of two the only pair. What lines that are
    near each other, but not to that one, leave open, `unjoined` compares. Bands are taken in PASSES, so that the rows of
    one pass alone are shuffled at a time.
    """
    each, found = -(-BANDS // PASSES), []
    for i in range(0, BANDS, each):
        keyed = keys.select("uid", F.explode(F.slice("keys", i + 1, each)).alias("key"))
        met = settle(keyed.groupBy("key").agg(F.min("uid").alias("a"), F.max("uid").alias("b")).where("a <> b").select("key", "a"), "line-buckets")
        found.append(settle(likely_among(keyed, "key", met, "key").join(met, "key"), "line-members"))
    more = reduce(DataFrame.union, found)
    sizes = more.groupBy("key").agg(F.count("*").alias("n")).where("n > 2")
    return more.select("a", F.col("uid").alias("b")).where("a <> b").distinct(), more.join(sizes, "key").select("uid", "key", "n")


def agree(a: str, b: str) -> Column:
    """Whether the sketches in columns a{k} and b{k} agree in LIKELY bytes."""
    same = lambda k, i: (F.shiftrightunsigned(F.col(f"{a}{k}").bitwiseXOR(F.col(f"{b}{k}")), 8 * i).bitwiseAND(F.lit(255)) == 0).cast("int")
    agreed = reduce(lambda x, y: x + y, [same(k, i) for k in range(SKETCH // 8) for i in range(8)])
    return agreed >= LIKELY


def sketches(keys: DataFrame, uid: str, prefix: str) -> DataFrame:
    """uid, and the words of the sketch."""
    return keys.select(F.col("uid").alias(uid), *[F.col(f"s{k}").alias(f"{prefix}{k}") for k in range(SKETCH // 8)])


def likely(pairs: DataFrame, keys: DataFrame) -> DataFrame:
    """The pairs whose sketches agree in LIKELY bytes."""
    some = likely_among(keys, "uid", ends_of(pairs), "uid")
    both = pairs.join(sketches(some, "a", "a_s"), "a").join(sketches(some, "b", "b_s"), "b")
    return both.where(agree("a_s", "b_s")).select("a", "b")


def ends_of(pairs: DataFrame) -> DataFrame:
    """uid of each line in pairs (a, b)."""
    return settle(pairs.select(F.col("a").alias("uid")).union(pairs.select(F.col("b").alias("uid"))).distinct(), "line-ends")


def texts_of(uids: DataFrame, lines: DataFrame) -> DataFrame:
    """uid and line of the lines uids."""
    return among(lines.select("uid", "line"), uids).groupBy("uid").agg(F.first("line").alias("line"))


def among(rows: DataFrame, uids: DataFrame) -> DataFrame:
    """The rows of the lines uids, each named once. An inner join: Spark moves a semi join below the bitmap's, and all rows are shuffled then."""
    return likely_among(rows, "uid", uids, "uid").join(uids, "uid")


def bitmaps(uids: DataFrame, lines: DataFrame) -> DataFrame:
    """uid, n (distinct shingles), w0, w1, ...: a bitmap in which each shingle of the line sets one bit, and ones, the number of bits set."""
    sets = texts_of(uids, lines).select("uid", F.array_distinct(shingles(F.col("line"))).alias("set"))
    each = sets.select("uid", F.size("set").alias("n"), F.explode("set").alias("h"))
    word, bit = F.shiftright("h", 6).bitwiseAND(F.lit(WORDS - 1)), F.call_function("shiftleft", F.lit(1).cast("long"), F.col("h").bitwiseAND(F.lit(63)).cast("int"))
    made = each.groupBy("uid").agg(F.first("n").alias("n"), *[F.coalesce(F.bit_or(F.when(word == k, bit)), F.lit(0)).alias(f"w{k}") for k in range(WORDS)])
    return made.withColumn("ones", reduce(lambda a, b: a + b, [F.bit_count(f"w{k}") for k in range(WORDS)]))


def crowds(members: DataFrame, near: DataFrame) -> DataFrame:
    """uid, key, size and root of the members (uid, key, n) of those buckets whose lines the components near (node, root) do not join into one. Written to the shared folder."""
    rooted = members.join(near.select(F.col("node").alias("uid"), "root"), "uid", "left").withColumn("root", F.coalesce("root", "uid"))
    apart = rooted.groupBy("key").agg(F.min("root").alias("low"), F.max("root").alias("high")).where("low <> high").select("key")
    return settle(rooted.join(apart, "key").groupBy("uid", "key").agg(F.first("root").alias("root"), F.first("n").alias("size")), "line-crowds")


def mapped(crowd: DataFrame, lines: DataFrame) -> DataFrame:
    """uid, the keys of its buckets in crowd, and its bitmap. Written to the shared folder."""
    kept = settle(crowd.groupBy("uid").agg(F.collect_list("key").alias("keys")), "line-ends")
    return settle(bitmaps(kept.select("uid"), lines).join(kept, "uid"), "line-bitmaps")


def with_bitmaps(rows: DataFrame, maps: DataFrame) -> DataFrame:
    """rows with the columns of maps; numbers without nulls, so that the code of a join on them is short."""
    plain = [F.coalesce(c, F.lit(0)).alias(c) for c in ("n", "ones", *[f"w{k}" for k in range(WORDS)])]
    return rows.join(maps.select("uid", "keys", *plain), "uid")


def may_link() -> Column:
    """Whether lines x and y, of different roots, can have Jaccard SIMILARITY by their bitmaps.

    A bit that only one of two lines has is at least one shingle that the other lacks, so the bits in common bound the
    shingles in common from above, and no pair of SIMILARITY is lost.
    """
    shared = reduce(lambda a, b: a + b, [F.bit_count(F.col(f"x.w{k}").bitwiseAND(F.col(f"y.w{k}"))) for k in range(WORDS)])
    most = shared + F.least(F.col("x.n") - F.col("x.ones"), F.col("y.n") - F.col("y.ones"))
    return (F.col("x.root") != F.col("y.root")) & (most >= enough(F.col("x.n"), F.col("y.n")))


def with_hubs(crowd: DataFrame, maps: DataFrame) -> DataFrame:
    """Pairs (a, b) of each line of a bucket and the HUBS or so that a hash of line and bucket draws of it, as far as they may link. Most families are one component by these pairs, and then `unjoined` need not compare their lines."""
    rows = with_bitmaps(crowd, maps)
    hub = F.pmod(F.xxhash64("uid", "key", F.lit(6)), F.col("size")) < HUBS
    pairs = rows.alias("x").join(rows.where(hub).alias("y"), [F.col("x.key") == F.col("y.key"), may_link()])
    return pairs.select(F.least("x.uid", "y.uid").alias("a"), F.greatest("x.uid", "y.uid").alias("b")).distinct()


def unjoined(crowd: DataFrame, maps: DataFrame, block: int | None = None) -> DataFrame:
    """All pairs (a, b) of lines that share a bucket of crowd, that no link joins yet, and that may link.

    A bucket is cut into blocks by a hash of the line, and each line goes to one job for each block, so that every two
    lines of a bucket meet in a job of two blocks at most. A pair that meets in several buckets leaves one of them, that
    of its smallest key.
    """
    blocks = F.ceil(F.col("size") / F.lit(block or BLOCK)).cast("int")
    jobs = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda k: F.struct(F.least(k, F.col("own")).alias("first"), F.greatest(k, F.col("own")).alias("second")))
    dealt = crowd.withColumn("blocks", blocks).withColumn("own", F.pmod(F.xxhash64("uid", F.lit(5)), F.col("blocks")).cast("int")).withColumn("job", F.explode(jobs))
    dealt = with_bitmaps(dealt.select("key", "job.first", "job.second", "own", "uid", "root"), maps)
    x, y = dealt.alias("x"), dealt.alias("y")
    met = [F.col(f"x.{c}") == F.col(f"y.{c}") for c in ("key", "first", "second")]
    once = F.when(F.col("x.first") == F.col("x.second"), F.col("x.uid") < F.col("y.uid")).otherwise(F.col("x.own") < F.col("y.own"))
    # With this form the condition is a method of its own, called by pair. In the join's generated loop, which few pairs leave by its rare end, it is compiled late.
    smallest = ~F.exists("x.keys", lambda k: (k < F.col("x.key")) & F.array_contains("y.keys", k))
    pairs = x.join(y, [*met, once, may_link(), smallest])
    return pairs.select(F.least("x.uid", "y.uid").alias("a"), F.greatest("x.uid", "y.uid").alias("b"))


def enough(nx: Column, ny: Column) -> Column:
    """The shingles in common from which on sets of nx and ny have Jaccard SIMILARITY."""
    return (F.lit(SIMILARITY) * (nx + ny) - 1e-9) / F.lit(1 + SIMILARITY)


def shingles(line: Column) -> Column:
    """Hashes of the shingles, repeats included; a line shorter than one is its own only shingle."""
    u = units(line)
    places = F.sequence(F.lit(0), (F.octet_length(u) / 2).cast("int") - SHINGLE)
    each = F.element_at(F.transform(F.array(u), lambda v: F.transform(places, lambda i: shingle_at(v, i))), 1)  # v: the line is encoded once
    return F.when(F.octet_length(u) < 2 * SHINGLE, F.array(F.xxhash64(u))).otherwise(each)


def verified(pairs: DataFrame, lines: DataFrame) -> DataFrame:
    """The pairs whose whole character-shingle sets have Jaccard SIMILARITY or more."""
    wanted = settle(texts_of(ends_of(pairs), lines).withColumn("n", F.size(F.array_distinct(shingles(F.col("line"))))), "line-texts")
    with_a = pairs.join(wanted.select(F.col("uid").alias("a"), F.col("line").alias("x"), F.col("n").alias("nx")), "a")
    with_b = with_a.join(wanted.select(F.col("uid").alias("b"), F.col("line").alias("y"), F.col("n").alias("ny")), "b")
    fits = F.least("nx", "ny") >= F.lit(SIMILARITY) * F.greatest("nx", "ny") - 1e-9  # else even containment is too little
    same = F.size(F.array_intersect(shingles(F.col("x")), shingles(F.col("y"))))
    # Solved for same: a filter evaluates each mention of an expression anew.
    return with_b.where(fits).where(same >= enough(F.col("nx"), F.col("ny"))).select("a", "b")


def removed_lines(docs: DataFrame) -> DataFrame:
    """doc_id, text_hash, removed: array of (line, keeper_doc, keeper_line), for texts that lose lines.

    Equal lines, and lines connected by near-duplicate pairs, are one component; its first line by (doc_id, line) stays in
    the corpus. Null text is empty; lines of white space alone never count as repeats; rows that repeat id and text are
    one document and share its decisions; a null id comes before others; very long lines are lines like any other; an
    empty table gives none; other columns are not read. Lines are told apart by a 64-bit hash.
    """
    lines = settle(lines_of(docs), "lines")
    keys = band_keys(lines)
    met, crowded = candidates(keys)
    links = settle(verified(settle(likely(met, keys), "line-pairs"), lines), "line-links")
    near = components(links, "lines")
    # What large buckets hold beyond the first pairs: only lines that no link joins so far need be compared.
    crowd = crowds(crowded, near)
    if not crowd.isEmpty():
        maps = mapped(crowd, lines)
        for propose in (with_hubs, unjoined):
            more = settle(propose(crowd, maps), "line-pairs")
            if not more.isEmpty():
                links = links.union(settle(verified(more, lines), "line-links"))
                near = components(links, "lines")
                crowd = crowds(crowded, near)
    places = lines.select("doc_id", "text_hash", "start", "uid").join(near.select(F.col("node").alias("uid"), "root"), "uid", "left")
    places = settle(places.select(F.coalesce("root", "uid").alias("class"), "doc_id", "text_hash", "start").distinct(), "line-places")
    discard(docs.sparkSession, lines)
    discard(docs.sparkSession, keys)
    found = repeats(places, ["class"])
    cut = ~(F.col("doc_id").eqNullSafe(F.col("first_doc")) & (F.col("text_hash") == F.col("first_hash")) & (F.col("start") == F.col("first_start")))
    one = F.struct(F.col("start").alias("line"), F.col("first_doc").alias("keeper_doc"), F.col("first_start").alias("keeper_line"))
    return found.where(cut).groupBy("doc_id", "text_hash").agg(F.array_sort(F.collect_list(one)).alias("removed"))


def with_removed(docs: DataFrame, out: str = "removed") -> DataFrame:
    """docs with the column `out`, which they must not have: an empty array where all lines stay."""
    o = own_names(docs)
    gone = settle(removed_lines(docs), "line-removed").select(F.col("doc_id").alias(f"{o}d"), F.col("text_hash").alias(f"{o}h"), F.col("removed").alias(f"{o}r"))
    joined = docs.withColumn(f"{o}t", F.xxhash64(text_or_empty())).join(gone, F.col("doc_id").eqNullSafe(F.col(f"{o}d")) & (F.col(f"{o}t") == F.col(f"{o}h")), "left")
    none = F.array().cast(gone.schema[f"{o}r"].dataType)
    return joined.select(*docs.columns, F.coalesce(f"{o}r", none).alias(out))


def dedup_lines(docs: DataFrame) -> DataFrame:
    """docs with repeated lines cut out of text; a document that had lines and has lost them all is left out. Columns as in docs."""
    o = own_names(docs)
    marked = with_removed(docs, f"{o}removed")
    removed = F.col(f"{o}removed")
    kept = F.filter(F.split("text", "\n"), lambda x, i: ~F.array_contains(F.transform(removed, lambda r: r["line"]), i))
    text = F.when(F.size(removed) == 0, F.col("text")).otherwise(F.array_join(kept, "\n"))
    out = marked.select(*[text.alias("text") if c == "text" else F.col(c) for c in docs.columns], (F.size(removed) > 0).alias(f"{o}cut"))
    return out.where(~F.col(f"{o}cut") | F.col("text").rlike(r"\S")).drop(f"{o}cut")


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_lines, n_removed, removed (line:keeper_doc:keeper_line, comma-joined; lines from 0)."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    # Counted before the join, which texts need not go through then.
    marked = with_removed(docs.withColumn("n_lines", F.size(F.split(text_or_empty(), "\n")).cast("long")))
    shown = F.array_join(F.transform("removed", lambda r: F.concat_ws(":", r["line"].cast("string"), r["keeper_doc"].cast("string"), r["keeper_line"].cast("string"))), ",")
    return marked.select("doc_id", "n_lines", F.size("removed").cast("long").alias("n_removed"), shown.alias("removed"))
