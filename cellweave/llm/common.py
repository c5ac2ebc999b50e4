"""Shared pieces: durable intermediate tables, connected components and numpy text hashing."""

from __future__ import annotations

import sys
import tempfile
import types
import uuid

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

WORD = r"[^\x20\x09-\x0D]+"


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share; a local one only where the session names none and runs in one process."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        jdir = spark.sparkContext._jsc.sc().getCheckpointDir()
        folder = jdir.get() if jdir.isDefined() else None
    if not folder:
        folder = spark.conf.get("cellweave.shared.dir", None)
    if not folder:
        if spark.sparkContext.master.partition("[")[0] != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        folder = "file://" + tempfile.mkdtemp(prefix="cellweave-")
        spark.conf.set("cellweave.shared.dir", folder)
    return folder.rstrip("/")


def scratch_path(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/cellweave/{name}-{uuid.uuid4().hex}"


def settle(df: DataFrame, name: str) -> DataFrame:
    """Cuts lineage: writes the rows to the shared folder and reads them back. Lost executors cost no recomputation."""
    path = scratch_path(df.sparkSession, name)
    write_freeing(df, path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


# While a table is written: its shuffle files are removed once it is, not when the driver next collects garbage, and Python workers get small batches.
WRITING = {"spark.sql.classic.shuffleDependency.fileCleanup.enabled": "true", "spark.sql.execution.arrow.maxRecordsPerBatch": "1024", "spark.sql.execution.arrow.maxBytesPerBatch": str(8 << 20)}


def write_freeing(df: DataFrame, path: str) -> None:
    """Writes df as Parquet under the settings WRITING, and puts back what was set before."""
    conf = df.sparkSession.conf
    before = {k: conf.get(k, None) for k in WRITING}
    for k, v in WRITING.items():
        conf.set(k, v)
    try:
        df.write.parquet(path)
    finally:
        for k, v in before.items():
            conf.unset(k) if v is None else conf.set(k, v)


def discard(spark: SparkSession, df: DataFrame) -> None:
    """Removes the files of a settled table."""
    for f in {x.rsplit("/", 1)[0] for x in df.inputFiles()}:
        jpath = spark._jvm.org.apache.hadoop.fs.Path(f)
        jpath.getFileSystem(spark._jsc.hadoopConfiguration()).delete(jpath, True)


def path_exists(spark: SparkSession, path: str) -> bool:
    jpath = spark._jvm.org.apache.hadoop.fs.Path(path)
    return bool(jpath.getFileSystem(spark._jsc.hadoopConfiguration()).exists(jpath))


def worker_cache() -> dict:
    """A dictionary that outlives a task, in a reused Python worker."""
    holder = sys.modules.setdefault("_cellweave_worker_cache", types.ModuleType("_cellweave_worker_cache"))
    return holder.__dict__.setdefault("items", {})


def own_names(df: DataFrame, prefix: str = "_") -> str:
    """A prefix that no column of df begins with, for columns beside them; Spark compares names without case."""
    while any(c.lower().startswith(prefix.lower()) for c in df.columns):
        prefix += "_"
    return prefix


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name), F.lit(""))


def components(edges: DataFrame, name: str = "components") -> DataFrame:
    """Connected components of edges (a, b), both BIGINT: rows (node, root), root the smallest node of its component.

    Distributed union-find by alternating star contractions: first every larger neighbour is hung on the
    smallest of a neighbourhood, then the smaller ones are. A neighbourhood is never gathered: its minimum is an
    aggregate that joins back. It ends when a round changes nothing; rounds grow with the logarithm of the
    longest path. Null ends and loops give no rows.
    """
    spark = edges.sparkSession
    now = settle(edges.where("a is not null and b is not null and a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), name)
    size = (now.count(), None)
    while True:
        both = now.select("u", "v").union(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        large = settle(large, name)
        down = large.groupBy("u").agg(F.min("v").alias("m"))
        hung = large.join(down, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        new = settle(hung, name)
        n, total = new.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        discard(spark, now)
        discard(spark, large)
        now = new
        if (n, total) == size:
            break
        size = (n, total)
    roots = now.select(F.col("v").alias("node")).distinct()
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).union(roots.select("node", F.col("node").alias("root")))


def repeats(found: DataFrame, keys: list[str]) -> DataFrame:
    """Occurrences (keys, doc_id, text_hash, start, ...) of what occurs more than once, with first_doc, first_hash and first_start: the first of them by (doc_id, text_hash, start), a null id before all others.

    Counts and first occurrences come from partial aggregates, and only repeated keys join back, each time by a join of two
    plain shuffles, whose large parts Spark splits: so a passage that a third of all texts hold is no hot key.
    """
    many = settle(found.groupBy(*keys).agg(F.count("*").alias("n")).where("n > 1").select(*keys), "repeated-keys")
    back = settle(likely_among(found, keys[0], many, keys[0]).join(many, keys), "repeats")
    first = back.groupBy(*keys).agg(F.min(F.struct("doc_id", "text_hash", "start")).alias("first"))
    first = settle(first.select(*keys, F.col("first.doc_id").alias("first_doc"), F.col("first.text_hash").alias("first_hash"), F.col("first.start").alias("first_start")), "first-of-repeats")
    return back.join(first, keys)


BITMAP_WORDS = 1 << 17


def likely_among(rows: DataFrame, column: str, keys: DataFrame, key: str) -> DataFrame:
    """The rows whose `column`, a 64-bit hash, may be among keys: a filter before a shuffle, never instead of the join.

    Each key sets one bit of a bitmap of fixed size, and the bitmap, BITMAP_WORDS rows at most whatever the input, is
    broadcast. With very many keys it lets more rows pass, and still loses none.
    """
    words = bitmap(keys, key).select(F.col("word").alias("_word"), F.col("bits").alias("_bits"))
    met = rows.withColumn("_word", _word(column)).join(F.broadcast(words), "_word")
    return met.where(F.call_function("shiftrightunsigned", F.col("_bits"), _low(column)).bitwiseAND(F.lit(1)) == 1).select(*rows.columns)


def _low(column: str) -> Column:
    return F.col(column).bitwiseAND(F.lit(63)).cast("int")


def _word(column: str) -> Column:
    return F.shiftright(F.col(column).bitwiseAND(F.lit(BITMAP_WORDS * 64 - 1)), 6).cast("int")


def bitmap(keys: DataFrame, key: str) -> DataFrame:
    """word, bits: the words, not 0, of the bitmap that has the bit of each key."""
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), _low(key))
    return keys.select(_word(key).alias("word"), bit.alias("bit")).groupBy("word").agg(F.bit_or("bit").alias("bits"))


def bitmap_bits(keys: DataFrame, key: str) -> np.ndarray:
    """The same bitmap in numpy, for the workers: BITMAP_WORDS words, 1 MB, come to the driver whatever the input."""
    out = np.zeros(BITMAP_WORDS, np.int64)
    rows = bitmap(keys, key).toArrow()
    out[rows.column("word").to_numpy()] = rows.column("bits").to_numpy()
    return out


# ---- numpy, on the workers ----

U = np.uint64


def may_hold(bits: np.ndarray, keys: np.ndarray) -> np.ndarray:
    """Whether the bitmap has the bit of each 64-bit key."""
    place = keys.view(np.int64) & (BITMAP_WORDS * 64 - 1)
    return (bits[place >> 6] >> (place & 63)) & 1 == 1


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit mixer: every input bit moves every output bit."""
    with np.errstate(over="ignore"):
        x = x ^ (x >> U(30))
        x = x * U(0xBF58476D1CE4E5B9)
        x = x ^ (x >> U(27))
        x = x * U(0x94D049BB133111EB)
        return x ^ (x >> U(31))


def powers(base: int, n: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        out = np.full(n, U(base), dtype=np.uint64)
        out[0] = U(1)
        return np.multiply.accumulate(out)


def give_back() -> None:
    """Returns freed memory of this worker to the system; else an idle worker keeps what its last task needed at most."""
    import ctypes

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # not this C library
        pass


def tidy(run, every: int = 32):
    """run, a function for mapInArrow, that gives memory back now and then and at its end."""

    def wrapped(batches):
        for k, out in enumerate(run(batches), 1):
            yield out
            if k % every == 0:
                give_back()
        give_back()

    return wrapped


def word_table(buffer: np.ndarray, offsets: np.ndarray):
    """Words of many UTF-8 texts at once. buffer: their bytes; offsets: n + 1 text bounds in it.

    Words are runs of anything but the six ASCII white-space bytes. Returns (start byte, end byte, 64-bit hash, text number) by word.
    """
    base = int(offsets[0])
    data = buffer[base : int(offsets[-1])]
    n = len(data)
    if n == 0:
        z = np.zeros(0, dtype=np.int64)
        return z, z, z.astype(np.uint64), z
    white = (data == 32) | ((data >= 9) & (data <= 13))
    inside = ~white
    begins = inside.copy()
    begins[1:] &= white[:-1]
    bounds = (offsets[:-1] - base).astype(np.int64)
    at = bounds[(bounds < n)]
    begins[at] = inside[at]
    starts = np.flatnonzero(begins)
    if len(starts) == 0:
        z = np.zeros(0, dtype=np.int64)
        return z, z, z.astype(np.uint64), z
    running = np.cumsum(inside, dtype=np.int64)
    before = running[starts] - 1
    sizes = np.diff(np.append(before, running[-1]))
    ends = starts + sizes
    kept = data[inside]
    place = np.arange(len(kept), dtype=np.int64) - np.repeat(before, sizes)
    table = powers(0x9E3779B97F4A7C15 | 1, int(sizes.max()) + 1)
    with np.errstate(over="ignore"):
        values = (kept.astype(np.uint64) + U(1)) * table[place]
        hashes = mix64(np.add.reduceat(values, before) + sizes.astype(np.uint64))
    texts = np.searchsorted(offsets[1:] - base, starts, side="right").astype(np.int64)
    return starts, ends, hashes, texts


def shingle_hashes(words: np.ndarray, texts: np.ndarray, n_texts: int, width: int = 5):
    """Hashes of runs of `width` words, text by text; a shorter text with words is one shingle.

    Returns (hashes in order, bounds of each text in them).
    """
    counts = np.bincount(texts, minlength=n_texts).astype(np.int64)
    first = np.concatenate([[0], np.cumsum(counts)])
    sizes = np.where(counts >= width, counts - width + 1, np.minimum(counts, 1))
    bounds = np.concatenate([[0], np.cumsum(sizes)])
    total = int(bounds[-1])
    owner = np.repeat(np.arange(n_texts), sizes)
    begin = np.arange(total) - np.repeat(bounds[:-1], sizes) + np.repeat(first[:-1], sizes)
    out = np.zeros(total, dtype=np.uint64)
    left = np.repeat(counts, sizes)
    with np.errstate(over="ignore"):
        for k in range(width):
            here = np.minimum(begin + k, max(len(words) - 1, 0))
            part = np.where(k < left, words[here] if len(words) else U(0), U(0))
            out = out * U(0xD6E8FEB86659FD93) + part
    return mix64(out + np.minimum(left, width).astype(np.uint64)), bounds, owner


def arrow_text(column):
    """Bytes and bounds of an Arrow string column (nulls are empty)."""
    import pyarrow as pa
    import pyarrow.compute as pc

    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column.cast(pa.large_string()), "")
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    _, off, data = column.buffers()
    offsets = np.frombuffer(off, dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    buffer = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, dtype=np.uint8)
    return buffer, offsets


def slices(batch, max_bytes: int = 1 << 20, column: str = "text"):
    """Parts of a record batch whose texts stay near max_bytes, so a worker's memory is bounded."""
    _, offsets = arrow_text(batch.column(column))
    start, n = 0, batch.num_rows
    while start < n:
        end = int(np.searchsorted(offsets, offsets[start] + max_bytes, side="right")) - 1
        end = min(max(end, start + 1), n)
        yield batch.slice(start, end - start)
        start = end
