"""The arrays of the experiments, built from the given tables, and generated ones."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cellweave.functions.encode import code, day_index, dictionary, month_index
from cellweave.sources.tables import events, load_table
from cellweave.tensor import SparseTensor, TensorSpec

EVENT_TYPES = ["click", "error", "purchase", "signup", "view"]  # by alphabet; replaced by the table's own where given
ROLES = ["assistant", "system", "user"]
FLAGS = ["A", "N", "R"]
PRIMES = (7919, 104729, 1299709, 15485863, 32452843)


def _extent(df: DataFrame, col: str) -> int:
    return (df.agg(F.max(col)).first()[0] or 0) + 1


def purchases(spark: SparkSession, folder: str) -> DataFrame:
    line = load_table(spark, folder, "lineitem", ["l_orderkey", "l_partkey", "l_suppkey", "l_quantity", "l_returnflag"])
    orders = load_table(spark, folder, "orders", ["o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority"])
    return line.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))


def sized(spark: SparkSession, folder: str, *keys: tuple[str, str]) -> tuple[int, ...]:
    """Extents from the dimension tables: largest key + 1."""
    return tuple(_extent(load_table(spark, folder, t, [c]), c) for t, c in keys)


CUSTOMER, PART, SUPPLIER = ("customer", "c_custkey"), ("part", "p_partkey"), ("supplier", "s_suppkey")
DAYS = 2405  # from 1995-01-01 to the last order date
MONTHS = 80


def purchase3(spark: SparkSession, folder: str) -> SparseTensor:
    """customer, part, supplier: quantity bought."""
    rows = purchases(spark, folder)
    return SparseTensor.build(rows, {"customer": F.col("o_custkey"), "part": F.col("l_partkey"), "supplier": F.col("l_suppkey")}, F.col("l_quantity"), extents=sized(spark, folder, CUSTOMER, PART, SUPPLIER))


def purchase4(spark: SparkSession, folder: str) -> SparseTensor:
    """The same with the day."""
    rows = purchases(spark, folder)
    modes = {"customer": F.col("o_custkey"), "part": F.col("l_partkey"), "supplier": F.col("l_suppkey"), "day": day_index(F.col("o_orderdate"))}
    return SparseTensor.build(rows, modes, F.col("l_quantity"), extents=(*sized(spark, folder, CUSTOMER, PART, SUPPLIER), DAYS))


def star5(spark: SparkSession, folder: str) -> SparseTensor:
    """nation, part, supplier, month, return flag: quantity."""
    customer = load_table(spark, folder, "customer", ["c_custkey", "c_nationkey"])
    rows = purchases(spark, folder).join(customer, F.col("o_custkey") == F.col("c_custkey"))
    modes = {"nation": F.col("c_nationkey"), "part": F.col("l_partkey"), "supplier": F.col("l_suppkey"), "month": month_index(F.col("o_orderdate")), "flag": code(F.col("l_returnflag"), FLAGS)}
    return SparseTensor.build(rows, modes, F.col("l_quantity"), extents=(25, *sized(spark, folder, PART, SUPPLIER), MONTHS, 3))


def brand3(spark: SparkSession, folder: str) -> SparseTensor:
    """nation, brand, priority: quantity; dense."""
    customer = load_table(spark, folder, "customer", ["c_custkey", "c_nationkey"])
    part = load_table(spark, folder, "part", ["p_partkey", "p_brand"])
    rows = purchases(spark, folder).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(part, F.col("l_partkey") == F.col("p_partkey"))
    modes = {"nation": F.col("c_nationkey"), "brand": F.regexp_extract("p_brand", r"(\d+)$", 1).cast("bigint") - 1, "priority": F.substring("o_orderpriority", 1, 1).cast("bigint") - 1}
    return SparseTensor.build(rows, modes, F.col("l_quantity"), extents=(25, 25, 5))


def event_types(ev: DataFrame) -> list[str]:
    """The types in order; a type is a category, of which there are few."""
    return [r[0] for r in ev.select("event_type").where("event_type is not null").distinct().orderBy("event_type").limit(1000).collect()]


def events4(spark: SparkSession, folder: str) -> SparseTensor:
    """user, event type, day, key of the properties: how many."""
    ev = events(spark, folder)
    types = event_types(ev)
    modes = {"user": F.col("user_id"), "type": code(F.col("event_type"), types), "day": day_index(F.col("ts"), "2024-01-01"), "k": F.get_json_object("props", "$.k").cast("bigint")}
    return SparseTensor.build(ev, modes, F.lit(1.0), extents=(_extent(ev, "user_id"), len(types), 30, 100))


def words_in_order(spark: SparkSession, folder: str) -> DataFrame:
    """doc_id, at, w1, w2, w3: three words that follow each other, apart by single spaces."""
    docs = load_table(spark, folder, "documents", ["doc_id", "text"])
    w = F.split("text", " ")
    triple = F.transform(F.sequence(F.lit(1), F.greatest(F.size("w") - 2, F.lit(1))), lambda i: F.struct(i.alias("at"), F.slice("w", i, 3).alias("s")))
    return docs.select("doc_id", w.alias("w")).where(F.size("w") > 2).select("doc_id", F.explode(triple).alias("t")).select("doc_id", "t.at", F.col("t.s")[0].alias("w1"), F.col("t.s")[1].alias("w2"), F.col("t.s")[2].alias("w3"))


def word_dictionary(spark: SparkSession, folder: str) -> DataFrame:
    docs = load_table(spark, folder, "documents", ["text"])
    return dictionary(docs.select(F.explode(F.split("text", " ")).alias("word")), "word")


def trigram3(spark: SparkSession, folder: str) -> SparseTensor:
    """Words w1, w2, w3 in a row: how often. Counted as strings first, so each distinct triple is encoded once."""
    counted = words_in_order(spark, folder).groupBy("w1", "w2", "w3").agg(F.count("*").alias("n"))
    words = word_dictionary(spark, folder)
    n = words.count()
    for k in (1, 2, 3):
        counted = counted.join(words.select(F.col("value").alias(f"w{k}"), F.col("idx").alias(f"i{k}")), f"w{k}").drop(f"w{k}")
    return SparseTensor.build(counted, {"w1": F.col("i1"), "w2": F.col("i2"), "w3": F.col("i3")}, F.col("n"), on_duplicate="keep", extents=(n, n, n))


def tokens(spark: SparkSession, folder: str) -> DataFrame:
    docs = load_table(spark, folder, "documents", ["text", "lang", "source"])
    return docs.select("source", "lang", F.explode(F.split(F.lower("text"), "[^a-z]+")).alias("token")).where("token <> ''")


def token3(spark: SparkSession, folder: str) -> SparseTensor:
    """source, language, token: how often. Two tiny modes and a large one."""
    rows = tokens(spark, folder).groupBy("source", "lang", "token").agg(F.count("*").alias("n"))
    dicts = {c: dictionary(rows, c) for c in ("source", "lang", "token")}
    for c, d in dicts.items():
        rows = rows.join(d.select(F.col("value").alias(c), F.col("idx").alias(f"_{c}")), c)
    return SparseTensor.build(rows, {c: F.col(f"_{c}") for c in dicts}, F.col("n"), on_duplicate="keep", extents=tuple(d.count() for d in dicts.values()))


def embed3(spark: SparkSession, folder: str) -> SparseTensor:
    """vector, dimension, label: the element."""
    rows = load_table(spark, folder, "embeddings").select("vec_id", "label", F.posexplode("embedding").alias("dim", "e"))
    return SparseTensor.build(rows, {"vector": F.col("vec_id"), "dimension": F.col("dim"), "label": F.col("label")}, F.col("e").cast("double"), extents=(*sized(spark, folder, ("embeddings", "vec_id")), 64, 10))


def dialog3(spark: SparkSession, folder: str) -> SparseTensor:
    """conversation, role, turn: characters said."""
    rows = load_table(spark, folder, "conversations", ["conv_id", "turn", "role", "text"])
    return SparseTensor.build(rows, {"conversation": F.col("conv_id"), "role": code(F.col("role"), ROLES), "turn": F.col("turn")}, F.char_length("text"))


def page3(spark: SparkSession, folder: str) -> SparseTensor:
    """host, depth of the path, size class of the page: how many."""
    pages = load_table(spark, folder, "pages", ["url", "html"])
    host = F.regexp_extract("url", "^[a-z]+://([^/]*)", 1)
    depth = F.size(F.split(F.regexp_replace("url", "^[a-z]+://[^/]*/?", ""), "/"))
    rows = pages.where("url is not null and html is not null").select(host.alias("host"), depth.alias("depth"), F.floor(F.char_length("html") / 1000).alias("size"))
    hosts = dictionary(rows, "host")
    return SparseTensor.build(rows.join(hosts.withColumnRenamed("value", "host"), "host"), {"host": F.col("idx"), "depth": F.col("depth"), "size": F.col("size")}, F.lit(1.0))


def scattered(key: str, k: int, extent: int, seed: int = 1) -> Column:
    """A place in mode k by a linear rule that SQL can repeat."""
    return F.pmod(F.expr(f"{key} * {PRIMES[k]}L + ({key} div {k + 2}L) * 31L + {seed * (k + 1)}L"), F.lit(extent).cast("bigint"))


def synthetic(spark: SparkSession, extents: tuple[int, ...], nnz: int, seed: int = 1, hash_based: bool = False) -> SparseTensor:
    """A random array: `nnz` draws, equal cells summed. Either by hashes, or by a linear rule that SQL can repeat."""
    t = spark.range(nnz)
    if hash_based:
        index = lambda k: F.pmod(F.xxhash64(F.lit(seed), F.lit(k), "id"), F.lit(extents[k]))
    else:
        index = lambda k: scattered("id", k, extents[k], seed)
    return SparseTensor.build(t, {f"mode{k}": index(k) for k in range(len(extents))}, F.pmod(F.col("id"), F.lit(9)) + 1, extents=tuple(extents))


def synth3(spark: SparkSession, folder: str) -> SparseTensor:
    """Quantities scattered as at random: order, part and supplier each go to a place by the linear rule of `synthetic`."""
    rows = load_table(spark, folder, "lineitem", ["l_orderkey", "l_partkey", "l_suppkey", "l_quantity"])
    extents = (500, 400, 300)
    modes = {f"mode{k}": scattered(c, k, extents[k]) for k, c in enumerate(("l_orderkey", "l_partkey", "l_suppkey"))}
    return SparseTensor.build(rows, modes, F.col("l_quantity"), extents=extents)


def planted(spark: SparkSession, extents: tuple[int, ...] = (12, 10, 8)) -> SparseTensor:
    """All cells of a model of rank 2 with small whole numbers, for accuracy."""
    df = spark.range(extents[0]).withColumnRenamed("id", "i0")
    for k, e in enumerate(extents[1:], 1):
        df = df.withColumn(f"i{k}", F.explode(F.sequence(F.lit(0), F.lit(e - 1)))).withColumn(f"i{k}", F.col(f"i{k}").cast("bigint"))
    one = two = F.lit(1.0)
    for k in range(len(extents)):
        g, z = k + 1, F.col(f"i{k}")
        one = one * (F.pmod(z * 2 + g, F.lit(5)) + 1)
        two = two * (F.pmod(z * 3 + 2 * g + 1, F.lit(7)) + 1)
    return SparseTensor.build(df, {f"mode{k}": F.col(f"i{k}") for k in range(len(extents))}, one + two, on_duplicate="keep", extents=tuple(extents))


BUILDERS = {"purchase3": purchase3, "trigram3": trigram3, "synth3": synth3, "brand3": brand3, "token3": token3, "embed3": embed3, "dialog3": dialog3, "page3": page3, "purchase4": purchase4, "events4": events4, "star5": star5}
