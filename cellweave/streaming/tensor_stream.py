"""Arrays from event streams: windows become a mode, late rows are dropped, and sums are kept up to date."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cellweave.functions.encode import code, day_index
from cellweave.functions.kernels import rank_of
from cellweave.operators.als import cp_als
from cellweave.operators.model import CPModel
from cellweave.storage import exists, new_path, remove
from cellweave.tensor import SparseTensor, TensorSpec

EVENT_SCHEMA = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def event_stream(spark: SparkSession, folder: str, files_per_batch: int = 1, schema: str = EVENT_SCHEMA) -> DataFrame:
    """A stream of the Parquet files of a folder; the event time is cast to a zoned timestamp, as watermarks need."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def cells_of(ev: DataFrame, types: list[str], origin: str = "2024-01-01") -> DataFrame:
    """i0 user, i1 type, i2 day, x count: an aggregate that runs alike on a table and on a stream."""
    return ev.groupBy(F.col("user_id").alias("i0"), code(F.col("event_type"), types).cast("bigint").alias("i1"), day_index(F.col("ts"), origin).alias("i2")).agg(F.count("*").cast("double").alias("x"))


def window_tensor(ev: DataFrame, length: str = "1 day", slide: str | None = None, watermark: str | None = "1 hour") -> DataFrame:
    """user_id, event_type, start of the window, x and total: counts and values by tumbling or sliding window."""
    timed = ev.withWatermark("ts", watermark) if watermark else ev
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return timed.groupBy("user_id", "event_type", w.alias("w")).agg(F.count("*").cast("double").alias("x"), F.sum("value").alias("total")).select("user_id", "event_type", F.col("w.start").alias("start"), "x", "total")


def session_tensor(ev: DataFrame, gap: str = "30 minutes", watermark: str | None = None) -> DataFrame:
    """user_id, start and end of a session, x: events in it."""
    timed = ev.withWatermark("ts", watermark) if watermark else ev
    return timed.groupBy("user_id", F.session_window("ts", gap).alias("s")).agg(F.count("*").cast("double").alias("x")).select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "x")


def stream_mttkrp(ev: DataFrame, factors: list[DataFrame], types: list[str], mode: int = 0) -> DataFrame:
    """A running MTTKRP of the streamed counts for fixed factors: it is linear in the cells, so every event adds its own term. Factors are static tables."""
    df = ev.select(F.col("user_id").alias("i0"), code(F.col("event_type"), types).cast("bigint").alias("i1"), day_index(F.col("ts"), "2024-01-01").alias("i2"), F.lit(1.0).alias("x"))
    rank = rank_of(factors[1 if mode == 0 else 0])
    terms = [F.col("x")] * rank
    for m in range(3):
        if m != mode:
            df = df.join(factors[m].select(F.col("idx").alias(f"i{m}"), *[F.col(f"a{r}").alias(f"b{m}_{r}") for r in range(rank)]), f"i{m}")
            terms = [t * F.col(f"b{m}_{r}") for r, t in enumerate(terms)]
    return df.groupBy(F.col(f"i{mode}").alias("idx")).agg(*[F.sum(t).alias(f"m{r}") for r, t in enumerate(terms)])


def run_to_table(stream: DataFrame, path: str, checkpoint: str, mode: str = "complete") -> DataFrame:
    """Runs a stream over what is there and returns its result. Each batch's rows are written as Parquet below path by the executors, the
    latest replacing the ones before; the driver holds none of them."""
    spark = stream.sparkSession
    written: list[str] = []

    def write(rows: DataFrame, batch_id: int) -> None:
        to = f"{path}/batch-{batch_id}"
        rows.write.mode("overwrite").parquet(to)
        for old in written[:]:
            if old != to:
                remove(spark, old)
                written.remove(old)
        written.append(to) if to not in written else None

    q = stream.writeStream.foreachBatch(write).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(written[-1]) if written else spark.createDataFrame([], stream.schema)


def run_to_parquet(stream: DataFrame, path: str, checkpoint: str) -> DataFrame:
    """Appends closed windows to Parquet, exactly once."""
    q = stream.writeStream.format("parquet").outputMode("append").option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(path)


class WarmStartALS:
    """Decomposes the array seen so far at each batch, from the factors of the batch before; new indices start as init says.

    The array, the model and its fit are written by batch below `folder`, those of the batch before are read back, and stay until the batch after, as this one may be run again. So
    plans do not grow, a batch that is run again replaces its own files, and another driver goes on where the last one stopped.
    """

    def __init__(self, spec: TensorSpec, rank: int, sweeps: int = 2, method: str = "auto", folder: str | None = None):
        self.spec, self.rank, self.sweeps, self.method, self.folder = spec, rank, sweeps, method, folder
        self.spark: SparkSession | None = None

    def _at(self, batch_id: int) -> str:
        return f"{self.folder}/batch={batch_id}"

    def _ready(self, spark: SparkSession) -> None:
        self.spark = spark
        self.folder = self.folder or new_path(spark, "warm-start")

    def before(self, batch_id: int | None = None) -> int | None:
        """The last batch that is kept, of those before batch_id."""
        done = self.fits_frame()
        if done is None:
            return None
        return done.where(F.lit(True) if batch_id is None else F.col("batch") < batch_id).agg(F.max("batch")).first()[0]

    def fits_frame(self) -> DataFrame | None:
        """batch and fit of each batch that had cells."""
        if self.folder is None or not exists(self.spark, f"{self.folder}/fits"):
            return None
        return self.spark.read.schema("fit double, batch bigint").option("basePath", f"{self.folder}/fits").parquet(f"{self.folder}/fits")

    @property
    def fits(self) -> list[float]:
        done = self.fits_frame()
        return [] if done is None else [r["fit"] for r in done.orderBy("batch").collect()]

    @property
    def seen(self) -> SparseTensor | None:
        last = self.before()
        return None if last is None else SparseTensor(self.spark.read.parquet(f"{self._at(last)}/cells"), self.spec)

    @property
    def model(self) -> CPModel | None:
        last = self.before()
        return None if last is None else CPModel.load(self.spark, f"{self._at(last)}/model")

    def __call__(self, cells: DataFrame, batch_id: int) -> None:
        from cellweave.operators.als import initial_factors

        self._ready(cells.sparkSession)
        part = SparseTensor(cells.select(*self.spec.index_cols, "x"), self.spec).coalesced()
        last, here = self.before(batch_id), self._at(batch_id)
        if last is not None:
            part = SparseTensor(self.spark.read.parquet(f"{self._at(last)}/cells"), self.spec).add(part)
        part.df.write.mode("overwrite").parquet(f"{here}/cells")
        seen = SparseTensor(self.spark.read.parquet(f"{here}/cells"), self.spec)
        if seen.df.isEmpty():
            return
        start = initial_factors(seen, self.rank)
        if last is not None:
            known = CPModel.load(self.spark, f"{self._at(last)}/model").factors
            start = [new.join(old.select("idx", *[F.col(f"a{r}").alias(f"o{r}") for r in range(self.rank)]), "idx", "left").select("idx", *[F.coalesce(f"o{r}", f"a{r}").alias(f"a{r}") for r in range(self.rank)]) for new, old in zip(start, known)]
        model = cp_als(seen, self.rank, max_iter=self.sweeps, method=self.method, factors=start, cache="none")
        model.save(f"{here}/model")
        self.spark.createDataFrame([(float(model.fit),)], "fit double").coalesce(1).write.mode("overwrite").parquet(f"{self.folder}/fits/batch={batch_id}")
        older = None if last is None else self.before(last)
        if older is not None:
            remove(self.spark, self._at(older))


def warm_start(stream_cells: DataFrame, als: WarmStartALS, checkpoint: str) -> WarmStartALS:
    """Runs `als` on each micro-batch of a stream of cells."""
    q = stream_cells.writeStream.foreachBatch(als).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return als
