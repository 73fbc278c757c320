"""Insert streams: a stream's frequency table, fine-tuning per micro-batch, windows, late
rows, duplicates and a stateful drift flag.

Queries that end read all available files, write through foreachBatch or the memory of
small aggregates to the shared folder, and hand back a batch frame.
"""
from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor
from pyspark.sql.types import BooleanType, DoubleType, LongType, StructField, StructType

from ..plans import updates as U
from ..sources.lineage import shared_folder
from ..sources.tables import SCHEMAS, table


CHUNKS, LATE = 4, 50  # files of a staged stream; one in LATE events of the first comes with the last
_STAGED: dict = {}


def staged(spark: SparkSession, sf_dir: str, late: bool = False) -> str:
    """``events`` as files in the order of their time, a folder that a file stream takes one file at
    a time. With ``late``, some events of the first file come only with the last one."""
    key = (spark.sparkContext.applicationId, sf_dir, late)
    if key not in _STAGED:
        base = f"{shared_folder(spark)}/events-{uuid.uuid4().hex}"
        us = F.unix_micros(F.col("ts").cast("timestamp"))
        e = table(spark, sf_dir, "events").withColumn("us", us)
        first, last = e.agg(F.min("us"), F.max("us")).first()
        e = e.withColumn("chunk", F.expr(f"(us - {first}) * {CHUNKS} div ({last} - {first} + 1)"))
        if late:
            e = e.withColumn("chunk", F.when((F.col("chunk") == 0) & (F.col("event_id") % LATE == 0), CHUNKS - 1).otherwise(F.col("chunk")))
        for k in range(CHUNKS):  # one after the other: a file stream goes by their times
            e.where(F.col("chunk") == k).drop("us", "chunk").coalesce(1).write.parquet(f"{base}/part{k}")
        _STAGED[key] = base
    return _STAGED[key]


def event_stream(spark: SparkSession, sf_dir: str, late: bool = False) -> DataFrame:
    """``events`` as a file stream of several micro-batches; ts as a timestamp, which watermarks need."""
    df = spark.readStream.schema(SCHEMAS["events"]).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(staged(spark, sf_dir, late))
    return df.withColumn("ts", F.col("ts").cast("timestamp"))


def split_late(stream: DataFrame, length: str, hours: int) -> DataFrame:
    """All rows with ``late``: whether their window had ended ``hours`` before the latest row of the
    batches before theirs. Late rows are kept beside the others instead of lost; a replayed
    batch reads what earlier ones stored and overwrites its own folder."""
    spark = stream.sparkSession
    base = f"{shared_folder(spark)}/split-{uuid.uuid4().hex}"
    schema = StructType(stream.schema.fields + [StructField("late", BooleanType())])

    def store(df: DataFrame, batch_id: int) -> None:
        before = [f"{base}/out/b={k}" for k in range(batch_id)]
        seen = spark.read.schema(schema).parquet(*before).agg(F.max("ts")).first()[0] if before else None
        mark = F.lit(seen).cast("timestamp") - F.make_dt_interval(hours=F.lit(hours))
        late = F.coalesce(F.window("ts", length)["end"] <= mark, F.lit(False)) if seen is not None else F.lit(False)
        df.withColumn("late", late).write.mode("overwrite").parquet(f"{base}/out/b={batch_id}")

    stream.writeStream.foreachBatch(store).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(schema).parquet(f"{base}/out/b=*")


def run_to_end(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All available input, each micro-batch stored under the shared folder with its id; a
    replayed batch overwrites its own folder. ``complete`` and ``update`` keep the last
    row of a key by the highest batch id: see ``latest``."""
    spark = stream.sparkSession
    base = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"

    def store(df: DataFrame, batch_id: int) -> None:
        df.withColumn("batch_id", F.lit(batch_id)).write.mode("overwrite").parquet(f"{base}/out/b={batch_id}")

    q = stream.writeStream.outputMode(mode).foreachBatch(store).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(StructType(stream.schema.fields + [StructField("batch_id", LongType())])).parquet(f"{base}/out/b=*")


def latest(rows: DataFrame, keys: list[str], values: list[str]) -> DataFrame:
    """The last state of each key in update mode."""
    return rows.groupBy(*keys).agg(*[F.max_by(v, "batch_id").alias(v) for v in values])


def windowed(events: DataFrame, length: str, slide: str | None = None, delay: str = "2 hours") -> DataFrame:
    """Rows and sum of value per window and type; rows later than the watermark are left out."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return events.withWatermark("ts", delay).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))


def sessions(events: DataFrame, gap: str, delay: str = "2 hours") -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))


def stream_ft(events: DataFrame, keys: list[str]) -> DataFrame:
    """The frequency table of a stream, to be run in update mode."""
    return events.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"))


class FineTuner:
    """foreachBatch sink that keeps a model set up to date. A batch that was taken before is
    skipped, so a replay after a failure changes nothing: with a store each version is saved
    with its batch, and a new process goes on from there; without one, memory lasts as long
    as the process. Spark replays only the last batch, hence the highest id tells."""

    def __init__(self, model, method: str = "scaled", store=None, stream: str = "inserts"):
        self.method, self.store, self.stream = method, store, stream
        self.model, self.last = model, None
        if store is not None:
            self.model, self.last = store.load(model.name) or model, store.last_batch(model.name, stream)

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        if self.last is not None and batch_id <= self.last:
            return
        self.model = U.insert(self.model, batch, self.method)
        if self.store is not None:
            self.store.save(self.model, self.stream, batch_id)
        self.last = batch_id


class DriftState(StatefulProcessor):
    """Per key: running count, mean and M2, and whether a batch's mean is off by over
    three standard errors."""

    def init(self, handle) -> None:
        state = StructType([StructField("n", LongType()), StructField("mean", DoubleType()), StructField("m2", DoubleType())])
        self.state = handle.getValueState("moments", state)

    def handleInputRows(self, key, rows, timer_values):
        n, mean, m2 = self.state.get() if self.state.exists() else (0, 0.0, 0.0)
        for frame in rows:
            v = frame["value"].dropna()
            if not len(v):
                continue
            k, m = len(v), float(v.mean())
            s2 = float(((v - m) ** 2).sum())
            error = ((m2 / n) / k) ** 0.5 if n else 0.0
            drift = bool(n and error > 0 and abs(m - mean) > 3 * error)
            total = n + k
            m2 += s2 + (m - mean) ** 2 * n * k / total
            mean += (m - mean) * k / total
            n = total
            yield pd.DataFrame({"event_type": [key[0]], "n": [n], "mean": [mean], "drift": [drift]})
        self.state.update((n, mean, m2))

    def close(self) -> None:
        pass


DRIFT = "event_type string, n long, mean double, drift boolean"


def drift_flags(events: DataFrame) -> DataFrame:
    """Needs the RocksDB state store (``spark.sql.streaming.stateStore.providerClass``)."""
    return events.groupBy("event_type").transformWithStateInPandas(DriftState(), DRIFT, "Update", "None")
