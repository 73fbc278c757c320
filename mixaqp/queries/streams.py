"""Streams of several micro-batches, run to their end and compared with batch SQL."""
from __future__ import annotations

from dataclasses import replace

from pyspark.sql import functions as F

from ..models.training import TrainConfig, fit_models
from ..models.mdn import NetConfig
from ..plans.template import TEMPLATES
from ..sources.tables import view
from ..streaming import inserts as I
from .base import query

HOUR = "CAST(floor(epoch_us(ts) / 3600000000) AS BIGINT)"


@query("stream_ft", "SELECT event_type, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY event_type")
def stream_ft(spark, sf_dir):
    out = I.run_to_end(I.stream_ft(I.event_stream(spark, sf_dir), ["event_type"]), "update")
    return I.latest(out, ["event_type"], ["n"])


def _hours(w):
    return (F.unix_micros(w) / 3_600_000_000).cast("bigint")


@query("stream_tumbling", f"SELECT {HOUR} AS hour, event_type, CAST(count(*) AS BIGINT) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL")
def stream_tumbling(spark, sf_dir):
    """Update mode, so that the last open windows count as well."""
    out = I.run_to_end(I.windowed(I.event_stream(spark, sf_dir), "1 hour"), "update")
    got = I.latest(out.withColumn("hour", _hours(F.col("w.start"))), ["hour", "event_type"], ["n", "total"])
    return got.select("hour", "event_type", "n", F.round("total", 4).alias("total"))


@query("stream_sliding", "SELECT quarter, event_type, CAST(count(*) AS BIGINT) AS n FROM (SELECT CAST(floor(epoch_us(ts) / 900000000) AS BIGINT) - k AS quarter, event_type FROM events, range(0, 4) r(k)) e GROUP BY ALL")
def stream_sliding(spark, sf_dir):
    out = I.run_to_end(I.windowed(I.event_stream(spark, sf_dir), "1 hour", "15 minutes"), "update")
    got = out.withColumn("quarter", (F.unix_micros("w.start") / 900_000_000).cast("bigint"))
    return I.latest(got, ["quarter", "event_type"], ["n"])


@query("stream_session", """WITH g AS (SELECT user_id, ts, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) < 1800000000 THEN 0 ELSE 1 END AS fresh FROM events),
s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g)
SELECT user_id, CAST(epoch_us(min(ts)) AS BIGINT) AS start_us, CAST(count(*) AS BIGINT) AS n FROM s GROUP BY user_id, k""")
def stream_session(spark, sf_dir):
    """Sessions close when the watermark passes; complete mode shows the open ones too."""
    out = I.run_to_end(I.sessions(I.event_stream(spark, sf_dir), "30 minutes"), "complete")
    last = out.agg(F.max("batch_id").alias("last"))
    return out.join(F.broadcast(last), F.col("batch_id") == F.col("last")).select("user_id", F.unix_micros("w.start").alias("start_us"), "n")


_CHUNKED = f"""z AS (SELECT *, epoch_us(ts) AS us, min(epoch_us(ts)) OVER () AS first, max(epoch_us(ts)) OVER () AS last FROM events),
c AS (SELECT *, (us - first) * {I.CHUNKS} // (last - first + 1) AS own FROM z),
k AS (SELECT *, CASE WHEN own = 0 AND event_id % {I.LATE} = 0 THEN {I.CHUNKS - 1} ELSE own END AS chunk FROM c),
w AS (SELECT chunk, max(us) AS top FROM k GROUP BY chunk),
m AS (SELECT k.*, (SELECT max(top) FROM w WHERE w.chunk < k.chunk) - 7200000000 AS mark, (SELECT max(top) FROM w WHERE w.chunk < k.chunk - 1) - 7200000000 AS old_mark, (us // 3600000000 + 1) * 3600000000 AS ends FROM k)"""


@query("stream_late", f"WITH {_CHUNKED} SELECT late, event_type, CAST(count(*) AS BIGINT) AS n FROM (SELECT event_type, coalesce(ends <= mark, FALSE) AS late FROM m) l GROUP BY late, event_type")
def stream_late(spark, sf_dir):
    """Rows whose window had closed when they came, beside the others."""
    out = I.split_late(I.event_stream(spark, sf_dir, late=True), "1 hour", 2)
    return out.groupBy("late", "event_type").agg(F.count(F.lit(1)).alias("n"))


@query("stream_watermark", f"WITH {_CHUNKED} SELECT event_type, CAST(us // 3600000000 AS BIGINT) AS hour, CAST(count(*) AS BIGINT) AS n FROM m WHERE ends > coalesce(old_mark, 0) GROUP BY ALL")
def stream_watermark(spark, sf_dir):
    """Windows without the rows that the watermark holds too late; it lags a batch behind."""
    out = I.run_to_end(I.windowed(I.event_stream(spark, sf_dir, late=True), "1 hour"), "update")
    return I.latest(out.withColumn("hour", _hours(F.col("w.start"))), ["hour", "event_type"], ["n"])


@query("stream_closed", f"SELECT CAST(count(*) AS BIGINT) AS closed, TRUE AS whole FROM (SELECT DISTINCT {HOUR} AS hour, event_type FROM events) h WHERE (hour + 1) * 3600000000 <= (SELECT max(epoch_us(ts)) FROM events) - 7200000000")
def stream_closed(spark, sf_dir):
    """Append mode: each window once, when the watermark has passed its end, and with all its rows."""
    out = I.run_to_end(I.windowed(I.event_stream(spark, sf_dir), "1 hour"), "append").withColumn("hour", _hours(F.col("w.start")))
    truth = view(spark, sf_dir, "events").groupBy(_hours(F.col("ts").cast("timestamp")).alias("hour"), "event_type").agg(F.count(F.lit(1)).alias("all"))
    return out.join(truth, ["hour", "event_type"]).agg(F.count(F.lit(1)).alias("closed"), F.min(F.col("n") == F.col("all")).alias("whole"))


@query("stream_dedup", "SELECT CAST(count(DISTINCT event_id) AS BIGINT) AS n FROM events")
def stream_dedup(spark, sf_dir):
    """Every row twice, once kept."""
    e = I.event_stream(spark, sf_dir)
    twice = e.withColumn("copy", F.explode(F.array(F.lit(0), F.lit(1)))).withWatermark("ts", "2 hours").dropDuplicatesWithinWatermark(["event_id"])
    return I.run_to_end(twice).agg(F.count(F.lit(1)).alias("n"))


@query("stream_static_join", "SELECT event_type, CAST(max(n) AS BIGINT) AS known, CAST(count(*) AS BIGINT) AS n FROM events JOIN (SELECT event_type, count(*) AS n FROM events GROUP BY event_type) f USING (event_type) GROUP BY event_type")
def stream_static_join(spark, sf_dir):
    """A stream against a static frequency table."""
    ft = view(spark, sf_dir, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("known"))
    out = I.run_to_end(I.event_stream(spark, sf_dir).join(ft, "event_type").select("event_type", "known"))
    return out.groupBy("event_type").agg(F.max("known").alias("known"), F.count(F.lit(1)).alias("n"))


@query("stream_finetune", f"SELECT event_type, CAST(count(*) AS DOUBLE) AS n, CAST({I.CHUNKS} AS INTEGER) AS version FROM events GROUP BY event_type")
def stream_finetune(spark, sf_dir):
    """Every micro-batch makes a version of a model of T06; the last one's frequencies are the table's."""
    t = TEMPLATES["T06"]
    base = view(spark, sf_dir, "events").where("event_id % 10 < 9")
    tuner = I.FineTuner(fit_models(base, t, TrainConfig(sample=5000, encoder="ordinal", ft="exact", net=NetConfig(epochs=3))))
    stream = I.event_stream(spark, sf_dir).where("event_id % 10 = 9").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    from ..functions.columns import hour_offset
    from ..sources.lineage import shared_folder
    from ..sources.tables import BASE_HOUR
    import uuid

    rows = stream.withColumns({"event_hour": hour_offset(F.col("ts"), BASE_HOUR), "row_key": F.col("event_id").cast("string")})
    q = rows.writeStream.foreachBatch(tuner).option("checkpointLocation", f"{shared_folder(spark)}/tune-{uuid.uuid4().hex}").trigger(availableNow=True).start()
    q.awaitTermination()
    return tuner.model.ft.select("event_type", "n", F.lit(tuner.model.version).alias("version"))


@query("stream_stateful_drift", "SELECT event_type, CAST(count(*) AS BIGINT) AS n, round(avg(value), 6) AS mean FROM events GROUP BY event_type")
def stream_stateful_drift(spark, sf_dir):
    """Running moments per type in the state store; the last state equals the batch's."""
    key, rocks = "spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
    before = spark.conf.get(key, None)
    spark.conf.set(key, rocks)
    try:
        out = I.run_to_end(I.drift_flags(I.event_stream(spark, sf_dir).select("event_type", "value")), "update")
    finally:
        spark.conf.set(key, before) if before else spark.conf.unset(key)
    return out.groupBy("event_type").agg(F.max("n").alias("n"), F.round(F.max_by("mean", "n"), 6).alias("mean"))
