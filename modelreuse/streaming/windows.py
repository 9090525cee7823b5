"""Streams: closed windows and sessions become stored models; moments add up over batches."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import coreset
from ..sources.scratch import dropped, folder, stored

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files: int | None = None) -> DataFrame:
    """A file stream over a folder, ``files`` of them a batch; event time is a UTC timestamp, as watermarks need one."""
    reader = spark.readStream.schema(SCHEMA)
    return (reader.option("maxFilesPerTrigger", files) if files else reader).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def day_models(events: DataFrame, late: str = "1 day", width: str = "1 day", slide: str | None = None) -> DataFrame:
    """Sufficient statistics of ln(1 + value) per window and type: a one-dimensional Gaussian each, once the window closes."""
    v = F.log1p("value")
    if events.isStreaming:
        events = events.withWatermark("ts", late)
    at = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.groupBy(at.alias("w"), "event_type").agg(F.count("*").alias("n"), F.avg(v).alias("mu"), F.var_pop(v).alias("var")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "event_type", "n", "mu", "var")


def run_into(stream: DataFrame, name: str, checkpoint: str) -> DataFrame:
    """Drive a bounded stream to its end into a memory table."""
    q = stream.writeStream.outputMode("append").format("memory").queryName(name).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.table(name)


def rolling_mean(state: dict | None, batch: DataFrame) -> dict:
    """State of an incremental Gaussian, for foreachBatch: counts, means and squares add up, so batches merge exactly."""
    r = batch.agg(F.count("*").alias("n"), F.sum(F.log1p("value")).alias("s"), F.sum(F.log1p("value") ** 2).alias("q")).first()
    old = state or {"n": 0, "s": 0.0, "q": 0.0}
    return {"n": old["n"] + r["n"], "s": old["s"] + (r["s"] or 0.0), "q": old["q"] + (r["q"] or 0.0)}


def running_moments(stream: DataFrame, checkpoint: str) -> dict:
    """The state of ``rolling_mean`` after a bounded stream, batch by batch."""
    state: list[dict] = [{"n": 0, "s": 0.0, "q": 0.0}]

    def step(batch: DataFrame, _: int) -> None:
        state[0] = rolling_mean(state[0], batch)

    q = stream.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return state[0]


def sessions(events: DataFrame, key: str = "user_id", gap: str = "1 hour", late: str = "1 day") -> DataFrame:
    """One model's statistics for each session of a key: a session ends where no event follows within ``gap``."""
    v = F.log1p("value")
    if events.isStreaming:
        events = events.withWatermark("ts", late)
    return events.groupBy(F.session_window("ts", gap).alias("w"), key).agg(F.count("*").alias("n"), F.avg(v).alias("mu"), F.var_pop(v).alias("var")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), key, "n", "mu", "var")


STATE = "event_type string, n long, s double, q double"


def _versions(spark: SparkSession, path: str, before: int) -> list[int]:
    """The finished versions of a state below a batch's number: a replayed batch starts from what it started from."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = p.getFileSystem(spark._jsc.hadoopConfiguration())
    found = [f.getPath() for f in fs.listStatus(p)] if fs.exists(p) else []
    done = [int(f.getName()[2:]) for f in found if f.getName().startswith("v=") and fs.exists(spark._jvm.org.apache.hadoop.fs.Path(f, "_SUCCESS"))]
    return sorted(v for v in done if v < before)


def moments_by_type(spark: SparkSession, path: str, state: str | None = None, files: int | None = None) -> DataFrame:
    """Counts, means and variances by type after a bounded stream.

    Each batch adds its sums to the state of the batch before and writes it as a
    version of its own, so a replay after a lost driver can't add a batch twice.
    """
    state = state or f"{folder(spark)}/moments-{uuid.uuid4().hex}"

    def step(batch: DataFrame, number: int) -> None:
        v = F.log1p("value")
        own = batch.groupBy("event_type").agg(F.count("*").alias("n"), F.sum(v).alias("s"), F.sum(v * v).alias("q"))
        old = _versions(batch.sparkSession, state, number)
        if old:
            own = own.union(batch.sparkSession.read.schema(STATE).parquet(f"{state}/v={old[-1]}"))
        own.groupBy("event_type").agg(*[F.sum(c).alias(c) for c in ("n", "s", "q")]).write.mode("overwrite").parquet(f"{state}/v={number}")

    event_stream(spark, path, files).writeStream.foreachBatch(step).option("checkpointLocation", f"{state}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    last = _versions(spark, state, 1 << 62)
    if not last:
        return spark.createDataFrame([], "event_type string, n long, mu double, var double")
    mu = F.col("s") / F.col("n")
    return spark.read.schema(STATE).parquet(f"{state}/v={last[-1]}").select("event_type", "n", mu.alias("mu"), (F.col("q") / F.col("n") - mu * mu).alias("var"))


def rolling_coreset(stream: DataFrame, family: str, m: int, state: str, k: int = 10, seed: int = 0) -> DataFrame:
    """A coreset of about ``m`` rows of all that a bounded stream (tid, x[, y]) has brought.

    Each batch's coreset joins the one before, and the two are compressed to
    ``m`` again; the state is a version for each batch, as in ``moments_by_type``.
    """

    def step(batch: DataFrame, number: int) -> None:
        spark, old = batch.sparkSession, _versions(batch.sparkSession, state, number)
        if batch.isEmpty():
            return
        new = coreset.build_coreset(batch, family, m, k, seed + number)
        if old:
            before = spark.read.parquet(f"{state}/v={old[-1]}")
            held = stored(coreset.pool([new, before], family), "pooled")
            new = coreset.compress(held, m, family, k, seed + number)
        new.write.mode("overwrite").parquet(f"{state}/v={number}")
        if old:
            dropped(held)

    stream.writeStream.foreachBatch(step).option("checkpointLocation", f"{state}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    last = _versions(stream.sparkSession, state, 1 << 62)
    if not last:
        raise ValueError("the stream has brought no row")
    out = stream.sparkSession.read.parquet(f"{state}/v={last[-1]}")
    out._family = family
    return out
