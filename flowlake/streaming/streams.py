"""Requests and slabs as streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..sources.store import slab_voxels


def requests(spark: SparkSession, path: str, late: str = "1 hour") -> DataFrame:
    """Events of a folder as a stream with event time and a bound for late ones."""
    schema = spark.read.parquet(path).schema
    s = spark.readStream.schema(schema).parquet(path)
    return s.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def batches(stream: DataFrame, width: str, slide: str | None = None) -> DataFrame:
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return stream.groupBy(w.alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "n", "total")


def sessions(stream: DataFrame, gap: str) -> DataFrame:
    return stream.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def run_once(stream: DataFrame, out: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Everything that is there now, to Parquet; what is returned is the batch view of it."""
    q = stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(out)


def ingest(spark: SparkSession, slabs: str, out: str, checkpoint: str, n: int, thick: int) -> DataFrame:
    """Slab files as they come; each micro-batch replaces its own folder, so a replay makes no copies."""
    schema = spark.read.parquet(slabs).schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 4).parquet(slabs)

    def store(df: DataFrame, batch: int) -> None:
        slab_voxels(df, n, thick).withColumn("batch", F.lit(batch)).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("batch").parquet(out)

    stream.writeStream.foreachBatch(store).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(out).drop("batch")


def tracker(stream: DataFrame, steps: int) -> DataFrame:
    """(pid, seq, x, y, z) after every push of a particle: rows (pid, seq, vx, vy, vz) move the particle that a state keeps, at most steps times; then its state goes.

    A particle starts at the origin; pushes of a micro-batch are taken by seq.
    """
    import pandas as pd

    def move(key, frames, state):
        x, y, z, done = state.get if state.exists else (0.0, 0.0, 0.0, 0)
        rows = pd.concat(list(frames)).sort_values("seq").head(max(0, steps - done))
        out = []
        for r in rows.itertuples(index=False):
            x, y, z, done = x + r.vx, y + r.vy, z + r.vz, done + 1
            out.append((key[0], r.seq, x, y, z))
        # What is finished stays as a mark only, so that late pushes move nothing.
        state.update((x, y, z, done) if done < steps else (0.0, 0.0, 0.0, steps))
        yield pd.DataFrame(out, columns=["pid", "seq", "x", "y", "z"])

    return stream.groupBy("pid").applyInPandasWithState(move, "pid long, seq long, x double, y double, z double", "x double, y double, z double, done int", "append", "NoTimeout")


def late_report(events: DataFrame, bound: str, by: str, block: int = 1 << 16) -> DataFrame:
    """(by, n, late): how many events (event_id in order of arrival, ts) a watermark of this bound would drop, for each value of a column.

    The latest time before an event comes from blocks of arrivals and the maxima of the blocks before.
    """
    d = events.select("event_id", "ts", by, F.floor(F.col("event_id") / block).alias("_b"))
    tops = d.groupBy("_b").agg(F.max("ts").alias("_top"))
    before = tops.select("_b", F.max("_top").over(W.orderBy("_b").rowsBetween(W.unboundedPreceding, -1)).alias("_before"))  # one row a block
    inside = F.max("ts").over(W.partitionBy("_b").orderBy("event_id").rowsBetween(W.unboundedPreceding, W.currentRow))
    seen = d.withColumn("_in", inside).join(before, "_b").withColumn("_seen", F.greatest("_in", "_before"))
    return seen.groupBy(by).agg(F.count(F.lit(1)).alias("n"), F.sum((F.col("ts") < F.col("_seen") - F.expr(f"interval {bound}")).cast("long")).alias("late"))
