"""Matching arriving slices, and watching matches in production."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from pairforge.operators.labels import hash_order


def stream_match(arrivals: DataFrame, workflow: Callable[[DataFrame], DataFrame], out: str, checkpoint: str) -> StreamingQuery:
    """Run a batch workflow on every micro-batch of left rows. The right table is static inside the workflow.

    A batch overwrites its own folder, so a batch that runs again leaves one copy.
    """

    def one(batch: DataFrame, batch_id: int) -> None:
        workflow(batch).write.mode("overwrite").parquet(f"{out}/batch={batch_id}")

    return arrivals.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def tumbling(events: DataFrame, size: str, late: str, by: list[Column], *aggs: Column, ts: str = "ts") -> DataFrame:
    w = events.withWatermark(ts, late).groupBy(F.window(ts, size), *by).agg(*aggs)
    return w.select(F.col("window.start").alias("w_start"), F.col("window.end").alias("w_end"), *[c for c in w.columns if c != "window"])


def sliding(events: DataFrame, size: str, step: str, late: str, by: list[Column], *aggs: Column, ts: str = "ts") -> DataFrame:
    w = events.withWatermark(ts, late).groupBy(F.window(ts, size, step), *by).agg(*aggs)
    return w.select(F.col("window.start").alias("w_start"), F.col("window.end").alias("w_end"), *[c for c in w.columns if c != "window"])


def sessions(events: DataFrame, gap: str, late: str, by: list[Column], *aggs: Column, ts: str = "ts") -> DataFrame:
    """Bursts: a session ends after a gap without events."""
    w = events.withWatermark(ts, late).groupBy(F.session_window(ts, gap), *by).agg(*aggs)
    return w.select(F.col("session_window.start").alias("w_start"), F.col("session_window.end").alias("w_end"), *[c for c in w.columns if c != "session_window"])


def dedup(stream: DataFrame, keys: list[str], late: str, ts: str = "ts") -> DataFrame:
    """First of equal keys within the watermark."""
    return stream.withWatermark(ts, late).dropDuplicatesWithinWatermark(keys)


def interval_join(left: DataFrame, right: DataFrame, key: str, within: str, late: str) -> DataFrame:
    """Pairs of the same key whose right time lies from 0 to `within` after the left time. Sides need `ts`; state is bounded by the watermarks."""
    a = left.withWatermark("ts", late).select(F.col(key).alias("a_key"), *[F.col(c).alias(f"a_{c}") for c in left.columns if c != key])
    b = right.withWatermark("ts", late).select(F.col(key).alias("b_key"), *[F.col(c).alias(f"b_{c}") for c in right.columns if c != key])
    return a.join(b, F.expr(f"a_key = b_key and b_ts >= a_ts and b_ts <= a_ts + interval {within}"))


def audit_sample(pairs: DataFrame, window: Column, n: int, seed: int) -> DataFrame:
    """n pairs per window for people to label: least hashes, so a later run over more data keeps earlier picks stable."""
    from pyspark.sql import Window

    w = Window.partitionBy("window").orderBy(hash_order(seed), "l_id", "r_id")
    return pairs.withColumn("window", window).withColumn("_n", F.row_number().over(w)).where(F.col("_n") <= n).drop("_n")


def count_late(stream: DataFrame, late: str, out: str, checkpoint: str, ts: str = "ts") -> StreamingQuery:
    """batch, n, n_late, seen_until for every micro-batch, written to out: rows older than the watermark that the batches before have set, `late` behind the latest time they held.

    Each batch leaves one folder, which the next one reads, so a batch that runs again gives the same row.
    """

    def one(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        kind = batch.schema[ts].dataType.simpleString()
        before = spark.createDataFrame([], f"batch long, n long, n_late long, seen_until {kind}")
        if batch_id:
            before = spark.read.schema(f"batch long, n long, n_late long, seen_until {kind}").parquet(*[f"{out}/b{i}" for i in range(batch_id)])
        seen = before.agg(F.max("seen_until")).first()[0]
        mark = F.lit(None).cast(kind) if seen is None else F.lit(seen).cast(kind)
        got = batch.agg(F.count("*").alias("n"), F.count_if(F.coalesce(F.col(ts) < mark - F.expr(f"interval {late}"), F.lit(False))).alias("n_late"), F.max(ts).alias("seen_until"))
        got.select(F.lit(batch_id).cast("long").alias("batch"), "n", "n_late", "seen_until").write.mode("overwrite").parquet(f"{out}/b{batch_id}")

    return stream.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def stream_audit(pairs: DataFrame, window: Column, n: int, seed: int, out: str, checkpoint: str) -> StreamingQuery:
    """The audit sample of a stream of pairs: state is the n least hashes of each window, kept as one folder a batch (the last is the sample)."""

    def one(batch: DataFrame, batch_id: int) -> None:
        new = batch.withColumn("window", window).select("l_id", "r_id", "window")
        if batch_id:
            new = new.unionByName(batch.sparkSession.read.schema(new.schema).parquet(f"{out}/b{batch_id - 1}")).distinct()
        audit_sample(new, F.col("window"), n, seed).write.mode("overwrite").parquet(f"{out}/b{batch_id}")

    return pairs.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def lateness(batch: DataFrame, seen_until: Column, ts: str = "ts") -> DataFrame:
    """n, n_late: rows of a slice older than the point that earlier slices had reached."""
    return batch.agg(F.count("*").alias("n"), F.count_if(F.col(ts) < seen_until).alias("n_late"))


def alarms(accuracy: DataFrame, floor: float) -> DataFrame:
    """Rows whose precision interval lies wholly below the floor: time to go back to development."""
    return accuracy.withColumn("alarm", F.coalesce(F.col("p_hi") < floor, F.lit(False)))


def drain(stream: DataFrame, name: str, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Run a stream over everything that is there now into a table in the shared folder, and read it."""
    from pairforge.session import shared_dir

    spark = stream.sparkSession
    import uuid

    root = f"{shared_dir(spark)}/stream-{name}-{uuid.uuid4().hex}"
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{root}/out").option("checkpointLocation", checkpoint or f"{root}/ck").outputMode("append").trigger(availableNow=True).start()
    else:

        def one(batch: DataFrame, batch_id: int) -> None:
            batch.write.mode("overwrite").parquet(f"{root}/out")  # complete mode: the last batch is the whole result

        q = stream.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint or f"{root}/ck").outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{root}/out")
