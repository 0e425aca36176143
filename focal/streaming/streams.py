"""Streaming forms (S1-S7): inserts, standing queries, series windows, drift."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.metrics import get
from ..operators import coords as CO
from ..operators import foci, scan
from ..operators.foci import FociBase
from ..sources import datasets as D
from ..sources.store import saved, shared_dir


def with_coordinates(stream: DataFrame, os: D.ObjectSet, base: FociBase) -> DataFrame:
    """Arriving objects (oid, payload) get their coordinates; the foci are literals, so there is no state."""
    return stream.select("oid", "payload", *(os.distance(F.col("payload"), p).alias(f"c{j + 1}") for j, p in enumerate(base.payloads)))


def insert_stream(stream: DataFrame, os: D.ObjectSet, base: FociBase, path: str, checkpoint: str):
    """Appends each batch once: a batch's folder is overwritten if the batch comes again."""

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return with_coordinates(stream, os, base).writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def deduplicated(stream: DataFrame, time: str, late: str = "1 hour") -> DataFrame:
    """Repeated arrivals of an oid within the lateness are dropped."""
    return stream.withWatermark(time, late).dropDuplicatesWithinWatermark(["oid"])


def standing_range(stream: DataFrame, os: D.ObjectSet, base: FociBase, queries: DataFrame, r: float) -> DataFrame:
    """S3: each arrival against a fixed query set: focal filter, then the distance."""
    asked = F.broadcast(CO.of_query(os, base, queries.withColumn("r", F.lit(float(r)))))
    met = with_coordinates(stream, os, base).join(asked, CO.in_ball(base, F.col("r"), CO.slack_of(os, F.col("r"))))
    return met.withColumn("dist", os.distance(F.col("payload"), F.col("q"))).where(F.col("dist") <= F.col("r")).select("qid", "oid", "dist")


def standing_knn(stream: DataFrame, os: D.ObjectSet, queries: DataFrame, k: int) -> DataFrame:
    """The k best so far of each query, kept as state; a radius that only shrinks."""
    kind, okind = dict(queries.dtypes)["qid"], dict(stream.dtypes)["oid"]
    met = stream.crossJoin(F.broadcast(queries)).select("qid", "oid", os.distance(F.col("payload"), F.col("q")).alias("dist"))

    def keep(key, batches, state):
        best = list(zip(*state.get)) if state.exists else []
        for b in batches:
            best += list(zip(b["dist"].tolist(), b["oid"].tolist()))
        best = sorted(best)[:k]
        state.update(([d for d, _ in best], [o for _, o in best]))
        yield pd.DataFrame({"qid": [key[0]] * len(best), "rank": range(1, len(best) + 1), "oid": [o for _, o in best], "dist": [d for d, _ in best]})

    return met.groupBy("qid").applyInPandasWithState(keep, f"qid {kind}, rank int, oid {okind}, dist double", f"d array<double>, o array<{okind}>", "update", "NoTimeout")


def daily_series(events: DataFrame, late: str = "1 day") -> DataFrame:
    """Tumbling daily sums per user."""
    timed = events.withColumn("at", F.col("ts").cast("timestamp"))
    return timed.withWatermark("at", late).groupBy("user_id", F.window("at", "1 day")).agg(F.sum("value").alias("total"))


def sliding_series(events: DataFrame, late: str = "1 day") -> DataFrame:
    timed = events.withColumn("at", F.col("ts").cast("timestamp"))
    return timed.withWatermark("at", late).groupBy("user_id", F.window("at", "7 days", "1 day")).agg(F.sum("value").alias("total"))


def sessions(events: DataFrame, gap: str = "6 hours", late: str = "1 day") -> DataFrame:
    timed = events.withColumn("at", F.col("ts").cast("timestamp"))
    return timed.withWatermark("at", late).groupBy("user_id", F.session_window("at", gap)).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))


def drift(arrivals: DataFrame, box: dict[str, tuple[float, float]], time: str, window: str = "1 day") -> DataFrame:
    """Share of arrivals whose coordinates leave the box of the built set; a high share recommends new foci."""
    out = F.lit(False)
    for c, (lo, hi) in box.items():
        out = out | (F.col(c) < lo) | (F.col(c) > hi)
    return arrivals.groupBy(F.window(time, window)).agg(F.avg(out.cast("double")).alias("outside"), F.count(F.lit(1)).alias("n"))


def without_deleted(rows: DataFrame, tombstones: DataFrame) -> DataFrame:
    """Tombstones are applied when reading."""
    return rows.join(tombstones.select("oid").distinct(), "oid", "left_anti")


def query_insert_range(spark: SparkSession, sf: str) -> DataFrame:
    """Vectors arrive as a stream and are queried afterwards: equal to a batch build."""
    os = D.vec16(spark, sf)
    base = foci.hull(os, 4)
    root = shared_dir(spark)
    os.df.select("oid", "payload").repartition(3).write.parquet(f"{root}/in")
    stream = spark.readStream.schema("oid long, payload array<double>").option("maxFilesPerTrigger", 1).parquet(f"{root}/in")
    insert_stream(stream, os, base, f"{root}/out", f"{root}/state").awaitTermination()
    kept = spark.read.parquet(f"{root}/out")
    arrived = D.ObjectSet(kept.select("oid", "payload"), get("l2"), 16)
    c = CO.Coordinates(kept.select("oid", *(f"c{j + 1}" for j in range(base.m))), arrived, base)
    found = scan.focal_range(c, D.asked(os), 0.53).rows
    return found.select("qid", "oid", F.round("dist", 6).alias("dist"))


def query_sessions(spark: SparkSession, sf: str) -> DataFrame:
    """Session windows of the event stream, run to its end."""
    root = shared_dir(spark)
    events = spark.read.parquet(f"{sf}/events.parquet").select("user_id", "ts", "value")
    # a last event far ahead closes every session
    last = events.agg((F.max("ts") + F.expr("interval 30 days")).alias("ts")).select(F.lit(-1).cast("long").alias("user_id"), "ts", F.lit(0.0).alias("value"))
    events.repartition(1).write.parquet(f"{root}/in/part=0")
    last.write.parquet(f"{root}/in/part=1")
    stream = spark.readStream.schema(events.schema).parquet(f"{root}/in/part=0", ).union(spark.readStream.schema(events.schema).parquet(f"{root}/in/part=1"))

    def put(batch: DataFrame, number: int) -> None:
        batch.select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n", "total").write.mode("overwrite").parquet(f"{root}/out/batch={number}")

    sessions(stream).writeStream.outputMode("append").foreachBatch(put).option("checkpointLocation", f"{root}/state").trigger(availableNow=True).start().awaitTermination()
    rows = saved(spark.read.parquet(f"{root}/out").where("user_id >= 0"))
    return rows.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("n").alias("events"), F.round(F.sum("total"), 4).alias("total"))
