from pyspark.sql import functions as F

from focal.operators import coords, foci, scan
from focal.sources import datasets as D
from focal.streaming import streams

POINTS = [(i, [float(i % 5), float(i // 5)]) for i in range(25)]


def run(stream, name, mode="append"):
    q = stream.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start()
    q.awaitTermination()


def test_standing_queries(spark, tmp_path):
    os = D.inline(spark, POINTS, "l2", 2)
    base = foci.hull(os, 2)
    q = D.centers(os, 3).persist()
    os.df.repartition(3).write.parquet(str(tmp_path / "in"))
    read = lambda: spark.readStream.schema("oid long, payload array<double>").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    run(streams.standing_range(read(), os, base, q, 1.0), "standing")
    want = {(r["qid"], r["oid"]) for r in scan.plain_range(os, q, 1.0).rows.collect()}
    assert {(r["qid"], r["oid"]) for r in spark.table("standing").collect()} == want
    run(streams.standing_knn(read(), os, q, 2), "best", "update")
    last = spark.table("best").groupBy("qid", "rank").agg(F.min("dist").alias("dist"))
    want = {(r["qid"], r["rank"]): r["dist"] for r in scan.plain_knn(os, q, 2).rows.collect()}
    assert {(r["qid"], r["rank"]): r["dist"] for r in last.collect()} == want


def test_windows_and_drift(spark):
    e = spark.sql("select * from values (1L, timestamp_ntz'2024-01-01 01:00:00', 2D), (1L, timestamp_ntz'2024-01-01 02:00:00', 3D), (1L, timestamp_ntz'2024-01-02 20:00:00', 4D) t(user_id, ts, value)")
    assert streams.daily_series(e).count() == 2 and streams.sessions(e).count() == 2 and streams.sliding_series(e).count() == 8
    os = D.inline(spark, POINTS, "l2", 2)
    c = coords.compute(os, foci.hull(os, 2))
    arrivals = c.df.withColumn("at", F.lit("2024-01-01").cast("timestamp"))
    assert streams.drift(arrivals, {"c1": (0.0, 1e9), "c2": (0.0, 0.5)}, "at").first()["outside"] > 0.5
    assert streams.without_deleted(os.df, os.df.where("oid < 5")).count() == 20


def test_insert_stream_is_idempotent(spark, tmp_path):
    os = D.inline(spark, POINTS, "l2", 2)
    base = foci.hull(os, 2)
    os.df.write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("oid long, payload array<double>").parquet(str(tmp_path / "in"))
    for k in range(2):  # the second run starts from nothing and writes the same batch again
        streams.insert_stream(stream, os, base, str(tmp_path / "out"), str(tmp_path / f"state{k}")).awaitTermination()
    assert spark.read.parquet(str(tmp_path / "out")).count() == 25
