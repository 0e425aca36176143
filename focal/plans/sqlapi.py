"""SQL surface: functions and table functions for a session (2.I)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.coords import Coordinates
from ..operators.scan import focal_knn, focal_range

SQL_FUNCTIONS = {
    "l2_distance": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "sqrt(aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, t) -> s + t))"),
    "l1_distance": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "aggregate(zip_with(a, b, (x, y) -> abs(x - y)), 0D, (s, t) -> s + t)"),
    "focal_lower_bound": ("c ARRAY<DOUBLE>, y ARRAY<DOUBLE>", "DOUBLE", "array_max(zip_with(c, y, (p, q) -> abs(p - q)))"),
    "focal_upper_bound": ("c ARRAY<DOUBLE>, y ARRAY<DOUBLE>", "DOUBLE", "array_min(zip_with(c, y, (p, q) -> p + q))"),
    "focal_region": ("c ARRAY<DOUBLE>, y ARRAY<DOUBLE>, r DOUBLE", "BOOLEAN", "forall(zip_with(c, y, (p, q) -> abs(p - q) <= r + 1e-9 * greatest(1D, r)), z -> z)"),
}


def register_functions(spark: SparkSession) -> list[str]:
    """Temporary SQL functions: expanded by the analyzer, so they stay in code generation."""
    for name, (args, kind, body) in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
    return list(SQL_FUNCTIONS)


def register_views(coords: Coordinates, prefix: str = "focal") -> None:
    """<prefix>_coordinates (oid, c1.., coords) and <prefix>_objects (oid, payload)."""
    coords.df.withColumn("coords", F.array(*coords.names)).createOrReplaceTempView(f"{prefix}_coordinates")
    coords.os.df.createOrReplaceTempView(f"{prefix}_objects")


def register_table_functions(spark: SparkSession) -> None:
    """k_smallest(ids, distances, k): a table function that returns the k nearest of collected candidates."""

    @F.udtf(returnType="rank int, oid string, dist double")
    class KSmallest:
        def eval(self, oids: list, dists: list, k: int):
            for rank, (d, o) in enumerate(sorted(zip(dists or [], oids or []))[:k], 1):
                yield rank, str(o), float(d)

    spark.udtf.register("k_smallest", KSmallest)


def similar_to(coords: Coordinates, center, r: float) -> DataFrame:
    """One-query form of the range search: oid, dist."""
    return focal_range(coords, _one(coords, center), r).rows.select("oid", "dist")


def nearest_to(coords: Coordinates, center, k: int) -> DataFrame:
    return focal_knn(coords, _one(coords, center), k).rows.select("rank", "oid", "dist")


def _one(coords: Coordinates, center) -> DataFrame:
    kind = "string" if isinstance(center, str) else "array<double>"
    return coords.os.df.sparkSession.createDataFrame([(0, center)], f"qid long, q {kind}")


def latest_base(inserts: DataFrame, bases: DataFrame) -> DataFrame:
    """As-of join: for each insert (oid, at) the version of bases (base_id, valid_from) in force at that time.

    Both sides are bucketed by day of validity through a union and a running maximum; ties go to the later base_id.
    """
    from pyspark.sql import Window

    both = inserts.select("oid", "at", F.lit(None).cast(dict(bases.dtypes)["base_id"]).alias("base_id"), F.lit(1).alias("side")).unionByName(bases.select(F.lit(None).cast(dict(inserts.dtypes)["oid"]).alias("oid"), F.col("valid_from").alias("at"), "base_id", F.lit(0).alias("side")))
    # bases are few: each insert's bucket gets them all, so that no single task orders the whole stream
    buckets = both.withColumn("bucket", F.when(F.col("side") == 1, F.array(F.pmod(F.xxhash64("oid"), F.lit(64)))).otherwise(F.sequence(F.lit(0).cast("bigint"), F.lit(63).cast("bigint")))).withColumn("bucket", F.explode("bucket"))
    order = Window.partitionBy("bucket").orderBy("at", "side", "base_id").rowsBetween(Window.unboundedPreceding, 0)
    return buckets.withColumn("base_id", F.last("base_id", ignorenulls=True).over(order)).where("side = 1").select("oid", "at", "base_id")
