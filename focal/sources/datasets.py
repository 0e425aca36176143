"""Object sets of the given tables (FIXTURES.md) and their query sets."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.metrics import Metric, get


@dataclass(frozen=True)
class ObjectSet:
    """df holds oid, payload and attributes; null payloads are no objects."""

    df: DataFrame
    metric: Metric
    dim: int | None = None

    def __post_init__(self):
        missing = {"oid", "payload"} - set(self.df.columns)
        if missing:
            raise ValueError(f"an object set needs {sorted(missing)}")
        object.__setattr__(self, "df", self.df.where(F.col("payload").isNotNull()))

    def with_metric(self, name: str) -> ObjectSet:
        return replace(self, metric=get(name))

    def where(self, condition: Column) -> ObjectSet:
        return replace(self, df=self.df.where(condition))

    def distance(self, a, b) -> Column:
        return self.metric(a, b, self.dim)


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def words_en(spark, sf_dir) -> ObjectSet:
    rows = _table(spark, sf_dir, "documents").where("lang = 'en'").select(F.explode(F.split(F.lower("text"), "[^a-z]+")).alias("w"))
    words = rows.where("length(w) between 3 and 24").distinct()
    return ObjectSet(words.select(F.col("w").alias("oid"), F.col("w").alias("payload")), get("edit"))


def vectors(spark, sf_dir, dim: int = 64) -> ObjectSet:
    rows = _table(spark, sf_dir, "embeddings")
    return ObjectSet(rows.select(F.col("vec_id").alias("oid"), F.slice("embedding", 1, dim).cast("array<double>").alias("payload"), "label"), get("l2"), dim)


def vec16(spark, sf_dir) -> ObjectSet:
    return vectors(spark, sf_dir, 16)


def vec64(spark, sf_dir) -> ObjectSet:
    return vectors(spark, sf_dir, 64)


def _items(spark, sf_dir) -> DataFrame:
    t = lambda n: _table(spark, sf_dir, n)
    l, o, p, c = t("lineitem"), t("orders"), t("part"), t("customer")
    joined = l.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(p, F.col("l_partkey") == F.col("p_partkey")).join(c, F.col("o_custkey") == F.col("c_custkey"))
    day = lambda d: F.datediff(F.col(d).cast("date"), F.lit("1992-01-01").cast("date"))
    base = [F.col("l_quantity") / 50, F.col("l_extendedprice") / 105000, F.col("l_discount") / 0.1, F.col("l_tax") / 0.08, F.col("l_linenumber") / 7, day("l_shipdate") / 3652, F.col("o_totalprice") / 500000, day("o_orderdate") / 3652, F.col("p_size") / 50, (F.col("c_acctbal") + 1000) / 11000]
    oid = F.concat_ws("-", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.round(F.col("l_extendedprice") * 100).cast("long"))
    return joined.select(oid.alias("oid"), *(b.cast("double").alias(f"a{i}") for i, b in enumerate(base)), "l_returnflag", "p_brand")


def item4(spark, sf_dir) -> ObjectSet:
    t = _table(spark, sf_dir, "lineitem")
    oid = F.concat_ws("-", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.round(F.col("l_extendedprice") * 100).cast("long"))
    payload = F.array((F.col("l_quantity") / 50).cast("double"), F.col("l_extendedprice") / 105000, F.col("l_discount") / 0.1, F.col("l_tax") / 0.08)
    return ObjectSet(t.select(oid.alias("oid"), payload.alias("payload"), "l_returnflag"), get("l2"), 4)


def item30(spark, sf_dir) -> ObjectSet:
    a = [F.col(f"a{i}") for i in range(10)]
    attrs = a + [(a[i] + a[(i + 1) % 10]) / 2 for i in range(10)] + [(a[i] + a[(i + 3) % 10]) / 2 for i in range(10)]
    return ObjectSet(_items(spark, sf_dir).select("oid", F.array(*attrs).alias("payload"), "l_returnflag"), get("l2"), 30)


def order2(spark, sf_dir) -> ObjectSet:
    t = _table(spark, sf_dir, "orders")
    day = F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date"))
    return ObjectSet(t.select(F.col("o_orderkey").alias("oid"), F.array(F.col("o_totalprice") / 500000, day / 3652).alias("payload"), "o_orderstatus"), get("l2"), 2)


def user_series(spark, sf_dir, days: int = 30) -> ObjectSet:
    t = _table(spark, sf_dir, "events").withColumn("d", F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")))
    sums = [F.coalesce(F.sum(F.when(F.col("d") == k, F.col("value"))), F.lit(0.0)).alias(f"d{k}") for k in range(days)]
    wide = t.groupBy(F.col("user_id").alias("oid")).agg(*sums)
    return ObjectSet(wide.select("oid", F.array(*(F.col(f"d{k}") for k in range(days))).alias("payload")), get("l2"), days)


def doc_shingles(spark, sf_dir) -> ObjectSet:
    t = _table(spark, sf_dir, "documents").select(F.col("doc_id").alias("oid"), F.filter(F.split(F.lower("text"), r"[\x20\x09-\x0D]+"), lambda w: w != "").alias("w"), "lang")
    grams = F.array_distinct(F.when(F.size("w") < 3, F.array(F.concat_ws(" ", "w"))).otherwise(F.transform(F.sequence(F.lit(1), F.greatest(F.size("w") - 2, F.lit(1))), lambda i: F.concat_ws(" ", F.slice("w", i, 3)))))
    return ObjectSet(t.select("oid", grams.alias("payload"), "lang"), get("jaccard"))


def url_words(spark, sf_dir) -> ObjectSet:
    return ObjectSet(_table(spark, sf_dir, "pages").select(F.col("page_id").alias("oid"), F.col("url").alias("payload")), get("edit"))


def inline(spark, rows: list[tuple], metric: str, dim: int | None = None) -> ObjectSet:
    kind = "string" if get(metric).kind == "string" else "array<double>"
    return ObjectSet(spark.createDataFrame(rows, f"oid long, payload {kind}"), get(metric), dim)


def centers(os: ObjectSet, n: int = 20, salt: str = "q") -> DataFrame:
    """(qid, q): the n objects with the least md5(salt || oid)."""
    key = F.md5(F.concat(F.lit(salt), F.col("oid").cast("string")))
    return os.df.select(F.col("oid").alias("qid"), F.col("payload").alias("q")).orderBy(F.md5(F.concat(F.lit(salt), F.col("qid").cast("string"))), "qid").limit(n) if n else os.df.select(F.col("oid").alias("qid"), F.col("payload").alias("q"), key.alias("k")).drop("k")


def asked(os: ObjectSet, of: int = 50, share: int = 500) -> DataFrame:
    """(qid, q): every object whose id is divisible by ``of``; string ids have no number, a hash takes one in ``share``."""
    oid = F.col("oid")
    text = dict(os.df.dtypes)["oid"] == "string"
    number = F.conv(F.substring(F.md5(F.concat(F.lit("q"), oid)), 1, 8), 16, 10).cast("long") if text else oid
    return os.df.where(number % (share if text else of) == 0).select(oid.alias("qid"), F.col("payload").alias("q"))


def read_any(spark: SparkSession, path: str, fmt: str, oid: str, payload: str, metric: str, dim: int | None = None, **options) -> ObjectSet:
    """An object set from parquet, csv, json or orc files."""
    rows = spark.read.format(fmt).options(**options).load(path)
    found = F.col(payload)
    if get(metric).kind == "vector" and dict(rows.dtypes)[payload] == "string":
        found = F.from_json(found, "array<double>")
    return ObjectSet(rows.select(F.col(oid).alias("oid"), found.alias("payload"), *(c for c in rows.columns if c not in (oid, payload, "oid", "payload"))), get(metric), dim)
