"""Mixing sources to target weights by Poisson replication, DataFrame functions only.

A source with share w of the target and size s gets the mean repetition rate
``epochs * w * total / s`` (sizes in characters).  Every document draws its number of
copies by inverting the Poisson distribution of its source at a uniform number hashed
from seed and id; copies are exploded and the result is put in the order of a hash of
seed, id and copy number: a global shuffle.  Draws depend on nothing but seed and id, so
they survive reruns and other partitionings.  A rate above ``MAX_RATE`` is the sum of
independent draws of equal parts of it, so no table of probabilities grows with it.

Defined cases: null source is a source of its own; a source without characters has rate
0; without given weights all sources that have characters weigh the same, and a source
missing from given weights has rate 0; repeated rows of one id draw alike; a null id
draws as the text ``null``; an empty table gives an empty one; where docs have a column
``copy`` or ``shuffle_key``, ours get an underscore more.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import cells as C

MAX_RATE = 32
BLOCK = 64  # draws of a document that one row makes
MAX_BROADCAST_SOURCES = 20_000
TERMS = 120  # of a Poisson distribution of mean MAX_RATE or less: what is beyond has less than 1e-30


def uniform(*parts: Column) -> Column:
    """In (0, 1), from the first 52 bits of the md5 of the parts joined by '|'."""
    return (F.conv(F.substring(F.md5(F.concat_ws("|", *parts)), 1, 13), 16, 10).cast("double") + 0.5) / 2.0**52


def rates(docs: DataFrame, weights: dict[str, float] | None, epochs: float, source: str, text_col: str) -> DataFrame:
    """(r_source, rate, cdf): cdf of a Poisson distribution of mean rate / draws, with draws = ceil(rate / MAX_RATE)."""
    sizes = docs.groupBy(F.col(source).alias("r_source")).agg(F.sum(F.length(text_col)).alias("size")).where("size > 0")
    if weights is None:
        share = F.lit(1.0)
    else:
        share = F.lit(0.0)
        for name, w in weights.items():
            share = F.when(F.col("r_source").eqNullSafe(F.lit(name)), F.lit(float(w))).otherwise(share)
    weighed = sizes.withColumn("share", share).where("share > 0")
    whole = weighed.agg(F.sum("size").alias("all_size"), F.sum("share").alias("all_share"))
    rate = (epochs * F.col("share") * F.col("all_size")) / (F.col("all_share") * F.col("size"))
    table = weighed.crossJoin(F.broadcast(whole)).select("r_source", rate.alias("rate"))  # one row beside the sources
    parts = table.withColumn("draws", F.ceil(F.col("rate") / MAX_RATE)).withColumn("mean", F.col("rate") / F.col("draws"))
    first = F.exp(-F.col("mean"))
    zero = F.struct(first.alias("p"), F.array(first).alias("cdf"))
    add = lambda acc, n: F.struct((acc["p"] * F.col("mean") / n).alias("p"), F.concat(acc["cdf"], F.array(F.element_at(acc["cdf"], -1) + acc["p"] * F.col("mean") / n)).alias("cdf"))
    return parts.withColumn("cdf", F.aggregate(F.sequence(F.lit(1), F.lit(TERMS)), zero, add)["cdf"]).select("r_source", "rate", "draws", "cdf")


def free(name: str, taken: list[str]) -> str:
    """name, with underscores where a column of that name exists."""
    while name.lower() in {c.lower() for c in taken}:
        name += "_"
    return name


def replicate(docs: DataFrame, weights: dict[str, float] | None = None, epochs: float = 1.0, seed: str = "mix", id_col: str = "doc_id", source: str = "source", text_col: str = "text") -> DataFrame:
    """docs, each as often as drawn, plus ``copy`` (from 1) and ``shuffle_key``, in the order of shuffle_key."""
    table = C.saved(rates(docs, weights, epochs, source, text_col))
    whole = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("d"))  # no column of docs can clash with ours
    ident = F.coalesce(F.col(f"d.`{id_col}`").cast("string"), F.lit("null"))
    same = F.col(f"d.`{source}`").eqNullSafe(F.col("r_source"))
    if table.count() <= MAX_BROADCAST_SOURCES:
        both = whole.join(F.broadcast(table), same)
    else:  # many sources: a shuffled join, each source's rows dealt over 32 salts
        salted = whole.withColumn("salt", F.pmod(F.xxhash64(ident), F.lit(32)))
        both = salted.join(table.withColumn("s", F.explode(F.sequence(F.lit(0), F.lit(31)))), same & (F.col("salt") == F.col("s")))
    draw = lambda i: F.size(F.filter("cdf", lambda x: x < uniform(F.lit(seed), ident, i.cast("string"))))
    # draws in runs of BLOCK, a row each: a source with a tiny share of the texts can have any number of them
    first = both.withColumn("run", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("draws") - 1) / BLOCK)))).withColumn("begin", F.col("run") * BLOCK)
    last = F.least(F.col("draws"), F.col("begin") + BLOCK)
    counted = first.withColumn("times", F.aggregate(F.sequence(F.col("begin") + 1, last), F.lit(0).cast("long"), lambda acc, i: acc + draw(i)))
    few = counted.where((F.col("draws") <= BLOCK) & (F.col("times") > 0)).select("d", F.explode(F.sequence(F.lit(1).cast("long"), F.col("times"))).alias("no"))
    many = counted.where((F.col("draws") > BLOCK) & (F.col("times") > 0))
    # copies of a document with several runs are numbered run by run
    upto = F.coalesce(F.sum("times").over(Window.partitionBy(ident, F.xxhash64("d")).orderBy("run").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    numbered = many.withColumn("upto", upto).select("d", F.explode(F.sequence(F.col("upto") + 1, F.col("upto") + F.col("times"))).alias("no"))
    copies = few.unionByName(numbered)
    key = F.md5(F.concat_ws("|", F.lit(f"{seed}|order"), ident, F.col("no").cast("string")))
    copy, order = free("copy", docs.columns), free("shuffle_key", docs.columns)
    return copies.select(*(F.col(f"d.`{c}`").alias(c) for c in docs.columns), F.col("no").cast("int").alias(copy), key.alias(order)).orderBy(F.col(order))


def op2_mixing(spark, sf_dir: str) -> DataFrame:
    return replicate(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "source", "text"))


OP2_SQL = f"""
WITH sizes AS (
  SELECT source, sum(length(text)) AS size FROM documents GROUP BY source HAVING sum(length(text)) > 0
), rate AS (
  SELECT source, (1.0::DOUBLE * 1.0::DOUBLE * (SELECT sum(size) FROM sizes)::DOUBLE) / ((SELECT count(*) FROM sizes)::DOUBLE * size::DOUBLE) AS rate FROM sizes
), part AS (
  SELECT source, ceil(rate / {MAX_RATE})::BIGINT AS draws, rate / ceil(rate / {MAX_RATE}) AS mean FROM rate
), term AS (
  SELECT source, n, exp(-mean + n * ln(mean) - lgamma(n + 1)) AS p FROM part, range(0, {TERMS + 1}) t(n)
), cdf AS (
  SELECT source, list(c ORDER BY n) AS cdf FROM (SELECT source, n, sum(p) OVER (PARTITION BY source ORDER BY n) AS c FROM term) GROUP BY source
), times AS (
  SELECT doc_id, d.source, text, list_sum(list_transform(range(1, draws + 1), lambda i: len(list_filter(cdf, lambda x: x < (('0x' || substr(md5('mix|' || doc_id || '|' || i), 1, 13))::BIGINT::DOUBLE + 0.5) / 4503599627370496.0)))) AS times
  FROM documents d JOIN part p ON d.source IS NOT DISTINCT FROM p.source JOIN cdf c ON d.source IS NOT DISTINCT FROM c.source
), copies AS (
  SELECT doc_id, source, text, unnest(range(1, times::BIGINT + 1))::INTEGER AS copy FROM times WHERE times > 0
)
SELECT doc_id, source, text, copy, md5('mix|order|' || doc_id || '|' || copy) AS shuffle_key FROM copies
"""
