"""Reports and result shaping over searches: workload counts, pivots, totals, per-query functions."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.aggregates import kth_least
from ..operators import box_index, coords, costs, dimension, foci, scan
from ..sources import datasets as D
from ..sources.store import saved
from . import oracles as O

#: radii at which about a third and about a half of the set is an answer
LARGE = {"vec64": (1.369, 1.414), "words_en": (6.0, 7.0)}
SWEEP = (0.53, 0.64)  # about 7 and 31 percent of vec16


def _set(spark: SparkSession, sf: str, name: str) -> tuple[D.ObjectSet, DataFrame]:
    os = {"vec64": D.vec64, "vec16": D.vec16, "words_en": D.words_en}[name](spark, sf)
    os = D.ObjectSet(saved(os.df.select("oid", "payload")), os.metric, os.dim)
    return os, saved(D.asked(os))


def _means(search: scan.Search, q: DataFrame, *named: Column) -> DataFrame:
    """One row: mean distances and answers a query."""
    d = costs.distances(search, q).agg(F.round(F.avg("distances"), 6).alias("distances"))
    a = search.rows.agg((F.count(F.lit(1)).cast("double")).alias("found"))
    n = q.agg(F.count(F.lit(1)).alias("asked"))
    return d.crossJoin(a).crossJoin(n).select(*named, "distances", F.round(F.col("found") / F.col("asked"), 6).alias("answers"))


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def foci_sweep(spark, sf, most: int = 8) -> DataFrame:
    """Mean distances of the focal scan by number of foci (a prefix of one hull) and radius."""
    os, q = _set(spark, sf, "vec16")
    base, rows = foci.hull(os, most), []
    for m in range(1, most + 1):
        c = coords.compute(os, base.first(m)).stored()
        rows += [_means(scan.focal_range(c, q, r), q, F.lit(m).alias("m"), F.lit(r).alias("radius")) for r in SWEEP]
    return _union(rows)


def large_answers(spark, sf) -> DataFrame:
    """How many distances are left where a third or half of the set answers, under a cheap and a costly metric."""
    rows = []
    for name, radii in LARGE.items():
        os, q = _set(spark, sf, name)
        c = coords.compute(os, foci.hull(os, 4)).stored()
        for r in radii:
            for method, search in (("plain", scan.plain_range(os, q, r)), ("focal", scan.focal_range(c, q, r))):
                rows.append(_means(search, q, F.lit(name).alias("dataset"), F.lit(method).alias("method"), F.lit(r).alias("radius")))
    return _union(rows)


def comparison(spark, sf) -> DataFrame:
    """Scan, focal scan and box index with the same foci on words; the two focal ones compute the same distances."""
    os, q = _set(spark, sf, "words_en")
    c = coords.compute(os, foci.hull(os, 4)).stored()
    box, rows = box_index.build(c, cap=256), []
    for r in (1.0, 2.0, 3.0):
        for method, search in (("plain", scan.plain_range(os, q, r)), ("focal", scan.focal_range(c, q, r)), ("box", box.range(q, r))):
            rows.append(_means(search, q, F.lit(method).alias("method"), F.lit(r).alias("radius")))
    return _union(rows)


def updates(spark, sf) -> DataFrame:
    """Answers after inserting half of the vectors in two batches and after taking them out again, under the first foci."""
    os, q = _set(spark, sf, "vec16")
    part = F.pmod(F.col("oid"), F.lit(4))
    old = os.where(part < 2)
    now = coords.compute(old, foci.hull(old, 5))
    rows = []
    for step, change in enumerate((None, os.where(part == 2), os.where(part == 3), os.where(part >= 2))):
        if change is not None:
            now = coords.delete(now, change.df.select("oid")) if step == 3 else coords.insert(now, change)
        now = now.stored()
        found = scan.focal_range(now, q, SWEEP[0]).rows
        rows.append(found.agg(F.count(F.lit(1)).alias("answers"), F.round(F.sum("dist"), 4).alias("total")).select(F.lit(step).alias("step"), "answers", "total"))
    return _union(rows)


def other_sets(spark, sf) -> DataFrame:
    """Answers and distances on daily series, document shingles and page addresses."""
    rows = []
    for name, os, m, r in (("series", D.user_series(spark, sf), 4, 150.0), ("shingles", D.doc_shingles(spark, sf), 3, 0.5), ("urls", D.url_words(spark, sf), 4, 20.0)):
        os = D.ObjectSet(saved(os.df.select("oid", "payload")), os.metric, os.dim)
        q = saved(D.asked(os))
        c = coords.compute(os, foci.hull(os, m)).stored()
        rows.append(_means(scan.focal_range(c, q, r), q, F.lit(name).alias("dataset"), F.lit(r).alias("radius")))
    return _union(rows)


def lateral_knn(spark, sf, k: int = 10) -> DataFrame:
    """k nearest as a lateral join: for each query the first k of a correlated ordered subquery."""
    os, q = _set(spark, sf, "vec64")
    near = os.df.withColumn("dist", os.distance(F.col("payload"), F.col("q").outer())).orderBy("dist", "oid").limit(k).select("oid", "dist")
    found = q.lateralJoin(near)
    rank = F.row_number().over(Window.partitionBy("qid").orderBy("dist", "oid"))
    return found.select("qid", rank.alias("rank"), "oid", F.round("dist", 6).alias("dist"))


def pivot_by_foci(spark, sf) -> DataFrame:
    """Candidates of every query, a column for each number of foci."""
    os, q = _set(spark, sf, "vec64")
    per = coords.shrinkage(coords.compute(os, foci.hull(os, 4)).stored(), q, 1.195)
    return per.groupBy("qid").pivot("m", [1, 2, 3, 4]).agg(F.first("candidates")).select("qid", *(F.col(str(m)).alias(f"m{m}") for m in range(1, 5)))


def _costs(spark, sf) -> DataFrame:
    os, q = _set(spark, sf, "vec64")
    c = coords.compute(os, foci.hull(os, 4)).stored()
    runs = (("plain", "range", scan.plain_range(os, q, 1.195)), ("focal", "range", scan.focal_range(c, q, 1.195)), ("plain", "knn", scan.plain_knn(os, q, 10)))
    return _union([costs.distances(s, q).select(F.lit(m).alias("method"), F.lit(k).alias("query_kind"), "distances") for m, k, s in runs])


def cost_rollup(spark, sf) -> DataFrame:
    return _costs(spark, sf).rollup("method", "query_kind").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("distances"), 6).alias("distances"), F.grouping_id().alias("level"))


def cost_sets(spark, sf) -> DataFrame:
    per = _costs(spark, sf).groupingSets([["method"], ["query_kind"], []], "method", "query_kind")
    return per.agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("distances"), 6).alias("distances"))


def kth_distance(spark, sf, k: int = 5) -> DataFrame:
    """Radius of the k nearest by a user-defined aggregate (grouped Arrow batches), for vectors."""
    os, q = _set(spark, sf, "vec16")
    near = scan.plain_range(os, q, SWEEP[1]).rows
    return near.groupBy("qid").agg(kth_least(k)("dist").alias("radius")).where("radius is not null").select("qid", F.round("radius", 6).alias("radius"))


def json_filtered(spark, sf) -> DataFrame:
    """Events selected by an attribute inside their JSON payload; the schema is stated, nothing is inferred."""
    t = spark.read.parquet(f"{sf}/events.parquet").select("event_id", "user_id", F.from_json("props", "k int").alias("p"), "value")
    return t.where("p.k between 20 and 29").groupBy("user_id", F.col("p.k").alias("k")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"))


def series_windows(spark, sf) -> DataFrame:
    """Analytic functions over each user's events: previous value, second value, rank, and the sum of the last hour."""
    t = spark.read.parquet(f"{sf}/events.parquet").select("event_id", "user_id", "ts", "value", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    order = Window.partitionBy("user_id").orderBy("us", "event_id")
    hour = Window.partitionBy("user_id").orderBy("us").rangeBetween(-3_600_000_000, 0)
    return t.select("event_id", F.lag("value").over(order).alias("before"), F.nth_value("value", 2).over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("second"), F.dense_rank().over(Window.partitionBy("user_id").orderBy(F.desc("value"))).alias("place"), F.round(F.sum("value").over(hour), 4).alias("last_hour"))


def approx_distinct(spark, sf) -> DataFrame:
    """Distinct words by language: exact, and whether the sketch of at most 2 % relative deviation is within 10 %."""
    w = spark.read.parquet(f"{sf}/documents.parquet").select("lang", F.explode(F.filter(F.split(F.lower("text"), "[^a-z]+"), lambda x: x != "")).alias("w"))
    per = w.groupBy("lang").agg(F.count_distinct("w").alias("words"), F.approx_count_distinct("w", 0.02).alias("about"))
    return per.select("lang", "words", (F.abs(F.col("about") - F.col("words")) <= 0.1 * F.col("words")).alias("near"))


def radius_estimate(spark, sf, k: int = 10) -> DataFrame:
    """The estimated radius of k neighbours beside the true one of every query."""
    os, q = _set(spark, sf, "vec16")
    r = dimension.radius_for_k(dimension.pairs(os), os.df.count(), k)
    err = costs.radius_error(r, scan.plain_knn(os, q, k), k)
    return err.select("qid", F.round("true_radius", 6).alias("true_radius"), F.round("ratio", 3).alias("ratio"))


def candidate_pages(spark, sf) -> DataFrame:
    """M2: pages of 32 objects in order of arrival that a focal range search reads for its candidates."""
    os, q = _set(spark, sf, "vec64")
    search = scan.focal_range(coords.compute(os, foci.hull(os, 4)).stored(), q, 1.12)
    page = box_index.ordered_number(os.df.select("oid"), "oid").select("oid", F.floor(F.col("number") / 32).alias("page"))
    return costs.pages(search, page)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "workload_foci_sweep": foci_sweep,
    "workload_large_answers": large_answers,
    "workload_comparison_range": comparison,
    "workload_updates": updates,
    "workload_other_sets": other_sets,
    "lateral_knn_l2": lateral_knn,
    "pivot_candidates_by_foci": pivot_by_foci,
    "cost_by_method_rollup": cost_rollup,
    "cost_by_grouping_sets": cost_sets,
    "kth_distance_aggregate": kth_distance,
    "json_attribute_filter": json_filtered,
    "series_analytic_windows": series_windows,
    "approx_distinct_words": approx_distinct,
    "radius_for_k_estimate": radius_estimate,
    "cost_pages_range": candidate_pages,
}


# --- the same by brute force, in SQL


def _focal_counts(objects: str, metric: str, m: int, r: float) -> str:
    """Mean candidates plus m and mean answers of a focal range search (columns distances, answers, n)."""
    c = lambda j, x: O._dist(metric, x, f"f{j}.p")
    y = ", ".join(f"f{j}" for j in range(1, m + 1))
    return f"""{O._hull(objects, metric, m)}, q AS (SELECT oid AS qid, p AS q FROM objs WHERE {O._is_asked(objects)}),
      oc AS MATERIALIZED (SELECT objs.oid, objs.p, {', '.join(f"{c(j, 'objs.p')} AS c{j}" for j in range(1, m + 1))} FROM objs, {y}),
      qc AS MATERIALIZED (SELECT q.qid, q.q, {', '.join(f"{c(j, 'q.q')} AS y{j}" for j in range(1, m + 1))} FROM q, {y}),
      x AS (SELECT {O._dist(metric, 'p', 'q')} <= {r} AS hit, {' AND '.join(f'abs(c{j} - y{j}) <= {r} + 1e-9 * {max(1.0, r)}' for j in range(1, m + 1))} AS near FROM oc, qc)
      SELECT round((SELECT count(*) FROM x WHERE near) / (SELECT count(*) FROM q)::DOUBLE + {m}, 6) AS distances, round((SELECT count(*) FROM x WHERE hit) / (SELECT count(*) FROM q)::DOUBLE, 6) AS answers, (SELECT count(*) FROM objs)::DOUBLE AS n"""


def _half_vectors(upto: int) -> str:
    return f"SELECT * FROM ({O._vec(16)}) WHERE oid % 4 < {upto}"


def oracle_sql() -> dict[str, str]:
    vec, v16, words = O._vec(64), O._vec(16), O.WORDS
    both = lambda *rows: " UNION ALL ".join(rows)
    out = {"lateral_knn_l2": O._knn(vec, "l2", 10)}
    one = _focal_one(v16, "l2")
    out["workload_foci_sweep"] = both(*(f"SELECT {m}::INTEGER AS m, {r}::DOUBLE AS radius, distances, answers FROM ({one.format(r=r) if m == 1 else _focal_counts(v16, 'l2', m, r)})" for m in range(1, 9) for r in SWEEP))
    out["workload_large_answers"] = both(
        *(f"SELECT '{name}' AS dataset, k AS method, {r}::DOUBLE AS radius, CASE k WHEN 'plain' THEN n ELSE distances END AS distances, answers FROM ({_focal_counts(objects, metric, 4, r)}), (VALUES ('plain'), ('focal')) t(k)" for name, objects, metric in (("vec64", vec, "l2"), ("words_en", words, "edit")) for r in LARGE[name])
    )
    out["workload_comparison_range"] = both(*(f"SELECT k AS method, {r}::DOUBLE AS radius, CASE k WHEN 'plain' THEN n ELSE distances END AS distances, answers FROM ({_focal_counts(words, 'edit', 4, r)}), (VALUES ('plain'), ('focal'), ('box')) t(k)" for r in (1.0, 2.0, 3.0)))
    out["workload_updates"] = both(*(f"SELECT {step}::INTEGER AS step, count(*) AS answers, round(sum(d), 4) AS total FROM (SELECT {O._dist('l2', 'o.p', 'q.p')} AS d FROM ({_half_vectors(upto)}) o, (SELECT p FROM ({v16}) WHERE oid % 50 = 0) q) WHERE d <= {SWEEP[0]}" for step, upto in enumerate((2, 3, 4, 2))))
    out["workload_other_sets"] = both(*(f"SELECT '{name}' AS dataset, {r}::DOUBLE AS radius, distances, answers FROM ({_focal_counts(objects, metric, m, r)})" for name, objects, metric, m, r in (("series", O.SERIES, "l2", 4, 150.0), ("shingles", O.DOCS, "jaccard", 3, 0.5), ("urls", O.URLS, "edit", 4, 20.0))))
    out["pivot_candidates_by_foci"] = f"SELECT qid, {', '.join(f'max(candidates) FILTER (m = {m}) AS m{m}' for m in range(1, 5))} FROM ({O._candidates(4, 1.195)}) GROUP BY qid"
    per = f"""SELECT 'focal' AS method, 'range' AS query_kind, candidates + 4 AS distances FROM ({O._candidates(4, 1.195)}) WHERE m = 4
      UNION ALL SELECT 'plain', k, (SELECT count(*) FROM embeddings) FROM embeddings, (VALUES ('range'), ('knn')) t(k) WHERE vec_id % 50 = 0"""
    out["cost_by_method_rollup"] = f"SELECT method, query_kind, count(*) AS n, round(avg(distances), 6) AS distances, (grouping(method) * 2 + grouping(query_kind))::BIGINT AS level FROM ({per}) GROUP BY ROLLUP (method, query_kind)"
    out["cost_by_grouping_sets"] = f"SELECT method, query_kind, count(*) AS n, round(avg(distances), 6) AS distances FROM ({per}) GROUP BY GROUPING SETS ((method), (query_kind), ())"
    out["kth_distance_aggregate"] = f"SELECT qid, dist AS radius FROM ({O._knn(v16, 'l2', 5)}) WHERE rank = 5 AND dist <= {SWEEP[1]}"
    out["json_attribute_filter"] = "SELECT user_id, k, count(*) AS n, round(sum(value), 4) AS total FROM (SELECT user_id, value, json_extract(props, '$.k')::INTEGER AS k FROM events) WHERE k BETWEEN 20 AND 29 GROUP BY user_id, k"
    out["series_analytic_windows"] = """SELECT event_id, lag(value) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before, nth_value(value, 2) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second,
      dense_rank() OVER (PARTITION BY user_id ORDER BY value DESC)::INTEGER AS place, round(sum(value) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW), 4) AS last_hour FROM events"""
    out["approx_distinct_words"] = "SELECT lang, count(DISTINCT w) AS words, true AS near FROM (SELECT lang, unnest(regexp_split_to_array(lower(text), '[^a-z]+')) AS w FROM documents) WHERE w <> '' GROUP BY lang"
    out["radius_for_k_estimate"] = f"""SELECT qid, dist AS true_radius, round(pow(10.0 / ((SELECT count(*) FROM embeddings) - 1) / exp(intercept), 1 / d2) / true_dist, 3) AS ratio
      FROM (SELECT qid, dist, d AS true_dist FROM ({_nearest_exact(v16, 10)})), ({O._dimension_pairs().replace(', 4)', ', 12)')})"""
    out["cost_pages_range"] = _pages_sql(vec, 4, 1.12)
    return out


def _focal_one(objects: str, metric: str) -> str:
    """The same with the first focus of a hull alone; the radius is left open."""
    d = lambda x: O._dist(metric, x, "f1.p")
    return f"""{O._hull(objects, metric, 2)}, q AS (SELECT oid AS qid, p AS q FROM objs WHERE {O._is_asked(objects)}),
      x AS (SELECT {O._dist(metric, 'objs.p', 'q.q')} <= {{r}} AS hit, abs({d('objs.p')} - {d('q.q')}) <= {{r}} + 1e-9 AS near FROM objs, q, f1)
      SELECT round((SELECT count(*) FROM x WHERE near) / (SELECT count(*) FROM q)::DOUBLE + 1, 6) AS distances, round((SELECT count(*) FROM x WHERE hit) / (SELECT count(*) FROM q)::DOUBLE, 6) AS answers"""


def _nearest_exact(objects: str, k: int) -> str:
    return f"{O._with(objects)} SELECT qid, round(d, 6) AS dist, d FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY d, oid) AS rank FROM (SELECT qid, oid, {O._dist('l2')} AS d FROM objs, q)) WHERE rank = {k}"


def _pages_sql(objects: str, m: int, r: float) -> str:
    c = lambda j, x: O._dist("l2", x, f"f{j}.p")
    near = " AND ".join(f"abs({c(j, 'o.p')} - {c(j, 'q.p')}) <= {r} + 1e-9 * {max(1.0, r)}" for j in range(1, m + 1))
    return f"""{O._hull(objects, 'l2', m)}, n AS (SELECT oid, p, row_number() OVER (ORDER BY oid) - 1 AS number FROM objs)
      SELECT q.oid AS qid, count(DISTINCT o.number // 32) AS object_pages FROM n o, (SELECT oid, p FROM objs WHERE {O._is_asked(objects)}) q, {', '.join(f'f{j}' for j in range(1, m + 1))} WHERE {near} GROUP BY q.oid"""
