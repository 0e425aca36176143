"""The experiments on the given tables: each returns a report DataFrame (exact counts with SQL: plans/reports.py).

Report rows: method, dataset, query_kind, param, m, distances (mean per query), coord_pages,
object_pages (means), seconds (all queries), answers (mean).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import box_index, coords, costs, dimension, foci, metric_tree, scan, sorted_index
from .sources import datasets as D
from .sources.store import saved

REPORT = "method string, dataset string, query_kind string, param double, m int, distances double, coord_pages double, object_pages double, seconds double, answers double"
SETS = {"vec16": D.vec16, "vec64": D.vec64, "item4": D.item4, "item30": D.item30, "words_en": D.words_en, "order2": D.order2, "user_series": D.user_series, "doc_shingles": D.doc_shingles, "url_words": D.url_words}
PAGE = 64


def load(spark: SparkSession, sf: str, name: str) -> D.ObjectSet:
    os = SETS[name](spark, sf)
    return D.ObjectSet(saved(os.df.select("oid", "payload")), os.metric, os.dim)


def measure(search: scan.Search, q: DataFrame, n: int, page_of: DataFrame | None = None) -> tuple:
    """(distances, coord_pages, object_pages, seconds, answers)."""
    seconds = costs.seconds(search.rows)
    d = costs.distances(search, q).agg(F.avg("distances")).first()[0]
    c = costs.coord_pages(search, q, n, PAGE).agg(F.avg("coord_pages")).first()[0]
    o = costs.pages(search, page_of).agg(F.avg("object_pages")).first()[0] if page_of is not None else None
    a = search.rows.count() / max(1, q.count())
    return d, c, o, seconds, a


def _report(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, REPORT)


def radii(os: D.ObjectSet, shares: list[float], sample: int = 400) -> list[float]:
    """Radii that hold the given shares of pairs."""
    return list(dimension.pair_distances(os, sample).select(F.percentile("d", shares)).first()[0])


def foci_sweep(spark, sf, name: str = "vec16", counts: list[int] | None = None, n_queries: int = 100) -> DataFrame:
    """Distances and time against the number of foci; range at 7 % and 31 %, and 10 neighbours."""
    os = load(spark, sf, name)
    n, q = os.df.count(), saved(D.centers(os, n_queries))
    fit = dimension.pairs(os, 400)
    counts = counts or list(range(1, dimension.foci_max(fit.d2) + 3))
    base = foci.hull(os, max(counts))
    rs = radii(os, [0.07, 0.31])
    rows = []
    for m in counts:
        c = coords.compute(os, base.first(m)).stored()
        for kind, param, search in [("range", r, scan.focal_range(c, q, r)) for r in rs] + [("knn", 10.0, scan.focal_knn(c, q, 10))]:
            d, cp, op, s, a = measure(search, q, n)
            rows.append(("focal_scan", name, kind, float(param), m, d, cp, op, s, a))
    return _report(spark, rows)


def comparison(spark, sf, name: str, kind: str = "range", params: list[float] | None = None, m: int | None = None, n_queries: int = 100, cap: int = 128) -> DataFrame:
    """All access methods over several radii or numbers of neighbours."""
    os = load(spark, sf, name)
    n, q = os.df.count(), saved(D.centers(os, n_queries))
    fit = dimension.pairs(os, 400)
    m = m or dimension.foci_min(fit.d2)
    c = coords.compute(os, foci.hull(os, m)).stored()
    box, tree, index = box_index.build(c, cap=cap), metric_tree.build(os, cap=cap), sorted_index.build(c)
    focal_tree = tree.with_foci(c)
    raw = box_index.build_raw(os, cap=cap) if os.metric.kind == "vector" else None
    page_of = saved(box.pages("leaf", PAGE))
    params = params or ([1.0, 2.0, 3.0, 4.0, 5.0] if os.metric.integer else radii(os, [0.001, 0.01, 0.07, 0.31, 0.5])) if kind == "range" else params or [1.0, 5.0, 10.0, 20.0]
    rows = []
    for p in params:
        k = int(p)
        if kind == "range":
            runs = {"plain_scan": lambda: scan.plain_range(os, q, p), "focal_scan": lambda: scan.focal_range(c, q, p), "sorted_index": lambda: index.range(q, p), "box_index": lambda: box.range(q, p), "metric_tree": lambda: tree.range(q, p), "focal_tree": lambda: focal_tree.range(q, p)}
            if raw:
                runs["raw_box"] = lambda: raw.range(q, p)
        else:
            runs = {"plain_scan": lambda: scan.plain_knn(os, q, k), "focal_scan": lambda: scan.focal_knn(c, q, k), "sorted_index": lambda: index.knn(q, k, fit, n), "box_index": lambda: box.knn(q, k), "metric_tree": lambda: tree.knn(q, k), "focal_tree": lambda: focal_tree.knn(q, k)}
            if raw:
                runs["raw_box"] = lambda: raw.knn(q, k)
        for method, run in runs.items():
            d, cp, op, s, a = measure(run(), q, n, page_of)
            rows.append((method, name, kind, float(p), m, d, cp, op, s, a))
    return _report(spark, rows)


def scalability(spark, sf, name: str = "item30", shares: tuple[float, ...] = (0.125, 0.25, 0.5, 1.0), r: float = 0.9, k: int = 10, n_queries: int = 50) -> DataFrame:
    """Nested md5 prefixes of the set; foci from a 10 % sample; param is the number of objects."""
    os = load(spark, sf, name)
    q = saved(D.centers(os, n_queries))
    m = dimension.foci_min(dimension.pairs(os, 400).d2)
    rows = []
    for share in shares:
        limit = f"{round(share * 256):02x}" if share < 1 else "zz"
        part = D.ObjectSet(saved(os.df.where(F.substring(F.md5(F.concat(F.lit("n"), F.col("oid").cast("string"))), 1, 2) < limit)), os.metric, os.dim)
        n = part.df.count()
        c = coords.compute(part, foci.hull(part, m, sample=0.10)).stored()
        box = box_index.build(c, cap=512)
        for method, kind, search in (("focal_scan", "range", scan.focal_range(c, q, r)), ("box_index", "range", box.range(q, r)), ("box_index", "knn", box.knn(q, k)), ("focal_scan", "knn", scan.focal_knn(c, q, k))):
            d, cp, op, s, a = measure(search, q, n)
            rows.append((method, name, kind, float(n), m, d, cp, op, s, a))
    return _report(spark, rows)


def growth(report: DataFrame) -> DataFrame:
    """M12 over W6: exponent of distances in the number of objects, by method and query kind."""
    return costs.growth(report, "param", "distances", ("method", "query_kind"))


def same_counts(spark, sf, name: str = "item4", r: float = 0.13) -> DataFrame:
    """With the same foci, focal scan and box index compute the same distances."""
    os = load(spark, sf, name)
    q = saved(D.centers(os, 20))
    c = coords.compute(os, foci.hull(os, 5)).stored()
    a = costs.distances(scan.focal_range(c, q, r), q).withColumnRenamed("distances", "focal_scan")
    b = costs.distances(box_index.build(c).range(q, r), q).withColumnRenamed("distances", "box_index")
    return a.join(b, "qid")


def sampled_foci(spark, sf, name: str = "words_en", r: float = 3.0, m: int = 6) -> DataFrame:
    """Candidates with foci from the whole set, from a 10 % sample, at random, and farthest-first."""
    os = load(spark, sf, name)
    n, q = os.df.count(), saved(D.centers(os, 50))
    rows = []
    for method, base in (("hull", foci.hull(os, m)), ("hull_sampled", foci.hull(os, m, sample=0.10)), ("random", foci.random(os, m)), ("farthest_first", foci.maxmin(os, m))):
        d, cp, op, s, a = measure(scan.focal_range(coords.compute(os, base).stored(), q, r), q, n)
        rows.append((method, name, "range", r, m, d, cp, op, s, a))
    return _report(spark, rows)


def page_order(spark, sf, name: str = "item4", r: float = 0.05) -> DataFrame:
    """Object pages in leaf order and in order of arrival."""
    os = load(spark, sf, name)
    n, q = os.df.count(), saved(D.centers(os, 50))
    index = box_index.build(coords.compute(os, foci.hull(os, 5)), cap=256)
    rows = []
    for order in ("leaf", "arrival"):
        d, cp, op, s, a = measure(index.range(q, r), q, n, saved(index.pages(order, PAGE)))
        rows.append((order, name, "range", r, 5, d, cp, op, s, a))
    return _report(spark, rows)


def large_answers(spark, sf, names: tuple[str, ...] = ("vec64", "words_en"), shares: tuple[float, ...] = (0.01, 0.1, 0.31, 0.5), m: int = 5, n_queries: int = 50) -> DataFrame:
    """Distances and seconds of plain and focal scan where up to half of the set answers, under a cheap and a costly metric."""
    rows = []
    for name in names:
        os = load(spark, sf, name)
        n, q = os.df.count(), saved(D.centers(os, n_queries))
        c = coords.compute(os, foci.hull(os, m)).stored()
        for r in radii(os, list(shares)):
            for method, search in (("plain_scan", scan.plain_range(os, q, r)), ("focal_scan", scan.focal_range(c, q, r))):
                d, cp, op, s, a = measure(search, q, n)
                rows.append((method, name, "range", float(r), m, d, cp, op, s, a))
    return _report(spark, rows)


def line_dimension(spark) -> DataFrame:
    """A line has dimension 1 in the plane and in five dimensions."""
    rows = []
    for dim in (2, 5):
        points = [(i, [i / 10 * (j + 1) for j in range(dim)]) for i in range(100)]
        fit = dimension.pairs(D.inline(spark, points, "l2", dim), 100)
        rows.append((dim, fit.d2, dimension.foci_min(round(fit.d2, 1))))
    return spark.createDataFrame(rows, "embedding int, d2 double, m int")
