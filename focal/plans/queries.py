"""The engine's queries on the given tables, for the driver."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.metrics import axiom_violations, get
from ..operators import box_index, coords, costs, dimension, foci, metric_tree, scan, sorted_index
from ..sources import datasets as D
from ..streaming import streams
from . import reports

R_VEC, R_WORD, K_VEC, K_WORD = 1.195, 3.0, 10, 5
M = 6


def _vec(spark, sf):
    return D.vec64(spark, sf)


def _range_out(rows: DataFrame) -> DataFrame:
    return rows.select("qid", "oid", F.round("dist", 6).alias("dist"))


def _knn_out(rows: DataFrame) -> DataFrame:
    return rows.select("qid", F.col("rank").cast("int").alias("rank"), "oid", F.round("dist", 6).alias("dist"))


def _setup(spark: SparkSession, sf: str, kind: str):
    os = D.ObjectSet(_stored(_vec(spark, sf).df.select("oid", "payload")), get("l2"), 64) if kind == "l2" else D.ObjectSet(_stored(D.words_en(spark, sf).df), get("edit"))
    return os, _stored(D.asked(os))


def _stored(frame: DataFrame) -> DataFrame:
    from ..sources.store import saved

    return saved(frame)


def _coords(os: D.ObjectSet, m: int = M) -> coords.Coordinates:
    return coords.compute(os, foci.hull(os, m)).stored()


def _range(kind: str, method: str) -> Callable:
    def run(spark, sf):
        os, q = _setup(spark, sf, kind)
        r = R_VEC if kind == "l2" else R_WORD
        if method == "plain":
            return _range_out(scan.plain_range(os, q, r).rows)
        if method == "rawbox":
            return _range_out(box_index.build_raw(os, cap=64).range(q, r).rows)
        if method == "tree":
            return _range_out(metric_tree.build(os).range(q, r).rows)
        c = _coords(os)
        found = {
            "focal": lambda: scan.focal_range(c, q, r),
            "sorted": lambda: sorted_index.build(c).range(q, r),
            "sorted_semi": lambda: sorted_index.build(c).range(q, r, "semi"),
            "sorted_intersect": lambda: sorted_index.build(c).range(q, r, "intersect"),
            "sorted_residual": lambda: sorted_index.build(c).range(q, r, "residual"),
            "box": lambda: box_index.build(c, cap=64).range(q, r),
            "box_zorder": lambda: box_index.build(c, cap=64, order="zorder").range(q, r),
            "focaltree": lambda: metric_tree.build(os).with_foci(c).range(q, r),
            "wrapped_rawbox": lambda: metric_tree.FocalAccess(box_index.build_raw(os, cap=64), c).range(q, r),
        }[method]()
        return _range_out(found.rows)

    return run


def _knn(kind: str, method: str, k: int | None = None) -> Callable:
    def run(spark, sf):
        os, q = _setup(spark, sf, kind)
        n = k or (K_VEC if kind == "l2" else K_WORD)
        if method == "plain":
            return _knn_out(scan.plain_knn(os, q, n).rows)
        if method == "rawbox":
            return _knn_out(box_index.build_raw(os, cap=64).knn(q, n).rows)
        if method == "tree":
            return _knn_out(metric_tree.build(os).knn(q, n).rows)
        c = _coords(os)
        if method.endswith("radius"):
            fit, size = dimension.pairs(os), os.df.count()
            index = sorted_index.build(c) if method.startswith("sorted") else box_index.build(c, cap=64)
            return _knn_out((index.knn(q, n, fit, size) if method.startswith("sorted") else index.knn(q, n, "radius", fit, size)).rows)
        found = {"focal": lambda: scan.focal_knn(c, q, n), "box_dive": lambda: box_index.build(c, cap=64).knn(q, n), "focaltree": lambda: metric_tree.build(os).with_foci(c).knn(q, n)}[method]()
        return _knn_out(found.rows)

    return run


def _other_metric(metric: str, r: float) -> Callable:
    def run(spark, sf):
        os = D.vec16(spark, sf).with_metric(metric)
        q = D.asked(os)
        return _range_out(scan.focal_range(coords.compute(os, foci.hull(os, M)), q, r).rows)

    return run


def _knn_jaccard(spark, sf):
    os = D.doc_shingles(spark, sf)
    q = D.asked(os)
    return _knn_out(scan.focal_knn(_coords(os, 3), q, 5).rows)


def _range_url(spark, sf):
    os = D.url_words(spark, sf)
    return _range_out(scan.focal_range(coords.compute(os, foci.hull(os, 4)), D.asked(os), 25).rows)


def _item30(method: str) -> Callable:
    def run(spark, sf):
        os = D.ObjectSet(_stored(D.item30(spark, sf).df.select("oid", "payload")), get("l2"), 30)
        q = _stored(D.asked(os))
        c = coords.compute(os, foci.hull(os, 9, sample=0.10)).stored()
        if method == "range":
            return _range_out(scan.focal_range(c, q, 0.5).rows)
        return _knn_out(box_index.build(c, cap=512).knn(q, 10).rows)

    return run


def _hull(kind: str, sample: float | None = None) -> Callable:
    def run(spark, sf):
        os, _ = _setup(spark, sf, kind)
        base = foci.hull(os, 4, sample=sample)
        return base.table(spark).select("focus_no", "oid", F.round("edge", 6).alias("edge"))

    return run


def _foci(method: str) -> Callable:
    def run(spark, sf):
        os = D.vec16(spark, sf)
        if method == "maxmin":
            base = foci.maxmin(os, 4)
        elif method == "random":
            base = foci.random(os, 4)
        elif method == "pair":
            base = foci.farthest_pair(os)
        else:
            few = D.ObjectSet(os.df.orderBy("oid").limit(30), os.metric, os.dim)
            base = foci.exhaustive(few, 2, D.centers(few, 5), 0.5)
        return base.table(spark).select("focus_no", "oid", F.round("edge", 6).alias("edge"))

    return run


def _coordinates(kind: str) -> Callable:
    def run(spark, sf):
        os, _ = _setup(spark, sf, kind)
        c = coords.compute(os, foci.hull(os, 3))
        return c.df.select("oid", *(F.round(x, 6).alias(x) for x in c.names))

    return run


def _region_by_label(spark, sf):
    os = _vec(spark, sf)
    found = coords.of_collection(coords.compute(os, foci.hull(os, 3), ("label",)), ["label"])
    return found.select("label", *(F.round(x, 6).alias(x) for x in found.columns if x != "label"))


def _candidates_by_m(spark, sf):
    os, q = _setup(spark, sf, "l2")
    return coords.shrinkage(_coords(os, 5), q, R_VEC)


def _bounds_check(spark, sf):
    os, q = _setup(spark, sf, "l2")
    c = _coords(os)
    y = F.broadcast(coords.of_query(os, c.base, q))
    met = c.df.join(os.df.select("oid", "payload"), "oid").crossJoin(y).withColumn("d", os.distance(F.col("payload"), F.col("q")))
    return met.agg(F.count(F.lit(1)).alias("pairs"), F.count(F.when(coords.lower_bound(c.base) > F.col("d") + 1e-9, 1)).alias("lower_violations"), F.count(F.when(coords.upper_bound(c.base) < F.col("d") - 1e-9, 1)).alias("upper_violations"))


def _axioms(kind: str) -> Callable:
    def run(spark, sf):
        os, _ = _setup(spark, sf, kind)
        few = os.df.select("oid", "payload").orderBy(F.md5(F.concat(F.lit("a"), F.col("oid").cast("string"))), "oid").limit(60)
        return axiom_violations(_stored(few), os.metric, os.dim)

    return run


def _dimension_pairs(spark, sf):
    os = D.vec16(spark, sf)
    fit = dimension.pairs(os)
    return spark.createDataFrame([(round(fit.d2, 4), round(fit.intercept, 4), round(fit.r_lo, 6), round(fit.r_hi, 6))], "d2 double, intercept double, r_lo double, r_hi double")


def _dimension_boxes(spark, sf):
    return dimension.box_curve(*dimension.vector_columns(D.item4(spark, sf)), levels=6).select("level", "cells", F.round("s2", 9).alias("s2"))


def _foci_count_rule(spark, sf):
    """The rule for the items of every return flag, from their dimension by box counting."""
    rows, names = dimension.vector_columns(D.item4(spark, sf), "l_returnflag")
    side = lambda level: F.pow(F.lit(2.0), -level)
    level = rows.select("l_returnflag", *names, F.explode(F.array(*(F.lit(k) for k in range(1, 7)))).alias("level"))
    cell = [F.floor(F.col(c) / side(F.col("level"))).alias(f"g{i}") for i, c in enumerate(names)]
    cells = level.select("l_returnflag", "level", *cell).groupBy("l_returnflag", "level", *(f"g{i}" for i in range(len(names)))).agg(F.count(F.lit(1)).alias("n"))
    per = cells.groupBy("l_returnflag", "level").agg(F.sum(F.col("n") * F.col("n")).alias("n2"))
    fit = per.groupBy("l_returnflag").agg(F.round(F.regr_slope(F.log(F.col("n2").cast("double")), F.log(side(F.col("level")))), 4).alias("d2"))
    return fit.select("l_returnflag", "d2", (F.ceil("d2") + 1).cast("int").alias("m_min"), (2 * F.ceil("d2") + 1).cast("int").alias("m_max"))


def _cost_distances(spark, sf):
    os, q = _setup(spark, sf, "l2")
    return costs.distances(scan.focal_range(_coords(os, 4), q, R_VEC), q)


def _cost_cube(spark, sf):
    os, q = _setup(spark, sf, "l2")
    c = _coords(os, 4)
    rows = None
    for name, kind, search in (("plain", "range", scan.plain_range(os, q, R_VEC)), ("focal", "range", scan.focal_range(c, q, R_VEC)), ("plain", "knn", scan.plain_knn(os, q, K_VEC))):
        one = costs.distances(search, q).select(F.lit(name).alias("method"), F.lit("vec64").alias("dataset"), F.lit(kind).alias("query_kind"), "distances")
        rows = one if rows is None else rows.unionByName(one)
    return costs.cube(rows).select("method", "dataset", "query_kind", F.round("distances", 6).alias("distances"), F.col("level").cast("long").alias("level"))


def _audit(spark, sf):
    os, q = _setup(spark, sf, "l2")
    c = _coords(os)
    exact, exact_knn = _stored(scan.plain_range(os, q, R_VEC).rows), _stored(scan.plain_knn(os, q, K_VEC).rows)
    box, tree = box_index.build(c, cap=64), metric_tree.build(os)
    found = None
    for name, rows, want in (("focal", scan.focal_range(c, q, R_VEC).rows, exact), ("sorted", sorted_index.build(c).range(q, R_VEC).rows, exact), ("box", box.range(q, R_VEC).rows, exact), ("tree", tree.range(q, R_VEC).rows, exact), ("focal_knn", scan.focal_knn(c, q, K_VEC).rows, exact_knn), ("box_knn", box.knn(q, K_VEC).rows, exact_knn), ("tree_knn", tree.knn(q, K_VEC).rows, exact_knn)):
        one = costs.audit(name, rows, want)
        found = one if found is None else found.unionByName(one)
    return found


def _items(spark, sf) -> D.ObjectSet:
    return D.ObjectSet(_stored(D.item4(spark, sf).df.select("oid", "payload")), get("l2"), 4)


def _half(os: D.ObjectSet, upper: bool) -> D.ObjectSet:
    first = F.substring(F.md5(F.concat(F.lit("h"), F.col("oid"))), 1, 1)
    return os.where(first >= "8" if upper else first < "8")


def _insert_then_query(spark, sf):
    os = _items(spark, sf)
    lower = _half(os, False)
    c = coords.insert(coords.compute(lower, foci.hull(lower, 5), ("payload",)), _half(os, True))
    return _range_out(scan.focal_range(c, _stored(D.asked(os)), 0.05).rows)


def _delete_then_query(spark, sf):
    os = _items(spark, sf)
    gone = _half(os, True).df.select("oid")
    c = coords.delete(coords.compute(os, foci.hull(os, 5)), gone)
    return _range_out(scan.focal_range(c.stored(), _stored(D.asked(os)), 0.05).rows)


def _rebase_then_query(spark, sf):
    os = _items(spark, sf)
    c = coords.rebase(coords.compute(os, foci.hull(os, 3), ("payload",)), foci.random(os, 4))
    return _range_out(scan.focal_range(c, _stored(D.asked(os)), 0.05).rows)


def _box_insert(spark, sf):
    os = _items(spark, sf)
    lower = _half(os, False)
    index = box_index.build(coords.compute(lower, foci.hull(lower, 5)), cap=512).insert(_half(os, True))
    return _range_out(index.compact().range(_stored(D.asked(os)), 0.05).rows)


def _leaf_order_pages(spark, sf):
    """1 where leaf order needs no more object pages than arrival order, on average."""
    os = _items(spark, sf)
    q = _stored(D.asked(os))
    index = box_index.build(coords.compute(os, foci.hull(os, 5), ("payload",)), cap=256)
    search = index.range(q, 0.05)
    mean = lambda order: costs.pages(search, index.pages(order, 64)).agg(F.avg("object_pages").alias(order))
    return mean("leaf").crossJoin(mean("arrival")).select((F.col("leaf") <= F.col("arrival")).cast("int").alias("leaf_order_wins"))


def _filtered_knn(spark, sf):
    os = _vec(spark, sf).where(F.col("label") == 3)
    q = D.asked(_vec(spark, sf))
    return _knn_out(scan.focal_knn(coords.compute(os, foci.hull(os, 4)), q, 5).rows)


def _filtered_range(spark, sf):
    os = D.doc_shingles(spark, sf).where(F.col("lang") == "fr")
    stored = D.ObjectSet(_stored(os.df.select("oid", "payload")), os.metric)
    c = coords.compute(stored, foci.hull(stored, 3), ("payload",)).stored()
    return _range_out(scan.focal_range(c, _stored(D.asked(stored)), 0.5).rows)


def self_join(c: coords.Coordinates, r: float, cells: float | None = None) -> DataFrame:
    """(a, b, dist) of all pairs within r: objects meet in cells of the first coordinate as wide as r, then pass the foci."""
    w = cells or max(r, 1e-9)
    s = r + c.os.metric.slack(r)
    cell = F.floor(F.col("c1") / w)
    left = c.df.select(F.col("oid").alias("a"), *(F.col(x).alias(f"a_{x}") for x in c.names)).withColumn("cell", F.explode(F.array(*(F.floor(F.col("a_c1") / w) + k for k in range(-1 - int(s // w), 2 + int(s // w))))))
    right = c.df.select(F.col("oid").alias("b"), *c.names).withColumn("cell", cell)
    near = left.join(right, "cell").where(F.col("a") < F.col("b"))
    for x in c.names:
        near = near.where((F.col(x) >= F.col(f"a_{x}") - s) & (F.col(x) <= F.col(f"a_{x}") + s))
    p = c.os.df.select("oid", "payload")
    met = near.select("a", "b").join(p.select(F.col("oid").alias("a"), F.col("payload").alias("pa")), "a").join(p.select(F.col("oid").alias("b"), F.col("payload").alias("pb")), "b")
    return met.withColumn("dist", c.os.distance(F.col("pa"), F.col("pb"))).where(F.col("dist") <= r).select("a", "b", "dist")


def _self_join(spark, sf):
    os = D.vec16(spark, sf)
    return self_join(_coords(os, 4), 0.36).select("a", "b", F.round("dist", 6).alias("dist"))


def _series_knn(spark, sf):
    os = D.ObjectSet(_stored(D.user_series(spark, sf).df), get("l2"), 30)
    return _knn_out(scan.focal_knn(_coords(os, 5), _stored(D.asked(os)), 5).rows)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    out: dict[str, Callable] = {}
    for x in ("plain", "focal", "sorted", "sorted_semi", "sorted_intersect", "sorted_residual", "box", "box_zorder", "rawbox", "tree", "focaltree", "wrapped_rawbox"):
        out[f"range_l2_{x}"] = _range("l2", x)
    for x in ("plain", "focal", "sorted_radius", "box_radius", "box_dive", "rawbox", "tree", "focaltree"):
        out[f"knn_l2_{x}"] = _knn("l2", x)
    for x in ("plain", "focal", "sorted", "box", "tree", "focaltree"):
        out[f"range_word_{x}"] = _range("word", x)
    for x in ("plain", "focal", "sorted_radius", "box_dive", "tree"):
        out[f"knn_word_{x}"] = _knn("word", x)
    out |= {"nn_l2": _knn("l2", "focal", 1), "nn_word": _knn("word", "focal", 1), "range_l1": _other_metric("l1", 1.5), "range_linf": _other_metric("linf", 0.25), "range_l3": _other_metric("l3", 0.4), "knn_jaccard": _knn_jaccard, "range_url": _range_url, "range_item30_focal": _item30("range"), "knn_item30_box": _item30("knn")}
    out |= {"foci_hull_l2": _hull("l2"), "foci_hull_word": _hull("word"), "foci_hull_sampled": _hull("l2", 0.10), "foci_farthest_pair": _foci("pair"), "foci_exhaustive_small": _foci("exhaustive"), "foci_maxmin": _foci("maxmin"), "foci_random": _foci("random")}
    out |= {"coords_l2": _coordinates("l2"), "coords_word": _coordinates("word"), "region_by_label": _region_by_label, "candidates_by_m": _candidates_by_m, "bounds_check": _bounds_check, "axioms_l2": _axioms("l2"), "axioms_word": _axioms("word")}
    out |= {"dimension_pairs_l2": _dimension_pairs, "dimension_boxes_item4": _dimension_boxes, "foci_count_rule": _foci_count_rule}
    out |= {"cost_distances_range": _cost_distances, "cost_by_method_cube": _cost_cube, "audit_no_dismissals": _audit, "insert_then_query": _insert_then_query, "delete_then_query": _delete_then_query, "rebase_then_query": _rebase_then_query, "box_insert_then_query": _box_insert, "leaf_order_pages": _leaf_order_pages}
    out |= {"filtered_knn_by_label": _filtered_knn, "filtered_range_by_lang": _filtered_range, "similarity_self_join": _self_join, "series_knn_daily": _series_knn, "stream_insert_range": streams.query_insert_range, "stream_session_series": streams.query_sessions}
    return out | reports.QUERIES
