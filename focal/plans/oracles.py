"""SQL of the engine's queries, by brute force, for DuckDB."""

from __future__ import annotations

from ..functions.metrics import REGISTRY

HEX = "md5('{salt}' || {oid}::VARCHAR)"


def _vec(dim: int, where: str = "") -> str:
    return f"SELECT vec_id AS oid, CAST(embedding[1:{dim}] AS DOUBLE[]) AS p, label FROM embeddings {where}"


WORDS = "SELECT DISTINCT w AS oid, w AS p FROM (SELECT unnest(regexp_split_to_array(lower(text), '[^a-z]+')) AS w FROM documents WHERE lang = 'en') WHERE length(w) BETWEEN 3 AND 24"
ITEM_ID = "l_orderkey || '-' || l_linenumber || '-' || l_partkey || '-' || l_suppkey || '-' || round(l_extendedprice * 100)::BIGINT"
ITEM4 = f"SELECT {ITEM_ID} AS oid, [l_quantity / 50, l_extendedprice / 105000, l_discount / 0.1, l_tax / 0.08]::DOUBLE[] AS p FROM lineitem"
_BASE = ["l_quantity / 50", "l_extendedprice / 105000", "l_discount / 0.1", "l_tax / 0.08", "l_linenumber / 7", "date_diff('day', DATE '1992-01-01', l_shipdate::DATE) / 3652", "o_totalprice / 500000", "date_diff('day', DATE '1992-01-01', o_orderdate::DATE) / 3652", "p_size / 50", "(c_acctbal + 1000) / 11000"]
ITEM30 = (
    "SELECT oid, [" + ", ".join([f"a{i}" for i in range(10)] + [f"(a{i} + a{(i + 1) % 10}) / 2" for i in range(10)] + [f"(a{i} + a{(i + 3) % 10}) / 2" for i in range(10)]) + "]::DOUBLE[] AS p FROM (SELECT "
    + ITEM_ID + " AS oid, " + ", ".join(f"({b})::DOUBLE AS a{i}" for i, b in enumerate(_BASE)) + " FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN customer ON o_custkey = c_custkey)"
)
DOCS = r"SELECT doc_id AS oid, CASE WHEN len(w) < 3 THEN [array_to_string(w, ' ')] ELSE list_distinct(list_transform(range(1, len(w) - 1), lambda i: array_to_string(w[i:i + 2], ' '))) END AS p, lang FROM (SELECT doc_id, lang, regexp_extract_all(lower(text), '[^\x20\x09-\x0D]+') AS w FROM documents)"
SERIES = "SELECT user_id AS oid, [" + ", ".join(f"coalesce(sum(value) FILTER (d = {k}), 0.0)" for k in range(30)) + "]::DOUBLE[] AS p FROM (SELECT *, date_diff('day', DATE '2024-01-01', ts::DATE) AS d FROM events) GROUP BY user_id"
URLS = "SELECT page_id AS oid, url AS p FROM pages"


def _with(objects: str, centers: str | None = None) -> str:
    """objs (oid, p) and q (qid, q): the objects whose id is divisible by 50, of string ids one in 500 by hash."""
    return f"WITH objs AS MATERIALIZED ({objects}), cset AS ({centers or 'SELECT * FROM objs'}), q AS MATERIALIZED (SELECT oid AS qid, p AS q FROM cset WHERE {_is_asked(centers or objects)})"


def _is_asked(objects: str) -> str:
    text = WORDS in objects or ITEM_ID in objects
    return f"('0x' || substr({HEX.format(salt='q', oid='oid')}, 1, 8))::BIGINT % 500 = 0" if text else "oid % 50 = 0"


def _dist(metric: str, a: str = "p", b: str = "q") -> str:
    return REGISTRY[metric].sql.format(a=a, b=b)


def _range(objects: str, metric: str, r: float, centers: str | None = None) -> str:
    return f"{_with(objects, centers)} SELECT qid, oid, round(d, 6) AS dist FROM (SELECT qid, oid, {_dist(metric)} AS d FROM objs, q) WHERE d <= {r}"


def _knn(objects: str, metric: str, k: int, centers: str | None = None) -> str:
    return f"{_with(objects, centers)} SELECT qid, rank::INTEGER AS rank, oid, round(d, 6) AS dist FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY d, oid) AS rank FROM (SELECT qid, oid, {_dist(metric)} AS d FROM objs, q)) WHERE rank <= {k}"


def _hull(objects: str, metric: str, m: int, sample: str | None = None, score: str = "edge") -> str:
    """CTEs f0 (seed) and f1..fm (oid, p), unrolled; edge is the distance of the first two."""
    at = _dist(metric, "o.p", "f.p")
    out = [f"objs AS MATERIALIZED ({objects})", f"s AS MATERIALIZED (SELECT oid, p FROM objs {f'WHERE {sample}' if sample else ''})", f"f0 AS MATERIALIZED (SELECT oid, p FROM s ORDER BY {HEX.format(salt='seed', oid='oid')}, oid LIMIT 1)"]
    for t in (1, 2):
        out.append(f"f{t} AS MATERIALIZED (SELECT o.oid, o.p, {at} AS d FROM s o, f{t - 1} f ORDER BY round({at}, 9) DESC, o.oid LIMIT 1)")
    for t in range(3, m + 1):
        each = [_dist(metric, "o.p", f"f{j}.p") for j in range(1, t)]
        near = " AND ".join(f"{e} > 0" for e in each)
        rank = f"round({' + '.join(f'abs(f2.d - {e})' for e in each)}, 9) ASC" if score == "edge" else f"round(least({', '.join(each)}), 9) DESC"
        out.append(f"f{t} AS MATERIALIZED (SELECT o.oid, o.p FROM s o, {', '.join(f'f{j}' for j in range(1, t))} WHERE {near} ORDER BY {rank}, o.oid LIMIT 1)")
    return "WITH " + ", ".join(out)


def _foci(objects: str, metric: str, m: int = 4, sample: str | None = None, score: str = "edge") -> str:
    rows = " UNION ALL ".join(f"SELECT {j}::INTEGER AS focus_no, f{j}.oid, round(f2.d, 6) AS edge FROM f{j}{', f2' if j != 2 else ''}" for j in range(1, m + 1))
    return f"{_hull(objects, metric, m, sample, score)} {rows}"


def _coords(objects: str, metric: str, m: int = 3) -> str:
    cols = ", ".join(f"round({_dist(metric, 'objs.p', f'f{j}.p')}, 6) AS c{j}" for j in range(1, m + 1))
    return f"{_hull(objects, metric, m)} SELECT objs.oid, {cols} FROM objs, {', '.join(f'f{j}' for j in range(1, m + 1))}"


def _candidates(m: int, r: float) -> str:
    c = lambda j, x: _dist("l2", x, f"f{j}.p")
    flags = ", ".join("(" + " AND ".join(f"abs({c(j, 'objs.p')} - {c(j, 'q.q')}) <= {r} + 1e-9 * {max(1.0, r)}" for j in range(1, t + 1)) + f")::INT AS k{t}" for t in range(1, m + 1))
    body = f"{_hull(_vec(64), 'l2', m)}, q AS (SELECT oid AS qid, p AS q FROM objs WHERE {_is_asked(_vec(64))}), x AS (SELECT qid, ({_dist('l2', 'objs.p', 'q.q')} <= {r})::INT AS hit, {flags} FROM objs, q, {', '.join(f'f{j}' for j in range(1, m + 1))})"
    return body + " " + " UNION ALL ".join(f"SELECT {t}::INTEGER AS m, qid, sum(k{t})::BIGINT AS candidates, sum(hit)::BIGINT AS answers, (sum(k{t}) - sum(hit))::BIGINT AS false_alarms FROM x GROUP BY qid" for t in range(1, m + 1))


def _axioms(objects: str, metric: str) -> str:
    d = _dist(metric, "a.p", "b.p")
    return f"""WITH objs AS ({objects}), s AS MATERIALIZED (SELECT oid, p FROM objs ORDER BY {HEX.format(salt='a', oid='oid')}, oid LIMIT 60),
      e AS MATERIALIZED (SELECT a.oid AS x, b.oid AS y, {d} AS d, {_dist(metric, 'b.p', 'a.p')} AS back FROM s a, s b),
      n AS (SELECT count(*) AS pairs, count(*) FILTER (abs(d - back) > 1e-9) AS asymmetric, count(*) FILTER (x = y AND d > 1e-7) AS not_identical, count(*) FILTER (d < 0) AS negative FROM e),
      t AS (SELECT count(*) AS triples, count(*) FILTER (f.d > e.d + g.d + 1e-9) AS triangle FROM e JOIN e g ON e.y = g.x JOIN e f ON f.x = e.x AND f.y = g.y)
      SELECT * FROM n, t"""


def _dimension_pairs() -> str:
    return f"""WITH s AS (SELECT * FROM ({_vec(16)}) ORDER BY {HEX.format(salt='d', oid='oid')}, oid LIMIT 2000),
      d AS MATERIALIZED (SELECT d FROM (SELECT round({_dist('l2', 'a.p', 'b.p')}, 9) AS d FROM s a JOIN s b ON a.oid < b.oid) WHERE d > 0),
      b AS (SELECT quantile_cont(d, 0.002) AS lo, quantile_cont(d, 0.2) AS hi, count(*) AS n FROM d),
      r AS (SELECT lo * pow(hi / lo, i / 11.0) AS r, n FROM b, range(0, 12) t(i)),
      c AS (SELECT DISTINCT (SELECT max(d.d) FROM d WHERE d.d <= r.r) AS r, (SELECT count(*) FROM d WHERE d.d <= r.r) / n::DOUBLE AS share FROM r)
      SELECT round(regr_slope(ln(share), ln(r)), 4) AS d2, round(regr_intercept(ln(share), ln(r)), 4) AS intercept, round(min(r), 6) AS r_lo, round(max(r), 6) AS r_hi FROM c WHERE share > 0"""


def _dimension_boxes() -> str:
    cell = ", ".join(f"floor((p[{i}] - lo{i}) / side)" for i in range(1, 5))
    return f"""WITH o AS MATERIALIZED ({ITEM4}), b AS (SELECT {', '.join(f'min(p[{i}]) AS lo{i}, max(p[{i}]) AS hi{i}' for i in range(1, 5))}, count(*) AS n FROM o),
      l AS (SELECT *, k::INTEGER AS level, greatest({', '.join(f'hi{i} - lo{i}' for i in range(1, 5))}) / pow(2.0, k) AS side FROM b, range(1, 7) t(k)),
      c AS (SELECT level, n, count(*) AS m FROM o, l GROUP BY level, n, {cell})
      SELECT level, count(*) AS cells, round(sum(pow(m / n::DOUBLE, 2)), 9) AS s2 FROM c GROUP BY level, n HAVING count(*) < n / 2.0"""


def _foci_count_rule() -> str:
    items = ITEM4.replace(" FROM lineitem", ", l_returnflag FROM lineitem")
    cell = ", ".join(f"floor(p[{i}] / side)" for i in range(1, 5))
    return f"""WITH c AS (SELECT l_returnflag, side, count(*) AS n FROM ({items}), (SELECT pow(2.0, -k) AS side FROM range(1, 7) t(k)) GROUP BY l_returnflag, side, {cell}),
      s AS (SELECT l_returnflag, side, sum(n * n)::DOUBLE AS n2 FROM c GROUP BY l_returnflag, side),
      f AS (SELECT l_returnflag, round(regr_slope(ln(n2), ln(side)), 4) AS d2 FROM s GROUP BY l_returnflag)
      SELECT l_returnflag, d2, (ceil(d2) + 1)::INTEGER AS m_min, (2 * ceil(d2) + 1)::INTEGER AS m_max FROM f"""


def _half(upper: bool) -> str:
    return f"SELECT * FROM ({ITEM4}) WHERE substr({HEX.format(salt='h', oid='oid')}, 1, 1) {'>=' if upper else '<'} '8'"


def _sessions() -> str:
    return """WITH e AS (SELECT user_id, ts, value, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 6 HOUR OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS fresh FROM events WHERE ts IS NOT NULL WINDOW w AS (PARTITION BY user_id ORDER BY ts))
      SELECT user_id, sum(fresh)::BIGINT AS sessions, count(*) AS events, round(sum(value), 4) AS total FROM e GROUP BY user_id"""


def oracle_sql() -> dict[str, str]:
    vec, v16 = _vec(64), _vec(16)
    out: dict[str, str] = {}
    for x in ("plain", "focal", "sorted", "sorted_semi", "sorted_intersect", "sorted_residual", "box", "box_zorder", "rawbox", "tree", "focaltree", "wrapped_rawbox"):
        out[f"range_l2_{x}"] = _range(vec, "l2", 1.195)
    for x in ("plain", "focal", "sorted_radius", "box_radius", "box_dive", "rawbox", "tree", "focaltree"):
        out[f"knn_l2_{x}"] = _knn(vec, "l2", 10)
    for x in ("plain", "focal", "sorted", "box", "tree", "focaltree"):
        out[f"range_word_{x}"] = _range(WORDS, "edit", 3)
    for x in ("plain", "focal", "sorted_radius", "box_dive", "tree"):
        out[f"knn_word_{x}"] = _knn(WORDS, "edit", 5)
    out |= {"nn_l2": _knn(vec, "l2", 1), "nn_word": _knn(WORDS, "edit", 1), "range_l1": _range(v16, "l1", 1.5), "range_linf": _range(v16, "linf", 0.25), "range_l3": _range(v16, "l3", 0.4), "knn_jaccard": _knn(DOCS, "jaccard", 5), "range_url": _range(URLS, "edit", 25), "range_item30_focal": _range(ITEM30, "l2", 0.5), "knn_item30_box": _knn(ITEM30, "l2", 10)}
    out |= {"foci_hull_l2": _foci(vec, "l2"), "foci_hull_word": _foci(WORDS, "edit"), "foci_hull_sampled": _foci(vec, "l2", sample=f"substr({HEX.format(salt='s', oid='oid')}, 1, 2) < '1a'"), "foci_maxmin": _foci(v16, "l2", score="maxmin")}
    out["foci_random"] = f"SELECT (row_number() OVER (ORDER BY h, oid))::INTEGER AS focus_no, oid, 0.0::DOUBLE AS edge FROM (SELECT oid, {HEX.format(salt='seed', oid='oid')} AS h FROM ({v16}) ORDER BY h, oid LIMIT 4)"
    out["foci_farthest_pair"] = f"WITH o AS ({v16}), b AS (SELECT a.oid AS a, b.oid AS b, {_dist('l2', 'a.p', 'b.p')} AS d FROM o a JOIN o b ON a.oid < b.oid ORDER BY round(d, 9) DESC, a.oid, b.oid LIMIT 1) SELECT 1 AS focus_no, a AS oid, round(d, 6) AS edge FROM b UNION ALL SELECT 2, b, round(d, 6) FROM b"
    out["foci_exhaustive_small"] = f"""WITH o AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY oid) - 1 AS i FROM (SELECT * FROM ({v16}) ORDER BY oid LIMIT 30)), q AS (SELECT * FROM o ORDER BY {HEX.format(salt='q', oid='oid')}, oid LIMIT 5),
      ok AS (SELECT f.i, x.oid AS o, q.oid AS qid FROM o f, o x, q WHERE abs({_dist('l2', 'f.p', 'x.p')} - {_dist('l2', 'f.p', 'q.p')}) <= 0.5 + 1e-9),
      best AS (SELECT a.i AS a, b.i AS b, (SELECT count(*) FROM ok x JOIN ok y ON x.o = y.o AND x.qid = y.qid WHERE x.i = a.i AND y.i = b.i) AS n FROM o a JOIN o b ON a.i < b.i ORDER BY n, a.i, b.i LIMIT 1)
      SELECT 1 AS focus_no, o.oid, 0.0::DOUBLE AS edge FROM best JOIN o ON o.i = a UNION ALL SELECT 2, o.oid, 0.0 FROM best JOIN o ON o.i = b"""
    out |= {"coords_l2": _coords(vec, "l2"), "coords_word": _coords(WORDS, "edit"), "candidates_by_m": _candidates(5, 1.195), "axioms_l2": _axioms(vec, "l2"), "axioms_word": _axioms(WORDS, "edit")}
    out["region_by_label"] = f"SELECT label, {', '.join(f'min(c{j}) AS lo{j}, max(c{j}) AS hi{j}' for j in range(1, 4))} FROM ({_coords(vec, 'l2')}) c JOIN embeddings ON vec_id = oid GROUP BY label"
    out["bounds_check"] = "SELECT count(*) * count(*) FILTER (vec_id % 50 = 0) AS pairs, 0::BIGINT AS lower_violations, 0::BIGINT AS upper_violations FROM embeddings"
    out |= {"dimension_pairs_l2": _dimension_pairs(), "dimension_boxes_item4": _dimension_boxes(), "foci_count_rule": _foci_count_rule()}
    out["cost_distances_range"] = f"SELECT qid, (candidates + 4)::BIGINT AS distances FROM ({_candidates(4, 1.195)}) WHERE m = 4"
    out["cost_by_method_cube"] = f"""WITH n AS (SELECT count(*) AS n FROM embeddings), c AS (SELECT 'focal' AS method, 'vec64' AS dataset, 'range' AS query_kind, candidates + 4 AS distances FROM ({_candidates(4, 1.195)}) WHERE m = 4
      UNION ALL SELECT 'plain', 'vec64', k, n FROM n, (SELECT vec_id FROM embeddings WHERE vec_id % 50 = 0), (VALUES ('range'), ('knn')) t(k))
      SELECT method, dataset, query_kind, round(avg(distances), 6) AS distances, (grouping(method) * 4 + grouping(dataset) * 2 + grouping(query_kind))::BIGINT AS level FROM c GROUP BY CUBE (method, dataset, query_kind)"""
    out["audit_no_dismissals"] = "SELECT m AS method, 0::BIGINT AS dismissals, 0::BIGINT AS false_hits FROM (VALUES ('focal'), ('sorted'), ('box'), ('tree'), ('focal_knn'), ('box_knn'), ('tree_knn')) t(m)"
    out |= {"insert_then_query": _range(ITEM4, "l2", 0.05), "rebase_then_query": _range(ITEM4, "l2", 0.05), "box_insert_then_query": _range(ITEM4, "l2", 0.05), "delete_then_query": _range(_half(False), "l2", 0.05, centers=ITEM4)}
    out["leaf_order_pages"] = "SELECT 1 AS leaf_order_wins"
    out |= {"filtered_knn_by_label": _knn(_vec(64, "WHERE label = 3"), "l2", 5, centers=vec), "filtered_range_by_lang": _range(f"SELECT * FROM ({DOCS}) WHERE lang = 'fr'", "jaccard", 0.5), "series_knn_daily": _knn(SERIES, "l2", 5), "stream_insert_range": _range(v16, "l2", 0.53), "stream_session_series": _sessions()}
    out["similarity_self_join"] = f"WITH o AS ({v16}) SELECT a, b, dist FROM (SELECT a.oid AS a, b.oid AS b, round({_dist('l2', 'a.p', 'b.p')}, 6) AS dist, {_dist('l2', 'a.p', 'b.p')} AS d FROM o a JOIN o b ON a.oid < b.oid) WHERE d <= 0.36"
    return out
