"""Quality rules with adaptive thresholds per language and source.

Counts of each text (``text_counts``) become integer features; each (language,
source) group keeps a mergeable quantile sketch per feature and per length: a histogram
on a grid of ``GRID_BITS`` leading bits (exact below 1024, within 0.2 % above, at most
some 28,000 cells whatever the values), so sketches of parts add up exactly, in any
order and on any number of machines.  A group's fences for a feature are
``q75 + SPREAD * (q75 - q50 + unit)`` and ``q25 - SPREAD * (q50 - q25 + unit)``, where
``unit`` is what one event (a symbol, a doubled line, a repeated window of three words)
adds to the feature in a document of the group's median length: where most documents
have none and all quantiles are 0, the fences still follow the group.  Groups under
``MIN_GROUP`` documents use the merged sketch of their language, and languages under it
that of the corpus.  The fences are joined back and a document beyond any of them is
rejected.  There is no fixed cutoff but for the base rules (``base_failed``) that the
contract of the query states.

Defined cases: null or empty text has no words and fails the base rules; null
language or source is a group of its own; repeated rows count as often as they
occur; extra columns pass through ``filter_documents`` untouched.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import cells as C
from . import vectext as V

SYMBOL = np.zeros(256, np.int64)
SYMBOL[list(b"#*$%&|<>")] = 1
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper", "n_marks")
#: feature: (numerator, scale, denominator, size of one event in the numerator)
FEATURES = {
    "symbols": ("n_symbols", 10_000, "word_chars", 1),
    "dup_lines": ("n_dup_lines", 10_000, "n_lines", 1),
    "repeats": ("n_repeat_words", 10_000, "n_words", 6),
    "word_length": ("word_chars", 100, "n_words", 1),
    "upper": ("n_upper", 10_000, "word_chars", 1),
    "marks": ("n_marks", 10_000, "n_words", 1),
}
LENGTHS = ("n_words", "word_chars", "n_lines")
GRID_BITS = 10
SPREAD = 8
MIN_GROUP = 200
MAX_BROADCAST_GROUPS = 20_000


def _counts(column: pa.Array) -> np.ndarray:
    """The eight counts of every text."""
    raw, offsets = V.text_bytes(column)
    out = np.zeros((len(column), len(COUNTS)), np.int64)
    for a, b in V.row_slices(np.diff(offsets), C.SLICE_BYTES):
        part, cut = raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a]
        starts, ends, first = V.split_words(part, cut)
        per = lambda flags: np.diff(np.concatenate([[0], np.cumsum(flags)])[cut])
        n = np.diff(first)
        out[a:b, 0] = n
        if len(part):
            out[a:b, 1] = per(((part & 0xC0) != 0x80) & ~V.SPACE[part])
            out[a:b, 2] = per(SYMBOL[part])
            out[a:b, 6] = per((part >= 65) & (part <= 90))
            out[a:b, 7] = per(part == 33)
        doc = V.run_index(n)
        if len(starts) >= 3:
            at = np.flatnonzero(doc[:-2] == doc[2:])
            key = V.mix(V.window_hashes(V.word_hashes(part, starts, ends), 3)[at] + doc[at].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
            order = np.argsort(key)
            same = key[order][1:] == key[order][:-1]
            again = np.zeros(len(at), bool)
            again[order[1:][same]] = True
            again[order[:-1][same]] = True
            cover = np.zeros(len(starts), bool)
            for k in range(3):
                cover[at[again] + k] = True
            out[a:b, 4] = np.diff(np.concatenate([[0], np.cumsum(cover)])[first])
        data = part.tobytes()
        for i in range(b - a):
            lines = [x for x in data[cut[i] : cut[i + 1]].split(b"\n") if x and not x.isspace()]
            out[a + i, 5] = len(lines)
            out[a + i, 3] = len(lines) - len(set(lines))
    return out


def text_counts(docs: DataFrame, text_col: str = "text", prefix: str = "") -> DataFrame:
    """docs plus the columns of COUNTS (each name after prefix)."""
    at = docs.columns.index(text_col)
    schema = T.StructType(docs.schema.fields + [T.StructField(prefix + c, T.LongType()) for c in COUNTS])

    def run(batches):
        for batch in batches:
            found = _counts(batch.column(at))
            yield pa.RecordBatch.from_arrays([*batch.columns, *(pa.array(found[:, i]) for i in range(len(COUNTS)))], names=[f.name for f in schema])

    return docs.mapInArrow(run, schema)


def base_failed(prefix: str = "") -> Column:
    n, r = F.col(prefix + "n_words"), F.col(prefix + "n_repeat_words")
    return (n < 50) | (100 * r > 50 * n)


def _feature(name: str, prefix: str) -> Column:
    top, scale, under, _ = FEATURES[name]
    return F.expr(f"coalesce(({scale} * `{prefix}{top}`) div nullif(`{prefix}{under}`, 0), 0)")


def _grid(value: str, shift: str) -> str:
    """SQL: value without what follows its GRID_BITS leading bits; shift is the dialect's 1 << n."""
    return f"({value}) - ({value}) % " + shift.format(f"greatest(length(bin({value})) - {GRID_BITS}, 0)")


def fences(counts: DataFrame, lang: str, source: str) -> DataFrame:
    """(g_lang, g_source, an upper and a lower fence per feature) from the sketches of documents that pass the base rules."""
    names = [*FEATURES, *LENGTHS]
    fine = counts.where(~base_failed()).select(F.col(lang).alias("g_lang"), F.col(source).alias("g_source"), F.map_from_arrays(F.array(*map(F.lit, names)), F.array(*(_feature(f, "") for f in FEATURES), *map(F.col, LENGTHS))).alias("m"))
    cells = fine.select("g_lang", "g_source", F.explode("m").alias("feature", "value")).withColumn("cell", F.expr(_grid("value", "shiftleft(1L, {})")))
    sketch = cells.groupBy("g_lang", "g_source", "feature", "cell").agg(F.count(F.lit(1)).alias("n"))
    # sketches merge by adding cells: of the source, of the language, of the corpus
    levels = F.explode(F.array(*(F.struct(F.lit(k).alias("level"), (F.col("g_lang") if k < 2 else F.lit(None).cast("string")).alias("k_lang"), (F.col("g_source") if k < 1 else F.lit(None).cast("string")).alias("k_source")) for k in range(3))))
    merged = sketch.select("feature", "cell", "n", levels.alias("g")).groupBy("g.level", "g.k_lang", "g.k_source", "feature", "cell").agg(F.sum("n").alias("n"))
    group = Window.partitionBy("level", "k_lang", "k_source", "feature")
    ranked = merged.withColumn("upto", F.sum("n").over(group.orderBy("cell"))).withColumn("total", F.sum("n").over(group))
    quantile = lambda q: F.min(F.when(F.col("upto") * 100 >= q * F.col("total"), F.col("cell"))).alias(f"q{q}")
    read = ranked.groupBy("level", "k_lang", "k_source", "feature").agg(quantile(25), quantile(50), quantile(75), F.max("total").alias("total"))
    wide = read.groupBy("level", "k_lang", "k_source").agg(F.max("total").alias("total"), *(F.max(F.when(F.col("feature") == f, F.col(q))).alias(f"{f}_{q}") for f in names for q in ("q25", "q50", "q75")))
    ready = wide.select("level", "k_lang", "k_source", "total", *(F.expr(x).alias(n) for n, x in _limits("div").items()))
    own, lang_level, corpus = (ready.where(F.col("level") == k) for k in range(3))
    pick = lambda f: F.when(F.col("o.total") >= MIN_GROUP, F.col(f"o.{f}")).when(F.col("l.total") >= MIN_GROUP, F.col(f"l.{f}")).otherwise(F.col(f"c.{f}")).alias(f)
    joined = own.alias("o").join(lang_level.alias("l"), F.col("o.k_lang").eqNullSafe(F.col("l.k_lang")), "left").crossJoin(F.broadcast(corpus.alias("c")))  # corpus: one row
    return joined.select(F.col("o.k_lang").alias("g_lang"), F.col("o.k_source").alias("g_source"), *(pick(f) for f in _limits("div")))


def _limits(div: str) -> dict[str, str]:
    """Name and SQL of every fence, from the columns <feature>_q25, _q50, _q75 of a group."""
    out = {}
    for f, (_, scale, under, event) in FEATURES.items():
        unit = f"(({SPREAD * scale * event}) {div} greatest({under}_q50, 1))"
        out[f"{f}_high"] = f"{f}_q75 + {SPREAD} * ({f}_q75 - {f}_q50) + {unit}"
        out[f"{f}_low"] = f"{f}_q25 - {SPREAD} * ({f}_q50 - {f}_q25) - {unit}"
    return out


def verdict(counts: DataFrame, limits: DataFrame, lang: str, source: str, id_col: str, prefix: str = "") -> DataFrame:
    """counts plus ``base_failed`` and ``kept`` (after prefix). limits must be a stored table."""
    limits = limits.select(F.col("g_lang").alias("__g_lang"), F.col("g_source").alias("__g_source"), *(F.col(f).alias(f"__{f}") for f in _limits("div")))
    within = F.lit(True)
    for f in FEATURES:
        within = within & _feature(f, prefix).between(F.coalesce(F.col(f"__{f}_low"), F.lit(-(2**62))), F.coalesce(F.col(f"__{f}_high"), F.lit(2**62)))
    same = F.col(lang).eqNullSafe(F.col("__g_lang")) & F.col(source).eqNullSafe(F.col("__g_source"))
    if limits.count() <= MAX_BROADCAST_GROUPS:
        both = counts.join(F.broadcast(limits), same, "left")
    else:  # many groups: a shuffled join, with each group's rows dealt over 32 salts
        salted = counts.withColumn("__salt", F.pmod(F.xxhash64(F.col(id_col)), F.lit(32)))
        both = salted.join(limits.withColumn("__s", F.explode(F.sequence(F.lit(0), F.lit(31)))), same & (F.col("__salt") == F.col("__s")), "left").drop("__salt", "__s")
    failed = base_failed(prefix)
    return both.withColumn(prefix + "base_failed", failed).withColumn(prefix + "kept", ~failed & within).drop("__g_lang", "__g_source", *(f"__{f}" for f in _limits("div")))


def filter_documents(docs: DataFrame, lang: str = "lang", source: str = "source", text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """The documents kept, with their own columns: one pass for the sketches, one for the verdicts, no shuffle of texts."""
    slim = docs.select(F.col(lang).alias("lang"), F.col(source).alias("source"), F.col(text_col).alias("text"))
    limits = C.saved(fences(text_counts(slim).drop("text"), "lang", "source"))
    return verdict(text_counts(docs, text_col, "__c_"), limits, lang, source, id_col, "__c_").where("__c_kept").select(*docs.columns)


def op8_quality_rules(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "lang", "source", "text")
    counts = C.saved(text_counts(docs).drop("text"))
    limits = C.saved(fences(counts, "lang", "source"))
    return verdict(counts, limits, "lang", "source", "doc_id").select("doc_id", *COUNTS[:5], "base_failed", "kept")


def _sql() -> str:
    cells = ", ".join(f"coalesce(({s} * {a}) // nullif({b}, 0), 0) AS {f}" for f, (a, s, b, _) in FEATURES.items())
    names = [*FEATURES, *LENGTHS]
    long = " UNION ALL ".join(f"SELECT lang, source, '{f}' AS feature, {f} AS cell FROM feat WHERE NOT base_failed" for f in names)
    level = lambda k: f"SELECT {k} AS level, {'lang' if k < 2 else 'NULL'} AS k_lang, {'source' if k < 1 else 'NULL'} AS k_source, feature, cell, count(*) AS n FROM long GROUP BY ALL"
    wide = ", ".join(f"max(q{k}) FILTER (feature = '{f}') AS {f}_q{k}" for f in names for k in (25, 50, 75))
    fence = ", ".join(f"{x} AS {n}" for n, x in _limits("//").items())
    pick = ", ".join(f"CASE WHEN o.total >= {MIN_GROUP} THEN o.{f} WHEN l.total >= {MIN_GROUP} THEN l.{f} ELSE c.{f} END AS {f}" for f in _limits("//"))
    within = " AND ".join(f"feat.{f} BETWEEN coalesce(lim.{f}_low, -4611686018427387904) AND coalesce(lim.{f}_high, 4611686018427387904)" for f in FEATURES)
    return rf"""
WITH ws AS (
  SELECT doc_id, lang, source, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS words FROM documents
), tri AS (
  SELECT doc_id, i, words[i] || ' ' || words[i + 1] || ' ' || words[i + 2] AS g FROM (SELECT doc_id, words, unnest(range(1, len(words) - 1)) AS i FROM ws)
), rep AS (
  SELECT doc_id, i FROM tri QUALIFY count(*) OVER (PARTITION BY doc_id, g) > 1
), cov AS (
  SELECT doc_id, count(DISTINCT i + k) AS n FROM rep, (VALUES (0), (1), (2)) AS s(k) GROUP BY doc_id
), lin AS (
  SELECT doc_id, count(*) AS n_lines, count(*) - count(DISTINCT x) AS n_dup FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS x FROM ws) WHERE regexp_matches(x, '[^\x20\x09-\x0D]') GROUP BY doc_id
), cnt AS (
  SELECT ws.doc_id, lang, source, len(words)::BIGINT AS n_words, length(regexp_replace(text, '[\x20\x09-\x0D]', '', 'g'))::BIGINT AS word_chars,
    (length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols, coalesce(n_dup, 0)::BIGINT AS n_dup_lines, coalesce(cov.n, 0)::BIGINT AS n_repeat_words,
    coalesce(n_lines, 0)::BIGINT AS n_lines, (length(text) - length(regexp_replace(text, '[A-Z]', '', 'g')))::BIGINT AS n_upper, (length(text) - length(replace(text, '!', '')))::BIGINT AS n_marks
  FROM ws LEFT JOIN lin USING (doc_id) LEFT JOIN cov USING (doc_id)
), feat AS (
  SELECT *, (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AS base_failed, {cells} FROM cnt
), long AS (SELECT lang, source, feature, {_grid("cell", "(1::BIGINT << {})")} AS cell FROM ({long})), sketch AS ({level(0)} UNION ALL {level(1)} UNION ALL {level(2)}), ranked AS (
  SELECT *, sum(n) OVER (PARTITION BY level, k_lang, k_source, feature ORDER BY cell) AS upto, sum(n) OVER (PARTITION BY level, k_lang, k_source, feature) AS total FROM sketch
), q AS (
  SELECT level, k_lang, k_source, feature, max(total) AS total, min(cell) FILTER (upto * 100 >= 25 * total) AS q25, min(cell) FILTER (upto * 100 >= 50 * total) AS q50, min(cell) FILTER (upto * 100 >= 75 * total) AS q75 FROM ranked GROUP BY ALL
), fen AS (
  SELECT level, k_lang, k_source, total, {fence} FROM (SELECT level, k_lang, k_source, max(total) AS total, {wide} FROM q GROUP BY ALL)
), lim AS (
  SELECT o.k_lang, o.k_source, {pick} FROM (SELECT * FROM fen WHERE level = 0) o LEFT JOIN (SELECT * FROM fen WHERE level = 1) l ON o.k_lang IS NOT DISTINCT FROM l.k_lang, (SELECT * FROM fen WHERE level = 2) c
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, (NOT base_failed AND {within}) AS kept
FROM feat LEFT JOIN lim ON lang IS NOT DISTINCT FROM k_lang AND source IS NOT DISTINCT FROM k_source
"""


OP8_SQL = _sql()
