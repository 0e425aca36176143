"""Benchmark decontamination by template canonicalisation, DataFrame functions only.

Words of benchmark items and documents are canonicalised one to one: numbers, units
after a number, and capitalised words inside a sentence become typed placeholders, the
rest is lower-cased without outer punctuation.  Windows of ``WIDTH`` canonical words (a
shorter item is one window of its own length) are compared; a capitalised word that begins
a text or a sentence may be a name or not, so it meets an equal word as a literal and any
other capitalised word as a name.  A hit counts if the words agree, ``MIN_PLAIN`` of them
literally, and its slots are consistent: equal slot values of the item meet equal
values of the document, and different ones different ones.  So a question with other
numbers or names is caught, a sentence of the same shape with unrelated fillers is not.

Document windows are only built where they can match: every item window has an anchor,
its longest pair of neighbouring plain words (none that may be a name), else its longest
word that can only match literally, and a window is cut around each occurrence of an
anchor, at the anchor's place in the item's window; the spot carries that cut, never the
whole text.  That is a necessary condition, so nothing is lost.  The anchors are literals
of the plan while there are at most ``MAX_ANCHORS``, beyond they are joined like the
windows; a window of capitalised words only is tried at every place.  The window table is
broadcast while it has at most ``MAX_WINDOWS`` rows, else joined by shuffle.

Defined cases: null or empty texts and items match nothing; items with fewer than
``MIN_PLAIN`` plain words in every window match nothing; null ids of documents are
never contaminated in ``mark`` and stay in ``drop_contaminated`` unless their text
hits; repeated rows each get the same answer; an empty benchmark marks nothing.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import cells as C

WIDTH = 13
MIN_PLAIN = 5
MAX_ANCHORS = 20_000
MAX_WINDOWS = 200_000
#: Unit words.
UNITS = "km m cm mm kg g mg lb oz l ml h hr hrs hour hours min minute minutes s sec second seconds day days week weeks month months year years usd eur dollar dollars euro euros cent cents mile miles foot feet inch inches percent".split()
PLAIN_WORD = r"^\p{L}+$"
SLOTS = ("<num>", "<unit>", "<name>")


def _words(text: Column) -> Column:
    """Words between white space, as written."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), r"[\x20\x09-\x0D]+"), lambda w: w != "")


def _plain(word: Column) -> Column:
    return F.lower(F.regexp_replace(word, r"^[^\p{L}\p{N}]+|[^\p{L}\p{N}%]+$", ""))


def _capital(word: Column) -> Column:
    return word.rlike(r"^\p{Lu}")


def _kind(words: Column, plain: Column, i: Column) -> Column:
    """Canonical form of the word at i (0-based)."""
    p = F.get(plain, i)
    before = F.get(words, i - 1)
    return (
        F.when(p.rlike(r"^[0-9][0-9.,:/]*%?$"), F.lit("<num>"))
        .when(p.isin(UNITS) & F.coalesce(F.get(plain, i - 1).rlike(r"^[0-9][0-9.,:/]*%?$"), F.lit(False)), F.lit("<unit>"))
        .when(F.get(words, i).rlike(r"^\p{Lu}") & F.coalesce(before.rlike(r"[\p{Ll}\p{Nd},;]$"), F.lit(False)), F.lit("<name>"))
        .otherwise(p)
    )


def _step(frame: DataFrame, name: str, value: Column) -> DataFrame:
    """A column by explode of one element: the optimizer doesn't fold it into the next step, which reads the array word by word."""
    return frame.select("*", F.explode(F.array(value)).alias(name))


def words_of(rows: DataFrame, text: str) -> DataFrame:
    """rows plus ``__words`` and ``__plain``, arrays of equal length."""
    return _step(_step(rows, "__words", _words(F.col(text))), "__plain", F.transform("__words", _plain)).drop(text)


def canonical(rows: DataFrame, text: str) -> DataFrame:
    """words_of() plus ``__canon``."""
    return _step(words_of(rows, text), "__canon", F.transform("__plain", lambda _, i: _kind(F.col("__words"), F.col("__plain"), i)))


def item_windows(benchmark: DataFrame, width: int = WIDTH, id_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """(item_id, n, canon, plain, caps): the windows that have enough plain words; n is their length."""
    rows = canonical(benchmark.select(F.col(id_col).alias("item_id"), F.col(text_col).alias("__text")), "__text").where(F.size("__canon") > 0)
    sized = rows.withColumn("n", F.least(F.lit(width), F.size("__canon")))
    spots = sized.select("*", F.explode(F.sequence(F.lit(1), F.size("__canon") - F.col("n") + 1)).alias("__at"))
    found = spots.select("item_id", "n", F.slice("__canon", F.col("__at"), F.col("n")).alias("canon"), F.slice("__plain", F.col("__at"), F.col("n")).alias("plain"), F.transform(F.slice("__words", F.col("__at"), F.col("n")), _capital).alias("caps"))
    return found.where(F.size(F.filter("canon", lambda w: ~w.isin(*SLOTS) & (w != ""))) >= MIN_PLAIN)


def anchored(items: DataFrame) -> DataFrame:
    """items plus ``anchor`` and ``offset``: the longest pair of neighbouring plain words of each window (of equal ones
    the first), else its longest word that can only match literally; null without one.

    Any choice gives the same matches; long pairs are rare in texts.
    """
    every = F.sequence(F.lit(0), F.size("canon") - 1)
    plain = lambda i: F.coalesce(F.get("canon", i).rlike(PLAIN_WORD) & ~F.get("caps", i), F.lit(False))
    pair = lambda i: F.struct(-(F.length(F.get("canon", i)) + F.length(F.get("canon", i + 1))).alias("size"), i.alias("offset"), F.concat_ws(" ", F.get("canon", i), F.get("canon", i + 1)).alias("anchor"))
    word = lambda i: F.struct(-F.length(F.get("canon", i)).alias("size"), i.alias("offset"), F.get("canon", i).alias("anchor"))
    sure = lambda i: ~F.get("canon", i).isin(*SLOTS) & (F.get("canon", i) != "") & ~F.get("caps", i)
    pairs = F.array_min(F.transform(F.filter(every, lambda i: plain(i) & plain(i + 1)), pair))
    best = F.coalesce(pairs, F.array_min(F.transform(F.filter(every, sure), word)))
    return _step(items, "__best", best).select(*items.columns, F.col("__best.anchor").alias("anchor"), F.col("__best.offset").alias("offset"))


def _pairs(words: str) -> Column:
    """Each word and the next, joined by a space."""
    return F.zip_with(words, F.slice(words, F.lit(2), F.greatest(F.size(words), F.lit(1))), lambda a, b: F.concat(a, F.lit(" "), b))


LITERAL, SLOT, BLANK, OTHER = range(4)


def _how() -> Column:
    """How each word of a window meets the item's."""

    def one(i: Column) -> Column:
        ours, theirs = F.get("canon", i), F.get("i_canon", i)
        name = F.get("caps", i) & F.get("i_caps", i) & ~ours.isin("<num>", "<unit>") & ~theirs.isin("<num>", "<unit>")
        return F.when(ours == theirs, F.when(ours.isin(*SLOTS), SLOT).when(ours == "", BLANK).otherwise(LITERAL)).when(name, SLOT).otherwise(OTHER)

    return F.transform(F.sequence(F.lit(0), F.col("n") - 1), one)


def consistent(theirs: Column, ours: Column, how: Column) -> Column:
    """Slot values map one to one."""
    at = F.filter(F.sequence(F.lit(0), F.size(how) - 1), lambda i: F.get(how, i) == SLOT)
    a, b = F.transform(at, lambda i: F.get(theirs, i)), F.transform(at, lambda i: F.get(ours, i))
    both = F.transform(at, lambda i: F.concat_ws("\x01", F.get(theirs, i), F.get(ours, i)))
    n = F.size(F.array_distinct(both))
    return (F.size(F.array_distinct(a)) == n) & (F.size(F.array_distinct(b)) == n)


def hits(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, item_id, at): every consistent window match; at is the window's first word, from 0."""
    rows = docs.where(F.col(text_col).isNotNull())
    items = C.saved(anchored(item_windows(benchmark, width)))
    shape = items.agg(F.count(F.lit(1)).alias("rows"), F.countDistinct("anchor").alias("anchors"), F.count(F.when(F.col("anchor").isNull(), 1)).alias("bare"), F.count(F.when(~F.col("anchor").contains(" "), 1)).alias("single")).first()
    few = shape["anchors"] <= MAX_ANCHORS
    anchors = [r[0] for r in items.select("anchor").where("anchor is not null").distinct().collect()] if few else []
    if few and not shape["bare"] and not shape["single"]:
        listed = F.array(*map(F.lit, anchors)) if anchors else F.array().cast("array<string>")
        rows = _step(rows, "__w", F.split(F.lower(text_col), r"[^\p{L}\p{N}]+")).where(F.arrays_overlap(_pairs("__w"), listed)).drop("__w")
    plain = words_of(rows, text_col)
    spot = lambda w, i: F.struct(i.alias("spot"), w.alias("word"))
    spots = F.transform(_pairs("__plain"), spot)
    if shape["single"]:
        spots = F.concat(spots, F.transform("__plain", spot))
    if few:
        spots = F.filter(spots, lambda x: x["word"].isin(anchors)) if anchors else F.slice(spots, 1, 0)
    theirs = items.select("item_id", "n", F.coalesce("offset", F.lit(0)).alias("offset"), F.coalesce("anchor", F.lit("")).alias("anchor"), F.col("canon").alias("i_canon"), F.col("plain").alias("i_plain"), F.col("caps").alias("i_caps"))
    if shape["bare"]:  # windows without any word that can only match literally are tried at every word
        spots = F.concat(spots, F.transform("__plain", lambda _, i: spot(F.lit(""), i)))
    if shape["rows"] <= MAX_WINDOWS:
        theirs = F.broadcast(theirs)
    # a spot takes its surroundings along, not the whole text
    low = lambda x: F.greatest(x["spot"] - width, F.lit(0))
    around = lambda words, x: F.slice(words, low(x) + 1, F.lit(2 * width + 2))
    cuts = F.transform(spots, lambda x: F.struct(x["spot"].alias("spot"), x["word"].alias("word"), low(x).alias("low"), around(F.col("__words"), x).alias("w"), around(F.col("__plain"), x).alias("p"), F.size("__words").alias("size")))
    met = plain.select(id_col, F.inline(cuts)).join(theirs, F.col("word") == F.col("anchor")).withColumn("at", F.col("spot") - F.col("offset")).where((F.col("at") >= 0) & (F.col("at") + F.col("n") <= F.col("size")))
    begin = F.col("at") - F.col("low")
    canon = F.transform(F.sequence(begin, begin + F.col("n") - 1), lambda i: _kind(F.col("w"), F.col("p"), i))
    caps = F.transform(F.slice("w", begin + 1, F.col("n")), _capital)
    cut = met.select(id_col, "item_id", "at", "n", "i_canon", "i_plain", "i_caps", caps.alias("caps"), F.slice("p", begin + 1, F.col("n")).alias("plain"), F.explode(F.array(canon)).alias("canon"))
    match = _step(cut, "how", _how()).where(~F.array_contains("how", OTHER) & (F.size(F.filter("how", lambda x: x == LITERAL)) >= MIN_PLAIN))
    return match.where(consistent(F.col("i_plain"), F.col("plain"), F.col("how"))).select(id_col, "item_id", "at")


def mark(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: contaminated, number of matching (item, window) pairs, first item."""
    slim = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    per = hits(slim, benchmark, width).groupBy(F.col("doc_id").alias("h_id")).agg(F.countDistinct("item_id", "at").alias("n"), F.min("item_id").alias("first"))
    joined = slim.select("doc_id").join(per, F.col("doc_id") == F.col("h_id"), "left")
    return joined.select("doc_id", F.col("h_id").isNotNull().alias("contaminated"), F.coalesce("n", F.lit(0)).cast("long").alias("n_matches"), F.col("first").alias("first_item"))


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs without the contaminated ones: an anti-join on the ids, texts are not moved unless Spark must."""
    slim = docs.select(F.col(id_col).alias("__id"), F.col(text_col).alias("__text"))
    bad = hits(slim, benchmark, width, "__id", "__text").select("__id").distinct()
    return docs.join(bad, docs[id_col] == bad["__id"], "left_anti")


def op4_decontamination(spark, sf_dir: str) -> DataFrame:
    return mark(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def _side(table: str, key: str) -> str:
    units = ", ".join(f"'{u}'" for u in UNITS)
    num = r"'^[0-9][0-9.,:/]*%?$'"
    return rf"""
  SELECT {key}, range(0, len(words)) AS ix, words, list_transform(words, lambda w: lower(regexp_replace(w, '^[^\p{{L}}\p{{N}}]+|[^\p{{L}}\p{{N}}%]+$', '', 'g'))) AS plain
  FROM (SELECT {key}, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS words FROM {table})
), {table}_c AS (
  SELECT {key}, plain, list_transform(words, lambda w: regexp_matches(w, '^\p{{Lu}}')) AS caps, list_transform(ix, lambda i: CASE
    WHEN regexp_matches(plain[i + 1], {num}) THEN '<num>'
    WHEN plain[i + 1] IN ({units}) AND i > 0 AND regexp_matches(plain[i], {num}) THEN '<unit>'
    WHEN regexp_matches(words[i + 1], '^\p{{Lu}}') AND i > 0 AND regexp_matches(words[i], '[\p{{Ll}}\p{{Nd}},;]$') THEN '<name>'
    ELSE plain[i + 1] END) AS canon
  FROM {table}_p
)"""


# a window meets a document wherever a word stands that can only match literally; windows without one are tried everywhere
OP4_SQL = rf"""
WITH benchmark_p AS ({_side("benchmark", "item_id")}, item_w AS (
  SELECT item_id, n, canon[i + 1:i + n] AS canon, plain[i + 1:i + n] AS plain, caps[i + 1:i + n] AS caps
  FROM (SELECT *, unnest(range(0, len(canon) - n + 1)) AS i FROM (SELECT *, least({WIDTH}, len(canon)) AS n FROM benchmark_c WHERE len(canon) > 0))
), item_a AS (
  SELECT *, list_filter(range(1, n + 1), lambda k: canon[k] NOT IN ('<num>', '<unit>', '<name>') AND canon[k] <> '' AND NOT caps[k]) AS sure
  FROM item_w WHERE len(list_filter(canon, lambda w: w NOT IN ('<num>', '<unit>', '<name>') AND w <> '')) >= {MIN_PLAIN}
), item AS (
  SELECT *, list_filter(sure, lambda k: length(canon[k]) = list_max(list_transform(sure, lambda j: length(canon[j]))))[1] AS k FROM item_a
), documents_p AS ({_side("documents", "doc_id")}, spot AS (
  SELECT doc_id, unnest(canon) AS word, generate_subscripts(canon, 1) AS p FROM documents_c
), met AS (
  SELECT doc_id, p - k AS pos, item.* FROM item JOIN spot ON word = canon[k] WHERE k IS NOT NULL
  UNION ALL SELECT doc_id, p - 1 AS pos, item.* FROM item, spot WHERE k IS NULL
), cut AS (
  SELECT m.doc_id, item_id, pos, n, m.canon AS ic, m.plain AS ip, m.caps AS iu, d.canon[pos + 1:pos + n] AS dc, d.plain[pos + 1:pos + n] AS dp, d.caps[pos + 1:pos + n] AS du
  FROM met m JOIN documents_c d ON d.doc_id = m.doc_id WHERE pos >= 0 AND pos + n <= len(d.canon)
), how AS (
  SELECT *, list_transform(range(1, n + 1), lambda j: CASE WHEN ic[j] = dc[j] THEN (CASE WHEN ic[j] IN ('<num>', '<unit>', '<name>') THEN 'slot' WHEN ic[j] = '' THEN 'blank' ELSE 'literal' END)
    WHEN iu[j] AND du[j] AND ic[j] NOT IN ('<num>', '<unit>') AND dc[j] NOT IN ('<num>', '<unit>') THEN 'slot' ELSE 'other' END) AS way FROM cut
), pairs AS (
  SELECT doc_id, item_id, pos, list_transform(list_filter(range(1, n + 1), lambda j: way[j] = 'slot'), lambda j: [ip[j], dp[j]]) AS slots
  FROM how WHERE NOT list_contains(way, 'other') AND len(list_filter(way, lambda w: w = 'literal')) >= {MIN_PLAIN}
), good AS (
  SELECT doc_id, item_id, pos FROM pairs WHERE len(list_distinct(slots)) = len(list_distinct(list_transform(slots, lambda s: s[1]))) AND len(list_distinct(slots)) = len(list_distinct(list_transform(slots, lambda s: s[2])))
), per AS (
  SELECT doc_id, count(DISTINCT (item_id, pos)) AS n, min(item_id) AS first FROM good GROUP BY doc_id
)
SELECT d.doc_id, per.doc_id IS NOT NULL AS contaminated, coalesce(n, 0)::BIGINT AS n_matches, first AS first_item FROM documents d LEFT JOIN per USING (doc_id)
"""
