"""Language identification: script ranges, per-word scores, Viterbi over words.

Model: for every language, log probabilities of hashed byte 1- to 4-grams of
lower-cased words (with word edges), with additive smoothing, learned from a bounded
sample of labelled rows: at most ``MAX_PER_LANG`` rows and an equal share of
``SAMPLE_CHARS`` characters a language, those with the smallest hash of their id, rows of
up to ``MAX_ROW_CHARS`` before longer ones, the shortest of which are taken whole where a
language has no others.  Every non-null language is learned; the grams' cells are halved
until the table of all languages holds at most ``TABLE`` numbers (``MIN_BITS`` at least).
Also the scripts each language was seen in.

A text: letters fall into scripts by code point ranges; a word's candidates are the
languages seen in its script (a word without letters, or in an unseen script, says
nothing).  Viterbi with a switching penalty labels every word.  The path is constant
wherever no stretch of words gains half the penalty by leaving the best language of the
whole text (k stretches cost k - 1 switches at least); only the other texts need the
dynamic program.

Defined cases: text null or without a letter: ``und``, score 0, no spans; ties go to
the language first in alphabetical order; rows with null lang teach nothing; no
labelled row at all: ``und`` everywhere; words of any length are scored whole.
"""

from __future__ import annotations

import unicodedata

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import cells as C
from . import vectext as V

MAX_PER_LANG = 400
MAX_ROW_CHARS = 20_000  # longer rows teach only a language that has no others; predictions always use the whole text
SAMPLE_CHARS = 64_000_000
BITS, MIN_BITS = 16, 8
TABLE = 1 << 24
MAX_BROADCAST_LANGS = 20_000
SMOOTHING = 0.5
SWITCH = 18.0
RESULT = "doc_id long, lang_pred string, score double, spans array<struct<lang:string,first:int,last:int>>"
#: First and last code point of scripts, by the public block chart.
SCRIPTS = (
    ("latin", 0x41, 0x24F), ("greek", 0x370, 0x3FF), ("cyrillic", 0x400, 0x52F), ("armenian", 0x530, 0x58F), ("hebrew", 0x590, 0x5FF),
    ("arabic", 0x600, 0x77F), ("devanagari", 0x900, 0x97F), ("bengali", 0x980, 0x9FF), ("tamil", 0xB80, 0xBFF), ("thai", 0xE00, 0xE7F),
    ("georgian", 0x10A0, 0x10FF), ("hangul", 0x1100, 0x11FF), ("latin", 0x1E00, 0x1EFF), ("greek", 0x1F00, 0x1FFF),
    ("kana", 0x3040, 0x30FF), ("han", 0x3400, 0x9FFF), ("hangul", 0xAC00, 0xD7AF),
)
SCRIPT_NAMES = list(dict.fromkeys(s for s, _, _ in SCRIPTS)) + ["other"]


def _is_letter() -> np.ndarray:
    """Script number + 1 of every letter of the basic plane, 0 for the rest."""
    out = np.zeros(0x10000, np.uint8)
    for c in range(0x10000):
        if unicodedata.category(chr(c))[0] == "L":
            out[c] = len(SCRIPT_NAMES)
    for name, a, b in SCRIPTS:
        part = out[a : b + 1]
        part[part > 0] = SCRIPT_NAMES.index(name) + 1
    return out


_LETTERS: list[np.ndarray] = []


def letters() -> np.ndarray:
    if not _LETTERS:
        _LETTERS.append(_is_letter())
    return _LETTERS[0]


def word_scripts(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Bit set of the scripts of each word's letters (0: no letter)."""
    bits = np.zeros(len(raw), np.uint32)
    ascii_letter = ((raw | 32) >= 97) & ((raw | 32) <= 122)
    bits[ascii_letter] = 1 << SCRIPT_NAMES.index("latin")
    lead = np.flatnonzero(raw >= 0xC0)
    if len(lead):
        pad = np.concatenate([raw, np.zeros(3, np.uint8)]).astype(np.uint32)
        b0, b1, b2, b3 = (pad[lead + k] for k in range(4))
        point = np.where(b0 < 0xE0, (b0 & 31) << 6 | b1 & 63, np.where(b0 < 0xF0, (b0 & 15) << 12 | (b1 & 63) << 6 | b2 & 63, (b0 & 7) << 18 | (b1 & 63) << 12 | (b2 & 63) << 6 | b3 & 63))
        kind = letters()[np.minimum(point, 0xFFFF)].astype(np.uint32)
        high = np.flatnonzero(point > 0xFFFF)
        if len(high):  # rare planes: ask the character table one by one
            kind[high] = [len(SCRIPT_NAMES) if unicodedata.category(chr(p))[0] == "L" else 0 for p in point[high].tolist()]
        bits[lead] = np.where(kind > 0, np.uint32(1) << (np.maximum(kind, 1) - 1), 0)
    if not len(starts):
        return np.zeros(0, np.uint32)
    return np.bitwise_or.reduceat(bits, starts)  # the bytes between words are white space: no bits


def gram_cells(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """Cells of the hashed 1- to 4-grams of all words, and where each word's grams begin (n+1)."""
    size = ends - starts
    # one buffer: edge, word, edge for every word
    at = np.cumsum(size + 2) - (size + 2)
    buf = np.full(int((size + 2).sum()), 32, np.uint64)
    inner = np.repeat(at + 1 - starts, size) + _ranges(starts, size)
    buf[inner] = V.LOWER[raw[_ranges(starts, size)]]
    word = V.run_index(size + 2)
    cells, owner = [], []
    key = np.zeros(len(buf), np.uint64)
    for n in range(1, 5):
        m = len(buf) - n + 1
        if m <= 0:
            break
        key = key[:m] << np.uint64(8) | buf[n - 1 :]
        fine = word[:m] == word[n - 1 :]
        if n == 1:
            fine &= buf != 32
        cells.append((V.mix(key[fine] + np.uint64(n << 40)) >> np.uint64(64 - bits)).astype(np.int32))
        owner.append(word[:m][fine])
    cells, owner = np.concatenate(cells), np.concatenate(owner)
    order = np.argsort(owner, kind="stable")
    return cells[order], np.searchsorted(owner[order], np.arange(len(size) + 1))


def _ranges(starts: np.ndarray, size: np.ndarray) -> np.ndarray:
    total = int(size.sum())
    return np.repeat(starts - np.cumsum(size) + size, size) + np.arange(total)


class Model:
    """langs in alphabetical order, table of log probabilities (cells x langs), scripts seen (bit sets)."""

    def __init__(self, langs: list[str], table: np.ndarray, scripts: np.ndarray):
        self.langs, self.table, self.scripts = langs, table, scripts
        self.bits = len(table).bit_length() - 1


def fit(rows: list[tuple[str, str]]) -> Model:
    """rows: (lang, text), a bounded sample."""
    langs = sorted({lang for lang, _ in rows})
    bits = max(MIN_BITS, min(BITS, (TABLE // max(1, len(langs))).bit_length() - 1))
    counts = np.full((1 << bits, len(langs)), SMOOTHING, np.float32 if len(langs) > 256 else float)
    scripts = np.zeros((len(langs), 32))
    for lang, text in rows:
        raw = np.frombuffer(text.encode(), np.uint8)
        starts, ends, _ = V.split_words(raw, np.array([0, len(raw)]))
        if not len(starts):
            continue
        k = langs.index(lang)
        cells, _ = gram_cells(raw, starts, ends, bits)
        np.add.at(counts[:, k], cells, 1.0)
        seen = word_scripts(raw, starts, ends)
        for s in range(len(SCRIPT_NAMES)):
            scripts[k, s] += int((seen >> s & 1).sum())
    table = np.log(counts / counts.sum(0)).astype(np.float32)
    share = scripts / np.maximum(1, scripts.sum(1, keepdims=True))
    return Model(langs, table, ((share > 0.05) * (1 << np.arange(32))).sum(1).astype(np.uint32))


def word_scores(model: Model, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Words x languages: mean log odds of a word's grams times the square root of their number; 0 for words that say nothing."""
    h = V.word_hashes(raw, starts, ends)
    _, one, back = np.unique(h, return_index=True, return_inverse=True)
    s, e = starts[one], ends[one]
    seen = word_scripts(raw, starts, ends)[one]
    cells, at = gram_cells(raw, s, e, model.bits)
    total = np.zeros((len(cells) + 1, len(model.langs)))
    np.cumsum(model.table[cells], axis=0, out=total[1:])
    n = np.diff(at)
    score = (total[at[1:]] - total[at[:-1]]) / np.sqrt(np.maximum(1, n))[:, None]
    possible = (seen[:, None] & model.scripts[None, :]) > 0
    dumb = ~possible.any(1)
    score = np.where(possible, score, -np.inf)
    best = score.max(1, keepdims=True)
    score = np.maximum(score - np.where(np.isfinite(best), best, 0), -SWITCH)  # no single word outweighs a switch
    score[dumb] = 0
    return score[back], seen[back]


def viterbi(score: np.ndarray, switch: float) -> np.ndarray:
    """Best label of every word; ties keep the smaller label, and staying."""
    n, k = score.shape
    best, came = score[0].copy(), np.zeros((n, k), np.int16)
    for i in range(1, n):
        top = int(best.argmax())
        jump = best[top] - switch
        stay = best >= jump
        came[i] = np.where(stay, np.arange(k), top)
        best = np.where(stay, best, jump) + score[i]
    path = np.empty(n, np.int16)
    path[-1] = best.argmax()
    for i in range(n - 1, 0, -1):
        path[i - 1] = came[i, path[i]]
    return path


def label_words(score: np.ndarray, switch: float) -> np.ndarray:
    """viterbi(), without the dynamic program where one language provably holds throughout."""
    n = len(score)
    lead = int(score.sum(0).argmax())
    gain = np.concatenate([np.zeros((1, score.shape[1])), np.cumsum(score - score[:, lead : lead + 1], axis=0)])
    # any stretch's gain by leaving; a path may go from one such stretch to the next and pay one switch for two gains
    if 2 * (gain - np.minimum.accumulate(gain, axis=0)).max() < switch:
        return np.full(n, lead, np.int16)
    return viterbi(score, switch)


def _predict(model: Model, with_spans: bool):
    def run(batches):
        for batch in batches:
            ids = batch.column(0)
            raw, offsets = V.text_bytes(batch.column(1))
            found = []
            for a, b in V.row_slices(np.diff(offsets), C.SLICE_BYTES // 4):
                part, cut = raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a]
                starts, ends, first = V.split_words(part, cut)
                score, seen = word_scores(model, part, starts, ends) if model.langs and len(starts) else (np.zeros((len(starts), 1)), word_scripts(part, starts, ends))
                size = ends - starts
                for i in range(b - a):
                    x, y = first[i], first[i + 1]
                    spoken = seen[x:y] > 0
                    if not model.langs or not spoken.any():
                        found.append(("und", 0.0, []))
                        continue
                    path = label_words(score[x:y], SWITCH)
                    weight = np.bincount(path, np.where(spoken, size[x:y], 0), len(model.langs))
                    top = int(weight.argmax())
                    spans = []
                    if with_spans:
                        edge = np.concatenate([[0], np.flatnonzero(np.diff(path)) + 1, [len(path)]]).tolist()
                        spans = [{"lang": model.langs[path[p]], "first": p, "last": q - 1} for p, q in zip(edge, edge[1:])]
                    found.append((model.langs[top], float(weight[top] / weight.sum()), spans))
            span = pa.list_(pa.struct([("lang", pa.string()), ("first", pa.int32()), ("last", pa.int32())]))
            yield pa.RecordBatch.from_arrays([ids.cast(pa.int64()), *(pa.array([f[k] for f in found], t) for k, t in enumerate((pa.string(), pa.float64(), span)))], names=["doc_id", "lang_pred", "score", "spans"])

    return run


def learn(docs: DataFrame, usable: Column, lang: str = "lang", text_col: str = "text", id_col: str = "doc_id", max_per_lang: int = MAX_PER_LANG) -> Model:
    """Fits on the bounded sample that the module describes, taken from the usable rows."""
    long = F.length(text_col) > MAX_ROW_CHARS
    rows = docs.where(usable & F.col(lang).isNotNull()).select(F.col(lang).alias("lang"), F.col(text_col).alias("text"), F.xxhash64(F.col(id_col)).alias("h"), F.coalesce(long, F.lit(False)).alias("long"), F.coalesce(F.length(text_col), F.lit(0)).alias("size"))
    sizes = C.saved(rows.groupBy("lang").agg(F.count(F.when(~F.col("long"), 1)).alias("fine"), F.min("size").alias("least")))
    n = sizes.count()
    budget = SAMPLE_CHARS // max(1, n)
    # hashes are uniform: a bound that leaves about max_per_lang rows, then an exact cut; a language of long rows keeps its shortest
    share = F.least(F.lit(1.0), (F.lit(1.3) * max_per_lang + 10) / F.greatest(F.col("fine"), F.lit(1)))
    table = sizes.select(F.col("lang").alias("s_lang"), "fine", "least", F.when(share < 1, (F.lit(-(2.0**63)) + share * 2.0**64).cast("long")).otherwise(F.lit(2**63 - 1)).alias("limit"))
    few = rows.join(F.broadcast(table) if n <= MAX_BROADCAST_LANGS else table, F.col("lang") == F.col("s_lang")).where((~F.col("long") & (F.col("h") <= F.col("limit"))) | ((F.col("fine") == 0) & (F.col("size") == F.col("least"))))
    order = Window.partitionBy("lang").orderBy("h", "text")
    ranked = few.withColumn("k", F.row_number().over(order)).where(F.col("k") <= max_per_lang).withColumn("upto", F.sum("size").over(order)).where((F.col("upto") <= budget) | (F.col("k") == 1))
    return fit([(r["lang"], r["text"] or "") for r in ranked.select("lang", "text").collect()])


def identify(docs: DataFrame, model: Model, text_col: str = "text", id_col: str = "doc_id", with_spans: bool = True) -> DataFrame:
    """Per row: predicted language, the share of its letters' words in it, and the labelled spans (word numbers)."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(_predict(model, with_spans), RESULT)


def held_out(modulus: int, rest: int, id_col: str = "doc_id") -> Column:
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % modulus == rest, F.lit(False))


def op9_language_id(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    model = learn(docs, ~held_out(4, 2))
    found = identify(docs, model, with_spans=False)
    return found.select("doc_id", held_out(4, 2).alias("held_out"), "lang_pred", "score")
