import hashlib
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from focal.llm import cells, components, line_dedup, ngram_join, substring_dedup, vectext

from .conftest import sentence


def words(t):
    return (t or "").encode().split()


def brute_repeats(rows, width):
    first = {}
    for i, t in rows:
        w = words(t)
        for k in range(len(w) - width + 1):
            g = tuple(w[k : k + width])
            first[g] = min(first.get(g, 1 << 62), i)
    out = {}
    for i, t in rows:
        w = words(t)
        off = [False] * len(w)
        for k in range(len(w) - width + 1):
            if first[tuple(w[k : k + width])] < i:
                off[k : k + width] = [True] * width
        kept = b" ".join(x for x, o in zip(w, off) if not o)
        out[i] = (len(w), sum(off), hashlib.sha256(kept).hexdigest())
    return out


@pytest.mark.parametrize("chars, fan", [(None, None), (2000, None), (2000, 3)])
def test_substring_dedup(docs, texts, none, monkeypatch, chars, fan):
    if chars:  # many chunks, blocks and buckets
        monkeypatch.setattr(cells, "CHUNK_CHARS", chars)
        monkeypatch.setattr(cells, "BUCKET_HASHES", 200)
    if fan:  # buckets in levels
        monkeypatch.setattr(cells, "FAN", fan)
    for width in (13, 3):
        got = {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept_sha256"]) for r in substring_dedup.remove_repeats(docs, width).collect()}
        assert got == brute_repeats(list(enumerate(texts)), width)
    assert substring_dedup.remove_repeats(none).count() == 0


def test_substring_dedup_of_repeated_and_null_ids(spark):
    t = "a b c d e"
    rows = spark.createDataFrame([(5, t), (5, t), (None, t), (2, "x a b c y")], "doc_id long, text string")
    got = sorted(((r["doc_id"] is None, r["doc_id"] or 0), r["n_removed"]) for r in substring_dedup.remove_repeats(rows, 3).collect())
    assert got == [((False, 2), 0), ((False, 5), 3), ((False, 5), 3), ((True, 0), 5)]
    spans = substring_dedup.remove_repeats(rows, 3).where("doc_id = 5").first()["removed_spans"]
    assert [(s["first"], s["last"]) for s in spans] == [(0, 2)]


def test_cells_grow_with_the_input(spark, monkeypatch):
    """Cells of all levels together: in proportion to the input, where blocks times buckets would grow with its square."""
    monkeypatch.setattr(cells, "CHUNK_CHARS", 1000)
    monkeypatch.setattr(cells, "BUCKET_HASHES", 100)
    monkeypatch.setattr(cells, "FAN", 4)
    seen, whole = [], cells._settle

    class Spy:
        def __call__(self, frame, *rest):
            seen.append(frame)
            return whole(frame, *rest)

        def __reduce__(self):  # workers get the module by value and need no spy
            return int, ()

    monkeypatch.setattr(cells, "_settle", Spy())
    rnd, made = random.Random(8), {}
    for n in (100, 400):
        rows = [(i, sentence(rnd, 40)) for i in range(n)]
        substring_dedup.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string"), 5)
        made[n] = sum(f.count() for f in seen) / sum(len(t) for _, t in rows)
        assert len(seen) > 1
        seen.clear()
    assert made[400] < 2 * made[100]


def shingle_set(t, width):
    w = [x.lower() if x.isascii() else bytes(b + 32 if 65 <= b <= 90 else b for b in x) for x in words(t)]
    return {tuple(w[i : i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else set())


def brute_groups(rows, width, percent):
    sets = {i: shingle_set(t, width) for i, t in rows}
    up = {i: i for i in sets}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b]:
                k = len(sets[a] & sets[b])
                if 100 * k >= percent * (len(sets[a]) + len(sets[b]) - k):
                    x, y = top(a), top(b)
                    up[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), top(i)) for i in ids}


@pytest.mark.parametrize("width,percent,chars,fan", [(3, 90, None, None), (5, 80, 3000, None), (2, 60, 3000, 3)])
def test_ngram_join(docs, texts, none, monkeypatch, width, percent, chars, fan):
    if chars:
        monkeypatch.setattr(cells, "CHUNK_CHARS", chars)
        monkeypatch.setattr(cells, "BUCKET_HASHES", 300)
    if fan:
        monkeypatch.setattr(cells, "FAN", fan)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in ngram_join.similar_groups(docs, width, percent).collect()}
    assert got == brute_groups(list(enumerate(texts)), width, percent)
    if width == 3:
        assert ngram_join.similar_groups(none, width, percent).count() == 0


def test_ngram_join_chains_and_hubs(spark):
    """A chain whose ends are far apart, and variants of a text that is not in the table."""
    rnd = random.Random(3)
    base = sentence(rnd, 60).split()
    rows, now = [], base
    for i in range(25):
        rows.append(" ".join(now))
        now = now[:]
        now[(i * 2) % 60] = f"c{i}"
    for i in range(20):
        v = base[:]
        v[3 * i % 60], v[(3 * i + 30) % 60] = f"v{i}", f"w{i}"
        rows.append(" ".join(v))
    frame = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    for width, percent in ((1, 90), (2, 85)):
        got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in ngram_join.similar_groups(frame, width, percent).collect()}
        assert got == brute_groups(list(enumerate(rows)), width, percent)
    assert ngram_join.keep_one(frame, 1, 90).columns == ["doc_id", "text"]


def test_components(spark):
    links = [(i, i + 1) for i in range(40)] + [(100, 101), (102, 101), (7, 7)]
    frame = spark.createDataFrame(links, "a long, b long")
    got = dict(components.components(frame).collect())
    assert set(got) == set(range(41)) | {100, 101, 102} and {got[i] for i in range(41)} == {0} and {got[i] for i in (100, 101, 102)} == {100}
    more = dict(components.extend(components.components(frame), spark.createDataFrame([(40, 102), (500, 501)], "a long, b long")).collect())
    assert more[102] == 0 and more[501] == 500 and len(more) == 46


def norm(line):
    return tuple(bytes(vectext.LOWER[b] if not (33 <= b < 127 and not chr(b).isalnum()) else 32 for b in bytes(48 if 48 <= b <= 57 else b for b in line.encode())).split())


def edit(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def brute_lines(rows):
    """Removed (id, line) by the definition alone: equal or similar normalised lines, all pairs."""
    spots = {}
    for i, t in rows:
        for line, x in enumerate((t or "").split("\n")):
            if norm(x):
                spots.setdefault(b" ".join(norm(x)).decode(), []).append((i, line))
    keys = sorted(spots)
    up = {k: k for k in keys}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    for p, a in enumerate(keys):
        for b in keys[p + 1 :]:
            most = max(len(a), len(b)) // 10
            if abs(len(a) - len(b)) <= most and edit(a, b) <= most:
                up[top(a)] = top(b)
    groups = {}
    for k in keys:
        groups.setdefault(top(k), []).extend(spots[k])
    return {s for g in groups.values() for s in g if s != min(g)}


def test_line_dedup(spark, docs, none, monkeypatch):
    rnd = random.Random(4)
    long = sentence(rnd, 80)
    rows = []
    for i in range(40):
        lines = [sentence(rnd, rnd.randint(1, 12)) for _ in range(3)]
        w = long.split()
        if i % 2:
            w[i] = w[i] + "s"
        lines.insert(i % 3, " ".join(w))
        if i % 5 == 0:
            lines.append("Chapter %d, the  END of it!" % i)
        rows.append("\n".join(lines))
    rows += [None, "", "\n\n", rows[0]]
    frame = spark.createDataFrame([(i, t, i) for i, t in enumerate(rows)], "doc_id long, text string, node long")
    want = brute_lines(list(enumerate(rows)))
    assert len(want) > 20
    for run in (8, 2):  # 2: nearly all runs go the way of long ones
        monkeypatch.setattr(line_dedup, "RUN", run)
        got = {r["doc_id"]: r for r in line_dedup.dedup_lines(frame, count_col="gone_lines").collect()}
        for i, t in enumerate(rows):
            left = None if t is None else "\n".join(x for k, x in enumerate(t.split("\n")) if (i, k) not in want)
            assert got[i]["text"] == left and got[i]["gone_lines"] == sum(a == i for a, _ in want)
    assert line_dedup.dedup_lines(none).columns == none.columns and line_dedup.dedup_lines(none).count() == 0
    out = line_dedup.dedup_lines(docs, drop_emptied=True)
    assert out.columns == docs.columns and [r[0] for r in out.where("doc_id in (72, 75)").select("doc_id").collect()] == [75]
    assert out.where(F.col("text").isNotNull() & (F.col("n_chars") != F.length("text"))).count() == 0


def test_line_dedup_finds_what_is_similar_by_edits_alone(spark):
    rnd, rows, want = random.Random(6), [], set()
    for n in (4, 5, 6, 8, 12, 25, 40, 80):
        for _ in range(4):
            base = sentence(rnd, n)
            rows.append(base)
            for _ in range(3):
                w = list(base)
                for _ in range(max(1, len(base) // 25)):
                    i = rnd.randrange(len(w))
                    w[i : i + 1] = rnd.choice(["", "q", w[i] + "x"])
                line = " ".join("".join(w).split())
                if 10 * edit(base, line) <= max(len(base), len(line)):
                    want.add(len(rows))
                    rows.append(line)
            if n >= 25:  # whole words replaced
                w = base.split()
                for i in rnd.sample(range(n), n // 16):
                    w[i] = rnd.choice(["olo", "uvu", "ipi"])
                if 10 * edit(base, " ".join(w)) <= len(base):
                    want.add(len(rows))
                    rows.append(" ".join(w))
    frame = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    got = {r["doc_id"] for r in line_dedup.dedup_lines(frame, count_col="gone_lines").where("gone_lines > 0").collect()}
    assert len(want) > 60 and 10 * len(want & got) >= 9 * len(want)


def test_line_dedup_of_lines_with_few_words(spark):
    body = "a line of its own that only this document and its copy hold"
    texts = [f"{body}\nAnd ornd.\n***\n今日は良い天気ですね", f"{body}\nAnd ornd.\n***\n今日は良い天気ですね", "and  ORND!\nother", "other\n***", "--", None]
    frame = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r["text"] for r in line_dedup.dedup_lines(frame).collect()}
    assert got == {0: texts[0], 1: "***", 2: "other", 3: "***", 4: "--", 5: None}
    assert {r["doc_id"] for r in line_dedup.dedup_lines(frame, drop_emptied=True).collect()} == {0, 2, 4, 5}


def edited(rnd, line, vocabulary, whole):
    """line with one character or one word changed."""
    if whole:
        w = line.split()
        w[rnd.randrange(len(w))] = rnd.choice(vocabulary)
        return " ".join(w)
    i = rnd.randrange(len(line))
    return " ".join((line[:i] + rnd.choice("abcdefg") + line[i + 1 :]).split())


@pytest.mark.parametrize("whole", [False, True])
def test_line_pairs_are_found_at_every_length(spark, whole):
    """Recall of one changed character or word on the given lines, by words a line, against edit similarity alone."""
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    seen = {b" ".join(norm(x)).decode("utf-8", "replace") for r in docs.select("text").collect() for x in (r[0] or "").split("\n")}
    lines = sorted(x for x in seen if 30 <= len(x) <= 600)
    vocabulary = sorted({w for x in lines for w in x.split()})
    rnd, rows, pairs = random.Random(8), [], []
    bins = ((0, 10), (10, 20), (20, 40), (40, 1000))
    for low, high in bins:
        some = [x for x in lines if low <= len(x.split()) < high]
        for x in rnd.sample(some, min(len(some), 120)):
            y = edited(rnd, x, vocabulary, whole)
            if x != y and max(len(x), len(y)) // 10 >= edit(x, y):
                pairs.append((len(x.split()), len(rows), len(rows) + 1))
                rows += [x, y]
    frame = spark.createDataFrame(list(enumerate(rows)), "id long, text string").selectExpr("id", "id as rid", "text")
    gone = {r["g_id"] for r in line_dedup.removals(frame).collect()}
    for low, high in bins:
        some = [b in gone or a in gone for n, a, b in pairs if low <= n < high]
        assert len(some) > 10 and sum(some) >= 0.9 * len(some), (low, len(some), sum(some))


def test_line_pairs_of_whole_tables_are_those_of_all_comparisons(spark):
    """Lines that go on a given table: at least nine tenths of what comparing all its lines gives, and no other."""
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    rows = [(r["doc_id"], "\n".join(x for x in (r["text"] or "").split("\n") if len(x) < 120)) for r in docs.collect()]
    want = brute_lines(rows)
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    gone = {(r["g_id"], x) for r in line_dedup.removals(line_dedup.identified(frame, "doc_id", "text")).collect() for x in r["gone"]}
    assert gone <= want and len(gone) >= 0.9 * len(want) and len(want) > 20


def test_line_dedup_loses_no_line_of_null_or_repeated_ids(spark):
    rows = [(5, "alpha beta gamma delta\nshared line of words"), (5, "a second row of id five only here\nshared line of words"), (None, "one null row has this line\nthis line occurs nowhere else at all"),
            (None, "another null row is different"), (None, None), (7, "twice the same row"), (7, "twice the same row"), (None, "another null row is different")]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    got = line_dedup.dedup_lines(frame, count_col="n").collect()
    left = {x for r in got for x in (r["text"] or "").split("\n")}
    assert len(got) == len(rows) and {x for _, t in rows for x in (t or "").split("\n")} <= left
    assert sum("shared line of words" in (r["text"] or "") for r in got) == 1 and sum(r["n"] for r in got) == 1


def test_line_dedup_keeps_columns_of_any_name(spark):
    names = ["gone", "g_id", "g_rid", "new", "d", "node", "keep", "rid", "keys"]
    frame = spark.createDataFrame([(i, "a line that repeats", *[f"{c}{i}" for c in names]) for i in range(3)], "doc_id long, text string, " + ", ".join(f"{c} string" for c in names))
    out = line_dedup.dedup_lines(frame, count_col="n").orderBy("doc_id").collect()
    assert [r["text"] for r in out] == ["a line that repeats", "", ""] and all(r[c] == f"{c}{r['doc_id']}" for r in out for c in names)


def test_alignment_is_an_upper_bound_of_the_edit_distance():
    rnd = random.Random(9)
    for _ in range(300):
        x = sentence(rnd, rnd.randint(1, 30))
        w = x.split()
        for _ in range(rnd.randint(0, 5)):
            i = rnd.randrange(len(w) + 1)
            w[i : i + rnd.randint(0, 2)] = rnd.choice([[], ["new"], [(w + ["z"])[i] + "s"], ["two", "more"]])
        y = " ".join(w)
        assert line_dedup.alignment_cost(x, y, 10**6) >= edit(x, y)
    assert line_dedup.alignment_cost("a b c", "a b c", 0) == 0 and line_dedup.alignment_cost("alpha beta gamma", "alpha bexa gamma", 5) == 1


def test_keep_one_leaves_exactly_one_row_of_a_group(spark):
    a, b = "one two three four five six seven", "eight nine ten eleven twelve thirteen"
    rows = [(4, a), (4, b), (3, a), (None, a), (None, b), (None, b), (9, "alone in the world of all texts"), (9, "alone in the world of all texts"), (5, ""), (5, ""), (None, None)]
    frame = spark.createDataFrame([(i, t, k) for k, (i, t) in enumerate(rows)], "doc_id long, text string, component long")
    got = sorted(((r["doc_id"] is None, r["doc_id"] or 0), r["text"]) for r in ngram_join.keep_one(frame).where("text <> ''").collect())
    assert got == [((False, 3), a), ((False, 4), b), ((False, 9), "alone in the world of all texts")]
    assert ngram_join.keep_one(frame).count() == 6 and ngram_join.keep_one(frame).columns == frame.columns
