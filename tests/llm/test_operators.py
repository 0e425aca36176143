import math
import random
import time
import struct
from collections import Counter
from hashlib import md5

import numpy as np
import pytest
from pyspark.sql import functions as F

from focal.llm import decontaminate, html_extract, language_id, mixing, quality_knn, quality_rules, token_count, vectext

from .conftest import SCHEMA, WORDS, sentence

# --- HTML extraction


@pytest.mark.parametrize(
    "html,text",
    [
        (None, ""),
        ("", ""),
        ("plain &amp; text", "plain & text"),
        ("<p>a<p>b", "a\n\nb"),
        ("<body><nav><a href='#'>menu</a></nav><article><h1>Title</h1><p>One <b>two</b>\n three.<br>four</p><p>Five&nbsp;six</p></article><footer>end</footer></body>", "Title\n\nOne two three. four\n\nFive six"),
        ("<body><div class='ad'>Buy this very long advert text now, really a lot of it, more than the article</div><article><p>Short.</p></article></body>", "Short."),
        ("<body><header>Site</header><main><p>Body text here.</p><div id='comments'><p>I disagree with all of it.</p></div><form>mail <input></form></main><aside>side</aside></body>", "Body text here."),
        ("<body><script>var x='<p>no</p>';</script><style>p{}</style><!-- <p>no</p> --><p>yes</p></body>", "yes"),
        ("<ul><li>one<li>two</ul><table><tr><td>1<td>2</table>", "one\n\ntwo\n\n1\n\n2"),
    ],
)
def test_html(html, text):
    assert html_extract.main_text(html)[0] == text


LONG = "Plain words of a paragraph that goes on for a while and links to nothing, " * 3


@pytest.mark.parametrize(
    "html,text",
    [
        ("<p data-t=don't>hello</p>", "hello"),
        ("<p title=\"a > b\" data-t=it's>one</p><p>two</p>", "one\n\ntwo"),
        ("<p>seen</p><p class='x", "seen"),
        (f"<body><form id=page><h2>T</h2><p>{LONG}</p><p>{LONG}</p></form></body>", f"T\n\n{LONG.strip()}\n\n{LONG.strip()}"),
        (f"<article><p>{LONG}</p><section id='related-work'><p>{LONG}</p></section><form>mail <input></form></article>", f"{LONG.strip()}\n\n{LONG.strip()}"),
        (f"<article><p>{LONG}</p><section class='related-posts'><p><a href=x>{LONG}</a></p></section></article>", LONG.strip()),
        ("<article><p>so <math><mi>x</mi></math> is</p></article>", "so x is"),
    ],
)
def test_html_reader(html, text):
    assert html_extract.main_text(html)[0] == text


def made_page(rnd, named: bool) -> tuple[str, str]:
    """A page and its article; named: whether class names tell what the parts around it are."""
    blocks = [sentence(rnd, rnd.randint(30, 80)) for _ in range(rnd.randint(3, 8))]
    name = lambda x: f" class='{x}'" if named else f" class='c{rnd.randrange(10**6)}'"
    links = "".join(f"<li><a href='/{i}'>{sentence(rnd, 4)}</a></li>" for i in range(12))
    body = f"<div{name('menu')}><ul>{links}</ul></div><div{name('content')}>" + "".join(f"<p>{b}</p>" for b in blocks) + f"</div><div{name('sidebar')}><ul>{links}</ul></div>"
    return f"<html><head><title>t</title></head><body>{body}</body></html>", "\n\n".join(blocks)


@pytest.mark.parametrize("named", [True, False])
def test_html_density_finds_articles_without_telling_names(named):
    rnd = random.Random(3)
    for _ in range(40):
        html, text = made_page(rnd, named)
        assert html_extract.main_text(html)[0] == text


@pytest.mark.parametrize("unit", ['<a b="', "<a ", "</script ", "<script></script ", "<div>", "<p><button><div>", "<!--", "<a b='c\" ", "<li><ul>"])
def test_html_time_grows_with_length(unit):
    begin = time.perf_counter()
    html_extract.main_text(unit * 50_000)
    assert time.perf_counter() - begin < 20


def test_html_frame(spark):
    rows = spark.createDataFrame([(1, "u", "<p>x</p>", "extra"), (None, None, None, None), (1, "u", "<p>x</p>", "extra")], "page_id long, url string, html string, text string")
    got = html_extract.extract(rows).collect()
    assert [(r["page_id"], r["url"], r["text"], r["n_chars"]) for r in got] == [(1, "u", "x", 1), (None, None, "", 0), (1, "u", "x", 1)]
    assert html_extract.main_text("<div>" * 3000 + "deep" + "<p")[0].startswith("deep")


# --- mixing


def poisson_inverse(rate, u):
    draws = max(1, math.ceil(rate / mixing.MAX_RATE))
    mean, total = rate / draws, 0
    for i in range(1, draws + 1):
        p = c = math.exp(-mean)
        k = 0
        while c < u(i):
            k += 1
            p *= mean / k
            c += p
        total += k
    return total


def test_mixing(docs, texts, none):
    rows = docs.select("doc_id", "source", "text").collect()
    sizes = Counter()
    for r in rows:
        sizes[r["source"]] += len(r["text"] or "")
    for weights, epochs in ((None, 1.0), ({"a": 3.0, "b": 1.0}, 40.0)):
        share = {s: 1.0 for s in sizes} if weights is None else weights
        want = Counter()
        for r in rows:
            w = share.get(r["source"], 0.0)
            if w and sizes[r["source"]]:
                rate = epochs * w * sum(n for s, n in sizes.items() if s in share) / (sum(share.values()) * sizes[r["source"]])
                want[r["doc_id"]] = poisson_inverse(rate, lambda i, r=r: (int(md5(f"mix|{r['doc_id']}|{i}".encode()).hexdigest()[:13], 16) + 0.5) / 2**52)
        out = mixing.replicate(docs, weights, epochs)
        got = out.collect()
        assert Counter(r["doc_id"] for r in got) == +want
        keys = [r["shuffle_key"] for r in got]
        assert keys == sorted(keys) and out.columns == [*docs.columns, "copy", "shuffle_key"]
    assert mixing.replicate(none).count() == 0


# --- quality


def test_quality_knn(spark, docs, none):
    rnd = random.Random(1)
    good = [(sentence(rnd, 40), 1) for _ in range(60)]
    bad = [(" ".join(w.upper() + "!!" for w in sentence(rnd, 40).split()), 0) for _ in range(60)]
    model = quality_knn.fit(good[:40] + bad[:40])
    held = spark.createDataFrame([(i, t, y) for i, (t, y) in enumerate(good[40:] + bad[40:])], "doc_id long, text string, y int")
    got = quality_knn.score_documents(held.select("doc_id", "text"), model).join(held, "doc_id")
    assert got.where("predicted <> y").count() == 0
    vectors = quality_knn.project(model, *vectext.text_bytes(__import__("pyarrow").array([t for t, _ in good[40:45]])))
    score, near = quality_knn.vote(model, vectors)
    cos = vectors @ model.vectors.T
    for i in range(5):
        order = np.argsort(-cos[i], kind="stable")[: quality_knn.NEIGHBOURS]
        w = np.maximum(cos[i][order], 0).astype(float) ** 4
        assert score[i] == pytest.approx((w * model.labels[order]).sum() / w.sum(), abs=1e-6) and near[i] == pytest.approx(cos[i].max(), abs=1e-6)
    every = quality_knn.score_documents(docs, model)
    assert every.count() == docs.count() and every.where("score < 0 or score > 1 or score is null").count() == 0
    assert quality_knn.score_documents(none, quality_knn.fit([])).count() == 0
    assert quality_knn.score_documents(docs, quality_knn.fit([])).where("score <> 0.5").count() == 0
    labels = spark.createDataFrame([(0, 1), (1, 0), (None, 0), (2, None), (1, 1)], "doc_id long, quality int")
    assert sorted(y for _, y in quality_knn.sample(docs, labels, F.lit(True))) == [0, 1]


def brute_counts(t):
    w = (t or "").encode().split()
    tri = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
    n = Counter(tri)
    cover = {i + k for i, g in enumerate(tri) if n[g] > 1 for k in range(3)}
    lines = [x for x in (t or "").split("\n") if x.encode().split()]
    return len(w), sum(len(x.decode()) for x in w), sum(c in "#*$%&|<>" for c in t or ""), len(lines) - len(set(lines)), len(cover)


def test_quality_rules(docs, texts, none):
    got = {r["doc_id"]: tuple(r[c] for c in quality_rules.COUNTS[:5]) for r in quality_rules.text_counts(docs).collect()}
    assert got == {i: brute_counts(t) for i, t in enumerate(texts)}
    kept = quality_rules.filter_documents(docs)
    assert kept.columns == docs.columns
    ids = {r["doc_id"] for r in kept.collect()}
    for i in ids:
        n, _, _, _, rep = brute_counts(texts[i])
        assert n >= 50 and 100 * rep <= 50 * n
    assert quality_rules.filter_documents(none).count() == 0
    assert quality_rules.text_counts(none).count() == 0


def test_quality_fences_reject_outliers(spark):
    rnd = random.Random(2)
    rows = [(i, sentence(rnd, 60), "en", "s", 0, 0, "", "") for i in range(300)]
    rows += [(1000 + i, " ".join(w + "###" for w in sentence(rnd, 60).split()), "en", "s", 0, 0, "", "") for i in range(5)]
    kept = {r["doc_id"] for r in quality_rules.filter_documents(spark.createDataFrame(rows, SCHEMA)).collect()}
    assert kept == set(range(300))


def test_quality_fences_follow_their_group(spark):
    """Where every quantile of a feature is 0, its fences still move with the lengths of the group; both equal a plain reading."""
    rnd = random.Random(3)
    size = {"a": 60, "b": 120, "c": 400}
    rows = [(k * 1000 + i, sentence(rnd, n + i % 7), "en", src, 0, 0, "", "") for k, (src, n) in enumerate(size.items()) for i in range(210)]
    rows += [(9000, sentence(rnd, 70), None, None, 0, 0, "", ""), (9001, None, "en", "a", 0, 0, "", "")]
    counts = quality_rules.text_counts(spark.createDataFrame(rows, SCHEMA)).persist()
    got = {r["g_source"]: r for r in quality_rules.fences(counts, "lang", "source").collect()}
    per = {}
    for r in counts.where(~quality_rules.base_failed()).collect():
        per.setdefault(r["source"], []).append(r)
    counts.unpersist()
    grid = lambda v: v - v % (1 << max(v.bit_length() - quality_rules.GRID_BITS, 0))
    for src in size:
        for f, (top, scale, under, event) in quality_rules.FEATURES.items():
            at = lambda values, q: sorted(map(grid, values))[-(-q * len(per[src]) // 100) - 1]
            values = [scale * r[top] // r[under] for r in per[src]]
            q25, q50, q75 = (at(values, q) for q in (25, 50, 75))
            unit = quality_rules.SPREAD * scale * event // at([r[under] for r in per[src]], 50)
            assert got[src][f"{f}_high"] == q75 + quality_rules.SPREAD * (q75 - q50) + unit
            assert got[src][f"{f}_low"] == q25 - quality_rules.SPREAD * (q50 - q25) - unit
    for f in ("symbols", "marks", "repeats"):
        assert len({got[src][f"{f}_high"] for src in size}) == 3
    assert None in got  # a null source is a group; being small, it reads the sketch of the corpus


# --- decontamination


def test_decontamination(spark, docs, none):
    bench = spark.createDataFrame(
        [
            (1, "A train leaves the old station at 9 o'clock and Tom waits with Tom for 30 km of empty track before supper."),
            (2, "short item"),
            (3, None),
            (4, "seven plain words make one small window"),
        ],
        "item_id long, text string",
    )
    texts = {
        0: "Intro words. A train leaves the old station at 9 o'clock and Tom waits with Tom for 30 km of empty track before supper. More words.",
        1: "Well, a train leaves the old station at 11 o'clock and Ann waits with Ann for 75 km of empty track before supper.",
        2: "Well, a train leaves the old station at 11 o'clock and Ann waits with Bob for 75 km of empty track before supper.",
        3: "nothing of the kind is here at all",
        4: "here Seven Plain, words make one small window indeed",
        5: "here seven plain words make one small window, indeed",
        6: None,
        7: "short item",
    }
    rows = spark.createDataFrame(list(texts.items()) + [(0, texts[0])], "doc_id long, text string")
    got = [(r["doc_id"], r["contaminated"], r["first_item"]) for r in decontaminate.mark(rows, bench).collect()]
    hit = {i: (c, f) for i, c, f in got}
    assert len(got) == 9 and hit[0] == (True, 1) and hit[1] == (True, 1) and hit[5] == (True, 4)
    assert all(hit[i] == (False, None) for i in (3, 6, 7))
    # the pair of names does not map one to one in any window that holds both: words 12 (Tom) and 15 (Tom) of the item
    at = {i: sorted(r["at"] for r in decontaminate.hits(rows.where(f"doc_id = {i}"), bench).collect()) for i in (1, 2)}
    both = [x for x in at[1] if x <= 11 and x + 13 > 14]
    assert both and not set(both) & set(at[2]) and set(at[2]) < set(at[1])
    left = decontaminate.drop_contaminated(rows, bench)
    assert left.columns == rows.columns and {r["doc_id"] for r in left.collect()} >= {3, 6, 7}
    assert decontaminate.mark(docs, bench.limit(0)).where("contaminated").count() == 0
    assert decontaminate.mark(none, bench).count() == 0


def test_decontamination_of_names_that_begin_sentences(spark):
    bench = spark.createDataFrame([(1, "Tom has 3 apples. Ann gives him 5 apples. Tom eats 2 apples. How many apples does Tom have left?"), (2, "Maria walks to the big market every day")], "item_id long, text string")
    texts = {
        0: "Bob has 4 apples. Eve gives him 6 apples. Bob eats 1 apples. How many apples does Bob have left?",
        1: "As told before. Jonas walks to the big market every day",
        2: "yesterday Jonas walks to the big market every day",
        3: "he walks to the big market every day",
        4: "Bob has 4 apples. Eve gives him 6 apples. Eve eats 1 apples. How many apples does Ida have left?",
        5: "Bob has 4 apples. Eve gives him 6 apples. Bob eats 1 apples, so how many apples does Bob have left?",
    }
    rows = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    got = {r["doc_id"]: r["first_item"] for r in decontaminate.mark(rows, bench).collect()}
    assert got == {0: 1, 1: 2, 2: 2, 3: None, 4: None, 5: 1}


def test_decontamination_has_no_python(spark, docs):
    bench = spark.createDataFrame([(1, " ".join(WORDS[:20]))], "item_id long, text string")
    plan = decontaminate.mark(docs, bench)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "CartesianProduct" not in plan


# --- token counts


def fields(data):
    """(number, kind, value, bytes as they stand) of a message in wire format."""
    at = 0

    def number():
        nonlocal at
        n = shift = 0
        while True:
            byte = data[at]
            at += 1
            n |= (byte & 127) << shift
            shift += 7
            if byte < 128:
                return n

    while at < len(data):
        start = at
        tag = number()
        if tag & 7 == 0:
            value = number()
        else:
            size = number() if tag & 7 == 2 else {1: 8, 5: 4}[tag & 7]
            value = data[at : at + size]
            at += size
        yield tag >> 3, tag & 7, value, data[start:at]


def message(number, kind, value):
    def varint(n):
        out = b""
        while n > 127:
            out += bytes([n & 127 | 128])
            n >>= 7
        return out + bytes([n])

    return varint(number << 3 | kind) + (varint(value) if kind == 0 else (varint(len(value)) if kind == 2 else b"") + value)


def as_unigram(path):
    """The file's model read as a unigram model, with the scores of token_count: the public library then encodes by it."""
    out = b""
    for n, kind, value, whole in fields(open(path, "rb").read()):
        if n == 1:
            score = [struct.unpack("<f", v)[0] for k, _, v, _ in fields(value) if k == 2]
            normal = not any(k == 3 and v != 1 for k, _, v, _ in fields(value))
            kept = b"".join(w for k, _, _, w in fields(value) if k != 2 and not (normal and k == 3))
            if normal and score[0] <= token_count.NEVER:
                whole = message(1, 2, kept + message(2, 5, struct.pack("<f", 0.0)) + message(3, 0, 5))  # unused
            elif normal:
                whole = message(1, 2, kept + message(2, 5, struct.pack("<f", token_count.rank_score(score[0]))))
        elif n == 2:
            whole = message(2, 2, b"".join(w for k, _, _, w in fields(value) if k != 3) + message(3, 0, 1))
        out += whole
    return out


def test_token_counts(spark, docs, texts, none):
    """Equal to the public library's own unigram encoder with the same pieces, special pieces included."""
    import sentencepiece

    theirs = sentencepiece.SentencePieceProcessor(model_proto=as_unigram(token_count.MODEL))
    pieces = token_count.vocabulary()
    counter = token_count.Counter(pieces)
    rnd = random.Random(3)
    words = ["".join(rnd.choice("abcdeéñ日😀<0x>") for _ in range(rnd.randint(1, 14))) for _ in range(1500)] + ["<s>", "a<s>b", "<0x41>", "hello", "</s>", "a" * 200]
    given = {w for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("text").collect() for w in (r[0] or "").encode().split()}
    for w in words + [w.decode() for w in sorted(given)]:
        assert counter.pieces(token_count.MARK + w) == len(theirs.encode(w)), w
    assert not {"<s>", "</s>", "<unk>", "<0x41>"} & {p for p, _ in pieces}
    got = {r["doc_id"]: (r["n_words"], r["n_tokens"]) for r in token_count.count_tokens(docs, pieces).collect()}
    for i, t in enumerate(texts):
        w = (t or "").encode().split()
        assert got[i] == (len(w), sum(len(theirs.encode(x.decode())) for x in w))
    assert token_count.count_tokens(none, pieces).count() == 0


def test_token_count_ties():
    """Equal scores: the match that begins first wins; an unknown character is a last resort."""
    counter = token_count.Counter([("▁", -1.0), ("a", -1.0), ("aa", -2.0), ("b", -1.0), ("ab", -2.0)])
    assert counter.pieces("▁aab") == 3 and counter.pieces("▁é") == 3 and counter.pieces("") == 0


# --- languages

SAMPLES = {"de": "der die und das nicht einheit schule über größe straße", "en": "the and of with this that from house window letter", "ru": "это как мир книга дорога вода человек"}


def language_model():
    rnd = random.Random(5)
    rows = [(k, " ".join(rnd.choice(v.split()) for _ in range(40))) for k, v in SAMPLES.items() for _ in range(10)]
    return language_id.fit(rows)


def test_language_spans(spark, docs, none):
    model = language_model()
    text = "the house with this letter from that window und die schule über das große haus nicht der straße это книга человек дорога"
    rows = spark.createDataFrame([(1, text), (2, None), (3, "12 ?!"), (4, "日本 語"), (5, ""), (6, "вода мир")], "doc_id long, text string")
    got = {r["doc_id"]: r for r in language_id.identify(rows, model).collect()}
    assert [(s["lang"]) for s in got[1]["spans"]] == ["en", "de", "ru"]
    assert [(s["first"], s["last"]) for s in got[1]["spans"]][0] == (0, 7)
    assert [got[i]["lang_pred"] for i in (2, 3, 5)] == ["und"] * 3 and got[6]["lang_pred"] == "ru" and got[4]["lang_pred"] in model.langs
    assert language_id.identify(docs, model).count() == docs.count() and language_id.identify(none, model).count() == 0
    assert language_id.identify(rows, language_id.fit([])).where("lang_pred <> 'und'").count() == 0


def test_shortcut_equals_viterbi():
    rnd = np.random.default_rng(6)
    for _ in range(200):
        score = -rnd.random((rnd.integers(1, 40), 3)) * rnd.choice([2.0, 30.0])
        score -= score.max(1, keepdims=True)
        a, b = language_id.label_words(score, 10.0), language_id.viterbi(score, 10.0)
        total = lambda p: score[np.arange(len(p)), p].sum() - 10.0 * (np.diff(p) != 0).sum()  # noqa: E731, B023
        assert total(a) == pytest.approx(total(b))
    # two languages that take half the text each beat the one that is second everywhere
    mixed = np.array([[0.0, -8.0, -2.0]] * 5 + [[-8.0, 0.0, -2.0]] * 5)
    assert language_id.label_words(mixed, 18.0).tolist() == [0] * 5 + [1] * 5


def test_every_language_is_learned(spark, monkeypatch):
    """Rare ones, and those that only long rows show; the sample is bounded by characters."""
    monkeypatch.setattr(language_id, "MAX_ROW_CHARS", 50)
    rows = [(i, f"l{i % 300:03d}", f"word{i % 300:03d} only") for i in range(900)] + [(1000 + i, "long", "ein langer text " * (9 + i)) for i in range(3)] + [(2000, None, "x"), (2001, "empty", None)]
    docs = spark.createDataFrame(rows, "doc_id long, lang string, text string")
    model = language_id.learn(docs, F.lit(True))
    assert len(model.langs) == 302 and {"long", "empty", "l299"} <= set(model.langs) and model.table.size <= language_id.TABLE
    assert language_id.identify(docs, model).where("doc_id = 1000").first()["lang_pred"] == "long"


def test_quality_on_held_out_documents(spark):
    """Votes weighted by similarity on the given labels, learned from the other two thirds."""
    sf = "/root/testdata/sf0.01"
    got = quality_knn.op3_quality_knn(spark, sf).join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").where("held_out")
    right = got.groupBy("quality").agg(F.avg((F.col("predicted") == F.col("quality")).cast("int"))).collect()
    assert len(right) == 2 and all(r[1] >= 0.9 for r in right)


def test_held_out_accuracy(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    model = language_id.learn(docs, ~language_id.held_out(4, 2))
    found = language_id.identify(docs, model, with_spans=False).join(docs.select("doc_id", "lang"), "doc_id").where(language_id.held_out(4, 2))
    assert found.where("lang_pred <> lang").count() <= 0.05 * found.count()


def test_decontamination_by_single_words_and_without_any_anchor(spark):
    """Windows without a pair of plain words, and of capitalised words only, are found as by trying every place."""
    bench = spark.createDataFrame([(1, "7 alpha 3 beta 9 gamma 4 delta 2 epsilon 8"), (2, "ONE TWO THREE FOUR FIVE SIX"), (3, "some plain words make this an item")], "item_id long, text string")
    texts = ["x 1 alpha 2 beta 5 gamma 6 delta 3 epsilon 4", "and ONE TWO THREE FOUR FIVE SIX then", "one two three four five six", "some plain words make this an item", "alpha beta gamma delta epsilon", None, ""]
    rows = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r["first_item"] for r in decontaminate.mark(rows, bench).collect()}
    assert got == {0: 1, 1: 2, 2: 2, 3: 3, 4: None, 5: None, 6: None}


def test_mixing_with_clashing_columns_and_a_tiny_source(spark, monkeypatch):
    monkeypatch.setattr(mixing, "BLOCK", 2)
    names = ["copy", "cdf", "draws", "rate", "r_source", "times", "no", "d", "run"]
    rows = [(0, "x", "tiny", *names)] + [(i, "y" * 40, "big", *names) for i in range(1, 60)]
    frame = spark.createDataFrame(rows, "doc_id long, text string, source string, " + ", ".join(f"{c} string" for c in names))
    got = mixing.replicate(frame).collect()
    tiny = sorted(r["copy_"] for r in got if r["source"] == "tiny")
    assert all(r[c] == c for r in got for c in names) and tiny == list(range(1, len(tiny) + 1)) and 1000 < len(tiny) < 1400
