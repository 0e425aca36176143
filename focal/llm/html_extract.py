"""Main text of web pages by composite text density.

A page is parsed into a flat tree (arrays in document order; no recursion).  Every
node gets its composite density: characters per tag, adjusted by how much of both lies
in links.  The node whose children's densities sum highest is the core; the lowest
density on the path from it to the body is the threshold, and beside the core every
child of a path node whose density reaches the threshold counts as content.  Parts
that are never article text (menus, forms, notices, adverts, reader comments, ...) are
taken out before, by element, role and the words of class and id.  A form that holds
most of the page's prose is the page's own wrapper and stays, and so does a part of an
article whose name is noise in one sense only (``WEAK``) if it reads as prose: enough
characters, next to none of them in links.

The reader is linear in the length of the page: every tag is taken in one pass without
going back, and elements nested deeper than ``MAX_DEPTH`` become siblings, as in browsers.

Defined cases: null or empty html gives an empty text; text without any tag is the
text; a quote opens a value only after an equals sign and one that never closes is an
ordinary character; a tag cut off by the end of the page is no text; unclosed and
misnested elements close as in browsers (a block start ends an open paragraph, an item
ends the item before); unknown elements are inline; of two equal sums the outer node
wins; extra columns are ignored, repeated rows stay.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from html import unescape

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

RESULT = "page_id long, url string, text string, n_chars long, density double"
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript iframe template textarea title svg annotation object select xmp noembed noframes".split())
BLOCK = frozenset(
    "address article aside blockquote body center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul caption".split()
)
NOISE_TAGS = frozenset("nav footer aside button dialog menu head input".split())
FORMS = frozenset(("form", "fieldset"))
NOISE_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar".split())
NOISE_WORDS = frozenset(
    "ad ads advert adverts advertisement advertising adsense sponsor sponsored banner promo promotion cookie cookies consent gdpr notice notices popup modal overlay sidebar menu nav navbar navigation breadcrumb breadcrumbs footer header masthead comment comments disqus reply replies respond share sharing social related recommended recommendations newsletter subscribe signup login form search pagination pager toolbar widget skip copyright alert".split()
)
#: of these, words that also name parts of an article (related work, share price, notice period)
WEAK = frozenset("related recommended recommendations share sharing social notice notices alert header reply respond search form skip banner menu copyright".split())
PROSE_CHARS = 140
LINKED = 0.05  # of the characters of a part that reads as prose
MAX_DEPTH = 512
#: element: (elements it closes when open, elements that stop the search)
CLOSES = {
    "li": (("li",), ("ul", "ol", "menu")), "dt": (("dt", "dd"), ("dl",)), "dd": (("dt", "dd"), ("dl",)), "tr": (("tr", "td", "th"), ("table",)),
    "td": (("td", "th"), ("tr", "table")), "th": (("td", "th"), ("tr", "table")), "tbody": (("tbody", "thead", "tfoot", "tr", "td", "th"), ("table",)),
    "thead": (("tbody", "thead", "tfoot", "tr", "td", "th"), ("table",)), "tfoot": (("tbody", "thead", "tfoot", "tr", "td", "th"), ("table",)), "option": (("option",), ()), "body": (("head",), ()),
}
PARAGRAPH_STOPS = frozenset(("table", "td", "th", "button", "caption", "html", "object"))
TAG = re.compile(
    r"""<(/?)([a-zA-Z][^\s/>]*+)((?:[^>"'=]++|=\s*+(?:"[^"]*+"|'[^']*+')?+|["'])*+)(?:>|\Z)"""
    r"""|<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?/][^>]*+>?""",
    re.S,
)
ATTR = re.compile(r"""([^\s"'<>/=]++)\s*+(?:=\s*+(?:"([^"]*+)"|'([^']*+)'|([^\s>]++)))?+""")
SPLIT = re.compile(r"[a-z]+|[A-Z][a-z]*")


def is_noise(tag: str, attrs: str, inside_article: bool) -> int:
    """2: never content; 1: by its name only (kept if it holds most of the page); -1: by a name that can be meant otherwise; 0: not noise."""
    if tag in NOISE_TAGS or (tag == "header" and not inside_article):
        return 2
    found = int(tag in FORMS)
    if not attrs or tag in ("html", "body", "article", "main"):
        return found
    for m in ATTR.finditer(attrs):
        name, value = m[1].lower(), m[2] or m[3] or m[4] or ""
        if name == "hidden" or (name == "aria-hidden" and value == "true") or (name == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value)):
            return 2
        if name == "role" and value.lower() in NOISE_ROLES:
            return 1 if tag in FORMS else 2
        if name in ("class", "id"):
            words = {w.lower() for w in SPLIT.findall(value)}
            named = words & NOISE_WORDS
            if named:
                # the other words of the name can give it another sense, inside an article only
                found = found or (-1 if inside_article and named <= WEAK and words != named else 1)
                if not named <= WEAK:
                    found = 1
    return found


def main_text(html: str | None) -> tuple[str, float]:
    """(text, density sum of the core)."""
    if not html:
        return "", 0.0
    tags, parent, noise, links = ["#root"], [-1], [0], [False]
    stack, events = [0], []  # events: None between blocks, else (node, text)
    articles = 0
    opened = Counter()
    at, end = 0, len(html)

    def pop_to(depth: int) -> None:
        nonlocal articles
        while len(stack) > depth:
            k = stack.pop()
            articles -= tags[k] in ("article", "main")
            opened[tags[k]] -= 1
            if tags[k] in BLOCK:
                events.append(None)

    for m in iter(lambda: TAG.search(html, at), None):
        if m.start() > at:
            events.append((stack[-1], html[at : m.start()]))
        at = m.end()
        name = m[2]
        if name is None:
            continue
        name = name.lower()
        if m[1]:
            for d in range(len(stack) - 1 if opened[name] else 0, 0, -1):
                if tags[stack[d]] == name:
                    pop_to(d)
                    break
                if tags[stack[d]] in ("table", "td", "th") and name not in ("table", "tr", "tbody", "body", "html"):
                    break
            continue
        if name in RAW:
            if not m[3].endswith("/"):
                close = re.compile(rf"</{re.escape(name)}(?=[\s/>]|\Z)[^>]*+(?:>|\Z)", re.I).search(html, at)
                at = close.end() if close else end
            continue
        if name in BLOCK:
            for d in range(len(stack) - 1 if opened["p"] else 0, 0, -1):
                t = tags[stack[d]]
                if t == "p":
                    pop_to(d)
                    break
                if t in PARAGRAPH_STOPS:
                    break
            events.append(None)
        if name in CLOSES:
            ends, stops = CLOSES[name]
            for d in range(len(stack) - 1 if any(opened[t] for t in ends) else 0, 0, -1):
                t = tags[stack[d]]
                if t in stops:
                    break
                if t in ends:
                    pop_to(d)
                    if name not in ("tr", "tbody", "thead", "tfoot"):
                        break
        if name in VOID:
            if name == "br":
                events.append((stack[-1], " "))
            continue
        if len(stack) > MAX_DEPTH:
            pop_to(MAX_DEPTH)
        k = len(tags)
        opened[name] += 1
        tags.append(name)
        parent.append(stack[-1])
        noise.append(is_noise(name, m[3], articles > 0))
        links.append(name == "a" or links[stack[-1]])
        stack.append(k)
        articles += name in ("article", "main")
    if at < end:
        events.append((stack[-1], html[at:end]))

    n = len(tags)
    texts = [None if e is None else (e[0], unescape(e[1]) if "&" in e[1] else e[1]) for e in events]
    own = [0] * n
    for e in texts:
        if e is not None:
            own[e[0]] += sum(map(len, e[1].split()))
    # parts named like noise stay if they hold a main heading or an article and most of what is not noise by itself
    whole, linked, prose = own[:], [o if a else 0 for o, a in zip(own, links)], [t in ("h1", "article", "main") for t in tags]
    written = [t == "p" and o >= PROSE_CHARS for t, o in zip(tags, own)]
    for k in range(n - 1, 0, -1):
        if noise[k] < 2:
            whole[parent[k]] += whole[k]
            linked[parent[k]] += linked[k]
            prose[parent[k]] |= prose[k]
            written[parent[k]] |= written[k]

    def unfit(k: int) -> bool:
        if noise[k] < 0:
            return whole[k] < PROSE_CHARS or linked[k] > LINKED * whole[k]
        page = prose[k] or (tags[k] in FORMS and written[k])
        return noise[k] == 2 or (noise[k] == 1 and not (page and whole[k] > 0.6 * whole[0]))

    out = [False] * n
    for k in range(1, n):
        out[k] = out[parent[k]] or unfit(k)
    chars, link_chars, count, link_count = [0] * n, [0] * n, [0] * n, [0] * n
    for k in range(n - 1, -1, -1):
        if out[k]:
            continue
        chars[k] += own[k]
        if links[k]:
            link_chars[k] += own[k]
        if k:
            p = parent[k]
            chars[p] += chars[k]
            link_chars[p] += link_chars[k]
            count[p] += count[k] + 1
            link_count[p] += link_count[k] + (tags[k] == "a")
    body = next((k for k in range(1, n) if tags[k] == "body" and not out[k]), 0)
    if not chars[body]:
        body = 0
    share = link_chars[body] / max(1, chars[body])
    density = [0.0] * n
    for k in range(n):
        c = chars[k]
        if c and not out[k]:
            lc, t, lt = link_chars[k], max(1, count[k]), max(1, link_count[k])
            base = math.log(c / max(1, c - lc) * lc + share * c + math.e)
            density[k] = c / t * max(0.0, math.log(c / max(1, lc) * t / lt)) / max(1e-9, math.log(max(base, 1.0 + 1e-9))) if base > 1 else c / t * max(0.0, math.log(c / max(1, lc) * t / lt))
    total = [0.0] * n
    for k in range(n - 1, 0, -1):
        total[parent[k]] += density[k]
    core = body
    for k in range(body, n):
        if not out[k] and total[k] > total[core]:
            core = k
    path, k = {core}, core
    low = density[core]
    while k != body and k > 0:
        k = parent[k]
        path.add(k)
        low = min(low, density[k])
    take = [False] * n
    for k in range(n):
        if out[k]:
            continue
        p = parent[k]
        take[k] = k == core or k in path or (p >= 0 and take[p] and p not in path) or p == core or (p in path and density[k] >= low)
    blocks, now = [], []
    for e in texts:
        if e is None:
            if now:
                blocks.append(" ".join("".join(now).split()))
                now = []
        elif take[e[0]]:
            now.append(e[1])
    if now:
        blocks.append(" ".join("".join(now).split()))
    return "\n\n".join(b for b in blocks if b), total[core]


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    def run(batches):
        for batch in batches:
            for a in range(0, len(batch), 500):
                part = batch.slice(a, 500)
                found = [main_text(h.as_py()) for h in part.column(2)]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array([t for t, _ in found], pa.string()), pa.array([len(t) for t, _ in found], pa.int64()), pa.array([float(d) for _, d in found], pa.float64())], names=["page_id", "url", "text", "n_chars", "density"])

    return pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).alias("url"), F.col(html_col).alias("html")).mapInArrow(run, RESULT)


def op1_html_extraction(spark, sf_dir: str) -> DataFrame:
    return extract(spark.read.parquet(f"{sf_dir}/pages.parquet"))
