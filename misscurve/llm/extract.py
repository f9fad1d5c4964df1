"""Main text of web pages by a linear-chain conditional random field over DOM leaf blocks.

A page is read into leaf blocks: runs of text between the borders of block elements, with the open elements
around them. Script, style, head, comments and other markup never become text. Each block has binary features:
tag, class, id and role words of its ancestors, its own tag, its length, share of linked text, ending, digits, and place
in the page; neighbours interact by label and by whether they share their container. The field
is trained by its likelihood on labelled pages: at most PAGES pages of the table that mark their article themselves
(article or main elements) and have at most MOST_BLOCKS blocks, and pages made from templates of many layouts, also without such marks. Viterbi
decodes the labels; blocks labelled as content are joined.

Defined cases: null and empty html give an empty text; html without tags is one block; unclosed and unmatched tags
are mended as browsers do (a block element ends a paragraph, an end tag closes what is open inside it, one that
matches nothing is ignored); an unclosed script or comment runs to the end; a page without content blocks gives an empty text.
"""

from __future__ import annotations

import html as entities
import random
import re
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache
from typing import NamedTuple
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from misscurve.llm import common as C
from misscurve.session import ship

PAGES = 300
TEMPLATES = 400
MOST_BLOCKS = 400  # of a page that takes part in training
DIMS = 1 << 13

# fixed values: element names of HTML
BLOCK = frozenset("address article aside blockquote body button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 header hr html label legend li main menu nav ol optgroup option p pre search section select summary table tbody td tfoot th thead tr ul".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
HIDDEN = "script|style|noscript|template|svg|math|head|iframe|object|textarea|title|canvas|audio|video"
ENDS_ITSELF = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
BOUNDS = frozenset("ul ol dl table select menu body article section main div nav aside".split())

_MARK = re.compile(
    rf"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<({HIDDEN})(?=[\s/>])(?:[^>\"']|\"[^\"]*\"|'[^']*')*+>.*?(?:</\1\s*>|(?=<body[\s>])|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*+)>|<(/?)([a-zA-Z][^\s/>]*)([^>]*)>",
    re.S | re.I,
)
_ATTR = re.compile(r"(?:class|id|role|itemprop)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_NAME = re.compile(r"[A-Z]?[a-z]+|[A-Z]+")


class Path:
    """The open elements around a block, innermost first: its own entry (tag and name words) and the path around it.

    A page makes one object for each distinct path, so that a page of any depth holds no more entries than it has tags.
    """

    __slots__ = ("entry", "ids", "up")

    def __init__(self, up: Path | None, entry: str) -> None:
        self.up, self.entry = up, entry
        self.ids: frozenset[int] | None = None

    def entries(self) -> Iterator[str]:
        at = self
        while at.up is not None:
            yield at.entry
            at = at.up


class Block(NamedTuple):
    text: str
    path: Path
    linked: int  # code points inside links


def blocks_of(page: str | None) -> list[Block]:
    out: list[Block] = []
    stack: list[str] = []  # tags
    opened: Counter[str] = Counter()
    path = Path(None, "")
    paths: list[Path] = []
    made: dict[tuple[Path, str], Path] = {}
    parts: list[str] = []
    linked, links = 0, 0

    def close() -> None:
        nonlocal linked
        if parts:
            text = " ".join("".join(parts).split())
            if text:
                out.append(Block(text, path, linked))
            parts.clear()
        linked = 0

    def add(raw: str) -> None:
        nonlocal linked
        if raw:
            text = entities.unescape(raw)
            parts.append(text)
            if links:
                linked += len(text)

    def pop(k: int) -> None:
        nonlocal path, links
        links -= stack[k:].count("a")
        opened.subtract(stack[k:])
        del stack[k:]
        path = paths[k]
        del paths[k:]

    def last(name: str) -> int:
        return next(k for k in range(len(stack) - 1, -1, -1) if stack[k] == name)

    at, page = 0, page or ""
    for m in _MARK.finditer(page):
        add(page[at : m.start()])
        at = m.end()
        name = (m[3] or m[6] or "").lower()
        if not name:
            if m[1]:
                parts.append(" ")
            continue
        end, attrs = m[2] or m[5], m[4] or m[7] or ""
        if name == "br":
            parts.append(" ")
            continue
        if name in BLOCK:
            close()
        if end:
            if opened[name] > 0:
                pop(last(name))
            continue
        if name in BLOCK and opened["p"] > 0 and name not in ("label", "button", "option", "select"):
            pop(last("p"))
        if name in ENDS_ITSELF:
            for k in range(len(stack) - 1, -1, -1):
                if stack[k] in ENDS_ITSELF[name]:
                    pop(k)
                    break
                if stack[k] in BOUNDS:
                    break
        if name in VOID or attrs.endswith("/") and name not in BLOCK:
            continue
        words = [name]
        for a in _ATTR.finditer(attrs):
            words += [w.lower() for w in _NAME.findall(a[1] or a[2] or a[3] or "")]
        paths.append(path)
        stack.append(name)
        opened[name] += 1
        entry = path, " ".join(words)
        path = made.get(entry) or made.setdefault(entry, Path(*entry))
        links += name == "a"
    add(page[at:])
    close()
    return out


@lru_cache(1 << 16)
def _id(feature: str) -> int:
    return crc32(feature.encode("utf-8", "surrogatepass")) % DIMS


def path_ids(path: Path) -> frozenset[int]:
    """Feature numbers of the elements of a path, kept at the path; one that adds nothing shares those of the path around it."""
    missing = []
    while path.up is not None and path.ids is None:
        missing.append(path)
        path = path.up
    if path.ids is None:
        path.ids = frozenset([_id("bias")])
    ids = path.ids
    for at in reversed(missing):
        tag, *words = at.entry.split()
        new = {_id(x) for x in (f"in:{tag}", *(f"name:{w}" for w in words))}
        ids = at.ids = ids if new <= ids else ids | new
    return ids


class Features:
    """Feature numbers of blocks; the last path's are kept, as neighbours often share it."""

    def __init__(self) -> None:
        self.path: Path | None = None
        self.found: list[int] = []

    def of_path(self, path: Path) -> list[int]:
        if path is not self.path:
            own = {_id(f"own:{path.entry.split()[0]}")} if path.up is not None else set()
            self.path, self.found = path, sorted(path_ids(path) | own)
        return self.found

    def of_block(self, b: Block, k: int, n: int) -> list[int]:
        words = b.text.count(" ") + 1
        share = min(3, 4 * b.linked // (len(b.text) + 1))
        size = min(8, words.bit_length())
        digits = sum(map(str.isdigit, b.text))
        names = [f"size:{size}", f"linked:{share}", f"end:{b.text[-1] if b.text[-1] in '.!?:;,|' else 'x' if b.text[-1].isalnum() else 'o'}", f"digits:{min(3, 4 * digits // (len(b.text) + 1))}", f"place:{5 * k // n}", f"size:{size}:linked:{share}"]
        if "©" in b.text:
            names.append("copyright")
        return self.of_path(b.path) + [_id(x) for x in names]


def joined(blocks: list[Block]) -> list[int]:
    """1 for blocks that share the container with the block before them."""
    return [0] + [int((a.path.up or a.path) is (b.path.up or b.path)) for a, b in zip(blocks, blocks[1:], strict=False)]


def viterbi(scores: np.ndarray, same: list[int], steps: np.ndarray) -> list[int]:
    """Best labels; scores are those of label 1, steps[same][from][to]."""
    n = len(scores)
    if not n:
        return []
    table = steps.tolist()
    a, b, back = 0.0, float(scores[0]), []
    for s, j in zip(scores[1:].tolist(), same[1:], strict=True):
        t = table[j]
        x0, x1, y0, y1 = a + t[0][0], b + t[1][0], a + t[0][1], b + t[1][1]
        back.append((x1 > x0, y1 > y0))
        a, b = max(x0, x1), max(y0, y1) + s
    label = int(b > a)
    out = [label]
    for step in reversed(back):
        label = int(step[label])
        out.append(label)
    return out[::-1]


def train(pages: list[tuple[list[Block], list[int]]], rounds: int = 80, rate: float = 0.15, decay: float = 1e-3) -> tuple[np.ndarray, np.ndarray]:
    """(weights, steps) by Adam on the mean log likelihood of the label sequences; pages go side by side."""
    pages = [p for p in pages if p[0]]
    weights, steps = np.zeros(DIMS), np.zeros((2, 2, 2))
    if not pages:
        return weights, steps
    make, n, longest = Features(), len(pages), max(len(p[0]) for p in pages)
    y, mask, same = np.zeros((n, longest), int), np.zeros((n, longest), bool), np.zeros((n, longest), int)
    where, feature = [], []
    for i, (blocks, labels) in enumerate(pages):
        m = len(blocks)
        y[i, :m], mask[i, :m], same[i, :m] = labels, True, joined(blocks)
        for k, b in enumerate(blocks):
            f = make.of_block(b, k, m)
            feature += f
            where += [i * longest + k] * len(f)
    where, feature, rows = np.array(where), np.array(feature), np.arange(n)
    theta = np.zeros(DIMS + 8)
    m1, m2 = np.zeros_like(theta), np.zeros_like(theta)
    total = mask.sum()
    for r in range(1, rounds + 1):
        weights, steps = theta[:DIMS], theta[DIMS:].reshape(2, 2, 2)
        s = np.bincount(where, weights=weights[feature], minlength=n * longest).reshape(n, longest)
        emit = np.stack([np.zeros_like(s), s], axis=2)
        alpha, beta = np.zeros((n, longest, 2)), np.zeros((n, longest, 2))
        alpha[:, 0] = emit[:, 0]
        for k in range(1, longest):
            z = alpha[:, k - 1, :, None] + steps[same[:, k]]
            new = np.logaddexp(z[:, 0], z[:, 1]) + emit[:, k]
            alpha[:, k] = np.where(mask[:, k, None], new, alpha[:, k - 1])
        for k in range(longest - 1, 0, -1):
            z = steps[same[:, k]] + (emit[:, k] + beta[:, k])[:, None, :]
            beta[:, k - 1] = np.where(mask[:, k, None], np.logaddexp(z[:, :, 0], z[:, :, 1]), 0)
        whole = np.logaddexp(alpha[:, -1, 0], alpha[:, -1, 1])
        p = np.exp(alpha[:, :, 1] + beta[:, :, 1] - whole[:, None]) * mask
        g = np.zeros_like(theta)
        g[:DIMS] = np.bincount(feature, weights=(p - y).ravel()[where], minlength=DIMS)
        g_steps = np.zeros((2, 2, 2))
        for k in range(1, longest):
            live = mask[:, k]
            z = np.exp(alpha[:, k - 1, :, None] + steps[same[:, k]] + (emit[:, k] + beta[:, k])[:, None, :] - whole[:, None, None]) * live[:, None, None]
            np.add.at(g_steps, same[:, k], z)
            np.subtract.at(g_steps, (same[live, k], y[live, k - 1], y[live, k]), 1)
        g[DIMS:] = g_steps.ravel()
        g = g / total + decay * theta / DIMS**0.5
        m1, m2 = 0.9 * m1 + 0.1 * g, 0.99 * m2 + 0.01 * g * g
        theta = theta - rate * (m1 / (1 - 0.9**r)) / (np.sqrt(m2 / (1 - 0.99**r)) + 1e-8)
    del rows
    return theta[:DIMS], theta[DIMS:].reshape(2, 2, 2)


_NOT_TEXT = frozenset("nav aside footer form menu button select".split())
_NOT_NAMES = frozenset("nav menu navbar sidebar footer comment comments respond reply ad ads advert advertisement sponsor promo banner cookie consent notice share sharing social related newsletter subscribe breadcrumb breadcrumbs pagination pager widget login signup".split())


def own_marks(blocks: list[Block]) -> list[int] | None:
    """Labels of a page that marks its article by an article or main element; None for others."""
    labels, marked = [], False
    for b in blocks:
        entries = [e.split() for e in b.path.entries()]
        inside = any(e[0] in ("article", "main") for e in entries)
        marked |= inside
        bad = any(e[0] in _NOT_TEXT or _NOT_NAMES.intersection(e[1:]) for e in entries)
        labels.append(int(inside and not bad))
    return labels if marked and any(labels) else None


def template_page(seed: int) -> tuple[str, list[str]]:
    """(html, content blocks) of a made page; layouts, names and wording vary with the seed."""
    r = random.Random(seed)
    word = lambda: "".join(r.choice("bcdfglmnprstv") + r.choice("aeiou") for _ in range(r.randint(1, 4)))
    words = lambda lo, hi: " ".join(word() for _ in range(r.randint(lo, hi)))
    sentence = lambda: words(4, 18).capitalize() + r.choice("...!?")
    named = lambda tag, names: f'<{tag} {r.choice(("class", "class", "id"))}="{r.choice(names)}{r.choice(("", "", "-" + word()))}">'
    link = lambda: f'<a href="/{word()}">{words(1, 3)}</a>'
    plain = r.random() < 0.3
    content: list[str] = []

    def say(tag: str, text: str) -> str:
        content.append(text)
        shown = text.replace(" ", f" <a href=#>{'' if r.random() < 0.5 else ''}</a>", 1) if r.random() < 0.1 else text
        return f"<{tag}>{shown}" + ("" if tag == "p" and r.random() < 0.1 else f"</{tag}>")

    def wrap(tags: list[str], names: list[str], body: str) -> str:
        tag = "div" if plain or r.random() < 0.5 else r.choice(tags)
        return (named(tag, names) if tag == "div" or r.random() < 0.5 else f"<{tag}>") + body + f"</{tag}>"

    def menu() -> str:
        items = [link() for _ in range(r.randint(3, 9))]
        return "<ul>" + "".join(f"<li>{x}</li>" for x in items) + "</ul>" if r.random() < 0.7 else " | ".join(items)

    def comments() -> str:
        rows = "".join(named(r.choice(("div", "li", "article")), ["comment", "comment-body", "reply"]) + f"<p>{sentence()}</p><span>{words(1, 2)}</span></div>" for _ in range(r.randint(1, 4)))
        return wrap(["section"], ["comments", "comment-list", "responses", "disqus"], f"<h3>{words(1, 2)}</h3>" + rows)

    def advert() -> str:
        return wrap(["aside"], ["ad", "ads", "advert", "sponsored", "promo", "banner"], f"<p>{sentence()}</p>" if r.random() < 0.6 else sentence())

    top = wrap(["header"], ["header", "top", "masthead", "site-header"], f"<p>{words(1, 4)}</p>" + wrap(["nav"], ["nav", "menu", "navbar", "navigation"], menu()))
    notice = wrap(["aside", "section"], ["cookie", "notice", "consent", "alert"], f"<p>{sentence()}</p><button>{words(1, 2)}</button>")
    side = wrap(["aside"], ["sidebar", "side", "related", "widget"], f"<h3>{words(1, 3)}</h3>" + menu() + (f"<p>{sentence()}</p>" if r.random() < 0.5 else ""))
    form = f"<form class='{r.choice(('search', 'newsletter', 'login'))}'><label>{words(1, 4)}</label><input><button>{word()}</button></form>"
    body = say(r.choice(("h1", "h1", "h2")), words(2, 9).capitalize()) if r.random() < 0.8 else ""
    for _ in range(r.randint(1, 14)):
        k = r.random()
        if k < 0.72:
            body += say("p", " ".join(sentence() for _ in range(r.randint(1, 7))))
        elif k < 0.8:
            body += say(r.choice(("h2", "h3")), words(1, 6).capitalize())
        elif k < 0.88:
            body += "<ul>" + "".join(say("li", words(2, 12)) for _ in range(r.randint(1, 4))) + "</ul>"
        elif k < 0.92:
            body += "<blockquote>" + say("p", sentence()) + "</blockquote>"
        elif k < 0.97:
            body += advert()
        else:
            body += wrap(["aside"], ["share", "social", "related"], menu())
    if r.random() < 0.2:
        body += comments()
    article = wrap(["article", "main", "section"], ["content", "article", "post", "entry", "story", "main", "text", "body"], body)
    foot = wrap(["footer"], ["footer", "bottom", "site-footer", "copyright"], f"&copy; {words(2, 6)} &middot; {link()}" if r.random() < 0.7 else menu())
    parts = [x for x, chance in ((top, 0.9), (notice, 0.3), (advert(), 0.5), (form, 0.25)) if r.random() < chance] + ([side] if r.random() < 0.3 else []) + [article]
    parts += [x for x, chance in ((comments(), 0.35), (side, 0.4), (form, 0.2), (advert(), 0.25), (foot, 0.9)) if r.random() < chance]
    return f"<!DOCTYPE html><html><head><title>{words(2, 5)}</title><style>p{{margin:0}}</style></head><body>{''.join(parts)}<script>var a = '<p>';</script></body></html>", content


def template_labels(seed: int) -> tuple[list[Block], list[int]]:
    page, content = template_page(seed)
    blocks, left = blocks_of(page), [" ".join(x.split()) for x in content]
    labels = []
    for b in blocks:
        hit = bool(left) and b.text == left[0]
        labels.append(int(hit))
        if hit:
            left.pop(0)
    return blocks, labels


def fit(pages: DataFrame, most: int = PAGES, templates: int = TEMPLATES) -> tuple[np.ndarray, np.ndarray]:
    """Trains on at most `most` pages of the table that mark their article, and on made pages."""
    marked = pages.where(F.col("html").rlike("(?i)<(article|main)[\\s>]")).select("page_id", F.col("html").cast("string").alias("html"))
    picked = C.cut(marked.select("page_id").orderBy(F.xxhash64("page_id"), "page_id").limit(most))
    rows = marked.join(F.broadcast(picked.distinct()), "page_id").collect()
    own = []
    for x in sorted(rows, key=lambda x: (x.page_id, x.html)):
        blocks = blocks_of(x.html)
        labels = own_marks(blocks)
        if labels and len(blocks) <= MOST_BLOCKS:
            own.append((blocks, labels))
    return train(own + [template_labels(k) for k in range(templates)])


def main_text(page: str | None, weights: np.ndarray, steps: np.ndarray, make: Features) -> tuple[str, int, int]:
    """(text, content blocks, blocks)."""
    blocks = blocks_of(page)
    n = len(blocks)
    scores = np.array([weights[make.of_block(b, k, n)].sum() for k, b in enumerate(blocks)])
    kept = [b.text for b, label in zip(blocks, viterbi(scores, joined(blocks), steps), strict=True) if label]
    return "\n".join(kept), len(kept), n


def extract(pages: DataFrame, model: tuple[np.ndarray, np.ndarray]) -> DataFrame:
    """`row` (the input row), text, n_kept and n_blocks."""
    spark = pages.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast(model)

    def run(batches):
        weights, steps = shared.value
        make = Features()
        for batch in batches:
            for at in range(0, batch.num_rows, 500):
                part = batch.slice(at, 500)
                found = [main_text(x.as_py(), weights, steps, make) for x in part.column(1)]
                text, kept, n = zip(*found, strict=True)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(text, pa.string()), pa.array(kept, pa.int64()), pa.array(n, pa.int64())], names=["row", "text", "n_kept", "n_blocks"])

    schema = T.StructType([T.StructField("row", pages.schema), T.StructField("text", T.StringType()), T.StructField("n_kept", T.LongType()), T.StructField("n_blocks", T.LongType())])
    return pages.select(F.struct(*[c for c in pages.columns if c != "html"]).alias("row"), F.col("html").cast("string").alias("html")).mapInArrow(run, T.StructType([T.StructField("row", T.StructType([f for f in pages.schema if f.name != "html"])), *schema.fields[1:]]))


def op4(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = C.load(spark, sf_dir, "pages").select("page_id", "url", "html")
    out = extract(pages, fit(pages))
    return out.select("row.page_id", "row.url", "text", F.length("text").cast("long").alias("n_chars"), "n_kept", "n_blocks")
