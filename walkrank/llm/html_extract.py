"""Main-text extraction with a linear-chain conditional random field over DOM leaf blocks.

A page is a sequence of leaf blocks: runs of text between block-level tags. Block features are the tags
and class or id words of the ancestors, and figures of the text (length, share of links, punctuation,
neighbours). The chain's weights are fitted on labelled pages by gradient steps on the exact
log-likelihood (forward-backward); pages are decoded by Viterbi.
"""

from __future__ import annotations

import html as htmllib
import random
import re
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .text import slices, texts_of

#: Fixed HTML vocabulary.
BLOCK_TAGS = frozenset(
    "address article aside blockquote body center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html legend li main menu nav ol option p pre section select summary table tbody td tfoot th thead tr ul".split()
)
VOID_TAGS = frozenset("area base br col embed hr img input link meta source track wbr".split())
CONTROL_TAGS = frozenset("button label select option textarea".split())
_CLOSED_BY = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
_SCOPES = frozenset("ul ol dl table select body html article section div nav aside footer header main form".split())
#: Tags and comments. A quote delimits only after an equals sign; others are letters like any.
_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<(script|style|title|textarea)(?=[\s/>])(?>=\s*\"[^\"]*\"|=\s*'[^']*'|[^>])*+>.*?(?:</\1(?=[\s/>])[^>]*>|\Z)"
    r"|<[!?][^>]*>|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?>=\s*\"[^\"]*\"|=\s*'[^']*'|[^>])*+)>",
    re.S | re.I,
)
#: Elements without text of the page; left out only where their end tag follows.
_END = {name: re.compile(rf"</{name}(?=[\s/>])[^>]*>", re.I) for name in ("iframe", "noscript", "svg", "template")}
_NAMED = re.compile(r"\b(?:class|id|role|itemprop)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_PART = re.compile(r"[a-z]+")


@dataclass
class Leaf:
    text: str
    context: tuple[str, ...]
    link_chars: int
    words: int


def leaves(page: str) -> list[Leaf]:
    """Leaf blocks with text, in page order; references decoded, white space folded, trimmed."""
    out: list[Leaf] = []
    stack: list[tuple[str, tuple[str, ...]]] = []
    context: tuple[str, ...] = ()
    pieces: list[str] = []
    linked, in_link = 0, 0

    def flush() -> None:
        nonlocal linked
        if pieces:
            raw = "".join(pieces)
            pieces.clear()
            if "&" in raw:
                raw = htmllib.unescape(raw)
            words = raw.split()
            if words:
                out.append(Leaf(" ".join(words), context, linked, len(words)))
        linked = 0

    def popped(to: int) -> tuple[str, ...]:
        del stack[to:]
        return stack[-1][1] if stack else ()

    at = 0
    endless: set[str] = set()
    while m := _TOKEN.search(page, at):
        if m.start() > at:
            chunk = page[at : m.start()]
            pieces.append(chunk)
            if in_link:
                linked += len(chunk)
        at = m.end()
        name = m.group(3)
        if not name:
            if m.group(1):
                pieces.append(" ")
            continue
        name = name.lower()
        if name in _END:
            if not m.group(2) and not m.group(4).endswith("/") and name not in endless:
                if end := _END[name].search(page, at):
                    at = end.end()
                    pieces.append(" ")
                else:
                    endless.add(name)
            continue
        if name == "a":
            in_link = 0 if m.group(2) else 1
        if name == "br":
            pieces.append(" ")
            continue
        if name not in BLOCK_TAGS and name not in CONTROL_TAGS and not (name == "ins" or name == "span" and "class" in m.group(4)):
            continue
        if name in BLOCK_TAGS or name in CONTROL_TAGS:
            flush()
            in_link = in_link if name not in BLOCK_TAGS else 0
        if m.group(2):
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] == name:
                    if name == "span" or name == "ins":
                        if i == len(stack) - 1:
                            context = popped(i)
                    else:
                        context = popped(i)
                    break
                if name in ("span", "ins", "p", "li") and stack[i][0] in _SCOPES and stack[i][0] != name:
                    break
            continue
        if name in VOID_TAGS or m.group(4).endswith("/") and name not in BLOCK_TAGS:
            continue
        if name in BLOCK_TAGS:
            if stack and stack[-1][0] in ("p", "span", "ins"):
                i = len(stack)
                while i and stack[i - 1][0] in ("p", "span", "ins"):
                    i -= 1
                context = popped(i)
            if name in _CLOSED_BY:
                for i in range(len(stack) - 1, -1, -1):
                    if stack[i][0] in _CLOSED_BY[name]:
                        context = popped(i)
                        break
                    if stack[i][0] in _SCOPES:
                        break
        own = ["<" + name]
        attributes = m.group(4)
        if "=" in attributes:
            for found in _NAMED.findall(attributes):
                own += ["." + w for w in _PART.findall("".join(found).lower())]
        context = (*context, *(x for x in own if x not in context))
        stack.append((name, context))
    if at < len(page):
        pieces.append(page[at:])
    flush()
    return out


def features(blocks: list[Leaf]) -> list[tuple[str, ...]]:
    out = []
    for i, b in enumerate(blocks):
        t, n = b.text, len(b.text)
        f = ["bias", "words" + str(min(b.words.bit_length(), 8)), "link" + str(min(4, 5 * b.link_chars // max(n, 1)))]
        if t[-1] in ".!?…\"»”":
            f.append("ends")
        if "©" in t or "copyright" in t[:40].lower():
            f.append("copy")
        if i == 0:
            f.append("first")
        if i == len(blocks) - 1:
            f.append("last")
        if not b.context or b.context == ("<html", "<body"):
            f.append("bare")
        out.append((*f, *b.context))
    return out


class Chain:
    """Two-label chain (0 other, 1 main text): feature weights for label 1, transitions, start, end."""

    def __init__(self, weights: dict[str, float], move: np.ndarray, start: np.ndarray, end: np.ndarray) -> None:
        self.weights, self.move, self.start, self.end = weights, move.tolist(), start.tolist(), end.tolist()

    def decode(self, rows: list[tuple[str, ...]]) -> list[int]:
        if not rows:
            return []
        get, (m0, m1) = self.weights.get, self.move
        m00, m01, m10, m11 = m0[0], m0[1], m1[0], m1[1]
        a, b, back = self.start[0], self.start[1], []
        for k, row in enumerate(rows):
            s = 0.0
            for f in row:
                s += get(f, 0.0)
            if k:
                x, y = a + m00, b + m10
                u, v = a + m01, b + m11
                back.append((int(y > x), int(v >= u)))
                a, b = (y if y > x else x), (v if v >= u else u) + s
            else:
                b += s
        label = int(b + self.end[1] > a + self.end[0])
        out = [label]
        for p in reversed(back):
            label = p[label]
            out.append(label)
        return out[::-1]


def fit(pages: list[tuple[list[tuple[str, ...]], list[int]]], steps: int = 120, l2: float = 2e-3) -> Chain:
    """Maximise the chain's conditional log-likelihood on labelled pages (non-empty, all in one batch)."""
    pages = [p for p in pages if p[0]]
    names = sorted({f for rows, _ in pages for row in rows for f in row})
    number = {f: i for i, f in enumerate(names)}
    b, t = len(pages), max(len(rows) for rows, _ in pages)
    length = np.array([len(rows) for rows, _ in pages])
    cell = np.array([k * t + i for k, (rows, _) in enumerate(pages) for i, row in enumerate(rows) for _ in row])
    feat = np.array([number[f] for rows, _ in pages for row in rows for f in row])
    y = np.zeros((b, t), int)
    for k, (_, labels) in enumerate(pages):
        y[k, : len(labels)] = labels
    real = np.arange(t)[None, :] < length[:, None]
    w, move, start, end = np.zeros(len(names)), np.zeros((2, 2)), np.zeros(2), np.zeros(2)
    params = [w, move, start, end]
    seen = [np.full_like(p, 1e-6) for p in params]
    rows = np.arange(b)
    last = length - 1
    for _ in range(steps):
        unary = np.zeros((b, t, 2))
        unary[:, :, 1] = np.bincount(cell, weights=w[feat], minlength=b * t).reshape(b, t)
        unary[:, 0] += start
        unary[rows, last] += end
        fwd, bwd = np.zeros((b, t, 2)), np.zeros((b, t, 2))
        fwd[:, 0] = unary[:, 0]
        for i in range(1, t):
            fwd[:, i] = np.where(real[:, i, None], np.logaddexp.reduce(fwd[:, i - 1, :, None] + move, axis=1) + unary[:, i], fwd[:, i - 1])
        for i in range(t - 2, -1, -1):
            bwd[:, i] = np.where(real[:, i + 1, None], np.logaddexp.reduce(move[None] + (unary[:, i + 1] + bwd[:, i + 1])[:, None, :], axis=2), 0)
        z = np.logaddexp.reduce(fwd[:, -1], axis=1)
        node = np.exp(fwd + bwd - z[:, None, None]) * real[:, :, None]
        pair = np.exp(fwd[:, :-1, :, None] + move + (unary + bwd)[:, 1:, None, :] - z[:, None, None, None]) * real[:, 1:, None, None]
        truth = np.stack((1 - y, y), axis=2) * real[:, :, None]
        true_pair = truth[:, :-1, :, None] * truth[:, 1:, None, :]
        off = node - truth
        grads = [
            np.bincount(feat, weights=off[:, :, 1].reshape(-1)[cell], minlength=len(names)) / b + l2 * w,
            (pair - true_pair).sum(axis=(0, 1)) / b + l2 * move,
            off[:, 0].sum(axis=0) / b,
            off[rows, last].sum(axis=0) / b,
        ]
        for p, g, s in zip(params, grads, seen):
            s += g * g
            p -= 0.5 * g / np.sqrt(s)
    return Chain({f: float(x) for f, x in zip(names, w)}, move, start, end)


#: Fixed names used by the labelled training pages: how sites mark the parts of a page.
_PARTS = {
    "menu": ["nav", "nav.menu", "ul.nav", "div.navbar", "div.menu", "div#navigation", "header nav", "div.breadcrumb", "div.topbar", "ul.tabs"],
    "header": ["header", "div.header", "div#masthead", "header.site-header", "div.banner"],
    "advert": ["div.ad", "div.ads", "aside.ad", "div.advert", "div.sponsored", "div.promo", "ins.adsbygoogle", "section.advertisement", "div#ad-slot"],
    "notice": ["div.cookie", "div.cookie-notice", "div#consent", "div.notice", "div.gdpr", "div.popup", "div.alert", "section.newsletter", "div.subscribe", "div.paywall", "dialog"],
    "sidebar": ["aside", "div.sidebar", "aside.sidebar", "div.related", "section.related", "div.widget", "div#secondary", "div.trending", "div.recommended"],
    "form": ["form", "form.search", "div.login form", "form.subscribe", "form.contact"],
    "share": ["div.share", "ul.social", "div.tags", "div.author-box", "div.meta"],
    "comments": ["section.comments", "div#comments", "ol.comment-list", "div.comments", "div.comment-thread", "section.responses", "div.reader-comments", "section#disqus"],
    "footer": ["footer", "div.footer", "footer.site-footer", "div#footer", "div.copyright", "div.legal"],
}
_MAIN = ["article", "article", "article.post", "main article", "main", "div.content", "div#content", "div.article", "div.entry-content", "div.post-body", "section.story", "div#main"]
_SYLLABLES = "an en er ti on re le ou ch st ne mo ra li to de sa vi po ku".split()


def _phrase(r: random.Random, low: int, high: int) -> str:
    words = ["".join(r.choices(_SYLLABLES, k=r.randint(1, 4))) for _ in range(r.randint(low, high))]
    return " ".join(words).capitalize()


def _wrap(spec: str, inner: str) -> str:
    for part in reversed(spec.split()):
        tag, _, rest = re.match(r"(\w+)(([.#]?)[\w-]*)", part).group(1), None, re.search(r"([.#])([\w-]+)", part)
        attr = f' {"class" if rest.group(1) == "." else "id"}="{rest.group(2)}"' if rest else ""
        inner = f"<{tag}{attr}>{inner}</{tag}>"
    return inner


def labelled_page(seed: int) -> list[tuple[str, int]]:
    """A generated page as (html fragment, label) parts; label 1 is main text."""
    r = random.Random(seed)

    def links(n: int) -> str:
        return "".join(f'<li><a href="/{i}">{_phrase(r, 1, 3)}</a></li>' for i in range(n))

    def other(kind: str) -> str:
        spec = r.choice(_PARTS[kind])
        sentence = lambda: _phrase(r, 2, 25) + "."
        inner = {
            "menu": lambda: r.choice([f"<ul>{links(r.randint(2, 8))}</ul>", links(r.randint(2, 8)), " ".join(f'<a href="/">{_phrase(r, 1, 2)}</a>' for _ in range(4))]),
            "header": lambda: r.choice([f"<h2>{_phrase(r, 1, 4)}</h2><p>{_phrase(r, 2, 8)}</p>", f'<a href="/">{_phrase(r, 1, 3)}</a>', f"<p>{sentence()}</p>"]),
            "advert": lambda: r.choice([sentence(), f"<p>{sentence()}</p>", f"<p>{sentence()}</p><p>{sentence()}</p>", f'<a href="/x">{_phrase(r, 2, 6)}</a>']),
            "notice": lambda: r.choice([sentence(), f"<p>{sentence()}</p><button>{_phrase(r, 1, 2)}</button>", f"<h3>{_phrase(r, 1, 3)}</h3><p>{sentence()}</p>"]),
            "sidebar": lambda: r.choice([f"<h3>{_phrase(r, 1, 3)}</h3><ul>{links(r.randint(1, 6))}</ul>", f"<p>{sentence()}</p>", f"<h4>{_phrase(r, 1, 3)}</h4><p>{sentence()}</p><p>{sentence()}</p>"]),
            "form": lambda: f"<label>{_phrase(r, 1, 2)}</label><input name=q><select><option>{_phrase(r, 1, 2)}</option><option>{_phrase(r, 1, 2)}</option></select><p>{sentence()}</p><button>{_phrase(r, 1, 2)}</button>",
            "share": lambda: r.choice([links(3), _phrase(r, 2, 6), f"<p>{_phrase(r, 2, 10)}</p>"]),
            "comments": lambda: f"<h3>{_phrase(r, 1, 3)}</h3>" + "".join(f'<{t} class="comment"><p>{sentence()}</p><p>{sentence()}</p></{t}>' for t in [r.choice(["div", "li"])] for _ in range(r.randint(1, 4))),
            "footer": lambda: r.choice([f"&copy; {_phrase(r, 1, 4)} &middot; {sentence()}", f"<p>&copy; {_phrase(r, 1, 4)}</p><ul>{links(3)}</ul>", f"<p>{sentence()}</p>"]),
        }[kind]()
        return _wrap(spec, inner)

    def main() -> list[str]:
        body = [f"<h1>{_phrase(r, 2, 12)}{r.choice(['', '.'])}</h1>"] if r.random() < 0.8 else []
        for _ in range(r.randint(1, 14)):
            x = r.random()
            p = f"<p>{' '.join(_phrase(r, 1, 20) + '.' for _ in range(r.choice([1, 1, 2, 4, 8])))}{r.choice(['', '', '</p>'])}"
            body.append(
                p if x < 0.72
                else f"<h2>{_phrase(r, 1, 6)}</h2>" if x < 0.8
                else f"<ul><li>{_phrase(r, 1, 12)}</li><li>{_phrase(r, 1, 12)}.</li></ul>" if x < 0.86
                else f"<blockquote>{_phrase(r, 4, 30)}.</blockquote>" if x < 0.9
                else f"<p><b>{_phrase(r, 1, 4)}.<br>" if x < 0.94
                else f"<table><tr><th>{_phrase(r, 1, 2)}<td>{_phrase(r, 1, 3)}</table>" if x < 0.96
                else f"<figure><figcaption>{_phrase(r, 3, 12)}.</figcaption></figure>" if x < 0.98
                else f"<pre>{_phrase(r, 3, 12)}</pre>"
            )
        return body

    before = [k for k in ("notice", "header", "menu", "advert", "form") if r.random() < 0.55]
    after = [k for k in ("share", "advert", "comments", "sidebar", "form", "notice", "footer") if r.random() < 0.5]
    inside = [k for k in ("advert", "share", "comments", "form", "sidebar", "notice", "menu") if r.random() < 0.12]
    spec = r.choice(_MAIN)
    mark, end = _wrap(spec, "\0").split("\0")
    parts = [(other(k), 0) for k in before] + [(mark, 2)]
    body = [(x, 1) for x in main()]
    for k in inside:
        body.insert(r.randint(1, len(body)), (other(k), 0))
    return parts + body + [(end, 2)] + [(other(k), 0) for k in after]


def labelled_rows(seed: int) -> tuple[list[tuple[str, ...]], list[int]]:
    """Features and labels of a generated page; a mark in the text of each part carries its label."""
    parts = labelled_page(seed)
    page = "<!DOCTYPE html><html><head><title>x</title></head><body>"
    for fragment, label in parts:
        page += fragment if label == 2 else re.sub(r">([^<>]+)", lambda m, s=chr(0xE000 + label): ">" + s + m.group(1), fragment)
    blocks = leaves(page + "</body></html>")
    labels = []
    for b in blocks:
        labels.append(int(chr(0xE001) in b.text))
        b.text = b.text.translate({0xE000: None, 0xE001: None}) or "x"
    return features(blocks), labels


@lru_cache(maxsize=2)
def trained(pages: int = 600, seed: int = 0) -> Chain:
    """The chain fitted on a fixed number of generated labelled pages."""
    return fit([labelled_rows(seed + i) for i in range(pages)])


def main_text(page: str, chain: Chain) -> str:
    blocks = leaves(page)
    return "\n".join(b.text for b, keep in zip(blocks, chain.decode(features(blocks))) if keep)


def extract(pages: DataFrame, chain: Chain | None = None, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """One row per row of ``pages``: page_id, url, text (blocks joined by newlines), n_chars.

    Null, empty or text-less html: empty text. Null ids and urls stay null. Repeated rows: one result
    each. Plain text without tags is one block. Unclosed and stray tags are tolerated.
    """
    chain = chain or trained()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, "html", 1 << 21):
            texts = [main_text(t, chain) for t in texts_of(b, "html").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("page_id"), b.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("string").alias("html"))
    return rows.mapInArrow(run, "page_id long, url string, text string, n_chars long")
