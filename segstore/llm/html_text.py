"""Main text of web pages: flat text blocks classified by a decision tree.

A page is cut into text blocks at block-level tags.  A block is described by its number of words and the share of them
inside links, the same for the block before and the block after, whether it is a heading, and the kinds of elements it is in
(article or main part; menu, header, footer, sidebar, notice, advert, form, comments), where the page names them.  A decision
tree trained on a small labelled table (``labelled_blocks``: pages made by rule, block by block with labels) says which
blocks are kept.  A third of these pages name nothing: there, words and links of a block and its neighbours decide alone.

Null and empty pages give an empty text.  Scripts, styles, titles and comments of the markup are no text; the head needs no
end, since nothing else in it has text.  Unclosed elements, stray ends and quotes are tolerated: an element whose
end may be left out ends where the next begins, an unclosed svg, title or the like hides nothing, an unclosed script or style
ends where the body begins.  A page is read once from start to end, whole, whatever its length and quotes; each repeated row is
judged on its own, null keys too, and extra columns are not read.
"""

from __future__ import annotations

import html
import random
import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_rows

NAME = r"[a-zA-Z][a-zA-Z0-9:-]*+"
MARKUP = re.compile(rf"<!--.*?(?:-->|\Z)|<(/?)({NAME})((?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)>|<[!?][^>]*+>", re.S)
#: The same where quotes are out of order: a tag ends at the next sign.
BROKEN = re.compile(rf"<!--.*?(?:-->|\Z)|<(/?)({NAME})([^>]*+)>|<[!?][^>]*+>", re.S)
#: Elements whose content is no text of the page.
UNSEEN = frozenset("script style noscript template title svg textarea select iframe object".split())
ENDS = {name: re.compile(rf"</{name}\b[^>]*+(?:>|\Z)", re.I) for name in UNSEEN}
BODY = re.compile(r"</head\b|<(?:body|article|main|h1|p)\b", re.I)
#: Elements that do not end a block.
INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Elements that end an open paragraph, and those that end an open element of their row in the table.
BLOCKS = frozenset("address article aside blockquote div dl fieldset footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split())
ENDED_BY = {"p": BLOCKS, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "tbody"}, "td": {"td", "th", "tr", "tbody"}, "th": {"td", "th", "tr", "tbody"}, "option": {"option"}}
#: In a name such as "with-sidebar", what follows these words is not what the element is.
ABOUT = frozenset("with without no not non has have is js hide show overflow".split())
#: Kinds of containers, by element and by words of class, id and role.
GOOD, MENU, EDGE, SIDE, AD, FORM, TALK = "article", "menu", "edge", "side", "ad", "form", "talk"
BY_TAG = {"article": GOOD, "main": GOOD, "nav": MENU, "menu": MENU, "header": EDGE, "footer": EDGE, "aside": SIDE, "form": FORM, "button": FORM, "fieldset": FORM, "dialog": SIDE}
BY_WORD = {
    **dict.fromkeys("article content post entry story main maintext articlebody body".split(), GOOD),
    **dict.fromkeys("nav navigation navbar menu breadcrumb breadcrumbs pagination pager tabs toc".split(), MENU),
    **dict.fromkeys("header footer masthead copyright banner topbar bottom legal colophon contentinfo".split(), EDGE),
    **dict.fromkeys("sidebar aside widget related recommended share social cookie cookies consent notice alert popup modal gdpr newsletter complementary teaser trending popular".split(), SIDE),
    **dict.fromkeys("ad ads advert adverts advertisement sponsor sponsored promo promoted promotion".split(), AD),
    **dict.fromkeys("form search login signup subscribe".split(), FORM),
    **dict.fromkeys("comment comments reply replies discussion disqus respond feedback".split(), TALK),
}
BAD = (MENU, EDGE, SIDE, AD, FORM, TALK)
ATTRIBUTE = re.compile(r"(?:class|id|role)\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s>]+)", re.I)
HIDDEN = re.compile(r"display\s*:\s*none|aria-hidden\s*=\s*[\"']?\s*true\b", re.I)
VALUE = re.compile(r"=\s*(?:\"[^\"]*\"|'[^']*'|[^\s>]+)")
#: The bare attribute, looked for after all values were taken out.
HIDDEN_NAME = re.compile(r"(?:^|[\s/])hidden(?=[\s/]|$)", re.I)
FEATURES = 15


@lru_cache(maxsize=4096)
def kinds_of(tag: str, attributes: str) -> frozenset:
    """Kinds that an element opens, from its name and attributes."""
    kinds = {BY_TAG[tag]} if tag in BY_TAG else set()
    for value in ATTRIBUTE.findall(attributes):
        for name in value.strip("\"'").lower().split():
            words = re.findall("[a-z]+", name)
            words = words[: next((i for i, w in enumerate(words) if w in ABOUT), len(words))]
            named = {BY_WORD[w] for w in words if w in BY_WORD}
            kinds |= named - {GOOD} if len(named) > 1 else named  # the navigation of the main part is no main part
    if attributes and (HIDDEN.search(attributes) or HIDDEN_NAME.search(VALUE.sub(" ", attributes))):
        kinds.add(SIDE)
    if tag in ("html", "body"):
        kinds.clear()
    return frozenset(kinds)


def blocks(page: str) -> list[tuple[str, int, bool, frozenset]]:
    """(text, words inside links, heading, kinds around) of each block that has text, in page order."""
    out: list[tuple[str, int, bool, frozenset]] = []
    parts: list[str] = []
    linked: list[str] = []
    open_: list[tuple[str, frozenset]] = []
    around: frozenset = frozenset()
    heading, in_link, at = False, 0, 0

    def close():
        if parts:
            text = " ".join("".join(parts).split())
            if text:
                out.append((text, len(" ".join(linked).split()), heading, around))
            parts.clear(), linked.clear()

    def add(text: str):
        text = html.unescape(text) if "&" in text else text
        parts.append(text)
        if in_link:
            linked.append(text)

    markup, last, missing = MARKUP, page.rfind(">"), set()
    sign = page.find("<")
    while sign >= 0:
        m = markup.match(page, sign) if sign < last or page.startswith("<!--", sign) else None
        if m is None and markup is MARKUP and sign < last and (m := BROKEN.match(page, sign)):
            markup = BROKEN  # some quote is never closed; from here on quotes count for nothing, so that nothing is read twice
        if m is None:
            sign = page.find("<", sign + 1)
            continue
        if sign > at:
            add(page[at:sign])
        at = m.end()
        tag = m[2]
        if tag:
            tag, ends, attributes = tag.lower(), bool(m[1]), m[3]
        if tag in UNSEEN and not ends and not (tag == "svg" and attributes.endswith("/")):
            found = ENDS[tag].search(page, at) if tag not in missing else None
            if found:
                at = found.end()
            else:
                missing.add(tag)
                if tag in ("script", "style"):
                    body = BODY.search(page, at)
                    at = body.start() if body else len(page)
            if tag != "svg":
                close()
            tag = None
        sign = page.find("<", at)
        if not tag or tag == "svg":
            continue
        if tag in INLINE:
            if tag == "a":
                in_link = 0 if ends else 1
            elif tag == "br" or tag == "img":
                add(" ")
            continue
        close()
        in_link = 0
        if open_ and not ends and tag in ENDED_BY.get(open_[-1][0], ()):
            open_.pop()
            around = open_[-1][1] if open_ else frozenset()
        if tag in VOID:
            continue
        heading = not ends and len(tag) == 2 and tag[0] == "h" and tag[1].isdigit()
        if ends:
            for i in range(len(open_) - 1, -1, -1):
                if open_[i][0] == tag:
                    del open_[i:]
                    around = open_[-1][1] if open_ else frozenset()
                    break
        elif tag not in ("p", "li", "dt", "dd", "tr", "td", "th", "option", "thead", "tbody"):
            own = kinds_of(tag, attributes)
            open_.append((tag, around | own))
            around |= own
        else:
            own = kinds_of(tag, attributes)
            if own:
                open_.append((tag, around | own))
                around |= own
    if at < len(page):
        add(page[at:])
    close()
    return out


def describe(found: list[tuple[str, int, bool, frozenset]]) -> np.ndarray:
    """One row of features for each block."""
    n = len(found)
    x = np.zeros((n, FEATURES))
    for i, (text, link, heading, kinds) in enumerate(found):
        words = text.count(" ") + 1
        x[i, 0], x[i, 1], x[i, 2] = min(words, 500), min(1.0, link / words), heading
        x[i, 3] = GOOD in kinds
        for j, kind in enumerate(BAD):
            x[i, 4 + j] = kind in kinds
    x[:, 14] = any(GOOD in kinds for *_, kinds in found)  # the page names its main part
    x[1:, 10:12], x[:-1, 12:14] = x[:-1, 0:2], x[1:, 0:2]
    return x


def labelled_pages(n: int = 360, seed: int = 7) -> list[tuple[str, dict[str, int]]]:
    """Pages made by rule, with the label (1: main text) of each block's text."""
    rnd = random.Random(seed)
    word = lambda: "".join(rnd.choice("aeiou") + rnd.choice("bcdfglmnprst") for _ in range(rnd.randint(1, 4)))
    pages = []
    for number in range(n):
        if number % 3 == 2:
            pages.append(_nameless(rnd, word))
            continue
        labels: dict[str, int] = {}

        def say(lo: int, hi: int, keep: int, labels=labels) -> str:
            text = " ".join(word() for _ in range(rnd.randint(lo, hi))).capitalize() + f" x{len(labels)}."
            labels[text] = keep
            return text

        links = lambda k: "".join(f"<li><a href='/'>{say(1, 4, 0)}</a></li>" for _ in range(k))  # noqa: E731,B023
        block = lambda names, body: f"<div {rnd.choice(('class', 'id'))}='{rnd.choice(names)}'>{body}</div>"  # noqa: E731,B023
        body = []
        if rnd.random() < 0.8:
            body.append(f"<nav><ul>{links(rnd.randint(2, 7))}</ul></nav>" if rnd.random() < 0.6 else block(["menu", "navbar", "main-nav"], f"<ul>{links(5)}</ul>"))
        if rnd.random() < 0.6:
            body.append(f"<header><p>{say(2, 100, 0)}</p></header>" if rnd.random() < 0.5 else block(["site-header", "masthead", "topbar"], f"<p>{say(2, 100, 0)}</p>"))
        if rnd.random() < 0.5:
            body.append(block(["cookie-notice", "notice", "consent", "alert"], f"<p>{say(3, 120, 0)}</p>"))
        if rnd.random() < 0.6:
            body.append(block(["ad", "advert", "sponsored", "promo"], say(2, 110, 0)))
        text = f"<h1>{say(2, 12, 1)}</h1>"
        if rnd.random() < 0.3:
            text = f"<header>{text}</header>"
        for _ in range(rnd.randint(1, 9)):
            kind = rnd.random()
            text += f"<h2>{say(1, 8, 1)}</h2>" if kind < 0.15 else f"<ul><li>{say(2, 20, 1)}</li><li>{say(2, 20, 1)}</li></ul>" if kind < 0.22 else f"<blockquote>{say(5, 60, 1)}</blockquote>" if kind < 0.27 else f"<p>{say(1, 120, 1)}</p>"
            if rnd.random() < 0.1:
                text += block(["ad", "promo", "related", "share"], f"<p>{say(1, 100, 0)}</p>")
        if rnd.random() < 0.15:
            text += block(["comments", "discussion"], f"<p>{say(1, 150, 0)}</p>")
        shape = rnd.random()
        body.append(f"<article>{text}</article>" if shape < 0.45 else f"<main>{text}</main>" if shape < 0.55 else block(["content", "post", "entry", "story"], text) if shape < 0.65 else f"<div>{text}</div>" if shape < 0.85 else text)
        if rnd.random() < 0.5:
            body.append(f"<aside><h3>{say(1, 4, 0)}</h3><p>{say(1, 110, 0)}</p></aside>" if rnd.random() < 0.5 else block(["sidebar", "widget"], f"<h3>{say(1, 5, 0)}</h3><p>{say(1, 120, 0)}</p>"))
        if rnd.random() < 0.4:
            body.append(f"<form><label>{say(1, 5, 0)}</label><p>{say(1, 110, 0)}</p></form>")
        if rnd.random() < 0.5:
            body.append((f"<section class='comments'><h3>{say(1, 4, 0)}</h3>" + "".join(f"<div class='comment'><p>{say(1, 160, 0)}</p></div>" for _ in range(rnd.randint(1, 4))) + "</section>"))
        if rnd.random() < 0.8:
            body.append(f"<footer><p>{say(2, 110, 0)}</p></footer>" if rnd.random() < 0.6 else block(["footer", "copyright", "legal"], f"<p>{say(2, 110, 0)}</p>"))
        pages.append((f"<html><head><title>t</title></head><body>{''.join(body)}</body></html>", labels))
    return pages


def _nameless(rnd: random.Random, word) -> tuple[str, dict[str, int]]:
    """A labelled page of plain containers: only words and links tell its parts, of a block and of those beside it."""
    labels: dict[str, int] = {}

    def say(lo: int, hi: int, keep: int) -> str:
        text = " ".join(word() for _ in range(rnd.randint(lo, hi))).capitalize() + f" y{len(labels)}."
        labels[text] = keep
        return text

    box = lambda body: f"<div>{body}</div>" if rnd.random() < 0.8 else f"<section>{body}</section>"
    link = lambda lo, hi: f"<li><a href='/'>{say(lo, hi, 0)}</a></li>"
    links = lambda: "<ul>" + "".join(link(1, 12) for _ in range(rnd.randint(2, 8))) + "</ul>"
    body = [box(links())]
    if rnd.random() < 0.6:
        body.append(box(f"<p>{say(1, 5, 0)}</p>" + links()))
    text = f"<h1>{say(2, 12, 1)}</h1><p>{say(15, 120, 1)}</p>"
    for _ in range(rnd.randint(2, 9)):
        kind = rnd.random()
        if kind < 0.2:
            text += f"<h2>{say(1, 8, 1)}</h2>"
        elif kind < 0.3:  # a line that is a link, and a short line, between paragraphs
            text += f"<p><a href='/'>{say(2, 8, 1)}</a></p>" if rnd.random() < 0.5 else f"<p>{say(1, 5, 1)}</p>"
        text += f"<p>{say(12, 120, 1)}</p>"
    body.append(box(text))
    if rnd.random() < 0.7:
        body.append(box(f"<h3>{say(1, 5, 0)}</h3>" + links()))
    if rnd.random() < 0.8:  # last lines, short and beside links
        body.append(box(f"<p><a href='/'>{say(1, 3, 0)}</a></p><p>{say(2, 8, 0)}</p><p><a href='/'>{say(1, 3, 0)}</a></p>"))
    return f"<html><body>{''.join(body)}</body></html>", labels


def labelled_blocks(pages: list[tuple[str, dict[str, int]]] | None = None) -> tuple[np.ndarray, np.ndarray]:
    xs, ys = [], []
    for page, labels in pages if pages is not None else labelled_pages():
        found = blocks(page)
        xs.append(describe(found))
        ys.append([labels.get(text, 0) for text, *_ in found])
    return np.concatenate(xs), np.concatenate(ys)


def grow(x: np.ndarray, y: np.ndarray, depth: int = 8, least: int = 8):
    """A tree as nested tuples (feature, threshold, below, above), a leaf as 0 or 1."""
    p = y.mean()
    if depth == 0 or len(y) < 2 * least or p in (0.0, 1.0):
        return int(p >= 0.5)
    best = (2 * p * (1 - p) - 1e-9, None, None)
    for f in range(x.shape[1]):
        order = np.argsort(x[:, f], kind="stable")
        v, s = x[order, f], np.cumsum(y[order])
        n = np.arange(1, len(y) + 1)
        ok = np.flatnonzero((v[1:] > v[:-1]) & (n[:-1] >= least) & (n[:-1] <= len(y) - least))
        if len(ok):
            a, b = s[ok] / n[ok], (s[-1] - s[ok]) / (len(y) - n[ok])
            gini = (n[ok] * 2 * a * (1 - a) + (len(y) - n[ok]) * 2 * b * (1 - b)) / len(y)
            i = int(np.argmin(gini))
            if gini[i] < best[0]:
                best = (gini[i], f, (v[ok[i]] + v[ok[i] + 1]) / 2)
    if best[1] is None:
        return int(p >= 0.5)
    low = x[:, best[1]] <= best[2]
    return (best[1], float(best[2]), grow(x[low], y[low], depth - 1, least), grow(x[~low], y[~low], depth - 1, least))


@lru_cache(maxsize=1)
def default_tree():
    return grow(*labelled_blocks())


def decide(tree, row) -> int:
    while not isinstance(tree, int):
        tree = tree[2] if row[tree[0]] <= tree[1] else tree[3]
    return tree


def main_text(page: str | None, tree=None) -> str:
    found = blocks(page) if page else []
    tree = default_tree() if tree is None else tree
    return "\n".join(b[0] for b, row in zip(found, describe(found).tolist(), strict=True) if decide(tree, row))


def extract(pages: DataFrame, page: str = "html", keys: tuple[str, ...] = ("page_id", "url"), tree=None) -> DataFrame:
    """``keys``, text (empty if none) and n_chars (code points) for every row of ``pages``."""
    arrow_rows(pages.sparkSession)
    picked = pages.select(*[F.col(f"`{k}`") for k in keys], F.col(f"`{page}`").alias("_page"))
    tree = default_tree() if tree is None else tree

    def run(batches):
        for batch in batches:
            texts = [main_text(p.as_py(), tree) for p in batch.column(batch.num_columns - 1)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=[*batch.schema.names[:-1], "text", "n_chars"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in picked.schema.fields[:-1])
    return picked.mapInArrow(run, f"{schema}, text string, n_chars bigint")
