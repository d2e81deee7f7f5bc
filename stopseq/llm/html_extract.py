"""Main text of web pages by a linear-chain conditional random field over leaf blocks.

A page becomes the sequence of its leaf blocks, runs of text between tags that
break lines, each with its ancestors. Features are ancestor tags, words of their class,
id and role, and the look of the text (length, link share, ending, place). The field has two labels,
content and rest, with transitions between neighbours; it is trained by maximum likelihood
(forward-backward, adaptive gradient steps) on `TRAIN_PAGES` labelled pages and decodes by
Viterbi. The labelled pages are made by `labelled_pages`: many layouts with known
content and known menus, headers, footers, sidebars, notices, adverts, forms and comments, inside
and outside the article. The size of the training set is the only bound; every page
is parsed whole.

Inside a block white space becomes one space; character references are decoded; script, style and
comments are never text. Blocks of the content label are joined by newlines. Null or empty html and pages without content give "".
Broken markup never fails: unclosed elements end with the page, stray ends are ignored, a < that opens no tag is text. A quote in a tag
closes at the next one of its kind; if there is none, or if a > stands between them and the second is followed by neither white space, / nor >,
the tag ends at that first >. A tag without > ends with the page. The time is linear in the page's length, whatever its markup: an element's
ancestors are shared by a chain, and what an element adds to their score is summed once.
Repeated rows are extracted each; a null url or page_id is passed through. Other columns aren't read.
"""

from __future__ import annotations

import html as _html
import math
import random
import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from . import kernels
from .common import table

TRAIN_PAGES = 300
EPOCHS = 12

_BREAKS = frozenset("html head title body p div section article header footer nav aside main ul ol li table thead tbody tfoot tr td th caption h1 h2 h3 h4 h5 h6 blockquote pre form fieldset figure figcaption dl dt dd address hr details summary menu dialog select option textarea button legend center noscript iframe".split())
_VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
_RAW = frozenset(("script", "style", "template", "svg", "noscript", "iframe", "object"))
_TEXT_ONLY = frozenset(("title", "textarea"))
_ENDS_P = frozenset("p div section article header footer nav aside main ul ol li table h1 h2 h3 h4 h5 h6 blockquote pre form fieldset figure dl address hr details menu".split())
_ENDS = {"li": (("li",), ("ul", "ol", "menu")), "dt": (("dt", "dd"), ("dl",)), "dd": (("dt", "dd"), ("dl",)), "tr": (("tr",), ("table",)), "td": (("td", "th"), ("tr", "table")), "th": (("td", "th"), ("tr", "table")), "option": (("option",), ("select",))}
_TAG = re.compile(r"/?[a-zA-Z][^\s/>]*")
_QUOTE = re.compile(r"[\"'>]")
_NAMES = re.compile(r"(?:^|\s)(class|id|role)\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s>]+)", re.I)
_WORD = re.compile(r"[a-z]+")
_LONG_NUMBER = re.compile(r"&#(0*)([0-9]*)")


class Node:
    """An open element: its parent, and the features that none of its ancestors has."""

    __slots__ = ("parent", "tag", "new", "score")

    def __init__(self, parent, tag: str, new: tuple[str, ...]):
        self.parent, self.tag, self.new, self.score = parent, tag, new, None


Block = tuple[str, int, Node | None]  # text, characters in links, innermost element


def _decoded(text: str) -> str:
    """Character references decoded; numbers beyond any character become U+FFFD."""
    if "&" not in text:
        return text
    if "&#" in text:
        text = _LONG_NUMBER.sub(lambda m: "&#" + (m[2] if len(m[2]) < 8 else "1114112") if m[2] else m[0], text)
    return _html.unescape(text)


def _tag_end(page: str, at: int) -> int:
    """Where the tag whose attributes begin at `at` ends, behind its >."""
    while m := _QUOTE.search(page, at):
        if m[0] == ">":
            return m.end()
        close = page.find(m[0], m.end())
        stop = page.find(">", m.end(), close if close >= 0 else len(page))
        if stop >= 0 and (close < 0 or page[close + 1:close + 2] not in ("", " ", "\t", "\n", "\r", "\f", "/", ">")):
            return stop + 1
        if close < 0:
            return len(page)
        at = close + 1
    return len(page)


def _tokens(page: str):
    """(text, None, None) and ("", tag, attributes) in page order; an end's tag begins with /. Text of raw elements comes as ("", tag, text) with a tag of "=" before it."""
    at, n, begun = 0, len(page), 0
    lower = None
    while True:
        k = page.find("<", at)
        if k < 0:
            break
        m = _TAG.match(page, k + 1)
        c = page[k + 1:k + 2]
        if not m and c not in ("!", "?", "/") or c == "/" and not m and page[k + 2:k + 3] != ">":
            at = k + 1
            continue
        if k > begun:
            yield page[begun:k], None, None
        if not m:
            close = page.find("-->", k + 4) if page.startswith("<!--", k) else page.find(">", k + 1)
            at = begun = n if close < 0 else close + (3 if page.startswith("<!--", k) else 1)
            continue
        tag = m[0].lower()
        at = begun = _tag_end(page, m.end())
        rest = page[m.end():at].removesuffix(">")
        yield "", tag, rest
        if (tag in _RAW or tag in _TEXT_ONLY) and (not rest.rstrip().endswith("/") or tag in ("script", "style")):
            if lower is None:
                lower = page.translate(_LOWER)
            end = lower.find(f"</{tag}", at)
            while end >= 0 and lower[end + len(tag) + 2:end + len(tag) + 3] not in ("", " ", "\t", "\n", "\r", "\f", "/", ">"):
                end = lower.find(f"</{tag}", end + 1)
            inner = page[at:end if end >= 0 else n]
            close = page.find(">", end) if end >= 0 else -1
            at = begun = close + 1 if close >= 0 else n
            yield "", f"={tag}", inner
    if begun < n:
        yield page[begun:], None, None


_LOWER = {i: i + 32 for i in range(65, 91)}


def blocks(page: str) -> list[Block]:
    """Leaf blocks in page order."""
    out: list[Block] = []
    stack: list[tuple[Node, tuple[str, ...]]] = []
    where: dict[str, list[int]] = {}  # places of each tag in the stack
    held: dict[str, int] = {}  # features of the open elements
    parts: list[str] = []
    linked = 0

    def flush() -> None:
        nonlocal linked
        if parts:
            text = " ".join("".join(parts).split())
            if text:
                out.append((text, linked, stack[-1][0] if stack else None))
            parts.clear()
        linked = 0

    def push(tag: str, names: tuple[str, ...]) -> None:
        mine = (f"in:{tag}", *(f"name:{w}" for w in names))
        new = tuple(dict.fromkeys(f for f in mine if not held.get(f)))
        for f in new:
            held[f] = 1
        where.setdefault(tag, []).append(len(stack))
        stack.append((Node(stack[-1][0] if stack else None, tag, new), new))

    def close(to: int) -> None:
        while len(stack) > to:
            node, new = stack.pop()
            where[node.tag].pop()
            for f in new:
                held[f] = 0

    def last(tags: tuple[str, ...]) -> int:
        return max((where[t][-1] for t in tags if where.get(t)), default=-1)

    for text, tag, rest in _tokens(page):
        if tag is None:
            text = _decoded(text)
            parts.append(text)
            if where.get("a"):
                linked += len(text.strip())
            continue
        if tag[0] == "/":
            tag = tag[1:]
            if tag in _BREAKS:
                flush()
            if where.get(tag):
                close(where[tag][-1])
            continue
        if tag[0] == "=":
            if tag[1:] in _TEXT_ONLY:
                flush()
                parts.append(_decoded(rest))
                push(tag[1:], ())
                flush()
                close(len(stack) - 1)
            continue
        if tag in _RAW or tag in _TEXT_ONLY:
            continue
        if tag == "br":
            parts.append(" ")
            continue
        if tag in _BREAKS:
            flush()
        if tag in _ENDS_P and where.get("p"):
            close(where["p"][-1])
        if tag in _ENDS:
            own, stop = _ENDS[tag]
            if last(own) > last(stop):
                close(last(own))
        if tag in _VOID or rest.endswith("/"):
            continue
        push(tag, tuple(w for _, v in _NAMES.findall(rest) for w in _WORD.findall(v.lower())) if "=" in rest else ())
    flush()
    return out


def _look(page: list[Block], i: int) -> set[str]:
    """Features of a block's own text and place."""
    text, linked, node = page[i]
    size = len(text)
    f = {"bias", f"leaf:{node.tag if node else ''}", f"size:{min(int(math.log2(size + 1)), 10)}", f"linked:{min(4, 4 * linked // size)}",
         "ends" if text[-1] in ".!?…:;\"'”’)»" else "open", f"words:{min(int(math.log2(text.count(' ') + 1)), 8)}"}
    if "©" in text or "(c)" in text.lower():
        f.add("copyright")
    if i == 0:
        f.add("first")
    if i == len(page) - 1:
        f.add("last")
    return f


def features(page: list[Block]) -> list[list[str]]:
    """All features of each block, for training."""
    rows = []
    for i, (_, _, node) in enumerate(page):
        f = _look(page, i)
        while node:
            f.update(node.new)
            node = node.parent
        rows.append(sorted(f))
    return rows


def labelled_pages(n: int = TRAIN_PAGES, seed: int = 5) -> list[tuple[str, list[int]]]:
    """(html, 1 for each content block and 0 for the others), in many layouts."""
    r = random.Random(seed)
    syllables = "ba de fi go lu ma ne pi ro su ta ve wi xo ya en or an is ti".split()
    word = lambda: "".join(r.choice(syllables) for _ in range(r.randint(1, 4)))
    words = lambda a, b: " ".join(word() for _ in range(r.randint(a, b)))
    sentence = lambda a=4, b=18: words(a, b).capitalize() + r.choice("...!?")

    def prose() -> str:
        kind = r.random()
        if kind < 0.1:
            return sentence(1, 3)
        if kind < 0.2:  # text of words and signs
            return " ".join(word() + r.choice(("***", "$$$", "###", "&amp;&amp;", "!!", " |")) for _ in range(r.randint(5, 80)))
        text = " ".join(sentence() for _ in range(r.choice((1, 2, 4, 8))))
        return text.replace(" ", f" <a href='/x'>{word()}</a> ", 1) if r.random() < 0.2 else text

    def div(names: tuple[str, ...], tags: tuple[str, ...] = ("div", "section")) -> tuple[str, str]:
        tag = r.choice(tags)
        name = r.choice(names)
        how = r.choice(("class", "id", "class"))
        extra = r.choice(("", "", " box", " wrap"))
        return f"<{tag} {how}=\"{name}{extra}\">", f"</{tag}>"

    def item(text: str, label: int, tag: str = "p") -> tuple[str, list[int]]:
        return f"<{tag}>{text}</{tag}>", [label]

    def rest(kind: str) -> tuple[str, list[int]]:
        if kind == "menu":
            a, b = r.choice((("<nav>", "</nav>"), div(("menu", "navigation", "nav", "navbar", "breadcrumb", "breadcrumbs")), ("<nav class=\"menu\">", "</nav>"), ("<div role=\"navigation\">", "</div>")))
            k = r.randint(1, 7)
            return a + "<ul>" + "".join(f"<li><a href=\"/{i}\">{words(1, 2)}</a></li>" for i in range(k)) + "</ul>" + b, [0] * k
        if kind == "header":
            a, b = r.choice((("<header>", "</header>"), div(("header", "masthead", "banner", "topbar")), ("<div role=\"banner\">", "</div>")))
            parts = [item(words(1, 4), 0, r.choice(("h1", "h2", "div", "p"))), item(sentence(), 0)][:r.randint(1, 2)]
        elif kind == "footer":
            a, b = r.choice((("<footer>", "</footer>"), div(("footer", "colophon", "bottom", "copyright")), ("<div role=\"contentinfo\">", "</div>")))
            parts = [(r.choice(("&copy; ", "© ", "")) + words(2, 6) + " &middot; " + sentence(), [0])] if r.random() < 0.7 else [item(sentence(), 0), item("&copy; " + words(1, 4), 0)]
        elif kind == "sidebar":
            a, b = r.choice((("<aside>", "</aside>"), div(("sidebar", "related", "widget", "side", "popular", "recommended", "share", "social", "tags")), ("<div role=\"complementary\">", "</div>")))
            parts = [item(words(1, 3), 0, r.choice(("h2", "h3", "h4")))] + [item(r.choice((f"<a href='/'>{words(2, 7)}</a>", sentence(), prose())), 0, r.choice(("p", "div"))) for _ in range(r.randint(1, 4))]
        elif kind == "notice":
            a, b = div(("notice", "cookie", "cookies", "cookie-banner", "consent", "alert", "warning", "message", "gdpr", "paywall"), ("div", "section", "p", "aside"))
            parts = [(sentence() + " " + sentence(), [0])]
        elif kind == "advert":
            a, b = div(("ad", "ads", "advert", "advertisement", "sponsor", "sponsored", "promo", "promotion", "banner-ad"), ("div", "aside", "section"))
            parts = [r.choice((item(sentence(), 0), (sentence(), [0]), (f"{sentence()} {sentence()} {sentence()}", [0]), (f"<a href='/'>{words(2, 6)}</a>", [0])))]
        elif kind == "form":
            a, b = r.choice((("<form>", "</form>"), ("<form class=\"newsletter subscribe\">", "</form>"), ("<div class=\"login signup search\"><form>", "</form></div>"), ("<form id=\"search\">", "</form>")))
            parts = [(f"<label>{words(1, 3)}</label><input name=a>", [0]), item(words(1, 2), 0, "button"), item(sentence(), 0)][:r.randint(1, 3)]
        else:
            a, b = r.choice((div(("comments", "comment-list", "commentlist", "responses", "replies", "discussion", "disqus")), ("<ol class=\"comments\">", "</ol>"), ("<section id=\"comments\">", "</section>"), ("<ul class=\"comment-thread\">", "</ul>")))
            parts = [item(words(1, 2), 0, "h3")] if r.random() < 0.5 else []
            for _ in range(r.randint(1, 5)):
                t = prose()
                parts.append(r.choice((item(t, 0), item(t, 0, "li"), (f"<div class=\"{r.choice(('comment', 'reply', 'response', 'user comment'))}\"><p>{t}</p></div>", [0]), (f"<article class=\"comment\"><p>{t}</p></article>", [0]))))
        return a + "".join(p for p, _ in parts) + b, [x for _, y in parts for x in y]

    def content() -> tuple[str, list[int]]:
        a, b = r.choice((("<article>", "</article>"), ("<article>", "</article>"), ("<main>", "</main>"), ("<main><article class=\"post\">", "</article></main>"), div(("content", "main", "article", "post", "entry", "entry-content", "story", "body", "article-body", "post-content", "text", "maincontent"), ("div", "section")), ("<div role=\"main\">", "</div>"), ("<div>", "</div>"), ("", "")))
        parts: list[tuple[str, list[int]]] = []
        if r.random() < 0.8:
            title = r.choice((words(2, 9), sentence()))
            parts.append((f"<header><h1>{title}</h1></header>", [1]) if r.random() < 0.12 and a.startswith(("<article", "<main><article")) else item(title, 1, r.choice(("h1", "h1", "h2"))))
        for _ in range(r.choice((1, 1, 2, 4, 7, 12))):
            t, k = prose(), r.random()
            if k < 0.7:
                parts.append(item(t, 1))
            elif k < 0.78:
                parts.append((f"<p><b>{t}<br>", [1]))
            elif k < 0.84:
                items = [sentence(2, 9) for _ in range(r.randint(2, 4))]
                parts.append(("<ul>" + "".join(f"<li>{x}</li>" for x in items) + "</ul>", [1] * len(items)))
            elif k < 0.9:
                parts.append(item(words(1, 5), 1, r.choice(("h2", "h3"))))
            elif k < 0.95:
                parts.append((f"<blockquote><p>{t}</p></blockquote>", [1]))
            else:
                cells = [words(1, 3) for _ in range(4)]
                parts.append(("<table><tr>" + "".join(f"<td>{x}</td>" for x in cells) + "</tr></table>", [1] * 4))
            if r.random() < 0.12:
                parts.append(rest(r.choice(("advert", "sidebar", "form", "notice"))))
        if r.random() < 0.15:
            parts.append(rest("comments"))
        return a + "".join(p for p, _ in parts) + b, [x for _, y in parts for x in y]

    out = []
    while len(out) < n:
        kinds = ["header", "menu", "notice", "advert", "sidebar", "form", "comments", "footer"]
        before = [rest(k) for k in r.sample(kinds[:6], r.randint(0, 4))]
        after = [rest(k) for k in r.sample(kinds[2:], r.randint(0, 4))]
        parts = [*before, content(), *after]
        head = r.choice(("", f"<head><title>{words(2, 6)}</title><style>p{{}}</style><script>var t=\"</p>\";</script></head>"))
        page = f"<!DOCTYPE html><html>{head}<body>" + "".join(p for p, _ in parts) + "</body></html>"
        labels = [0] * ("<title>" in head) + [x for _, y in parts for x in y]
        if len(blocks(page)) == len(labels):
            out.append((page, labels))
    return out


class Field:
    """Two-label linear-chain field: weights of content against rest, and transitions."""

    def __init__(self, weights: dict[str, float], step: np.ndarray):
        self.weights, self.step = weights, step

    def _above(self, node: Node | None) -> float:
        """Summed weights of an element's and its ancestors' features, kept with the elements."""
        todo = []
        while node and node.score is None:
            todo.append(node)
            node = node.parent
        total = node.score if node else 0.0
        for node in reversed(todo):
            total += sum(self.weights.get(x, 0.0) for x in node.new)
            node.score = total
        return total

    def score(self, page: list[Block]) -> list[float]:
        return [self._above(node) + sum(self.weights.get(x, 0.0) for x in sorted(_look(page, i))) for i, (_, _, node) in enumerate(page)]

    def decode(self, page: list[Block]) -> list[int]:
        """Viterbi; the blocks are scored by this field only."""
        (s00, s01), (s10, s11) = self.step.tolist()
        back, a, b = [], 0.0, 0.0
        for i, e in enumerate(self.score(page)):
            if i:
                p, q = a + s00 >= b + s10, a + s01 >= b + s11
                a, b = (a + s00 if p else b + s10), (a + s01 if q else b + s11)
                back.append((0 if p else 1, 0 if q else 1))
            b += e
        if not page:
            return []
        out = [int(b > a)]
        for step in reversed(back):
            out.append(step[out[-1]])
        return out[::-1]


def train(pages: list[tuple[str, list[int]]], epochs: int = EPOCHS, penalty: float = 1e-3, seed: int = 3) -> Field:
    """Maximum likelihood by adaptive gradient steps, one page at a time."""
    data = [(features(blocks(p)), np.array(y)) for p, y in pages]
    names = sorted({x for rows, _ in data for f in rows for x in f})
    number = {x: i for i, x in enumerate(names)}
    data = [([np.array([number[x] for x in f]) for f in rows], y) for rows, y in data if rows]
    w, step = np.zeros(len(names)), np.zeros((2, 2))
    gw, gs = np.full(len(names), 1e-2), np.full((2, 2), 1e-2)
    order = random.Random(seed)
    for _ in range(epochs):
        order.shuffle(data)
        for rows, y in data:
            n = len(rows)
            e = np.zeros((n, 2))
            e[:, 1] = [w[f].sum() for f in rows]
            fore, aft = np.zeros((n, 2)), np.zeros((n, 2))
            fore[0] = e[0]
            for i in range(1, n):
                fore[i] = np.logaddexp(fore[i - 1, 0] + step[0], fore[i - 1, 1] + step[1]) + e[i]
            for i in range(n - 2, -1, -1):
                x = step + (aft[i + 1] + e[i + 1])
                aft[i] = np.logaddexp(x[:, 0], x[:, 1])
            z = np.logaddexp(*fore[-1])
            miss = y - np.exp(fore[:, 1] + aft[:, 1] - z)
            grad = np.zeros_like(w)
            for f, m in zip(rows, miss):
                grad[f] += m
            grad -= penalty * w
            gw += grad**2
            w += 0.3 * grad / np.sqrt(gw)
            if n > 1:
                pair = np.exp(fore[:-1, :, None] + step + (e + aft)[1:, None, :] - z).sum(axis=0)
                seen = np.zeros((2, 2))
                np.add.at(seen, (y[:-1], y[1:]), 1)
                g = seen - pair
                gs += g**2
                step += 0.3 * g / np.sqrt(gs)
    return Field(dict(zip(names, w.tolist())), step)


@lru_cache(maxsize=1)
def trained() -> Field:
    return train(labelled_pages())


def main_text(page: str | None, field: Field) -> str:
    found = blocks(page or "")
    return "\n".join(b[0] for b, y in zip(found, field.decode(found)) if y)


def extract(pages: DataFrame, field: Field | None = None) -> DataFrame:
    """(page_id, url, text, n_chars) for every row of pages(page_id, url, html)."""
    field = field or trained()

    def run(batches):
        for b in batches:
            texts = [main_text(x, field) for (x,) in kernels.rows_of(b, "html")]
            yield pa.RecordBatch.from_arrays([b.column("page_id"), b.column("url"), pa.array(texts, pa.string()), pa.array([len(x) for x in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])
    return pages.select("page_id", "url", "html").mapInArrow(run, "page_id long, url string, text string, n_chars long")


def op1_html_extract(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))
