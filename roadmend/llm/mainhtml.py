"""Main text of a page by tag-path ratios.

The page is read once, forward, as a stream of tags. Each text node belongs to its root-to-leaf path of block tags (inline formatting
doesn't count, so a link or a bold run stays in its paragraph). For each path the characters, the characters in links and
the punctuation of its nodes are summed; the text ratio is characters per node outside links, the punctuation ratio is one more than
marks per node. Along the page each ratio is smoothed: a value below the median of three neighbours is raised to it, which fills dips and keeps the edges between
article and the rest. The two are multiplied. A path is content when the mean of its fused ratio, times what its names speak for, reaches a part of the page's mean fused ratio.

Names are features of that score and nothing else: a container (``article``, ``main``) multiplies it by ``RAISE``; each tag, class, id or role that
tells a menu, header, footer, sidebar, notice, advert, form or reader comments multiplies it by ``BESIDE``. A path with text in links only has ratio zero,
whatever its names. Scripts, styles, templates, drawings, form options, and inline parts of a paragraph that are
named so aren't its text and are never read.
Headings are short and unpunctuated: one that begins a section goes with the first text of the section, any other by its ratio.

Null and empty pages give an empty text. Unclosed tags close with their parent, a new paragraph or list item closes the
one before; a tag that the page's end cuts off is dropped, a quote that is never closed is an ordinary character. Pages of any length are read whole,
in time proportional to their length; rows that repeat get equal results. Only the three columns named are read, so others can't clash.
"""

from __future__ import annotations

import html
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

#: Fixed lists of HTML tags.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr label picture source".split())
#: Their content is no markup: it ends at the closing tag only.
RAW = frozenset("script style textarea title".split())
#: Never text of a page; and what may be written self-closed among them.
UNREAD = RAW | frozenset("noscript template iframe svg math object select option datalist canvas audio video".split())
#: Tags of parts beside the article; a header within a container is the article's own.
SKIP = frozenset("nav header footer aside form head menu dialog button fieldset".split())
#: Closed by the next of the group within the same parent.
SIBLINGS = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
#: Tags that end an open paragraph.
ENDS_P = frozenset("address article aside blockquote center details dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul li dd dt".split())
#: Words of class, id and role that mark what is not the article.
BOILER = frozenset("ad ads advert adverts advertisement advertising banner sponsor sponsored promo promotion sidebar side aside menu nav navbar navigation breadcrumb breadcrumbs header masthead footer foot cookie cookies consent gdpr notice notices alert popup modal newsletter subscribe signup login share sharing social related recommended comment comments commentlist disqus respond reply replies widget toolbar pagination pager tags search form contentinfo complementary".split())
#: Those of them that mark a name wherever they stand in it; names that deny or describe a layout mark nothing.
ANYWHERE = frozenset("comment comments commentlist disqus sidebar cookie cookies advert adverts advertisement sponsored newsletter navbar navigation breadcrumb breadcrumbs footer masthead".split())
DENIED = frozenset("no has with without".split())
ROOTS = frozenset(["article", "main"])
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
#: Wrappers of headings, which aren't the sections that the headings begin.
WRAPPERS = frozenset(["header", "hgroup"])
MARKS = frozenset(".,;:!?…。、，；：！？«»\"'()")
SPACES = re.compile(r"\s+")
NAME = re.compile(r"</?([a-zA-Z][^\s/>]*)")
STOP = re.compile(r"[>\"']")
NAMED = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
PART = re.compile(r"[a-z]+")
#: Part of the page's mean fused ratio that makes a path content, and what a container and a name beside the article multiply a path's ratio by.
THRESHOLD, RAISE, BESIDE = 0.25, 100.0, 1e-4


class Paths:
    """The tree of tag paths of a page, a number for each: its parent, what its names speak for, and the section that a heading on it begins."""

    def __init__(self) -> None:
        self.number: dict[tuple[int, str], int] = {}
        self.parent, self.weight, self.root, self.unread, self.section, self.base = [-1], [1.0], [False], [False], [-1], [0]

    def below(self, at: int, tag: str, beside: bool, unread: bool = False) -> int:
        key = (at, tag + "!" if beside else tag)
        if key not in self.number:
            new = self.number[key] = len(self.parent)
            first_root = tag in ROOTS and not self.root[at]
            self.parent.append(at)
            self.weight.append(self.weight[at] * (RAISE if first_root else 1.0) * (BESIDE if beside else 1.0))
            self.root.append(self.root[at] or tag in ROOTS)
            self.unread.append(self.unread[at] or unread or tag in UNREAD)
            self.section.append(self.section[at] if self.section[at] >= 0 or tag not in HEADINGS else self.base[at])
            self.base.append(self.base[at] if tag in WRAPPERS else new)
        return self.number[key]

    def spans(self) -> tuple[list[int], list[int]]:
        """Two numbers of each path, between which those of all paths below it lie."""
        below: list[list[int]] = [[] for _ in self.parent]
        for i, p in enumerate(self.parent[1:], 1):
            below[p].append(i)
        enter, leave, now, todo = [0] * len(below), [0] * len(below), 0, [0]
        while todo:
            i = todo.pop()
            if i < 0:
                leave[~i] = now
                continue
            enter[i] = now = now + 1
            todo.append(~i)
            todo += below[i]
        return enter, leave


@dataclass
class Block:
    path: int
    text: list[str] = field(default_factory=list)
    linked: int = 0


def marked(attributes: str) -> bool:
    """Whether a class, id or role names something beside the article: by its first or last word, or by a plain one anywhere."""
    for m in NAMED.finditer(attributes):
        for name in (m[1] or m[2] or m[3] or "").lower().split():
            words = PART.findall(name)
            if words and words[0] not in DENIED and (words[0] in BOILER or words[-1] in BOILER or not ANYWHERE.isdisjoint(words)):
                return True
    return False


def tokens(page: str) -> Iterator[tuple[str, str, bool, str]]:
    """(text before, tag, closes, attributes) in page order; the content of raw tags is passed over. Each character is looked at once."""
    n, at, unclosed = len(page), 0, set()
    last = {q: page.rfind(q) for q in "\"'"}
    text: list[str] = []
    while at < n:
        i = page.find("<", at)
        if i < 0:
            text.append(page[at:])
            break
        text.append(page[at:i])
        if page.startswith(("<!--", "<![CDATA[", "<!", "<?"), i):
            close = "-->" if page.startswith("<!--", i) else "]]>" if page.startswith("<![CDATA[", i) else ">"
            end = page.find(close, i + 2)
            at = n if end < 0 else end + len(close)
            continue
        m = NAME.match(page, i)
        if not m:
            text.append("<")
            at = i + 1
            continue
        end = k = m.end()
        while (stop := STOP.search(page, k)) and stop[0] != ">":
            # a quote counts after an equals sign only, and if another one follows
            q = stop.start()
            opens = page[end:q].rstrip().endswith("=") if q - end < 200 else page[q - 50 : q].rstrip().endswith("=")
            k = page.find(stop[0], q + 1) + 1 if opens and last[stop[0]] > q else q + 1
        if not stop:
            break
        tag, at = m[1].lower(), stop.end()
        closes, attributes = page[i + 1] == "/", page[end : stop.start()]
        yield "".join(text), tag, closes, attributes
        text = []
        if tag in RAW and not closes and tag not in unclosed:
            found = re.compile(rf"</{tag}\b[^>]*>", re.I).search(page, at)
            if found:
                at = found.end()
                yield "", tag, True, ""
            else:
                unclosed.add(tag)
                if tag in ("script", "style"):
                    return
    yield "".join(text), "", False, ""


def blocks(page: str) -> tuple[list[Block], Paths]:
    """Text blocks in page order and the tree of their paths."""
    paths, out = Paths(), []
    stack: list[tuple[str, int]] = [("", 0)]
    opened: Counter[str] = Counter()
    now: Block | None = None

    def add(text: str) -> None:
        nonlocal now
        if not text or paths.unread[stack[-1][1]]:
            return
        if now is None:
            if not text.strip():
                return
            now = Block(stack[-1][1])
            out.append(now)
        now.text.append(text)
        now.linked += len(text.strip()) if opened["a"] else 0

    def close(tag: str) -> None:
        while len(stack) > 1:
            was = stack.pop()[0]
            opened[was] -= 1
            if was == tag:
                return

    for text, tag, closes, attributes in tokens(page):
        add(html.unescape(text) if "&" in text else text)
        if not tag:
            continue
        if tag not in INLINE:
            now = None
        if closes:
            if opened[tag] > 0:
                close(tag)
            continue
        if tag == "br":
            add(" ")
        if tag in VOID or tag in UNREAD and attributes.endswith("/"):
            continue
        if tag in ENDS_P and opened["p"] > 0:
            close("p")
        if (group := SIBLINGS.get(tag)) and stack[-1][0] in group:
            close(stack[-1][0])
        at = stack[-1][1]
        if tag not in INLINE:
            beside = tag in SKIP and not (tag == "header" and paths.root[at]) or tag not in ("html", "body") and tag not in ROOTS and marked(attributes)
            at = paths.below(at, tag, beside)
        elif marked(attributes):
            at = paths.below(at, "span", True, unread=True)
        stack.append((tag, at))
        opened[tag] += 1
    return out, paths


def smooth(x: np.ndarray) -> np.ndarray:
    """Fills dips: a value below the median of itself and its neighbours is raised to it; at either end the value counts twice."""
    wide = np.concatenate([x[:1], x, x[-1:]])
    return np.maximum(x, np.median([wide[:-2], wide[1:-1], wide[2:]], axis=0))


def ratios(found: list[Block], texts: list[str]) -> np.ndarray:
    """The fused ratio of each block: of its path, smoothed along the page."""
    at = np.unique([b.path for b in found], return_inverse=True)[1]
    nodes = np.bincount(at)
    chars = np.bincount(at, [max(0, len(t) - b.linked) for b, t in zip(found, texts, strict=True)]) / nodes
    marks = 1 + np.bincount(at, [sum(map(t.count, MARKS)) for t in texts]) / nodes
    fused = smooth(chars[at]) * smooth(marks[at])
    mean = (np.bincount(at, fused) / nodes)[at]
    return np.where(chars[at] > 0, mean, 0.0)


def chosen(found: list[Block], paths: Paths, good: np.ndarray) -> list[bool]:
    """Whether each block is content: by its path, or for a heading by the first text of its section, if it has one."""
    enter, leave = paths.spans()
    out: list[bool] = []
    text = -1
    for i in range(len(found) - 1, -1, -1):
        section = paths.section[found[i].path]
        if section < 0:
            text = i
        follows = section >= 0 and text >= 0 and enter[section] <= enter[found[text].path] <= leave[section]
        # what a name tells of the heading itself still counts
        own = follows and paths.weight[found[i].path] < paths.weight[found[text].path]
        out.append(bool(good[i] if own or not follows else good[text]))
    return out[::-1]


def extract(page: str | None, names: bool = True) -> str:
    """The blocks that are content, joined by line feeds. ``names=False`` leaves all to the ratios."""
    found, paths = blocks(page or "")
    texts = [SPACES.sub(" ", "".join(b.text)).strip() for b in found]
    found = [b for b, t in zip(found, texts, strict=True) if t]
    texts = [t for t in texts if t]
    if not texts:
        return ""
    fused = ratios(found, texts)
    weight = np.array([paths.weight[b.path] if names else 1.0 for b in found])
    good = (fused * weight >= THRESHOLD * fused.mean()) & (fused > 0)
    if not names:
        paths.weight = [1.0] * len(paths.weight)
    return "\n".join(t for t, c in zip(texts, chosen(found, paths, good), strict=True) if c)


def main_text(pages: DataFrame, *, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """One row per page: url, text and n_chars (code points)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [extract(x.as_py()) for x in batch.column(2)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=[id_col, url_col, "text", "n_chars"])

    return pages.select(id_col, url_col, html_col).mapInArrow(run, f"`{id_col}` {pages.schema[id_col].dataType.simpleString()}, `{url_col}` string, text string, n_chars long")
