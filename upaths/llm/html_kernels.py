"""Python kernels of HTML extraction: parser events to blocks, text-to-tag ratios, content regions."""

from __future__ import annotations

import re
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa

#: Elements by role (fixed values).
HIDDEN = {"script", "style", "noscript", "template", "svg", "math", "iframe", "object", "canvas", "audio", "video", "select", "textarea", "button", "datalist", "head", "title"}
AROUND = {"nav", "header", "footer", "aside", "form", "dialog", "menu", "fieldset"}
BLOCKS = {"p", "div", "section", "article", "main", "h1", "h2", "h3", "h4", "h5", "h6", "ul", "ol", "li", "dl", "dt", "dd", "table", "tr", "td", "th", "thead", "tbody", "tfoot", "caption", "blockquote", "pre", "figure", "figcaption", "address", "hr", "br", "body", "html", "details", "summary", "center", "hgroup"} | AROUND
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
#: Names of parts around the content, in class, id and role (fixed values).
ASIDE = re.compile(
    r"(?<![a-z])(?:ads?|advert\w*|banner|promo\w*|sponsor\w*|nav\w*|menu\w*|breadcrumbs?|sidebar\w*|side|widget\w*|footer\w*|masthead|header"
    r"|cookies?\w*|consent|gdpr|notice\w*|popup|modal|overlay|newsletter|subscri\w*|signup|login|search\w*|share\w*|sharing|social\w*"
    r"|comments?\w*|disqus|respond|repl(?:y|ies)|related|recommend\w*|pagination|pager|toolbar|skip\w*|copyright|legal|alerts?|tags?)(?![a-z])",
    re.I,
)
ROLES = {"navigation", "banner", "contentinfo", "complementary", "search", "form", "dialog", "alert", "menu", "menubar", "toolbar"}
SPACE = re.compile(r"\s+")
#: An open paragraph is closed by these; list items and cells by their own kind.
CLOSES_P = BLOCKS - {"br", "td", "th", "tr", "li"} | {"li"}
SIGMA = 1.5


#: Share of a page's text above which an element is a wrapper of the page, whatever it is called.
WRAPPER = 0.6


class Lines(HTMLParser):
    """Blocks of a page in order: (text, tags seen in it, around, its article or main, linked characters).

    around is the outermost element around the content that a block is in, by number, or 0. `weak` holds those of them
    that only a name or a form marks as such: they may turn out to wrap the page.
    """

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.stack: list[tuple[str, bool, int, int]] = []  # tag, hidden, around, number of its article or main (0: none)
        self.open_p = 0  # paragraphs on the stack, so that unclosed nesting costs no scan a tag
        self.articles = 0
        self.blocks: list[tuple[str, int, int, int, int]] = []
        self.parts: list[str] = []
        self.tags = self.linked = self.in_link = self.n_inside = self.n_around = 0
        self.weak: dict[int, int] = {}  # number of a weak element -> the element around it
        self.state = (False, 0, 0)

    def _flush(self):
        text = SPACE.sub(" ", "".join(self.parts)).strip()
        if text:
            hidden, around, inside = self.state
            self.blocks.append((text, self.tags, around, inside, self.linked))
        self.parts, self.tags, self.linked = [], 0, 0

    def _set(self):
        self.state = self.stack[-1][1:] if self.stack else (False, 0, 0)

    def handle_starttag(self, tag, attrs):
        if tag in BLOCKS:
            self._flush()
            self._implied(tag)
        self.tags += 1
        if tag in VOID:
            return
        hidden, around, inside = self.state
        named = dict(attrs)
        if tag in HIDDEN or "hidden" in named or named.get("aria-hidden") == "true" or re.search(r"display\s*:\s*none", named.get("style") or "", re.I):
            hidden = True
        names = [n for n in f"{named.get('class') or ''} {named.get('id') or ''}".split() if not re.match(r"(?:with|has|no)[-_]", n, re.I)]
        titled = bool(inside) and (tag == "header" or any("header" in n for n in names))  # an article's own heading
        sure = tag in AROUND - {"form", "fieldset"} or (named.get("role") or "").lower() in ROLES
        apart = sure or tag in AROUND or any(map(ASIDE.search, names))
        if tag not in ("body", "html", "main", "article") and not titled and apart and (not around or around in self.weak):
            self.n_around += 1
            if not sure:
                self.weak[self.n_around] = around
            around = self.n_around
        if tag in ("article", "main") or (named.get("role") or "").lower() == "main":
            if tag == "article" and self.articles:
                self.n_around += 1  # articles inside an article are its readers' comments
                around = around if around and around not in self.weak else self.n_around
            else:
                self.n_inside += 1
                inside = self.n_inside
        self.articles += tag == "article"
        self.open_p += tag == "p"
        if tag == "a":
            self.in_link += 1
        self.stack.append((tag, hidden, around, inside))
        self._set()

    def _implied(self, tag):
        """End tags that HTML lets a page leave out."""
        if tag in CLOSES_P and self.open_p:
            at = len(self.stack) - 1
            while self.stack[at][0] != "p" and self.stack[at][0] not in BLOCKS:
                at -= 1
            if self.stack[at][0] == "p":
                self._pop(at)
        elif tag in ("li", "td", "th", "tr", "dt", "dd") and self.stack and self.stack[-1][0] == tag:
            self._pop(len(self.stack) - 1)

    def _pop(self, at):
        for tag, *_ in self.stack[at:]:
            self.in_link -= tag == "a"
            self.open_p -= tag == "p"
            self.articles -= tag == "article"
        del self.stack[at:]
        self._set()

    def handle_endtag(self, tag):
        if tag in BLOCKS:
            self._flush()
        self.tags += 1
        for at in range(len(self.stack) - 1, -1, -1):
            if self.stack[at][0] == tag:
                self._pop(at)
                return
            # a stray end tag never closes a block that is not its own
            if self.stack[at][0] in BLOCKS and tag not in BLOCKS:
                return

    def handle_data(self, data):
        if not self.state[0]:
            self.parts.append(data)
            if self.in_link:
                self.linked += len(data.strip())

    def done(self):
        self.close()
        self._flush()
        return self.blocks


def smooth(x: np.ndarray, sigma: float = SIGMA) -> np.ndarray:
    """Gaussian smoothing, with the ends' weights renormalised."""
    r = int(3 * sigma + 0.5)
    kernel = np.exp(-0.5 * (np.arange(-r, r + 1) / sigma) ** 2)
    return np.convolve(x, kernel)[r : r + len(x)] / np.convolve(np.ones(len(x)), kernel)[r : r + len(x)]


def two_means(x: np.ndarray) -> float:
    """The threshold between two clusters of values: halfway between their means."""
    lo, hi = float(x.min()), float(x.max())
    for _ in range(50):
        cut = (lo + hi) / 2
        a, b = x[x <= cut], x[x > cut]
        if not len(a) or not len(b) or (a.mean(), b.mean()) == (lo, hi):
            break
        lo, hi = float(a.mean()), float(b.mean())
    return (lo + hi) / 2


def extract(html: str | None) -> str:
    """The main text: blocks joined by an empty line."""
    if not html:
        return ""
    parser = Lines()
    parser.feed(html)
    blocks = parser.done()
    if not blocks:
        return ""
    around = apart(blocks, parser.weak)
    # text-to-tag ratio a line, in logarithms so that one long line does not set the scale for all; links are no text
    ratio = np.log1p(np.array([0 if out else max(0, len(b[0]) - b[4]) / (1 + b[1]) for b, out in zip(blocks, around)]))
    level = smooth(ratio)
    chosen = (ratio >= two_means(ratio)) | (level >= two_means(level)) if ratio.max() > ratio.min() else np.ones(len(blocks), bool)
    chosen &= ~around
    # a region that the page marks as article or main is content as a whole if the clustering finds content in it
    regions = {b[3] for b, c in zip(blocks, chosen) if c} - {0}
    if regions:
        kept = np.array([b[3] in regions for b in blocks]) & ~around
    else:  # without such marks the content reaches from the first to the last line of the upper cluster, nothing between dropped
        at = np.flatnonzero(chosen)
        kept = np.zeros(len(blocks), bool)
        if len(at):
            kept[at[0] : at[-1] + 1] = True
            kept &= ~around
    return "\n\n".join(b[0] for b, k in zip(blocks, kept) if k)


def apart(blocks: list, weak: dict[int, int]) -> np.ndarray:
    """Which blocks are around the content. An element that holds most of the page's text is no sidebar or banner, though
    its name may say so: its blocks count as what is around it, unless an inner element marks them."""
    total = sum(len(b[0]) for b in blocks)
    share: dict[int, int] = {}
    for text, _, around, *_ in blocks:
        while around:
            share[around] = share.get(around, 0) + len(text)
            around = weak.get(around, 0)
    wraps = {k for k in weak if share.get(k, 0) > WRAPPER * total}

    def out(around: int) -> bool:
        while around in wraps:
            around = weak[around]
        return bool(around)

    return np.array([out(b[2]) for b in blocks], bool)


def extracted(batches):
    for batch in batches:
        texts = [extract(h) for h in batch.column("html").to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])
