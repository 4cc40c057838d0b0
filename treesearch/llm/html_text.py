"""Main text of web pages by a tree-structured model over the page's block elements.

Each block element is content or not. Its own potential is linear in features of tag, names, text and
links; a potential of each parent-child pair depends on the child's kind. Messages pass up and down the
tree (sum-product), which gives exact marginals. Weights maximise the likelihood of labelled pages; these
are drawn from a generator of page layouts below, so nothing is learned from the pages at hand.
"""

from __future__ import annotations

import html as entities
import math
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from treesearch.llm.common import lean, passes

_TOKEN = re.compile(r"<!--(?:.*?-->|.*\Z)|<[!?][^>]*+>|<(/?)([a-zA-Z][^\s/>]*+)((?>(?:\"[^\"]*+\"|'[^']*+'|[^'\">]++)*+)>|[^>]*+(?:>|\Z))", re.S)
_ATTR = re.compile(r"""(?<![\w-])(class|id|role|style|itemprop|hidden|aria-hidden)(?![\w-])(?:\s*+=\s*+(?:"([^"]*+)"|'([^']*+)'|([^\s"'>]++)))?""", re.I)
_NAME = re.compile(r"[a-z]+")
_MARKS = re.compile(r"[.,;:!?]")

# Element names of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style template textarea title iframe select noframes".split())
HEAD = frozenset("title meta link base script style template noscript basefont bgsound".split())
INLINE = frozenset("a abbr acronym b bdi bdo big button cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var center nobr".split())
INLINE |= frozenset("math mrow mi mo mn ms mtext mspace msup msub msubsup mfrac msqrt mroot mstyle mover munder munderover mtable mtr mtd semantics annotation tspan textpath g object canvas".split())
ENDS_P = frozenset("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre section table ul".split())
SIBLING = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "tbody": {"tr", "td", "th", "thead", "tbody"}}
SCOPE = frozenset("ul ol dl table body html article section div nav aside main".split())

KINDS = ("html", "body", "div", "section", "article", "main", "p", "heading", "list", "li", "nav", "header", "footer", "aside", "form", "table", "cell", "figure", "quote", "other")
_KIND = {**{k: k for k in KINDS}, **{f"h{i}": "heading" for i in range(1, 7)}, "ul": "list", "ol": "list", "dl": "list", "dt": "li", "dd": "li", "menu": "nav", "fieldset": "form", "tr": "table", "tbody": "table", "thead": "table", "td": "cell", "th": "cell", "figcaption": "figure", "blockquote": "quote", "pre": "quote"}
_KIND_NO = {k: KINDS.index(v) for k, v in _KIND.items()}
_OTHER = KINDS.index("other")

#: Words in class, id and role, by what they tell.
GROUPS: dict[str, tuple[str, ...]] = {
    "menu": ("nav", "navigation", "menu", "menubar", "breadcrumb", "breadcrumbs", "pagination", "pager", "toc", "skip", "tabs"),
    "advert": ("ad", "ads", "advert", "adverts", "advertisement", "advertising", "sponsor", "sponsored", "promo", "promotion", "banner", "adsense"),
    "foot": ("footer", "foot", "copyright", "colophon", "legal", "contentinfo"),
    "head": ("header", "masthead", "topbar", "logo", "site", "branding"),
    "side": ("sidebar", "side", "aside", "widget", "widgets", "complementary", "rail"),
    "remarks": ("comment", "comments", "reply", "replies", "discussion", "respond", "disqus", "reviews"),
    "form": ("form", "search", "subscribe", "newsletter", "signup", "login", "register", "contact"),
    "notice": ("cookie", "cookies", "notice", "consent", "gdpr", "alert", "popup", "modal", "overlay", "paywall", "dialog"),
    "share": ("share", "sharing", "social", "follow", "tags", "meta", "byline", "tools", "print"),
    "more": ("related", "recommended", "recommendations", "popular", "trending", "more", "teaser", "teasers", "latest", "read"),
    "content": ("article", "content", "main", "post", "entry", "story", "text", "body", "articlebody", "prose", "page"),
}
_GROUP = {w: i for i, words in enumerate(GROUPS.values()) for w in words}
_N_GROUP = len(GROUPS)
_BUCKETS = 6
_PROSE = [KINDS.index(k) for k in ("p", "heading", "quote")]
#: Kinds, groups of names, buckets of text length, of link share and of marks, paragraphs that stand directly below (some, many), nothing but links below, hidden, no text, paragraphs below.
FEATURES = len(KINDS) + _N_GROUP + 3 * _BUCKETS + 7


class Page:
    """Block elements in page order (``parent``, ``kind``, names) and the pieces of text they own."""

    __slots__ = ("parent", "depth", "kind", "names", "hidden", "size", "linked", "marks", "pieces", "tags")

    def __init__(self):
        self.parent, self.depth, self.kind, self.names, self.hidden, self.size, self.linked, self.marks, self.tags = [-1], [0], [0], [()], [False], [0], [0], [0], ["html"]
        self.pieces: list[tuple[int, str]] = []

    def add(self, parent: int, tag: str, attrs: str) -> int:
        names, hidden = (), False
        if attrs:
            for key, *values in _ATTR.findall(attrs):
                key, value = key.lower(), (values[0] or values[1] or values[2]).lower()
                if key in ("class", "id", "role", "itemprop"):
                    names += tuple({_GROUP[w] for w in _NAME.findall(value) if w in _GROUP})
                elif key == "style":
                    hidden |= "display:none" in value.replace(" ", "")
                else:
                    hidden |= value != "false"
        self.parent.append(parent)
        self.depth.append(self.depth[parent] + 1)
        self.kind.append(_KIND_NO.get(tag, _OTHER))
        self.tags.append(tag)
        self.names.append(names)
        self.hidden.append(hidden)
        for x in (self.size, self.linked, self.marks):
            x.append(0)
        return len(self.parent) - 1


def parse(text: str) -> Page:
    """Lenient: unclosed, misnested and cut-off markup gives a tree all the same; no text is lost but that of raw elements.

    The head ends with its tag, or before the first text or element that no head can hold.
    """
    page, stack, at, n = Page(), [0], 0, len(text)
    run: list[str] = []
    run_linked, in_link, head = 0, 0, False
    lower = None

    def flush() -> None:
        nonlocal run, run_linked
        if run:
            piece = " ".join(entities.unescape("".join(run)).split())
            if piece:
                node = stack[-1]
                page.pieces.append((node, piece))
                page.size[node] += len(piece)
                page.linked[node] += min(run_linked, len(piece))
                page.marks[node] += len(_MARKS.findall(piece))
            run, run_linked = [], 0

    while at < n:
        m = _TOKEN.search(text, at)
        stop = m.start() if m else n
        if stop > at and not (head and text[at:stop].isspace()):
            head = False
            run.append(text[at:stop])
            if in_link:
                run_linked += stop - at
        if not m:
            break
        at = m.end()
        tag = m[2]
        if tag is None:
            continue
        tag, closing = tag.lower(), m[1] == "/"
        if tag == "head":
            head = not closing
            continue
        if head and tag not in HEAD:
            head = False
        if tag in RAW:
            if not closing and not m[3].rstrip().endswith("/>"):
                lower = lower or text.lower()
                end = lower.find(f"</{tag}", at)
                if end < 0:
                    at = n if tag in ("script", "style") else at
                else:
                    at = text.find(">", end) + 1 or n
            continue
        if head and tag == "noscript":
            continue
        if tag in INLINE:
            if tag == "a":
                in_link = 0 if closing else 1
            continue
        if tag in VOID:
            if tag == "hr":
                flush()
            elif tag in ("br", "img", "input"):
                run.append(" ")
            continue
        flush()
        in_link = 0
        if tag in ("html", "body"):
            if not closing and tag == "body" and len(stack) == 1:
                stack.append(page.add(0, tag, m[3]))
            continue
        if closing:
            for i in range(len(stack) - 1, 0, -1):
                if page.tags[stack[i]] == tag:
                    del stack[i:]
                    break
                if page.tags[stack[i]] in ("article", "main", "body") and tag in ("p", "li", "td", "tr", "dd", "dt"):
                    break
            continue
        if tag in ENDS_P and page.tags[stack[-1]] == "p":
            stack.pop()
        if tag in SIBLING:
            for i in range(len(stack) - 1, 0, -1):
                if page.tags[stack[i]] in SIBLING[tag]:
                    del stack[i:]
                    break
                if page.tags[stack[i]] in SCOPE:
                    break
        stack.append(page.add(stack[-1], tag, m[3]))
    flush()
    return page


def _bucket(x: float) -> int:
    return min(_BUCKETS - 1, int(math.log2(1 + x / 12)))


class Forest:
    """Features and structure of many pages at once."""

    def __init__(self, pages: list[Page]):
        self.first = np.cumsum([0, *[len(p.parent) for p in pages]])
        n = int(self.first[-1])
        self.parent = np.concatenate([np.where(np.array(p.parent) < 0, -1, np.array(p.parent) + f) for p, f in zip(pages, self.first, strict=False)]) if pages else np.zeros(0, np.int64)
        self.depth = np.concatenate([np.array(p.depth) for p in pages]) if pages else np.zeros(0, np.int64)
        self.kind = np.concatenate([np.array(p.kind) for p in pages]) if pages else np.zeros(0, np.int64)
        size, linked, marks = (np.concatenate([np.array(getattr(p, a), np.float64) for p in pages]) if pages else np.zeros(0) for a in ("size", "linked", "marks"))
        self.levels = [np.flatnonzero(self.depth == d) for d in range(int(self.depth.max(initial=0)) + 1)]
        below, below_linked, paragraphs = size.copy(), linked.copy(), np.zeros(n)
        paragraphs[self.kind == KINDS.index("p")] = 1
        own_p = paragraphs.copy()
        for level in self.levels[:0:-1]:
            for x in (below, below_linked, own_p):
                np.add.at(x, self.parent[level], x[level])
        self.x = x = np.zeros((n, FEATURES), np.float32)
        rows = np.arange(n)
        x[rows, self.kind] = 1
        at = len(KINDS)
        for f, p in zip(self.first.tolist(), pages, strict=False):
            for i, names in enumerate(p.names):
                for g in names:
                    x[f + i, at + g] = 1
            for i, h in enumerate(p.hidden):
                if h:
                    x[f + i, -4] = 1
        at += _N_GROUP
        bucket = lambda v: np.minimum(_BUCKETS - 1, np.log2(1 + v / 12).astype(int))
        x[rows, at + bucket(size)] = 1
        x[rows, at + _BUCKETS + np.minimum(_BUCKETS - 1, (_BUCKETS * below_linked / np.maximum(below, 1)).astype(int))] = 1
        x[rows, at + 2 * _BUCKETS + bucket(marks * 8)] = 1
        direct = np.zeros(n)
        prose = np.flatnonzero(np.isin(self.kind, _PROSE) & (self.parent >= 0) & (below > 2 * below_linked))
        np.add.at(direct, self.parent[prose], 1)
        x[:, -7], x[:, -6], x[:, -5] = direct > 0, direct > 2, (below > 0) & (below_linked >= 0.8 * below)
        x[:, -3] = size == 0
        x[:, -2] = own_p > 2
        x[:, -1] = 1

    def marginals(self, w: np.ndarray, e: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(P(content) of each node, joint of parent and child, nodes x 2 x 2); ``e``: kinds x parent x child."""
        n = len(self.parent)
        up = np.zeros((n, 2))
        up[:, 1] = self.x @ w
        message = np.zeros((n, 2))
        pair = e[self.kind]
        for level in self.levels[:0:-1]:
            s = pair[level] + up[level][:, None, :]
            message[level] = np.logaddexp(s[:, :, 0], s[:, :, 1])
            np.add.at(up, self.parent[level], message[level])
        belief = up.copy()
        joint = np.zeros((n, 2, 2))
        for level in self.levels[1:]:
            outer = belief[self.parent[level]] - message[level]
            s = pair[level] + up[level][:, None, :] + outer[:, :, None]
            top = s.max(axis=(1, 2), keepdims=True)
            z = np.exp(s - top)
            joint[level] = z / z.sum(axis=(1, 2), keepdims=True)
            belief[level] = np.logaddexp(s[:, 0], s[:, 1])
        d = np.clip(belief[:, 0] - belief[:, 1], -60, 60)
        return 1 / (1 + np.exp(d)), joint


def fit(pages: list[Page], labels: list[list[int]], steps: int = 150, rate: float = 0.15, ridge: float = 2e-4) -> tuple[np.ndarray, np.ndarray]:
    """Gradient ascent on the likelihood: observed minus expected features and pairs, from the marginals."""
    f = Forest(pages)
    y = np.concatenate([np.array(x) for x in labels])
    w, e = np.zeros(FEATURES), np.zeros((len(KINDS), 2, 2))
    child = np.flatnonzero(f.parent >= 0)
    seen = np.zeros_like(e)
    np.add.at(seen, (f.kind[child], y[f.parent[child]], y[child]), 1)
    mw, me, vw, ve = np.zeros_like(w), np.zeros_like(e), np.zeros_like(w), np.zeros_like(e)
    for t in range(1, steps + 1):
        p, joint = f.marginals(w, e)
        gw = f.x.T @ (y - p) / len(y) - ridge * w
        expected = np.zeros_like(e)
        np.add.at(expected, f.kind[child], joint[child])
        ge = (seen - expected) / len(y) - ridge * e
        for g, x, m, v in ((gw, w, mw, vw), (ge, e, me, ve)):
            m *= 0.9
            m += 0.1 * g
            v *= 0.99
            v += 0.01 * g * g
            x += rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.99**t)) + 1e-8)
    return w, e


class _Layouts:
    """Draws labelled pages: markup in which the elements of the article carry a ``data-y`` mark that the parser does not read."""

    def __init__(self, seed: int):
        self.r = np.random.default_rng(seed)
        self.flat = False

    def pick(self, *options):
        return options[int(self.r.integers(len(options)))]

    def chance(self, p: float) -> bool:
        return self.r.random() < p

    def words(self, low: int, high: int) -> str:
        n = int(self.r.integers(low, high + 1))
        return " ".join("".join(map(chr, self.r.integers(97, 123, int(self.r.integers(1, 10))))) for _ in range(n)).capitalize()

    def prose(self) -> str:
        if self.flat:  # poor text: no marks, or one word over and over
            return self.pick(self.words(5, 150), " ".join([self.words(1, 1)] * int(self.r.integers(4, 150))), self.words(1, 12))
        parts = [self.words(4, 24) + self.pick(".", ".", ".", "?", ",", "") for _ in range(int(self.r.integers(1, 6)))]
        if self.chance(0.12):
            parts.append(f'<a href="#">{self.words(1, 3)}</a>')
        return " ".join(parts)

    def name(self, group: str) -> str:
        word = self.pick(*GROUPS[group])
        return self.pick(f' class="{word}"', f' id="{word}"', f' class="{word}-box wide"', f' class="x-{word}"')

    def links(self) -> str:
        return "<ul>" + "".join(f'<li><a href="/x">{self.words(1, 5)}</a></li>' for _ in range(int(self.r.integers(2, 9)))) + "</ul>"

    def clutter(self, inside: bool = False) -> str:
        kinds = ["advert", "share", "more", "form", "notice"] + ([] if inside else ["menu", "side", "head", "remarks", "foot", "lone"])
        kind = self.pick(*kinds)
        if kind == "lone":  # links without a name around them
            return self.pick("<p>%s</p>", "<div>%s</div>", "<ul><li>%s</li></ul>", "<table><tr><td>%s</td></tr></table>") % " | ".join(f'<a href="/">{self.words(1, 3)}</a>' for _ in range(int(self.r.integers(1, 4))))
        body = {
            "advert": lambda: self.pick(self.words(3, 25) + ".", f'<a href="#">{self.words(2, 9)}</a>', f"<p>{self.prose()}</p>"),
            "share": lambda: self.pick(self.links(), self.words(1, 4), f'<a href="#">{self.words(1, 2)}</a> <a href="#">{self.words(1, 2)}</a>'),
            "more": lambda: f"<h3>{self.words(1, 4)}</h3>" + self.links(),
            "form": lambda: f"<label>{self.words(1, 5)}</label><input><p>{self.words(3, 14)}.</p><button>{self.words(1, 2)}</button>",
            "notice": lambda: self.pick(f"<p>{self.words(5, 25)}. <a href='#'>{self.words(1, 3)}</a></p>", self.words(5, 25) + "."),
            "menu": self.links,
            "side": lambda: f"<h3>{self.words(1, 3)}</h3>" + self.pick(self.links(), f"<p>{self.prose()}</p>"),
            "head": lambda: self.pick(f"<h1>{self.words(1, 3)}</h1>", f"<p>{self.words(1, 6)}</p>") + (self.links() if self.chance(0.5) else ""),
            "remarks": lambda: f"<h3>{self.words(1, 3)}</h3>" + "".join(self.pick(f"<div class='comment'><p>{self.prose()}</p></div>", f"<li><b>{self.words(1, 2)}</b> {self.prose()}</li>", f"<p>{self.prose()}</p>") for _ in range(int(self.r.integers(1, 7)))),
            "foot": lambda: self.pick(f"<p>&copy; {self.words(2, 12)}</p>", f"&copy; {self.words(2, 14)}.", self.links()),
        }[kind]()
        own = {"menu": "nav", "side": "aside", "head": "header", "foot": "footer", "form": "form"}.get(kind)
        if own and self.chance(0.6):
            return f"<{own}{self.name(kind) if self.chance(0.4) else ''}>{body}</{own}>"
        tag = self.pick("div", "div", "section", "aside" if kind != "foot" else "div")
        return f"<{tag}{self.name(kind)}>{body}</{tag}>"

    def block(self) -> str:
        kind = self.pick("p", "p", "p", "p", "p", "p", "h2", "ul", "blockquote", "figure", "table", "bare", "short")
        if kind == "ul":
            return "<ul data-y>" + "".join(f"<li data-y>{self.words(2, 16)}</li>" for _ in range(int(self.r.integers(2, 6)))) + "</ul>"
        if kind == "table":
            return "<table data-y>" + "".join(f"<tr data-y><td data-y>{self.words(1, 4)}</td><td data-y>{self.words(1, 4)}</td></tr>" for _ in range(3)) + "</table>"
        if kind == "figure":
            return f"<figure data-y><img src=x><figcaption data-y>{self.words(3, 14)}</figcaption></figure>"
        if kind == "blockquote":
            return f"<blockquote data-y><p data-y>{self.prose()}</p></blockquote>"
        if kind == "bare":
            return f"<div data-y>{self.prose()}</div>"
        if kind == "short":
            return f"<p data-y>{self.words(1, 3)}{self.pick('.', '', ':')}</p>"
        return f"<{kind} data-y>{self.prose() if kind == 'p' else self.words(2, 9)}</{kind}>"

    def article(self) -> str:
        body = [f"<h1 data-y>{self.words(2, 12)}</h1>"] if self.chance(0.85) else []
        if body and self.chance(0.25):
            body = [f"<header data-y>{body[0]}</header>"]
        again = self.chance(0.12)  # one short paragraph over and over
        line = f"<p data-y>{self.words(1, 4)}{self.pick('.', '')}</p>"
        for _ in range(int(self.r.integers(1, 70 if again else 15))):
            body.append(line if again and self.chance(0.9) else self.block())
            if self.chance(0.06):
                body.append(self.clutter(True))
        inner = "".join(body)
        if self.chance(0.25):
            inner = self.pick("<div data-y>%s</div>", "<section data-y>%s</section>", '<div class="text" data-y>%s</div>') % inner
        return self.pick("<article data-y>%s</article>", "<article data-y>%s</article>", "<main data-y>%s</main>", '<div class="content" data-y>%s</div>', '<div id="post" data-y>%s</div>', '<section class="story" data-y>%s</section>', '<div class="entry-body" data-y>%s</div>', '<div role="main" data-y>%s</div>') % inner

    def bare(self) -> str:
        """A text without a container of its own, perhaps without any markup."""
        kind = self.pick("blocks", "paragraphs", "paragraphs", "lines", "plain")
        if kind == "plain":
            inner = self.pick(self.words(2, 60), self.prose())
        elif kind == "lines":
            inner = "<br>".join(self.prose() for _ in range(int(self.r.integers(2, 8))))
        elif kind == "paragraphs":
            short = self.chance(0.6)
            inner = "".join(f"<p data-y>{self.words(1, 8) + self.pick('.', '') if short else self.prose()}</p>" for _ in range(int(self.r.integers(1, 9))))
        else:
            inner = (f"<h1 data-y>{self.words(1, 9)}</h1>" if self.chance(0.6) else "") + "".join(self.block() for _ in range(int(self.r.integers(1, 9))))
        before = f"<nav>{self.links()}</nav>" if self.chance(0.3) else ""
        after = f"<footer>{self.words(2, 9)}</footer>" if self.chance(0.3) else ""
        return self.pick("<html><body data-y>%s</body></html>", "<body data-y>%s", "<html data-y>%s", "<html data-y><head><title>t</title>%s") % (before + inner + after)

    def page(self) -> str:
        self.flat = self.chance(0.2)
        if self.chance(0.2):
            return self.bare()
        parts = [self.clutter() for _ in range(int(self.r.integers(0, 5)))]
        if self.chance(0.6):
            parts.insert(0, f"<nav>{self.links()}</nav>")
        body = self.article() if self.chance(0.95) else ""
        if body and self.chance(0.06):  # a table for the layout
            side = self.pick(self.links(), f'<a href="/">{self.words(1, 2)}</a>', f'<a href="/">{self.words(1, 3)}</a> <a href="/">{self.words(1, 2)}</a>')
            cells = [f"<td>{side}</td>", self.pick(f"<td>{body}</td>", "<td data-y>" + "".join(self.block() for _ in range(int(self.r.integers(2, 9)))) + "</td>")]
            body = "<table><tr>" + "".join(cells if self.chance(0.8) else cells[::-1]) + "</tr></table>"
        elif body and self.chance(0.15):
            body = self.pick("<div>%s</div>", '<div class="wrap">%s</div>', '<div id="page">%s</div>') % (body + "".join(self.clutter() for _ in range(int(self.r.integers(0, 2)))))
        parts += [body, *[self.clutter() for _ in range(int(self.r.integers(0, 4)))]]
        if self.chance(0.7):
            parts.append(f"<footer>{self.pick(f'<p>&copy; {self.words(2, 9)}</p>', f'&copy; {self.words(1, 3)} &middot; {self.prose()}', self.links())}</footer>")
        inner = "".join(parts)
        if self.chance(0.2):
            inner = f"<div{self.pick('', ' class=wrap', ' id=page')}>{inner}</div>"
        return f"<html><body>{inner}</body></html>"


def labelled_pages(n: int = 500, seed: int = 3) -> tuple[list[Page], list[list[int]]]:
    """Pages of the generator with a label for each node: part of the article or not."""
    draw, pages, labels = _Layouts(seed), [], []
    for _ in range(n):
        source = draw.page()
        marks: list[int] = [0]
        page = parse(source)
        for m in _TOKEN.finditer(source):
            tag = (m[2] or "").lower()
            if tag == "html":
                marks[0] = int("data-y" in m[3])
            elif tag and not m[1] and tag not in INLINE and tag not in VOID and tag not in RAW and tag != "head":
                marks.append(int("data-y" in m[3]))
        pages.append(page)
        labels.append(marks)
    return pages, labels


_model: tuple[np.ndarray, np.ndarray] | None = None


def model() -> tuple[np.ndarray, np.ndarray]:
    """The weights, trained once for each process that asks."""
    global _model
    if _model is None:
        _model = fit(*labelled_pages())
    return _model


def extract(sources: list[str], weights: tuple[np.ndarray, np.ndarray]) -> list[str]:
    """The main text of each page: the pieces of all elements whose marginal is at least one half."""
    pages = [parse(s) for s in sources]
    forest = Forest(pages)
    keep = (forest.marginals(*weights)[0] >= 0.5).tolist()
    return ["\n".join(piece for node, piece in p.pieces if keep[f + node]) for p, f in zip(pages, forest.first.tolist(), strict=False)]


TEXT = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("text", pa.string()), ("n_chars", pa.int64())])


def main_text(pages: DataFrame) -> DataFrame:
    """``page_id, url, text, n_chars`` for each row of ``pages`` (``page_id, url, html``; other columns are ignored).

    A null or empty html gives an empty text; whole pages are read, whatever their length; rows are
    independent, so repeats and order do not matter; an empty table gives no rows.
    """
    weights = pages.sparkSession.sparkContext.broadcast(model())  # a few KB, fixed

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in passes(batch, "html", 1 << 20):
                texts = extract([x or "" for x in part.column("html").to_pylist()], weights.value)
                yield pa.RecordBatch.from_arrays([part.column("page_id").cast(pa.int64()), part.column("url").cast(pa.string()), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], schema=TEXT)

    return pages.select("page_id", "url", "html").mapInArrow(lean(run), "page_id long, url string, text string, n_chars long")
