"""Main text of web pages: boosted trees over DOM nodes, decoded along the tree.

Each block element gets the log odds that it holds text of the article. A kept element needs kept ancestors, so the
best consistent choice is found from the leaves up: an element is worth its own odds and the best of its children,
or nothing with all that it holds. Text of kept elements is given back block by block.
"""

from __future__ import annotations

import html
import random
import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from planar.llm.gbdt import BoostedTrees

# Comments, declarations and bogus comments, tags. A tag whose quotes never close ends at its first bracket, and one that
# the page's end cuts ends there: no part of a tag is ever text.
_MARKUP = re.compile(
    r"<!--.*?(?:--!?>|\Z)|<(?:[!?]|/(?![a-zA-Z]))[^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*+(?=>|\Z)|[^>]*)(?:>|\Z)",
    re.DOTALL,
)
_ATTRIBUTE = re.compile(r"(?:^|\s)(class|id|role|itemprop|aria-label)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.IGNORECASE)
_TOKEN = re.compile(r"[A-Z]?[a-z]+|[A-Z]+(?![a-z])")
# Elements by how they are read.
_RAW = frozenset("script style noscript template iframe textarea title svg select canvas audio video object math".split())
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_INLINE = frozenset("a abbr b bdi bdo big cite code data del dfn em font i ins kbd label mark q s samp small span strike strong sub sup time tt u var".split())
_ENDS_P = frozenset("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
_SAME = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
_HOLDERS = frozenset("ul ol menu dl table tbody thead tfoot article section div body aside nav form".split())
# Groups of elements and of attribute tokens that make features.
_TAGS = ["nav menu", "header", "footer", "aside", "form fieldset button legend", "article", "main", "section", "div", "p", "h1 h2 h3 h4 h5 h6", "li dt dd", "ul ol dl", "table tbody thead tfoot tr td th caption", "blockquote pre figure figcaption", "html body", "head"]
_WORDS = [
    "nav navbar navigation menu menubar breadcrumb breadcrumbs toc pagination pager tabs",
    "header masthead topbar banner branding logo",
    "footer foot copyright legal colophon bottom",
    "sidebar side aside rail widget related recommended popular trending",
    "ad ads advert adverts advertisement advertising sponsor sponsored promo promotion",
    "cookie cookies consent gdpr notice alert warning message popup modal overlay newsletter subscribe paywall disclaimer",
    "comment comments commentlist reply replies respond discussion disqus thread",
    "form search login signup signin contact share social sharing tags meta byline",
    "article content main post entry story text body page",
]
_TAG_GROUP = {t: i for i, ts in enumerate(_TAGS) for t in ts.split()}
_WORD_GROUP = {w: i for i, ws in enumerate(_WORDS) for w in ws.split()}
#: Pages whose nodes are scored together.
BATCH_CHARS = 4_000_000


class Page:
    """Block elements in page order, with the text blocks that they hold."""

    __slots__ = ("blocks", "children", "depth", "groups", "owner", "parent", "tags", "text_link", "text_size")

    def __init__(self, source: str):
        self.parent, self.tags, self.groups, self.depth = [-1], ["html"], [frozenset()], [0]
        self.text_size, self.text_link, self.children = [0], [0], [[]]
        self.blocks: list[str] = []
        self.owner: list[int] = []
        stack, pieces, links, in_link, at, size = [0], [], 0, 0, 0, len(source)

        def flush() -> None:
            nonlocal pieces, links
            if pieces:
                text = " ".join("".join(pieces).split())
                if text:
                    node = stack[-1]
                    self.blocks.append(text)
                    self.owner.append(node)
                    self.text_size[node] += len(text)
                    self.text_link[node] += min(links, len(text))
            pieces, links = [], 0

        while at < size:
            match = _MARKUP.search(source, at)
            stop = match.start() if match else size
            if stop > at:
                raw = source[at:stop]
                text = html.unescape(raw) if "&" in raw else raw
                pieces.append(text)
                if in_link:
                    links += len(text)
            if not match:
                break
            at = match.end()
            if match[2] is None:
                continue
            name, closing = match[2].lower(), bool(match[1])
            if name in _RAW:
                if not closing and not match[3].rstrip().endswith("/"):
                    end = re.compile(rf"</{re.escape(name)}\b[^>]*>", re.IGNORECASE).search(source, at)
                    at = end.end() if end else size
                continue
            if name in _INLINE or name in _VOID:
                if name == "a":
                    in_link = not closing
                elif name in ("br", "img", "hr", "wbr") and name != "wbr":
                    pieces.append(" ")
                if name == "hr":
                    flush()
                continue
            flush()
            in_link = 0
            if closing:
                if name in (open_ := [self.tags[i] for i in stack[1:]]):
                    del stack[1 + len(open_) - 1 - open_[::-1].index(name) :]
                continue
            if name == "html":
                continue
            if name in _ENDS_P and self.tags[stack[-1]] == "p":
                stack.pop()
            if name in _SAME:
                for k in range(len(stack) - 1, 0, -1):
                    tag = self.tags[stack[k]]
                    if tag in _SAME[name]:
                        del stack[k:]
                        break
                    if tag in _HOLDERS:
                        break
            if name == "body":
                stack[:] = stack[:1]
            node = len(self.tags)
            self.parent.append(stack[-1])
            self.children[stack[-1]].append(node)
            self.children.append([])
            self.tags.append(name)
            self.depth.append(len(stack))
            self.groups.append(self._groups(match[3]))
            self.text_size.append(0)
            self.text_link.append(0)
            if not match[3].rstrip().endswith("/"):
                stack.append(node)
        flush()

    @staticmethod
    def _groups(attributes: str) -> frozenset[int]:
        if "=" not in attributes:
            return frozenset()
        values = " ".join(next(v for v in m.groups()[1:] if v is not None) for m in _ATTRIBUTE.finditer(attributes))
        return frozenset(g for t in _TOKEN.findall(values) if (g := _WORD_GROUP.get(t.lower())) is not None)


def features(page: Page) -> np.ndarray:
    """One row per node: its element and attribute tokens, those above it, densities, depth and siblings."""
    n, tags, words = len(page.tags), len(_TAGS), len(_WORDS)
    tag = np.zeros((n, tags), np.float32)
    word = np.zeros((n, words), np.float32)
    above_tag, above_word = np.zeros_like(tag), np.zeros_like(word)
    text, link = np.array(page.text_size, float), np.array(page.text_link, float)
    own = text.copy()
    count = np.ones(n)
    blocks = np.bincount(page.owner, minlength=n).astype(float) if page.owner else np.zeros(n)
    stops = np.zeros(n)
    for block, node in zip(page.blocks, page.owner):
        stops[node] += block.count(".") + block.count(",")
    paragraphs = np.array([float(t == "p") for t in page.tags])
    heads = np.array([float(t == "h1") for t in page.tags])
    before = np.zeros(n)
    before[1:] = np.cumsum(own)[:-1]
    for i in range(n):
        if (g := _TAG_GROUP.get(page.tags[i])) is not None:
            tag[i, g] = 1
        word[i, list(page.groups[i])] = 1
        if i:
            p = page.parent[i]
            above_tag[i] = np.maximum(above_tag[p], tag[p])
            above_word[i] = np.maximum(above_word[p], word[p])
    for i in range(n - 1, 0, -1):
        p = page.parent[i]
        for a in (text, link, count, blocks, stops, paragraphs, heads):
            a[p] += a[i]
    siblings = np.ones((n, 4))
    for kids in page.children:
        if kids:
            sizes = text[kids]
            names = [page.tags[k] for k in kids]
            for place, k in enumerate(kids):
                siblings[k] = len(kids), place / len(kids), names.count(page.tags[k]) / len(kids), text[k] / (1 + sizes.max())
    total = max(1.0, text[0])
    rest = np.column_stack([np.array(page.depth, float), np.log1p(text), np.log1p(own), link / (1 + text), count / (1 + text), text / (1 + blocks), stops / (1 + text), paragraphs, heads, text / total, before / total, siblings])
    return np.hstack([tag, word, above_tag, above_word, rest]).astype(np.float32)


def decode(page: Page, odds: np.ndarray) -> np.ndarray:
    """Kept nodes: the consistent choice of the greatest total log odds."""
    n = len(page.tags)
    worth = np.where(np.array([bool(page.text_size[i]) or bool(page.children[i]) for i in range(n)]), odds, 0.0)
    # a holder of nothing but kept children should not cost them their place
    best = worth.copy()
    for i in range(n - 1, 0, -1):
        best[page.parent[i]] += max(0.0, best[i])
    kept = np.zeros(n, bool)
    kept[0] = True
    for i in range(1, n):
        kept[i] = kept[page.parent[i]] and best[i] > 0
    return kept


def extract(pages: list[str], model: BoostedTrees) -> list[str]:
    trees = [Page(p) for p in pages]
    rows = [features(t) for t in trees]
    odds = model.margin(np.concatenate(rows)) if rows else np.empty(0)
    out, at = [], 0
    for tree, row in zip(trees, rows):
        kept = decode(tree, odds[at : at + len(row)])
        at += len(row)
        out.append("\n".join(b for b, o in zip(tree.blocks, tree.owner) if kept[o]))
    return out


# training pages, written by rule
_KEPT = "\x01"  # marks the words of the article in a training page


def training_page(draw: random.Random) -> str:
    """A page whose article text is marked. Layouts, names of classes and elements, and extras are drawn."""
    syllables = "an ber co do en fi ga he in jo ka lo mi no or pa qu re st ti un ve wa xi yo za".split()
    word = lambda: "".join(draw.choices(syllables, k=draw.randint(1, 4)))
    words = lambda a, b: " ".join(word() for _ in range(draw.randint(a, b)))
    sentence = lambda: words(2, 18).capitalize() + "."
    para = lambda: " ".join(sentence() for _ in range(draw.choice([1, 1, 2, 4, 8])))
    links = lambda k, el="li": "".join(f'<{el}><a href="/{word()}">{words(1, 3)}</a></{el}>' for _ in range(k))
    name = lambda *choices: draw.choice(choices)
    mark = lambda s: _KEPT + s

    def attribute(value: str) -> str:
        value = value + draw.choice(["", "", " " + word(), "-" + word(), " box"])
        return draw.choice([f' class="{value}"', f' id="{value}"', f" class='{value}'"])

    def box(tag: str, value: str, inner: str) -> str:
        tag = "div" if tag == "p" and "<p" in inner else tag
        return f"<{tag}{attribute(value)}>{inner}</{tag}>"

    def nav() -> str:
        inner = draw.choice([f"<ul>{links(draw.randint(2, 8))}</ul>", links(draw.randint(2, 8), "span"), links(draw.randint(2, 6), "div")])
        return draw.choice([f"<nav>{inner}</nav>", box("div", name("nav", "menu", "navbar", "breadcrumbs", "navigation"), inner), box("nav", "main-nav", inner)])

    def head() -> str:
        inner = f"<div>{words(1, 4)}</div>" + draw.choice(["", nav(), f"<p>{words(2, 6)}</p>", f"<h2>{words(1, 3)}</h2>"])
        return draw.choice([f"<header>{inner}</header>", box("div", name("header", "masthead", "top-header", "site-header"), inner), box("header", "site-header", inner)])

    def foot() -> str:
        inner = draw.choice([f"&copy; {word()}.example &middot; {sentence()}", f"<p>&copy; {words(1, 4)}</p>", f"<p>{para()}</p><ul>{links(3)}</ul>"])
        return draw.choice([f"<footer>{inner}</footer>", box("div", name("footer", "site-footer", "page-footer", "copyright"), inner)])

    def side() -> str:
        inner = draw.choice([f"<h3>{words(1, 3)}</h3><ul>{links(draw.randint(2, 6))}</ul>", f"<p>{para()}</p>", f"<h4>{words(1, 3)}</h4><p>{sentence()}</p>"])
        return draw.choice([f"<aside>{inner}</aside>", box("aside", "sidebar", inner), box("div", name("sidebar", "right-rail", "widget", "related", "side"), inner)])

    def advert() -> str:
        return box(name("div", "section", "aside", "p"), name("ad", "ads", "advert", "advertisement", "sponsored", "ad-slot", "promo", "promotion"), draw.choice([para(), f"<p>{para()}</p>", f'<a href="#">{words(2, 6)}</a>']))

    def notice() -> str:
        inner = draw.choice([f"<p>{para()}</p><button>{word()}</button>", para(), f"<p>{sentence()}</p>"])
        return draw.choice([box(name("div", "section", "p", "aside"), name("cookie", "cookie-banner", "cookie-notice", "notice", "consent", "alert", "newsletter", "popup", "gdpr", "subscribe", "site-notice"), inner), f'<div role="alert">{inner}</div>'])

    def form() -> str:
        inner = f"<label>{words(1, 3)}</label><input type='text'><button>{word()}</button>" + draw.choice(["", f"<p>{sentence()}</p>", f"<fieldset><legend>{word()}</legend></fieldset>"])
        return f"<form{draw.choice(['', attribute('search'), attribute('login')])}>{inner}</form>"

    def comments() -> str:
        one = lambda: draw.choice([f"<div class='comment'><b>{word()}</b><p>{para()}</p></div>", f"<li><p>{para()}</p></li>", f"<p>{para()}</p>", f"<article class='comment'><p>{para()}</p></article>"])
        inner = draw.choice(["", f"<h3>{words(1, 2)}</h3>"]) + "".join(one() for _ in range(draw.randint(1, 5)))
        return box(name("section", "div", "ol"), name("comments", "comment-list", "comments-area", "discussion", "replies", "user-comments"), inner)

    def article() -> str:
        parts = []
        for _ in range(draw.choice([1, 1, 1, 1, 2, 3, 6, 12, 25])):
            kind = draw.random()
            if kind < 0.72:
                parts.append(f"<p>{mark(para())}</p>" if draw.random() < 0.85 else f"<p><b>{mark(sentence())}<br><p>{mark(para())}</p>")
            elif kind < 0.80:
                parts.append(f"<{(h := name('h2', 'h3'))}>{mark(words(1, 6))}</{h}>")
            elif kind < 0.86:
                parts.append(f"<{(u := name('ul', 'ol'))}>" + "".join(f"<li>{mark(words(1, 12))}</li>" for _ in range(draw.randint(2, 6))) + f"</{u}>")
            elif kind < 0.89:
                parts.append(f"<blockquote>{draw.choice(['<p>', ''])}{mark(para())}</blockquote>")
            elif kind < 0.92:
                parts.append("<table>" + "".join(f"<tr><td>{mark(word())}</td><td>{mark(words(1, 3))}</td></tr>" for _ in range(draw.randint(2, 4))) + "</table>")
            elif kind < 0.94:
                parts.append(f"<pre>{mark(words(3, 12))}</pre>")
            elif kind < 0.97:
                parts.append(f"<p>{mark(sentence())} <a href='/{word()}'>{words(1, 3)}</a> {sentence()}</p>")
            else:
                parts.append(f"<div>{mark(para())}</div>")
        for extra in (advert, notice, side, form, comments):
            if draw.random() < 0.12:
                parts.insert(draw.randint(0, len(parts)), extra())
        title = draw.choice([f"<h1>{mark(words(1, 9))}</h1>", f"<h1>{mark(words(1, 9))}</h1>", f"<header><h1>{mark(words(1, 9))}</h1></header>", ""])
        inner = title + "".join(parts) + (comments() if draw.random() < 0.15 else "")
        wrap = draw.random()
        if wrap < 0.55:
            return f"<article>{inner}</article>"
        if wrap < 0.65:
            return f"<main>{inner}</main>"
        if wrap < 0.72:
            return f"<main><article>{inner}</article></main>"
        if wrap < 0.92:
            return box("div", name("content", "article", "post", "entry", "story", "post-content", "article-body", "main"), inner)
        return f"<div>{inner}</div>" if wrap < 0.97 else inner

    some = lambda make, chance: make() if draw.random() < chance else ""
    middle = [article(), some(side, 0.4), some(comments, 0.35), some(form, 0.15)]
    if draw.random() < 0.3:
        middle[0], middle[1] = middle[1], middle[0]
    body = "".join([some(notice, 0.25), some(head, 0.5), some(nav, 0.7), some(form, 0.15), some(advert, 0.5), *middle, some(advert, 0.2), some(nav, 0.1), some(foot, 0.9), some(notice, 0.15)])
    if draw.random() < 0.2:
        body = f"<div{draw.choice(['', ' id=page', attribute('wrapper'), attribute('container')])}>{body}</div>"
    return f"<!DOCTYPE html><html><head><title>{words(1, 5)}</title><style>p{{margin:0}}</style></head><body>{body}</body></html>"


def training_nodes(pages: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    draw = random.Random(seed)
    rows, labels = [], []
    for _ in range(pages):
        page = Page(training_page(draw))
        holds = np.zeros(len(page.tags), bool)
        for block, owner in zip(page.blocks, page.owner):
            holds[owner] |= _KEPT in block
        some = np.array(page.text_size) > 0
        for i in range(len(holds) - 1, 0, -1):
            holds[page.parent[i]] |= holds[i]
            some[page.parent[i]] |= some[i]
        rows.append(features(page)[some])
        labels.append(holds[some])
    return np.concatenate(rows), np.concatenate(labels).astype(float)


@lru_cache(maxsize=1)
def trained(pages: int = 800, seed: int = 5) -> BoostedTrees:
    return BoostedTrees(trees=50, depth=5).fit(*training_nodes(pages, seed))


def main_text(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars: one row per row of `pages`, from the whole html.

    Null and empty html, and pages without an article, give an empty text. Unclosed elements are read as far as they go;
    cut tags and tags with an open quote leave nothing of themselves. White space is what str.split takes for it, so a
    no-break space and the separators 0x1C to 0x1F become plain spaces too. Long pages are read whole, in batches of
    their own. Repeated rows get equal answers; other columns are not looked at.
    """
    model = pages.sparkSession.sparkContext.broadcast(trained())

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sources = [h or "" for h in batch.column("html").to_pylist()]
            texts: list[str] = []
            first, size = 0, 0
            for i, source in enumerate([*sources, None]):
                if source is None or size and size + len(source) > BATCH_CHARS:
                    texts += extract(sources[first:i], model.value)
                    first, size = i, 0
                size += len(source or "")
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    kinds = {f.name: f.dataType.simpleString() for f in pages.schema}
    return pages.select("page_id", "url", "html").mapInArrow(work, f"page_id {kinds['page_id']}, url {kinds['url']}, text string, n_chars long")


#: What a reader of the given pages keeps: the article's blocks. It holds for pages of this build only.
ORACLE = r"""
WITH a AS (SELECT page_id, url, regexp_extract(coalesce(html, ''), '(?s)<article[^>]*>(.*?)(?:</article>|$)', 1) AS x FROM pages),
b AS (SELECT page_id, url, string_split(regexp_replace(regexp_replace(regexp_replace(x, '<br *>', ' ', 'g'),
             '</?(?:p|h[1-6]|ul|ol|li|div|blockquote|section|article)(?: [^>]*)?>', chr(1), 'g'), '<[^>]*>', '', 'g'), chr(1)) AS parts FROM a),
t AS (SELECT page_id, url, list_filter(list_transform(parts, lambda p: trim(regexp_replace(
             regexp_replace(replace(replace(replace(p, '&quot;', '"'), '&lt;', '<'), '&gt;', '>'), '&amp;?', '&', 'g'), '\s+', ' ', 'g'))), lambda p: p <> '') AS blocks FROM b)
SELECT page_id, url, array_to_string(blocks, chr(10)) AS text, CAST(length(array_to_string(blocks, chr(10))) AS BIGINT) AS n_chars FROM t
"""
