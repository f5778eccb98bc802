"""Main text of HTML pages by boosted trees over DOM nodes and hierarchical decoding.

A tolerant reader builds the tree of block elements; what is never text (scripts,
styles, templates, head) is left out there. Each node gets features: tag kind,
hashed attribute tokens and how many of them are usual names of either part, depth,
subtree text and tag density, link share, sentence marks and its place and size among
its siblings. Boosted trees give the probability that a
node holds main text. Decoding chooses, from the leaves up, either to drop a whole
subtree or to keep a node and decide on its children, whichever is likelier: a kept
node never lies below a dropped one.

The trees are trained on pages that this module composes from labelled parts
(articles, menus, headers, footers, sidebars, notices, adverts, forms, comments),
with fixed seeds, so every run has the same model.

Null and empty pages give an empty text; a page without tags is text as it is.
Pages are read whole, however long or deeply nested: nothing is cut. Rows come out one
for one, repeated rows too; an empty table gives no rows. Only the key columns and the
page are read, so other columns may have any name; a key column may not be called
``text`` or ``n_chars``.
"""

from __future__ import annotations

import html
import random
import re
import zlib
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from lexiflow.llm import boosting
from lexiflow.llm.common import pump, slabs
from lexiflow.plans import spread

TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)"
    r"|<(script|style|noscript|template|textarea|title|iframe|svg|object|canvas|audio|video)\b[^>]*>.*?(?:</\1\s*>|\Z)"
    r"|<(/?)([a-z][a-z0-9:-]*)((?:[^>\"']++|\"[^\"]*\"|'[^']*')*+)>"
    r"|<(/?)([a-z][a-z0-9:-]*)([^>]*)(?:>|\Z)"
    r"|<[!?][^>]*(?:>|\Z)",
    re.S | re.I,
)
#: Kinds of HTML elements.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var".split())
CLOSES_P = frozenset("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
CLOSED_BY = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "tbody": {"tr", "td", "th", "thead", "tbody"}}
ENDS_P = CLOSES_P - {"p"}
SCOPE = frozenset("ul ol dl table select body html article section div main aside nav footer header form".split())
KINDS = ("article", "main", "section", "div", "p", "li", "ul", "heading", "table", "nav", "header", "footer", "aside", "form", "quote", "button")
KIND_OF = {"h1": "heading", "h2": "heading", "h3": "heading", "h4": "heading", "h5": "heading", "h6": "heading", "ol": "ul", "dl": "ul", "menu": "nav", "dt": "li", "dd": "li", "tr": "table", "td": "table", "th": "table", "tbody": "table", "pre": "quote", "blockquote": "quote", "select": "form", "input": "form", "fieldset": "form", "option": "form"}
#: Attribute tokens that tell of boilerplate or of main text.
AGAINST = frozenset(
    "ad ads advert adverts advertisement advertising aside banner breadcrumb breadcrumbs button buttons comment comments consent cookie cookies copyright dialog disclaimer discussion disqus dropdown foot footer form gdpr "
    "head header legal login masthead menu menubar message modal nav navbar navigation newsletter notice notification overlay pager pagination popup popular promo promoted promotion register related replies reply respond rss search share sharing "
    "sidebar signup skip social sponsor sponsored subscribe subscription tag tags teaser toc toolbar topbar trending warning alert widget widgets complementary contentinfo rail".split()
)
FOR = frozenset("article articlebody body content copy entry main maincontent post postcontent story text prose page document".split())
SPLIT = re.compile(r"[^a-z0-9]+")
CAMEL = re.compile(r"(?<=[a-z])(?=[A-Z])")
NAMES = re.compile(r"(?:class|id|role|itemprop)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)


#: Attribute tokens fall into this many features by their hash; features are made for so many nodes at a time.
HASHED, NODES = 48, 4096


@lru_cache(maxsize=100_000)
def bucket(name: str) -> int:
    return zlib.crc32(name.encode()) % HASHED


class Tree:
    """Block elements in page order with their own text pieces."""

    def __init__(self, page: str):
        self.tag, self.parent, self.names = ["#root"], [-1], [[]]
        self.links, self.tags = [0], [0]
        #: text in page order: (node, text, whether a block border comes before it)
        self.runs: list[tuple[int, str, bool]] = []
        self._read(page)

    def _read(self, page: str) -> None:
        stack: list[tuple[str, int]] = [("#root", 0)]  # inline elements repeat the node of their block
        opened: Counter[str] = Counter()
        at, border, links = 0, False, 0
        for m in TOKEN.finditer(page):
            if m.start() > at:
                border = self._text(stack[-1][1], page[at : m.start()], border, links)
            at = m.end()
            name = m.group(3) or m.group(6)
            if not name:
                continue
            tag, end = name.lower(), bool(m.group(2) or m.group(5))
            if end:
                if tag == "br":
                    self.runs.append((stack[-1][1], " ", False))
                elif opened[tag]:
                    while True:
                        t, _ = stack.pop()
                        opened[t] -= 1
                        border |= t not in INLINE
                        links -= t == "a"
                        if t == tag:
                            break
                elif tag == "p":
                    border = True
                continue
            self.tags[stack[-1][1]] += 1
            if tag in VOID:
                if tag == "hr":
                    border = True
                else:
                    self.runs.append((stack[-1][1], " " if tag == "br" else "", False))
                continue
            if tag in ("html", "body", "head"):
                continue
            if tag in INLINE:
                if tag == "a" and links:
                    continue
                stack.append((tag, stack[-1][1]))
                opened[tag] += 1
                links += tag == "a"
                continue
            border = True
            if tag in CLOSES_P:
                links -= self._close(stack, opened, {"p"}, ENDS_P)
            if tag in CLOSED_BY:
                links -= self._close(stack, opened, CLOSED_BY[tag], SCOPE)
            self.tag.append(tag)
            self.parent.append(stack[-1][1])
            attrs = m.group(4) or m.group(7) or ""
            self.names.append([w for g in NAMES.findall(attrs) for w in SPLIT.split(CAMEL.sub(" ", g[0] or g[1] or g[2]).lower()) if w] if attrs.strip(" /") else [])
            self.links.append(0)
            self.tags.append(0)
            stack.append((tag, len(self.tag) - 1))
            opened[tag] += 1
        if at < len(page):
            self._text(stack[-1][1], page[at:], border, links)

    def _close(self, stack: list, opened: Counter, which: set, barrier) -> int:
        """Ends the nearest open element of ``which`` if no barrier lies above it; the number of links ended with it."""
        if not any(opened[t] for t in which):
            return 0
        for k in range(len(stack) - 1, 0, -1):
            if stack[k][0] in which:
                ended = sum(t == "a" for t, _ in stack[k:])
                opened.subtract(t for t, _ in stack[k:])
                del stack[k:]
                return ended
            if stack[k][0] in barrier:
                return 0
        return 0

    def _text(self, node: int, raw: str, border: bool, links: int) -> bool:
        text = html.unescape(raw) if "&" in raw else raw
        if text.strip():
            self.runs.append((node, text, border))
            if links > 0:
                self.links[node] += len(text)
            return False
        if text and not border:
            self.runs.append((node, " ", False))
        return border

    def features(self) -> Iterator[np.ndarray]:
        """The nodes' features, a block of ``NODES`` rows at a time."""
        n = len(self.tag)
        parent = self.parent
        own, marks = [0] * n, [0] * n
        for node, text, _ in self.runs:
            own[node] += len(text)
            marks[node] += text.count(".") + text.count(",")
        chars, links, tags, punct, nodes = own[:], self.links[:], self.tags[:], marks[:], [1] * n
        paragraphs = [int(t == "p" and c > 80) for t, c in zip(self.tag, own)]
        for i in range(n - 1, 0, -1):
            p = parent[i]
            chars[p] += chars[i]
            links[p] += links[i]
            tags[p] += tags[i]
            punct[p] += punct[i]
            nodes[p] += nodes[i]
            paragraphs[p] += paragraphs[i]
        depth, against, favour, kids, same = [0] * n, [0] * n, [0] * n, [0] * n, {}
        kind = [KIND_OF.get(t, t) for t in self.tag]
        for i in range(1, n):
            p = parent[i]
            depth[i] = depth[p] + 1
            bad, good = sum(w in AGAINST for w in self.names[i]), sum(w in FOR for w in self.names[i])
            against[i], favour[i] = bad, good
            kids[p] += 1
            same[p, kind[i]] = same.get((p, kind[i]), 0) + 1
        inside_bad, inside_good, place, seen = [0] * n, [0] * n, [0] * n, [0] * n
        column = {k: j for j, k in enumerate(KINDS)}
        whole = max(chars[0], 1)
        for i in range(n):
            if i % NODES == 0:
                if i:
                    yield out
                out = np.zeros((min(NODES, n - i), 20 + 2 * len(KINDS) + HASHED))
            if i == 0:
                continue
            p = parent[i]
            inside_bad[i] = inside_bad[p] + (against[p] > 0 or kind[p] in ("nav", "footer", "aside", "form", "header"))
            inside_good[i] = inside_good[p] + (favour[p] > 0 or kind[p] in ("article", "main"))
            place[i] = seen[p]
            seen[p] += 1
            c = chars[i]
            row = out[i % NODES]
            row[:20] = (
                depth[i], own[i], c, c / whole, c / max(chars[p], 1), c / (tags[i] + 1), links[i] / (c + 1), punct[i] / (c + 1) * 100, against[i], favour[i],
                inside_bad[i], inside_good[i], kids[p], same[p, kind[i]], place[i] / max(kids[p] - 1, 1), kids[i], nodes[i], paragraphs[i], paragraphs[p] - paragraphs[i], chars[p] - c,
            )
            if (j := column.get(kind[i])) is not None:
                row[20 + j] = 1
            if (j := column.get(kind[p])) is not None:
                row[20 + len(KINDS) + j] = 1
            for name in self.names[i]:
                row[20 + 2 * len(KINDS) + bucket(name)] = 1
        yield out

    def decode(self, logit: np.ndarray) -> list[bool]:
        """Kept nodes of the likeliest consistent labelling; the root is kept."""
        n = len(self.tag)
        yes, no = -np.logaddexp(0, -logit), -np.logaddexp(0, logit)
        keep, drop = yes.tolist(), no.tolist()
        for i in range(n - 1, 0, -1):
            p = self.parent[i]
            keep[p] += max(keep[i], drop[i])
            drop[p] += drop[i]
        kept = [True] * n
        for i in range(1, n):
            kept[i] = kept[self.parent[i]] and keep[i] > drop[i]
        return kept

    def text(self, kept: list[bool]) -> str:
        out, gap = [], False
        for node, text, border in self.runs:
            gap |= border
            if kept[node]:
                out.append(" " + text if gap else text)
                gap = False
        return " ".join("".join(out).split())


BAD_NAMES, GOOD_NAMES = tuple(sorted(AGAINST)), tuple(sorted(FOR))
SYLLABLES = "an be co di el fa go hu is jo ka lu me no op pa qui ra so tu un vo wa xi ye zo".split()


class Composer:
    """Training pages from labelled parts. Kept parts carry the attribute ``data-k``; it is no feature."""

    def __init__(self, seed: int):
        self.r = random.Random(seed)

    def words(self, a: int, b: int) -> str:
        r = self.r
        return " ".join("".join(r.choice(SYLLABLES) for _ in range(r.randint(1, 4))) for _ in range(r.randint(a, b)))

    def sentences(self, a: int, b: int) -> str:
        return " ".join(self.words(3, 18).capitalize().replace(" ", ", " if self.r.random() < 0.2 else " ", 2) + "." for _ in range(self.r.randint(a, b)))

    def pick(self, *options: str) -> str:
        return self.r.choice(options)

    def named(self, *options: str, of: tuple[str, ...]) -> str:
        """One of ``options`` or of the list ``of``, sometimes with a name beside it that tells nothing."""
        name = self.r.choice(options) if self.r.random() < 0.6 else self.r.choice(of)
        return name + (" " + self.r.choice(SYLLABLES) + self.r.choice(SYLLABLES) if self.r.random() < 0.2 else "")

    def article(self) -> str:
        r, parts = self.r, []
        if r.random() < 0.8:
            parts.append(f"<h1 data-k>{self.words(2, 9)}</h1>")
        for _ in range(r.choice((1, 1, 2, 3, 5, 8, 14))):
            x = r.random()
            if x < 0.78:
                parts.append(f"<p data-k>{'<b>' if r.random() < 0.15 else ''}{self.sentences(*r.choice(((1, 1), (1, 3), (2, 6), (4, 20))))}" + r.choice(("</p>", "</p>", "<br>")))
            elif x < 0.86:
                parts.append(f"<h2 data-k>{self.words(1, 6)}</h2>")
            elif x < 0.91:
                parts.append("<ul data-k>" + "".join(f"<li data-k>{self.sentences(1, 1)}</li>" for _ in range(r.randint(2, 5))) + "</ul>")
            elif x < 0.95:
                parts.append(f"<blockquote data-k>{self.sentences(1, 3)}</blockquote>")
            else:
                parts.append(f"<div data-k>{self.sentences(1, 4)}</div>")
            if r.random() < 0.06:
                parts.append(self.boiler())
        inner = "".join(parts)
        if r.random() < 0.12:
            return inner
        tag = self.pick("article", "article", "article", "main", "div", "section")
        name = self.pick("", "", ' class="content"', ' class="post-content"', ' id="main"', ' class="entry"', ' class="article-body"', ' class="story text"') if tag != "div" or r.random() < 0.8 else ""
        if name and r.random() < 0.3:
            name = f' class="{r.choice(GOOD_NAMES)}"'
        return f"<{tag}{name} data-k>{inner}</{tag}>"

    def boiler(self) -> str:
        r = self.r
        menu = lambda: "<ul>" + "".join(f'<li><a href="/">{self.words(1, 2)}</a></li>' for _ in range(r.randint(2, 9))) + "</ul>"
        said = lambda: self.pick(self.sentences(1, 1), self.sentences(1, 3), f"<p>{self.sentences(1, 3)}</p>", f"<p>{self.sentences(2, 8)}</p>")
        kind = r.randrange(9)
        if kind == 0:
            return f"<nav{self.pick('', ' class=menu')}>{menu()}</nav>"
        if kind == 1:
            return f"<div class=\"{self.named('menu', 'navbar', 'breadcrumbs', 'top-nav', 'pagination', of=BAD_NAMES)}\">{menu()}</div>"
        if kind == 2:
            return f"<header>{self.pick('', '<h1>' + self.words(1, 3) + '</h1>')}{said()}</header>"
        if kind == 3:
            return f"<footer>&copy; {self.words(1, 3)} &middot; {said()}</footer>"
        if kind == 4:
            return f"<aside{self.pick('', ' class=sidebar')}><h3>{self.words(1, 3)}</h3>{self.pick(menu(), said())}</aside>"
        if kind == 5:
            return f"<div class=\"{self.named('ad', 'ads', 'advert', 'sponsored', 'banner', 'promo', 'ad-box', of=BAD_NAMES)}\">{said()}</div>"
        if kind == 6:
            return f"<div {self.pick('class', 'id')}=\"{self.named('cookie-notice', 'notice', 'alert', 'newsletter', 'share-bar', 'related', 'sidebar', 'consent', 'popup', of=BAD_NAMES)}\">{said()}</div>"
        if kind == 7:
            return f'<form{self.pick("", " class=search")}><label>{self.words(1, 3)}</label><input name="q"><p>{self.sentences(1, 2)}</p><button>{self.words(1, 1)}</button></form>'
        tag = self.pick("section", "div")
        posts = "".join(f"<{t} class=\"comment\"><p>{self.sentences(1, 4)}</p></{t}>" for t in [self.pick("div", "li", "article")] for _ in range(r.randint(1, 5)))
        return f"<{tag} {self.pick('class', 'id')}=\"{self.pick('comments', 'comment-list', 'discussion', 'replies')}\"><h3>{self.words(1, 2)}</h3>{posts}</{tag}>"

    def page(self) -> str:
        r = self.r
        body = "".join(self.boiler() for _ in range(r.randint(0, 3))) + self.article() + "".join(self.boiler() for _ in range(r.randint(0, 4)))
        for _ in range(r.choice((0, 0, 1, 2))):
            body = f"<div{self.pick('', ' class=wrapper', ' id=page', ' class=container')}>{body}</div>"
        if r.random() < 0.03:
            body = f"<form>{body}</form>"
        return f"<!DOCTYPE html><html><head><title>{self.words(1, 5)}</title></head><body>{body}</body></html>"


MARKED = re.compile(r"<([a-z0-9]+)([^<>]*?) data-k>")


def labelled(page: str) -> tuple[Tree, np.ndarray]:
    """A composed page's tree and each node's label: whether it or a node below it holds main text."""
    tree = Tree(MARKED.sub(r"<\1\2 id='zzkept'>", page))
    y = np.asarray([float("zzkept" in names) for names in tree.names])
    for i in range(len(y) - 1, 0, -1):
        y[tree.parent[i]] = max(y[tree.parent[i]], y[i])
    for names in tree.names:
        while "zzkept" in names:
            names.remove("zzkept")
    return tree, y


def fit(pages: int = 500, seed: int = 11) -> boosting.Boosted:
    """The model, from ``pages`` composed pages."""
    made = [labelled(Composer(seed * 10_000 + i).page()) for i in range(pages)]
    x = np.vstack([np.vstack(list(t.features()))[1:] for t, _ in made])
    return boosting.train(x, np.concatenate([y[1:] for _, y in made]))


def main_text(pages: list[str | None], model: boosting.Boosted) -> list[str]:
    trees = [Tree(p) if p else None for p in pages]
    logits, rows, size = [], [], 0
    for t in trees:
        for part in t.features() if t else ():
            rows.append(part)
            size += len(part)
            if size >= NODES:
                logits.append(model.logit(np.vstack(rows)))
                rows, size = [], 0
    if rows:
        logits.append(model.logit(np.vstack(rows)))
    flat = np.concatenate(logits) if logits else np.zeros(0)
    out, at = [], 0
    for t in trees:
        out.append(t.text(t.decode(flat[at : at + len(t.tag)])) if t else "")
        at += len(t.tag) if t else 0
    return out


def extract(pages: DataFrame, model: boosting.Boosted, keys: list[str], html_col: str = "html") -> DataFrame:
    """``keys`` columns, text, n_chars for each page."""
    shared = pages.sparkSession.sparkContext.broadcast(model)
    n = len(keys)

    def work():
        def step(batch: pa.RecordBatch):
            held = batch.column(n).to_pylist()
            for a, b in slabs(held):
                found = main_text(held[a:b], shared.value)
                yield pa.RecordBatch.from_arrays([*(c.slice(a, b - a) for c in batch.columns[:n]), pa.array(found, pa.string()), pa.array([len(t) for t in found], pa.int64())], names=[*keys, "text", "n_chars"])

        return step

    held = pages.select(*keys, html_col)
    return pump(held, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in held.schema[:n]) + ", text string, n_chars bigint", work)


def op2_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(spread(spark.read.parquet(f"{sf_dir}/pages.parquet")), fit(), ["page_id", "url"])
