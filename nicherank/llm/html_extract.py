"""Main-text extraction by a linear-chain CRF over DOM leaf blocks.

A page is tokenised into leaf blocks: runs of text without a block-level
boundary, each with its open ancestors. Features of a block are its ancestors'
tags and class or id words, link density, length, punctuation and place. A
two-state linear-chain conditional random field (article or not), trained by
stochastic gradients on labelled pages, is decoded by Viterbi; the article
blocks of a page are joined by one space.

Training pages come from :func:`labelled_pages`, a seeded generator of page
layouts with the block labels they were built with; :func:`train_crf` takes any
other labelled pages.

Defined cases: a null or empty page has the empty text; unclosed, crossed or
cut-off tags, comments and raw-text elements end at the end of the page; drawings,
choices, noscript and template are left out up to their own end tag, and without
one the text after them stays;
character references are decoded, and white space inside a block becomes one
space; a page of any length is read once, and nothing is dropped from an article
block; repeated rows and null ids or urls are kept.
"""

from __future__ import annotations

import random
import re
from collections.abc import Iterable, Iterator
from functools import lru_cache
from html import unescape

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nicherank.llm.common import record, slices

TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(?P<end>/?)(?P<tag>[a-zA-Z][^\s/>]*)(?P<attr>(?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+|[^>]*)(?:>|\Z)",
    re.S | re.I,
)
#: Elements whose content is no markup, up to their end tag or the end of the page.
RAW = {t: re.compile(rf"</{t}(?=[\s/>])[^>]*(?:>|\Z)", re.I) for t in "script style textarea title iframe".split()}
#: Elements that are parsed and left out, and the tags that cannot stand in a drawing or a list of choices.
SKIPPED = frozenset("svg select noscript template".split())
BREAKS = frozenset("article aside blockquote body center dd div dl dt figure footer form h1 h2 h3 h4 h5 h6 header li main nav ol p pre section table tr td th ul".split())
NAMES = re.compile(r"(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>\"']+))", re.I)
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd mark q s samp small span strike strong sub sup time tt u var wbr label".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Elements that end where a sibling of their kind, or any other block, begins.
CLOSED_BY = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr"}, "td": {"td", "th", "tr"}, "th": {"td", "th", "tr"}, "option": {"option"}}
#: The elements beyond which an end tag or an implied end does not reach.
FENCES = frozenset("article section main div body table ul ol nav aside header footer form".split())

CONTAINERS = FENCES - {"table", "ul", "ol"}


class Node:
    """An element with its ancestors as a linked path. Elements of one tag and
    one set of names under one parent share their node, so that a page's paths
    take memory for each distinct one once, however deep they are."""

    __slots__ = ("tag", "names", "parent", "fresh", "near", "children")

    def __init__(self, tag: str = "", names: tuple[str, ...] = (), parent: Node | None = None, fresh: tuple[str, ...] = ()):
        self.tag, self.names, self.parent = tag, names, parent
        #: Names that no element above has.
        self.fresh = fresh
        self.near: Node | None = self if tag in CONTAINERS else parent.near if parent else None
        self.children: dict[tuple, Node] = {}

    def path(self, most: int) -> list[Node]:
        """The last ``most`` elements of the path, outermost first."""
        out, node = [], self
        while node.parent is not None and len(out) < most:
            out.append(node)
            node = node.parent
        return out[::-1]


class Block:
    __slots__ = ("text", "linked", "node")

    def __init__(self, text: str, linked: int, node: Node):
        self.text, self.linked, self.node = text, linked, node


class Open:
    """The open elements, with what is asked about them kept up to date, so that
    no question walks the stack."""

    def __init__(self) -> None:
        self.root = Node()
        self.nodes: list[Node] = []
        self.at: dict[str, list[int]] = {}
        self.fences: list[int] = []
        self.names: dict[str, int] = {}

    @property
    def last(self) -> Node:
        return self.nodes[-1] if self.nodes else self.root

    def push(self, tag: str, names: tuple[str, ...]) -> None:
        above = self.last
        node = above.children.get((tag, names))
        if node is None:
            fresh = tuple(w for w in dict.fromkeys(names) if not self.names.get(w))
            node = above.children[tag, names] = Node(tag, names, above, fresh)
        for w in names:
            self.names[w] = self.names.get(w, 0) + 1
        self.at.setdefault(tag, []).append(len(self.nodes))
        if tag in FENCES:
            self.fences.append(len(self.nodes))
        self.nodes.append(node)

    def pop(self) -> None:
        node = self.nodes.pop()
        for w in node.names:
            self.names[w] -= 1
        self.at[node.tag].pop()
        if node.tag in FENCES:
            self.fences.pop()

    def has(self, tag: str) -> bool:
        return bool(self.at.get(tag))

    def close(self, tag: str) -> bool:
        """End the innermost element of a tag and all in it, unless a fence
        stands between."""
        if not self.has(tag):
            return False
        k = self.at[tag][-1]
        if tag not in FENCES and self.fences and self.fences[-1] > k:
            return False
        while len(self.nodes) > k:
            self.pop()
        return True


def after_tag(html: str, m: re.Match, foreign: bool = False) -> int:
    """Where to read on after a tag: behind the content if that is raw text. In
    a drawing (``foreign``) a self-closed element has none."""
    end = RAW.get(m["tag"].lower()) if m["tag"] and not m["end"] else None
    if end is None or foreign and m["attr"].endswith("/"):
        return m.end()
    close = end.search(html, m.end())
    return close.end() if close else len(html)


def skip_from(html: str, start: re.Match, around: Open, known: dict[int, int]) -> int:
    """Where to read on after the start tag of a skipped element: behind its own
    end tag. Without one before an element around it ends or a tag comes that
    cannot stand in it, a select ends there and the others count as empty.
    ``known`` keeps the answers for elements of the same kind inside."""
    if start.start() in known:
        return known[start.start()]
    kind = start["tag"].lower()
    opened, inside, at = [start], {}, start.end()
    while m := TOKEN.search(html, at):
        tag = m["tag"] and m["tag"].lower()
        if tag == kind:
            if m["end"]:
                known[opened.pop().start()] = m.end()
                if not opened:
                    return m.end()
            elif kind in ("select", "noscript"):  # these do not nest
                break
            elif not m["attr"].endswith("/"):
                opened.append(m)
        elif tag and m["end"]:
            if inside.get(tag):
                inside[tag] -= 1
            elif around.has(tag):
                break
        elif tag:
            if tag in BREAKS and (kind == "select" or kind == "svg" and not inside.get("foreignobject")):
                break
            if tag not in VOID and tag not in RAW and not m["attr"].endswith("/"):
                inside[tag] = inside.get(tag, 0) + 1
        at = after_tag(html, m, kind == "svg")
    stop = m.start() if m else len(html)
    for o in opened:
        known[o.start()] = stop if kind == "select" else o.end()
    return known[start.start()]


def leaf_blocks(html: str) -> list[Block]:
    """Non-empty leaf blocks in page order, each with its innermost element."""
    stack = Open()
    blocks: list[Block] = []
    text: list[str] = []
    linked, at, links = 0, 0, 0
    known: dict[int, int] = {}

    def flush() -> None:
        nonlocal linked
        if text:
            words = " ".join(unescape("".join(text)).split())
            if words:
                blocks.append(Block(words, linked, stack.last))
            text.clear()
        linked = 0

    while m := TOKEN.search(html, at):
        if m.start() > at:
            text.append(html[at : m.start()])
            if links:
                linked += m.start() - at
        at = after_tag(html, m)
        tag = m["tag"]
        if tag is None:
            continue
        tag = tag.lower()
        if tag in RAW and not m["end"]:
            continue
        if tag in SKIPPED:
            if not m["end"] and not (tag == "svg" and m["attr"].endswith("/")):
                at = skip_from(html, m, stack, known)
            continue
        if tag in INLINE:
            if tag == "a":
                links = 0 if m["end"] else 1
            continue
        flush()
        if tag in VOID:
            continue
        if m["end"]:
            if stack.close(tag):
                links = 0
            continue
        while stack.nodes and (stack.last.tag == "p" or tag in CLOSED_BY.get(stack.last.tag, ())):
            stack.pop()
        attr = m["attr"]
        names = tuple(w for g in NAMES.findall(attr) for w in re.split(r"[^a-z]+", "".join(g).lower()) if w) if attr else ()
        if not attr or not attr.endswith("/"):
            stack.push(tag, names)
    if at < len(html):
        text.append(html[at:])
    flush()
    return blocks


def place_features(node: Node) -> list[str]:
    """Features of a block's element, but for the names along its path."""
    near = node.near or Node()
    out = [f"in:{e.tag}" for e in node.path(8)]
    out += [f"near:{near.tag}{'+' if near.names else ''}", *(f"near-named:{w}" for w in near.names)]
    out += [f"parent:{node.tag}", f"last:{'/'.join(e.tag for e in node.path(2))}"] if node.parent else ["parent:"]
    return list(dict.fromkeys(out))


def own_features(b: Block, k: int, n: int) -> tuple[str, ...]:
    """Features of the text of block ``k`` of ``n``."""
    size, share = len(b.text), b.linked / max(1, len(b.text))
    return (
        "bias", f"size:{min(7, size.bit_length() // 2)}", f"links:{0 if not b.linked else 1 + min(2, int(3 * share))}",
        f"stop:{b.text[-1] in '.!?:;…'}", f"commas:{min(3, b.text.count(','))}", f"sign:{'©' in b.text or '|' in b.text}",
        f"place:{0 if k == 0 else 2 if k == n - 1 else 1}",
    )


def features(blocks: list[Block]) -> list[list[str]]:
    """Names of the binary features of each block."""
    known: dict[Node, list[str]] = {}
    for b in blocks:
        if b.node not in known:
            known[b.node] = place_features(b.node) + [f"named:{w}" for e in b.node.path(1 << 30) for w in e.fresh]
    return [[*known[b.node], *own_features(b, k, len(blocks))] for k, b in enumerate(blocks)]


class BlockCrf:
    """Two states: 0 boilerplate, 1 article."""

    def __init__(self, index: dict[str, int], emit: np.ndarray, step: np.ndarray, first: np.ndarray):
        self.index, self.emit, self.step, self.first = index, emit, step, first

    def total(self, names: Iterable[str]) -> np.ndarray:
        get = self.index.get
        return self.emit[[j for f in names if (j := get(f)) is not None]].sum(0)

    def potentials(self, blocks: list[Block]) -> np.ndarray:
        """Scores of both states for each block. What the names along a path add
        is summed up once for each element, from its parent's sum."""
        named: dict[Node, np.ndarray] = {}
        placed: dict[Node, np.ndarray] = {}
        own: dict[tuple, np.ndarray] = {}
        out = np.empty((len(blocks), 2))
        for k, b in enumerate(blocks):
            if b.node not in placed:
                chain, node = [], b.node
                while node is not None and node not in named:
                    chain.append(node)
                    node = node.parent
                for e in reversed(chain):
                    above = named[e.parent] if e.parent is not None else np.zeros(2)
                    named[e] = above + self.total(f"named:{w}" for w in e.fresh) if e.fresh else above
                placed[b.node] = self.total(place_features(b.node)) + named[b.node]
            f = own_features(b, k, len(blocks))
            if f not in own:
                own[f] = self.total(f)
            out[k] = placed[b.node] + own[f]
        return out

    def decode(self, blocks: list[Block]) -> list[int]:
        """The most probable labels (Viterbi)."""
        if not blocks:
            return []
        score = self.potentials(blocks).tolist()
        step, back = self.step.tolist(), []
        a, b = score[0][0] + float(self.first[0]), score[0][1] + float(self.first[1])
        for s in score[1:]:
            from_a, from_b = a + step[0][0] >= b + step[1][0], a + step[0][1] >= b + step[1][1]
            back.append((0 if from_a else 1, 0 if from_b else 1))
            a, b = s[0] + (a + step[0][0] if from_a else b + step[1][0]), s[1] + (a + step[0][1] if from_b else b + step[1][1])
        label = 0 if a >= b else 1
        out = [label]
        for came in reversed(back):
            label = came[label]
            out.append(label)
        return out[::-1]

    def main_text(self, html: str) -> str:
        blocks = leaf_blocks(html)
        return " ".join(b.text for b, y in zip(blocks, self.decode(blocks)) if y)


def train_crf(pages: list[tuple[list[Block], list[int]]], epochs: int = 12, rate: float = 0.3, decay: float = 1e-4, seed: int = 5) -> BlockCrf:
    """Maximise the conditional likelihood by AdaGrad over single pages."""
    rows = [features(blocks) for blocks, _ in pages]
    index: dict[str, int] = {}
    for page in rows:
        for r in page:
            for f in r:
                index.setdefault(f, len(index))
    numbered = [[np.array([index[f] for f in r]) for r in page] for page in rows]
    emit, step, first = np.zeros((len(index), 2)), np.zeros((2, 2)), np.zeros(2)
    seen = [np.full_like(x, 1e-6) for x in (emit, step, first)]
    rng = random.Random(seed)
    order = list(range(len(pages)))
    for _ in range(epochs):
        rng.shuffle(order)
        for p in order:
            r, y = numbered[p], pages[p][1]
            n = len(r)
            if not n:
                continue
            e = np.array([emit[f].sum(0) for f in r])
            fwd, bwd = np.empty((n, 2)), np.zeros((n, 2))
            fwd[0] = e[0] + first
            for t in range(1, n):
                fwd[t] = e[t] + np.logaddexp(fwd[t - 1, 0] + step[0], fwd[t - 1, 1] + step[1])
            for t in range(n - 2, -1, -1):
                nxt = e[t + 1] + bwd[t + 1]
                bwd[t] = np.logaddexp(step[:, 0] + nxt[0], step[:, 1] + nxt[1])
            z = np.logaddexp(*fwd[-1])
            node = np.exp(fwd + bwd - z)
            g_emit, g_step, g_first = np.zeros_like(emit), np.zeros((2, 2)), -node[0]
            g_first[y[0]] += 1
            for t in range(n):
                d = -node[t]
                d[y[t]] += 1
                g_emit[r[t]] += d
                if t:
                    edge = np.exp(fwd[t - 1][:, None] + step + (e[t] + bwd[t])[None, :] - z)
                    g_step -= edge
                    g_step[y[t - 1], y[t]] += 1
            for x, g, s in zip((emit, step, first), (g_emit, g_step, g_first), seen):
                g -= decay * x
                s += g * g
                x += rate * g / np.sqrt(s)
    return BlockCrf(index, emit, step, first)


#: Names that layouts give to the parts of a page.
PARTS = {
    "menu": (["nav", "div", "ul"], "nav navbar menu navigation topnav breadcrumb breadcrumbs tabs toc pagination".split()),
    "header": (["header", "div"], "header masthead site top banner logo branding".split()),
    "footer": (["footer", "div"], "footer foot copyright legal bottom colophon site".split()),
    "sidebar": (["aside", "div", "section"], "sidebar side related aside widget recommended popular trending rail tags".split()),
    "notice": (["div", "section", "p"], "notice cookie cookies consent gdpr alert warning popup modal message banner overlay".split()),
    "advert": (["div", "aside", "ins", "section"], "ad ads advert advertisement sponsored promo promoted sponsor adsense adbox".split()),
    "form": (["form", "div"], "form search login signup subscribe newsletter contact register".split()),
    "comments": (["section", "div", "ol"], "comments comment replies reply discussion disqus respond responses reader thread".split()),
    "share": (["div", "ul"], "share social sharing follow buttons meta byline toolbar".split()),
}
MAIN = (["article", "main", "div", "section"], "content article post entry body main story text page".split())


def labelled_pages(n: int = 480, seed: int = 11) -> list[tuple[str, list[int]]]:
    """Generated pages with the labels of their leaf blocks."""
    rng = random.Random(seed)
    syllables = "an ber ca de el fo gu ha in jo ka lu mi no or pe qua ri sa tu un ve wo xa yt ze".split()

    def words(a: int, b: int, ends: str = ".") -> str:
        w = ["".join(rng.choice(syllables) for _ in range(rng.randint(1, 4))) for _ in range(rng.randint(a, b))]
        w = [x + rng.choice(",!*|;%") if rng.random() < 0.12 else x for x in w]
        text = " ".join(w) + (ends if rng.random() < 0.9 else "")
        if rng.random() < 0.08:
            text = text.upper()
        return text[:1].upper() + text[1:]

    def link() -> str:
        return f'<a href="/{rng.choice(syllables)}">{words(1, 3, "")}</a>'

    def wrap(kind: tuple[list[str], list[str]], inner: str, bare: float) -> str:
        tag = rng.choice(kind[0])
        generic = tag in ("div", "section", "p", "ul", "ol")
        name = "" if not generic and rng.random() < bare else f' {rng.choice(["class", "id"])}="{rng.choice(kind[1])}{rng.choice(["", "", "-" + rng.choice(["box", "wrap", "list", "inner", "area"])])}"'
        return f"<{tag}{name}>{inner}</{tag}>"

    def paragraphs(count: int) -> tuple[str, list[int]]:
        out, labels = [], []
        for _ in range(count):
            kind = rng.random()
            text = words(1, 60) if rng.random() < 0.75 else words(1, 5, '')
            if kind < 0.72:
                out.append(f"<p>{text}</p>" if rng.random() < 0.8 else f"<p><b>{text}<br>")
                labels.append(1)
            elif kind < 0.78:
                out.append(f"<p>{text} {link()} {words(1, 20)}</p>")
                labels.append(1)
            elif kind < 0.84:
                level = rng.randint(2, 4)
                out.append(f"<h{level}>{words(1, 8, '')}</h{level}>")
                labels.append(1)
            elif kind < 0.9:
                items = rng.randint(1, 5)
                out.append("<ul>" + "".join(f"<li>{words(1, 15)}</li>" for _ in range(items)) + "</ul>")
                labels += [1] * items
            elif kind < 0.94:
                out.append(f"<blockquote><p>{text}</p></blockquote>")
                labels.append(1)
            elif kind < 0.96:
                out.append(f"<pre>{words(2, 12)}</pre>")
                labels.append(1)
            else:
                cells = rng.randint(2, 6)
                out.append("<table><tr>" + "".join(f"<td>{words(1, 4, '')}</td>" for _ in range(cells)) + "</tr></table>")
                labels += [1] * cells
        return "".join(out), labels

    def part(kind: str) -> tuple[str, list[int]]:
        if kind in ("menu", "share"):
            items = rng.randint(1, 8)
            inner, n_blocks = "<ul>" + "".join(f"<li>{link()}</li>" for _ in range(items)) + "</ul>", items
        elif kind == "form":
            inner, n_blocks = f"<p>{words(1, 12)}</p><input type=text><button>{words(1, 2, '')}</button>", 2
        elif kind == "comments":
            items = rng.randint(1, 6)
            inner, n_blocks = f"<h3>{words(1, 2, '')}</h3>" + "".join(f'<div class="{rng.choice(["comment", "reply", "comment-body"])}"><p>{words(3, 40)}</p></div>' for _ in range(items)), items + 1
        elif kind == "footer":
            inner, n_blocks = f"&copy; {words(1, 4, '')} &middot; {words(2, 30)}", 1
        elif kind == "header":
            inner, n_blocks = f"<h1>{words(1, 3, '')}</h1><p>{words(1, 8)}</p>", 2
        elif kind == "sidebar":
            items = rng.randint(1, 5)
            inner, n_blocks = f"<h3>{words(1, 3, '')}</h3>" + "".join(f"<p>{words(1, 25)}</p>" if rng.random() < 0.5 else f"<p>{link()}</p>" for _ in range(items)), items + 1
        else:
            more = f" <a href=x>{words(1, 2, '')}</a>" if rng.random() < 0.3 else ""
            inner, n_blocks = words(2, 30) + more, 1
            if rng.random() < 0.4:
                inner = f"<p>{inner}</p>"
        html = wrap(PARTS[kind], inner, 0.6)
        if html.startswith("<p"):
            html = f'<div class="{rng.choice(PARTS[kind][1])}">{inner}</div>'
        return html, [0] * n_blocks

    pages = []
    for _ in range(n):
        before = [k for k in ("notice", "header", "menu", "advert", "form", "share", "sidebar") if rng.random() < 0.45]
        after = [k for k in ("share", "sidebar", "comments", "form", "advert", "menu", "notice") if rng.random() < 0.4] + (["footer"] if rng.random() < 0.85 else [])
        rng.shuffle(before)
        html, labels = ["<html><head><title>x</title></head><body>"], []
        for k in before:
            h, y = part(k)
            html.append(h)
            labels += y
        body, y = paragraphs(rng.choice([1, 1, 2, 4, 8, 15]))
        inside = rng.random()
        if rng.random() < 0.8:
            body, y = f"<h1>{words(1, 9, '')}</h1>" + body, [1, *y]
        if inside < 0.35:  # something foreign inside the article
            h, extra = part(rng.choice(["advert", "share", "sidebar", "comments", "form", "notice"]))
            more, z = paragraphs(rng.randint(1, 3)) if inside < 0.2 else ("", [])
            body, y = body + h + more, y + extra + z
        main = wrap(MAIN, body, 0.7) if rng.random() < 0.94 else body
        if rng.random() < 0.3:
            main = f'<div class="{rng.choice(["container", "wrapper", "row", "layout", "page"])}">{main}</div>'
        html.append(main)
        labels += y
        for k in after:
            h, z = part(k)
            html.append(h)
            labels += z
        html.append("</body></html>")
        pages.append(("".join(html), labels))
    return pages


@lru_cache(maxsize=1)
def default_crf() -> BlockCrf:
    pages = [(leaf_blocks(h), y) for h, y in labelled_pages()]
    return train_crf([(b, y) for b, y in pages if len(b) == len(y)])


def extract_main_text(df: DataFrame, crf: BlockCrf | None = None, key: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """The main text of each row (one map stage)."""
    model = crf or default_crf()
    schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("text", pa.string()), ("n_chars", pa.int64())])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, "html"):
            texts = [model.main_text(h) for h in part.column("html").to_pylist()]
            yield record(schema, page_id=part.column("page_id"), url=part.column("url"), text=texts, n_chars=[len(t) for t in texts])

    rows = df.select(F.col(key).cast("long").alias("page_id"), F.col(url).cast("string").alias("url"), F.coalesce(F.col(html), F.lit("")).alias("html"))
    return rows.mapInArrow(run, "page_id long, url string, text string, n_chars long")
