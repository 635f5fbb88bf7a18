"""HTML extraction: gradient-boosted trees over block nodes, decoded along the tree.

A page is read into a tree of block elements in one pass (inline markup stays inside its block; text that stands right in the body is a
block of its own). Every node gets features: depth, text, link and tag density of its subtree, counts of siblings and of like siblings,
its place among them, whether the page has an article element, and hashed tokens of tags and attribute words of itself and of all nodes above it.
Boosted regression trees (logistic loss, histogram splits, numpy) give its probability of being main text. Decoding finds
the most likely labelling in which nothing below a dropped node is kept: bottom-up sums, then a pass from the root.

There are no labelled pages, so the trees learn from pages that this module writes itself (seeded; TRAIN_PAGES of them, with menus, headers,
sidebars, notices, adverts, forms, comments and articles under varied tags and attribute names), where the truth is known. The trees see no list of names, only
hashes; tests measure them on pages whose names are none of those.

Defined results: a null page counts as empty; a page without main text has text '' and n_chars 0. Repeated rows and null ids pass through;
very long pages are read whole, in time that grows with their length whatever they hold; nodes are scored some thousands at a time. A '<' that no '>' follows is text, a quote that nothing
closes ends at the next '>'. An empty table gives an empty result; other columns are ignored, whatever their names.
"""

from __future__ import annotations

import functools
import html
import itertools
import random
import re
import zlib
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphplace.llm.common import map_rows, pages

#: Elements by how they are read.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style template textarea title iframe".split())
BLOCK = frozenset("html body address article aside blockquote center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup legend li main menu nav ol p pre section select summary table tbody td tfoot th thead tr ul caption button".split())
CLOSES_P = BLOCK - {"html", "body", "button", "legend", "summary", "caption"}
SAME = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
#: Text that stands right in these is put into blocks of its own.
TOP = frozenset(("#root", "html", "body"))
TOKENS = 128  # hashed tag and attribute tokens
DENSE = 15
TREES, DEPTH, BINS, RATE, TRAIN_PAGES, SEED = 40, 4, 16, 0.3, 350, 11
#: Nodes that are scored together.
CHUNK = 8192

# a plain tag; nothing in it crosses the next < or >, so a failed try costs no more than the way there
_PLAIN = re.compile(r"<(/?)([a-zA-Z][a-zA-Z0-9]*+)((?:\s++[a-zA-Z][a-zA-Z-]*+(?:=\"[^\"<>]*+\")?)*+)\s*+/?>")
_NAME = re.compile(r"</?([a-zA-Z][^\s/>]*+)")
_PART = re.compile(r"[\s/]*+(?:(>)|([^\s>][^\s/>=]*+)(?:\s*+=\s*+([\"']?+))?)")
_BARE = re.compile(r"[^\s>]*+")
_RAW_END = {t: re.compile(rf"</{t}\s*+>", re.I) for t in RAW}
_ATTR = re.compile(r"(?:class|id|role|itemprop|aria-label)=\"([^\"]*)\"|\b(hidden)\b", re.I)
_WORD = re.compile(r"[a-z]+|\d+")


class Node:
    __slots__ = ("attrs", "children", "linked", "parent", "parts", "tag")

    def __init__(self, tag: str, attrs: str, parent):
        self.tag, self.attrs, self.parent = tag, attrs, parent
        self.children: list[Node] = []
        self.parts: list = []  # texts and child nodes, in order
        self.linked = 0  # characters inside links


def _odd_tag(page: str, at: int) -> tuple[str, str, int] | None:
    """Name, attributes and end of a tag that is not plain; None if no '>' ends it."""
    m = _NAME.match(page, at)
    tag, pos, kept = m[1], m.end(), []
    while m := _PART.match(page, pos):
        if m[1]:
            return tag, " ".join(kept), m.end()
        pos, value = m.end(), ""
        if m[3]:
            end = page.find(m[3], pos)
            if end < 0:  # so no quote of this kind follows, and this happens once a page
                end = page.find(">", pos)
                if end < 0:
                    return None
                value, pos = page[pos:end], end
            else:
                value, pos = page[pos:end], end + 1
        elif m[3] is not None:
            value = _BARE.match(page, pos)[0]
            pos += len(value)
        if m[2].lower() in ("class", "id", "role", "itemprop", "aria-label", "hidden"):
            kept.append(f'{m[2].lower()}="{value.replace(chr(34), " ")}"')
    return None


def parse(page: str) -> Node:
    root = node = Node("#root", "", None)
    loose: Node | None = None  # the open block of loose text
    at = link = 0
    size = len(page)
    ended = False  # no tag ends beyond this place
    opened: dict[str, int] = {}

    def put(raw: str) -> None:
        nonlocal loose
        if raw:
            text = html.unescape(raw) if "&" in raw else raw
            to = node
            if node.tag in TOP:
                if loose is None:
                    if text.isspace():
                        return
                    loose = Node("#text", "", node)
                    node.children.append(loose)
                    node.parts.append(loose)
                to = loose
            to.parts.append(text)
            if link:
                to.linked += len(text)

    def leave() -> None:
        nonlocal node
        opened[node.tag] -= 1
        node = node.parent

    while at < size:
        lt = size if ended else page.find("<", at)
        if lt < 0 or lt == size:
            put(page[at:])
            break
        put(page[at:lt])
        if m := _PLAIN.match(page, lt):
            closing, tag, attrs, at = bool(m[1]), m[2].lower(), m[3], m.end()
            empty = page[at - 2] == "/"
        elif page.startswith("<!--", lt):
            end = page.find("-->", lt + 4)
            at = size if end < 0 else end + 3
            continue
        elif page[lt + 1 : lt + 2] in ("!", "?"):
            end = page.find(">", lt)
            at = size if end < 0 else end + 1
            continue
        elif _NAME.match(page, lt):
            odd = _odd_tag(page, lt)
            if odd is None:
                ended, at = True, lt
                continue
            closing, tag, attrs, at = page[lt + 1] == "/", odd[0].lower(), odd[1], odd[2]
            empty = page[at - 2] == "/"
        else:
            put("<")
            at = lt + 1
            continue
        if tag in RAW:
            if not closing and not empty:
                end = _RAW_END[tag].search(page, at)
                at = end.end() if end else size
            continue
        if tag == "a":
            link = 0 if closing else 1
        if tag not in BLOCK:
            if tag in ("br", "hr", "img", "option", "input"):
                (loose or node).parts.append(" ")
            continue
        link, loose = 0, None
        if closing:
            if opened.get(tag):
                while node.tag != tag:
                    leave()
                leave()
            continue
        ends = SAME.get(tag, ())
        if tag in CLOSES_P and node.tag == "p":
            leave()
        while ends and node.tag in ends:
            leave()
        new = Node(tag, attrs, node)
        node.children.append(new)
        node.parts.append(new)
        node = new
        opened[tag] = opened.get(tag, 0) + 1
    return root


def _tokens(tag: str, attrs: str) -> int:
    """Hashed tokens, as bits."""
    words = [w for m in _ATTR.finditer(attrs) for w in _WORD.findall((m[1] or m[2] or "").lower())] if attrs else []
    bits = 1 << zlib.crc32(b"t:" + tag.encode("utf-8", "replace")) % TOKENS
    for w in words:
        bits |= 1 << zlib.crc32(b"a:" + w.encode()) % TOKENS
    return bits


_short_tokens = functools.lru_cache(8192)(_tokens)


def nodes_of(root: Node) -> list[Node]:
    """Preorder, the root first."""
    out, stack = [], [root]
    while stack:
        n = stack.pop()
        out.append(n)
        stack.extend(reversed(n.children))
    return out


def described(nodes: list[Node]) -> Iterator[tuple[list[float], int, int]]:
    """Of each node: dense features, its own tokens and those of all nodes above it."""
    place = {id(n): i for i, n in enumerate(nodes)}
    k = len(nodes)
    own = [sum(len(x) for x in n.parts if isinstance(x, str)) for n in nodes]
    chars, linked, below, paras = own[:], [n.linked for n in nodes], [1] * k, [int(n.tag in ("p", "#text")) for n in nodes]
    up = [place[id(n.parent)] if n.parent is not None else -1 for n in nodes]
    for i in range(k - 1, 0, -1):
        u = up[i]
        chars[u] += chars[i]
        linked[u] += linked[i]
        below[u] += below[i]
        paras[u] += paras[i]
    depth, bits, above, total = [0] * k, [0] * k, [0] * k, max(1, chars[0])
    marked = float(any(n.tag in ("article", "main") for n in nodes))
    rank: dict[int, int] = {}
    like: dict[int, dict[str, int]] = {}
    for i, n in enumerate(nodes):
        u = up[i]
        bits[i] = (_short_tokens if len(n.attrs) < 500 else _tokens)(n.tag, n.attrs)
        if u < 0:
            yield [0.0] * DENSE, bits[i], 0
            continue
        parent = nodes[u]
        depth[i] = depth[u] + 1
        above[i] = above[u] | bits[u]
        if u not in like:
            like[u] = {}
            for s in parent.children:
                like[u][s.tag] = like[u].get(s.tag, 0) + 1
        order, sib = rank.get(u, 0), len(parent.children)
        rank[u] = order + 1
        c, b = chars[i], below[i]
        yield [depth[i], c, own[i], linked[i] / max(1, c), c / b, b / k, c / total, sib, like[u][n.tag] / sib, order / sib, len(n.children), paras[i] / b, c / max(1, chars[u]), paras[i], marked], bits[i], above[i]


def matrix(rows: list[tuple[list[float], int, int]]) -> np.ndarray:
    x = np.empty((len(rows), DENSE + 2 * TOKENS), np.float32)
    x[:, :DENSE] = [r[0] for r in rows]
    x[:, LOGS] = np.log1p(x[:, LOGS])
    raw = b"".join(m.to_bytes(TOKENS // 8, "little") for r in rows for m in r[1:])
    x[:, DENSE:] = np.unpackbits(np.frombuffer(raw, np.uint8), bitorder="little").reshape(len(rows), 2 * TOKENS)
    return x


def features(nodes: list[Node]) -> np.ndarray:
    """One row a node: dense features, then hashed tokens of itself and of the nodes above it."""
    return matrix(list(described(nodes)))


#: Dense features that are counts.
LOGS = [1, 2, 4, 7, 10, 13]


class Boosted:
    """Gradient-boosted trees for a yes or no, over binned features; trees are complete, of DEPTH levels."""

    def fit(self, x: np.ndarray, y: np.ndarray) -> Boosted:
        self.edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, BINS + 1)[1:-1])) for j in range(x.shape[1])]
        b = self._bin(x)
        rows, cols = b.shape
        width = BINS + 1
        flat = b + (np.arange(cols) * width)[None, :]
        self.base = float(np.log((y.mean() + 1e-6) / (1 - y.mean() + 1e-6)))
        z = np.full(rows, self.base)
        self.trees = []
        for _ in range(TREES):
            p = 1 / (1 + np.exp(-z))
            g, h = y - p, p * (1 - p)
            where = np.zeros(rows, np.int64)
            split = np.zeros((2**DEPTH - 1, 2), np.int64)
            for level in range(DEPTH):
                first = 2**level - 1
                for leaf in range(2**level):
                    at = np.flatnonzero(where == leaf)
                    split[first + leaf] = (0, width)
                    if len(at) < 20:
                        continue
                    sums = [np.bincount(flat[at].ravel(), np.repeat(v[at], cols), cols * width).reshape(cols, width).cumsum(1) for v in (g, h)]
                    gl, hl = sums
                    gt, ht = gl[:, -1:], hl[:, -1:]
                    gain = gl**2 / (hl + 1) + (gt - gl) ** 2 / (ht - hl + 1) - gt**2 / (ht + 1)
                    best = int(gain.argmax())
                    if gain.flat[best] > 1e-3:
                        split[first + leaf] = divmod(best, width)
                f, t = split[first + where].T
                where = where * 2 + (b[np.arange(rows), f] > t)
            gs, hs = np.bincount(where, g, 2**DEPTH), np.bincount(where, h, 2**DEPTH)
            value = RATE * gs / (hs + 1)
            z += value[where]
            self.trees.append((split, value))
        self.used = np.unique(np.concatenate([s[:, 0] for s, _ in self.trees]))
        return self

    def _bin(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, x[:, j], side="left") for j, e in enumerate(self.edges)], 1)

    def log_odds(self, x: np.ndarray) -> np.ndarray:
        b = np.zeros(x.shape, np.uint8)
        for j in self.used:
            b[:, j] = np.searchsorted(self.edges[j], x[:, j], side="left")
        z, rows = np.full(len(x), self.base), np.arange(len(x))
        for split, value in self.trees:
            where = np.zeros(len(x), np.int64)
            for level in range(DEPTH):
                f, t = split[2**level - 1 + where].T
                where = where * 2 + (b[rows, f] > t)
            z += value[where]
        return z


# ---- pages with known truth ----

#: Attribute words that name furniture or main text on the pages that this module writes, of public page conventions.
NAMES = {
    1: "article main content post entry body story text blogpost articlebody prose",
    2: "nav menu navbar breadcrumb breadcrumbs navigation pagination pager toc tabs",
    3: "header masthead banner top logo branding",
    4: "footer bottom copyright legal contentinfo",
    5: "sidebar aside related widget rail recommended popular complementary",
    6: "ad ads advert advertisement adverts sponsor sponsored promo promoted promotion adsense",
    7: "cookie consent notice alert gdpr popup modal newsletter subscribe overlay dialog hidden",
    8: "comment comments reply respond disqus discussion replies commentlist",
    9: "form search login signup share social toolbar button buttons select",
}
#: Share of blocks whose name says nothing.
NAMELESS = 0.2


def training_page(rng: random.Random, names: dict[int, str] = NAMES) -> tuple[str, list[int]]:
    """A page and, in preorder of its block nodes, whether each is main text."""
    out: list[str] = []
    truth: list[int] = [0]  # the root: decoding forces nothing there

    def words(lo: int, hi: int) -> str:
        return " ".join("".join(rng.choice("abdefgilmnoprstu") for _ in range(rng.randint(1, 9))) for _ in range(rng.randint(lo, hi))).capitalize() + rng.choice([".", ".", "", "!"])

    def open_(tag: str, name: str, keep: int) -> None:
        truth.append(keep)
        how = rng.random()
        attr = f' class="{name}"' if name and how < 0.6 else f' id="{name}"' if name and how < 0.9 else ""
        out.append(f"<{tag}{attr}>")

    def leaf(tag: str, name: str, keep: int, text: str) -> None:
        open_(tag, name, keep)
        out.append(text)
        out.append("" if tag in ("p", "li") and rng.random() < 0.15 else f"</{tag}>")

    def loose(keep: int, text: str) -> None:
        truth.append(keep)
        out.append(text)

    def pick(group: int) -> str:
        if rng.random() < NAMELESS:
            return rng.choice(["", f"b{rng.randint(1, 999)}", words(1, 1).lower().strip(".!")])
        word = rng.choice(names[group].split())
        return word if rng.random() < 0.5 else rng.choice([f"{word}-{rng.randint(1, 9)}", f"site-{word}", f"{word} wrap", f"page_{word}"])

    def links(n: int, group: int, tag: str) -> None:
        open_(tag, pick(group), 0)
        open_("ul", "", 0)
        for _ in range(n):
            leaf("li", "", 0, f'<a href="/x">{words(1, 3)}</a>')
        out.append(f"</ul></{tag}>")

    def furniture() -> None:
        kind = rng.choice([2, 3, 4, 5, 6, 7, 8, 9, 6, 8])
        tag = rng.choice({2: ["nav", "div", "menu"], 3: ["header", "div"], 4: ["footer", "div"], 5: ["aside", "div", "section"], 8: ["section", "div", "ol"], 9: ["form", "div"]}.get(kind, ["div", "div", "aside", "section"]))
        if kind in (2, 5) and rng.random() < 0.6:
            return links(rng.randint(2, 9), kind, tag)
        open_(tag, pick(kind), 0)
        for _ in range(rng.randint(0, 4 if kind != 8 else 6)):
            leaf(rng.choice(["p", "div", "h3"]), "", 0, words(2, 60 if kind in (5, 7, 8) else 25))
        if rng.random() < 0.5:
            out.append(words(3, 40))
        out.append(f"</{tag}>")
        return None

    def article(bare: bool) -> None:
        """The main text, in an element of its own or right in what is open."""
        tag = rng.choice(["article", "article", "article", "main", "div", "section"])
        if not bare:
            open_(tag, pick(1) if tag in ("div", "section") or rng.random() < 0.3 else "", 1)
        if rng.random() < 0.8:
            leaf("h1", "", 1, words(2, 14))
        for _ in range(rng.randint(1, 12)):
            roll = rng.random()
            if roll < 0.72:
                if bare and out[-1].endswith(">"):
                    loose(1, words(8, 120) + "<br>" + words(2, 40))
                leaf("p", "", 1, rng.choice(["", "", "<b>"]) + words(1, 120))
            elif roll < 0.8:
                leaf(rng.choice(["h2", "h3", "blockquote", "pre"]), "", 1, words(1, 20))
            elif roll < 0.88:
                open_("ul", "", 1)
                for _ in range(rng.randint(1, 4)):
                    leaf("li", "", 1, words(2, 20))
                out.append("</ul>")
            elif roll < 0.93:
                open_("table", "", 1)
                open_("tr", "", 1)
                for _ in range(2):
                    leaf("td", "", 1, words(1, 6))
                out.append("</tr></table>")
            elif not bare:
                furniture()
        if not bare:
            out.append(f"</{tag}>")

    if rng.random() < 0.04:  # no markup but the text's own
        loose(1, words(1, 150))
        return "".join(out), truth
    open_("html", "", 1)
    open_("body", "", 1)
    for _ in range(rng.randint(0, 4)):
        furniture()
    if rng.random() < 0.12:
        article(True)
    else:
        wrapped = rng.random() < 0.4
        if wrapped:
            open_("div", rng.choice(["", "wrap", "page", "container", "layout"]), 1)
            for _ in range(rng.randint(0, 1)):
                furniture()
        if rng.random() < 0.97:
            article(False)
        for _ in range(rng.randint(0, 4)):
            furniture()
        if wrapped:
            out.append("</div>")
        elif rng.random() < 0.15:
            loose(0, words(1, 12))
    for _ in range(rng.randint(0, 3)):
        furniture()
    return "".join(out) + "</body></html>", truth


def train(n: int = TRAIN_PAGES, seed: int = SEED) -> Boosted:
    rng, xs, ys = random.Random(seed), [], []
    for _ in range(n):
        page, truth = training_page(rng)
        nodes = nodes_of(parse(page))
        if len(nodes) == len(truth):  # else an unclosed element moved a node
            xs.append(features(nodes)[1:])
            ys.append(truth[1:])
    return Boosted().fit(np.concatenate(xs), np.concatenate(ys).astype(float))


def decode(nodes: list[Node], z: np.ndarray) -> list[bool]:
    """The most likely labels such that no node below a dropped one is kept."""
    place = {id(n): i for i, n in enumerate(nodes)}
    # gain of keeping a node (its log-odds) with the best choice below it, against dropping its whole subtree
    gain = z.copy()
    gain[0] = 0.0
    for i in range(len(nodes) - 1, 0, -1):
        if gain[i] > 0:
            gain[place[id(nodes[i].parent)]] += gain[i]
    kept = [True] * len(nodes)
    for i in range(1, len(nodes)):
        kept[i] = kept[place[id(nodes[i].parent)]] and gain[i] > 0
    return kept


_model: list[Boosted] = []


def extract(page: str | None, model: Boosted | None = None) -> str:
    """Main text of one page."""
    if model is None:
        if not _model:
            _model.append(train())
        model = _model[0]
    return extract_all([page], model)[0]


def extract_all(batch: list[str | None], model: Boosted) -> list[str]:
    """Main texts of pages; their nodes are scored CHUNK at a time, across pages."""
    trees = [nodes_of(parse(page or "")) for page in batch]
    rows = itertools.chain.from_iterable(map(described, trees))
    parts = []
    while chunk := list(itertools.islice(rows, CHUNK)):
        parts.append(model.log_odds(matrix(chunk)))
    z = np.concatenate(parts)
    ends = np.cumsum([len(nodes) for nodes in trees])
    return [text_of(nodes, decode(nodes, z[e - len(nodes) : e])) for nodes, e in zip(trees, ends)]


def text_of(nodes: list[Node], kept: list[bool]) -> str:
    """Kept blocks in page order, white space inside a block as one blank, blocks joined by one blank."""
    keep = {id(n) for n, k in zip(nodes, kept) if k}
    blocks: list[str] = []
    run: list[str] = []

    def flush() -> None:
        if run and (text := " ".join("".join(run).split())):
            blocks.append(text)
        run.clear()

    stack: list = [nodes[0]]
    while stack:
        x = stack.pop()
        if isinstance(x, str):
            run.append(x)
        elif x is None:
            flush()
        else:
            flush()
            if id(x) in keep:
                stack.append(None)
                stack.extend(reversed(x.parts))
    flush()
    return " ".join(blocks)


def extracted(frame: DataFrame) -> DataFrame:
    model = train()  # on the driver, once; a few hundred kilobytes go with the tasks

    def make():
        def work(cols):
            ids, urls, bodies = cols
            return [(i, u, t, len(t)) for i, u, t in zip(ids, urls, extract_all(bodies, model))] if ids else []

        return work

    return map_rows(frame.select(F.col("page_id").cast("bigint"), "url", "html"), make, "page_id bigint, url string, text string, n_chars bigint")


def op3_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extracted(pages(spark, sf_dir))
