"""Main text of web pages, by gradient-boosted trees over the nodes of the document tree.

A tolerant reader builds the tree; every element gets features of its own tag, its class and id tokens, its depth and
place, its subtree (text, links, punctuation, paragraphs per element) and its siblings.  The trees give each element
the log-odds that its text belongs to the article.  Decoding is hierarchical: an element's log-odds are added to those
of its ancestors with falling weight, and once an element is judged to be boilerplate with confidence nothing below it
may be kept, so no kept text contradicts what stands around it.

The model is trained here, on pages that a generator lays out in many ways with known parts (see ``sample_page``), a
bounded sample with a fixed seed.
"""

from __future__ import annotations

import html as entities
import random
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rederive.llm import common as c

#: Generated pages for training and trees of the model.
TRAINING_PAGES, TREES = 1500, 40

VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template iframe svg math object select".split())
BLOCK = frozenset("address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hr html li main menu nav ol option p pre section summary table tbody td tfoot th thead title tr ul".split())
#: Elements whose text is never content, whatever the model says.
NEVER = frozenset("head script style noscript template iframe svg math object select textarea button input".split())
#: What an opening tag closes among the open elements above it, and where the search ends.
CLOSES = {"li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "tr": ({"tr", "td", "th"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}), "option": ({"option"}, {"select"})}
_P_ENDS = BLOCK - {"body", "html", "head", "caption", "tbody", "td", "tfoot", "th", "thead", "tr", "option", "title"}
_INLINE = frozenset("b i em strong u s a span small font big tt code".split())
_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>|<[!?][^>]*>?", re.S)
_ATTR = re.compile(r"([^\s=/>\"']+)(?:\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s\"'>]+))?")
_SPACE = re.compile(r"\s+")
_PART = re.compile(r"[a-z]+")
_HINTS = [
    "content article post entry story text body main blog page hentry prose".split(),
    "nav menu breadcrumb breadcrumbs crumb crumbs tabs pagination pager toc links".split(),
    "header head masthead banner top logo topbar branding".split(),
    "footer foot bottom copyright legal colophon imprint".split(),
    "sidebar side aside rail widget related recommended more popular trending teaser promo".split(),
    "ad ads advert adverts advertisement sponsor sponsored promoted dfp banner".split(),
    "comment comments reply replies discussion disqus respond thread remark".split(),
    "cookie cookies notice consent gdpr alert popup modal overlay newsletter subscribe signup share social login search form tags tag meta byline".split(),
]
_HINT = {w: [k for k, ws in enumerate(_HINTS) if w in ws] for ws in _HINTS for w in ws}


class Node:
    __slots__ = ("tag", "attrs", "parent", "depth", "kids", "text", "order")

    def __init__(self, tag: str, attrs: str, parent: Node | None, order: int) -> None:
        self.tag, self.attrs, self.parent, self.order = tag, attrs, parent, order
        self.depth = parent.depth + 1 if parent else 0
        self.kids: list = []  # nodes and strings in page order
        if parent:
            parent.kids.append(self)


def parse(page: str) -> list[Node]:
    """The elements of a page in page order, the root first.  Unclosed and wrongly nested tags are mended the way
    browsers do for the common cases; nesting deeper than 400 is flattened."""
    root = Node("#root", "", None, 0)
    nodes, top, at, n = [root], root, 0, len(page)

    def put(s: str) -> None:
        if s:
            top.kids.append(s)

    while at < n:
        lt = page.find("<", at)
        if lt < 0:
            put(page[at:])
            break
        put(page[at:lt])
        m = _TOKEN.match(page, lt)
        if not m:
            put("<")
            at = lt + 1
            continue
        at = m.end()
        if not m[2]:
            continue
        tag = m[2].lower()
        if m[1]:
            x = top
            while x and x.tag != tag and not (tag in _INLINE and x.tag in BLOCK):
                x = x.parent
            if x and x.tag == tag and x.parent:
                top = x.parent
            continue
        if tag in CLOSES:
            ends, stop = CLOSES[tag]
            x, hit = top, None
            while x and x.tag not in stop:
                if x.tag in ends:
                    hit = x
                x = x.parent
            if hit:
                top = hit.parent
        elif tag in _P_ENDS:
            x = top
            while x and (x.tag == "p" or x.tag in _INLINE):
                if x.tag == "p":
                    top = x.parent
                    break
                x = x.parent
        if tag == "body" or tag in _P_ENDS:
            x = top
            while x and x.tag != "head":
                x = x.parent
            if x:
                top = x.parent
        node = Node(tag, m[3], top, len(nodes))
        nodes.append(node)
        if tag in VOID or (m[3].rstrip().endswith("/") and tag not in BLOCK and tag not in RAW):
            continue
        if tag in RAW:
            end = re.compile(rf"</{tag}\s*>", re.I).search(page, at)
            body = page[at : end.start() if end else n]
            if tag in ("title", "textarea"):
                node.kids.append(body)
            at = end.end() if end else n
            continue
        if node.depth < 400:
            top = node
    return nodes


_FEATURES = 46
_TAGS = {t: k for k, t in enumerate("p li a h1 h2 h3 div section article main aside nav header footer ul table form blockquote pre figure span body".split())}


def features(nodes: list[Node]) -> np.ndarray:
    """A row for each element."""
    n = len(nodes)
    parent = np.array([x.parent.order if x.parent else 0 for x in nodes])
    own = np.zeros((n, 3))  # characters, characters in links, sentence marks
    links = np.zeros(n)
    paragraphs = np.zeros(n)
    out = np.zeros((n, _FEATURES), np.float32)
    words: dict[str, list[int]] = {}
    in_link = np.zeros(n, bool)
    for i, x in enumerate(nodes):
        in_link[i] = x.tag == "a" or (i > 0 and in_link[parent[i]])
        s = "".join([k for k in x.kids if k.__class__ is str]) if x.tag not in RAW else ""
        if s:
            size = len(s) - s.count(" ") if len(s) < 4 else len(s)
            own[i] = size, size * in_link[i], s.count(".") + s.count(",") + s.count("!") + s.count("?")
        links[i] = x.tag == "a"
        paragraphs[i] = x.tag in ("p", "br", "blockquote", "pre")
        if x.tag in _TAGS:
            out[i, _TAGS[x.tag]] = 1
        if x.attrs and ("class" in x.attrs or "id" in x.attrs or "role" in x.attrs):
            if x.attrs not in words:
                hints = [0] * len(_HINTS)
                for name, value in _ATTR.findall(x.attrs):
                    if name.lower() in ("class", "id", "role", "aria-label", "itemprop"):
                        for w in _PART.findall(value.lower()):
                            for k in _HINT.get(w, ()):
                                hints[k] = 1
                words[x.attrs] = hints
            out[i, 22:30] = words[x.attrs]
    sub = np.column_stack([own, links, paragraphs, np.ones(n)])
    for i in range(n - 1, 0, -1):
        sub[parent[i]] += sub[i]
    chars, link_chars, marks, link_n, par, size = sub.T
    total = max(chars[0], 1)
    before = np.concatenate([[0], np.cumsum(own[:, 0])[:-1]])
    first_kid: dict[int, int] = {}
    index, sibs = np.zeros(n), np.zeros(n)
    for i in range(1, n):
        p = parent[i]
        index[i] = first_kid.get(p, 0)
        first_kid[p] = int(index[i]) + 1
    for i in range(1, n):
        sibs[i] = first_kid[parent[i]]
    log = np.log1p
    out[:, 30] = log(chars)
    out[:, 31] = link_chars / np.maximum(chars, 1)
    out[:, 32] = marks / np.maximum(chars, 1) * 100
    out[:, 33] = log(chars / size)
    out[:, 34] = chars / total
    out[:, 35] = before / total
    out[:, 36] = [x.depth for x in nodes]
    out[:, 37] = index / np.maximum(sibs, 1)
    out[:, 38] = log(sibs)
    out[:, 39] = log(own[:, 0])
    out[:, 40] = log(par)
    out[:, 41] = log(link_n)
    # of the parent: text a element, share of links, and this element's share of its text
    out[:, 42] = out[parent, 33]
    out[:, 43] = out[parent, 31]
    out[:, 44] = chars / np.maximum(chars[parent], 1)
    hint = out[:, 22:30]
    for i in range(1, n):  # the nearest telling ancestor: content +, boilerplate -
        own_hint = hint[i, 0] - hint[i, 1:].max() or out[i, [8, 9]].max() - out[i, [10, 11, 12, 13, 16]].max()
        out[i, 45] = own_hint if own_hint else out[parent[i], 45]
    return out


# ------------------------------------------------------------------------------------------ boosted trees


class BoostedTrees:
    """Gradient boosting of the logistic loss with small trees on binned features; exact and deterministic."""

    def __init__(self, x: np.ndarray, y: np.ndarray, trees: int = TREES, depth: int = 4, rate: float = 0.3, bins: int = 32, penalty: float = 1.0) -> None:
        self.cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins)[1:-1])) for j in range(x.shape[1])]
        b = np.stack([np.searchsorted(cut, x[:, j], "right") for j, cut in enumerate(self.cuts)], 1)
        p = (y.mean() * len(y) + 1) / (len(y) + 2)
        self.base, self.depth = float(np.log(p / (1 - p))), depth
        odds = np.full(len(y), self.base)
        self.trees = []
        for _ in range(trees):
            p = 1 / (1 + np.exp(-odds))
            g, h = y - p, p * (1 - p)
            leaves = 1 << depth
            feature, cut, value = np.zeros(leaves, int), np.full(leaves, np.inf), np.zeros(2 * leaves)
            node = np.ones(len(y), int)
            for level in range(depth):
                lo, k = 1 << level, 1 << level
                best, at, thr = np.full(k, 1e-9), np.zeros(k, int), np.full(k, np.inf)
                for j, cuts in enumerate(self.cuts):
                    if not len(cuts):
                        continue
                    m = len(cuts) + 1
                    key = (node - lo) * m + b[:, j]
                    gs = np.bincount(key, g, k * m).reshape(k, m).cumsum(1)
                    hs = np.bincount(key, h, k * m).reshape(k, m).cumsum(1)
                    gt, ht = gs[:, -1:], hs[:, -1:]
                    gl, hl = gs[:, :-1], hs[:, :-1]
                    gain = gl**2 / (hl + penalty) + (gt - gl) ** 2 / (ht - hl + penalty) - gt**2 / (ht + penalty)
                    gain[(hl < 1) | (ht - hl < 1)] = 0
                    s = gain.argmax(1)
                    top = gain[np.arange(k), s]
                    new = top > best
                    best[new], at[new], thr[new] = top[new], j, cuts[s[new]]
                feature[lo : 2 * lo], cut[lo : 2 * lo] = at, thr
                node = 2 * node + (x[np.arange(len(y)), feature[node]] >= cut[node])
            value = np.bincount(node, g, 2 * leaves) / (np.bincount(node, h, 2 * leaves) + penalty) * rate
            odds += value[node]
            self.trees.append((feature, cut.astype(np.float32), value))

    def log_odds(self, x: np.ndarray) -> np.ndarray:
        out, rows = np.full(len(x), self.base), np.arange(len(x))
        for feature, cut, value in self.trees:
            node = np.ones(len(x), int)
            for _ in range(self.depth):
                node = 2 * node + (x[rows, feature[node]] >= cut[node])
            out += value[node]
        return out


# ----------------------------------------------------------------------------------------- training pages


def sample_page(rng: random.Random) -> str:
    """A page with known parts: elements of the article carry the attribute data-y=1, all others data-y=0."""
    syllables = "an the ou ti re da lo mi ber sch que ción ri so ne ka lu per ver eau ung ado".split()
    word = lambda: "".join(rng.choice(syllables) for _ in range(rng.randint(1, 4)))

    def sentence(lo=4, hi=18):
        return " ".join(word() + rng.choice(["", "", "", "", ","]) for _ in range(rng.randint(lo, hi))).strip(",").capitalize() + rng.choice([".", ".", ".", "!", "?"])

    def prose(lo=1, hi=6):
        return " ".join(sentence() for _ in range(rng.randint(lo, hi)))

    def el(tag, body, y, names=(), p=0.8):
        cls = f' {rng.choice(["class", "class", "id"])}="{rng.choice(names)}{rng.choice(["", "-wrap", "-1", " clearfix"])}"' if names and rng.random() < p else ""
        return f"<{tag}{cls} data-y={y}>{body}</{tag}>"

    def links(k, y=0):
        return "".join(el("li", f'<a href="/x" data-y={y}>{" ".join(word() for _ in range(rng.randint(1, 4)))}</a>', y) for _ in range(k))

    def paragraph():
        body = prose()
        if rng.random() < 0.3:
            body = f"<b data-y=1>{sentence()}</b> " + body
        if rng.random() < 0.3:
            body += f' <a href="/y" data-y=1>{word()} {word()}</a> {sentence()}'
        if rng.random() < 0.15:
            return f"<p data-y=1><b data-y=1>{body}<br data-y=1>"  # left open
        return el("p", body, 1, ("lead", "text", ""), 0.1) if rng.random() < 0.9 else el(rng.choice(["blockquote", "pre"]), body, 1)

    def article():
        parts = [el(rng.choice(["h1", "h1", "h2"]), sentence(2, 9), 1, ("title", "headline", "entry-title"), 0.3)] if rng.random() < 0.9 else []
        for _ in range(rng.choice([0, 1, 1, 2, 3, 5, 8, 12])):
            parts.append(paragraph())
            if rng.random() < 0.12:
                parts.append(el("h2", sentence(1, 6), 1))
            if rng.random() < 0.1:
                parts.append(el(rng.choice(["ul", "ol"]), "".join(el("li", prose(1, 2), 1) for _ in range(rng.randint(2, 6))), 1))
            if rng.random() < 0.08:
                parts.append(advert())
            if rng.random() < 0.05:
                parts.append(el("table", "".join(el("tr", "".join(el("td", word() + " " + word(), 1) for _ in range(3)), 1) for _ in range(3)), 1))
        if rng.random() < 0.1:
            parts.append(el("div", "".join(f'<a href="#" data-y=0>{word()}</a> ' for _ in range(4)), 0, ("share", "tags", "social")))
        return rng.choice(["", "\n", " "]).join(parts)

    def advert():
        return el(rng.choice(["div", "div", "aside", "section"]), rng.choice([sentence(), prose(1, 3), el("p", prose(1, 3), 0), f'<a href="/z" data-y=0>{sentence()}</a>']), 0, ("ad", "ads", "advert", "sponsored", "promo", "banner-ad"), 1)

    def menu():
        body = el("ul", links(rng.randint(3, 9)), 0)
        return el("nav", body, 0, ("menu", "nav", "main-nav"), 0.4) if rng.random() < 0.7 else el("div", body, 0, ("menu", "navbar", "nav", "breadcrumbs"), 0.9)

    def side():
        body = el("h3", sentence(1, 4), 0) + rng.choice([el("ul", links(rng.randint(3, 8)), 0), el("p", prose(1, 3), 0)])
        return el("aside", body, 0, ("sidebar", "related", "widget"), 0.5) if rng.random() < 0.6 else el("div", body, 0, ("sidebar", "related", "widget", "popular"), 1)

    def notice():
        return el(rng.choice(["div", "section"]), rng.choice([el("p", prose(1, 2), 0), sentence()]) + f"<button data-y=0>{word()}</button>", 0, ("cookie-notice", "consent", "notice", "alert", "newsletter", "gdpr"), 1)

    def comments():
        rows = "".join(el(rng.choice(["div", "li", "article"]), el("b", word(), 0) + el("p", prose(1, 3), 0), 0, ("comment", "reply"), 0.9) for _ in range(rng.randint(1, 6)))
        return el(rng.choice(["section", "div", "ol"]), el("h3", sentence(1, 3), 0) + rows, 0, ("comments", "discussion", "comment-list"), 1)

    def form():
        return el("form", f"<label data-y=0>{word()}</label><input data-y=0><button data-y=0>{word()}</button>" + rng.choice(["", el("p", sentence(), 0)]), 0, ("search", "subscribe", "login"), 0.5)

    def header():
        return el("header", rng.choice([el("h1", sentence(1, 3), 0), el("p", sentence(2, 6), 0), el("div", word(), 0, ("logo",), 1)]) + (menu() if rng.random() < 0.5 else ""), 0, ("header", "site-header", "masthead"), 0.4)

    def footer():
        return el(rng.choice(["footer", "footer", "footer", "div"]), rng.choice([sentence(), el("p", sentence(), 0), el("ul", links(4), 0) + el("p", sentence(), 0), prose(1, 3)]), 0, ("footer", "site-footer", "copyright"), 1)

    body = article()
    tag, names, p = rng.choice([("article", ("post", "article", "entry"), 0.3), ("article", (), 0), ("main", ("content",), 0.3), ("div", ("content", "article-body", "post", "entry-content", "main", "story"), 1), ("section", ("article", "content", "main-text"), 1)])
    main = el(tag, body, 1, names, p)
    if rng.random() < 0.3:
        main = el(rng.choice(["main", "div"]), main + (comments() if rng.random() < 0.5 else ""), 1, ("container", "main", "wrapper", "page"), 0.8)
    top = [f() for f in (header, menu, notice, advert, form) if rng.random() < 0.45]
    tail = [f() for f in (comments, side, advert, form, notice) if rng.random() < 0.35]
    rng.shuffle(top)
    rng.shuffle(tail)
    page = "".join([*top, main, *tail, footer() if rng.random() < 0.85 else ""])
    if rng.random() < 0.3:
        page = f'<div class="{rng.choice(["wrapper", "page", "container", "site"])}" data-y=1>{page}</div>'
    if rng.random() < 0.1:  # some sites wrap all of a page, or its middle, in one form
        page = f'<form action="/p" id="{rng.choice(["form1", "aspnetForm", "main", "page"])}" data-y=1>{page}</form>'
    head = f"<head><title>{sentence(2, 6)}</title><style>p{{margin:0}}</style><script>var a='<p>'</script></head>"
    return f"<!DOCTYPE html><html>{head}<body>{page}</body></html>"


def train(pages: int = TRAINING_PAGES, seed: int = 5) -> BoostedTrees:
    rng = random.Random(seed)
    xs, ys = [], []
    for _ in range(pages):
        nodes = parse(sample_page(rng))
        x = features(nodes)
        for i, node in enumerate(nodes):
            if "data-y=" in node.attrs:
                xs.append(x[i])
                ys.append("data-y=1" in node.attrs)
    return BoostedTrees(np.array(xs), np.array(ys, float))


# ------------------------------------------------------------------------------------------------ decoding

#: Log-odds under which an element and all below it are boilerplate, and the share of its parent's score it takes on.
STOP, SHARE = -1.0, 0.5


def decode(nodes: list[Node], odds: np.ndarray) -> str:
    """The text of the elements that are kept, as blocks in page order joined by two line feeds."""
    n = len(nodes)
    keep, score = np.zeros(n, bool), np.zeros(n)
    for i, x in enumerate(nodes):
        if not i:
            keep[i], score[i] = True, 0.0
            continue
        p = x.parent.order
        inline = x.tag not in BLOCK and x.tag not in NEVER
        # an element inside a block says little of its own: it goes with its block, unless it is never content
        score[i] = score[p] if inline else odds[i] + SHARE * score[p]
        keep[i] = keep[p] and x.tag not in NEVER and (inline or score[i] > STOP or x.tag in ("html", "body"))
        if x.tag in ("html", "body"):
            score[i] = 0.0
    blocks: list[str] = []
    now: list[str] = []

    def flush() -> None:
        s = _SPACE.sub(" ", entities.unescape("".join(now))).strip()
        if s:
            blocks.append(s)
        now.clear()

    stack: list = [(nodes[0], 0)]
    while stack:
        x, k = stack.pop()
        if k == 0 and x.tag in BLOCK:
            flush()
        if k < len(x.kids) and keep[x.order]:
            stack.append((x, k + 1))
            kid = x.kids[k]
            if kid.__class__ is str:
                # loose text of the page's frame belongs to the article only if the frame itself does
                if x.tag not in ("#root", "html", "body") or odds[x.order] > 0:
                    now.append(kid)
            elif kid.tag == "br":
                now.append(" ")
            elif keep[kid.order]:
                stack.append((kid, 0))
            elif kid.tag in BLOCK:
                flush()
            continue
        if x.tag in BLOCK:
            flush()
    flush()
    return "\n\n".join(blocks)


def extract(model: BoostedTrees, pages: list[str | None]) -> list[str]:
    """Main text of each page; null and empty pages have none."""
    trees = [parse(p) if p else [] for p in pages]
    xs = [features(t) for t in trees if t]
    if not xs:
        return [""] * len(pages)
    odds = np.split(model.log_odds(np.concatenate(xs)), np.cumsum([len(x) for x in xs])[:-1])
    rest = iter(odds)
    return [decode(t, next(rest)) if t else "" for t in trees]


def extract_main_text(df: DataFrame, model: BoostedTrees | None = None, html_col: str = "html") -> DataFrame:
    """df without html_col, with text (the main text; empty if there is none) and n_chars (its code points).  Each row
    is judged on its own: repeated rows give repeated results, an empty table an empty one, other columns pass
    through.  Columns of df named text or n_chars are an error."""
    rest = [x for x in df.columns if x != html_col]
    if clash := {"text", "n_chars"} & set(rest):
        raise ValueError(f"columns named {sorted(clash)} are there already")
    trees = model or train()
    df = df.select(*(f"`{x}`" for x in rest), F.col(f"`{html_col}`").cast("string").alias(html_col))

    def run(batches):
        for b in batches:
            for some in c.slices([b], html_col, 1_000_000):
                text = extract(trees, some.column(html_col).to_pylist())
                yield pa.RecordBatch.from_arrays([*(some.column(x) for x in rest), pa.array(text, pa.string()), pa.array(list(map(len, text)), pa.int64())], names=[*rest, "text", "n_chars"])

    return df.mapInArrow(run, df.select(*(f"`{x}`" for x in rest), F.lit("").alias("text"), F.lit(0).cast("long").alias("n_chars")).schema)
