"""Main text of web pages by gradient-boosted trees over DOM nodes with a hierarchical decoding.

A page becomes a tree of block elements and text runs; inline elements are part of the run they stand in. Each node is described by its tag, its attribute
tokens, depth, siblings, links and the density of text in its subtree. Boosted trees give every node the log odds of being main text, and a pass
over the tree picks the best labelling in which main text may end inside an article but never begins again below something removed.

The trees are fitted on a bounded number of given pages: pages whose markup names the article are rewritten with other tags, attributes and
surroundings, so the model learns from structure and attribute words too, not from one tag.

Defined cases: a null or empty page gives an empty text; broken markup is closed where the next block opens or the page ends; repeated rows and null ids are carried along; without
any page that names an article the markup rule itself decides; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import html as entities
import random
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import text_of, through_arrow

# Elements by what they do to text.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Scripts and styles, what is shown only without scripts, controls of forms, and titles of windows and drawings.
DROPPED = frozenset("script style noscript template iframe select textarea title datalist option head".split())
RAW = frozenset("script style textarea title noscript iframe".split())
INLINE = frozenset(
    "a abbr b bdi bdo big cite code data del dfn em font i ins kbd label mark q s samp small span strike strong sub sup time tt u var wbr br img button object canvas audio video picture "
    "math mrow mi mn mo ms mtext mfrac msqrt mroot msub msup msubsup munder mover svg g text tspan".split()
)
CLOSES_P = frozenset(
    "address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split()
)
TAGS = ("article", "main", "section", "div", "p", "h", "ul", "li", "nav", "header", "footer", "aside", "form", "table", "body", "blockquote", "pre", "figure")
#: Attribute words by meaning; a class or id is cut into words before the comparison.
WORDS = {
    "content": "article content main post entry story text body page hentry blog news",
    "menu": "nav navigation menu menubar breadcrumb breadcrumbs tabs toc pagination pager",
    "head": "header head masthead topbar logo branding",
    "foot": "footer foot copyright legal bottom colophon",
    "side": "sidebar side aside widget related recommended trending popular tags",
    "advert": "ad ads advert adverts advertisement advertising sponsor sponsored promo promoted banner dfp",
    "notice": "notice cookie cookies consent gdpr alert modal popup overlay newsletter subscribe subscription paywall privacy warning message",
    "comment": "comment comments commentlist disqus reply replies respond discussion reviews feedback",
    "social": "share sharing social follow twitter facebook",
    "form": "form search login signup contact",
}
_GROUP = {w: g for g, ws in enumerate(WORDS.values()) for w in ws.split()}
_MARKUP = re.compile(r"<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*(?:\"|\Z)|'[^']*(?:'|\Z))*)(?:>|\Z)|<[!?][^>]*(?:>|\Z)", re.S)
_ATTRIBUTE = re.compile(r"""(class|id|role|itemprop|aria-label|data-component|hidden)\s*(?:=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""", re.I)
_CUT = re.compile(r"[A-Z]?[a-z]+|[A-Z]+(?![a-z])")
_ENDS = {t: re.compile(rf"<(/?){t}(?=[\s/>])[^>]*>", re.I) for t in DROPPED}
_TAG_AT = {t: i for i, t in enumerate(TAGS)}
N_TAGS, N_WORDS = len(TAGS), len(WORDS)


@dataclass(slots=True)
class Node:
    """A block element, or a run of text (tag 'text') in its place among its siblings."""

    tag: str
    parent: int
    depth: int
    words: int = 0  # bit set over WORDS
    place: int = 0  # among the parent's children
    children: int = 0
    text: str = ""
    links: int = 0  # characters inside links
    label: int = 0  # in training


def _behind(page: str, tag: str, at: int) -> int:
    """The place behind the end of an element whose start tag ends at `at`. Elements other than raw text may hold elements of their own kind; one that never ends
    takes nothing with it unless it is raw text."""
    depth, here = 1, at
    for m in _ENDS[tag].finditer(page, at):
        if m[1]:
            depth -= 1
            if not depth:
                return m.end()
        elif tag not in RAW and not m[0].endswith("/>"):
            depth += 1
        here = m.end() if m[1] else here
    return len(page) if tag in RAW and here == at else here


def parse(page: str, label_of: dict[str, int] | None = None) -> list[Node]:
    """Nodes in page order, parents first. `label_of` gives the training label that an id in the markup stands for."""
    nodes = [Node("body", -1, 0)]
    stack: list[tuple[str, int]] = [("body", 0)]  # open elements; inline ones point to the block around them
    run: list[str] = []
    links = [0, 0]  # open links, characters in them
    block = 0

    def flush() -> None:
        if run:
            text = " ".join("".join(run).split())
            if text:
                up = nodes[block]
                nodes.append(Node("text", block, up.depth + 1, 0, up.children, 0, text, links[1], up.label))
                up.children += 1
            run.clear()
        links[1] = 0

    def pop_to(at: int) -> None:
        nonlocal block
        if any(i != block or t not in INLINE for t, i in stack[at:]):
            flush()
        for t, _ in stack[at:]:
            if t == "a":
                links[0] = max(0, links[0] - 1)
        del stack[at:]
        block = stack[-1][1]

    at, end = 0, len(page)
    while at < end:
        found = page.find("<", at)
        if found < 0:
            found = end
        if found > at:
            piece = entities.unescape(page[at:found])
            run.append(piece)
            if links[0]:
                links[1] += len(piece)
        if found == end:
            break
        match = _MARKUP.match(page, found)
        if match is None:
            run.append("<")
            at = found + 1
            continue
        at = match.end()
        tag = match[2]
        if tag is None:
            continue
        tag = tag.lower()
        if match[1]:
            if tag == "body" or tag == "html":
                continue
            opened = next((k for k in range(len(stack) - 1, 0, -1) if stack[k][0] == tag), None)
            if opened is not None and (tag not in INLINE or stack[opened][1] == block):
                pop_to(opened)
            elif tag == "p":
                flush()
            continue
        if tag in DROPPED:
            if tag == "head":
                continue
            if tag not in INLINE:
                run.append(" ")
            at = _behind(page, tag, at)
            continue
        if tag in ("html", "body"):
            continue
        if tag in VOID:
            if tag == "hr":
                flush()
            else:
                run.append(" ")
            continue
        if tag in INLINE:
            stack.append((tag, block))
            if tag == "a":
                links[0] += 1
            continue
        if tag in CLOSES_P:
            # a paragraph that is still open inside this block ends here, with the inline elements in it
            opened = next((k for k in range(len(stack) - 1, 0, -1) if stack[k][0] not in INLINE), 0)
            if opened and stack[opened][0] == "p":
                pop_to(opened)
        if tag in ("li", "dt", "dd", "tr", "td", "th", "option"):
            same = {"dt": ("dt", "dd"), "dd": ("dt", "dd"), "td": ("td", "th"), "th": ("td", "th"), "tr": ("tr", "td", "th")}.get(tag, (tag,))
            for k in range(len(stack) - 1, 0, -1):
                if stack[k][0] in same:
                    pop_to(k)
                    if tag != "tr" or stack[-1][0] not in same:
                        break
                elif stack[k][0] in ("ul", "ol", "dl", "table", "menu"):
                    break
        flush()
        up = nodes[block]
        bits, label = 0, up.label
        if match[3]:
            for name, a, b, c in _ATTRIBUTE.findall(match[3]):
                value = a or b or c
                if label_of is not None and value in label_of:
                    label = label_of[value]
                    continue
                for word in _CUT.findall(value):
                    g = _GROUP.get(word.lower())
                    if g is not None:
                        bits |= 1 << g
        nodes.append(Node(tag, block, up.depth + 1, bits, up.children, label=label))
        up.children += 1
        block = len(nodes) - 1
        stack.append((tag, block))
    flush()
    return nodes


def features(nodes: list[Node]) -> np.ndarray:
    """One row per node: tags and attribute words of the node and of those above it, then numbers."""
    n = len(nodes)
    size, linked, inner, runs, commas = (np.zeros(n) for _ in range(5))
    tag = np.full(n, -1, dtype=np.int64)
    for i, x in enumerate(nodes):
        if x.tag == "text":
            size[i], linked[i], runs[i] = len(x.text), x.links, 1
            commas[i] = x.text.count(",") + x.text.count(".")
            tag[i] = tag[x.parent]
        else:
            tag[i] = _TAG_AT.get("h" if x.tag[0] == "h" and x.tag[1:].isdigit() else "ul" if x.tag in ("ol", "dl", "menu") else "table" if x.tag in ("tr", "td", "th", "tbody") else x.tag, -1)
    own = size.copy()
    parent = np.array([x.parent for x in nodes])
    for i in range(n - 1, 0, -1):  # subtree sums: children come after their parents
        p = parent[i]
        size[p] += size[i]
        linked[p] += linked[i]
        inner[p] += inner[i] + 1
        runs[p] += runs[i]
        commas[p] += commas[i]
    words = np.array([x.words for x in nodes], dtype=np.int64)
    above_tags, above_words = np.zeros(n, dtype=np.int64), np.zeros(n, dtype=np.int64)
    for i in range(1, n):
        p = parent[i]
        above_tags[i] = above_tags[p] | (1 << tag[p] if tag[p] >= 0 else 0)
        above_words[i] = above_words[p] | words[p]
    total = max(size[0], 1)
    before = np.cumsum(own) - own
    siblings = np.array([nodes[p].children if p >= 0 else 1 for p in parent])
    place = np.array([x.place for x in nodes])
    up = np.maximum(parent, 0)
    numbers = np.column_stack([
        np.array([x.depth for x in nodes]), place, siblings, place / np.maximum(siblings, 1), np.array([x.children for x in nodes]),
        own, size, size / total, size / (inner + 1), linked / np.maximum(size, 1), commas / np.maximum(size, 1), runs, size / np.maximum(runs, 1),
        before / total, size[up] / (inner[up] + 1), linked[up] / np.maximum(size[up], 1), siblings == 1, np.array([x.tag == "text" for x in nodes]),
    ])
    bits = lambda v, k: (v[:, None] >> np.arange(k)) & 1
    return np.column_stack([bits(np.where(tag >= 0, 1 << np.maximum(tag, 0), 0), N_TAGS), bits(above_tags, N_TAGS), bits(words, N_WORDS), bits(above_words, N_WORDS), numbers]).astype(np.float32)


@dataclass
class Boosted:
    """Boosted regression trees on binned features for the logistic loss; trees are complete, stored level by level."""

    depth: int = 4
    rounds: int = 40
    rate: float = 0.3
    base: float = 0.0
    feature: list[np.ndarray] = field(default_factory=list)
    cut: list[np.ndarray] = field(default_factory=list)
    leaf: list[np.ndarray] = field(default_factory=list)

    def fit(self, x: np.ndarray, y: np.ndarray, bins: int = 32) -> Boosted:
        n, f = x.shape
        edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins)[1:-1])) for j in range(f)]
        binned = np.column_stack([np.searchsorted(e, x[:, j], side="left") for j, e in enumerate(edges)]).astype(np.int64)
        flat = binned + np.arange(f) * bins
        mean = min(max(y.mean(), 1e-3), 1 - 1e-3)
        self.base = float(np.log(mean / (1 - mean)))
        score = np.full(n, self.base)
        for _ in range(self.rounds):
            p = 1 / (1 + np.exp(-score))
            g, h = p - y, p * (1 - p) + 1e-6
            at = np.zeros(n, dtype=np.int64)
            feature, cut = [], []
            for level in range(self.depth):
                count = 1 << level
                keys = (flat + (at * f * bins)[:, None]).ravel()
                sums = [np.bincount(keys, weights=np.repeat(v, f), minlength=count * f * bins).reshape(count, f, bins).cumsum(axis=2) for v in (g, h)]
                all_g, all_h = sums[0][:, :1, -1:], sums[1][:, :1, -1:]
                gain = sums[0] ** 2 / (sums[1] + 1) + (all_g - sums[0]) ** 2 / (all_h - sums[1] + 1)
                gain[(sums[1] < 1) | (all_h - sums[1] < 1)] = -1
                best = gain.reshape(count, -1).argmax(axis=1)
                j, b = best // bins, best % bins
                dead = gain.reshape(count, -1).max(axis=1) <= 0
                value = np.array([np.inf if d or bb >= len(edges[jj]) else edges[jj][bb] for jj, bb, d in zip(j, b, dead, strict=True)])
                feature.append(j)
                cut.append(value)
                at = at * 2 + (x[np.arange(n), j[at]] > value[at])
            count = 1 << self.depth
            leaf = -self.rate * np.bincount(at, weights=g, minlength=count) / (np.bincount(at, weights=h, minlength=count) + 1)
            score += leaf[at]
            self.feature.append(np.concatenate(feature))
            self.cut.append(np.concatenate(cut))
            self.leaf.append(leaf)
        return self

    def score(self, x: np.ndarray) -> np.ndarray:
        """Log odds of each row."""
        out = np.full(len(x), self.base)
        rows = np.arange(len(x))
        for feature, cut, leaf in zip(self.feature, self.cut, self.leaf, strict=True):
            at = np.zeros(len(x), dtype=np.int64)
            for level in range(self.depth):
                node = at + (1 << level) - 1
                at = at * 2 + (x[rows, feature[node]] > cut[node])
            out += leaf[at]
        return out


def decode(nodes: list[Node], odds: np.ndarray) -> np.ndarray:
    """Which nodes are main text in the best consistent labelling.

    From the root down a branch is outside, then may become main text, then may be removed: outside leads to all three, main text to itself and removed, removed only
    to itself. Text outside counts as left out.
    """
    n = len(nodes)
    is_text = np.array([x.tag == "text" for x in nodes])
    sums = np.column_stack([np.where(is_text, -odds, 0.0), odds, -odds])  # outside, main, removed
    parent = [x.parent for x in nodes]
    for i in range(n - 1, 0, -1):
        o, c, r = sums[i]
        p = parent[i]
        sums[p, 0] += max(o, c, r)
        sums[p, 1] += max(c, r)
        sums[p, 2] += r
    state = np.zeros(n, dtype=np.int64)
    for i in range(1, n):
        s = state[parent[i]]
        state[i] = s + int(np.argmax(sums[i, s:]))
    return state == 1


def body_of(nodes: list[Node], main: np.ndarray) -> str:
    return "\n\n".join(x.text for x, m in zip(nodes, main, strict=True) if m and x.tag == "text")


# --- training pages -------------------------------------------------------------------------------------------------------------

_ARTICLE = re.compile(r"<(article|main)\b([^>]*)>(.*?)(?:</\1\s*>|(?=<footer\b)|\Z)", re.S | re.I)
#: Wrappings for main text, and boilerplate that pages carry around and inside it. X stands for the content, T for words of the page.
_WRAPS = (
    '<article id="yes">X</article>', '<main id="yes">X</main>', '<main><article id="yes">X</article></main>', '<div class="post-content" id="yes">X</div>', '<div class="main"><div class="entry" id="yes">X</div></div>',
    '<section class="story-body" id="yes">X</section>', '<div><div class="wrap"><div id="yes">X</div></div></div>', '<article class="post" id="yes"><section>X</section></article>',
)
_EXTRAS = (
    '<header id="no" class="site-header"><a href="/">T</a><p>T</p></header>', '<nav id="no"><ul><li><a href="/">T</a></li><li><a href="/">T</a></li><li><a href="/">T</a></li></ul></nav>',
    '<div class="menu" id="no"><a href="/">T</a> <a href="/">T</a> <a href="/">T</a></div>', '<aside id="no"><h3>T</h3><p>T T</p></aside>', '<div class="sidebar" id="no"><h3>T</h3><ul><li><a href="/">T</a></li></ul></div>',
    '<div class="ad" id="no">T T</div>', '<div class="advert banner" id="no"><p>T T T</p></div>', '<div class="cookie-notice" id="no"><p>T T</p></div>', '<div role="alert" class="notice" id="no">T T</div>',
    '<form id="no"><label>T</label><input name="q"><p>T</p></form>', '<section class="comments" id="no"><h2>T</h2><div class="comment"><p>T T T</p></div><div class="comment"><p>T T</p></div></section>',
    '<div class="comment-list" id="no"><p>T T T T</p><p>T T</p></div>', '<div class="related" id="no"><ul><li><a href="/">T</a></li><li><a href="/">T</a></li></ul></div>', '<div class="share" id="no"><a href="/">T</a> <a href="/">T</a></div>',
    '<footer id="no"><p>T</p></footer>', '<div class="footer" id="no"><p>T</p><a href="/">T</a></div>', '<div class="newsletter" id="no"><p>T T</p></div>',
)
#: Beginnings of names that say nothing of the kind of a block.
_BESIDE = ("page-", "main-", "content-", "post-", "site ", "blog-", "block ", "news-", "body-")
#: What articles hold besides paragraphs.
_INSIDE = (
    "<ul><li>T T T</li><li>T T</li><li>T</li></ul>", "<ol><li>T T</li><li>T T T</li></ol>", "<h2>T</h2>", "<h3>T</h3><p>T T</p>", "<blockquote><p>T T T</p></blockquote>", "<pre>T T</pre>",
    "<table><tr><th>T</th><td>T</td></tr><tr><th>T</th><td>T</td></tr></table>", "<div><p>T T</p><p>T T T</p></div>", "<section><h2>T</h2><p>T T T</p></section>", "<figure><figcaption>T T</figcaption></figure>",
    '<p>T <a href="/">T</a> T</p>', '<ul><li><a href="/">T</a> T T</li><li>T T</li></ul>', "<dl><dt>T</dt><dd>T T</dd></dl>",
)


def training_rows(pages: list[str], variants: int = 4, seed: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Nodes of the pages that name their article, as they are and rewritten, with labels."""
    rng = random.Random(seed)
    xs, ys = [], []
    labels = {"yes": 1, "no": 0}
    for page in pages:
        found = _ARTICLE.search(page)
        if not found:
            continue
        inner = found[3]
        marked = page[: found.start(2)] + found[2] + ' id="yes"' + page[found.end(2) :]
        said = [w for w in re.sub(r"<[^>]*>", " ", inner).split() if "<" not in w and ">" not in w] or ["word"]

        def words(m: re.Match) -> str:  # a few or many words of the page, so that length alone tells little
            k = rng.randrange(len(said))
            return " ".join(said[k : k + rng.choice((1, 2, 4, 9, 20, 40))])

        def named(m: re.Match) -> str:  # words of the content also stand in names of what is around it
            return f'class="{rng.choice(_BESIDE)}' if rng.random() < 0.4 else m[0]

        fill = lambda s: re.sub(r"\bT\b", words, re.sub(r'class="', named, s))
        versions = [marked]
        for _ in range(variants):
            parts = re.split(r"(?<=</p>)", inner)
            for _ in range(rng.choice((0, 0, 1, 2))):  # some boilerplate sits inside the article
                parts.insert(rng.randrange(len(parts) + 1), fill(rng.choice(_EXTRAS[3:-3])))
            for _ in range(rng.choice((0, 1, 2, 4))):  # and articles hold more than paragraphs
                parts.insert(rng.randrange(len(parts) + 1), fill(rng.choice(_INSIDE)))
            front = "".join(fill(x) for x in rng.sample(_EXTRAS, rng.randrange(4)))
            back = "".join(fill(x) for x in rng.sample(_EXTRAS, rng.randrange(4)))
            core = rng.choice(_WRAPS).replace("X", "".join(parts))
            versions.append(f"<html><body>{front}{core}{back}</body></html>" if rng.random() < 0.7 else page[: found.start()] + front + core + back + page[found.end() :])
        for version in versions:
            nodes = parse(version, labels)
            xs.append(features(nodes)[1:])
            ys.append(np.array([x.label for x in nodes])[1:])
    if not xs:
        return np.zeros((0, 1), dtype=np.float32), np.zeros(0)
    return np.concatenate(xs), np.concatenate(ys).astype(float)


def fit(pages: DataFrame, sample_pages: int = 200, longest: int = 100_000, seed: int = 5) -> Boosted | None:
    """Trees from a bounded number of pages of bounded length, the first by a hash of the id; scoring has no such bound."""
    rows = pages.select(F.col("page_id").cast("bigint"), F.col("html").cast("string")).where(F.length("html").between(1, longest))
    # about twice as many pages as needed leave their tasks, in all and at any size of the table
    h, n = F.xxhash64("page_id", F.lit(seed)), rows.count()
    some = rows.where(F.pmod(h, F.lit(1 << 30)) < F.lit(min(1 << 30, int((1 << 30) * (2 * sample_pages + 64) / max(n, 1)))))
    chosen = some.orderBy(h, "page_id", "html").limit(sample_pages).collect()
    x, y = training_rows([r.html for r in chosen])
    return Boosted().fit(x, y) if len(y) and 0 < y.mean() < 1 else None


def by_markup(nodes: list[Node]) -> np.ndarray:
    """Without a model: all text that no element or attribute of boilerplate encloses."""
    odds = [1.0]
    away = [False]
    for x in nodes[1:]:
        away.append(away[x.parent] or x.tag in ("nav", "header", "footer", "aside", "form") or bool(x.words >> 1))
        odds.append(-1.0 if away[-1] else 1.0)
    return decode(nodes, np.array(odds))


def main_text(pages: DataFrame, model: Boosted | None, together: int = 128) -> DataFrame:
    """page_id, url, text, n_chars of every page."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for batch in batches:
            texts = []
            held = batch.column(2).to_pylist()
            for at in range(0, len(held), together):
                trees = [parse(p) for p in held[at : at + together]]
                if model is None:
                    texts += [body_of(t, by_markup(t)) for t in trees]
                    continue
                odds = model.score(np.concatenate([features(t) for t in trees]))
                for tree, part in zip(trees, np.split(odds, np.cumsum([len(t) for t in trees])[:-1]), strict=True):
                    texts.append(body_of(tree, decode(tree, part)))
            yield {"page_id": batch.column(0), "url": batch.column(1), "text": texts, "n_chars": [len(t) for t in texts]}

    rows = pages.select(F.col("page_id").cast("bigint"), F.col("url").cast("string"), text_of("html").alias("html"))
    return through_arrow(rows, kernel, "page_id bigint, url string, text string, n_chars bigint")


def extract(pages: DataFrame, **options: int) -> DataFrame:
    return main_text(pages, fit(pages, **options))
