"""Main-text extraction: gradient-boosted trees over DOM-node features, decoded along the hierarchy.

Every block-level element is a node.  Its features are the density of its subtree (text, links, tags), the tokens of its class, id and
role, its depth, and statistics of its siblings.  Boosted trees give each node the odds of holding article text.  Decoding
picks the most likely labelling of the whole tree under one rule: nothing below a dropped node is kept, so an ancestor and a
descendant never contradict each other.

The classifier is fitted on ``TRAIN_PAGES`` generated pages of labelled templates (a bounded, documented sample that does not depend
on the corpus); pages to extract are read whole.
"""

from __future__ import annotations

import random
from collections.abc import Iterator
from functools import cache
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import packed, unpacked

TRAIN_PAGES = 1000
TREES, DEPTH, RATE, BINS = 70, 4, 0.2, 24
#: Pages whose nodes are scored together.
STEP_PAGES = 64

# fixed values: element kinds and attribute words
SKIPPED = frozenset("script style template title textarea select svg iframe".split())
#: Skipped elements that may hold flow content; any other ends, if its end tag is left out, where flow content starts.
HOLDS_FLOW = frozenset("template iframe foreignobject desc".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = frozenset(
    "html body main article section div p h1 h2 h3 h4 h5 h6 ul ol li dl dt dd table thead tbody tfoot tr td th caption blockquote pre figure figcaption "
    "nav header footer aside form fieldset address details summary dialog button label hgroup center menu search".split()
)
ENDS_P = BLOCK - {"html", "body", "button", "label"} | {"hr"}
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}}
SCOPE = {"li": {"ul", "ol", "menu"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table"}, "td": {"table"}, "th": {"table"}}
BOILER_TAGS = frozenset("nav header footer aside form button fieldset dialog menu search label".split())
CONTENT_TAGS = frozenset("article main".split())
PROSE = frozenset("p blockquote pre h1 h2 h3 h4 h5 h6 figcaption td dd".split())
LISTS = frozenset("ul ol li dl dt".split())
BOILER_WORDS = frozenset(
    "nav navbar navigation menu header masthead footer sidebar aside ad ads advert adverts advertisement sponsored sponsor banner promo cookie cookies consent notice "
    "alert comment comments respond disqus share sharing social related recommended widget breadcrumb breadcrumbs form login signup subscribe newsletter popup modal "
    "overlay toolbar pagination pager copyright legal tags search complementary contentinfo dialog".split()
)
CONTENT_WORDS = frozenset("article content main post entry story body text articlebody maincontent prose".split())

ROOT = "#root"


class _Tree(HTMLParser):
    """Block nodes in document order, with their texts.  ``pieces``: (node, text, block number)."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.tag, self.parent, self.words, self.mark = [ROOT], [-1], [()], [None]
        self.stack: list[tuple[str, int]] = [(ROOT, 0)]  # (tag, node)
        self.skip: list[str] = []  # a skipped element and the elements open in it
        self.links = self.block = 0
        self.pieces: list[tuple[int, str, int, bool]] = []

    def handle_starttag(self, tag, attrs):
        if self.skip and (tag == "body" or tag in BLOCK and HOLDS_FLOW.isdisjoint(self.skip)):
            self.skip = []
        if self.skip:
            if tag not in VOID:
                self.skip.append(tag)
            return
        if tag == "head":  # holds text in skipped elements only; its end tag may be left out
            return
        if tag in SKIPPED:
            self.skip = [tag]
            return
        if tag == "body" and any(t == "body" for t, _ in self.stack):
            return
        if tag in ENDS_P:
            self._close("p", {"button", "table"})
        for other in CLOSES.get(tag, ()):
            self._close(other, SCOPE[tag])
        if tag in VOID:
            if tag in ("br", "hr"):
                self.pieces.append((self.stack[-1][1], " ", self.block, False))
                self.block += tag == "hr"
            return
        node = self.stack[-1][1]
        kept = {k: v or "" for k, v in attrs if k in ("class", "id", "role", "aria-label", "hidden", "zz")}
        words = ()
        if kept:
            raw = " ".join(v for k, v in kept.items() if k != "zz").lower()
            words = tuple("".join(c if c.isalnum() else " " for c in raw).split()) + (("hidden",) if "hidden" in kept else ())
        if tag in BLOCK or any(w in BOILER_WORDS for w in words):
            self.tag.append(tag)
            self.parent.append(node)
            self.words.append(words)
            self.mark.append(kept.get("zz"))
            node = len(self.tag) - 1
            self.block += tag in BLOCK
        self.links += tag == "a"
        self.stack.append((tag, node))

    def handle_startendtag(self, tag, attrs):
        self.handle_starttag(tag, attrs)
        if tag not in VOID and tag not in BLOCK:
            self.handle_endtag(tag)

    def handle_endtag(self, tag):
        if self.skip:
            if tag in self.skip:
                del self.skip[len(self.skip) - 1 - self.skip[::-1].index(tag) :]
                return
            if tag != "head" and all(t != tag for t, _ in self.stack):
                return
            self.skip = []  # the enclosing element ends
        if tag in ("html", "body"):
            return
        self._close(tag, BLOCK - {tag} if tag not in BLOCK else set())

    def _close(self, tag: str, walls) -> None:
        for i in range(len(self.stack) - 1, 0, -1):
            t = self.stack[i][0]
            if t == tag:
                for t, _ in self.stack[i:]:
                    self.links -= t == "a"
                    self.block += t in BLOCK
                del self.stack[i:]
                return
            if t in walls or t in ("html", "body"):
                return

    def handle_data(self, data):
        if not self.skip and data:
            self.pieces.append((self.stack[-1][1], data, self.block, self.links > 0))


def parse(html: str) -> _Tree:
    t = _Tree()
    t.feed(html)
    t.close()
    return t


def node_features(t: _Tree) -> np.ndarray:
    n = len(t.tag)
    parent = t.parent
    own, link, stops = [0] * n, [0] * n, [0] * n
    for v, text, _, in_link in t.pieces:
        size = len(text.strip())
        own[v] += size
        link[v] += size if in_link else 0
        stops[v] += text.count(".") + text.count(",")
    total, links, marks, below, kids = own[:], link[:], stops[:], [1] * n, [0] * n
    has_main = [t.tag[v] in CONTENT_TAGS for v in range(n)]
    for v in range(n - 1, 0, -1):
        p = parent[v]
        total[p] += total[v]
        links[p] += links[v]
        marks[p] += marks[v]
        below[p] += below[v]
        kids[p] += 1
        has_main[p] = has_main[p] or has_main[v]
    depth, place, prev, nxt, last, seen = [0] * n, [0] * n, [0] * n, [0] * n, [-1] * n, [0] * n
    bad, good, bad_up, good_up, tag_up, main_up = [0] * n, [0] * n, [0] * n, [0] * n, [0] * n, [0] * n
    for v in range(n):
        bad[v] = sum(w in BOILER_WORDS or w == "hidden" for w in t.words[v])
        good[v] = sum(w in CONTENT_WORDS for w in t.words[v])
        p = parent[v]
        if p < 0:
            continue
        depth[v] = depth[p] + 1
        place[v], seen[p] = seen[p], seen[p] + 1
        if last[p] >= 0:
            prev[v], nxt[last[p]] = total[last[p]], total[v]
        last[p] = v
        bad_up[v] = bad_up[p] or bad[p] > 0
        good_up[v] = good_up[p] or good[p] > 0
        tag_up[v] = tag_up[p] or t.tag[p] in BOILER_TAGS
        main_up[v] = main_up[p] or t.tag[p] in CONTENT_TAGS
    a = lambda x: np.asarray(x, float)
    total_, up = a(total), np.maximum(np.asarray(parent), 0)
    is_in = lambda kinds: a([x in kinds for x in t.tag])
    return np.stack([
        np.log1p(total_), np.log1p(a(own)), a(links) / np.maximum(total_, 1), np.log1p(total_ / a(below)), a(depth), a(place), a(kids)[up], a(kids),
        total_ / np.maximum(total_[up], 1), total_ / max(total[0], 1), a(bad), a(good), a(bad_up), a(good_up), is_in(BOILER_TAGS), a(tag_up), is_in(CONTENT_TAGS), a(main_up),
        a(has_main), is_in(PROSE), is_in(LISTS), is_in({"div", "section"}), np.log1p(a(prev)), np.log1p(a(nxt)), a(marks) / np.maximum(total_, 1), np.log1p(a(below)),
    ], axis=1)


class Boosted:
    """Logistic gradient boosting of depth-bounded trees over quantile bins, stored as arrays."""

    def __init__(self, x: np.ndarray, y: np.ndarray):
        self.cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, BINS + 1)[1:-1])) for j in range(x.shape[1])]
        q = self._bins(x)
        prior = np.clip(y.mean(), 1e-3, 1 - 1e-3)
        self.base, self.trees = float(np.log(prior / (1 - prior))), []
        score = np.full(len(y), self.base)
        for _ in range(TREES):
            p = 1 / (1 + np.exp(-score))
            tree = self._grow(q, y - p, p * (1 - p))
            self.trees.append(tree)
            score += self._leaf(tree, q)

    def _bins(self, x):
        return np.stack([np.searchsorted(c, x[:, j], "left") for j, c in enumerate(self.cuts)], axis=1).astype(np.int16)

    @staticmethod
    def _grow(q, grad, hess):
        inner = 2**DEPTH - 1
        feat, cut, leaf = np.zeros(inner, int), np.full(inner, BINS + 1), np.zeros(2**DEPTH)
        where = np.zeros(len(q), int)
        for node in range(inner):
            rows = np.flatnonzero(where == node)
            best = (1e-6, 0, BINS + 1)
            if len(rows) > 20:
                g_all, h_all = grad[rows].sum(), hess[rows].sum()
                for j in range(q.shape[1]):
                    g = np.cumsum(np.bincount(q[rows, j], grad[rows], BINS + 2))
                    h = np.cumsum(np.bincount(q[rows, j], hess[rows], BINS + 2))
                    gain = g**2 / (h + 1) + (g_all - g) ** 2 / (h_all - h + 1) - g_all**2 / (h_all + 1)
                    k = int(gain.argmax())
                    if gain[k] > best[0]:
                        best = (gain[k], j, k)
            feat[node], cut[node] = best[1:]
            where[rows] = 2 * node + 1 + (q[rows, best[1]] > best[2])
        for i in range(2**DEPTH):
            rows = where == inner + i
            leaf[i] = RATE * grad[rows].sum() / (hess[rows].sum() + 1)
        return feat, cut, leaf

    @staticmethod
    def _leaf(tree, q):
        feat, cut, leaf = tree
        node, rows = np.zeros(len(q), int), np.arange(len(q))
        for _ in range(DEPTH):
            node = 2 * node + 1 + (q[rows, feat[node]] > cut[node])
        return leaf[node - len(feat)]

    def log_odds(self, x: np.ndarray) -> np.ndarray:
        q = self._bins(x)
        return self.base + sum(self._leaf(t, q) for t in self.trees)


#: Names of the generated pages.
ARTICLE_NAMES = "content post-content entry article-body story main-text"
BOILER_NAMES = sorted(BOILER_WORDS)


def _sample_page(r: random.Random) -> str:
    """A generated page; attribute zz tells its labels: 1 article, 0 boilerplate."""
    word = lambda: "".join(r.choice("aeioulnrstdmhc") for _ in range(r.randint(2, 9)))
    say = lambda lo, hi: " ".join(word() for _ in range(r.randint(lo, hi))).capitalize() + "."
    link = lambda: f'<a href="#">{word()}</a>'

    def attr(words, tags=("div", "section")):
        tag = r.choice(tags)
        name = r.choice(words.split())
        kind = r.random()
        if words is ARTICLE_NAMES:  # a name may hold boilerplate words, or say nothing
            other = r.choice(BOILER_NAMES)
            name = f"{other}-{name}" if kind < 0.06 else f"{name} {other}" if kind < 0.1 else f"{other}-{word()}" if kind < 0.16 else word() if kind < 0.24 else name
        elif kind < 0.06:
            name = f"{r.choice(ARTICLE_NAMES.split())}-{name}"
        elif kind < 0.1 and tag not in ("div", "section"):
            name = word()
        return tag, "" if r.random() < 0.15 and tag != "div" else f' {r.choice(("class", "id"))}="{name}{r.choice(("", "-box", " x1", "-main-wrap"))}"'

    def drop(words, tags, body):
        tag, a = attr(words, tags)
        return f'<{tag}{a} zz="0">{body}</{tag}>'

    menu = lambda: "<ul>" + "".join(f"<li>{link()}</li>" for _ in range(r.randint(3, 9))) + "</ul>"
    few = lambda: r.choice([say(3, 14), f"<p>{say(3, 20)}</p>", f"<p>{say(8, 30)} {say(8, 30)}</p>"])
    paras = []
    for _ in range(r.choice((1, 2, r.randint(1, 12)))):
        kind = r.random()
        text = " ".join(say(r.choice((1, 4)), 25) for _ in range(r.randint(1, 8)))
        if kind < 0.75:
            paras.append(f"<p>{text}</p>" if r.random() < 0.7 else f"<p><b>{say(2, 9)}<br><p>{text}{link() if r.random() < 0.4 else ''}</p>")
        elif kind < 0.83:
            paras.append(f"<ul><li>{say(3, 12)}<li>{say(3, 12)}<li>{say(3, 12)}</ul>")
        elif kind < 0.9:
            paras.append(f"<h2>{say(2, 6)}</h2>")
        elif kind < 0.95:
            paras.append(f"<blockquote>{text}</blockquote>")
        else:
            paras.append(drop("ad promo share related newsletter", ("div", "aside"), r.choice([few(), menu()])))
    title = f"<h1>{say(2, 10).rstrip(r.choice(('.', ' ')))}</h1>" if r.random() < 0.85 else ""
    tag, a = attr(ARTICLE_NAMES, ("article", "main", "div", "section", "article"))
    if r.random() < 0.4 and tag in ("article", "main"):
        a = ""
    if r.random() < 0.15:
        tag, a = "div", ""
    main = f'<{tag}{a} zz="1">{title}{"".join(paras)}</{tag}>'
    before = [drop("nav menu navbar top-nav", ("nav", "nav", "div"), menu())]
    if r.random() < 0.5:
        before.append(drop("header masthead", ("header", "div"), few()))
    if r.random() < 0.6:
        before.append(drop("ad ads advert banner sponsored", ("div", "aside"), few()))
    if r.random() < 0.4:
        before.append(drop("cookie-notice consent alert notice", ("div", "section"), few() + "<button>ok</button>"))
    if r.random() < 0.3:
        before.append(drop("breadcrumb breadcrumbs", ("div", "nav"), " &gt; ".join(link() for _ in range(3))))
    r.shuffle(before)
    after = [drop("footer copyright", ("footer", "footer", "div"), f"&copy; {word()} {few()}")]
    if r.random() < 0.5:
        after.insert(0, drop("sidebar related widget", ("aside", "div"), r.choice([menu(), few() + few(), few() + menu()])))
    if r.random() < 0.4:
        after.insert(0, drop("comments comment-list respond", ("section", "div"), "".join(f'<div class="comment">{few()}</div>' for _ in range(r.randint(1, 6)))))
    if r.random() < 0.3:
        after.insert(0, drop("form subscribe login search", ("form", "form", "div"), f"<label>{say(2, 5)}</label><input><button>{word()}</button>"))
    body = "".join(before) + main + "".join(after)
    if r.random() < 0.3:
        body = f'<div class="{r.choice(("wrapper", "page", "container"))}">{body}</div>'
    return f"<html><head><title>{say(2, 5)}</title></head><body>{body}</body></html>"


def _labels(t: _Tree) -> np.ndarray:
    n = len(t.tag)
    y = np.zeros(n)
    for v in range(1, n):
        y[v] = float(t.mark[v]) if t.mark[v] is not None else y[t.parent[v]]
    for v in range(n - 1, 0, -1):  # a node with article text below is kept
        y[t.parent[v]] = max(y[t.parent[v]], y[v])
    return y


@cache
def classifier(pages: int = TRAIN_PAGES, seed: int = 11) -> Boosted:
    r = random.Random(seed)
    trees = [parse(_sample_page(r)) for _ in range(pages)]
    return Boosted(np.concatenate([node_features(t) for t in trees]), np.concatenate([_labels(t) for t in trees]))


def decode(parent: list[int], odds: np.ndarray) -> np.ndarray:
    """Most likely labelling (True: kept) in which no node below a dropped one is kept.  The root stays."""
    n = len(parent)
    keep = -np.logaddexp(0, -odds)
    drop = -np.logaddexp(0, odds)
    for v in range(n - 1, 0, -1):
        drop[parent[v]] += drop[v]
        keep[parent[v]] += max(keep[v], drop[v])
    out = np.ones(n, bool)
    for v in range(1, n):
        out[v] = out[parent[v]] and keep[v] >= drop[v]
    return out


def render(t: _Tree, kept: np.ndarray) -> str:
    blocks: list[str] = []
    last, part = None, []
    for v, text, block, _ in t.pieces:
        if not kept[v]:
            continue
        if block != last:
            blocks.append("".join(part))
            last, part = block, []
        part.append(text)
    blocks.append("".join(part))
    return " ".join(x for x in (" ".join(b.split()) for b in blocks) if x)


def extract_many(pages: list[str], model: Boosted) -> list[str]:
    trees = [parse(p) for p in pages]
    odds = model.log_odds(np.concatenate([node_features(t) for t in trees])) if trees else np.empty(0)
    out, at = [], 0
    for t in trees:
        n = len(t.tag)
        out.append(render(t, decode(t.parent, odds[at : at + n])))
        at += n
    return out


def extract_main_text(pages: DataFrame, html_col: str = "html", text_out: str = "text", chars_out: str = "n_chars") -> DataFrame:
    """Columns of ``pages`` without the markup, plus the main text and its code points (long).

    Null or empty markup gives the empty text; markup without tags is one text of the root, which is kept; repeated rows and an empty
    table pass through; own names replace columns of the same name.  White space is Unicode white space.
    """
    rest = [c for c in pages.columns if c not in (html_col, text_out, chars_out)]
    held = pages.select(packed(rest), F.col(f"`{html_col}`").alias("html"))
    schema = T.StructType([held.schema["row"], T.StructField("text", T.StringType()), T.StructField("n_chars", T.LongType())])
    model = classifier()

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for begin in range(0, whole.num_rows, STEP_PAGES):
                batch = whole.slice(begin, STEP_PAGES)
                texts = extract_many([h or "" for h in batch.column("html").to_pylist()], model)
                yield pa.record_batch([batch.column("row"), pa.array(texts, pa.string()), pa.array([len(x) for x in texts], pa.int64())], names=schema.names)

    return held.mapInArrow(scan, schema).select(*unpacked(rest), F.col("text").alias(text_out), F.col("n_chars").alias(chars_out))
