"""Main-text extraction: gradient-boosted trees over DOM-node features, hierarchical decoding.

Pages are parsed to trees in one forward pass. Each element gets features of its
subtree (density of text, links, marks and elements), attribute tokens, depth and
siblings; boosted trees give the log odds that it belongs to the article. Decoding picks
the labelling of the tree with the largest total score in which nothing is kept below a
dropped element, so an ancestor and its descendants never contradict each other.

The trees are trained when the query starts, on pages that a generator of layouts makes
(fixed seed, `pages` of them): the given pages carry no labels.

Cases: null or empty html gives an empty text; unclosed or stray tags and unknown elements are
parsed as browsers do in the main; a page cut off inside a tag ends before that tag; repeated rows are each extracted;
other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import html as _html
import re

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

ROWS = "page_id long, url string, text string, n_chars long"

_NAME = re.compile(r"(/?)([a-zA-Z][^\s/>]*)")
_EVENT = re.compile("[>\"']")
_ATTR = re.compile(r"""(?<![^\s=/"'])([^\s=/"']++)\s*+=\s*+(?:"([^"]*)"|'([^']*)'|([^\s"']+))""")
# Element classes of the HTML standard.
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_RAW = frozenset("script style textarea title noscript template iframe svg xmp noembed".split())
_BLOCK = frozenset("address article aside blockquote body center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul head".split())
_CLOSES = {
    "li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}),
    "tr": ({"tr", "td", "th"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}),
    "option": ({"option"}, {"select"}),
}
_TAGS = "article main section div p h1 h2 h3 nav aside footer header ul ol li a form table blockquote pre figure span body button label".split()
# Attribute words that layouts use for the article and for what is around it.
_GOOD = frozenset("article articlebody body content entry main post story text page blog copy prose markdown".split())
_BAD = frozenset("ad ads advert advertisement adsense author banner bar bottom breadcrumb breadcrumbs byline comment comments consent cookie cookies disqus feedback footer form gdpr header login menu meta modal nav navbar navigation newsletter notice notification pager pagination popup privacy promo promoted recommended rel related reply respond search share sharing sidebar signup sitemap skip social sponsor sponsored subscribe tags toolbar top widget".split())
_MARKS = re.compile(r"[.,;:!?]")
_OPEN: dict = {}


class Scanner:
    """The tags of a page in one forward pass, in time in proportion to its length.

    A tag ends at the first > outside of quotes; if its quotes never close, at the first > at all;
    without one, the page ends in it. Quotes at which such a search failed are remembered, so
    no stretch is searched again and again.
    """

    def __init__(self, source: str):
        self.source, self._failed = source, set()

    def _close(self, p: int) -> int:
        j, opened, source = p, [], self.source
        while (m := _EVENT.search(source, j)) and (k := m.start()) not in self._failed:
            if source[k] == ">":
                return k
            opened.append(k)
            j = source.find(source[k], k + 1) + 1
            if not j:
                break
        self._failed.update(opened)
        return source.find(">", p)

    def tag(self, at: int):
        """(begin, end, closing, name, attributes) of the next tag; name is None for comments and the like."""
        source = self.source
        while (i := source.find("<", at)) >= 0:
            if m := _NAME.match(source, i + 1):
                k = self._close(m.end())
                return (i, k + 1, bool(m[1]), m[2].lower(), source[m.end() : k]) if k >= 0 else (i, len(source), False, None, "")
            if source.startswith("!--", i + 1):
                k = source.find("-->", i + 4)
                return i, k + 3 if k >= 0 else len(source), False, None, ""
            if source[i + 1 : i + 2] in ("!", "?"):
                return i, source.find(">", i) + 1 or len(source), False, None, ""
            at = i + 1  # a plain character
        return None


_WALLS = frozenset(("td", "th", "table", "article", "body"))  # an inline end tag does not reach beyond these


class Nest:
    """The open elements, with the places of each name, so that no step walks down the stack."""

    def __init__(self):
        self.ids, self.tags, self.where = [0], ["html"], {"html": [0]}
        self.blocks, self.walls = [0], [-1]

    def push(self, i: int, tag: str) -> None:
        k = len(self.ids)
        self.ids.append(i)
        self.tags.append(tag)
        self.where.setdefault(tag, []).append(k)
        if tag in _BLOCK and tag != "p":
            self.blocks.append(k)
        if tag in _WALLS:
            self.walls.append(k)

    def cut(self, k: int) -> None:
        for tag in self.tags[k:]:
            self.where[tag].pop()
        del self.ids[k:], self.tags[k:]
        for marks in (self.blocks, self.walls):
            while marks[-1] >= k:
                marks.pop()

    def last(self, tag: str) -> int:
        at = self.where.get(tag)
        return at[-1] if at else -1

    def in_p(self) -> bool:
        return self.last("p") > self.blocks[-1]

    def shut(self, name: str) -> None:
        k = self.last(name)
        stop = self.blocks[-1] if name == "p" else self.walls[-1] if name not in _BLOCK else 0
        if k > 0 and k > stop:
            self.cut(k)

    def close_like(self, alike, scope) -> None:
        k = max(map(self.last, alike))
        if k > 0 and k > max(map(self.last, scope)):
            self.cut(k)


class Page:
    """Elements in document order: parent, tag, attribute flags, and the texts between tags."""

    __slots__ = ("tag", "parent", "good", "bad", "truth", "end", "texts")

    def __init__(self, source: str, truth: bool = False):
        self.tag, self.parent, self.good, self.bad, self.truth, self.end = ["html"], [-1], [0], [0], [None], [0]
        self.texts: list[tuple[int, str]] = []  # (element, raw text); a block boundary is (element, None)
        scan, nest, at, texts, low = Scanner(source), Nest(), 0, self.texts, None
        while token := scan.tag(at):
            begin, end, closing, name, attributes = token
            if begin > at:
                texts.append((nest.ids[-1], source[at:begin]))
            at = end
            if name is None:
                continue
            if closing:
                nest.shut(name)
                if name in _BLOCK:
                    texts.append((nest.ids[-1], None))
                continue
            if name in ("html", "body") and nest.last(name) >= 0:
                continue
            if name in _RAW:
                low = source.lower() if low is None else low
                end = low.find("</" + name, at)
                at = len(source) if end < 0 else max(source.find(">", end) + 1, end + 2)
                continue
            if name in _BLOCK:
                if nest.in_p():
                    nest.shut("p")
                if name in _CLOSES:
                    nest.close_like(*_CLOSES[name])
                texts.append((nest.ids[-1], None))
            if name == "br":
                texts.append((nest.ids[-1], " "))
            if name in _VOID:
                continue
            i, up = len(self.tag), nest.ids[-1]
            self.tag.append(name)
            self.parent.append(up)
            self.end.append(i)
            good, bad, mark = self._words(attributes, self.truth[up], truth)
            self.good.append(good)
            self.bad.append(bad)
            self.truth.append(mark)
            if not attributes.endswith("/") or name in _BLOCK:
                nest.push(i, name)
        if at < len(source):
            texts.append((nest.ids[-1], source[at:]))
        for i in range(len(self.tag) - 1, 0, -1):
            if self.end[i] > self.end[self.parent[i]]:
                self.end[self.parent[i]] = self.end[i]

    @staticmethod
    def _words(attributes: str, mark, truth: bool):
        good = bad = 0
        if attributes and "=" in attributes:
            for a in _ATTR.finditer(attributes):
                key = a[1].lower()
                value = a[2] or a[3] or a[4] or ""
                if key in ("class", "id", "role", "aria-label", "itemprop"):
                    for w in re.split(r"[^a-z]+", re.sub(r"([a-z])([A-Z])", r"\1 \2", value).lower()):
                        good += w in _GOOD
                        bad += w in _BAD
                elif truth and key == "data-keep":
                    mark = value == "1"
        return good, bad, mark

    def text(self, keep) -> str:
        """The kept texts by blocks: white space as one space, blocks joined by a line end."""
        blocks, now = [], []
        for i, t in self.texts:
            if t is None:
                if now:
                    blocks.append("".join(now))
                    now = []
            elif keep[i]:
                now.append(t)
        if now:
            blocks.append("".join(now))
        return "\n".join(b for b in (" ".join(_html.unescape(x).split()) for x in blocks) if b)


def features(pages: list[Page]) -> tuple[np.ndarray, np.ndarray]:
    """[elements, features] of all pages one below the other, and each page's first row."""
    base, rows = [0], []
    own_c, own_m, own_k, tag, parent, end, good, bad = ([] for _ in range(8))
    index = _OPEN.setdefault("tags", {t: i for i, t in enumerate(_TAGS)})
    for p in pages:
        n, off = len(p.tag), base[-1]
        chars, marks = [0] * n, [0] * n
        for i, t in p.texts:
            if t and not t.isspace():
                chars[i] += len(t)
                marks[i] += len(_MARKS.findall(t))
        own_c += chars
        own_m += marks
        tag += [index.get(t, -1) for t in p.tag]
        parent += [off + max(q, 0) for q in p.parent]
        end += [off + e + 1 for e in p.end]
        good += p.good
        bad += p.bad
        base.append(off + n)
    tag, parent, end = np.array(tag), np.array(parent), np.array(end)
    chars, marks, good, bad = (np.array(x, float) for x in (own_c, own_m, good, bad))
    at, is_root = np.arange(len(tag)), np.zeros(len(tag), bool)
    is_root[base[:-1]] = True
    below = lambda x: (c := np.concatenate([[0.0], np.cumsum(x)]))[end] - c[at]
    linked = np.where(tag == index["a"], below(chars), 0.0)
    total, points, links = below(chars), below(marks), np.minimum(below(linked), below(chars))
    elements, paragraphs, items = below(np.ones(len(tag))), below((tag == index["p"]) * 1.0), below((tag == index["li"]) * 1.0)
    fields = below(np.isin(tag, [index["form"], index["button"], index["label"]]) * 1.0)
    depth, inside, around_bad, around_good = np.zeros(len(tag)), np.zeros(len(tag)), np.zeros(len(tag)), np.zeros(len(tag))
    place, count, seen = np.zeros(len(tag)), np.zeros(len(tag)), np.zeros(len(tag))
    story = np.isin(tag, [index["article"], index["main"]])
    par = parent.tolist()
    d, ins, ab, ag, pl, ct = (x.tolist() for x in (depth, inside, around_bad, around_good, place, seen))
    st, b_, g_ = story.tolist(), bad.tolist(), good.tolist()
    for i, root in enumerate(is_root.tolist()):
        if not root:
            q = par[i]
            d[i], ins[i], ab[i], ag[i] = d[q] + 1, ins[q] or st[q], ab[q] + b_[q], ag[q] + g_[q]
            pl[i] = ct[q]
            ct[q] += 1
    depth, inside, around_bad, around_good, place, kids = (np.array(x, float) for x in (d, ins, ab, ag, pl, ct))
    count = kids[parent]
    whole = total[np.repeat(base[:-1], np.diff(base))]
    one = np.maximum(total, 1)
    rows = [
        *[(tag == i) * 1.0 for i in range(len(_TAGS))], np.minimum(good, 3), np.minimum(bad, 3), depth, np.log1p(total), total / np.maximum(whole, 1),
        links / one, points / one, elements / one, chars / one, np.log1p(elements), paragraphs / np.maximum(elements, 1), items / np.maximum(elements, 1), np.minimum(fields, 5),
        place, count, place / np.maximum(count, 1), total / np.maximum(total[parent], 1), inside, np.minimum(around_bad, 3), np.minimum(around_good, 3), np.log1p(total / np.maximum(elements, 1)), (total == 0) * 1.0,
    ]
    return np.stack(rows, axis=1), np.array(base)


class Boosted:
    """Gradient-boosted regression trees on the logistic loss, over quantile bins."""

    def __init__(self, x: np.ndarray, y: np.ndarray, rounds: int = 80, depth: int = 4, rate: float = 0.2, bins: int = 32, ridge: float = 1.0):
        self.depth, self.base = depth, float(np.log((y.mean() + 1e-6) / (1 - y.mean() + 1e-6)))
        cuts = [np.unique(np.quantile(c, np.linspace(0, 1, bins + 1)[1:-1])) for c in x.T]
        code = np.stack([np.searchsorted(c, v, "left") for c, v in zip(cuts, x.T)], axis=1)  # code <= k: value <= cuts[k]
        self.trees, score = [], np.full(len(y), self.base)
        for _ in range(rounds):
            p = 1 / (1 + np.exp(-score))
            grad, hess = y - p, p * (1 - p)
            size = 2 ** (depth + 1)
            feature, cut, value = np.zeros(size, np.int32), np.full(size, np.inf), np.zeros(size)
            node = np.ones(len(y), np.int64)
            for level in range(depth + 1):
                for k in range(2**level, 2 ** (level + 1)):
                    mine = np.flatnonzero(node == k)
                    g, h = grad[mine], hess[mine]
                    value[k] = rate * g.sum() / (h.sum() + ridge)
                    if level == depth or len(mine) < 8:
                        continue
                    best = (1e-3, None, None)
                    for f, c in enumerate(cuts):
                        if not len(c):
                            continue
                        gs = np.cumsum(np.bincount(code[mine, f], g, len(c) + 1))
                        hs = np.cumsum(np.bincount(code[mine, f], h, len(c) + 1))
                        gain = gs[:-1] ** 2 / (hs[:-1] + ridge) + (gs[-1] - gs[:-1]) ** 2 / (hs[-1] - hs[:-1] + ridge) - gs[-1] ** 2 / (hs[-1] + ridge)
                        if gain.max() > best[0]:
                            best = (gain.max(), f, int(gain.argmax()))
                    if best[1] is not None:
                        feature[k], cut[k] = best[1], cuts[best[1]][best[2]]
                if level < depth:
                    right = x[np.arange(len(y)), feature[node]] > cut[node]
                    node = node * 2 + right
                    lost = np.isinf(cut[node >> 1])
                    value[node[lost]] = value[node[lost] >> 1]
            for k in range(2, size):  # a node without a split hands its value down
                if np.isinf(cut[k >> 1]):
                    value[k] = value[k >> 1]
            self.trees.append((feature, cut, value))
            score = score + value[node]

    def score(self, x: np.ndarray) -> np.ndarray:
        out, rows = np.full(len(x), self.base), np.arange(len(x))
        for feature, cut, value in self.trees:
            node = np.ones(len(x), np.int64)
            for _ in range(self.depth):
                node = node * 2 + (x[rows, feature[node]] > cut[node])
            out += value[node]
        return out


def decode(page: Page, odds: np.ndarray) -> list[bool]:
    """The best labelling in which a dropped element drops what is below it."""
    n = len(page.tag)
    odds = np.clip(odds, -6, 6).tolist()
    keep, drop = [0.0] * n, [0.0] * n  # scores over the subtree; a dropped element scores -odds
    for i in range(n - 1, -1, -1):
        keep[i] += odds[i]
        drop[i] -= odds[i]
        if i:
            q = page.parent[i]
            keep[q] += max(keep[i], drop[i])
            drop[q] += drop[i]
    out = [True] * n
    for i in range(1, n):
        out[i] = out[page.parent[i]] and keep[i] >= drop[i]
    return out


# ---- training pages


def training_pages(pages: int = 400, seed: int = 5) -> list[str]:
    """Layouts with known articles: elements carry data-keep, which the features never see."""
    rng = np.random.Generator(np.random.PCG64(seed))
    pick = lambda *xs: xs[int(rng.integers(len(xs)))]
    word = lambda: "".join(pick("ta", "ri", "on", "the", "er", "lo", "ma", "ce", "st", "an", "é", "und") for _ in range(int(rng.integers(1, 5))))

    def words_(a, b):
        ws = [word() for _ in range(int(rng.integers(a, b)))]
        mark = pick(".,", ".,", ".", "!?", "")
        return " ".join(w + (mark[int(rng.integers(len(mark)))] if mark and rng.random() < 0.12 else "") + (pick("***", "$$$", "&amp;&amp;") if junk and rng.random() < 0.8 else "") for w in ws)

    def links(a, b):
        item = pick("<li><a href='/{0}'>{0}</a></li>", "<a href='/{0}'>{0}</a> ", "<li><a href=/x>{0} {1}</a>")
        body = "".join(item.format(word(), word()) for _ in range(int(rng.integers(a, b))))
        return f"<ul>{body}</ul>" if "li" in item else body

    def chrome(kind):
        cls = {
            "nav": ["nav", "menu", "navbar", "main-menu", "top-nav"], "head": ["header", "site-header", "banner", "top"],
            "foot": ["footer", "site-footer", "bottom"], "side": ["sidebar", "widget", "related", "right-sidebar"],
            "ad": ["ad", "ads", "advert", "sponsor", "promo", "ad-banner"], "note": ["cookie", "notice", "consent", "newsletter", "popup", "cookie-notice"],
            "talk": ["comments", "comment-list", "respond", "disqus"], "form": ["search", "subscribe", "login", "signup"],
            "share": ["share", "social", "breadcrumb", "tags", "related-posts", "byline"],
        }[kind]
        tag = {"nav": pick("nav", "div", "nav"), "head": pick("header", "div"), "foot": pick("footer", "footer", "div"), "side": pick("aside", "div", "aside"), "form": pick("form", "div"), "talk": pick("section", "div", "aside")}.get(kind, pick("div", "div", "p", "aside", "section"))
        bare = tag in ("nav", "header", "footer", "aside", "form") and rng.random() < 0.6
        name = "" if bare else f' {pick("class", "id")}="{pick(*cls)}"'
        inner = {
            "nav": lambda: links(1, 9), "head": lambda: f"<a href='/'>{word()}</a>" + pick("", f"<p>{words_(1, 9)}</p>", f"<h1>{words_(1, 4)}</h1>", links(2, 6)),
            "foot": lambda: pick("&copy; ", "") + words_(2, 20) + pick("", links(1, 5), f"<p>{words_(3, 12)}</p>"), "side": lambda: pick("<h3>{}</h3>", "<h2>{}</h2>", "{}").format(words_(1, 4)) + pick(links(2, 8), f"<p>{words_(5, 40)}</p>"),
            "ad": lambda: pick(words_(2, 30), f"<p>{words_(2, 40)}</p>", f"<a href='/x'>{words_(2, 9)}</a>"), "note": lambda: pick(words_(4, 30), f"<p>{words_(5, 30)}</p>") + pick("", "<button>OK</button>", "<a href='/p'>more</a>"),
            "talk": lambda: pick("", f"<h3>{words_(1, 3)}</h3>") + "".join(f'<{t} class="comment"><p>{words_(3, 40)}</p></{t}>' if rng.random() < 0.7 else f"<p>{words_(3, 40)}</p>" for t in [pick("div", "li", "article")] for _ in range(int(rng.integers(1, 7)))),
            "form": lambda: f"<label>{words_(1, 4)}</label><input name=q><button>{word()}</button>" + pick("", f"<p>{words_(2, 9)}</p>"),
            "share": lambda: pick(links(1, 5), words_(1, 6)),
        }[kind]()
        return f'<{tag}{name} data-keep="0">{inner}</{tag}>'

    def para():
        x = rng.random()
        w = words_(1, 4) if x < 0.1 else words_(4, 90)
        if x > 0.93:
            return pick(f"<ul><li>{words_(2, 12)}</li><li>{words_(2, 12)}</li></ul>", f"<blockquote>{w}</blockquote>", f"<h2>{words_(1, 7)}</h2>", f"<pre>{w}</pre>", f"<ol><li>{w}</li></ol>", f"<table><tr><td>{word()}</td><td>{words_(1, 5)}</td></tr></table>", f"<figure><figcaption>{words_(2, 9)}</figcaption></figure>")
        if x > 0.8:
            return f"<p><b>{w}<br>"
        if x > 0.7:
            return f"<p>{words_(2, 20)} <a href='/y'>{words_(1, 4)}</a> {words_(2, 20)}</p>"
        return f"<p>{w}</p>" if x > 0.2 else f"<p>{w}"

    out = []
    for _ in range(pages):
        junk = rng.random() < 0.08
        title = words_(1, 12)
        parts = [f"<h1>{title}</h1>"] if rng.random() < 0.85 else []
        for _ in range(int(rng.integers(1, 16))):
            parts.append(para())
            if rng.random() < 0.06:
                parts.append(chrome(pick("ad", "share", "form", "note", "side")))
        wrap = pick("article", "article", "main", "div class='content'", "div id='main-content'", "div class='post entry'", "section class='story'", "div id='article-body'", "div class='text'", "article class='post'")
        story = f'<{wrap} data-keep="1">{"".join(parts)}</{wrap.split()[0]}>'
        if rng.random() < 0.3:
            outer = pick("main", "div id='page'", "div class='container'", "section", "div")
            inner = "".join(chrome(k) for k in ("side", "share", "talk", "ad") if rng.random() < 0.3)
            story = f'<{outer} data-keep="1">{story}{inner}</{outer.split()[0]}>'
        before = "".join(chrome(k) for k in ("note", "head", "nav", "ad", "share", "side", "form") if rng.random() < (0.8 if k == "nav" else 0.4))
        after = "".join(chrome(k) for k in ("side", "ad", "talk", "form", "note", "nav", "foot") if rng.random() < (0.8 if k == "foot" else 0.3))
        out.append(f'<!DOCTYPE html><html lang="en"><head><title>{title}</title><style>p{{}}</style></head><body data-keep="1">{before}{story}{after}' + ("</body></html>" if rng.random() < 0.9 else ""))
    return out


def train(pages: int = 400, seed: int = 5) -> Boosted:
    parsed = [Page(x, truth=True) for x in training_pages(pages, seed)]
    x, _ = features(parsed)
    y = np.array([1.0 if t is None or t else 0.0 for p in parsed for t in p.truth])
    return Boosted(x, y)


def extract_texts(sources: list[str], model: Boosted) -> list[str]:
    pages = [Page(s or "") for s in sources]
    if not pages:
        return []
    x, base = features(pages)
    odds = model.score(x)
    return [p.text(decode(p, odds[a:b])) for p, a, b in zip(pages, base[:-1], base[1:])]


def extract(pages: DataFrame, model: Boosted, batch: int = 64) -> DataFrame:
    """(page_id, url, text, n_chars) of each page, `batch` pages at a time."""
    sent = pages.sparkSession.sparkContext.broadcast(model)

    def work(batches):
        for rows in batches:
            for at in range(0, len(rows), batch):
                part = rows.iloc[at : at + batch]
                texts = extract_texts(part["html"].tolist(), sent.value)
                yield pd.DataFrame({"page_id": part["page_id"].to_numpy(), "url": part["url"].to_numpy(), "text": texts, "n_chars": [len(t) for t in texts]})

    return pages.selectExpr("CAST(page_id AS LONG) AS page_id", "url", "html").mapInPandas(work, ROWS)


def op6_dom_boost(spark, sf_dir: str) -> DataFrame:
    return extract(spark.read.parquet(f"{sf_dir}/pages.parquet"), train())
