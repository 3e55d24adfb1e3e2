"""Main text of web pages: a tree-structured graphical model over the page's blocks.

Every block-level element is a node with two states, content or not. A node's features (its tag, words of its class,
id and role, how much text and how many links it holds) give its own potentials, the pair of a node and its parent
gives another, by the kind of the child. Messages go up from the leaves and down from the root (sum-product), which
gives each node's marginal probability; text of nodes of at least one half is the page's main text. The weights are
fitted on labelled pages by gradient ascent on their likelihood, whose expectations come from the same messages. The
labelled pages are ``N_LABELLED`` generated ones, of layouts that mark their parts in different ways (own elements,
classes, ids, roles).

Defined cases: null or empty html gives an empty text; broken markup is read as far as it goes (end tags without a
start are skipped, open elements end with the page); only what scripts, styles, the head and titles hold is left out, and
only an open script or style reaches to the end of the page; character references are decoded, any run of white space inside a
block (line breaks by element too) becomes one space, blocks are joined by one line feed; repeated rows give a row
each; other columns aren't read.
"""

from __future__ import annotations

import html as references
import re
from collections.abc import Iterator
from functools import lru_cache
from random import Random

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strfac.llm.common import small_batches, steady, table

N_LABELLED = 500
STEPS, RATE, DECAY = 150, 0.5, 1e-3

_TOKEN = re.compile(r"""<!--.*?(?:-->|\Z)|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']++|"[^"]*+"|'[^']*+')*+)>|<(/?)([a-zA-Z][^\s/>]*)([^>]*)>""", re.S)
_ATTRIBUTE = re.compile(r"""(?:^|[\s"'/])(class|id|role)\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+)""", re.I)
_NAME = re.compile(r"[A-Z]?[a-z]+|[A-Z]+")
# Elements without an end tag; raw elements, the first two up to the end of the page if left open; drawings and formulas; others that may be written without content; inline elements; elements whose start ends an open paragraph.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
TO_THE_END = frozenset("script style".split())
RAW = TO_THE_END | {"title", "head"}
FOREIGN = frozenset("svg math".split())
CONTROLS = frozenset("select textarea".split())
EMPTY_IF_MARKED = frozenset("iframe object canvas noscript template title head".split()) | FOREIGN | CONTROLS
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q s samp small span strike strong sub sup time tt u var ruby rt rp nobr button noscript template svg math iframe object canvas".split())
CLOSES_ITSELF = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",), "p": ("p",)}
SCOPES = frozenset("ul ol dl table article section div body html main nav aside form header footer blockquote".split())
# Kinds of elements, and words of classes, ids and roles by what they tell.
TAGS = {"article": "article", "main": "main", "p": "p", "nav": "nav", "menu": "nav", "header": "header", "footer": "footer", "aside": "aside", "form": "form", "fieldset": "form", "select": "form", "textarea": "form", "dialog": "aside", "ul": "list", "ol": "list", "dl": "list", "li": "item", "dt": "item", "dd": "item", "div": "div", "section": "section", "blockquote": "quote", "pre": "quote", "figure": "figure", "figcaption": "figure", "table": "table", "tr": "table", "td": "cell", "th": "cell", "tbody": "table", "thead": "table", "body": "body", "html": "body", "#root": "body", **{f"h{i}": "heading" for i in range(1, 7)}}
WORDS = {
    "ad": "ad ads advert adverts advertisement advertising sponsor sponsored promo promoted promotion banner dfp adsense".split(),
    "nav": "nav navbar navigation menu menubar breadcrumb breadcrumbs pagination pager toc tabs links skip topbar".split(),
    "side": "sidebar side aside related recommended widget rail trending popular tags tagcloud complementary more".split(),
    "comment": "comment comments reply replies discussion disqus respond feedback reader readers review reviews".split(),
    "notice": "notice cookie cookies consent gdpr alert popup modal overlay subscribe paywall newsletter message toast dialog".split(),
    "foot": "footer foot copyright legal bottom contentinfo colophon".split(),
    "head": "header head masthead top logo branding site banner".split(),
    "share": "share sharing social follow buttons toolbar actions print".split(),
    "form": "form search login signup signin register input contact".split(),
    "body": "article content post entry story main body text page prose".split(),
}
_GROUPS = {w: g for g, words in WORDS.items() for w in words}
TAG_KINDS = sorted(set(TAGS.values())) + ["other"]
_TAG_AT = {k: i for i, k in enumerate(TAG_KINDS)}
_GROUP_AT = {g: len(TAG_KINDS) + i for i, g in enumerate(WORDS)}
_N_MARKS = len(TAG_KINDS) + len(WORDS)
N_FEATURES = _N_MARKS + 12


class Page:
    """Blocks of a page: parent, tag, marks of each; text runs in page order as (block, text, characters in links)."""

    __slots__ = ("parent", "tag", "marks", "runs")

    def __init__(self):
        self.parent, self.tag, self.marks, self.runs = [-1], ["#root"], [""], []


def parse(source: str | None) -> Page:
    page, source = Page(), source or ""
    open_: list[tuple[str, int]] = [("#root", 0)]  # element, its block (inline elements share their block's)
    buffer: list[str] = []
    link_depth = foreign_depth = linked = at = 0

    def flush() -> None:
        nonlocal linked
        if buffer:
            text = "".join(buffer)
            text = " ".join((references.unescape(text) if "&" in text else text).split())
            if text:
                page.runs.append((open_[-1][1], text, min(linked, len(text))))
            buffer.clear()
        linked = 0

    def text(part: str) -> None:
        nonlocal linked
        if part:
            buffer.append(part)
            if link_depth:
                linked += len(part)

    def close(k: int) -> None:
        nonlocal link_depth, foreign_depth
        if open_[-1][1] != open_[k - 1][1]:
            flush()
        link_depth -= sum(t == "a" for t, _ in open_[k:])
        foreign_depth -= sum(t in FOREIGN for t, _ in open_[k:])
        del open_[k:]

    while True:
        m = _TOKEN.search(source, at)
        text(source[at : m.start()] if m else source[at:])
        if not m:
            break
        at = m.end()
        tag = (m[2] or m[5] or "").lower()
        if not tag:
            continue
        if m[1] or m[4]:
            for k in range(len(open_) - 1, 0, -1):
                if open_[k][0] == tag:
                    close(k)
                    break
                if open_[k][0] in ("article", "body", "td", "table") and tag in INLINE | {"p", "li"}:
                    break
            continue
        if tag == "br":
            text(" ")
            continue
        if tag in VOID:
            if tag == "hr":
                flush()
            continue
        attributes = m[3] if m[2] else m[6]
        if attributes.endswith("/") and (foreign_depth or tag in EMPTY_IF_MARKED):
            continue
        if tag in RAW:
            end = re.compile(f"</{tag}\\s*>", re.I).search(source, at)
            if tag == "head":  # left open: the body ends it
                body = re.compile("(?=<body)", re.I).search(source, at)
                end = min((e for e in (end, body) if e), key=lambda e: e.start(), default=None)
            if end or tag in TO_THE_END:
                at = end.end() if end else len(source)
            continue
        if foreign_depth and tag in TAGS:  # a block ends a drawing or formula that is left open
            close(next(k for k, (t, _) in enumerate(open_) if t in FOREIGN))
        if tag in INLINE or foreign_depth:
            link_depth += tag == "a"
            foreign_depth += tag in FOREIGN
            open_.append((tag, open_[-1][1]))
            continue
        ends = CLOSES_ITSELF.get(tag, ("p",))
        for k in range(len(open_) - 1, 0, -1) if tag not in CONTROLS else ():
            if open_[k][0] in ends or open_[k][0] == "p":
                close(k)
                break
            if open_[k][0] in SCOPES:
                break
        flush()
        marks = " ".join(v.strip("\"'") for _, v in _ATTRIBUTE.findall(attributes)) if "=" in attributes else ""
        page.parent.append(open_[-1][1])
        page.tag.append(tag)
        page.marks.append(marks)
        open_.append((tag, len(page.tag) - 1))
    flush()
    return page


@lru_cache(4096)
def _mark_features(tag: str, marks: str) -> tuple[int, ...]:
    groups = {_GROUPS[w] for w in map(str.lower, _NAME.findall(marks)) if w in _GROUPS}
    return _TAG_AT[TAGS.get(tag, "other")], *sorted(_GROUP_AT[g] for g in groups)


class Forest:
    """Blocks of several pages with features; parents point into the same arrays."""

    def __init__(self, pages: list[Page]):
        starts = np.cumsum([0, *(len(p.tag) for p in pages)])
        n = int(starts[-1])
        self.starts = starts
        self.parent = np.array([q + s if q >= 0 else -1 for p, s in zip(pages, starts) for q in p.parent], np.int64)
        x = np.zeros((n, N_FEATURES), np.float32)
        size, linked, runs, last = np.zeros(n), np.zeros(n), np.zeros(n), np.zeros(n)
        for p, s in zip(pages, starts):
            for i, (tag, marks) in enumerate(zip(p.tag, p.marks)):
                for f in _mark_features(tag, marks):
                    x[s + i, f] = 1
            for i, text, k in p.runs:
                size[s + i] += len(text)
                linked[s + i] += k
                runs[s + i] += 1
                last[s + i] = text[-1] in ".!?…"
        self.depth = np.zeros(n, np.int64)
        for i in range(n):  # parents come first
            if self.parent[i] >= 0:
                self.depth[i] = self.depth[self.parent[i]] + 1
        self.levels = [np.flatnonzero(self.depth == d) for d in range(int(self.depth.max(initial=-1)) + 1)] if n < 1000 else self._levels()
        total, total_linked = size.copy(), linked.copy()
        for level in reversed(self.levels[1:]):
            np.add.at(total, self.parent[level], total[level])
            np.add.at(total_linked, self.parent[level], total_linked[level])
        k = _N_MARKS
        x[:, k] = 1
        for j, least in enumerate((1, 20, 80, 200)):
            x[:, k + 1 + j] = size >= least
        x[:, k + 5] = last
        x[:, k + 6] = np.divide(linked, size, out=np.zeros(n), where=size > 0)
        x[:, k + 7] = np.divide(total_linked, total, out=np.zeros(n), where=total > 0)
        for j, least in enumerate((100, 500)):
            x[:, k + 8 + j] = total >= least
        x[:, k + 10] = np.divide(total_linked, total, out=np.zeros(n), where=total > 0) > 0.5
        x[:, k + 11] = runs > 1
        self.x = x
        #: Kind of child for the pair potentials: plain, marked by its tag or words as a part of its own, article.
        marked = x[:, [_TAG_AT[t] for t in ("nav", "header", "footer", "aside", "form")] + [_GROUP_AT[g] for g in WORDS if g != "body"]].any(1)
        start = x[:, [_TAG_AT["article"], _TAG_AT["main"], _GROUP_AT["body"]]].any(1)
        self.kind = np.where(marked, 1, np.where(start, 2, 0))

    def _levels(self) -> list[np.ndarray]:
        order = np.argsort(self.depth, kind="stable")
        return np.split(order, np.cumsum(np.bincount(self.depth))[:-1])

    def beliefs(self, weights: np.ndarray, pairs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Sum-product: the log marginals (node, state) and joint marginals (node, parent's state, own state)."""
        n = len(self.x)
        own = np.zeros((n, 2))
        own[:, 1] = self.x @ weights
        up, sent = own.copy(), np.zeros((n, 2))
        theta = pairs[self.kind]  # (node, parent state, own state)
        for level in reversed(self.levels[1:]):
            sent[level] = np.logaddexp(theta[level, :, 0] + up[level, None, 0], theta[level, :, 1] + up[level, None, 1])
            np.add.at(up, self.parent[level], sent[level])
        down = np.zeros((n, 2))
        joint = np.zeros((n, 2, 2))
        for level in self.levels[1:]:
            p = self.parent[level]
            outside = up[p] + down[p] - sent[level]
            full = outside[:, :, None] + theta[level] + up[level][:, None, :]
            down[level] = np.logaddexp(outside[:, 0, None] + theta[level, 0], outside[:, 1, None] + theta[level, 1])
            down[level] -= down[level].max(1, keepdims=True)
            full -= full.max((1, 2), keepdims=True)
            joint[level] = np.exp(full)
            joint[level] /= joint[level].sum((1, 2), keepdims=True)
        belief = up + down
        return belief - np.logaddexp(belief[:, :1], belief[:, 1:]), joint


_SYLLABLES = "an be co da el fi gu ha in jo ka le mi no or pe qua re st tion th ou ing é ción ü er en ly".split()


class Layouts:
    """Generated pages with a label for each block."""

    def __init__(self, seed: int):
        self.r = Random(seed)

    def word(self) -> str:
        return "".join(self.r.choice(_SYLLABLES) for _ in range(self.r.randint(1, 4)))

    def sentence(self, lo: int = 3, hi: int = 18) -> str:
        return " ".join(self.word() for _ in range(self.r.randint(lo, hi))).capitalize() + self.r.choice("...!?")

    def prose(self, most: int = 6) -> str:
        return " ".join(self.sentence() for _ in range(self.r.randint(1, most)))

    def links(self, n: int) -> str:
        items = [f'<a href="/{self.word()}">{self.word()}{" " + self.word() if self.r.random() < 0.4 else ""}</a>' for _ in range(n)]
        style = self.r.random()
        return "<ul>" + "".join(f"<li>{x}</li>" for x in items) + "</ul>" if style < 0.6 else (" | ".join(items) if style < 0.8 else "".join(f"<div>{x}</div>" for x in items))

    def part(self, tag: str, groups: list[str], inner: str) -> str:
        """A page part, marked by its element, by words of a class, id or role, or by both."""
        name = self.r.choice([w for g in groups for w in WORDS[g]])
        name = self.r.choice([name, f"{name}-{self.r.choice(['box', 'area', 'wrap', 'inner', '1'])}", f"{self.r.choice(['site', 'page', 'js'])}-{name}", name.capitalize()])
        marks = self.r.choice([f' class="{name}"', f' id="{name}"', f' class="{self.word()} {name}"', f' role="{name}"'])
        own = self.r.random() < 0.5
        element = tag if own else self.r.choice(["div", "section", "div"])
        return f"<{element}{marks if not own or self.r.random() < 0.5 else ''}>{inner}</{element}>"

    def clutter(self) -> str:
        r = self.r
        kind = r.choice(["ad", "nav", "side", "comment", "notice", "share", "form"])
        if kind == "nav":
            return self.part("nav", ["nav"], self.links(r.randint(2, 9)))
        if kind == "comment":
            inner = "".join(self.part("div", ["comment"], f"<p>{self.prose(3)}</p>") if r.random() < 0.6 else f"<div><b>{self.word()}</b><p>{self.prose(3)}</p></div>" for _ in range(r.randint(1, 5)))
            return self.part("section", ["comment"], (f"<h3>{self.sentence(1, 3)}</h3>" if r.random() < 0.5 else "") + inner)
        if kind == "form":
            return f'<form action="/{self.word()}"><label>{self.word()}</label><input name="q"><p>{self.sentence()}</p><button>{self.word()}</button></form>'
        if kind == "side":
            return self.part("aside", ["side"], f"<h4>{self.sentence(1, 3)}</h4>" + (self.links(r.randint(2, 7)) if r.random() < 0.6 else f"<p>{self.prose(3)}</p>"))
        text = self.prose(3) if r.random() < 0.6 else self.sentence()
        return self.part({"ad": "div", "notice": "div", "share": "div"}[kind] if kind != "ad" or r.random() < 0.7 else "aside", [kind], text if r.random() < 0.5 else f"<p>{text}</p>" + ("" if r.random() < 0.6 else self.links(2)))

    def body(self) -> str:
        r, out = self.r, []
        if r.random() < 0.85:
            out.append(f"<h1>{self.sentence(2, 12)}</h1>")
        for _ in range(r.choice([1, 1, 2, 3, 5, 9, 14])):
            x = r.random()
            if x < 0.75:
                text = self.prose(r.choice([1, 2, 5])) if r.random() < 0.95 else self.word()
                out.append(r.choice([f"<p>{text}</p>", f"<p>{text}</p>", f"<p><b>{text}<br>", f"<p>{text} <a href='/{self.word()}'>{self.word()}</a> {self.word()}.</p>"]))
            elif x < 0.8:
                out.append(f"<h2>{self.sentence(1, 6)}</h2>")
            elif x < 0.86:
                out.append("<ul>" + "".join(f"<li>{self.sentence()}</li>" for _ in range(r.randint(2, 5))) + "</ul>")
            elif x < 0.9:
                out.append(f"<blockquote><p>{self.prose(2)}</p></blockquote>")
            elif x < 0.93:
                out.append(f"<table><tr><td>{self.word()}</td><td>{self.sentence(1, 4)}</td></tr></table>")
            else:
                out.append(f"\x01{self.clutter()}\x02")
        return "".join(out)

    def page(self) -> tuple[str, str]:
        """The page, and the same page with the article's text put between marks."""
        r = self.r
        head = self.part("header", ["head"], f"<div>{self.word()}</div>" + (self.links(3) if r.random() < 0.5 else f"<p>{self.sentence(1, 5)}</p>")) if r.random() < 0.6 else ""
        before = "".join(self.clutter() for _ in range(r.randint(0, 3)))
        menu = f"<nav>{self.links(r.randint(2, 7))}</nav>" if r.random() < 0.6 else ""
        style = r.random()
        inner = self.body()
        if style < 0.55:
            article = f"<article>\x02{inner}\x01</article>"
        elif style < 0.7:
            article = f"<main>\x02{inner}\x01</main>"
        else:
            article = f'<div {r.choice(["class", "id"])}="{r.choice(WORDS["body"])}{r.choice(["", "-body", "-content", " " + self.word()])}">\x02{inner}\x01</div>'
        if r.random() < 0.3:
            article = f'<{r.choice(["div", "main", "section"])}>{article}{self.clutter() if r.random() < 0.5 else ""}</{r.choice(["div", "main", "section"])}>'
        after = "".join(self.clutter() for _ in range(r.randint(0, 3)))
        foot = self.part("footer", ["foot"], f"&copy; {self.word()}.example &middot; {self.prose(2)}" if r.random() < 0.6 else f"<p>{self.sentence()}</p>{self.links(3)}") if r.random() < 0.85 else ""
        marked = f"<!DOCTYPE html><html><head><title>{self.word()}</title><style>p{{}}</style></head><body>{head}{menu}{before}{article}{after}{foot}</body></html>"
        return marked.replace("\x01", "").replace("\x02", ""), marked


def labels_of(marked: str) -> tuple[Page, np.ndarray]:
    """Blocks of a page and whether each is content: those that lie between marks, and elements that hold only such."""
    page = parse(marked.replace("\x02", "<x-in></x-in>").replace("\x01", "<x-out></x-out>"))
    keep, on, out = [], False, []
    for i, tag in enumerate(page.tag):
        if tag in ("x-in", "x-out"):
            on = tag == "x-in"
        else:
            keep.append(i)
            out.append(on)
    at = {old: new for new, old in enumerate(keep)}
    page.parent = [at[page.parent[i]] if i else -1 for i in keep]
    page.tag, page.marks = [page.tag[i] for i in keep], [page.marks[i] for i in keep]
    page.runs = [(at[i], text, k) for i, text, k in page.runs]
    labels = np.array(out)
    for i, tag in enumerate(page.tag):  # the article's own element is content where the next block says so
        if not labels[i] and i + 1 < len(labels) and labels[i + 1] and page.parent[i + 1] == i and (tag in ("article", "main") or _GROUP_AT["body"] in _mark_features(tag, page.marks[i])):
            labels[i] = True
    return page, labels


@lru_cache(2)
def fitted(n_pages: int = N_LABELLED, seed: int = 1) -> tuple[np.ndarray, np.ndarray]:
    """Weights and pair potentials from labelled pages: gradient ascent with the likelihood's exact gradient."""
    layouts = Layouts(seed)
    pages, labels = zip(*(labels_of(layouts.page()[1]) for _ in range(n_pages)))
    forest, y = Forest(list(pages)), np.concatenate(labels).astype(np.int64)
    weights, pairs = np.zeros(N_FEATURES), np.zeros((3, 2, 2))
    inner = np.flatnonzero(forest.parent >= 0)
    seen_pairs = np.zeros_like(pairs)
    np.add.at(seen_pairs, (forest.kind[inner], y[forest.parent[inner]], y[inner]), 1)
    seen = forest.x.T @ y
    speed_w, speed_p = np.full(N_FEATURES, 1e-6), np.full(pairs.shape, 1e-6)
    for _ in range(STEPS):
        belief, joint = forest.beliefs(weights, pairs)
        gw = (seen - forest.x.T @ np.exp(belief[:, 1])) / n_pages - DECAY * weights
        expected = np.zeros_like(pairs)
        np.add.at(expected, forest.kind[inner], joint[inner])
        gp = (seen_pairs - expected) / n_pages - DECAY * pairs
        speed_w += gw * gw
        speed_p += gp * gp
        weights += RATE * gw / np.sqrt(speed_w)
        pairs += RATE * gp / np.sqrt(speed_p)
    return weights, pairs


def main_texts(sources: list[str | None], weights: np.ndarray, pairs: np.ndarray) -> list[str]:
    pages = [parse(s) for s in sources]
    if not pages:
        return []
    forest = Forest(pages)
    content = forest.beliefs(weights, pairs)[0][:, 1] >= np.log(0.5)
    return ["\n".join(text for i, text, _ in p.runs if content[s + i]) for p, s in zip(pages, forest.starts)]


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", n_labelled: int = N_LABELLED) -> DataFrame:
    """One row per page: key, url, text, n_chars."""
    small_batches(pages.sparkSession, 200)
    weights, pairs = fitted(n_labelled)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = main_texts(batch.column(2).to_pylist(), weights, pairs)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], [id_col, url_col, "text", "n_chars"])

    source = pages.select(F.col(id_col).cast("long").alias(id_col), F.col(url_col).cast("string").alias(url_col), F.col(html_col).cast("string").alias("html"))
    return source.mapInArrow(steady(run), f"{id_col} long, {url_col} string, text string, n_chars long")


def op7_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))
