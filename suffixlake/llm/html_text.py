"""Main text of HTML pages: boosted trees over DOM-node features and a hierarchical decoding.

1. A lenient parser builds the element tree (raw-text elements, void elements, implied ends of paragraphs and list items,
   unclosed and stray tags, truncated pages).
2. Every element is described by its subtree (text, link, tag and punctuation densities), the words of its class, id
   and role attributes and of its ancestors', its depth and its siblings.
3. Boosted trees give each element probabilities of three states: main text only, no main text, or mixed.
4. The most probable labelling of the whole tree is found bottom-up under the rule that mixed elements may have any
   children, main text may have main-text or excluded children, and excluded elements only excluded ones. A descendant
   can thus never contradict its ancestors.

The trees are fitted on the driver to pages from a generator of site layouts in this module, whose main text is known; no page of
the table is used for the fit, so nothing is collected. Extraction is one map over the pages.

Null and empty pages give empty texts; text without any element is treated as the body's. Scripts, styles and comments of the
markup are never text. Ids may repeat or be null: each row gives one row. Other columns pass by name.
"""

from __future__ import annotations

import functools
import html
import random
import re
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .boosting import BoostedTrees

# Element names of the HTML standard by their role in parsing.
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_RAW = frozenset("script style noscript template iframe textarea title svg math object select option xmp noframes".split())
_FOREIGN = frozenset(("svg", "math"))
_BLOCK = frozenset(
    "address article aside blockquote body br button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
_CLOSES_P = _BLOCK - frozenset("br button caption dd dt body head html legend summary tbody td tfoot th thead tr".split()) | {"p"}
_ITEM = {"li": ("li", "ul ol menu"), "dd": ("dd dt", "dl"), "dt": ("dd dt", "dl"), "tr": ("tr td th", "table"), "td": ("td th", "tr table"), "th": ("td th", "tr table")}
# A quote opens a value only right after the equals sign; elsewhere in a tag it is a character like others.
_VALUE = r"(?:\"[^\"]*+(?:\"|\Z)|'[^']*+(?:'|\Z)|[^\s>\"'][^\s>]*+)"
_MARK = re.compile(rf"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[\s/]++|[^\s/>][^\s/>=]*+(?:\s*+=\s*+{_VALUE}?)?)*+)(>|\Z)", re.S)
_ATTR = re.compile(r"([^\s/>=][^\s/>=]*+)(?:\s*+=\s*+(?:\"([^\"]*)\"|'([^']*)'|([^\s>\"'][^\s>]*+)))?")
_WORD = re.compile(r"[a-z]+")

# Words of class, id and role attributes that site builders commonly use.
NOISE_WORDS = frozenset(
    "ad ads adv advert advertisement adsense sponsor sponsored promo promotion banner popup modal cookie cookies consent gdpr notice alert notification nav navbar navigation menu submenu breadcrumb breadcrumbs topbar toolbar header masthead logo footer foot copyright legal sidebar aside widget related recommended recommendations more trending popular tags tag share sharing social follow subscribe newsletter signup login search form comment comments commentlist disqus reply replies respond discussion pager pagination paging next prev skip hidden outbrain taboola".split()
)
MAIN_WORDS = frozenset("article articles main content contents entry post story body text page single blog news prose markdown hentry".split())
_TAGS = "html head body div span p a ul ol li nav header footer aside article main section form table tr td h1 h2 h3 h4 b i em strong img figure figcaption blockquote pre button input label other".split()
_TAG_NO = {t: i for i, t in enumerate(_TAGS)}
_HASHED = 24
BATCH_NODES = 8192


class Dom:
    """Element tree of one page as parallel lists; ``flow`` holds (element, text) in page order."""

    __slots__ = ("attrs", "flow", "parent", "tag")

    def __init__(self, page: str):
        self.tag, self.parent, self.attrs, self.flow = ["#root"], [-1], [""], []
        stack = [0]
        at, size = 0, len(page)
        tag, parent, flow = self.tag, self.parent, self.flow
        while at < size:
            m = _MARK.search(page, at)
            stop = m.start() if m else size
            if stop > at:
                flow.append((stack[-1], page[at:stop]))
            if not m:
                break
            at = m.end()
            name = m.group(2)
            if name is None or not m.group(4):  # markup comment, declaration, or a tag cut off by the end
                continue
            name = name.lower()
            if m.group(1):
                self._close(stack, name)
                continue
            if name in _CLOSES_P:
                self._close(stack, "p", "button td th table li dd dt article section div main aside nav header footer form blockquote")
            elif name in _ITEM:
                pass
            if name in _ITEM:
                for old in _ITEM[name][0].split():
                    self._close(stack, old, _ITEM[name][1])
            tag.append(name)
            parent.append(stack[-1])
            self.attrs.append(m.group(3))
            me = len(tag) - 1
            if name == "br":
                flow.append((me, " "))
            if name in _VOID or (name in _FOREIGN and m.group(3).endswith("/")):  # a slash closes nothing else
                continue
            if name in _RAW:
                end = re.compile(rf"</{re.escape(name)}(?=[\s/>]|\Z)[^>]*(?:>|\Z)", re.I).search(page, at)
                at = end.end() if end else size
                continue
            stack.append(me)

    def _close(self, stack: list[int], name: str, fence: str = "") -> None:
        walls = fence.split()
        for k in range(len(stack) - 1, 0, -1):
            t = self.tag[stack[k]]
            if t == name:
                del stack[k:]
                return
            if t in walls:
                return

    def words(self, i: int) -> list[str]:
        found: list[str] = []
        if self.attrs[i]:
            for name, a, b, c in _ATTR.findall(self.attrs[i]):
                if name.lower() in ("class", "id", "role", "itemprop", "aria-label"):
                    found += _WORD.findall(re.sub(r"([a-z])([A-Z])", r"\1 \2", a or b or c).lower())
        return found


def features(dom: Dom) -> np.ndarray:
    """One row per element."""
    n = len(dom.tag)
    parent = dom.parent
    chars, link, marks, tags, para, own, breaks = (np.zeros(n) for _ in range(7))
    for i, t in dom.flow:
        k = len(t) - t.count(" ")
        own[i] += k
        marks[i] += t.count(",") + t.count(".") + t.count(";")
    for i, t in enumerate(dom.tag):
        tags[i] = 1
        para[i] = t == "p"
        breaks[i] = t in ("li", "a", "input", "button")
    chars += own
    for i in range(n - 1, 0, -1):
        p = parent[i]
        if dom.tag[i] == "a":
            link[i] = chars[i]
        chars[p] += chars[i]
        link[p] += link[i]
        marks[p] += marks[i]
        tags[p] += tags[i]
        para[p] += para[i]
        breaks[p] += breaks[i]
    depth = np.zeros(n)
    kids = np.zeros(n)
    alike: dict[tuple[int, str], int] = {}
    index = np.zeros(n)
    for i in range(1, n):
        depth[i] = depth[parent[i]] + 1
        index[i] = kids[parent[i]]
        kids[parent[i]] += 1
        alike[parent[i], dom.tag[i]] = alike.get((parent[i], dom.tag[i]), 0) + 1
    noise, main, up_noise, up_main, in_article = (np.zeros(n) for _ in range(5))
    out = np.zeros((n, len(_TAGS) + 22 + _HASHED), np.float32)
    semantic_bad, semantic_good = {"nav", "header", "footer", "aside", "form", "button", "menu", "dialog"}, {"article", "main"}
    for i in range(n):
        words = dom.words(i)
        noise[i] = sum(w in NOISE_WORDS for w in words)
        main[i] = sum(w in MAIN_WORDS for w in words)
        p = parent[i]
        up_noise[i] = (up_noise[p] if p >= 0 else 0) + noise[i] + (dom.tag[i] in semantic_bad)
        up_main[i] = (up_main[p] if p >= 0 else 0) + main[i] + (dom.tag[i] in semantic_good)
        in_article[i] = (in_article[p] if p >= 0 else 0) + (dom.tag[i] in semantic_good)
        out[i, _TAG_NO.get(dom.tag[i], len(_TAGS) - 1)] = 1
        for w in words:
            out[i, len(_TAGS) + 22 + zlib.crc32(w.encode()) % _HASHED] = 1
    par = np.maximum(np.array(parent), 0)
    total = max(1.0, chars[0])
    siblings = kids[par]
    same = np.array([alike.get((parent[i], dom.tag[i]), 1) for i in range(n)])
    tag_no = np.array([_TAG_NO.get(t, len(_TAGS) - 1) for t in dom.tag])
    most = np.zeros(n)
    np.maximum.at(most, par[1:], chars[1:])
    columns = [
        np.log1p(chars), chars / total, chars / tags, link / np.maximum(chars, 1), marks / np.maximum(chars, 1), np.log1p(tags), np.log1p(para),
        breaks / tags, own / np.maximum(chars, 1), depth, index, siblings, same, index / np.maximum(siblings, 1), chars / np.maximum(chars[par], 1),
        chars / np.maximum(most[par], 1), tag_no[par], noise, main, up_noise, up_main, in_article,
    ]
    out[:, len(_TAGS) : len(_TAGS) + 22] = np.stack(columns, axis=1)
    return out


MAIN, NONE, MIXED = 0, 1, 2
_ALLOWED = {MAIN: (MAIN, NONE), NONE: (NONE,), MIXED: (MAIN, NONE, MIXED)}


def decode(dom: Dom, logp: np.ndarray) -> np.ndarray:
    """Most probable states of all elements that do not contradict each other along any path."""
    n = len(dom.tag)
    best = logp.astype(np.float64).copy()
    best[0] = (-1e9, -1e9, 0.0)  # the page as a whole is mixed
    choice = np.zeros((n, 3), np.int64)
    for i in range(n - 1, 0, -1):
        b, p = best[i], dom.parent[i]
        for s, allowed in _ALLOWED.items():
            c = max(allowed, key=b.__getitem__)
            choice[i, s] = c
            best[p, s] += b[c]
    state = np.full(n, MIXED)
    for i in range(1, n):
        state[i] = choice[i, state[dom.parent[i]]]
    return state


def joined_text(dom: Dom, keep) -> str:
    """Texts of the kept elements; a block boundary is white space, an inline one is not."""
    out: list[str] = []
    before = 0
    block_of: list[int] = [0] * len(dom.tag)
    for i in range(1, len(dom.tag)):
        block_of[i] = i if dom.tag[i] in _BLOCK else block_of[dom.parent[i]]
    for i, t in dom.flow:
        if block_of[i] != before:
            out.append(" ")
            before = block_of[i]
        if keep(i):
            out.append(html.unescape(t))
    return " ".join("".join(out).split())


def sample_page(rng: random.Random) -> str:
    """A page of a random layout; main text sits in elements that carry the attribute ``data-main``, excluded parts inside it ``data-out``."""
    syll = [rng.choice(["ta", "re", "con", "ment", "ou", "sch", "en", "ing", "lo", "é", "vi", "der", "ci", "qu"]) + rng.choice(["", "n", "r", "st", "a"]) for _ in range(30)]
    word = lambda: "".join(rng.choice(syll) for _ in range(rng.randint(1, 3))) + rng.choice(["", "", "", "", "!!", "***", "$$$", "%%%"] if odd else [""])
    odd = rng.random() < 0.15
    letters = "abcdefghijklmnopqrstuvwxyz"
    sentence = lambda: " ".join(word() for _ in range(rng.randint(2, 18))).capitalize() + rng.choice(". . . , ; ?".split())
    prose = lambda a, b: " ".join(sentence() for _ in range(rng.randint(a, b)))
    cls = lambda *names: rng.choice([f' class="{x}"' for x in names] + [f' id="{x}"' for x in names] + ([f' class="{rng.choice(names)} {word()}"']))
    own = lambda: rng.choice(["", "", "", f' class="{word()}"', f' id="{word()}-{rng.randint(0, 99)}"', f' class="{rng.choice(letters)} {word()}"', f' class="{rng.choice(letters)}{rng.choice(letters)}"', f' style="margin:{rng.randint(0, 9)}px"'])
    links = lambda k: "".join(f'<li><a href="/{word()}">{word()}</a></li>' for _ in range(k))

    def nav() -> str:
        inner = rng.choice([f"<ul>{links(rng.randint(3, 9))}</ul>", " | ".join(f'<a href="#">{word()}</a>' for _ in range(rng.randint(3, 8)))])
        return rng.choice([f"<nav>{inner}</nav>", f"<div{cls('nav', 'menu', 'navbar', 'breadcrumbs', 'main-menu', 'topbar')}>{inner}</div>", f'<div role="navigation">{inner}</div>', f"<ul{cls('menu', 'nav')}>{links(5)}</ul>"])

    def head() -> str:
        inner = rng.choice([f"<h1>{word()}</h1>", f"<a href='/'>{word()} {word()}</a>", f"<p>{sentence()}</p>", sentence()]) + (nav() if rng.random() < 0.5 else "")
        return rng.choice([f"<header>{inner}</header>", f"<div{cls('header', 'masthead', 'site-header', 'logo')}>{inner}</div>", f'<div role="banner">{inner}</div>'])

    def foot() -> str:
        inner = rng.choice([f"&copy; {word()}.example &middot; {prose(1, 2)}", f"<p>{sentence()}</p>", f"<ul>{links(4)}</ul>{sentence()}", prose(1, 3)])
        return rng.choice([f"<footer>{inner}</footer>", f"<footer>{inner}</footer>", f"<div{cls('footer', 'copyright', 'site-footer', 'legal')}>{inner}</div>"])

    def aside() -> str:
        inner = rng.choice([f"<h3>{word()}</h3><ul>{links(5)}</ul>", f"<p>{prose(1, 3)}</p>", "".join(f"<p>{sentence()}</p>" for _ in range(3)), f'<h4>{word()}</h4><a href="#">{sentence()}</a>'])
        return rng.choice([f"<aside>{inner}</aside>", f"<aside{cls('sidebar', 'related')}>{inner}</aside>", f"<div{cls('sidebar', 'widget', 'related', 'right-sidebar', 'popular', 'recommended')}>{inner}</div>"])

    def extra() -> str:
        text = rng.choice([sentence(), prose(1, 3), f"<p>{prose(1, 2)}</p>"])
        kind = rng.randrange(6)
        if kind < 2:
            return f"<div{cls('ad', 'ads', 'advert', 'sponsored', 'banner', 'promo', 'ad-box', 'advertisement')}>{text}</div>"
        if kind == 2:
            return f"<{(t := rng.choice(['div', 'section', 'p']))}{cls('notice', 'cookie-banner', 'alert', 'consent', 'newsletter', 'cookie-notice')}>{text}</{t}>"
        if kind == 3:
            return f'<form action="/x"><label>{word()}</label><input type="text"><button>{word()}</button>{rng.choice(["", f"<p>{sentence()}</p>"])}</form>'
        if kind == 4:
            return f"<div{cls('share', 'social', 'tags', 'subscribe', 'login', 'search')}>{text}</div>"
        return f"<div{cls('pagination', 'pager', 'breadcrumb')}><a href='#'>{word()}</a> <a href='#'>{word()}</a></div>"

    def comments() -> str:
        one = lambda: rng.choice([f"<div class='comment'><b>{word()}</b><p>{prose(1, 3)}</p></div>", f"<li class='comment'>{prose(1, 3)}</li>", f"<article class='comment'><p>{prose(1, 2)}</p></article>", f"<p>{prose(1, 3)}</p>"])
        inner = (f"<h3>{word()}</h3>" if rng.random() < 0.6 else "") + "".join(one() for _ in range(rng.randint(1, 5)))
        return rng.choice([f"<section{cls('comments', 'discussion', 'responses')}>{inner}</section>", f"<div{cls('comments', 'commentlist', 'comment-list', 'reader-comments', 'disqus')}>{inner}</div>", f"<ol class='commentlist'>{inner}</ol>"])

    def article() -> str:
        body: list[str] = [f"<h1{own()}>{sentence()}</h1>"] if rng.random() < 0.85 else []
        for _ in range(rng.choice([1, 2, 3, 5, 8, 14])):
            r = rng.random()
            p = prose(1, 6)
            if r < 0.2:
                p = f"{prose(0, 2)}<{(t := rng.choice(['b', 'i', 'em', 'strong', 'span', 'a']))}>{word()} {word()}</{t}>{prose(0, 2)}"
            if r < 0.75:
                body.append(f"<p{own()}>{p}</p>" if rng.random() < 0.85 else f"<p><b>{p}<br>")
            elif r < 0.8:
                body.append(f"<h2{own()}>{word()} {word()}</h2>")
            elif r < 0.84:
                body.append(f"<ul{own()}>{''.join(f'<li>{sentence()}</li>' for _ in range(rng.randint(2, 6)))}</ul>")
            elif r < 0.88:
                body.append(f"<blockquote>{rng.choice([p, f'<p>{p}</p>'])}</blockquote>")
            elif r < 0.91:
                body.append(f"<table><tr><td>{word()}</td><td>{sentence()}</td></tr></table>")
            elif r < 0.94:
                body.append(f"<div{own()}>{p}</div>")
            elif r < 0.97:
                body.append(f"<pre{own()}>{p}</pre>")
            else:
                body.append(p)
        if rng.random() < 0.25:
            body.insert(rng.randint(1, len(body)) if body else 0, f"<div data-out>{rng.choice([extra, aside])()}</div>" if rng.random() < 0.3 else rng.choice([extra, aside])().replace(">", " data-out>", 1))
        if rng.random() < 0.12:
            body.append(comments().replace(">", " data-out>", 1))
        inner = "".join(body)
        inner = inner if rng.random() < 0.75 else f"<div{cls('body', 'text', 'entry-content', 'inner')}>{inner}</div>"
        r = rng.random()
        if r < 0.4:
            return f"<article data-main>{inner}</article>"
        if r < 0.55:
            return f"<main data-main>{inner}</main>"
        return f"<{(t := rng.choice(['div', 'section', 'div', 'article', 'td']))}{cls('content', 'main', 'article', 'post', 'entry', 'story', 'article-body', 'main-content', 'post-content')} data-main>{inner}</{t}>"

    parts = [article()]
    for make, p in ((aside, 0.35), (extra, 0.5), (extra, 0.3), (comments, 0.3)):
        if rng.random() < p:
            parts.insert(rng.randint(0, len(parts)), make())
    middle = "".join(parts)
    for _ in range(rng.choice([0, 0, 1, 2])):
        middle = f"<div{cls('container', 'wrapper', 'row', 'page', 'layout', 'col')}>{middle}</div>"
    page = "".join([head() if rng.random() < 0.4 else "", nav() if rng.random() < 0.8 else "", extra() if rng.random() < 0.4 else "", middle, foot() if rng.random() < 0.85 else ""])
    page = f'<!DOCTYPE html><html lang="en"><head><meta charset="utf-8"><title>{sentence()}</title></head><body>{page}</body></html>'
    return page[: rng.randint(len(page) * 9 // 10, len(page))] if rng.random() < 0.1 else page


def _truth(dom: Dom) -> np.ndarray:
    """States of the elements of a generated page, from what is below them."""
    n = len(dom.tag)
    inside = np.zeros(n, bool)
    for i in range(1, n):
        a = dom.attrs[i]
        inside[i] = "data-main" in a or (inside[dom.parent[i]] and "data-out" not in a)
    good, bad = inside.astype(int), (~inside).astype(int)
    state = np.zeros(n, np.int64)
    for i in range(n - 1, -1, -1):
        state[i] = MAIN if inside[i] else MIXED if good[i] else NONE
        if i:
            good[dom.parent[i]] += good[i] > 0
            bad[dom.parent[i]] += 1
    return state


@functools.lru_cache(maxsize=2)
def fitted(pages: int = 700, seed: int = 11) -> BoostedTrees:
    rng = random.Random(seed)
    xs, ys = [], []
    for _ in range(pages):
        dom = Dom(sample_page(rng))
        states = _truth(dom)
        dom.attrs = [a.replace("data-main", "").replace("data-out", "") for a in dom.attrs]
        xs.append(features(dom)[1:])
        ys.append(states[1:])
    return BoostedTrees(3).fit(np.concatenate(xs), np.concatenate(ys))


def main_texts(pages: Iterable[str | None], model: BoostedTrees) -> Iterator[str]:
    """The main text of each page, in order; the model sees pages together up to ``BATCH_NODES`` elements, larger ones alone."""
    doms: list[Dom] = []
    held = 0

    def solve() -> Iterator[str]:
        xs = [features(d) for d in doms]
        logp, at = model.log_probability(np.concatenate(xs)), 0
        for d, x in zip(doms, xs, strict=True):
            state = decode(d, logp[at : at + len(x)])
            at += len(x)
            yield joined_text(d, lambda i, s=state: s[i] == MAIN) if len(x) > 1 else joined_text(d, lambda i: True)

    for p in pages:
        dom = Dom(p or "")
        if doms and held + len(dom.tag) > BATCH_NODES:
            yield from solve()
            doms, held = [], 0
        doms.append(dom)
        held += len(dom.tag)
    if doms:
        yield from solve()


def extract_main_text(pages: DataFrame, html_col: str = "html", out_col: str = "text", keep: tuple[str, ...] = ("page_id", "url")) -> DataFrame:
    """The columns ``keep`` and ``out_col``, the main text of every page."""
    model = pages.sparkSession.sparkContext.broadcast(fitted())
    names = [f"k{i}" for i in range(len(keep))]
    source = pages.select(*[F.col(c).alias(k) for c, k in zip(keep, names, strict=True)], F.col(html_col).cast("string").alias("h"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = list(main_texts((x.as_py() for x in b.column(b.num_columns - 1)), model.value))
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array(texts, pa.string())], names=[*names, "text"])

    schema = T.StructType([*source.schema.fields[:-1], T.StructField("text", T.StringType())])
    out = source.mapInArrow(run, schema)
    return out.select(*[F.col(k).alias(c) for c, k in zip(keep, names, strict=True)], F.col("text").alias(out_col))
