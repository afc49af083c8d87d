"""Main text of web pages by a linear-chain conditional random field over DOM leaf blocks.

A page becomes the sequence of its leaf blocks (runs of text that no block element interrupts), each with its ancestors' tags
and names and its own shape. A two-label chain, trained by maximum likelihood on labelled pages, says which blocks belong to the
article; Viterbi decoding gives the best sequence, and the kept blocks in page order are the text.
"""

from __future__ import annotations

import html
import random
import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

# Element names of the HTML standard by their role here.
BLOCK = frozenset("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol optgroup option p pre search section summary table tbody td tfoot th thead tr ul select button".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Elements whose content is no text of the page; without an end tag they reach to the end of the page, but for drawings.
RAW = frozenset("script style noscript template iframe svg textarea title noframes noembed".split())
SPEAKS = frozenset("nav header footer aside form article main".split())
CLOSES_P = BLOCK - frozenset("head html body option optgroup select button caption tbody td tfoot th thead tr legend".split())
#: An opening tag ends these open siblings; a tag of the second set bounds the search.
IMPLIED = {
    "li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"),
    "option": ("option",), "optgroup": ("option", "optgroup"), "tbody": ("tbody", "thead", "tfoot", "tr", "td", "th"),
    "thead": ("tbody", "thead", "tfoot", "tr", "td", "th"), "tfoot": ("tbody", "thead", "tfoot", "tr", "td", "th"),
}
BOUND = {"li": ("ul", "ol", "menu"), "dt": ("dl",), "dd": ("dl",), "option": ("select",), "optgroup": ("select",)}
#: Words in class, id and role names that speak for or against an article, by group.
NAMES = {
    "menu": "nav navbar navigation menu menubar topnav subnav breadcrumb breadcrumbs crumbs pagination pager tabs toolbar skip toc",
    "head": "header masthead banner topbar branding logo hero",
    "foot": "footer foot copyright legal colophon contentinfo bottom imprint",
    "side": "sidebar side aside widget rail complementary related recommended trending popular also more tags archive",
    "note": "cookie cookies consent gdpr notice notification alert popup modal overlay dialog paywall subscribe newsletter signup announcement toast",
    "ad": "ad ads advert advertisement advertising adsense sponsor sponsored promo promotion promoted banner outbrain taboola dfp affiliate",
    "form": "form login search searchbox contact register poll survey input",
    "talk": "comment comments commentlist reply replies respond discussion disqus responses feedback reviews thread",
    "share": "share sharing social follow facebook twitter like buttons byline meta author",
    "text": "article content post entry story main body text blog single news page prose copy maincontent articlebody",
}
_GROUP = {w: g for g, ws in NAMES.items() for w in ws.split()}
#: A comment, a tag (attributes as the standard reads them: a quote within an unquoted value or a name is a plain character), a
#: declaration or other bogus comment, a tag that the page's end cuts off.
TOKEN = re.compile(
    r"<!--(?:-?>|.*?(?:--!?>|\Z))|<(/?)([a-zA-Z][^\s/>]*+)((?:[\s/]++|[^\s/>=]++|=\s*+(?:\"[^\"]*+\"|'[^']*+'|[^\s>\"'][^\s>]*+)?+)*+)>"
    r"|<[!?][^>]*(?:>|\Z)|</(?![a-zA-Z])[^>]*>|<(?=/?[a-zA-Z])[^>]*\Z", re.S,
)
ATTRIBUTE = re.compile(r"\b(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
_PART = re.compile(r"[a-z]+|[A-Z][a-z]*")


@lru_cache(maxsize=4096)
def name_groups(attributes: str) -> tuple[str, ...]:
    if "=" not in attributes:
        return ()
    out = set()
    for m in ATTRIBUTE.finditer(attributes):
        for word in _PART.findall(m[2] or m[3] or m[4] or ""):
            if g := _GROUP.get(word.lower()):
                out.add(g)
    return tuple(sorted(out))


#: What the ancestors of a place say: block elements, groups of names, the nearest block element, the nearest ancestor that
#: speaks at all (by a name or by its kind). Bounded however deep the place is.
ROOT = (frozenset(), frozenset(), "", None)


@lru_cache(maxsize=65536)
def enter(place: tuple, tag: str, groups: tuple[str, ...]) -> tuple:
    """The place inside an element of ``place``."""
    blocks, names, near, speaker = place
    if tag in BLOCK:
        near = tag
        if tag not in ("html", "body", "div"):
            blocks = blocks | {tag}
    if groups or tag in SPEAKS:
        names, speaker = names.union(groups), (tag, groups)
    return blocks, names, near, speaker


def leaf_blocks(page: str) -> list[tuple[tuple, str, int]]:
    """Blocks ``(place, text, linked)``: what the ancestors say, text with references decoded and white space made single, and
    the number of its characters inside links. Text of scripts, styles and titles is left out. Time is linear in the page: each
    element is entered and left once, and open elements are found by their tag."""
    out: list = []
    stack: list[tuple[str, tuple]] = []
    opened: dict[str, list[int]] = {}  # places in the stack by tag
    parts: list[str] = []
    linked, at, end = 0, 0, len(page)

    def place() -> tuple:
        return stack[-1][1] if stack else ROOT

    def flush() -> None:
        nonlocal linked
        if parts:
            text = " ".join("".join(parts).split())
            if text:
                out.append((place(), text, linked))
            parts.clear()
        linked = 0

    def last(tags) -> int:
        return max((opened[t][-1] for t in tags if opened.get(t)), default=-1)

    def pop_to(i: int) -> None:
        if any(t in BLOCK for t, _ in stack[i:]):
            flush()
        for t, _ in stack[i:]:
            opened[t].pop()
        del stack[i:]

    def say(raw: str) -> None:
        nonlocal linked
        if raw:
            text = html.unescape(raw) if "&" in raw else raw
            parts.append(text)
            if opened.get("a"):
                linked += len(text.strip())

    while at < end:
        m = TOKEN.search(page, at)
        if not m:
            say(page[at:])
            break
        say(page[at : m.start()])
        at = m.end()
        if not m[2]:
            continue
        tag = m[2].lower()
        if m[1]:
            i = last((tag,))
            if i >= 0:
                pop_to(i)
            elif tag in BLOCK:
                flush()
            continue
        if tag in RAW and not (tag == "svg" and m[3].endswith("/")):
            close = re.compile(rf"</{tag}(?=[\s/>])[^>]*>", re.I).search(page, at)
            if close or tag != "svg":
                at = close.end() if close else end
                parts.append(" ")
                continue
        if tag == "xmp":  # shown as it stands
            close = re.compile(r"</xmp(?=[\s/>])[^>]*>", re.I).search(page, at)
            parts.append(page[at : close.start() if close else end])
            at = close.end() if close else end
            continue
        if tag in VOID:
            if tag == "hr":
                flush()
            elif tag == "br":
                parts.append(" ")
            continue
        if tag in CLOSES_P and (i := last(("p",))) >= 0:
            pop_to(i)
        while tag in IMPLIED:
            i = last(IMPLIED[tag])
            if i < 0 or i < last(BOUND.get(tag, ("table",))):
                break
            pop_to(i)
            if tag in BOUND:
                break
        if tag in BLOCK:
            flush()
        opened.setdefault(tag, []).append(len(stack))
        stack.append((tag, enter(place(), tag, name_groups(m[3]))))
    flush()
    return out


@lru_cache(maxsize=65536)
def path_features(place: tuple) -> tuple[str, ...]:
    blocks, names, near, speaker = place
    out = {f"in:{t}" for t in blocks} | {f"name:{g}" for g in names} | {f"leaf:{near}"}
    if speaker:
        # The nearest ancestor that speaks decides where outer ones disagree.
        out |= {f"nearest:{speaker[0]}", *(f"nearest:{g}" for g in speaker[1])}
    return tuple(sorted(out))


def shape_features(text: str, linked: int, i: int, n: int) -> list[str]:
    size, words = len(text), text.count(" ") + 1
    share = linked / size
    return [
        f"words:{min(words, 64).bit_length()}", f"links:{0 if share == 0 else 1 if share < 0.5 else 2}", f"stop:{text[-1] in '.!?…»\"'}",
        f"sign:{'©' in text or '|' in text}", f"place:{(4 * i) // n}",
    ]


class ChainModel:
    """Two-label linear chain: emission weights by feature, transitions and start weights."""

    def __init__(self, names: list[str], emit: np.ndarray, move: np.ndarray, start: np.ndarray):
        self.index = {n: i for i, n in enumerate(names)}
        self.emit, self.move, self.start = emit, move, start
        self._paths: dict = {}

    def scores(self, blocks: list) -> list[tuple[float, float]]:
        out, n = [], len(blocks)
        index, emit = self.index, self.emit
        for i, (path, text, linked) in enumerate(blocks):
            base = self._paths.get(path)
            if base is None:
                if len(self._paths) > 50_000:
                    self._paths.clear()
                ids = [index[f] for f in path_features(path) if f in index]
                base = self._paths[path] = emit[ids].sum(axis=0).tolist() if ids else [0.0, 0.0]
            a, b = base
            for f in shape_features(text, linked, i, n):
                if (k := index.get(f)) is not None:
                    a += emit[k, 0]
                    b += emit[k, 1]
            out.append((a, b))
        return out

    def decode(self, blocks: list) -> list[int]:
        """The most probable labels of a page's blocks (1: article)."""
        if not blocks:
            return []
        s = self.scores(blocks)
        (m00, m01), (m10, m11) = self.move.tolist()
        a, b = self.start[0] + s[0][0], self.start[1] + s[0][1]
        back = []
        for x, y in s[1:]:
            from0, from1 = a + m00 >= b + m10, a + m01 >= b + m11
            a, b, ptr = max(a + m00, b + m10) + x, max(a + m01, b + m11) + y, (0 if from0 else 1, 0 if from1 else 1)
            back.append(ptr)
        label = int(b > a)
        out = [label]
        for ptr in reversed(back):
            label = ptr[label]
            out.append(label)
        return out[::-1]


def train(pages: list[tuple[list, list[int]]], rounds: int = 150, ridge: float = 0.02, rate: float = 0.15) -> ChainModel:
    """Maximum likelihood with a ridge by Adam; forward-backward runs over all pages side by side."""
    names = sorted({f for blocks, _ in pages for i, (p, t, k) in enumerate(blocks) for f in (*path_features(p), *shape_features(t, k, i, len(blocks)))})
    index = {n: i for i, n in enumerate(names)}
    longest, many = max(len(b) for b, _ in pages), len(pages)
    x = np.zeros((many, longest, len(names)), np.float32)
    y = np.zeros((many, longest), np.int64)
    mask = np.zeros((many, longest))
    for r, (blocks, labels) in enumerate(pages):
        for i, (p, t, k) in enumerate(blocks):
            x[r, i, [index[f] for f in (*path_features(p), *shape_features(t, k, i, len(blocks)))]] = 1
        y[r, : len(labels)] = labels
        mask[r, : len(labels)] = 1
    flat = x.reshape(-1, len(names))
    gold = np.stack([y == 0, y == 1], axis=2) * mask[:, :, None]
    gold_move = np.einsum("ria,rib->ab", gold[:, :-1], gold[:, 1:])
    params = [np.zeros((len(names), 2)), np.zeros((2, 2)), np.zeros(2)]
    moment = [[np.zeros_like(p) for p in params] for _ in range(2)]
    for step in range(1, rounds + 1):
        emit, move, start = params
        s = (flat @ emit).reshape(many, longest, 2)
        fwd, bwd = np.zeros_like(s), np.zeros_like(s)
        fwd[:, 0] = start + s[:, 0]
        for i in range(1, longest):
            grown = np.logaddexp(fwd[:, i - 1, :1] + move[0], fwd[:, i - 1, 1:] + move[1]) + s[:, i]
            fwd[:, i] = np.where(mask[:, i, None] > 0, grown, fwd[:, i - 1])
        for i in range(longest - 2, -1, -1):
            after = bwd[:, i + 1] + s[:, i + 1]
            grown = np.logaddexp(move[:, 0] + after[:, :1], move[:, 1] + after[:, 1:])
            bwd[:, i] = np.where(mask[:, i + 1, None] > 0, grown, 0)
        total = np.logaddexp(fwd[:, -1, 0], fwd[:, -1, 1])[:, None, None]
        one = np.exp(fwd + bwd - total) * mask[:, :, None]
        pair = np.exp(fwd[:, :-1, :, None] + move + (s + bwd)[:, 1:, None, :] - total[..., None]) * mask[:, 1:, None, None]
        grads = [flat.T @ (gold - one).reshape(-1, 2) / many - ridge * emit, (gold_move - pair.sum(axis=(0, 1))) / many - ridge * move, (gold[:, 0] - one[:, 0]).mean(axis=0) - ridge * start]
        for p, g, m, v in zip(params, grads, *moment):
            m += 0.1 * (g - m)
            v += 0.001 * (g * g - v)
            p += rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
    return ChainModel(names, *params)


def labelled_pages(many: int = 500, seed: int = 4) -> list[tuple[list, list[int]]]:
    """Pages of many layouts with each block's label, made by rule: an article in one of several wrappers among menus, headers,
    footers, side bars, notices, adverts, forms and comments, inside and around it. Gold text carries a mark."""
    rng = random.Random(seed)
    stems = "an ber con dor el fin gra hu in jo ka lem mor ner o pra qui res sta tor un ver wa xi yo zu".split()
    word = lambda: "".join(rng.choice(stems) for _ in range(rng.randint(1, 4)))
    gold = "⁣"

    def prose(least: int = 1, most: int = 60, good: bool = False) -> str:
        ws = [word() for _ in range(rng.randint(least, most))]
        if rng.random() < 0.1:
            ws = [w + " |" for w in ws]
        return (gold if good else "") + " ".join(ws).capitalize() + rng.choice([".", ".", ".", "", "!"])

    def links(n: int) -> str:
        return "<ul>" + "".join(f'<li><a href="/{word()}">{word()}</a></li>' for _ in range(n)) + "</ul>"

    def named(*options: str) -> str:
        return rng.choice(options)

    def junk(kind: str) -> str:
        p = lambda: f"<p>{prose(1, 25)}</p>"
        if kind == "menu":
            inner = links(rng.randint(2, 7))
            return named(f"<nav>{inner}</nav>", f'<div class="menu">{inner}</div>', f'<div id="nav">{inner}</div>', f'<nav class="breadcrumb"><a href="/">{word()}</a> {word()}</nav>', f'<div class="navbar">{inner}</div>')
        if kind == "head":
            return named(f"<header><p>{prose(1, 8)}</p></header>", f"<header><h1>{prose(1, 5)}</h1>{links(3)}</header>", f'<div id="header"><h2>{prose(1, 5)}</h2></div>', f'<div class="banner">{prose(1, 12)}</div>', f"<header>{prose(1, 9)}</header>")
        if kind == "foot":
            return named(f"<footer>&copy; {word()} &middot; {prose(1, 14)}</footer>", f"<footer>{p()}{links(3)}</footer>", f'<div class="footer">{prose(1, 14)}</div>', f'<div id="footer"><p>&copy; {prose(1, 9)}</p></div>')
        if kind == "side":
            return named(f"<aside>{p()}</aside>", f"<aside><h3>{prose(1, 4)}</h3>{links(4)}</aside>", f'<div class="sidebar">{p()}{links(3)}</div>', f'<div class="widget"><h4>{prose(1, 3)}</h4>{p()}</div>', f'<div class="related">{links(4)}</div>')
        if kind == "note":
            return named(f'<div class="cookie-notice">{p()}<button>{word()}</button></div>', f'<div id="cookie-banner">{prose(4, 25)} <a href="/x">{word()}</a></div>', f'<div class="notice">{prose(2, 25)}</div>', f'<div role="alert" class="alert">{p()}</div>', f'<div class="newsletter">{p()}</div>', f'<div class="consent">{p()}</div>', f'<p class="notice">{prose(2, 20)}</p>')
        if kind == "ad":
            return named(f'<div class="ad">{prose(2, 30)}</div>', f'<div class="ad">{p()}</div>', f'<div class="advert"><p>{prose(2, 30)}</p></div>', f'<div id="ad-top">{prose(2, 20)}</div>', f'<div class="sponsored">{prose(2, 30)}</div>', f'<aside class="promo">{p()}</aside>', f'<p class="advertisement">{prose(2, 20)}</p>', f'<section class="ads">{p()}</section>')
        if kind == "form":
            return named(f"<form><label>{prose(1, 4)}</label><input><button>{word()}</button></form>", f'<form class="search"><p>{prose(1, 8)}</p><select><option>{word()}<option>{word()}</select></form>', f'<div class="login"><form>{p()}</form></div>')
        talk = "".join(named(f'<div class="comment"><p>{prose(1, 30)}</p></div>', f'<li class="comment">{prose(1, 30)}</li>', f"<p>{prose(1, 30)}</p>") for _ in range(rng.randint(1, 4)))
        return named(f'<section id="comments"><h3>{prose(1, 3)}</h3>{talk}</section>', f'<div class="comments">{talk}</div>', f'<ol class="commentlist">{talk}</ol>', f'<section class="comments">{talk}</section>', f'<div id="respond">{p()}</div>', f'<section id="comments"><article class="comment"><p>{prose(1, 30)}</p></article></section>')

    kinds = ["menu", "head", "foot", "side", "note", "ad", "form", "talk"]
    out = []
    while len(out) < many:
        body = [f"<h1>{prose(1, 10, True)}</h1>"] if rng.random() < 0.9 else []
        for _ in range(rng.randint(1, 10)):
            r = rng.random()
            if r < 0.7:
                body.append(f"<p>{prose(1, 80, True)}" + named("</p>", "</p>", ""))
            elif r < 0.76:
                body.append(f"<p><b>{prose(1, 50, True)}<br>")
            elif r < 0.82:
                body.append(f"<h{rng.randint(2, 4)}>{prose(1, 8, True)}</h2>")
            elif r < 0.88:
                body.append("<ul>" + "".join(f"<li>{prose(1, 14, True)}</li>" for _ in range(rng.randint(1, 4))) + "</ul>")
            elif r < 0.91:
                body.append(f"<blockquote><p>{prose(1, 30, True)}</p></blockquote>")
            elif r < 0.94:
                body.append(f"<table><tr><td>{prose(1, 6, True)}<td>{prose(1, 6, True)}</tr></table>")
            elif r < 0.96:
                body.append(f"<pre>{prose(1, 12, True)}</pre>")
            else:
                body.append(f'<p>{prose(1, 20, True)} <a href="/{word()}">{word()}</a> {prose(1, 20)}</p>')
        for _ in range(rng.choice([0, 0, 0, 1, 2])):  # inside the article
            body.insert(rng.randint(1, len(body)), junk(rng.choice(["ad", "note", "side", "form", "talk", "ad", "menu", "foot"])))
        inner = "".join(body)
        wrapped = named(
            f"<article>{inner}</article>", f"<article>{inner}</article>", f"<main><article>{inner}</article></main>", f"<main>{inner}</main>", f'<div class="content">{inner}</div>', f'<div id="content"><div class="post">{inner}</div></div>',
            f'<div class="entry-content">{inner}</div>', f'<div id="main"><div class="article-body">{inner}</div></div>', f'<section class="story">{inner}</section>', f'<div class="wrapper"><article class="post">{inner}</article></div>', f"<div>{inner}</div>",
        )
        before = [junk(rng.choice(kinds)) for _ in range(rng.randint(0, 4))]
        after = [junk(rng.choice(kinds)) for _ in range(rng.randint(0, 4))]
        page = f"<html><body>{''.join(before)}{wrapped}{''.join(after)}</body></html>"
        blocks = leaf_blocks(page)
        if blocks:
            labels = [int(gold in t) for _, t, _ in blocks]
            out.append(([(p, t.replace(gold, "") or ".", k) for p, t, k in blocks], labels))
    return out


@lru_cache(maxsize=1)
def default_model() -> ChainModel:
    return train(labelled_pages())


def main_text(page: str | None, model: ChainModel) -> str:
    """Kept blocks in page order, one per line; empty for a null page or one without an article block."""
    blocks = leaf_blocks(page) if page else []
    return "\n".join(b[1] for b, keep in zip(blocks, model.decode(blocks)) if keep)


def extract_pages(pages: DataFrame, model: ChainModel | None = None) -> DataFrame:
    """``page_id, url, text, n_chars`` of every row of ``pages(page_id, url, html)``; rows repeat as given, other columns are
    ignored, a null or empty page has no text. The model is small and goes with the tasks."""
    model = model or default_model()

    def run(batches):
        for b in batches:
            texts = [main_text(h, model) for h in b.column("html").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("page_id").cast(pa.int64()), b.column("url").cast(pa.string()), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return pages.select("page_id", "url", "html").mapInArrow(run, "page_id long, url string, text string, n_chars long")
