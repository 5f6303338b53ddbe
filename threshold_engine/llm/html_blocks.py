"""HTML main text by a recurrent block labeller.

A page becomes the sequence of its leaf blocks: runs of text between block-level tags. Each block is a vector of its
tag path (tags and class or id words of all open elements, hashed), of its hashed words and of a few counts. A
bidirectional LSTM in numpy reads the whole sequence, so a block's label can depend on everything before and after
it. The labels say main text or not. The model is trained here, on pages that `synthetic_page` writes from random
layouts; nothing of it is stored.

Edge cases: null or empty html gives the empty text; unclosed tags, comments, quoted attributes and raw-text elements
are handled as browsers do in outline; pages of any length are read whole, in time that grows with their length; a null
page_id or url keeps its row; repeated rows give equal results; empty tables give empty results; extra
columns are ignored.
"""

from __future__ import annotations

import functools
import html as html_lib
import itertools
import random
import re
import zlib
from collections import Counter

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession

from .shared import map_rows

# Element kinds of HTML.
_INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd label mark q ruby rt rp s samp small span strike strong sub sup time tt u var wbr".split())
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_RAW = "script|style|template|noscript|svg|math|iframe|object"
_CLOSES = {"li": {"li"}, "p": {"p"}, "td": {"td", "th"}, "th": {"td", "th"}, "tr": {"tr", "td", "th"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "option": {"option"}}
_ENDS_P = frozenset("address article aside blockquote center details div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split())
_OPEN = re.compile(r"<(?:(/?)([A-Za-z][^\s/>]*)|(!--)|[!?])")
_STOP = re.compile(r"""[>"']""")
_RAW_END = {t: re.compile(rf"</{t}\s*>", re.I) for t in _RAW.split("|")}
_NAMES = re.compile(r"""\b(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
_PART = re.compile(r"[a-z]+")

PATHS, WORDS, COUNTS = 512, 4096, 8
PATH_DIM, WORD_DIM, HIDDEN = 12, 6, 16


class Block:
    """A leaf block. path holds its innermost open element, ids the path buckets of all open elements, depth their number."""

    __slots__ = ("path", "ids", "depth", "text", "linked", "inner")

    def __init__(self, path, ids, depth, text, linked, inner):
        self.path, self.ids, self.depth, self.text, self.linked, self.inner = path, ids, depth, text, linked, inner


def _bucket(s: str, n: int) -> int:
    return 1 + zlib.crc32(s.encode()) % (n - 1)


@functools.lru_cache(maxsize=50_000)
def _element_ids(tag: str, names: tuple[str, ...]) -> tuple[int, ...]:
    return (_bucket(f"t:{tag}", PATHS), *(_bucket(f"n:{x}", PATHS) for x in names))


class _Open:
    """The open elements, and how often each path bucket occurs among them: a block costs its distinct buckets, however deep it lies."""

    def __init__(self):
        self.stack: list[tuple[str, tuple[str, ...]]] = []
        self.tags: Counter = Counter()
        self.ids: Counter = Counter()
        self._now: tuple[int, ...] | None = (0,)

    def push(self, tag: str, names: tuple[str, ...]) -> None:
        self.stack.append((tag, names))
        self.tags[tag] += 1
        self.ids.update(_element_ids(tag, names))
        self._now = None

    def pop(self) -> str:
        tag, names = self.stack.pop()
        self.tags[tag] -= 1
        for i in _element_ids(tag, names):
            self.ids[i] -= 1
            if not self.ids[i]:
                del self.ids[i]
        self._now = None
        return tag

    def close(self, tag: str) -> None:
        """Close the innermost element of this tag and what is open in it."""
        if self.tags[tag]:
            while self.pop() != tag:
                pass

    def path_ids(self) -> tuple[int, ...]:
        if self._now is None:
            leaf = {_bucket(f"leaf:{self.stack[-1][0]}", PATHS)} if self.stack else {0}
            self._now = tuple(sorted(leaf | self.ids.keys()))
        return self._now


def tags(page: str):
    """(start, end, closing, name, attributes) of each tag, comment and declaration; the latter have an empty name.

    A tag ends at the first > outside quotes. From a quote on that nothing closes, quotes no longer count, so the page is
    read once; a < that no > follows is text.
    """
    at, quotes = 0, True
    while m := _OPEN.search(page, at):
        if m[3]:
            end = page.find("-->", m.end())
            at = len(page) if end < 0 else end + 3
            yield m.start(), at, "", "", ""
            continue
        end = m.end() if m[2] and quotes else page.find(">", m.end())
        while m[2] and quotes:
            stop = _STOP.search(page, end)
            if stop and stop[0] == ">":
                end = stop.start()
                break
            end = page.find(stop[0], stop.end()) + 1 if stop else 0
            if not end:
                quotes = False
                end = page.find(">", m.end())
        if end < 0:
            return
        at = yield m.start(), end + 1, m[1] or "", (m[2] or "").lower(), page[m.end() : end] if m[2] else ""
        if at is None:
            at = end + 1
        else:
            yield  # answers send()


def blocks(page: str | None) -> list[Block]:
    """Leaf blocks in page order, whitespace-trimmed and never empty."""
    out: list[Block] = []
    opened = _Open()
    stack = opened.stack
    parts: list[str] = []
    linked, anchor, inner, at = 0, 0, set(), 0
    page = page or ""

    def flush():
        nonlocal linked
        if parts:
            text = " ".join("".join(parts).split())
            if text:
                out.append(Block(tuple(stack[-1:]), opened.path_ids(), len(stack), text, linked, frozenset(inner)))
        parts.clear()
        inner.clear()
        linked = 0

    def add(raw):
        nonlocal linked
        if raw:
            text = html_lib.unescape(raw) if "&" in raw else raw
            parts.append(text)
            if anchor:
                linked += len(text.strip())

    found = tags(page)
    for start, end, closing, tag, attributes in found:
        if start > at:
            add(page[at:start])
        at = end
        if not tag:
            continue
        if tag in _RAW_END and not closing:
            if not attributes.endswith("/"):
                over = _RAW_END[tag].search(page, at)
                at = over.end() if over else len(page)
                found.send(at)
            continue
        if tag in _INLINE:
            if tag == "br":
                parts.append("\n")
            elif tag == "a":
                anchor = max(0, anchor + (-1 if closing else 1))
            elif not closing:
                inner.add(tag)
            continue
        flush()
        anchor = 0
        if closing:
            opened.close(tag)
            continue
        ends = _CLOSES.get(tag, ())
        for k in range(len(stack) - 1, max(-1, len(stack) - 4), -1):
            if stack[k][0] in ends or (tag in _ENDS_P and stack[k][0] == "p"):
                while len(stack) > k:
                    opened.pop()
                break
            if stack[k][0] in ("ul", "ol", "table", "dl", "div", "article", "section"):
                break
        if tag not in _VOID and not attributes.endswith("/"):
            names = [x for g in _NAMES.findall(attributes) for x in _PART.findall("".join(g).lower())] if attributes else []
            opened.push(tag, tuple(names))
    add(page[at:])
    flush()
    return out


class _WordIds(dict):
    def __missing__(self, w: str) -> int:
        if len(self) > 300_000:
            self.clear()
        self[w] = i = 1 + zlib.crc32(w.encode()) % (WORDS - 1)
        return i


_word_ids = _WordIds()


def vectorise(bs: list[Block]) -> tuple[list, list, np.ndarray]:
    """Path buckets, word buckets and counts of each block."""
    n = max(1, len(bs))
    counts = np.zeros((len(bs), COUNTS))
    paths, words = [], []
    for i, b in enumerate(bs):
        w = b.text.lower().split(" ")
        size = len(b.text)
        paths.append(b.ids)
        words.append(list(map(_word_ids.__getitem__, w)))
        counts[i] = (np.log1p(len(w)) / 4, np.log1p(size) / 6, min(1.0, b.linked / max(1, size)), i / n, sum(map(b.text.count, ".!?,")) / (len(w) + 1), b.depth / 8, float(b.text[-1] in ".!?"), float(bool(b.inner)))
    return paths, words, counts


def _sums(table: np.ndarray, ids: list) -> np.ndarray:
    """Sum of the rows of each list; no list is empty."""
    starts = np.cumsum([0, *map(len, ids[:-1])])
    return np.add.reduceat(table[list(itertools.chain.from_iterable(ids))], starts)


def _sig(x):
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


class BlockLabeller:
    """Bidirectional LSTM over block vectors with a logistic output."""

    def __init__(self, seed: int = 7):
        r = np.random.default_rng(seed)
        d = PATH_DIM + WORD_DIM + COUNTS
        self.p = {"path": r.normal(0, 0.3, (PATHS, PATH_DIM)), "word": r.normal(0, 0.1, (WORDS, WORD_DIM)), "out": r.normal(0, 0.2, (2 * HIDDEN + d,)), "bias": np.zeros(1)}
        for way in "fb":
            self.p[f"w{way}"] = r.normal(0, 0.25, (d + HIDDEN, 4 * HIDDEN))
            self.p[f"c{way}"] = np.r_[np.zeros(HIDDEN), np.ones(HIDDEN), np.zeros(2 * HIDDEN)]

    def inputs(self, pages) -> tuple[np.ndarray, np.ndarray]:
        """(T, B, D) vectors and the mask (T, B) of the pages' blocks."""
        t = max(len(c) for _, _, c in pages)
        x = np.zeros((t, len(pages), PATH_DIM + WORD_DIM + COUNTS))
        mask = np.zeros((t, len(pages)))
        for j, (paths, words, counts) in enumerate(pages):
            n = len(counts)
            x[:n, j, :PATH_DIM] = _sums(self.p["path"], paths)
            x[:n, j, PATH_DIM : PATH_DIM + WORD_DIM] = _sums(self.p["word"], words) / np.array(list(map(len, words)))[:, None]
            x[: len(counts), j, PATH_DIM + WORD_DIM :] = counts
            mask[: len(counts), j] = 1
        return x, mask

    def _run(self, x, mask, way, learn):
        t, b, _ = x.shape
        h, c, steps = np.zeros((b, HIDDEN)), np.zeros((b, HIDDEN)), [None] * t if learn else None
        hs = np.zeros((t, b, HIDDEN))
        w, bias = self.p[f"w{way}"], self.p[f"c{way}"]
        for i in range(t) if way == "f" else range(t - 1, -1, -1):
            m = mask[i][:, None]
            z = np.concatenate([x[i], h], 1)
            g = z @ w + bias
            s = _sig(g[:, : 3 * HIDDEN])
            a, f, o, n = s[:, :HIDDEN], s[:, HIDDEN : 2 * HIDDEN], s[:, 2 * HIDDEN :], np.tanh(g[:, 3 * HIDDEN :])
            c2 = f * c + a * n
            tc = np.tanh(c2)
            if learn:
                steps[i] = (z, a, f, o, n, c, tc, m)
            c, h = m * c2 + (1 - m) * c, m * (o * tc) + (1 - m) * h
            hs[i] = h
        return hs, steps

    def forward(self, x, mask, learn: bool = False):
        hf, sf = self._run(x, mask, "f", learn)
        hb, sb = self._run(x, mask, "b", learn)
        both = np.concatenate([hf, hb, x], 2)
        return _sig(both @ self.p["out"] + self.p["bias"]), both, sf, sb

    def gradients(self, pages, labels) -> dict:
        x, mask = self.inputs(pages)
        y = np.zeros_like(mask)
        for j, l in enumerate(labels):
            y[: len(l), j] = l
        p, both, sf, sb = self.forward(x, mask, learn=True)
        d = (p - y) * mask / mask.sum()
        g = {k: np.zeros_like(v) for k, v in self.p.items()}
        g["out"], g["bias"] = np.einsum("tb,tbk->k", d, both), np.array([d.sum()])
        back = d[:, :, None] * self.p["out"]
        dx = back[:, :, 2 * HIDDEN :].copy()
        width = x.shape[2]
        for way, steps, dh_all in (("f", sf, back[:, :, :HIDDEN]), ("b", sb, back[:, :, HIDDEN : 2 * HIDDEN])):
            dh, dc = np.zeros(dh_all.shape[1:]), np.zeros(dh_all.shape[1:])
            w = self.p[f"w{way}"]
            for i in range(len(steps) - 1, -1, -1) if way == "f" else range(len(steps)):
                z, a, f, o, n, c0, tc, m = steps[i]
                dh = dh + dh_all[i]
                dh_in, dc_in = dh * m, dc * m
                dct = dc_in + dh_in * o * (1 - tc * tc)
                gate = np.concatenate([dct * n * a * (1 - a), dct * c0 * f * (1 - f), dh_in * tc * o * (1 - o), dct * a * (1 - n * n)], 1)
                g[f"w{way}"] += z.T @ gate
                g[f"c{way}"] += gate.sum(0)
                dz = gate @ w.T
                dx[i] += dz[:, :width]
                dh = dz[:, width:] + dh * (1 - m)
                dc = dct * f + dc * (1 - m)
        for j, (paths, words, counts) in enumerate(pages):
            for i in range(len(counts)):
                np.add.at(g["path"], list(paths[i]), dx[i, j, :PATH_DIM])
                np.add.at(g["word"], words[i], dx[i, j, PATH_DIM : PATH_DIM + WORD_DIM] / len(words[i]))
        return g

    def fit(self, pages, labels, epochs: int = 12, batch: int = 16, rate: float = 0.02, seed: int = 7) -> BlockLabeller:
        rnd, step = random.Random(seed), 0
        m, v = ({k: np.zeros_like(x) for k, x in self.p.items()} for _ in range(2))
        order = sorted(range(len(pages)), key=lambda i: len(labels[i]))
        groups = [order[i : i + batch] for i in range(0, len(order), batch)]
        for epoch in range(epochs):
            rnd.shuffle(groups)
            lr = rate * (1 - epoch / epochs) + 0.002
            for group in groups:
                g = self.gradients([pages[i] for i in group], [labels[i] for i in group])
                norm = np.sqrt(sum((x * x).sum() for x in g.values()))
                step += 1
                for k in self.p:
                    gk = g[k] * min(1, 5 / (norm + 1e-9)) + 1e-5 * self.p[k]
                    m[k] = 0.9 * m[k] + 0.1 * gk
                    v[k] = 0.99 * v[k] + 0.01 * gk * gk
                    self.p[k] -= lr * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.99**step)) + 1e-8)
        return self

    def label(self, pages) -> list[np.ndarray]:
        """Probabilities of main text for each block of each page."""
        full = [i for i, (_, _, c) in enumerate(pages) if len(c)]
        out: list[np.ndarray] = [np.zeros(0)] * len(pages)
        order = sorted(full, key=lambda i: len(pages[i][2]))
        at = 0
        while at < len(order):
            longest = len(pages[order[min(at + 63, len(order) - 1)]][2])
            group = order[at : at + max(1, min(64, 20_000 // longest))]
            x, mask = self.inputs([pages[i] for i in group])
            p = self.forward(x, mask)[0]
            for j, i in enumerate(group):
                out[i] = p[: len(pages[i][2]), j]
            at += len(group)
        return out


_SYLLABLES = "an re ti on la mi en do sta ver ka lo pe shi nor tel um az que ñi eau sch öü ment ing".split()
# What the parts of pages that are not main text are called, and words they use.
_SIDE = {
    "nav": ("nav menu navbar navigation topnav breadcrumb breadcrumbs main-menu", "home about contact login register blog news shop search next previous menu"),
    "header": ("header site-header masthead banner top-bar branding", "welcome subscribe sign in menu our site"),
    "footer": ("footer site-footer bottom colophon copyright legal", "© copyright all rights reserved privacy terms contact imprint powered by"),
    "aside": ("sidebar aside widget rail related recommended trending popular-posts tags", "related popular recent posts read more tags categories archive trending"),
    "notice": ("cookie cookie-banner notice consent gdpr alert popup modal overlay", "we use cookies accept consent settings notice policy agree"),
    "advert": ("ad ads advert advertisement sponsored promo adsense banner-ad ad-slot", "advertisement sponsored buy now sale offer"),
    "form": ("form search-form newsletter subscribe signup login contact-form", "search email subscribe submit name password send"),
    "comments": ("comments comment comment-list discussion replies respond reader-comments disqus", "comment reply says ago like report posted by"),
    "share": ("share social sharing share-buttons author-box meta byline", "share tweet facebook print email by author minutes read"),
}
_MAIN = "content article post entry main story post-content article-body entry-content page-content text body".split()


def synthetic_page(rnd: random.Random) -> tuple[str, list[int]]:
    """A page of a random layout, and the label of each of its blocks."""
    labels: list[int] = []
    word = lambda: "".join(rnd.choice(_SYLLABLES) for _ in range(rnd.randint(1, 4)))
    junk = lambda w: rnd.choice([f"{w}###", f"{w}&amp;", f"{w}***"]) if noisy else w
    noisy = rnd.random() < 0.15
    typed = rnd.random() < 0.8  # semantic elements or bare divs
    close = rnd.random() < 0.85

    def phrase(lo, hi, stop="."):
        ws = [junk(word()) for _ in range(rnd.randint(lo, hi))]
        if rnd.random() < 0.03:
            ws = ws[:1] * len(ws)
        if rnd.random() < 0.15 and len(ws) > 3:
            k = rnd.randrange(len(ws) - 1)
            ws[k] = rnd.choice(["<b>%s</b>", "<em>%s</em>", '<a href="/x">%s</a>', "<code>%s</code>", "<span>%s</span>"]) % ws[k]
        return " ".join(ws).capitalize() + (stop if rnd.random() < 0.9 else "")

    def says(kind, lo, hi):
        own = _SIDE[kind][1].split()
        return " ".join(rnd.choice(own) if rnd.random() < 0.35 else word() for _ in range(rnd.randint(lo, hi)))

    def block(tag, text, label, attrs=""):
        labels.append(label)
        return f"<{tag}{attrs}>{text}" + (f"</{tag}>" if close or tag not in ("p", "li") else "")

    def named(kind):
        return "" if rnd.random() < 0.3 and typed else f' {rnd.choice(["class", "id"])}="{rnd.choice(_SIDE[kind][0].split())}"'

    def links(kind, n):
        items = "".join(block("li", f'<a href="/{word()}">{says(kind, 1, 4)}</a>', 0) for _ in range(n))
        return f"<ul>{items}</ul>"

    def side(kind):
        tag = {"nav": "nav", "header": "header", "footer": "footer", "aside": "aside", "form": "form"}.get(kind, "div" if rnd.random() < 0.7 else "section")
        tag, attrs = (tag, named(kind) if tag in ("nav", "header", "footer", "aside", "form") else f' class="{rnd.choice(_SIDE[kind][0].split())}"') if typed or kind == "form" else ("div", f' class="{rnd.choice(_SIDE[kind][0].split())}"')
        if kind in ("nav",) or kind in ("aside", "footer", "share", "header") and rnd.random() < 0.5:
            body = (block("h3", says(kind, 1, 3), 0) if rnd.random() < 0.4 else "") + links(kind, rnd.randint(2, 8))
        elif kind == "comments":
            body = block("h3", says(kind, 1, 3), 0)
            for _ in range(rnd.randint(1, 5)):
                body += f'<{"li" if rnd.random() < 0.3 else "div"} class="comment">' + (block("p", says(kind, 1, 3), 0) if rnd.random() < 0.6 else "") + block("p", phrase(4, 40) if rnd.random() < 0.8 else says(kind, 3, 15), 0) + "</div>"
        elif kind == "form":
            body = "".join(block(rnd.choice(["p", "div", "legend"]), f'<label>{says(kind, 1, 4)}</label> <input name="q">', 0) for _ in range(rnd.randint(1, 3))) + block("button", says(kind, 1, 2), 0)
        elif rnd.random() < 0.4:
            labels.append(0)
            body = phrase(3, 25) if kind == "advert" or rnd.random() < 0.4 else ("&copy; " if kind == "footer" else "") + says(kind, 3, 20) + (" &middot; " + phrase(2, 15) if kind == "footer" else "")
        else:
            body = "".join(block(rnd.choice(["p", "div", "h4"]), says(kind, 2, 20) if rnd.random() < 0.6 else phrase(3, 25), 0) for _ in range(rnd.randint(1, 4)))
        return f"<{tag}{attrs}>{body}</{tag}>"

    def maybe(kind, chance):
        return side(kind) if rnd.random() < chance else ""

    def main():
        body = block("h1", phrase(2, 12, ""), 1) if rnd.random() < 0.85 else ""
        body += maybe("share", 0.3)
        for _ in range(rnd.choice([1, 2, 3, 4, 6, 9, 14, 14, 40])):
            roll = rnd.random()
            if roll < 0.62:
                body += block("p", ("<b>" if rnd.random() < 0.1 else "") + phrase(1, 60) + ("<br>" + phrase(2, 30) if rnd.random() < 0.15 else "") + (" " + phrase(3, 40) if rnd.random() < 0.5 else ""), 1)
            elif roll < 0.72:
                body += block(rnd.choice(["h2", "h3"]), phrase(1, 8, ""), 1)
            elif roll < 0.8:
                body += "<ul>" + "".join(block("li", phrase(1, 15), 1) for _ in range(rnd.randint(1, 5))) + "</ul>"
            elif roll < 0.85:
                body += block("blockquote", phrase(4, 30), 1)
            elif roll < 0.88:
                body += block("pre", phrase(3, 20, ""), 1)
            elif roll < 0.91:
                body += "<table><tr>" + "".join(block("td", phrase(1, 4, ""), 1) for _ in range(rnd.randint(1, 4))) + "</tr></table>"
            elif roll < 0.95:
                body += side(rnd.choice(["advert", "aside", "form", "share", "notice"]))
            else:
                body += "<div>" + block("p", phrase(3, 40), 1) + "</div>"
        if rnd.random() < 0.15:
            labels.append(1)
            body += "<b>" + phrase(2, 20) + "</b><br>"
        tag, attrs = rnd.choice([("article", ""), ("article", f' class="{rnd.choice(_MAIN)}"'), ("main", ""), ("div", f' class="{rnd.choice(_MAIN)}"'), ("div", f' id="{rnd.choice(_MAIN)}"'), ("section", f' class="{rnd.choice(_MAIN)}"')])
        return f"<{tag}{attrs}>{body}</{tag}>"

    page = "<!DOCTYPE html><html><head><meta charset='utf-8'>" + block("title", phrase(2, 12, ""), 0) + "<style>p{margin:0}</style><script>var t='</p>';</script></head><body>"
    page += maybe("notice", 0.25) + maybe("header", 0.5) + maybe("nav", 0.75) + maybe("advert", 0.4) + maybe("aside", 0.2) + maybe("form", 0.15)
    page += main()
    page += maybe("share", 0.15) + maybe("comments", 0.35) + maybe("aside", 0.35) + maybe("advert", 0.2) + maybe("form", 0.25) + maybe("nav", 0.1) + maybe("notice", 0.1) + maybe("footer", 0.85)
    return page + "</body></html>", labels


def training_set(n: int, seed: int):
    rnd, pages, labels = random.Random(seed), [], []
    while len(pages) < n:
        page, want = synthetic_page(rnd)
        bs = blocks(page)
        if len(bs) == len(want) and bs:
            pages.append(vectorise(bs))
            labels.append(np.array(want, dtype=float))
    return pages, labels


@functools.lru_cache(maxsize=2)
def trained(n: int = 900, seed: int = 11) -> BlockLabeller:
    """The model, trained once in a driver process from seeds."""
    return BlockLabeller().fit(*training_set(n, seed))


def main_text(pages: list[str | None], model: BlockLabeller, cut: float = 0.5) -> list[str]:
    parsed = [blocks(p) for p in pages]
    probs = model.label([vectorise(b) for b in parsed])
    return ["\n".join(b.text for b, p in zip(bs, ps) if p >= cut) for bs, ps in zip(parsed, probs)]


def extract(pages: DataFrame, model: BlockLabeller | None = None) -> DataFrame:
    """page_id, url, text and n_chars for every row of pages (page_id, url, html)."""
    sent = pages.sparkSession.sparkContext.broadcast(model or trained())

    def run(batches):
        for b in batches:
            for i in range(0, len(b), 512):
                part = b.iloc[i : i + 512]
                text = main_text([None if pd.isna(x) else x for x in part["html"]], sent.value)
                yield pd.DataFrame({"page_id": part["page_id"].to_numpy(), "url": part["url"].to_numpy(), "text": text, "n_chars": [len(t) for t in text]})

    return map_rows(pages.select("page_id", "url", "html"), run, "page_id long, url string, text string, n_chars long", "page_id")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(spark.read.parquet(f"{sf_dir}/pages.parquet"))
