"""HTML extraction by a recurrent block labeller.

A page becomes its sequence of leaf blocks: runs of text between block-level tags, with the path of open tags
(names, class and id words, roles) above each. Each block is described by hashed tag-path features, hashed words
and a few shape numbers; a bidirectional LSTM written in numpy reads the whole sequence, so every block is
labelled with the document's context on both sides. Blocks labelled main are joined in page order.

Training pages are drawn by a seeded generator of page layouts (TRAIN_PAGES, a parameter) with known labels:
semantic and plain containers, menus, headers, footers, sidebars, notices, adverts, forms and comments, with
open tags, unclosed paragraphs and missing ends; on a share of them all names of classes and ids are made up, so
that text and order must tell, and some are text without any structure. No corpus row is used, so the model is the same at any size.
Scripts, styles, forms' text areas, drawings and other elements without page text never become blocks; formulas
are inline text, fallback text of embedded objects is kept.

Defined results: null and empty pages, and pages without text, give the empty text; whole pages are read,
however long; broken markup is read leniently (a stray ``<`` is text, a missing end tag ends with its parent);
repeated rows give equal results; an empty table gives an empty result; other columns are left out.
"""

from __future__ import annotations

import html as charrefs
import math
import re
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from isoband.llm.common import bound_batches

TAG_BUCKETS, WORD_BUCKETS, SHAPES = 256, 128, 8
WIDTH, HIDDEN = 24, 16
TRAIN_PAGES, EPOCHS, BATCH = 2400, 8, 24
#: Open elements read from either end of a tag path.
LEVELS = 24

# Element kinds of the HTML standard.
INLINE = frozenset("math mi mn mo ms mtext mrow msup msub mfrac msqrt a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark nobr q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Elements whose content is no text of the page, and those whose content is text but no markup.
RAW = frozenset("script style noscript template textarea title iframe svg".split())
LITERAL = frozenset("xmp listing plaintext".split())
SPACE = re.compile(r"\s+")
NAME = re.compile(r"</?([a-zA-Z][^\s/>]*)")
STOP = re.compile(r"[>=]")
VALUE = re.compile(r"\s*([\"']?)")
ATTRIBUTE = re.compile(r"\b(?:class|id|role|itemprop)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
PARTS = re.compile(r"[a-z]+")
#: Start tags that end an open paragraph or item of the same kind.
ENDS_P = frozenset("address article aside blockquote div dl fieldset footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split())
SAME = frozenset("li dt dd tr td th option p".split())


class Block:
    __slots__ = ("path", "text", "linked")

    def __init__(self, path: tuple[tuple[str, ...], ...], text: str, linked: int) -> None:
        self.path, self.text, self.linked = path, text, linked


class Tokens:
    """Tags and text of a page in one pass from left to right.

    A quoted attribute value may hold ``>``. Where a tag would never end because of a quote, quotes are not read as
    such from that tag on; so the page is passed over twice at most, whatever it holds.
    """

    def __init__(self, page: str) -> None:
        self.page, self.quotes, self.last = page, True, page.rfind(">")

    def end_of_tag(self, at: int) -> int:
        """Position of the ``>`` that ends the tag whose attributes start at ``at``; -1 if there is none."""
        if at > self.last:
            return -1
        page = self.page
        k = at
        while self.quotes:
            m = STOP.search(page, k)
            if m is None:
                break
            if m[0] == ">":
                return m.start()
            v = VALUE.match(page, m.end())
            k = v.end()
            if v[1]:
                k = page.find(v[1], k) + 1
                if not k:
                    break
        self.quotes = False
        return page.find(">", at)

    def __iter__(self) -> Iterator[tuple[str, str, int, int]]:
        """(kind, name, start, end): ``text``; ``open`` and ``close`` with the span of their attributes."""
        page, at, end = self.page, 0, len(self.page)
        self.at = 0
        while at < end:
            if page[at] != "<":
                stop = page.find("<", at)
                self.at = stop if stop >= 0 else end
                yield "text", "", at, self.at
            elif page.startswith("<!--", at):
                stop = page.find("-->", at + 4)
                self.at = stop + 3 if stop >= 0 else end
            elif page.startswith(("<!", "<?"), at) and at < self.last:
                self.at = page.find(">", at) + 1
            elif (m := NAME.match(page, at)) and (stop := self.end_of_tag(m.end())) >= 0:
                self.at = stop + 1
                yield "close" if page[at + 1] == "/" else "open", m[1].lower(), m.end(), stop
            else:
                self.at = at + 1
                yield "text", "", at, self.at
            at = self.at

    def skip_past(self, name: str) -> tuple[int, int]:
        """Moves behind the end tag of ``name``; (start, end) of what lies before it, to the end of the page if there is none."""
        start = self.at
        close = re.compile(rf"</{re.escape(name)}(?=[\s/>])[^>]*>", re.I).search(self.page, start)
        self.at = close.end() if close else len(self.page)
        return start, close.start() if close else len(self.page)


def blocks_of(page: str | None) -> list[Block]:
    """Leaf blocks of a page in order, white space inside each made single."""
    out: list[Block] = []
    stack: list[tuple[str, tuple[str, ...]]] = []
    depth: dict[str, int] = {}
    buffer: list[str] = []
    linked = anchors = 0

    def flush() -> None:
        nonlocal linked
        if buffer:
            text = SPACE.sub(" ", "".join(buffer)).strip()
            if text:
                out.append(Block(path(), text, linked))
            buffer.clear()
        linked = 0

    def path() -> tuple[tuple[str, ...], ...]:
        # the middle of a very deep nest tells nothing, and would make the work quadratic
        near = stack if len(stack) <= 2 * LEVELS else [*stack[:LEVELS], *stack[-LEVELS:]]
        return tuple(x[1] for x in near)

    def pop() -> None:
        name = stack.pop()[0]
        depth[name] -= 1

    page = page or ""
    tokens = Tokens(page)
    unended: set[str] = set()
    for kind, name, start, end in tokens:
        if kind == "text":
            piece = charrefs.unescape(page[start:end])
            buffer.append(piece)
            if anchors:
                linked += len(piece)
        elif name in INLINE:
            if name == "a":
                anchors = max(anchors + (1 if kind == "open" else -1), 0)
        elif kind == "close":
            flush()
            # an end tag without its start tag ends nothing
            if depth.get(name):
                while stack[-1][0] != name:
                    pop()
                pop()
        elif name in RAW or name in LITERAL:
            flush()
            if name in unended:
                continue
            before = tokens.at
            a, b = tokens.skip_past(name)
            if name in LITERAL:
                text = SPACE.sub(" ", page[a:b]).strip()
                if text:
                    out.append(Block((*path(), (name,)), text, 0))
            elif tokens.at == len(page) and b == len(page) and name not in ("script", "style"):
                # never closed: the rest is not its content
                tokens.at = before
                unended.add(name)
        else:
            flush()
            if name in VOID:
                continue
            if stack and ((name in ENDS_P and stack[-1][0] == "p") or (name in SAME and stack[-1][0] == name)):
                pop()
            words = [name]
            if page.find("=", start, end) >= 0:
                for m in ATTRIBUTE.finditer(page, start, end):
                    words += [f".{w}" for w in PARTS.findall((m[1] or m[2] or m[3] or "").lower())]
            stack.append((name, tuple(words)))
            depth[name] = depth.get(name, 0) + 1
    flush()
    return out


@lru_cache(maxsize=200_000)
def _bucket(word: str, n: int) -> int:
    return zlib.crc32(word.encode("utf-8", "surrogatepass")) % n


def encode_page(blocks: list[Block]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(block index, feature index, value) triples of the sparse block features; shapes come last."""
    rows, cols, values = [], [], []
    total = len(blocks)
    for k, b in enumerate(blocks):
        tags = {}
        depth = len(b.path)
        for d, words in enumerate(b.path):
            for w in words:
                tags[_bucket(w, TAG_BUCKETS)] = 1.0
            if d >= depth - 2:
                tags[_bucket(f"{depth - d}:{words[0]}", TAG_BUCKETS)] = 1.0
        words = {_bucket(w.strip(".,;:!?()"), WORD_BUCKETS) for w in set(b.text.lower().split())}
        bag = dict.fromkeys((TAG_BUCKETS + i for i in words), 0.5 / math.sqrt(len(words) or 1))
        n = len(b.text)
        base = TAG_BUCKETS + WORD_BUCKETS
        shape = (
            min(math.log1p(n) / 8, 1.5), min(b.linked / n, 1.0), min(depth / 10, 1.0), k / total, min((b.text.count(".") + b.text.count(",")) / 10, 1.0),
            float(b.text[-1] in ".!?…\"”"), float("©" in b.text), 1.0,
        )
        for part in (tags, bag):
            cols += part.keys()
            values += part.values()
        cols += range(base, base + SHAPES)
        values += shape
        rows += [k] * (len(tags) + len(bag) + SHAPES)
    return np.array(rows, np.int64), np.array(cols, np.int64), np.array(values, np.float32)


FEATURES = TAG_BUCKETS + WORD_BUCKETS + SHAPES


class Labeller:
    """Linear embedding, one LSTM per direction, logistic output; forward and backward passes in numpy."""

    def __init__(self, seed: int = 11) -> None:
        rng = np.random.default_rng(seed)
        draw = lambda *s: (rng.standard_normal(s) / math.sqrt(s[0])).astype(np.float32)
        self.p = {"e": (rng.standard_normal((FEATURES, WIDTH)) * 0.2).astype(np.float32), "o": draw(2 * HIDDEN + WIDTH, 1), "ob": np.zeros(1, np.float32)}
        for side in "fb":
            self.p["w" + side], self.p["u" + side] = draw(WIDTH, 4 * HIDDEN), draw(HIDDEN, 4 * HIDDEN)
            self.p["c" + side] = np.concatenate([np.zeros(HIDDEN), np.ones(HIDDEN), np.zeros(2 * HIDDEN)]).astype(np.float32)

    def embed(self, pages: list[tuple[np.ndarray, np.ndarray, np.ndarray]], lengths: list[int]) -> np.ndarray:
        x = np.zeros((len(pages), max(lengths), WIDTH), np.float32)
        for k, (rows, cols, values) in enumerate(pages):
            if len(rows):
                starts = np.flatnonzero(np.r_[True, rows[1:] != rows[:-1]])
                x[k, : lengths[k]] = np.add.reduceat(self.p["e"][cols] * values[:, None], starts, axis=0)
        return np.tanh(x)

    def _run(self, x: np.ndarray, mask: np.ndarray, side: str, keep: list | None) -> np.ndarray:
        b, t, _ = x.shape
        z_all = x @ self.p["w" + side] + self.p["c" + side]
        u = self.p["u" + side]
        h, c = np.zeros((b, HIDDEN), np.float32), np.zeros((b, HIDDEN), np.float32)
        out = np.zeros((b, t, HIDDEN), np.float32)
        for s in range(t) if side == "f" else range(t - 1, -1, -1):
            z = z_all[:, s] + h @ u
            g = 1 / (1 + np.exp(-z[:, : 3 * HIDDEN]))
            i, f, o, n = g[:, :HIDDEN], g[:, HIDDEN : 2 * HIDDEN], g[:, 2 * HIDDEN :], np.tanh(z[:, 3 * HIDDEN :])
            m = mask[:, s : s + 1]
            c_new = f * c + i * n
            tc = np.tanh(c_new)
            h_new = o * tc
            if keep is not None:
                keep.append((s, h, c, i, f, o, n, tc, m))
            c, h = m * c_new + (1 - m) * c, m * h_new + (1 - m) * h
            out[:, s] = h
        return out

    def logits(self, x: np.ndarray, mask: np.ndarray, keep: dict | None = None) -> np.ndarray:
        sides = [self._run(x, mask, s, keep.setdefault(s, []) if keep is not None else None) for s in "fb"]
        joined = np.concatenate([*sides, x], axis=2)
        if keep is not None:
            keep["joined"] = joined
        return (joined @ self.p["o"])[:, :, 0] + self.p["ob"]

    def step(self, pages, lengths: list[int], y: np.ndarray, state: dict, rate: float) -> float:
        """One Adam step on a batch; returns its loss."""
        x = self.embed(pages, lengths)
        mask = (np.arange(x.shape[1])[None] < np.array(lengths)[:, None]).astype(np.float32)
        keep: dict = {}
        z = self.logits(x, mask, keep)
        p = 1 / (1 + np.exp(-z))
        d = (p - y) * mask / mask.sum()
        g = {"o": (keep["joined"] * d[:, :, None]).sum((0, 1))[:, None], "ob": np.array([d.sum()], np.float32)}
        back = d[:, :, None] * self.p["o"][:, 0]
        dx = back[:, :, 2 * HIDDEN :].copy()
        for k, side in enumerate("fb"):
            g["w" + side], g["u" + side], g["c" + side] = (np.zeros_like(self.p[q + side]) for q in "wuc")
            dh, dc = np.zeros_like(back[:, 0, :HIDDEN]), np.zeros_like(back[:, 0, :HIDDEN])
            for s, h0, c0, i, f, o, n, tc, m in reversed(keep[side]):
                dh = dh + back[:, s, k * HIDDEN : (k + 1) * HIDDEN]
                dcn = m * (dc + dh * o * (1 - tc * tc))
                dz = np.concatenate([dcn * n * i * (1 - i), dcn * c0 * f * (1 - f), m * dh * tc * o * (1 - o), dcn * i * (1 - n * n)], axis=1)
                g["w" + side] += x[:, s].T @ dz
                g["u" + side] += h0.T @ dz
                g["c" + side] += dz.sum(0)
                dx[:, s] += dz @ self.p["w" + side].T
                dh = dz @ self.p["u" + side].T + (1 - m) * dh
                dc = dcn * f + (1 - m) * dc
        dx *= (1 - x * x) * mask[:, :, None]
        g["e"] = np.zeros_like(self.p["e"])
        for k, (rows, cols, values) in enumerate(pages):
            np.add.at(g["e"], cols, dx[k, rows] * values[:, None])
        state["t"] = t = state.get("t", 0) + 1
        for q, dq in g.items():
            a, b = state.setdefault(q, (np.zeros_like(dq), np.zeros_like(dq)))
            a, b = 0.9 * a + 0.1 * dq, 0.999 * b + 0.001 * dq * dq
            state[q] = (a, b)
            self.p[q] = (self.p[q] - rate * (a / (1 - 0.9**t)) / (np.sqrt(b / (1 - 0.999**t)) + 1e-8)).astype(np.float32)
        return float((-(y * np.log(p + 1e-9) + (1 - y) * np.log(1 - p + 1e-9)) * mask).sum() / mask.sum())

    def label(self, pages: list[list[Block]]) -> list[np.ndarray]:
        """Probability of main text for every block; pages are batched by length to bound padding."""
        out: list[np.ndarray] = [np.zeros(0)] * len(pages)
        order = sorted((k for k in range(len(pages)) if pages[k]), key=lambda k: len(pages[k]))
        group: list[int] = []
        for k in [*order, -1]:
            if group and (k < 0 or (len(group) + 1) * len(pages[k]) > 8192 or len(pages[k]) > 2 * len(pages[group[0]]) + 8):
                encoded = [encode_page(pages[g]) for g in group]
                lengths = [len(pages[g]) for g in group]
                x = self.embed(encoded, lengths)
                mask = (np.arange(x.shape[1])[None] < np.array(lengths)[:, None]).astype(np.float32)
                p = 1 / (1 + np.exp(-self.logits(x, mask)))
                for g, n, row in zip(group, lengths, p):
                    out[g] = row[:n]
                group = []
            group.append(k)
        return out


# -- training pages -----------------------------------------------------------------------------------------------

# Words that page furniture uses.
FURNITURE = {
    "nav": "home about contact news products services blog login search menu archive help shop categories topics".split(),
    "footer": "copyright all rights reserved privacy policy terms imprint contact sitemap newsletter follow us".split(),
    "ad": "advertisement sponsored buy now offer sale free discount click here best price limited".split(),
    "notice": "we use cookies to improve your experience accept decline settings this site consent more information".split(),
    "side": "related posts popular recent articles tags read more most viewed share trending you may also like".split(),
    "form": "name email message send subscribe sign up your address submit password search comment".split(),
    "comment": "reply said wrote ago likes report thanks great post agree comment user posted".split(),
}
NAMES = {
    "nav": ("nav", "menu", "navbar", "navigation", "topnav", "breadcrumb", "site-nav"), "header": ("header", "masthead", "site-header", "banner", "top"),
    "footer": ("footer", "site-footer", "bottom", "foot", "colophon"), "ad": ("ad", "ads", "advert", "sponsor", "promo", "banner-ad"),
    "notice": ("cookie", "notice", "consent", "gdpr", "alert", "popup", "modal"), "side": ("sidebar", "related", "aside", "widget", "recommend", "share", "social"),
    "form": ("form", "newsletter", "signup", "search", "subscribe", "login"), "comment": ("comments", "comment", "discussion", "replies", "responses", "disqus"),
    "main": ("content", "article", "post", "entry", "story", "main", "body", "text", "article-body", "post-content", "entry-content"),
}


class Layouts:
    """Seeded pages: markup with every text run marked main or not."""

    def __init__(self, seed: int) -> None:
        self.rng = np.random.default_rng(seed)
        letters = ["th", "er", "an", "in", "on", "re", "st", "é", "ou", "de", "la", "ei", "ch", "ung", "ción", "os", "ti", "ble", "ha", "ly", "da", "ko", "mi", "zu", "pre", "ver"]
        self.vocabulary = ["".join(self.pick(letters) for _ in range(1 + int(self.rng.integers(4)))) for _ in range(3000)]
        #: Made-up names by kind on a page whose names tell nothing; None elsewhere.
        self.made_up: dict[str, str] | None = None

    def pick(self, options):
        return options[int(self.rng.integers(len(options)))]

    def chance(self, p: float) -> bool:
        return self.rng.random() < p

    def words(self, n: int, kind: str = "") -> str:
        own = FURNITURE.get(kind)
        if self.chance(0.04):  # monotonous text
            return " ".join([self.pick(self.vocabulary)] * n)
        out = [self.pick(own) if own and self.chance(0.5) else self.pick(self.vocabulary) for _ in range(n)]
        for k in range(len(out)):
            if self.chance(0.12):
                out[k] += self.pick([".", ",", "."])
        return " ".join(out).capitalize() + ("." if self.chance(0.7) else "")

    def attribute(self, kind: str) -> str:
        if self.made_up is not None:
            return f' {self.pick(["class", "id"])}="{self.made_up.setdefault(kind, self.pick(self.vocabulary) + self.pick(self.vocabulary))}"'
        return f' {self.pick(["class", "class", "id"])}="{self.pick(NAMES[kind])}{self.pick(["", "", "-1", " box", " col"])}"' if self.chance(0.9) else ""

    def mark(self, text: str, main: bool) -> str:
        return (" \x01" if main else " \x02") + text + " "

    def furniture(self, kind: str) -> str:
        r, no = self.rng, lambda n, k: self.mark(self.words(n, k), False)
        if kind in ("nav", "side") and self.chance(0.75):
            items = "".join(f'<li><a href="/{k}">{no(1 + int(r.integers(3)), kind)}</a></li>' for k in range(2 + int(r.integers(8))))
            head = f"<h{self.pick('234')}>{no(2, kind)}</h3>" if self.chance(0.4) and kind == "side" else ""
            tag = self.pick(["nav", "div"]) if kind == "nav" else self.pick(["aside", "div", "section"])
            return f"<{tag}{self.attribute(kind)}>{head}<ul>{items}</ul></{tag}>"
        if kind == "comment":
            tag = self.pick(["div", "section", "ol"])
            each = "".join(
                f"<div{self.attribute('comment')}><b>{no(2, 'comment')}</b><p>{no(4 + int(r.integers(40)), 'comment')}</p></div>" for _ in range(1 + int(r.integers(5)))
            )
            return f"<{tag}{self.attribute('comment') or ' class=comments'}><h3>{no(2, 'comment')}</h3>{each}</{tag}>"
        if kind == "form":
            return f'<form{self.attribute("form")}><label>{no(2, "form")}</label><input type="text"><button>{no(1, "form")}</button></form>'
        if kind == "footer":
            tag = self.pick(["footer", "footer", "div"])
            link = f'<a href="/x">{no(2, "footer")}</a>' if self.chance(0.5) else ""
            inner = self.mark("&copy; " + self.pick(self.vocabulary) + ".example.com &middot; " + self.words(2 + int(r.integers(14)), "footer"), False)
            return f"<{tag}{self.attribute('footer') if tag == 'div' or self.chance(0.4) else ''}>{inner}{link}</{tag}>"
        if kind == "header":
            return f"<header{self.attribute('header') if self.chance(0.5) else ''}><h1>{no(3, 'nav')}</h1><p>{no(5, 'nav')}</p></header>"
        tag = self.pick(["div", "div", "aside", "section"])
        return f"<{tag}{self.attribute(kind) or f' class={kind}'}>{self.pick(['', '<p>'])}{no(3 + int(r.integers(25)), kind)}</{tag}>"

    def article(self) -> str:
        r, yes = self.rng, lambda n: self.mark(self.words(n), True)
        out = [f"<h1>{yes(3 + int(r.integers(8)))}</h1>"] if self.chance(0.8) else []
        count = 1 + int(r.integers(12))
        for _ in range(count):
            n = int(r.integers(1, 6)) if self.chance(0.35) else int(r.integers(8, 70))
            style = r.random()
            if style < 0.6:
                out.append(f"<p>{yes(n)}</p>")
            elif style < 0.75:
                out.append(f"<p><b>{yes(n)}<br><p>{yes(n)}</p>")
            elif style < 0.82:
                out.append(f"<h{self.pick('23')}>{yes(4)}</h2>")
            elif style < 0.9:
                out.append("<ul>" + "".join(f"<li>{yes(n // 2 + 2)}</li>" for _ in range(1 + int(r.integers(4)))) + "</ul>")
            elif style < 0.95:
                out.append(f"<blockquote>{yes(n)}</blockquote>")
            else:
                out.append("<table>" + "".join(f"<tr><td>{yes(2)}</td><td>{yes(2)}</td></tr>" for _ in range(2)) + "</table>")
            if self.chance(0.05):
                out.append(self.furniture(self.pick(["ad", "ad", "form", "side", "notice"])))
        tag = self.pick(["article", "article", "article", "main", "div", "div", "section"])
        attribute = self.attribute("main") or (' class="content"' if tag in ("div", "section") else "")
        if tag in ("article", "main") and self.chance(0.6):
            attribute = ""
        inner = "".join(out)
        if self.chance(0.2):
            inner = f"<div{self.attribute('main')}>{inner}</div>"
        return f"<{tag}{attribute}>{inner}</{tag}>"

    def bare(self) -> str:
        """Text without a container: lines, paragraphs or one run, all of it main."""
        some = [self.mark(self.words(int(self.rng.integers(1, 60))), True) for _ in range(1 + int(self.rng.integers(8)))]
        style = self.rng.random()
        return some[0] if style < 0.3 else "<br>".join(some) if style < 0.6 else "".join(f"<p>{t}</p>" for t in some)

    def unnamed(self) -> str:
        """Plain containers with made-up names: short or linked furniture around the article."""
        r, no = self.rng, lambda n, kind: self.mark(self.words(n, kind), False)

        def short(kind: str) -> str:
            inner = no(1 + int(r.integers(5)), kind if self.chance(0.5) else "")
            if self.chance(0.4):
                inner = "".join(f'<a href="/{k}">{no(1 + int(r.integers(2)), kind)}</a> ' for k in range(1 + int(r.integers(6))))
            elif kind == "footer" and self.chance(0.4):
                inner = self.mark("&copy; " + self.words(2 + int(r.integers(6))), False)
            return f"<div{self.attribute(kind)}>{inner}</div>"

        out = []
        for _ in range(1 + int(r.integers(6))):
            text = self.mark(self.words(int(r.integers(8, 80))), True)
            out.append(f"<p>{text}</p>" if self.chance(0.7) else text + "<br>")
        head = f"<h1>{self.mark(self.words(2 + int(r.integers(7))), True)}</h1>" if self.chance(0.6) else ""
        before = "".join(short(k) for k in ("header", "nav") if self.chance(0.7))
        after = "".join(short(k) for k in ("side", "footer") if self.chance(0.6))
        return f"{before}<div{self.attribute('main')}>{head}{''.join(out)}</div>{after}"

    def page(self) -> str:
        style = self.rng.random()
        if style < 0.3:
            self.made_up = {}
            body = self.bare() if style < 0.06 else self.unnamed()
            self.made_up = None
            return f"<html><body>{body}</body></html>" if self.chance(0.6) else body
        before = [k for k in ("header", "nav", "notice", "ad", "form", "side") if self.chance({"nav": 0.8, "ad": 0.5, "header": 0.4}.get(k, 0.25))]
        after = [k for k in ("side", "comment", "ad", "form", "notice", "footer") if self.chance({"footer": 0.85, "comment": 0.45}.get(k, 0.25))]
        body = "".join(map(self.furniture, before)) + self.article() + "".join(map(self.furniture, after))
        if self.chance(0.3):
            body = f'<div {self.pick(["id=page", "class=wrapper", "class=container"])}>{body}</div>'
        return f"<html><body>{body}" + ("</body></html>" if self.chance(0.8) else "")

    def labelled(self) -> tuple[list[Block], np.ndarray]:
        found = blocks_of(self.page())
        y = np.array(["\x01" in b.text for b in found], np.float32)
        for b in found:
            b.text = SPACE.sub(" ", b.text.replace("\x01", " ").replace("\x02", " ")).strip() or "."
        return found, y


@lru_cache(maxsize=4)
def trained(pages: int = TRAIN_PAGES, epochs: int = EPOCHS, seed: int = 5) -> Labeller:
    """The labeller fitted on generated pages; the same parameters always give the same weights."""
    source, model, state = Layouts(seed), Labeller(), {}
    data = [source.labelled() for _ in range(pages)]
    data = [(encode_page(b), y) for b, y in data if b]
    data.sort(key=lambda x: len(x[1]))
    rng = np.random.default_rng(seed + 1)
    for epoch in range(epochs):
        for start in rng.permutation(range(0, len(data), BATCH)):
            part = data[start : start + BATCH]
            lengths = [len(y) for _, y in part]
            y = np.zeros((len(part), max(lengths)), np.float32)
            for k, (_, v) in enumerate(part):
                y[k, : len(v)] = v
            model.step([x for x, _ in part], lengths, y, state, 0.02 if epoch < epochs - 2 else 0.005)
    return model


def main_text(pages: list[str | None], model: Labeller) -> list[str]:
    found = [blocks_of(p) for p in pages]
    return [" ".join(b.text for b, p in zip(bs, ps) if p >= 0.5) for bs, ps in zip(found, model.label(found))]


def extract(spark: SparkSession, pages: DataFrame, *, train_pages: int = TRAIN_PAGES) -> DataFrame:
    """page_id, url, text, n_chars for every page."""
    bound_batches(spark)
    model = spark.sparkContext.broadcast(trained(train_pages))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            htmls = list(pdf["html"])
            texts = [t for i in range(0, len(htmls), 256) for t in main_text(htmls[i : i + 256], model.value)]
            yield pd.DataFrame({"page_id": pdf["page_id"], "url": pdf["url"], "text": texts})

    kinds = {c: pages.schema[c].dataType.simpleString() for c in ("page_id", "url")}
    out = pages.select("page_id", "url", "html").mapInPandas(run, f"page_id {kinds['page_id']}, url {kinds['url']}, text string")
    return out.withColumn("n_chars", F.length("text").cast("long"))
