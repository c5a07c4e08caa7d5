"""Main-text extraction from HTML by a recurrent labeller of leaf blocks.

A page is cut into leaf blocks, runs of text between block-level tags. Each block
has a vector: its hashed tag path with class, id and role words, its hashed
words, and a few lengths. A bidirectional LSTM in numpy reads the whole sequence
and labels every block with the page as context; blocks labelled as article
text are joined. The network is fitted when asked for, with a fixed seed, on
FIT_PAGES generated pages whose layouts vary and whose blocks have known labels;
its size does not depend on the input, and pages are labelled where they are read.

Defined results: null or empty html, and pages without text, give the empty text;
contents of scripts, styles, templates, heads and other unrendered elements are never
blocks, and those that stand inside a line do not end its block; a head ends at
the first text or element that may not stand in one; unclosed tags and cut pages are read to their end; a tag whose quote
is left open ends at its first >, and one without > is text; a page of any length is read whole, in time that grows with
its length and depth; a block between both classes is boilerplate; repeated rows give one row each; an empty table gives
no rows; further columns, clashing names too, are ignored.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from functools import lru_cache
from html import unescape

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

PATH_SLOTS, WORD_SLOTS, NUMBERS = 192, 64, 8
INPUT = PATH_SLOTS + WORD_SLOTS + NUMBERS
HIDDEN = 20
FIT_PAGES = 480
EPOCHS = 6
BATCH_PAGES = 48
BATCH_BLOCKS = 6000
#: Fixed values of HTML: elements that end a block, elements whose text is not rendered, and elements that an equal one closes.
BLOCK_TAGS = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html iframe legend li main menu nav ol optgroup option p pre search section select summary table tbody td textarea tfoot th thead tr ul video button".split())
HIDDEN_TAGS = frozenset("script style template noscript svg head title object canvas iframe noframes textarea annotation annotation-xml".split())
#: Hidden elements that may stand inside a line of text, and what a head may hold.
INLINE_HIDDEN = frozenset("script style template noscript svg object canvas annotation annotation-xml".split())
ENDS_BLOCK = BLOCK_TAGS | (HIDDEN_TAGS - INLINE_HIDDEN)
HEAD_TAGS = frozenset("html head base basefont bgsound link meta noframes noscript script style template title".split())
RAW_TAGS = frozenset("script style title textarea noscript iframe noframes".split())
VOID_TAGS = frozenset("area base br col embed hr img input link meta param source track wbr".split())
CLOSES_P = BLOCK_TAGS - {"button", "option", "optgroup", "select", "body", "html"}
CLOSES_SAME = {"li": ("ul", "ol", "menu", "dir"), "dd": ("dl",), "dt": ("dl",), "td": ("tr", "table"), "th": ("tr", "table"), "tr": ("table", "tbody", "thead", "tfoot"), "option": ("select",)}
NAME = re.compile(r"[a-zA-Z][^\s/>]*")
ENDING = re.compile(r"""[>"']""")
VALUE = re.compile(r"=\s*\Z")
ENDS = {tag: re.compile(rf"</{tag}(?![^\s/>])", re.I) for tag in RAW_TAGS}
#: An element counts less by FALL for every step beyond NEAR; below LEAST it would not change a sum in single precision.
NEAR, FALL, LEAST = 9, 0.9, 1e-8
MARKED = re.compile(r"""\b(class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
PART = re.compile(r"[a-z]+", re.I)
WORD = re.compile(r"\w+")


def _slot(word: str, slots: int) -> int:
    return zlib.crc32(word.encode("utf-8", "surrogatepass")) * 2654435761 % (1 << 32) * slots >> 32


@lru_cache(1 << 15)
def _step(tag: str, attributes: str) -> tuple[int, ...]:
    """Path slots of one element."""
    marks = [tag]
    for kind, *values in MARKED.findall(attributes):
        for part in PART.findall(" ".join(values)):
            marks.append(f"{'role' if kind.lower() == 'role' else 'is'}={part.lower()}")
    return tuple(_slot(m, PATH_SLOTS) for m in marks)


@lru_cache(1 << 15)
def _word(word: str) -> int:
    return _slot(word, WORD_SLOTS)


class Markup:
    """The tags and texts of a page in one pass. Nothing is read twice but for the quotes of tags that are left open, and
    those over at most SPARE times the page; what is searched for in vain is not searched for again. Without a > to come
    there is no tag."""

    SPARE = 4

    def __init__(self, html: str):
        self.html, self.n, self.spare = html, len(html), self.SPARE * len(html)
        self.missing: set[str] = set()

    def find(self, mark: str, at: int) -> int:
        """The next place of ``mark``, or -1."""
        if mark in self.missing:
            return -1
        k = self.html.find(mark, at)
        if k < 0:
            self.missing.add(mark)
        return k

    def close(self, at: int) -> int:
        """The place of the > that ends the tag whose attributes begin at ``at``: outside values in quotes, or the first where a quote is left open."""
        now = at
        while self.spare > 0:
            found = ENDING.search(self.html, now)
            if not found:
                break
            k = found.start()
            if found[0] == ">":
                return k
            now = k + 1
            if VALUE.search(self.html, max(at, k - 64), k):
                now = self.find(found[0], k + 1) + 1
                if not now:
                    self.spare -= self.n - at
                    break
        return self.find(">", at)

    def raw_end(self, tag: str, at: int) -> int:
        """The place after the end tag of a raw element, or -1."""
        if tag in self.missing:
            return -1
        found = ENDS[tag].search(self.html, at)
        end = self.find(">", found.end()) + 1 if found else 0
        if not end:
            self.missing.add(tag)
        return end or -1

    def tokens(self):
        """(text, "", "", False), (None, tag, attributes, is end) in page order."""
        html, n, at, held = self.html, self.n, 0, 0
        while at < n:
            k = self.find("<", at)
            if k < 0:
                break
            end, tag, ending, attributes = -1, "", False, ""
            if html.startswith("<!--", k):
                end = self.find("-->", k + 4) + 3
                end = end if end > 2 else n
            elif html.startswith("<![CDATA[", k):
                end = self.find("]]>", k + 9) + 3
                end = end if end > 2 else n
            elif html.startswith(("<!", "<?"), k):
                end = self.find(">", k) + 1
            else:
                ending = html.startswith("</", k)
                name = NAME.match(html, k + 1 + ending) if self.find(">", k) >= 0 else None
                if name and (end := self.close(name.end()) + 1):
                    tag, attributes = name[0].lower(), html[name.end() : end - 1]
            if end <= 0:  # a bare mark is text
                at = k + 1
                continue
            if k > held:
                yield html[held:k], "", "", False
            at = held = end
            if tag:
                yield None, tag, attributes, ending
                if tag in RAW_TAGS and not ending:
                    k = self.raw_end(tag, end)
                    at = held = k if k >= 0 else (n if tag in ("script", "style") else end)
        if held < n:
            yield html[held:], "", "", False


def blocks(html: str | None) -> list[tuple[str, tuple | None, int]]:
    """(text, innermost element, characters inside links) of every leaf block in page order; an element is (parent, path slots, depth)."""
    if not html:
        return []
    out: list[tuple[str, tuple | None, int]] = []
    stack: list[tuple[str, tuple]] = []
    open_at: dict[str, list[int]] = {}
    held: list[str] = []
    linked = links = hidden = 0
    path: tuple | None = None

    def flush() -> None:
        nonlocal linked
        if held:
            text = " ".join(unescape("".join(held)).split())
            if text:
                out.append((text, path, min(linked, len(text))))
            held.clear()
        linked = 0

    def drop(n: int) -> None:
        nonlocal links, hidden
        while len(stack) > n:
            tag = stack.pop()[0]
            open_at[tag].pop()
            links -= tag == "a"
            hidden -= tag in HIDDEN_TAGS

    def last(tags, stop=()) -> int:
        """The place of the innermost open element of ``tags``, unless one of ``stop`` stands inside it."""
        place = lambda names: max((open_at[t][-1] for t in names if open_at.get(t)), default=-1)
        k = place(tags)
        return k if k >= 0 and k >= place(stop) else -1

    def leave_head() -> None:
        if stack and stack[-1][0] == "head":
            drop(len(stack) - 1)

    def add(text: str) -> None:
        nonlocal linked, path
        if text and not text.isspace():
            leave_head()
        if hidden or not text:
            return
        if not held and not text.isspace():
            path = stack[-1][1] if stack else None
        if held or not text.isspace():
            held.append(text)
            if links > 0:
                linked += len(text)

    for text, tag, attributes, ending in Markup(html).tokens():
        if text is not None:
            add(text)
            continue
        if tag == "br":
            add(" ")
            continue
        if ending:
            k = last((tag,), () if tag in BLOCK_TAGS else ("td", "body"))
            if k >= 0:
                drop(k)
            if tag in ENDS_BLOCK and not hidden:
                flush()
            continue
        if tag not in HEAD_TAGS:
            leave_head()
        if tag in CLOSES_P and (k := last(("p",), ("td", "li", "div", "article", "section", "button", "template", "object"))) >= 0:
            drop(k)
        if tag in CLOSES_SAME and (k := last((tag,), (*CLOSES_SAME[tag], "template", "object"))) >= 0:
            drop(k)
        if tag == "body" and (k := last(("head",))) >= 0:
            drop(k)
        if tag in ENDS_BLOCK and not hidden:
            flush()
        if tag in VOID_TAGS or tag in RAW_TAGS or (attributes.endswith("/") and tag in HIDDEN_TAGS):
            continue
        parent = stack[-1][1] if stack else None
        open_at.setdefault(tag, []).append(len(stack))
        stack.append((tag, (parent, _step(tag, attributes), len(stack) + 1)))
        links += tag == "a"
        hidden += tag in HIDDEN_TAGS
    flush()
    return out


def vectors(found: list[tuple[str, tuple | None, int]], first: int = 0, total: int | None = None) -> np.ndarray:
    """One input row per block; ``found`` may be a part of a page's ``total`` blocks, from number ``first``."""
    at, weight, numbers = [], [], []
    total = total or len(found)
    for k, (text, element, linked) in enumerate(found):
        base = k * INPUT
        depth = element[2] if element else 0
        near, far = 0, 0.6
        while element and far >= LEAST:
            if near >= NEAR:
                far *= FALL
            share = 1.0 if near < 2 else far
            for s in element[1]:
                at.append(base + s)
                weight.append(share)
            element, near = element[0], near + 1
        words = WORD.findall(text.lower())
        base += PATH_SLOTS
        at += [base + _word(w) for w in words]
        weight += [1.0] * len(words)
        numbers.append((min(len(text), 2000) / 1000, np.log1p(len(words)) / 5, linked / len(text), text[-1] in ".!?…»\"", min(depth, 30) / 10, min(first + k, 100) / 50, (first + k + 1) / total, 1))
    x = np.bincount(np.array(at, np.int64), np.array(weight), len(found) * INPUT).reshape(-1, INPUT).astype(np.float32)
    bag = x[:, PATH_SLOTS : PATH_SLOTS + WORD_SLOTS]
    bag /= np.maximum(1.0, np.sqrt((bag * bag).sum(1, keepdims=True)))
    if found:
        x[:, -NUMBERS:] = numbers
    return x


class Labeller:
    """A bidirectional LSTM over padded sequences, with a logistic output per block."""

    def __init__(self, seed: int = 5):
        rng = np.random.default_rng(seed)
        scale = 1 / np.sqrt(INPUT)
        self.p = {}
        for d in "fb":
            self.p[f"W{d}"] = rng.normal(0, scale, (INPUT, 4 * HIDDEN)).astype(np.float32)
            self.p[f"U{d}"] = rng.normal(0, 1 / np.sqrt(HIDDEN), (HIDDEN, 4 * HIDDEN)).astype(np.float32)
            self.p[f"c{d}"] = np.zeros(4 * HIDDEN, np.float32)
            self.p[f"c{d}"][HIDDEN : 2 * HIDDEN] = 1
        self.p["V"] = rng.normal(0, 0.1, (2 * HIDDEN + INPUT, 1)).astype(np.float32)
        self.p["o"] = np.zeros(1, np.float32)

    @staticmethod
    def _sigmoid(x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(x, -30, 30)))

    def _project(self, d: str, x: np.ndarray) -> np.ndarray:
        return (x.reshape(-1, INPUT) @ self.p[f"W{d}"] + self.p[f"c{d}"]).reshape(*x.shape[:-1], -1)

    def _run(self, d: str, z: np.ndarray, mask: np.ndarray, keep: bool):
        """Hidden states of one direction over projected inputs; masked steps hand the state on."""
        b, t, _ = z.shape
        h, c = np.zeros((b, HIDDEN), np.float32), np.zeros((b, HIDDEN), np.float32)
        out, trace = np.zeros((b, t, HIDDEN), np.float32), []
        for k in range(t) if d == "f" else range(t - 1, -1, -1):
            g = z[:, k] + h @ self.p[f"U{d}"]
            gates = self._sigmoid(g[:, : 3 * HIDDEN])
            i, f, o = gates[:, :HIDDEN], gates[:, HIDDEN : 2 * HIDDEN], gates[:, 2 * HIDDEN :]
            u = np.tanh(g[:, 3 * HIDDEN :])
            m = mask[:, k : k + 1]
            new = f * c + i * u
            th = np.tanh(new)
            if keep:
                trace.append((k, h, c, i, f, o, u, th, m))
            c = m * new + (1 - m) * c
            h = m * (o * th) + (1 - m) * h
            out[:, k] = h
        return out, trace

    def _logits(self, x, mask, keep=False):
        hf, tf = self._run("f", self._project("f", x), mask, keep)
        hb, tb = self._run("b", self._project("b", x), mask, keep)
        full = np.concatenate([hf, hb, x], 2)
        return (full.reshape(-1, full.shape[2]) @ self.p["V"] + self.p["o"]).reshape(mask.shape), full, tf, tb

    @staticmethod
    def _padded(pages: list[np.ndarray]):
        t = max(len(p) for p in pages)
        x, mask = np.zeros((len(pages), t, INPUT), np.float32), np.zeros((len(pages), t), np.float32)
        for k, p in enumerate(pages):
            x[k, : len(p)], mask[k, : len(p)] = p, 1
        return x, mask

    def _long(self, found: list) -> np.ndarray:
        """Labels of one page of many blocks: only projected inputs are held for all of it."""
        parts = [vectors(found[a : a + BATCH_BLOCKS], a, len(found)) @ self.joint for a in range(0, len(found), BATCH_BLOCKS)]
        z, mask = np.concatenate(parts)[None], np.ones((1, len(found)), np.float32)
        wide = 4 * HIDDEN
        states = [self._run(d, z[:, :, k * wide : (k + 1) * wide] + self.p[f"c{d}"], mask, False)[0][0] for k, d in enumerate("fb")]
        return np.concatenate(states, 1) @ self.p["V"][: 2 * HIDDEN, 0] + z[0, :, -1] + self.p["o"][0] > 0

    @property
    def joint(self) -> np.ndarray:
        return np.concatenate([self.p["Wf"], self.p["Wb"], self.p["V"][2 * HIDDEN :]], 1)

    def label(self, pages: list[list]) -> list[np.ndarray]:
        """Whether each block is article text, page by page; pages of like length run together."""
        out: list[np.ndarray] = [np.zeros(0, bool)] * len(pages)
        order = sorted((k for k in range(len(pages)) if len(pages[k])), key=lambda k: len(pages[k]))
        while order:
            longest = len(pages[order[-1]])
            n = max(1, min(len(order), BATCH_PAGES, BATCH_BLOCKS // longest))
            part, order = order[-n:], order[:-n]
            if longest > BATCH_BLOCKS:
                out[part[0]] = self._long(pages[part[0]])
                continue
            x, mask = self._padded([vectors(pages[k]) for k in part])
            logits = self._logits(x, mask)[0]
            for row, k in zip(logits, part, strict=True):
                out[k] = row[: len(pages[k])] > 0
        return out

    def _back(self, d: str, trace: list, dh_out: np.ndarray, x: np.ndarray, grads: dict) -> None:
        b = dh_out.shape[0]
        dh, dc = np.zeros((b, HIDDEN), np.float32), np.zeros((b, HIDDEN), np.float32)
        dz = np.zeros((*dh_out.shape[:2], 4 * HIDDEN), np.float32)
        for k, h, c, i, f, o, u, th, m in reversed(trace):
            dh = dh + dh_out[:, k]
            inner, dnew = m * dh, m * dc + m * dh * o * (1 - th * th)
            g = np.concatenate([dnew * u * i * (1 - i), dnew * c * f * (1 - f), inner * th * o * (1 - o), dnew * i * (1 - u * u)], 1)
            dz[:, k] = g
            grads[f"U{d}"] += h.T @ g
            dh = (1 - m) * dh + g @ self.p[f"U{d}"].T
            dc = (1 - m) * dc + dnew * f
        flat = dz.reshape(-1, 4 * HIDDEN)
        grads[f"W{d}"] += x.reshape(-1, INPUT).T @ flat
        grads[f"c{d}"] += flat.sum(0)

    def fit(self, pages: list[np.ndarray], truth: list[np.ndarray], epochs: int = EPOCHS, rate: float = 0.01, seed: int = 6) -> None:
        """Adam on the mean logistic loss of all blocks."""
        rng = np.random.default_rng(seed)
        first = {k: np.zeros_like(v) for k, v in self.p.items()}
        second = {k: np.zeros_like(v) for k, v in self.p.items()}
        step = 0
        for _ in range(epochs):
            order = rng.permutation(len(pages))
            for a in range(0, len(order), 24):
                part = order[a : a + 24]
                x, mask = self._padded([pages[k] for k in part])
                y = np.zeros_like(mask)
                for row, k in enumerate(part):
                    y[row, : len(truth[k])] = truth[k]
                words = slice(PATH_SLOTS, PATH_SLOTS + WORD_SLOTS)  # words are dropped at random, so that paths and context carry
                x[:, :, words] *= rng.random((*mask.shape, 1)) < 0.6
                logits, full, tf, tb = self._logits(x, mask, True)
                d = ((self._sigmoid(logits) - y) * mask / mask.sum()).astype(np.float32)
                grads = {k: np.zeros_like(v) for k, v in self.p.items()}
                grads["V"] += full.reshape(-1, full.shape[2]).T @ d.reshape(-1, 1)
                grads["o"] += d.sum()
                back = d[:, :, None] * self.p["V"][:, 0]
                self._back("f", tf, back[:, :, :HIDDEN], x, grads)
                self._back("b", tb, back[:, :, HIDDEN : 2 * HIDDEN], x, grads)
                step += 1
                for k, g in grads.items():
                    g = np.clip(g, -1, 1)
                    first[k] = 0.9 * first[k] + 0.1 * g
                    second[k] = 0.99 * second[k] + 0.01 * g * g
                    self.p[k] -= rate * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.99**step)) + 1e-6)


#: Fixed values for generated pages: how sites mark their parts, and what stands there.
SHELLS = ["<article>", "<main>", '<main class="content"><article>', '<div id="content">', '<div class="post-content">', '<div class="entry-content">', '<div class="article-body">', '<section class="story">', '<div role="main">', '<div class="wrapper"><article class="post">', '<div id="main"><div class="article">', '<article itemprop="articleBody">']
MENUS = ["<nav>", '<div class="menu">', '<ul class="nav">', '<header><nav>', '<div id="navbar">', '<div class="breadcrumb">', '<div role="navigation">', '<div class="pagination">', '<ul class="topics">']
ASIDES = ["<aside>", '<div class="sidebar">', '<div id="sidebar-right">', '<aside class="related">', '<div class="widget">', '<section class="related-posts">', '<div class="trending">', '<div role="complementary">']
ADVERTS = ['<div class="ad">', '<div class="ads">', '<div class="banner">', '<div class="advert">', '<div class="advertisement">', '<div class="sponsored">', '<section class="promo">', '<div id="ad-slot">', '<aside class="ad">', '<p class="sponsor">']
NOTICES = ['<div class="cookie-notice">', '<div id="cookie-consent">', '<div class="notice">', '<div class="popup">', '<div class="modal">', '<div class="newsletter">', '<div class="subscribe">', '<div class="alert">', '<div role="dialog">', '<div class="gdpr">', '<div class="share">', '<div class="social">', '<div class="paywall">', '<div role="alert">']
COMMENTS = ['<section id="comments">', '<div class="comments">', '<ol class="comment-list">', '<div id="disqus">', '<div class="comment-thread">', '<ul class="replies">', '<section class="responses">', '<div class="discussion">']
FOOTERS = ["<footer>", '<div class="footer">', '<div id="footer">', '<footer class="site">', '<div class="copyright">', '<div role="contentinfo">']
HEADERS = ["<header>", '<div class="header">', '<div id="masthead">', '<header class="site-header">', '<div class="topbar">', '<div class="logo">', '<div role="banner">']
FORMS = ["<form>", '<form class="search">', '<div class="login"><form>', '<form id="contact">']
PHRASES = {
    "menu": "Home|News|About|Contact|Sport|Kontakt|Accueil|Inicio|Start|Blog|Shop|Login|Menu".split("|"),
    "aside": "Related articles|Most read|You may also like|Mehr zum Thema|Articles similaires|Te puede interesar|Tags|Archive".split("|"),
    "ad": "Advertisement|Sponsored|Buy now and save|Anzeige|Publicité|Publicidad|Special offer today".split("|"),
    "notice": "We use cookies to improve your experience. Accept all|Subscribe to our newsletter|Share this article|Diese Seite verwendet Cookies|Nous utilisons des cookies|Usamos cookies|Your browser is out of date".split("|"),
    "comment": "Great post, thanks!|I disagree with this.|Reply|Posted by a reader 3 hours ago|Danke für den Artikel|Merci|Leave a comment|Log in to comment".split("|"),
    "footer": "© 2024 All rights reserved.|Privacy policy|Terms of use|Impressum|Mentions légales|Aviso legal|Powered by".split("|"),
    "header": "The Daily|Welcome|Sign in|Search|Menu|Skip to content".split("|"),
    "form": "Your name|E-mail|Send|Search|Submit|Password".split("|"),
}


class PageMaker:
    """Generated pages of varied layout: html in which article blocks are known."""

    def __init__(self, seed: int):
        self.rng = np.random.default_rng(seed)
        self.parts: list[str] = []
        self.truth: list[bool] = []

    def pick(self, of):
        return of[int(self.rng.integers(len(of)))]

    def chance(self, p: float) -> bool:
        return self.rng.random() < p

    def prose(self, least: int, most: int) -> str:
        sizes = self.rng.integers(1, 5, int(self.rng.integers(least, most + 1)))
        words = ["".join(self.pick("ba be ci do en er fu ga in ka lo mi na or pe ra re se ti to un ve wo ly é ü ñ".split()) for _ in range(n)) for n in sizes]
        words[0] = words[0].capitalize()
        mark = self.mark
        text = " ".join(w + (mark if mark and self.chance(0.5) else "") for w in words)
        return (text.upper() if self.shout else text) + (self.pick(".!?") if self.chance(0.85) else "")

    def say(self, text: str, main: bool, tag: str = "") -> None:
        if text.strip():
            self.parts.append(f"<{tag}>{text}</{tag}>" if tag else text)
            self.truth.append(main)

    def box(self, shell: str, body) -> None:
        self.parts.append(shell)
        body()
        self.parts.append("".join(f"</{t}>" for t in reversed(re.findall(r"<(\w+)", shell))))

    def text_of(self, kind: str) -> str:
        return self.pick(PHRASES[kind]) if self.chance(0.45) else self.prose(1, 9)

    def links(self, kind: str) -> None:
        self.parts.append("<ul>")
        for _ in range(int(self.rng.integers(2, 9))):
            self.say(f'<a href="/x">{self.text_of(kind)}</a>', False, "li")
        self.parts.append("</ul>")

    def short(self, kind: str) -> None:
        for _ in range(int(self.rng.integers(1, 4))):
            text = self.text_of(kind)
            text = f'<a href="#">{text}</a>' if self.chance(0.3) else text
            self.say(text, False, self.pick(["", "p", "div", "h3", "div", "p"]) or "div")

    def plain(self, kind: str) -> None:
        self.say(self.text_of(kind) if self.chance(0.7) else self.prose(4, 25), False)

    def replies(self) -> None:
        self.say(self.text_of("comment"), False, "h3")
        for _ in range(int(self.rng.integers(1, 6))):
            self.parts.append(self.pick(['<div class="comment">', "<li>", '<article class="comment">', '<div class="reply">']))
            inner = self.parts[-1]
            self.say(self.prose(1, 3), False, "cite" if self.chance(0.2) else "div")
            for _ in range(int(self.rng.integers(1, 3))):
                self.say(self.prose(3, 60) if self.chance(0.7) else self.text_of("comment"), False, "p")
            self.parts.append("</" + re.match(r"<(\w+)", inner)[1] + ">")

    def fields(self) -> None:
        for _ in range(int(self.rng.integers(1, 4))):
            self.say(self.text_of("form"), False, self.pick(["label", "button", "legend"]) if self.chance(0.5) else "p")
            if self.truth and self.parts[-1].startswith("<label"):
                self.parts.append("<hr>")

    def story(self) -> None:
        if self.chance(0.8):
            self.say(self.prose(2, 9), True, self.pick(["h1", "h1", "h2"]))
        for _ in range(int(self.rng.integers(1, 14))):
            kind = self.rng.random()
            if kind < 0.72:
                text = self.prose(1, 90)
                if self.chance(0.15):
                    text = f"<b>{text}</b>"
                if self.chance(0.15):
                    text += f' <a href="/y">{self.prose(1, 4)}</a> {self.prose(2, 12)}'
                if self.chance(0.08):
                    self.parts.append("<p><b>")
                    self.say(text + "<br>", True)
                else:
                    self.say(text, True, "p")
            elif kind < 0.78:
                self.say(self.prose(1, 7), True, self.pick(["h2", "h3"]))
            elif kind < 0.83:
                self.say(self.prose(4, 30), True, self.pick(["blockquote", "pre"]))
            elif kind < 0.88:
                self.parts.append(self.pick(["<ul>", "<ol>"]))
                for _ in range(int(self.rng.integers(2, 5))):
                    self.say(self.prose(2, 20), True, "li")
                self.parts.append("</ul>" if "<ul>" in self.parts[-6:] else "</ol>")
            elif kind < 0.92:
                self.box(self.pick(ADVERTS), lambda: self.plain("ad"))
            elif kind < 0.95:
                self.box(self.pick(NOTICES), lambda: self.short("notice"))
            elif kind < 0.97:
                self.box(self.pick(ASIDES), lambda: self.links("aside"))
            else:
                self.say(self.prose(2, 12), True, "figcaption") if self.chance(0.3) else self.say(self.prose(10, 50), True, "div")

    def page(self) -> tuple[str, list[bool]]:
        self.parts, self.truth = ["<!DOCTYPE html><html><head><title>x</title></head><body>"], []
        self.mark = self.pick(["", "", "", "***", "!!", "%%%", "|", "$"])
        self.shout = self.chance(0.12)
        before = [(HEADERS, "short", "header", 0.4), (MENUS, "links", "menu", 0.8), (NOTICES, "short", "notice", 0.25), (ADVERTS, "plain", "ad", 0.5), (ASIDES, "links", "aside", 0.15), (FORMS, "fields", "", 0.15)]
        after = [(NOTICES, "short", "notice", 0.25), (ASIDES, "links", "aside", 0.35), (ASIDES, "short", "aside", 0.2), (COMMENTS, "replies", "", 0.4), (FORMS, "fields", "", 0.2), (ADVERTS, "plain", "ad", 0.3), (MENUS, "links", "menu", 0.15), (FOOTERS, "short", "footer", 0.5), (FOOTERS, "plain", "footer", 0.4)]

        def put(parts):
            for shells, how, kind, p in parts:
                if self.chance(p):
                    self.box(self.pick(shells), lambda how=how, kind=kind: getattr(self, how)(*([kind] if kind else [])))

        put(before)
        if self.chance(0.97):
            self.box(self.pick(SHELLS), self.story)
        put(after)
        return "".join(self.parts), self.truth


@lru_cache(1)
def fitted(pages: int = FIT_PAGES, seed: int = 17) -> Labeller:
    """The labeller, fitted on generated pages."""
    maker, inputs, truth = PageMaker(seed), [], []
    while len(inputs) < pages:
        html, marks = maker.page()
        found = blocks(html)
        if found and len(found) == len(marks):
            inputs.append(vectors(found))
            truth.append(np.array(marks, np.float32))
    model = Labeller()
    model.fit(inputs, truth)
    return model


def _extract(model_of):
    def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = model_of.value
        for batch in batches:
            column = batch.column(batch.num_columns - 1)
            for start in range(0, batch.num_rows, 256):
                part = batch.slice(start, 256)
                found = [blocks(column[start + k].as_py()) for k in range(part.num_rows)]
                marks = model.label(found)
                texts = ["\n".join(b[0] for b, m in zip(f, own, strict=True) if m) for f, own in zip(found, marks, strict=True)]
                columns = [*part.columns[:-1], pa.array(texts, pa.string())]
                yield pa.RecordBatch.from_arrays(columns, [f"c{k}" for k in range(len(columns))])

    return extract


def main_text(pages: DataFrame) -> DataFrame:
    """Per page: page_id, url, text (article blocks joined by line breaks), n_chars (code points)."""
    rows = pages.select("page_id", "url", "html")
    kinds = f"page_id {pages.schema['page_id'].dataType.simpleString()}, url string, text string"
    found = rows.mapInArrow(_extract(pages.sparkSession.sparkContext.broadcast(fitted())), kinds)
    return found.withColumn("n_chars", F.length("text").cast("long"))
