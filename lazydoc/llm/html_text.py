"""Main text of web pages: a recurrent labeller over the sequence of a page's text blocks.

A page becomes leaf blocks (text between block-level tags), each with a vector of its tag path (hashed tags, classes,
ids and roles of its ancestors), its hashed words, and a few numbers. A bidirectional LSTM (numpy) reads the
whole sequence in both directions and labels every block as main text or not. It is trained here, on generated
pages whose blocks' roles are known.
"""

from __future__ import annotations

import html
import re
import zlib
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._shared import appended

#: The elements whose content is never text, those without an end, and those inside a line of text.
HIDDEN = frozenset("script style noscript template head title iframe svg math object canvas audio video select textarea button".split())
RAW = frozenset("script style title textarea iframe noscript".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img input ins kbd label mark q s samp small span strike strong sub sup time tt u var wbr".split())
_CLOSES = {"p": {"p"}, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
_ENDS_P = frozenset("address article aside blockquote div dl fieldset footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul figure details".split())
#: A tag whose attributes hold no "<" and whose quotes are closed; nothing is tried twice.
_TAG = re.compile(r"<(/?)([a-zA-Z][^\s/><]*+)((?:[^<>\"']++|\"[^\"<]*+\"|'[^'<]*+')*+)>")
_NAME = re.compile(r"/?[a-zA-Z][^\s/>]*+")
_GIVEN = re.compile(r"[\s/]*+([^\s=>/]*+)(?:\s*+(=)\s*+)?+")
_BARE = re.compile(r"[^\s>]*+")
_ATTR = re.compile(r"\b(class|id|role|itemprop|hidden|style)\s*(?:=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?", re.I)
_PART = re.compile(r"[a-z]+|[A-Z][a-z]*")
PATH, WORDS, NUMBERS = 96, 48, 14
INPUT, HIDDEN_SIZE = PATH + WORDS + NUMBERS, 20
STRETCH = 4096  # blocks of a long page that are read at once


def _bucket(text: str, size: int) -> int:
    return zlib.crc32(text.encode("utf-8", "replace")) % size


def _mark(name: str, value: str) -> list[str]:
    if name == "hidden" or name == "style" and re.search(r"display\s*:\s*none", value):
        return ["hidden"]
    return [] if name == "style" else [x.lower() for x in _PART.findall(value)]


def _marks(attributes: str) -> list[str]:
    out = []
    for name, *values in _ATTR.findall(attributes):
        out += _mark(name.lower(), next((v for v in values if v), ""))
    return out


#: The attributes that tell what an element is for.
_TELLING = frozenset("class id role itemprop hidden style".split())


class _Tags:
    """The tags of a page in order. Each character is looked at a bounded number of times, however broken the page is: what was not
    found once from some place on is not looked for again."""

    def __init__(self, page: str):
        self.page = page
        self.gone: set[str] = set()

    def find(self, what: str, at: int) -> int:
        if what in self.gone:
            return -1
        found = self.page.find(what, at)
        if found < 0:
            self.gone.add(what)
        return found

    def next(self, at: int):
        """(where it begins, where it ends, kind, name, marks, closes itself): the next piece of mark-up; kind: "" (a tag), "/" (an end
        tag), "c" (character data, from ``name`` on) or "-" (nothing to see). An unfinished one runs to the end of the page."""
        page, size = self.page, len(self.page)
        while (at := self.find("<", at)) >= 0:
            if found := _TAG.match(page, at):
                return at, found.end(), found[1], found[2].lower(), lambda: _marks(found[3]), found[3].endswith("/")
            head = page[at + 1:at + 2]
            if head in ("!", "?") and head:
                if page.startswith("<!--", at):
                    end = self.find("-->", at + 4)
                    return at, end + 3 if end >= 0 else size, "-", "", list, False
                if page.startswith("<![CDATA[", at) and (end := self.find("]]>", at + 9)) >= 0:
                    return at, end + 3, "c", page[at + 9:end], list, False
                if (end := self.find(">", at + 2)) >= 0:
                    return at, end + 1, "-", "", list, False
            elif named := _NAME.match(page, at + 1):
                return self.loose(at, named)
            at += 1  # the sign itself
        return None

    def loose(self, start: int, named: re.Match):
        """A tag read attribute by attribute; a quote that nothing closes is a part of a bare value."""
        page, size, at = self.page, len(self.page), named.end()
        marks: list[str] = []
        while at < size and page[at] != ">":
            given = _GIVEN.match(page, at)
            at, value = max(given.end(), at + 1 if not given.end() - at else 0), ""
            if given[2]:
                quote = page[at:at + 1]
                close = self.find(quote, at + 1) if quote in ('"', "'") and quote else -1
                if close >= 0:
                    value, at = page[at + 1:close], close + 1
                else:
                    bare = _BARE.match(page, at)
                    value, at = bare[0], bare.end()
            if given[1].lower() in _TELLING:
                marks += _mark(given[1].lower(), value)
        name = named[0]
        end = min(at + 1, size) if at < size else size
        return start, end, "/" if name[0] == "/" else "", name.lstrip("/").lower(), lambda: marks, at < size and page[at - 1] == "/"


class _Stack:
    """Open elements, with what blocks below them need kept step by step: how often each bucket of the tag path is taken."""

    def __init__(self) -> None:
        self.open: list[tuple[str, list[int], str | None]] = []
        self.times: Counter[str] = Counter()
        self.taken = [0] * PATH
        self.lasts: list[str] = [""]
        self.outer: list[str] = []  # those that aren't inside a line of text
        self.path: bytes | None = None

    def push(self, tag: str, marks: list[str]) -> None:
        shown = [tag, *marks] if tag not in INLINE or marks else []
        buckets = [_bucket(m, PATH) for m in shown]
        for b in buckets:
            self.taken[b] += 1
        self.open.append((tag, buckets, shown[-1] if shown else None))
        self.times[tag] += 1
        if shown:
            self.lasts.append(shown[-1])
        if tag not in INLINE:
            self.outer.append(tag)
        self.path = None

    def pop(self) -> str:
        tag, buckets, last = self.open.pop()
        for b in buckets:
            self.taken[b] -= 1
        self.times[tag] -= 1
        if last is not None:
            self.lasts.pop()
        if tag not in INLINE:
            self.outer.pop()
        self.path = None
        return tag

    def flags(self) -> bytes:
        if self.path is None:
            self.path = np.packbits(np.array(self.taken, np.int64) > 0).tobytes()
        return self.path


def blocks(page: str) -> list[tuple[str, bytes, str, int]]:
    """The leaf blocks of a page in order: (text in one line, hashed tags and marks of its ancestors as bits, the innermost of them,
    characters in links)."""
    out: list[tuple[str, bytes, str, int]] = []
    stack, tags = _Stack(), _Tags(page)
    text: list[str] = []
    linked = hidden = links = 0

    def flush() -> None:
        nonlocal linked
        line = " ".join(html.unescape("".join(text)).split()) if text else ""
        if line:
            out.append((line, stack.flags(), stack.lasts[-1], min(linked, len(line))))
        text.clear()
        linked = 0

    def leave(tag: str) -> None:
        nonlocal hidden, links
        while stack.open:
            last = stack.pop()
            hidden -= last in HIDDEN
            links -= last == "a"
            if last == tag:
                return

    at, size = 0, len(page)
    while at < size:
        found = tags.next(at)
        piece = page[at:found[0] if found else size]
        if piece and not hidden:
            text.append(piece)
            linked += len(piece) if links else 0
        if not found:
            break
        _, at, kind, tag, marks, closed = found
        if kind == "c" and not hidden:
            text.append(html.escape(tag, False))
        if kind in ("c", "-"):
            continue
        if kind == "/":
            if tag not in INLINE:
                flush()
            if stack.times[tag]:
                leave(tag)
            continue
        if tag == "br" or tag == "wbr":
            text.append(" " if tag == "br" else "")
            continue
        if tag not in INLINE:
            flush()
            closes = _CLOSES.get(tag, set()) | ({"p"} if tag in _ENDS_P else set())
            if stack.outer and stack.outer[-1] in closes:
                leave(stack.outer[-1])
        if tag in VOID or closed:
            continue
        if tag in RAW:  # its content holds no tags
            end = _RAW_END[tag].search(page, at) if tag not in tags.gone else None
            if not end:
                tags.gone.add(tag)
            at = end.end() if end else size
            continue
        stack.push(tag, marks())
        hidden += tag in HIDDEN
        links += tag == "a"
    flush()
    return out


_RAW_END = {tag: re.compile(rf"</{tag}\s*+>", re.I) for tag in RAW}


def vectors(page_blocks: list[tuple[str, bytes, str, int]], start: int = 0, end: int | None = None) -> np.ndarray:
    """A row for each block (from ``start`` to ``end``): hashed tag path, hashed words, numbers."""
    n = len(page_blocks)
    some = page_blocks[start:end]
    out = np.zeros((len(some), INPUT), np.float32)
    for i, (text, path, last, linked) in enumerate(some):
        k = start + i
        out[i, :PATH] = np.unpackbits(np.frombuffer(path, np.uint8), count=PATH)
        words = text.split()
        for w in {w.lower() for w in words}:
            out[i, PATH + _bucket(w, WORDS)] = 1
        size = len(text)
        out[i, PATH + WORDS:] = (
            min(size, 600) / 300, min(len(words), 60) / 30, linked / size, text[-1] in ".!?:\"'", text[:1].isupper(), text.count(",") / len(words),
            sum(c.isdigit() for c in text) / size, k / n, (n - k) / n, "|" in text or "»" in text or "›" in text, "©" in text,
            last in ("p", "blockquote", "pre"), last in ("h1", "h2", "h3", "h4"), last in ("li", "td", "dd", "dt"))
    return out


class Labeller:
    """A bidirectional LSTM with a logistic output for each block."""

    def __init__(self, seed: int = 3):
        rng = np.random.default_rng(seed)
        h = HIDDEN_SIZE
        self.p = {}
        for side in "fb":
            self.p["w" + side] = (rng.standard_normal((INPUT + h, 4 * h)) / np.sqrt(INPUT / 4 + h)).astype(np.float32)
            self.p["b" + side] = np.concatenate((np.zeros(h), np.ones(h), np.zeros(2 * h))).astype(np.float32)
        self.p["o"] = (rng.standard_normal(2 * h) / np.sqrt(2 * h)).astype(np.float32)
        self.p["c"] = np.zeros(1, np.float32)

    @staticmethod
    def _sigmoid(x):
        return 1 / (1 + np.exp(-np.clip(x, -30, 30)))

    def _pass(self, side: str, x: np.ndarray, mask: np.ndarray, learning: bool = True, begin=None):
        """x: time, page, input. States of each time, what the way back needs (if ``learning``), and the last state and cell;
        ``begin``: the state and cell to go on from."""
        h = HIDDEN_SIZE
        w, b = self.p["w" + side], self.p["b" + side]
        steps, pages = mask.shape
        into = (x.reshape(-1, INPUT) @ w[:INPUT] + b).reshape(steps, pages, 4 * h)
        state, cell = begin or (np.zeros((pages, h), np.float32), np.zeros((pages, h), np.float32))
        states, memo = np.zeros((steps, pages, h), np.float32), [None] * steps
        for t in range(steps) if side == "f" else range(steps - 1, -1, -1):
            gates = into[t] + state @ w[INPUT:]
            i, f, o = (self._sigmoid(gates[:, k * h:(k + 1) * h]) for k in range(3))
            g = np.tanh(gates[:, 3 * h:])
            fresh = f * cell + i * g
            squashed = np.tanh(fresh)
            m = mask[t][:, None]
            if learning:
                memo[t] = (state, cell, i, f, o, g, squashed, m)
            state, cell = m * o * squashed + (1 - m) * state, m * fresh + (1 - m) * cell
            states[t] = state
        return states, memo, (state, cell)

    def probabilities(self, x: np.ndarray, mask: np.ndarray) -> np.ndarray:
        a, b = (self._pass(s, x, mask, False)[0] for s in "fb")
        return self._sigmoid(np.concatenate((a, b), axis=2) @ self.p["o"] + self.p["c"])

    def long_page(self, page: list) -> np.ndarray:
        """As ``probabilities`` of one page, whose vectors are made a stretch at a time: only states are held for all of it."""
        h, n = HIDDEN_SIZE, len(page)
        score = np.full(n, self.p["c"][0], np.float32)
        for k, side in enumerate("fb"):
            begin = None
            for a in range(0, n, STRETCH) if side == "f" else range((n - 1) // STRETCH * STRETCH, -1, -STRETCH):
                x = vectors(page, a, min(a + STRETCH, n))[:, None]
                states, _, begin = self._pass(side, x, np.ones(x.shape[:2], np.float32), False, begin)
                score[a:a + STRETCH] += states[:, 0] @ self.p["o"][k * h:(k + 1) * h]
        return self._sigmoid(score)

    def gradients(self, x: np.ndarray, mask: np.ndarray, y: np.ndarray) -> dict[str, np.ndarray]:
        h = HIDDEN_SIZE
        runs = {s: self._pass(s, x, mask) for s in "fb"}
        both = np.concatenate((runs["f"][0], runs["b"][0]), axis=2)
        error = (self._sigmoid(both @ self.p["o"] + self.p["c"]) - y) * mask / mask.sum()
        grads = {"o": np.einsum("tp,tpk->k", error, both), "c": np.array([error.sum()], np.float32)}
        for n, s in enumerate("fb"):
            w = self.p["w" + s]
            gw, gb = np.zeros_like(w), np.zeros_like(self.p["b" + s])
            back_state, back_cell = np.zeros(both.shape[1:2] + (h,), np.float32), np.zeros(both.shape[1:2] + (h,), np.float32)
            for t in range(len(x) - 1, -1, -1) if s == "f" else range(len(x)):
                state, cell, i, f, o, g, squashed, m = runs[s][1][t]
                d_state = back_state + error[t][:, None] * self.p["o"][n * h:(n + 1) * h]
                d_out = d_state * m
                d_cell = back_cell * m + d_out * o * (1 - squashed**2)
                d_gates = np.concatenate((d_cell * g * i * (1 - i), d_cell * cell * f * (1 - f), d_out * squashed * o * (1 - o), d_cell * i * (1 - g**2)), axis=1)
                gw[:INPUT] += x[t].T @ d_gates
                gw[INPUT:] += state.T @ d_gates
                gb += d_gates.sum(axis=0)
                back_state = d_gates @ w[INPUT:].T + d_state * (1 - m)
                back_cell = d_cell * f + back_cell * (1 - m)
            grads["w" + s], grads["b" + s] = gw, gb
        return grads


def padded(pages: list[np.ndarray], labels: list[np.ndarray] | None = None):
    """Pages of different lengths as time-major arrays with a mask."""
    steps = max(len(p) for p in pages)
    x = np.zeros((steps, len(pages), INPUT), np.float32)
    mask, y = np.zeros((steps, len(pages)), np.float32), np.zeros((steps, len(pages)), np.float32)
    for k, p in enumerate(pages):
        x[:len(p), k], mask[:len(p), k] = p, 1
        if labels is not None:
            y[:len(p), k] = labels[k]
    return x, mask, y


# ------------------------------------------------------------------------------------- training pages

#: Names under which pages keep their parts.
_BOX_NAMES = {
    "menu": ("nav menu navbar navigation topnav breadcrumb breadcrumbs mainmenu links", "nav ul div"),
    "header": ("header masthead banner top branding logo site", "header div"),
    "footer": ("footer bottom copyright colophon legal foot", "footer div"),
    "side": ("sidebar side aside related widget popular recent rail trending recommended", "aside div section"),
    "notice": ("cookie notice consent alert gdpr popup modal banner subscribe message", "div section aside"),
    "advert": ("ad ads advert advertisement sponsor sponsored promo adbox", "div aside section ins"),
    "form": ("form search login newsletter signup contact", "form div"),
    "comments": ("comments comment replies discussion respond thread reader", "section div ol"),
}
_MAIN_NAMES = "article content post entry main story body text prose page".split()
_PHRASES = {
    "menu": "Home|About us|Contact|News|Sports|Blog|Products|Sign in|Archive|Help",
    "header": "The Daily|Welcome|Search|Log in|Your news source", "footer": "© 2024 All rights reserved.|Privacy policy|Terms of use|Contact us|Powered by|Copyright",
    "side": "Related articles|Most read|Popular posts|Tags|Follow us|See also", "notice": "We use cookies to improve your experience.|Accept|This site uses cookies.|Subscribe now!|Sign up to read more.",
    "advert": "Advertisement|Sponsored|Buy now|Special offer|Click here", "form": "Your email|Search|Submit|Name|Password",
    "comments": "Reply|Great article!|I disagree.|posted 2 days ago|Leave a comment|3 comments|Thanks for sharing",
}


def generated_page(rng) -> tuple[str, list[bool]]:
    """A made-up page and, for each of its blocks in order, whether it is main text."""
    syllables = [str(rng.choice(list("bcdfghlmnprst"))) + str(rng.choice(list("aeiouéü"))) for _ in range(30)]

    def word() -> str:
        return "".join(rng.choice(syllables) for _ in range(rng.integers(1, 4)))

    def sentence(low: int, high: int) -> str:
        said = " ".join(word() + ("," if rng.random() < 0.06 else "") for _ in range(rng.integers(low, high)))
        return said.capitalize() + "."

    parts: list[str] = []
    labels: list[bool] = []
    depth: list[str] = []

    def begin(tag: str, names: str = "") -> None:
        shown = rng.random()
        attribute = "" if not names or shown < 0.1 else f' class="{names}"' if shown < 0.7 else f' id="{names}"' if shown < 0.9 else f' class="{names}" role="{names}"'
        parts.append(f"<{tag}{attribute}>")
        depth.append(tag)

    def end() -> None:
        parts.append(f"</{depth.pop()}>")

    def leaf(tag: str, text: str, main: bool) -> None:
        parts.append(f"<{tag}>{text}</{tag}>" if rng.random() < 0.95 or tag not in ("p", "li") else f"<{tag}>{text}")
        labels.append(main)

    def box(kind: str) -> None:
        names, tags = (x.split() for x in _BOX_NAMES[kind])
        tag = str(rng.choice(tags))
        plain = tag not in ("div", "section", "ul", "ol")
        begin(tag, "" if plain and rng.random() < 0.5 else str(rng.choice(names)) + (f"-{rng.choice(['box', 'wrap', 'inner', 'list', '1'])}" if rng.random() < 0.4 else ""))
        phrases = _PHRASES[kind].split("|")
        if kind == "comments":
            for _ in range(rng.integers(1, 5)):
                begin("div", str(rng.choice(["comment", "reply", "user", "comment-body"])))
                leaf("p", sentence(3, 30) if rng.random() < 0.7 else str(rng.choice(phrases)), False)
                end()
        elif kind in ("menu", "side", "footer") and rng.random() < 0.75:
            if kind == "side":
                leaf("h3", str(rng.choice(phrases)) if rng.random() < 0.5 else sentence(2, 5), False)
            listed = rng.random() < 0.8 or tag in ("ul", "ol")
            if listed and tag not in ("ul", "ol"):
                begin("ul")
            for _ in range(rng.integers(2, 8)):
                said = str(rng.choice(phrases)) if rng.random() < 0.4 else sentence(1, 7).rstrip(".") if rng.random() < 0.6 else word()
                leaf("li" if listed else "div", f'<a href="/{word()}">{said}</a>', False)
            if listed and tag not in ("ul", "ol"):
                end()
        elif kind == "form":
            leaf("p", str(rng.choice(phrases)), False)
        else:
            one = sentence(3, 16) if rng.random() < 0.65 else str(rng.choice(phrases))
            one = ("&copy; " if kind == "footer" and rng.random() < 0.5 else "") + one
            if rng.random() < 0.6:
                parts.append(one)
                labels.append(False)
            else:
                leaf("p", one, False)
        end()

    def article() -> None:
        tag = str(rng.choice(["article", "main", "div", "section", "article"]))
        begin(tag, "" if tag in ("article", "main") and rng.random() < 0.6 else str(rng.choice(_MAIN_NAMES)) + (f"-{rng.choice(['body', 'content', 'wrap', 'text'])}" if rng.random() < 0.4 else ""))
        if rng.random() < 0.7:
            leaf("h1", sentence(1, 9), True)
        short, again = rng.random() < 0.2, sentence(1, 5) if rng.random() < 0.08 else ""
        for _ in range(rng.integers(1, 4) if rng.random() < 0.3 else rng.integers(1, 30)):
            roll = rng.random()
            if roll < 0.05:
                leaf("h2", sentence(1, 6).rstrip("."), True)
            elif roll < 0.09:
                begin("ul")
                for _ in range(rng.integers(1, 5)):
                    leaf("li", sentence(1, 14), True)
                end()
            elif roll < 0.12:
                leaf("blockquote", sentence(4, 25), True)
            elif roll < 0.15:
                box(str(rng.choice(["advert", "notice", "side"])))
            else:
                said = again or sentence(1, 4) if short or rng.random() < 0.1 else " ".join(sentence(1 if rng.random() < 0.3 else 4, 20) for _ in range(rng.integers(1, 5)))
                if rng.random() < 0.15:
                    said = f"<b>{said}</b>" if rng.random() < 0.5 else f'{said} <a href="/x">{word()}</a>'
                leaf("p", said, True)
        end()

    for kind in rng.permutation(["header", "menu", "notice", "advert"])[: rng.integers(1, 5)]:
        box(str(kind))
    wrap = rng.random() < 0.3
    if wrap:
        begin("div", str(rng.choice(["container", "wrapper", "page", "layout", "row"])))
    if rng.random() < 0.25:
        box("side")
    article()
    for kind in rng.permutation(["side", "comments", "advert", "form", "notice"])[: rng.integers(0, 4)]:
        box(str(kind))
    if wrap:
        end()
    if rng.random() < 0.85:
        box("footer")
    return "<!DOCTYPE html><html><head><title>x</title></head><body>" + "".join(parts) + "</body></html>", labels


@lru_cache(maxsize=2)
def trained(pages: int = 700, rounds: int = 14, seed: int = 11) -> Labeller:
    """Adam on generated pages; the same labeller each time."""
    rng = np.random.default_rng(seed)
    made = []
    while len(made) < pages:
        page, labels = generated_page(rng)
        found = blocks(page)
        if len(found) == len(labels):
            made.append((vectors(found), np.array(labels, np.float32)))
    made.sort(key=lambda m: len(m[0]))
    model = Labeller()
    first, second = ({k: np.zeros_like(v) for k, v in model.p.items()} for _ in range(2))
    step, groups = 0, [made[i:i + 20] for i in range(0, pages, 20)]
    for turn in range(rounds):
        for g in rng.permutation(len(groups)):
            step += 1
            x, mask, y = padded([m[0] for m in groups[g]], [m[1] for m in groups[g]])
            x = x * (rng.random((1, x.shape[1], INPUT)) > 0.02)  # a page now and then lacks a feature
            for k, grad in model.gradients(x.astype(np.float32), mask, y).items():
                grad = np.clip(grad, -1, 1)
                first[k] += 0.1 * (grad - first[k])
                second[k] += 0.01 * (grad * grad - second[k])
                model.p[k] -= (0.02 * (1 - turn / rounds) * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.99**step)) + 1e-6)).astype(np.float32)
    return model


def extract(pages: DataFrame, column: str = "html", model: Labeller | None = None) -> DataFrame:
    """Adds ``text`` (the main text's blocks, joined by an empty line) and ``n_chars`` to every row of ``pages``.

    The whole page is read and no block is cut. Null or empty pages, and pages without main text, give an empty text;
    broken mark-up is read as far as it goes (unclosed elements end with their parent); repeated rows are
    extracted each; columns of these names are replaced, others pass.
    """
    out, schema = appended(pages, {"text": "string", "n_chars": "long"})
    weights = (model or trained()).p
    shared = pages.sparkSession.sparkContext.broadcast(weights)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        labeller = Labeller()
        labeller.p = shared.value
        for batch in batches:
            found = [blocks(p or "") for p in batch.column(batch.schema.get_field_index(column)).to_pylist()]
            texts = [""] * len(found)
            order = sorted((i for i, b in enumerate(found) if 0 < len(b) <= STRETCH), key=lambda i: len(found[i]))
            for i in (i for i, b in enumerate(found) if len(b) > STRETCH):
                texts[i] = "\n\n".join(b[0] for b, y in zip(found[i], labeller.long_page(found[i]) >= 0.5, strict=True) if y)
            at = 0
            while at < len(order):
                part = order[at:at + max(1, min(64, 20_000 // len(found[order[min(at + 63, len(order) - 1)]])))]
                at += len(part)
                x, mask, _ = padded([vectors(found[i]) for i in part])
                keep = labeller.probabilities(x, mask) >= 0.5
                for k, i in enumerate(part):
                    texts[i] = "\n\n".join(b[0] for b, y in zip(found[i], keep[:, k], strict=False) if y)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], [*batch.schema.names, "text", "n_chars"])

    return out.mapInArrow(run, schema)
