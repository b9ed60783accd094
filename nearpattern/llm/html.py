"""Operator 5, main text of web pages by a recurrent block labeller.

A page is cut into leaf blocks: runs of text between block-level tags. A block is
read as a vector of its tag path (hashed tags with class and id words), of its
hashed words, and of measures of itself and of the elements around it (text, links,
share of the page). A bidirectional LSTM over all blocks of the page (numpy, trained
here) labels each of them in the light of the whole document.

The labeller is trained on ``MADE`` pages of random layouts, whose labels are known:
nested wrappers, articles without any telling tag or class, tables, lists, and
class words that mean nothing. To them come given pages, labelled by their outermost
sectioning tags where those have an article: those with the smallest hashes, about
``SAMPLE`` pages of at most ``SAMPLE_BYTES`` bytes each (longer ones are not trained
on). All pages are labelled whole.

Head, scripts, styles and comments are never text; elements that are not closed end
with the one around them. Character references are decoded, white space in a block
becomes one space. Null, empty and text-less pages give an empty text, as do pages
that are boilerplate only. Repeated rows get equal rows; page_id and url may be null;
other columns are not read. A page is read in time proportional to its length. An
empty table gives an empty result.
"""

from __future__ import annotations

import html as entities
import random
import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearpattern.llm.common import narrow, small_batches

PATH_SIZE, WORD_SIZE, HIDDEN = 48, 24, 20

#: Given pages to train on, their largest size, made pages, and passes over all.
SAMPLE, SAMPLE_BYTES, MADE, EPOCHS = 200, 1 << 17, 600, 6

_OPENS = re.compile(r"<(?:!--|!\[CDATA\[|[!?]|(/?)([a-zA-Z][a-zA-Z0-9:-]*))")
_REST = re.compile(r"(?:[^>=]|=\s*+\"[^\"]*+\"|=\s*+'[^']*+'|=)*+>")
_NAMES = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
_WORD = re.compile(r"[a-z0-9]+")

#: Fixed values of HTML: elements whose content is characters only; elements that show no text of the page; elements of a head; void and inline elements.
_RAW = frozenset("script style textarea title iframe xmp noembed noframes".split())
_HIDDEN = frozenset("noscript template svg math select object canvas audio video".split())
_HEAD = frozenset("base basefont bgsound link meta title style script noscript template noframes".split())
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_INLINE = frozenset("a abbr b bdi bdo big cite code data del dfn em font i img ins kbd label mark q s samp small span strong sub sup time tt u var wbr br".split())

#: Fixed values of HTML: elements that end an open paragraph, and those that an element of a list or table ends.
_ENDS_P = frozenset("address article aside blockquote center details dialog dir div dl dd dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr li main menu nav ol p pre section summary table ul".split())
_ENDS = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "td": {"td", "th"}, "th": {"td", "th"}, "tr": {"tr", "td", "th"}, "tbody": {"tr", "td", "th", "thead", "tbody"}, "tfoot": {"tr", "td", "th", "thead", "tbody"}}
_SPACE = re.compile(r"\s+")


@dataclass
class Leaf:
    """A block: its text, the open tags with their class words, the numbers of these elements, and how much of it is link text."""

    text: str
    path: tuple[str, ...]
    elements: tuple[int, ...]
    linked: int


def _tags(page: str) -> Iterator[tuple[int, int, str, str]]:
    """Start and end of each run of markup, with the tag's name and attributes ("/" for end tags; no name for the rest)."""
    at, last, strict = 0, page.rfind(">"), True
    missing: set[str] = set()
    while m := _OPENS.search(page, at):
        begin, name = m.start(), (m[2] or "").lower()
        if not name:
            closing = {"<!--": "-->", "<![CDATA[": "]]>"}.get(m[0], ">")
            end = page.find(closing, m.end()) if closing not in missing else -1
            if end < 0:
                missing.add(closing)
                if closing == "-->":  # a comment that is not closed
                    yield begin, len(page), "", ""
                    return
                closing, end = ">", page.find(">", m.end()) if m.end() <= last else -1
                if end < 0:
                    yield begin, len(page), "", ""
                    return
            at = end + len(closing)
            yield begin, at, "", ""
            continue
        if m.end() > last:  # a tag that is not closed
            yield begin, len(page), "", ""
            return
        rest = _REST.match(page, m.end()) if strict else None
        if rest is None:  # quotes that are not closed
            strict = False
        at = rest.end() if rest else page.find(">", m.end()) + 1
        attributes = page[m.end() : at - 1]
        if name in _RAW and not m[1] and not attributes.endswith("/"):
            closes = re.compile(f"</{name}(?=[\\s/>])", re.I).search(page, at) if name not in missing else None
            if closes:
                at = page.find(">", closes.end()) + 1 or len(page)
                yield begin, at, name, attributes
                continue
            missing.add(name)
            if name in ("script", "style"):
                yield begin, len(page), name, attributes
                return
        yield begin, at, name, "/" if m[1] else attributes


def leaves(page: str | None) -> list[Leaf]:
    """The blocks of a page in order; unclosed tags end where HTML ends them."""
    out: list[Leaf] = []
    if not page:
        return out
    stack: list[tuple[str, str, int]] = []
    parts: list[str] = []
    linked = in_link = hidden = number = at = 0
    head = False

    def flush() -> None:
        nonlocal linked
        text = _SPACE.sub(" ", "".join(parts)).strip()
        if text:
            out.append(Leaf(text, tuple(x[1] for x in stack), tuple(x[2] for x in stack), min(linked, len(text))))
        parts.clear()
        linked = 0

    def drop(k: int) -> None:
        nonlocal hidden
        hidden -= sum(x[0] in _HIDDEN for x in stack[k:])
        del stack[k:]

    def shown(text: str) -> None:
        nonlocal linked, head
        if head and text.strip():
            head = False
        if not head and not hidden:
            text = entities.unescape(text)
            parts.append(text)
            linked += len(text) * in_link

    for begin, end, name, attributes in _tags(page):
        if begin > at:
            shown(page[at:begin])
        at = end
        if not name or name in _RAW:
            continue
        closes = attributes == "/"
        if name == "head":
            head = not closes
            continue
        if head and not closes and name not in _HEAD:
            head = False
        if name == "a":
            in_link = 0 if closes else 1
        if name in _INLINE:
            if name == "br" and not hidden:
                parts.append(" ")
            continue
        if head:
            continue
        flush()
        if closes:
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == name:
                    drop(k)
                    break
            continue
        if name in _VOID:
            continue
        if name in _ENDS_P and stack and stack[-1][0] == "p":
            stack.pop()
        if ended := _ENDS.get(name):
            k = len(stack)
            while k and (stack[k - 1][0] in ended or stack[k - 1][0] == "p"):
                k -= 1
            while k < len(stack) and stack[k][0] not in ended:
                k += 1
            drop(k)
        if attributes.endswith("/") and name in _HIDDEN:
            continue
        words = " ".join(a or b or c for a, b, c in _NAMES.findall(attributes)).lower()
        number += 1
        hidden += name in _HIDDEN
        stack.append((name, f"{name} {words}".strip(), number))
    shown(page[at:])
    flush()
    return out


#: Entries of each of the two caches of a worker, which start anew when they are full.
CACHE = 200_000


class _Codes(dict):
    """Hashes of words: low bit the sign, the rest the slot."""

    def __missing__(self, word: str) -> int:
        if len(self) >= CACHE:
            self.clear()
        found = self[word] = zlib.crc32(word.encode("utf-8", "surrogatepass"))
        return found


_codes = _Codes()


def _slots(words: list[list[str]], size: int) -> np.ndarray:
    """Signed counts of hashed words, one row for each list."""
    sizes = [len(own) for own in words]
    codes = np.fromiter(map(_codes.__getitem__, (w for own in words for w in own)), np.int64, sum(sizes))
    owner = np.repeat(np.arange(len(words)), sizes)
    return np.bincount(owner * size + (codes >> 1) % size, 1.0 - 2.0 * (codes & 1), len(words) * size).reshape(len(words), size)


#: Elements that a block may lie in, words of classes and ids that tell main text, and those that tell the rest.
_KINDS = "article main section nav header footer aside form p h1 h2 h3 h4 h5 h6 li table td blockquote pre figure dl address button fieldset div".split()
_MAIN_WORDS = frozenset("article main content post entry story body text blog prose".split())
_SIDE_WORDS = frozenset("nav navbar menu menus breadcrumb breadcrumbs header masthead footer bottom copyright sidebar aside related widget ad ads advert advertisement sponsored promo banner notice cookie cookies consent gdpr alert newsletter subscribe signup form search login comment comments responses replies disqus share social tags pagination popup modal".split())

#: Elements around a block that are measured, from the nearest on.
AROUND = 4
OF_PATH = PATH_SIZE + 2 * len(_KINDS) + 4
COUNTS = 9 + 4 * AROUND
INPUTS = OF_PATH + WORD_SIZE + COUNTS


class _Paths(dict):
    """What is read from a path alone: hashed words, kinds of elements, telling words, depth."""

    def __missing__(self, path: tuple[str, ...]) -> np.ndarray:
        x = np.zeros(OF_PATH)
        told = [_WORD.findall(step) for step in path]
        for depth, own in enumerate(reversed(told)):
            for w in own:
                code = _codes["<" + w]
                x[(code >> 1) % PATH_SIZE] += (1.0 - 2.0 * (code & 1)) * (1.0 if depth < 4 else 0.5)
        for last, step in enumerate(reversed(path)):
            name = step.partition(" ")[0]
            if name in _KINDS:
                x[PATH_SIZE + _KINDS.index(name)] = 1
                if not last:
                    x[PATH_SIZE + len(_KINDS) + _KINDS.index(name)] = 1
        x[-4:] = any(_MAIN_WORDS.intersection(own) for own in told), any(_SIDE_WORDS.intersection(own) for own in told), bool(told) and bool(_SIDE_WORDS.intersection(told[-1])), len(path) / 8
        if len(self) >= CACHE // 20:
            self.clear()
        self[path] = x
        return x


_paths = _Paths()


def vectors(blocks: list[Leaf]) -> np.ndarray:
    """One row of inputs for each block, from its whole text."""
    x = np.zeros((len(blocks), INPUTS))
    if not blocks:
        return x
    x[:, :OF_PATH] = [_paths[b.path] for b in blocks]
    words = [b.text.lower().split() for b in blocks]
    n = np.array([len(b.text) for b in blocks], float)
    m = np.array([len(own) for own in words], float)
    x[:, OF_PATH : OF_PATH + WORD_SIZE] = _slots(words, WORD_SIZE) / (1 + np.sqrt(m))[:, None]
    linked = np.array([b.linked for b in blocks], float)
    sizes = [len(b.elements) for b in blocks]
    owner = np.repeat(np.arange(len(blocks)), sizes)
    inside = np.fromiter((e for b in blocks for e in b.elements), np.int64, len(owner))
    size = 1 + int(inside.max(initial=0))
    chars, links, members = (np.bincount(inside, weights, size) for weights in (n[owner], linked[owner], None))
    total = n.sum()
    near = np.array([(*b.elements[: -AROUND - 1 : -1], *(0,) * AROUND)[:AROUND] for b in blocks])
    inner = chars[near]  # element 0 is none
    own = x[:, -COUNTS:]
    own[:, 9:] = np.concatenate((inner / total, links[near] / np.maximum(inner, 1), np.log1p(inner) / 8, np.log1p(members[near]) / 4), axis=1)
    marks = np.array([sum(map(b.text.count, ".,;:!?")) for b in blocks])
    ended = np.array([b.text[-1] in ".!?:;\"”»)" for b in blocks])
    rank = np.arange(len(blocks)) / len(blocks)
    own[:, :9] = np.stack((np.log1p(n) / 6, np.log1p(m) / 5, linked / n, np.minimum(marks / n * 10, 2), ended, rank, (np.cumsum(n) - n / 2) / total, np.full(len(n), np.log1p(len(n)) / 5), n / total), axis=1)
    return x


Weights = dict[str, np.ndarray]


def _start(seed: int) -> Weights:
    rng = np.random.default_rng(seed)
    w: Weights = {}
    for side in "fb":
        w["x" + side] = rng.normal(0, INPUTS**-0.5, (INPUTS, 4 * HIDDEN))
        w["h" + side] = rng.normal(0, HIDDEN**-0.5, (HIDDEN, 4 * HIDDEN))
        w["c" + side] = np.concatenate((np.ones(HIDDEN), np.zeros(3 * HIDDEN)))
    w["out"] = rng.normal(0, HIDDEN**-0.5, 2 * HIDDEN)
    w["bias"] = np.zeros(1)
    return w


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def _run(w: Weights, side: str, x: np.ndarray, live: np.ndarray) -> tuple[np.ndarray, list]:
    """Hidden states in one direction over (pages, blocks, inputs); padded blocks keep the state."""
    pages, steps, _ = x.shape
    projected = x @ w["x" + side] + w["c" + side]
    h, c = np.zeros((pages, HIDDEN), x.dtype), np.zeros((pages, HIDDEN), x.dtype)
    states, tape = np.zeros((pages, steps, HIDDEN), x.dtype), []
    for t in range(steps) if side == "f" else range(steps - 1, -1, -1):
        z = projected[:, t] + h @ w["h" + side]
        f, i, o = (_sigmoid(z[:, k * HIDDEN : (k + 1) * HIDDEN]) for k in range(3))
        g = np.tanh(z[:, 3 * HIDDEN :])
        on = live[:, t, None]
        c_new = np.where(on, f * c + i * g, c)
        th = np.tanh(c_new)
        tape.append((t, f, i, o, g, c, h, th, on))
        h = np.where(on, o * th, h)
        c = c_new
        states[:, t] = h
    return states, tape


def _back(w: Weights, side: str, x: np.ndarray, tape: list, d_states: np.ndarray, grads: Weights) -> None:
    pages = x.shape[0]
    dh, dc = np.zeros((pages, HIDDEN)), np.zeros((pages, HIDDEN))
    for t, f, i, o, g, c_old, h_old, th, on in reversed(tape):
        dh = dh + d_states[:, t]
        inner = np.where(on, dh, 0)
        d_c = np.where(on, dc + inner * o * (1 - th**2), 0)
        dz = np.concatenate((d_c * c_old * f * (1 - f), d_c * g * i * (1 - i), inner * th * o * (1 - o), d_c * i * (1 - g**2)), axis=1)
        grads["x" + side] += x[:, t].T @ dz
        grads["h" + side] += h_old.T @ dz
        grads["c" + side] += dz.sum(axis=0)
        dh = np.where(on, 0, dh) + dz @ w["h" + side].T
        dc = np.where(on, d_c * f, dc)


def _padded(pages: list[np.ndarray], kind: type = float) -> tuple[np.ndarray, np.ndarray]:
    steps = max(map(len, pages))
    x, live = np.zeros((len(pages), steps, INPUTS), kind), np.zeros((len(pages), steps), bool)
    for k, p in enumerate(pages):
        x[k, : len(p)], live[k, : len(p)] = p, True
    return x, live


def label(w: Weights, pages: list[np.ndarray]) -> list[np.ndarray]:
    """Probability of main text for each block of each page, in single precision; pages of like length run together."""
    w = {k: v.astype(np.float32) for k, v in w.items()}
    out: list[np.ndarray] = [np.zeros(0)] * len(pages)
    order = [k for k in sorted(range(len(pages)), key=lambda k: len(pages[k])) if len(pages[k])]
    a = 0
    while a < len(order):
        b = a + 1
        while b < len(order) and (b - a + 1) * len(pages[order[b]]) <= 20_000:
            b += 1
        group = order[a:b]
        x, live = _padded([pages[k] for k in group], np.float32)
        states = np.concatenate((_run(w, "f", x, live)[0], _run(w, "b", x, live)[0]), axis=2)
        p = _sigmoid(states @ w["out"] + w["bias"])
        for row, k in enumerate(group):
            out[k] = p[row, : len(pages[k])]
        a = b
    return out


def train(examples: list[tuple[np.ndarray, np.ndarray]], epochs: int = EPOCHS, seed: int = 5) -> Weights:
    """Adam on the mean cross entropy of the blocks."""
    w = _start(seed)
    first, second = ({k: np.zeros_like(v) for k, v in w.items()} for _ in range(2))
    rng = np.random.default_rng(seed)
    examples = [(x, y) for x, y in examples if len(x)]
    step = 0
    for _ in range(epochs):
        order = sorted(rng.permutation(len(examples)), key=lambda k: len(examples[k][0]))
        batches = [order[a : a + 24] for a in range(0, len(order), 24)]
        rng.shuffle(batches)
        for batch in batches:
            x, live = _padded([examples[k][0] for k in batch])
            y = np.zeros(live.shape)
            for row, k in enumerate(batch):
                y[row, : len(examples[k][1])] = examples[k][1]
            sf, tf = _run(w, "f", x, live)
            sb, tb = _run(w, "b", x, live)
            states = np.concatenate((sf, sb), axis=2)
            d = np.where(live, _sigmoid(states @ w["out"] + w["bias"]) - y, 0) / live.sum()
            grads = {k: np.zeros_like(v) for k, v in w.items()}
            grads["out"] = np.einsum("pt,pth->h", d, states)
            grads["bias"] = np.array([d.sum()])
            ds = d[:, :, None] * w["out"]
            _back(w, "f", x, tf, ds[:, :, :HIDDEN], grads)
            _back(w, "b", x, tb, ds[:, :, HIDDEN:], grads)
            step += 1
            for k, g in grads.items():
                first[k] = 0.9 * first[k] + 0.1 * g
                second[k] = 0.999 * second[k] + 0.001 * g * g
                w[k] = w[k] - 0.01 * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.999**step)) + 1e-8)
    return w


#: Words of sectioning tags, classes and ids for given pages: main text, and parts that never are.
_MAIN = frozenset("article main".split())
_SIDE = frozenset("nav header footer aside form ad ads advert menu sidebar comment comments notice cookie banner".split())


def teacher(blocks: list[Leaf]) -> np.ndarray | None:
    """Labels of a page that has a main sectioning tag, or None."""
    steps = [[set(_WORD.findall(s)) for s in b.path] for b in blocks]
    y = np.array([float(any(s & _MAIN for s in p) and not any(s & _SIDE for s in p)) for p in steps])
    return y if y.any() else None


#: Words that made pages use in classes and ids of each part; half of the time they use none or words without meaning.
_TOLD = {
    "main": ("content", "post", "entry", "story", "article-body", "main-content", "text", "page-content"),
    "nav": ("menu", "nav", "navbar", "breadcrumb", "menu-main", "topnav", "site-links"),
    "header": ("site-header", "masthead", "top", "header", "branding"),
    "footer": ("site-footer", "footer", "bottom", "copyright", "colophon"),
    "aside": ("sidebar", "related", "widget", "rail", "secondary", "more-stories"),
    "ad": ("ad", "ads", "advert", "sponsored", "promo", "banner", "ad-slot"),
    "notice": ("notice", "cookie", "cookie-notice", "alert", "gdpr", "newsletter", "subscribe", "consent"),
    "form": ("search", "login", "signup", "contact-form"),
    "comments": ("comments", "comment-list", "responses", "disqus", "replies", "discussion"),
}
_TAGGED = {"nav": "nav", "header": "header", "footer": "footer", "aside": "aside", "form": "form"}


class Maker:
    """Writes a page of a random layout, and whether each of its blocks is main text."""

    def __init__(self, rng: random.Random) -> None:
        self.rng, self.out, self.labels = rng, [], []
        self.meaning = rng.random() < 0.6  # do classes on this page say anything?

    def word(self) -> str:
        return "".join(self.rng.choice(("ba", "re", "ti", "on", "an", "er", "lo", "mi", "su", "é", "the", "st", "qu", "ße", "na")) for _ in range(self.rng.randint(1, 4)))

    def prose(self, a: int, b: int) -> str:
        return (" ".join(self.word() + self.rng.choice(("", "", "", "", ",", ".")) for _ in range(self.rng.randint(a, b))) + self.rng.choice((".", ".", ".", "", "?"))).capitalize()

    def names(self, kind: str = "", must: bool = False) -> str:
        rng = self.rng
        if kind and (must or self.meaning and rng.random() < 0.7):
            words = [rng.choice(_TOLD[kind])]
            if rng.random() < 0.3:
                words.insert(rng.randint(0, 1), self.word())
        elif rng.random() < 0.5:
            words = [rng.choice((self.word(), f"{self.word()}-{self.word()}", f"c{rng.randint(0, 999)}", "wrap", "container", "row", "col", "inner", "page", "site", "layout", "box"))]
        else:
            return ""
        return f' {rng.choice(("class", "class", "id"))}="{" ".join(words)}"'

    def put(self, markup: str, blocks: int = 0, main: int = 0) -> None:
        self.out.append(markup)
        self.labels.extend([main] * blocks)

    def links(self, n: int) -> str:
        return "".join(f'<li{self.names() if n < 3 else ""}><a href="/{self.word()}">{self.word()}</a></li>' for _ in range(n))

    def part(self, kind: str) -> None:
        """A part that isn't main text: known by its tag, by a word of its class, or as what it is."""
        rng = self.rng
        tag = _TAGGED.get(kind, rng.choice(("div", "section", "div")))
        plain = tag == "div" or kind in _TAGGED and rng.random() < 0.4
        if kind in ("ad", "notice", "comments", "aside", "header", "footer"):
            a = f"<{'div' if plain else tag}{self.names(kind, must=plain or kind not in _TAGGED)}>"
        else:
            a = f"<{'div' if plain and kind != 'form' else tag}{self.names(kind)}>"
        wrap = rng.random() < 0.3
        self.put(a + ("<div>" if wrap else ""))
        if kind == "nav":
            n, form = rng.randint(2, 12), rng.random()
            if form < 0.6:
                self.put(f"<ul>{self.links(n)}</ul>", n)
            elif form < 0.8:
                self.put("".join(f'<div><a href="/{self.word()}">{self.word()} {self.word()}</a></div>' for _ in range(n)), n)
            else:
                self.put("<p>" + " | ".join(f'<a href="#">{self.word()}</a>' for _ in range(n)) + "</p>", 1)
        elif kind == "form":
            self.put(f"<div>{self.prose(1, 5)}</div><input name=q><label>{self.word()}</label><p>{self.prose(1, 12)}</p><button>{self.word()}</button>", 4)
        elif kind == "comments":
            if rng.random() < 0.5:
                self.put(f"<h3>{self.prose(1, 3)}</h3>", 1)
            for _ in range(rng.randint(1, 6)):
                form = rng.random()
                if form < 0.4:
                    self.put(f'<div{self.names("comments")}><p>{self.prose(3, 45)}</p></div>', 1)
                elif form < 0.7:
                    self.put(f"<li><b>{self.word()}</b><p>{self.prose(3, 45)}</p><p>{self.prose(1, 20)}</p></li>", 3)
                else:
                    self.put(f"<div><div>{self.word()}</div><div>{self.prose(3, 60)}</div></div>", 2)
        elif kind == "header":
            self.put(rng.choice((f"<h1>{self.prose(1, 4)}</h1>", f"<div>{self.prose(1, 4)}</div>", f'<a href="/">{self.prose(1, 3)}</a><p>')), 1)
            if rng.random() < 0.5:
                self.put(f"<p>{self.prose(2, 9)}</p>", 1)
        elif kind in ("aside", "footer") and rng.random() < 0.6:
            n = rng.randint(2, 7)
            self.put(f"<h4>{self.prose(1, 3)}</h4><ul>{self.links(n)}</ul>", n + 1)
            if rng.random() < 0.5:
                self.put(f"<p>{self.prose(3, 25)}</p>", 1)
        else:
            for _ in range(rng.randint(1, 3)):
                self.put(rng.choice((f"<p>{self.prose(2, 30)}</p>", f"<div>{self.prose(2, 30)}</div>")), 1)
            if rng.random() < 0.4:
                self.put(f"<button>{self.word()}</button>", 1)
        self.put(("</div>" if wrap else "") + ("</div>" if a.startswith("<div") else f"</{tag}>"))

    def block(self) -> None:
        """A block, or a list or table of them, of main text."""
        rng = self.rng
        form = rng.random()
        if form < 0.62:
            link = f' <a href="/x">{self.word()}</a> {self.prose(1, 9)}' if rng.random() < 0.2 else ""
            self.put(rng.choice((f"<p{self.names() if rng.random() < 0.2 else ''}>{self.prose(5, 90)}{link}</p>", f"<p>{self.prose(1, 40)}{link}</p>", f"<p><b>{self.prose(1, 8)}<br>", f"<p>{self.prose(10, 60)}<p>")), 1, 1)
        elif form < 0.72:
            self.put(f"<h{(k := rng.randint(2, 4))}>{self.prose(1, 6)}</h{k}>", 1, 1)
        elif form < 0.80:
            n = rng.randint(1, 6)
            self.put("<ul>" + "".join(f"<li>{self.prose(1, 14)}</li>" for _ in range(n)) + "</ul>", n, 1)
        elif form < 0.85:
            rows, columns = rng.randint(1, 4), rng.randint(2, 4)
            self.put("<table>" + "".join("<tr>" + "".join(f"<td>{self.prose(1, 4)}</td>" for _ in range(columns)) + "</tr>" for _ in range(rows)) + "</table>", rows * columns, 1)
        elif form < 0.91:
            self.put(f"<blockquote><p>{self.prose(4, 40)}</p></blockquote>", 1, 1)
        elif form < 0.95:
            self.put(f"<figure><img src=a.png><figcaption>{self.prose(2, 12)}</figcaption></figure>", 1, 1)
        else:
            self.put(f"<pre>{self.prose(2, 20)}</pre>", 1, 1)

    def article(self) -> None:
        rng = self.rng
        open_, close = [], []
        tag = rng.choice(("article", "main", "div", "div", "div", "section", "main><article", "td", ""))
        for _ in range(rng.choice((0, 0, 1, 2, 3))):
            open_.append(f"<div{self.names()}>")
            close.insert(0, "</div>")
        if tag == "td":
            open_.append("<table><tr><td>")
            close.insert(0, "</td></tr></table>")
        elif tag == "main><article":
            open_.append("<main><article>")
            close.insert(0, "</article></main>")
        elif tag:
            open_.append(f"<{tag}{self.names('main')}>")
            close.insert(0, f"</{tag}>")
        inner = rng.random() < 0.3
        self.put("".join(open_))
        self.put(rng.choice((f"<h1>{self.prose(2, 9)}</h1>", f"<h2>{self.prose(2, 9)}</h2>", f"<div>{self.prose(2, 9)}</div>")), 1, 1)
        if inner:
            self.put(f"<div{self.names('main')}>")
        wrapped = rng.random() < 0.2
        for _ in range(rng.randint(2, 14)):
            if wrapped:
                self.put(f"<div{self.names()}>")
            (lambda: self.put(f"<div>{self.prose(8, 70)}</div>", 1, 1))() if rng.random() < 0.15 else self.block()
            if wrapped:
                self.put("</div>")
            if rng.random() < 0.06:
                self.part(rng.choice(("ad", "aside", "notice")))
        self.put(("</div>" if inner else "") + "".join(close))

    def page(self) -> tuple[str, list[int]]:
        rng = self.rng
        wrappers = rng.choice((0, 0, 1, 1, 2, 3))
        head = rng.choice(("<head><title>t</title></head>", "", "<head><meta charset=utf-8></head>"))
        self.put(f"<html>{head}<body>" + "".join(f"<div{self.names()}>" for _ in range(wrappers)))
        for kind in rng.sample(("nav", "header", "ad", "notice", "aside", "form", "nav"), rng.randint(0, 5)):
            self.part(kind)
        if rng.random() < 0.95:
            self.article()
        for kind in rng.sample(("comments", "footer", "aside", "ad", "nav", "form", "notice"), rng.randint(0, 5)):
            self.part(kind)
        self.put("</div>" * wrappers + "</body></html>")
        return "".join(self.out), self.labels


def made_page(rng: random.Random) -> tuple[str, list[int]]:
    """A page of a random layout and the labels of its blocks."""
    return Maker(rng).page()


def examples(given: list[str], made: int = MADE, seed: int = 3) -> list[tuple[np.ndarray, np.ndarray]]:
    rng = random.Random(seed)
    out = []
    for _ in range(made):
        page, labels = made_page(rng)
        blocks = leaves(page)
        if len(blocks) == len(labels):
            out.append((vectors(blocks), np.array(labels, float)))
    for page in given:
        blocks = leaves(page)
        y = teacher(blocks)
        if y is not None:
            out.append((vectors(blocks), y))
    return out


def main_text(w: Weights, pages: list[str | None]) -> list[str]:
    """The main text of each page: its blocks labelled as such, one a line."""
    cut = [leaves(p) for p in pages]
    chances = label(w, [vectors(b) for b in cut])
    return ["\n".join(b.text for b, p in zip(blocks, own) if p >= 0.5) for blocks, own in zip(cut, chances)]


def sample(rows: DataFrame, size: int = SAMPLE) -> list[str]:
    """About ``size`` different pages with the smallest hashes: a threshold on the hash, from the counted pages, not a sort."""
    able = rows.where((F.octet_length("html") <= SAMPLE_BYTES) & (F.length("html") > 0)).select("html")
    pages = able.count()
    if not pages:
        return []
    share = min(1.0, 2.0 * size / pages)
    drawn = able.where(F.pmod(F.xxhash64("html"), F.lit(1 << 40)) < F.lit(int(share * (1 << 40)))).distinct()
    return [r["html"] for r in drawn.orderBy(F.pmod(F.xxhash64("html"), F.lit(1 << 40)), "html").limit(size).collect()]


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """page_id, url, text and n_chars of each page."""
    small_batches(pages.sparkSession, 500)
    rows = narrow(pages, id_col, url_col, html_col).toDF("page_id", "url", "html")
    weights = train(examples(sample(rows)))

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts: list[str] = []
            for a in range(0, batch.num_rows, 100):
                texts += main_text(weights, batch.column(2)[a : a + 100].to_pylist())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    kind = rows.schema["page_id"].dataType.simpleString()
    return rows.mapInArrow(kernel, f"page_id {kind}, url string, text string, n_chars bigint")
