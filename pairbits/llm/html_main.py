"""Main-text extraction: a bidirectional LSTM labels a page's leaf blocks.

A page is cut into leaf blocks (stretches of text between block-level tags).  Each block becomes a
vector: hashed tag-path parts (tags, class and id words), hashed words, and a few shape numbers.
A NumPy LSTM reads the page's blocks in both directions, so every label rests on the whole page, and
the blocks labelled main are joined in page order.

Tags and attributes are scanned as browsers do (an unquoted value may hold quotes), in time linear in
the page: open elements are counted by name, and a path is one vector per element, not per block.
Pages meet the LSTM in batches of at most CELLS steps x pages; a page of more blocks goes alone.

The model is trained here on pages made by a generator (`sample_page`), whose blocks are known to be
main or not; it is a few thousand numbers, fitted in seconds with a fixed seed, and sent to workers.

Defined results: null and empty pages give an empty text; text inside script, style, noscript,
template and svg elements and in comments is never a block; unclosed elements, comments, tags and
quoted values end with the page; repeated rows are treated alike; an empty table gives no rows; pages
are read whole, whatever their length; an input column named as the output is replaced.
"""

from __future__ import annotations

import html as _html
import re
import zlib
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from . import support, wordscan

_NAME = re.compile(r"/?[a-zA-Z][^ \t\n\f\r/>]*+")
_PLAIN = re.compile(r"[^\"'=>]*+>")
_ATTR = re.compile(
    r"([ \t\n\f\r/]*+)(?:(>)|([^ \t\n\f\r/>][^ \t\n\f\r/>=]*+)"
    r"(?:[ \t\n\f\r]*+=[ \t\n\f\r]*+(?:\"([^\"]*+)\"|'([^']*+)'|(?![\"'])([^ \t\n\f\r>]*+))|(?![ \t\n\f\r]*+=)))"
)
_PART = re.compile(r"[A-Za-z]+")
#: Attributes that name an element's part in the page; elements whose text is not shown;
#: elements whose text holds no markup; elements that do not break a line of text; elements without content.
NAMING = frozenset("class id role".split())
HIDDEN = {n: re.compile(rf"<(/?){n}(?=[ \t\n\f\r/>])", re.I) for n in "script style noscript template svg".split()}
NESTED = frozenset("template svg".split())
TEXT_ONLY = {n: re.compile(rf"</{n}(?=[ \t\n\f\r/>])", re.I) for n in "title textarea".split()}
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q s samp small span strike strong sub sup time tt u var wbr img input".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
_ENDS_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
_SCOPES = frozenset("html body article aside div footer form header main nav section table ul ol dl td th blockquote".split())


def _attributes(page: str, at: int) -> tuple[int, list[str], bool]:
    """From behind a tag's name: (index behind its '>', or -1 if the tag never ends; words of its
    naming attributes; whether it ends in '/>')."""
    m = _PLAIN.match(page, at)
    if m:
        return m.end(), [], page[m.end() - 2] == "/"
    words: list[str] = []
    while True:
        m = _ATTR.match(page, at)
        if m is None:
            return -1, words, False
        at = m.end()
        if m[2]:
            return at, words, m[1].endswith("/")
        if m[3].lower() in NAMING:
            words += [w.lower() for w in _PART.findall(m[4] or m[5] or m[6] or "")]


def _behind(page: str, what: str, at: int) -> int:
    """Index behind the next `what`, or the page's end."""
    i = page.find(what, at)
    return len(page) if i < 0 else i + len(what)


def _past_hidden(page: str, name: str, at: int) -> int:
    """Index behind the end tag that closes a hidden element, whose start tag ends at `at`."""
    depth = 1
    for m in HIDDEN[name].finditer(page, at):
        if m[1]:
            depth -= 1
        elif name in NESTED:
            depth += 1
        if not depth:
            return _behind(page, ">", m.end())
    return len(page)


class _Open:
    """Open elements, findable by name without walking down the stack."""

    def __init__(self):
        self.stack: list[tuple[str, int, tuple[str, ...]]] = []  # name, path number, parts that it added
        self.places: dict[str, list[int]] = {}
        self.scopes: list[int] = []
        self.parts: Counter = Counter()
        self.paths: list[tuple[int, tuple[str, ...]]] = [(-1, ())]  # path number -> (one below, added parts)

    def push(self, tag: str, parts: list[str]) -> None:
        new = tuple(dict.fromkeys(p for p in parts if not self.parts[p]))
        self.parts.update(new)
        number = self.path()
        if new:
            self.paths.append((number, new))
            number = len(self.paths) - 1
        self.places.setdefault(tag, []).append(len(self.stack))
        if tag in _SCOPES:
            self.scopes.append(len(self.stack))
        self.stack.append((tag, number, new))

    def path(self) -> int:
        return self.stack[-1][1] if self.stack else 0

    def close(self, names, scoped: bool = True) -> None:
        """Closes the nearest open element of those names and all inside it, unless a scope stands
        before it."""
        at = max((p[-1] for n in names if (p := self.places.get(n))), default=-1)
        if at < 0 or (scoped and self.scopes and self.scopes[-1] > at):
            return
        for tag, _, new in self.stack[at:]:
            self.places[tag].pop()
            if tag in _SCOPES:
                self.scopes.pop()
            for p in new:
                del self.parts[p]
        del self.stack[at:]


@dataclass
class Page:
    """Leaf blocks of a page: texts, characters inside links, number of each block's path, and paths as
    (number of the path below, parts added to it)."""

    texts: list[str]
    links: list[int]
    path: list[int]
    paths: list[tuple[int, tuple[str, ...]]]

    def __len__(self) -> int:
        return len(self.texts)

    def parts(self, block: int) -> set[str]:
        out: set[str] = set()
        at = self.path[block]
        while at >= 0:
            at, new = self.paths[at]
            out.update(new)
        return out


def blocks_of(page: str) -> list[tuple[str, set[str], int]]:
    """(text, path parts, characters inside links) of each leaf block."""
    made = scan_page(page)
    return [(t, made.parts(i), made.links[i]) for i, t in enumerate(made.texts)]


def scan_page(page: str) -> Page:
    """The leaf blocks of a page, paths kept once."""
    made = Page([], [], [], [])
    open_ = _Open()
    made.paths = open_.paths
    held: list[str] = []
    link_chars = 0

    def flush():
        nonlocal link_chars
        if held:
            text = " ".join(_html.unescape("".join(held)).split())
            if text:
                made.texts.append(text)
                made.links.append(link_chars)
                made.path.append(open_.path())
            held.clear()
        link_chars = 0

    def text(piece):
        nonlocal link_chars
        if piece:
            held.append(piece)
            if open_.places.get("a"):
                link_chars += len(piece.strip())

    at = seen = 0  # text up to `at` is held; no tag begins before `seen`
    while True:
        lt = page.find("<", seen)
        if lt < 0:
            text(page[at:])
            break
        m = _NAME.match(page, lt + 1)
        if m is None:
            follow = page[lt + 1 : lt + 2]
            if follow not in ("!", "?", "/") or not follow:
                seen = lt + 1  # a plain character
                continue
            text(page[at:lt])
            if page.startswith("!--", lt + 1):
                if page.startswith((">", "->"), lt + 4):
                    at = page.index(">", lt + 4) + 1
                else:
                    at = _behind(page, "-->", lt + 4)
            elif page.startswith("![CDATA[", lt + 1):
                at = _behind(page, "]]>", lt)
            else:
                at = _behind(page, ">", lt + 2)
            seen = at
            continue
        text(page[at:lt])
        end, words, alone = _attributes(page, m.end())
        if end < 0:
            break  # the tag swallows the rest of the page
        at = seen = end
        tag = m[0].lower()
        closing = tag[0] == "/"
        tag = tag[1:] if closing else tag
        inline = tag in INLINE
        if closing:
            if not inline:
                flush()
            open_.close((tag,), scoped=False)
            continue
        if tag in HIDDEN:
            if not (alone and tag == "svg"):
                at = seen = _past_hidden(page, tag, at)
            continue
        if not inline:
            flush()
        if tag in VOID:
            continue
        if tag in _ENDS_P:
            open_.close(("p",))
        if tag in _CLOSES:
            open_.close(_CLOSES[tag])
        if alone and inline:
            continue
        open_.push(tag, [f"<{tag}", *words])
        if tag in TEXT_ONLY:
            m = TEXT_ONLY[tag].search(page, at)
            text(page[at : m.start() if m else len(page)])
            at = seen = m.start() if m else len(page)
    flush()
    return made


PATH_DIM, WORD_DIM, SHAPE_DIM = 64, 16, 6
CELLS = 1 << 16
_places: dict[str, tuple[tuple[int, int], tuple[int, int]]] = {}


def _places_of(part: str) -> tuple[tuple[int, int], tuple[int, int]]:
    """Two hashed places of a path part, with signs."""
    have = _places.get(part)
    if have is None:
        if len(_places) > 100_000:
            _places.clear()
        a, b = zlib.crc32(part.encode()), zlib.crc32(b"2" + part.encode())
        have = _places[part] = tuple((h % PATH_DIM, 1 if h >> 16 & 1 else -1) for h in (a, b))
    return have


def _path_vectors(page: Page) -> np.ndarray:
    """One row per block: the sum of its path's distinct parts. Only paths that blocks need are made,
    each from the one below it."""
    made: dict[int, np.ndarray] = {-1: np.zeros(PATH_DIM, np.float32)}
    for number in dict.fromkeys(page.path):
        todo = []
        while number not in made:
            todo.append(number)
            number = page.paths[number][0]
        for n in reversed(todo):
            below, new = page.paths[n]
            v = made[below].copy()
            for p in new:
                if p not in ("<html", "<body"):
                    for place, sign in _places_of(p):
                        v[place] += sign
            made[n] = v
    numbers = sorted(made)
    rows = np.stack([made[n] for n in numbers])
    return rows[np.searchsorted(numbers, page.path)]


def features(pages: list[Page]) -> np.ndarray:
    """One row per block, pages one after another."""
    texts = [t for p in pages for t in p.texts]
    n = len(texts)
    out = np.zeros((n, PATH_DIM + WORD_DIM + SHAPE_DIM), np.float32)
    if not n:
        return out
    at = 0
    for p in pages:
        if len(p):
            out[at : at + len(p), :PATH_DIM] = _path_vectors(p)
            at += len(p)
    raw, offsets = wordscan.text_buffers(pa.array(texts, pa.large_string()))
    starts, ends, first = wordscan.scan_words(raw, offsets)
    words = np.maximum(np.diff(first), 1)
    h = wordscan.hash_words(raw, starts, ends, lower=True)
    block = np.repeat(np.arange(n), np.diff(first))
    bag = np.bincount(block * WORD_DIM + (h % np.uint64(WORD_DIM)).astype(np.int64), minlength=n * WORD_DIM).reshape(n, WORD_DIM)
    np.divide(bag, words[:, None], out=out[:, PATH_DIM : PATH_DIM + WORD_DIM], casting="same_kind")
    del bag, block, h
    chars = np.array([len(t) for t in texts], np.float64)
    shape = out[:, PATH_DIM + WORD_DIM :]
    shape[:, 0] = np.log1p(words) / 4
    shape[:, 1] = np.minimum(np.array([l for p in pages for l in p.links]) / np.maximum(chars, 1), 1)
    stops = np.concatenate(([0], np.cumsum(np.isin(raw, np.frombuffer(b".,;:!?", np.uint8)))))
    shape[:, 2] = np.minimum((stops[offsets[1:]] - stops[offsets[:-1]]) / words, 1)
    shape[:, 3] = (chars / words) / 20
    sizes = [len(p) for p in pages]
    shape[:, 4] = np.concatenate([(np.arange(s) + 0.5) / s for s in sizes if s])
    shape[:, 5] = 1
    return out


def _sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


class Labeller:
    """Bidirectional LSTM with one logistic output per block."""

    def __init__(self, hidden: int = 16, seed: int = 3):
        rng = np.random.default_rng(seed)
        d = PATH_DIM + WORD_DIM + SHAPE_DIM
        self.hidden = hidden
        self.w = {}
        for side in "fb":
            self.w[side + "x"] = rng.normal(0, 0.5 / np.sqrt(d), (d, 4 * hidden)).astype(np.float32)
            self.w[side + "h"] = rng.normal(0, 1 / np.sqrt(hidden), (hidden, 4 * hidden)).astype(np.float32)
            self.w[side + "c"] = np.concatenate((np.zeros(hidden), np.ones(hidden), np.zeros(2 * hidden))).astype(np.float32)
        self.w["o"] = rng.normal(0, 0.3, (2 * hidden, 1)).astype(np.float32)
        self.w["oc"] = np.zeros(1, np.float32)

    def _run(self, side, x, live, tape=None):
        """States of one direction; x: (T, B, D) inputs, live: (T, B) mask. Inputs meet their weights
        some steps at a time, so that a long page needs little beside its features."""
        steps, batch, _ = x.shape
        k = self.hidden
        h, c = np.zeros((batch, k), np.float32), np.zeros((batch, k), np.float32)
        out = np.zeros((steps, batch, k), np.float32)
        chunk, lo, y = max(1, CELLS // max(1, batch)), -1, None
        for t in range(steps) if side == "f" else range(steps - 1, -1, -1):
            if t // chunk != lo:
                lo = t // chunk
                y = x[lo * chunk : (lo + 1) * chunk] @ self.w[side + "x"] + self.w[side + "c"]
            z = y[t - lo * chunk] + h @ self.w[side + "h"]
            i, f, o = (_sigmoid(z[:, j * k : (j + 1) * k]) for j in range(3))
            g = np.tanh(z[:, 3 * k :])
            m = live[t][:, None]
            c2 = f * c + i * g
            tc = np.tanh(c2)
            if tape is not None:
                tape.append((t, h, c, i, f, o, g, tc, m))
            c = np.where(m, c2, c)
            h = np.where(m, o * tc, h)
            out[t] = h
        return out

    def logits(self, x, live, tapes=None):
        sides = [self._run(side, x, live, None if tapes is None else tapes[n]) for n, side in enumerate("fb")]
        both = np.concatenate(sides, axis=2)
        return (both @ self.w["o"])[:, :, 0] + self.w["oc"][0], both

    def gradients(self, x, live, y):
        """Gradients of the mean cross-entropy by back-propagation through time."""
        tapes = ([], [])
        z, both = self.logits(x, live, tapes)
        n = live.sum()
        dz = np.where(live, _sigmoid(z) - y, 0).astype(np.float32) / n
        grads = {"o": both.reshape(-1, both.shape[2]).T @ dz.reshape(-1, 1), "oc": np.array([dz.sum()], np.float32)}
        dboth = dz[:, :, None] * self.w["o"][None, None, :, 0]
        k = self.hidden
        for n_, side in enumerate("fb"):
            dh, dc = np.zeros((x.shape[1], k), np.float32), np.zeros((x.shape[1], k), np.float32)
            dzs = np.zeros((*x.shape[:2], 4 * k), np.float32)
            gh = np.zeros_like(self.w[side + "h"])
            for t, h0, c0, i, f, o, g, tc, m in reversed(tapes[n_]):
                dh = dh + dboth[t, :, n_ * k : (n_ + 1) * k]
                dc2 = np.where(m, dc + dh * o * (1 - tc * tc), 0)
                d = np.concatenate((dc2 * g * i * (1 - i), dc2 * c0 * f * (1 - f), np.where(m, dh * tc * o * (1 - o), 0), dc2 * i * (1 - g * g)), axis=1)
                dzs[t] = d
                gh += h0.T @ d
                dh = np.where(m, d @ self.w[side + "h"].T, dh)
                dc = np.where(m, dc2 * f, dc)
            flat = dzs.reshape(-1, 4 * k)
            grads[side + "x"] = x.reshape(-1, x.shape[2]).T @ flat
            grads[side + "h"] = gh
            grads[side + "c"] = flat.sum(axis=0)
        return grads

    def fit(self, pages, labels, epochs: int = 12, batch: int = 32, rate: float = 0.01, seed: int = 4):
        rng = np.random.default_rng(seed)
        xs = [features([p]) for p in pages]
        m1 = {k: np.zeros_like(v) for k, v in self.w.items()}
        m2 = {k: np.zeros_like(v) for k, v in self.w.items()}
        step = 0
        for epoch in range(epochs):
            order = rng.permutation(len(xs))
            for lo in range(0, len(order), batch):
                own = order[lo : lo + batch]
                x, live = _padded([xs[i] for i in own])
                y = np.zeros(live.shape, np.float32)
                for j, i in enumerate(own):
                    y[: len(labels[i]), j] = labels[i]
                grads = self.gradients(x, live, y)
                step += 1
                now = rate * (0.1 if epoch >= epochs - 3 else 1)
                for k, g in grads.items():
                    m1[k] = 0.9 * m1[k] + 0.1 * g
                    m2[k] = 0.99 * m2[k] + 0.01 * g * g
                    self.w[k] = (self.w[k] - now * (m1[k] / (1 - 0.9**step)) / (np.sqrt(m2[k] / (1 - 0.99**step)) + 1e-7)).astype(np.float32)
        return self

    def label(self, pages: list[Page], cells: int | None = None) -> list[np.ndarray]:
        """Which blocks of each page are main text."""
        out: list[np.ndarray] = [np.empty(0, np.bool_)] * len(pages)
        order = sorted((i for i in range(len(pages)) if len(pages[i])), key=lambda i: len(pages[i]))
        lo = 0
        while lo < len(order):
            hi = lo + 1
            while hi < len(order) and hi - lo < 128 and len(pages[order[hi]]) * (hi + 1 - lo) <= (cells or CELLS):
                hi += 1
            own = order[lo:hi]
            lo = hi
            x = features([pages[i] for i in own])
            if len(own) == 1:
                padded, live = x[:, None, :], np.ones((len(x), 1), np.bool_)
            else:
                padded, live = _padded(np.split(x, np.cumsum([len(pages[i]) for i in own])[:-1]))
            z, _ = self.logits(padded, live)
            for j, i in enumerate(own):
                out[i] = z[: len(pages[i]), j] > 0
        return out

    def extract(self, pages: list[str]) -> list[str]:
        blocks = [scan_page(p) for p in pages]
        return ["\n".join(t for t, k in zip(b.texts, keep.tolist()) if k) for b, keep in zip(blocks, self.label(blocks))]


def _padded(xs):
    steps = max(len(x) for x in xs)
    out = np.zeros((steps, len(xs), xs[0].shape[1]), np.float32)
    live = np.zeros((steps, len(xs)), np.bool_)
    for j, x in enumerate(xs):
        out[: len(x), j] = x
        live[: len(x), j] = True
    return out, live


#: Names that page authors give to the parts of a page.
MAIN_NAMES = "content article-body post entry-content story main-content post-body text body-text article__body prose page-content".split()
OTHER_PARTS = {
    "nav": "menu nav navbar main-nav breadcrumb navigation topnav".split(),
    "header": "header site-header masthead top-bar branding".split(),
    "footer": "footer site-footer copyright bottom legal".split(),
    "aside": "sidebar side widget related-posts aside recommended".split(),
    "ad": "ad ads advert sponsored promo banner advertisement".split(),
    "notice": "notice cookie-banner consent alert gdpr cookie-notice popup".split(),
    "form": "newsletter search-form login subscribe contact-form signup".split(),
    "comments": "comments comment-list reader-comments comment responses discussion".split(),
    "share": "share social share-buttons tags meta byline".split(),
}
OTHER_TAGS = {"nav": "nav", "header": "header", "footer": "footer", "aside": "aside", "form": "form", "comments": "section"}
OTHER_WORDS = "home about contact login register subscribe newsletter cookies accept privacy terms copyright rights reserved advertisement sponsored share reply comment related search menu more".split()
_KEEP = "\ue000"


def sample_page(rng: np.random.Generator) -> str:
    """A made-up page; the texts of its main blocks begin with a private-use character."""
    parts = ["th", "en", "er", "ou", "ment", "tion", "la", "qu", "ge", "st", "ar", "ci", "os", "ver", "le", "in", "a", "de"]

    def word():
        return "".join(parts[i] for i in rng.integers(0, len(parts), rng.integers(1, 5)))

    def prose(lo, hi, mark=""):
        words = [word() for _ in range(int(rng.integers(lo, hi)))]
        for i in range(0, len(words), int(rng.integers(5, 14))):
            words[i] = words[i].capitalize()
            if i:
                words[i - 1] += "."
        text = " ".join(words) + ("." if rng.random() < 0.9 else "")
        if rng.random() < 0.15:
            text = text.replace(" ", str(rng.choice([" ", "!! ", "*** ", " | "])))
        if rng.random() < 0.1:
            text = f"<b>{text}" + ("</b>" if rng.random() < 0.5 else "<br>")
        return mark + text

    def links(n, tag="li"):
        return "".join(f'<{tag}><a href="/{word()}">{word() if rng.random() < 0.7 else rng.choice(OTHER_WORDS)}</a></{tag}>' for _ in range(n))

    def other(kind):
        name = str(rng.choice(OTHER_PARTS[kind]))
        tag = OTHER_TAGS.get(kind, "div") if rng.random() < 0.6 else "div"
        attrs = f' class="{name}"' if tag == "div" or rng.random() < 0.5 else ""
        if rng.random() < 0.2 and attrs:
            attrs = attrs.replace("class", "id")
        if kind == "nav":
            inner = f"<ul>{links(int(rng.integers(3, 9)))}</ul>"
        elif kind == "header":
            inner = f"<h1>{word()}</h1>" * int(rng.random() < 0.5) + f"<p>{prose(1, 7)}</p>" + links(int(rng.integers(0, 4)), "span")
        elif kind == "footer":
            inner = f"&copy; {word()}.example.com &middot; {prose(2, 14)}" if rng.random() < 0.6 else f"<p>{prose(2, 14)}</p>{links(2, 'span')}"
        elif kind == "form":
            inner = f"<label>{rng.choice(OTHER_WORDS)}</label><input type=text><p>{prose(2, 12)}</p><button>{rng.choice(OTHER_WORDS)}</button>"
        elif kind == "comments":
            inner = f"<h3>{rng.choice(OTHER_WORDS)}</h3>" + "".join(f'<div class="comment"><p>{prose(3, 60)}</p></div>' for _ in range(int(rng.integers(1, 5))))
        elif kind == "aside":
            inner = f"<h3>{prose(1, 4)}</h3>" + (f"<p>{prose(5, 50)}</p>" if rng.random() < 0.6 else f"<ul>{links(4)}</ul>")
        elif rng.random() < 0.5:
            inner = prose(2, 30)
        else:
            inner = f"<p>{prose(2, 30)}</p>" * int(rng.integers(1, 3))
        return f"<{tag}{attrs}>{inner}</{tag}>"

    title = prose(2, 12)
    main = [f"<h1>{_KEEP}{title}</h1>"] if rng.random() < 0.8 else []
    for _ in range(int(rng.integers(1, 14))):
        kind = rng.random()
        if kind < 0.75:
            main.append(f"<p>{prose(1, 90, _KEEP)}</p>" if rng.random() < 0.9 else f"<p>{prose(3, 60, _KEEP)}")
        elif kind < 0.82:
            main.append(f"<h2>{prose(1, 7, _KEEP)}</h2>")
        elif kind < 0.88:
            main.append("<ul>" + "".join(f"<li>{prose(1, 20, _KEEP)}</li>" for _ in range(int(rng.integers(2, 5)))) + "</ul>")
        elif kind < 0.92:
            main.append(f"<blockquote>{prose(5, 40, _KEEP)}</blockquote>")
        elif kind < 0.96:
            main.append(other(str(rng.choice(["ad", "share", "form", "aside", "notice"]))))
        else:
            main.append(f"<p>{_KEEP}{word()} <a href='/x'>{prose(1, 4)}</a> {prose(3, 20)}</p>")
    body = "".join(main)
    style = rng.random()
    if style < 0.6:
        body = f"<article>{body}</article>" if rng.random() < 0.6 else f'<main><article class="{rng.choice(MAIN_NAMES)}">{body}</article></main>'
    elif style < 0.75:
        body = f"<main>{body}</main>"
    else:
        body = f'<div class="{rng.choice(MAIN_NAMES)}">{body}</div>'
    kinds = list(OTHER_PARTS)
    before = [k for k in ("nav", "header", "notice", "ad") if rng.random() < 0.55]
    after = [k for k in ("share", "comments", "aside", "form", "ad", "footer") if rng.random() < 0.45]
    rng.shuffle(before)
    extra = [str(rng.choice(kinds))] if rng.random() < 0.2 else []
    wrap = ('<div class="wrapper">', "</div>") if rng.random() < 0.3 else ("", "")
    head = f"<head><title>{title}</title><style>p{{}}</style></head>" if rng.random() < 0.9 else ""
    return f"<html>{head}<body>{wrap[0]}{''.join(map(other, before))}{body}{''.join(map(other, after + extra))}{wrap[1]}" + ("</body></html>" if rng.random() < 0.8 else "")


def training_set(pages: int, seed: int):
    rng = np.random.default_rng(seed)
    xs, ys = [], []
    while len(xs) < pages:
        page = scan_page(sample_page(rng))
        if len(page):
            ys.append(np.array([t.startswith(_KEEP) for t in page.texts]))
            page.texts = [t.replace(_KEEP, "") for t in page.texts]
            xs.append(page)
    return xs, ys


_trained: dict[tuple, Labeller] = {}


def train(pages: int = 500, seed: int = 21, hidden: int = 16, epochs: int = 12) -> Labeller:
    key = (pages, seed, hidden, epochs)
    if key not in _trained:
        _trained[key] = Labeller(hidden).fit(*training_set(pages, seed), epochs=epochs)
    return _trained[key]


def extract(pages: DataFrame, html: str = "html", out: str = "text", model: Labeller | None = None) -> DataFrame:
    """Adds the main text; the html is dropped, other columns are kept. No shuffle."""
    spark = pages.sparkSession
    support.ship(spark)
    held = spark.sparkContext.broadcast((model or train()).w)  # a fixed few thousand numbers
    hidden = (model or train()).hidden
    names = [n for n in pages.columns if n not in (html, out)]
    schema = T.StructType([pages.schema[n] for n in names] + [T.StructField(out, T.StringType())])

    def run(batches):
        labeller = Labeller(hidden)
        labeller.w = held.value
        for whole in batches:
            for b in support.sub_batches(whole, html):
                texts = labeller.extract([h or "" for h in b.column(html).to_pylist()])
                yield pa.RecordBatch.from_arrays([*(b.column(n) for n in names), pa.array(texts, pa.string())], names=schema.names)

    return pages.mapInArrow(run, schema)
