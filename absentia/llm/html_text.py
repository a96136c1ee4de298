"""Main text of web pages by a recurrent block labeller.

A page becomes a sequence of leaf blocks: runs of text between block-level tags, with the path of tags
(and class, id and role words) above them.  Each block is read as a vector: hashed path words, a mean of
hashed word vectors, and a few counts.  A bidirectional LSTM in numpy runs over the whole sequence of a page
in both directions and labels every block as main text or not, so a block is judged by its whole document.
The network is trained here on generated pages with known labels, in many layouts; it depends on no corpus.

Kept blocks: character references decoded, white space turned into single spaces, trimmed, joined in page
order by a blank line.  Nothing else is dropped or cut.

Defined cases: null or empty html gives an empty text; pages without markup are one block; unclosed and
stray tags are tolerated, at a cost in proportion to their number; a quote in a tag opens a value only behind an
equals sign; text inside svg and math is text; a tag or quoted value that never ends takes the rest of the page; repeated rows give equal results; an empty table gives no rows.
"""

from __future__ import annotations

import html
import re
import zlib
from collections import Counter
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from .common import NONBLANK, U64, Words, map_rows, strings, table

#: Element names.
BLOCKS = frozenset(
    "address article aside blockquote body button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 head header hgroup hr html iframe legend li main menu nav noscript ol optgroup option p pre search section select summary table tbody td tfoot th thead title tr ul video audio canvas object textarea label xmp plaintext".split()
)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style template noembed noframes".split())
#: Shown as they stand up to their end tag.
VERBATIM = frozenset(["xmp", "plaintext"])
#: Elements in which a slash ends a tag's element at once.
FOREIGN = frozenset(["svg", "math"])
#: An opening tag of the key ends an open element of the values.
ENDS = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",), "body": ("head",)}
#: Where such an ending stops looking.
SCOPE = frozenset("ul ol dl table body article section div main aside nav header footer form blockquote td th".split())
CLOSES_P = BLOCKS - {"button", "label", "select", "option", "optgroup"}

# A quote opens a value only behind "="; elsewhere in a tag it is part of a name.
_VALUE = r"\s*+=\s*+(?:\"([^\"]*+)(?:\"|\Z)|'([^']*+)(?:'|\Z)|([^\s>\"'][^\s>]*+))?+"
_PLAIN = _VALUE.replace("([", "(?:[")
_TOKEN = re.compile(rf"<!--(?:-?>|.*?(?:--!?>|\Z))|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|</(?:>|[^a-zA-Z][^>]*(?:>|\Z))|<(/?)([a-zA-Z][^\s/>]*+)((?:[\s/]++|[^\s/>][^\s/>=]*+(?:{_PLAIN})?+)*+)(?:>|\Z)", re.S)
_ATTR = re.compile(rf"([^\s/>][^\s/>=]*+)(?:{_VALUE})?+")
#: Attributes that say what a block is.
_TELLING = frozenset("class id role hidden itemprop".split())
_NAME = re.compile(r"[a-z]+|[0-9]+")


class Path:
    """An open element: its words, the hashed words of all elements from the root to it, and whether one is a link.

    Only its own words and one vector are held, so a chain of unclosed elements costs its length.
    """

    __slots__ = ("name", "own", "above", "hashed", "linked", "foreign")

    def __init__(self, name: str, own: tuple[str, ...], above: Path | None):
        self.name, self.own, self.above = name, own, above
        self.hashed = _word_vector(own) if above is None else above.hashed + _word_vector(own)
        self.linked = name == "a" or (above is not None and above.linked)
        self.foreign = name in FOREIGN or (above is not None and above.foreign)

    @property
    def words(self) -> tuple[str, ...]:
        return (*(self.above.words if self.above is not None else ()), *self.own)


def blocks(page: str) -> list[tuple[str, Path | None, float]]:
    """(text, innermost open element, share of link characters) of every leaf block with text."""
    out: list[tuple[str, Path | None, float]] = []
    stack: list[Path] = []
    open_: Counter[str] = Counter()
    texts: list[str] = []
    linked = 0

    def close() -> None:
        nonlocal texts, linked
        if texts:
            text = " ".join(html.unescape("".join(texts)).split())
            if text:
                out.append((text, stack[-1] if stack else None, min(1.0, linked / len(text))))
        texts, linked = [], 0

    def pop_to(k: int) -> None:
        for e in stack[k:]:
            open_[e.name] -= 1
        del stack[k:]

    def end_of(names: tuple[str, ...], stops: frozenset[str]) -> None:
        """End the innermost open element of the names, unless one of the stops comes first."""
        if any(open_[n] for n in names):
            for k in range(len(stack) - 1, -1, -1):
                if stack[k].name in names:
                    pop_to(k)
                    return
                if stack[k].name in stops:
                    return

    def verbatim(name: str, at: int) -> tuple[int, int]:
        """Where the element's content ends, and where the page goes on."""
        end = re.compile(rf"</{re.escape(name)}(?=[\s>/])[^>]*(?:>|\Z)", re.I).search(page, at) if name != "plaintext" else None
        return end.span() if end else (n, n)

    at, n = 0, len(page)
    while at < n:
        m = _TOKEN.search(page, at)
        piece = page[at : m.start()] if m else page[at:]
        if piece:
            texts.append(piece)
            if stack and stack[-1].linked:
                linked += len(piece.strip())
        if not m:
            break
        at = m.end()
        if m[2] is None:
            continue
        name = m[2].lower()
        if m[1]:
            if name in BLOCKS:
                close()
            end_of((name,), frozenset() if name in BLOCKS else BLOCKS)
            continue
        at_once = m[3].endswith("/")
        if name in RAW:
            if not (at_once and stack and stack[-1].foreign):
                at = verbatim(name, at)[1]
            continue
        if name in VERBATIM:
            close()
            stop, on = verbatim(name, at)
            shown = " ".join(page[at:stop].split())
            if shown:
                out.append((shown, Path(name, (name,), stack[-1] if stack else None), 0.0))
            at = on
            continue
        if name in VOID:
            if name == "br":
                texts.append(" ")
            elif name == "hr":
                close()
            continue
        if name in BLOCKS:
            close()
            if name in CLOSES_P:
                end_of(("p",), SCOPE)
            if name in ENDS:
                end_of(ENDS[name], SCOPE - {"td", "th"})
        words = [name]
        if m[3]:
            for a in _ATTR.finditer(m[3]):
                if a[1].lower() in _TELLING:
                    words += [f"{a[1].lower()}={w}" for w in _NAME.findall((a[2] or a[3] or a[4] or "on").lower())]
        element = Path(name, tuple(words), stack[-1] if stack else None)
        if not (at_once and element.foreign):
            stack.append(element)
            open_[name] += 1
    close()
    return out


# ---------------------------------------------------------------- block vectors

PATH_DIM, WORD_DIM, WORD_BITS = 48, 12, 14
INPUT = 2 * PATH_DIM + WORD_DIM + 8
_WORD_VECTORS = np.random.default_rng(71).normal(size=(1 << WORD_BITS, WORD_DIM)).astype(np.float32)


@lru_cache(maxsize=50_000)
def _word_vector(words: tuple[str, ...]) -> np.ndarray:
    """Hashed words of an element."""
    v = np.zeros(PATH_DIM, np.float32)
    for w in words:
        plain = w.split("=", 1)[-1]  # a class word and an element name may say the same
        for text in {w, plain}:
            h = zlib.crc32(text.encode())
            v[h % PATH_DIM] += 1.0 if h >> 16 & 1 else -1.0
    return v


def _path_vector(path: Path | None) -> np.ndarray:
    """Hashed words of the whole path, and its last word apart."""
    v = np.zeros(2 * PATH_DIM, np.float32)
    if path is not None:
        v[:PATH_DIM] = path.hashed
        v[PATH_DIM + zlib.crc32(b"last " + path.own[-1].encode()) % PATH_DIM] = 1.0
    return v


def vectors(pages: list[list[tuple[str, Path | None, float]]]) -> list[np.ndarray]:
    """A matrix of block vectors for every page."""
    flat = [b for p in pages for b in p]
    if not flat:
        return [np.zeros((0, INPUT), np.float32) for _ in pages]
    words = Words(pa.array([t for t, _, _ in flat], pa.large_string()), NONBLANK)
    seen = _WORD_VECTORS[(words.hash >> U64(64 - WORD_BITS)).astype(np.int64)]
    counts = words.counts
    total = np.concatenate([np.zeros((1, WORD_DIM), np.float64), np.cumsum(seen, 0, dtype=np.float64)])
    mean = (total[words.first[1:]] - total[words.first[:-1]]) / np.maximum(counts, 1)[:, None]
    size = np.diff(words.offsets)
    dots = np.concatenate([[0], np.cumsum(np.isin(words.raw, np.frombuffer(b".,;:!?", np.uint8)))])
    ends = words.raw[words.offsets[1:] - 1]
    nth = np.concatenate([np.arange(len(p)) / max(len(p) - 1, 1) for p in pages if p])
    extra = np.stack(
        [np.log1p(size) / 6, np.log1p(counts) / 4, [b[2] for b in flat], (dots[words.offsets[1:]] - dots[words.offsets[:-1]]) / np.maximum(counts, 1), np.isin(ends, np.frombuffer(b".!?", np.uint8)), nth, counts == 1, counts > 12], 1
    )
    x = np.concatenate([np.stack([_path_vector(b[1]) for b in flat]), mean, extra], 1).astype(np.float32)
    at = np.cumsum([0, *map(len, pages)])
    return [x[a:b] for a, b in zip(at[:-1], at[1:])]


# ---------------------------------------------------------------- the network

HIDDEN = 20


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(-np.clip(x, -30, 30)))


def _run(x: np.ndarray, mask: np.ndarray, w: np.ndarray, u: np.ndarray, b: np.ndarray, trace: bool = False):
    """LSTM states over time for x (time, rows, input); rows whose mask is 0 keep their state."""
    t_max, n, _ = x.shape
    k = u.shape[0]
    gates_in = x @ w + b
    h, c = np.zeros((n, k), np.float32), np.zeros((n, k), np.float32)
    out, steps = np.zeros((t_max, n, k), np.float32), []
    for t in range(t_max):
        z = gates_in[t] + h @ u
        s = _sigmoid(z[:, : 3 * k])
        i, f, o, g = s[:, :k], s[:, k : 2 * k], s[:, 2 * k :], np.tanh(z[:, 3 * k :])
        m = mask[t][:, None]
        new_c = f * c + i * g
        tc = np.tanh(new_c)
        if trace:
            steps.append((h, c, i, f, o, g, tc, m))
        c = m * new_c + (1 - m) * c
        h = m * (o * tc) + (1 - m) * h
        out[t] = h
    return out, steps


def _back(x, w, u, steps, d_out):
    """Gradients of _run."""
    k = u.shape[0]
    dw, du, db = np.zeros_like(w), np.zeros_like(u), np.zeros(w.shape[1], np.float32)
    dh, dc = np.zeros_like(steps[0][0]), np.zeros_like(steps[0][0])
    for t in range(len(steps) - 1, -1, -1):
        h0, c0, i, f, o, g, tc, m = steps[t]
        dh = dh + d_out[t]
        own_h, own_c = dh * m, dc * m
        d_tc = own_h * o * (1 - tc * tc) + own_c
        dz = np.concatenate([d_tc * g * i * (1 - i), d_tc * c0 * f * (1 - f), own_h * tc * o * (1 - o), d_tc * i * (1 - g * g)], 1)
        dw += x[t].T @ dz
        du += h0.T @ dz
        db += dz.sum(0)
        dh = dh * (1 - m) + dz @ u.T
        dc = dc * (1 - m) + d_tc * f
    return dw, du, db


@dataclass
class BlockLabeller:
    """Weights: forward and backward LSTM, and the output layer over both states and the block itself."""

    p: dict[str, np.ndarray]

    def _padded(self, pages: list[np.ndarray]):
        t_max = max(len(x) for x in pages)
        x = np.zeros((t_max, len(pages), INPUT), np.float32)
        mask = np.zeros((t_max, len(pages)), np.float32)
        for k, rows in enumerate(pages):
            x[: len(rows), k] = rows
            mask[: len(rows), k] = 1.0
        return x, mask

    def logits(self, x: np.ndarray, mask: np.ndarray, trace: bool = False):
        p = self.p
        ahead, s1 = _run(x, mask, p["w1"], p["u1"], p["b1"], trace)
        back, s2 = _run(x[::-1], mask[::-1], p["w2"], p["u2"], p["b2"], trace)
        state = np.concatenate([ahead, back[::-1], x], 2)
        return state @ p["o"] + p["ob"][0], state, s1, s2

    def label(self, pages: list[np.ndarray], room: int = 8_192) -> list[np.ndarray]:
        """Whether each block of each page is main text; pages of like length run together, in at most ``room`` padded places (or one page)."""
        out: list[np.ndarray] = [np.zeros(0, bool) for _ in pages]
        order = [k for k in np.argsort([len(x) for x in pages], kind="stable") if len(pages[k])]
        at = 0
        while at < len(order):
            to = at + 1
            while to < len(order) and (to + 1 - at) * len(pages[order[to]]) <= room:
                to += 1
            own = order[at:to]
            x, mask = self._padded([pages[k] for k in own])
            z = self.logits(x, mask)[0]
            for j, k in enumerate(own):
                out[k] = z[: len(pages[k]), j] > 0
            at = to
        return out


@lru_cache(maxsize=2)
def train_labeller(pages: int = 2_000, epochs: int = 9, rate: float = 6e-3, batch: int = 20, seed: int = 4) -> BlockLabeller:
    rng = np.random.default_rng(seed)
    made = [generated_page(rng) for _ in range(pages)]
    parsed, labels = [], []
    for source, main in made:
        own = blocks(source)
        parsed.append(own)
        labels.append(np.array([t in main for t, _, _ in own], np.float32))
    xs = vectors(parsed)
    k = HIDDEN
    p = {}
    for d in "12":
        p["w" + d] = rng.normal(0, 0.6 / np.sqrt(INPUT), (INPUT, 4 * k))
        p["u" + d] = rng.normal(0, 0.6 / np.sqrt(k), (k, 4 * k))
        p["b" + d] = np.concatenate([np.zeros(k), np.ones(k), np.zeros(2 * k)])
    p["o"], p["ob"] = rng.normal(0, 0.1, 2 * k + INPUT), np.zeros(1)
    p = {n: v.astype(np.float32) for n, v in p.items()}
    model = BlockLabeller(p)
    m1, m2, step = {n: np.zeros_like(v) for n, v in p.items()}, {n: np.zeros_like(v) for n, v in p.items()}, 0
    steps = epochs * max(1, len(xs) // batch)
    for _ in range(epochs):
        for own in np.array_split(rng.permutation(len(xs)), max(1, len(xs) // batch)):
            own = [j for j in own if len(xs[j])]
            x, mask = model._padded([xs[j] for j in own])
            y = np.zeros(mask.shape, np.float32)
            for j, i in enumerate(own):
                y[: len(labels[i]), j] = labels[i]
            z, state, s1, s2 = model.logits(x, mask, trace=True)
            dz = (_sigmoid(z) - y) * mask / mask.sum()
            g = {"o": np.einsum("tnf,tn->f", state, dz), "ob": np.array([dz.sum()])}
            d_state = dz[:, :, None] * p["o"]
            g["w1"], g["u1"], g["b1"] = _back(x, p["w1"], p["u1"], s1, d_state[:, :, :k])
            g["w2"], g["u2"], g["b2"] = _back(x[::-1], p["w2"], p["u2"], s2, d_state[::-1, :, k : 2 * k])
            step += 1
            for n in p:
                m1[n] = 0.9 * m1[n] + 0.1 * g[n]
                m2[n] = 0.999 * m2[n] + 0.001 * g[n] * g[n]
                p[n] = (p[n] - rate * (1.0 if step < steps // 2 else 0.3 if step < steps * 4 // 5 else 0.1) * (m1[n] / (1 - 0.9**step)) / (np.sqrt(m2[n] / (1 - 0.999**step)) + 1e-7)).astype(np.float32)
    return model


# ---------------------------------------------------------------- generated training pages


def generated_page(rng: np.random.Generator) -> tuple[str, set[str]]:
    """A page in a random layout and the texts of its main blocks."""
    pick = lambda seq: seq[int(rng.integers(len(seq)))]
    chance = lambda p: rng.random() < p
    syllable = "an er in on re th es en or ti te al ch de la qu ou ie un se ment tion heit ung ado os ble ly ing ed was ent é ü ción eaux ß ñ".split()
    word = lambda: "".join(pick(syllable) for _ in range(int(rng.integers(1, 4))))
    main: set[str] = set()
    serial = [0]
    style = pick(["plain", "plain", "plain", "terse", "marks", "shout", "list", "repeat"])

    def sentence(lo: int = 3, hi: int = 14) -> str:
        serial[0] += 1  # texts must differ, for their labels go by text
        words = [word() for _ in range(int(rng.integers(lo, hi)))]
        if chance(0.6 if style == "marks" else 0.03):
            words = [w + pick(["###", "$$$", "***", "%%%", "&&&"]) for w in words]
        if chance(0.6 if style == "shout" else 0.03):
            words = [w.upper() + pick(["!!", "!!", ""]) for w in words]
        if chance(0.6 if style == "list" else 0.02):
            words = " | ".join(words).split(" ")
        if chance(0.6 if style == "repeat" else 0.02):
            words = words[:1] * int(rng.integers(1, 30))
        if chance(0.35 if style == "terse" else 0.06):
            return f"{word()}{serial[0]}{pick(['.', '.', ''])}".capitalize()
        return (" ".join(words) + f"{pick(['', ',', ''])} {word()}{serial[0]}" + pick([".", ".", ".", "", "!"])).capitalize()

    prose = lambda: " ".join(sentence(1, 4 if style == "terse" else 14) for _ in range(int(rng.integers(1, 3 if style == "terse" else 6))))
    short = lambda: sentence(1, 4)

    def shown(text: str) -> str:
        main.add(" ".join(text.split()))
        return html.escape(text, quote=False)

    def attr(*names: str) -> str:
        n = pick(names)
        return pick([f' class="{n}"', f' id="{n}"', f' class="{word()} {n}"', f" class='{n}-{word()}'"]) if n else ""

    def links(n: int) -> str:
        return "".join(f'<li><a href="/{word()}">{short()}</a></li>' for _ in range(n))

    def nav() -> str:
        tag = pick(["nav", "nav", "div", "ul"])
        a = attr("menu", "nav", "navbar", "navigation", "breadcrumb", "topnav") if tag != "nav" or chance(0.4) else ""
        body = f"<ul>{links(int(rng.integers(2, 9)))}</ul>" if tag != "ul" else links(int(rng.integers(2, 9)))
        if chance(0.2):
            body = " ".join(f'<a href="#">{short()}</a>' for _ in range(4))
            tag = "div" if tag == "ul" else tag
        return f"<{tag}{a}>{body}</{tag}>"

    def header() -> str:
        return f"<header{attr('', 'header', 'masthead', 'site-header')}>{pick(['<h1>', '<div class=logo>', '<p>', '<h2>'])}{short()}{pick(['</h1>', '</div>', '</p>', '</h2>', ''])}{nav() if chance(0.5) else ''}</header>" if chance(0.6) else f"<div{attr('header', 'banner', 'topbar', 'site-header', 'masthead')}>{pick(['<p>', ''])}{short()}</div>"

    def advert() -> str:
        n = attr("ad", "ads", "advert", "advertisement", "sponsored", "promo", "ad-slot", "banner-ad")
        tag = pick(["div", "div", "aside", "section", "p"])
        return f"<{tag}{n}>{prose() if chance(0.6) else short()}</{tag}>"

    def sidebar() -> str:
        tag = pick(["aside", "div", "section"])
        a = attr("sidebar", "widget", "related", "aside", "popular", "trending") if tag != "aside" or chance(0.5) else ""
        inner = "".join(pick([lambda: f"<h3>{short()}</h3><ul>{links(3)}</ul>", lambda: f"<p>{prose()}</p>", lambda: f"<div>{short()}</div>"])() for _ in range(int(rng.integers(1, 4))))
        return f"<{tag}{a}>{inner}</{tag}>"

    def notice() -> str:
        tag = pick(["div", "section", "dialog", "p"])
        return f"<{tag}{attr('cookie', 'cookies', 'notice', 'consent', 'alert', 'popup', 'modal', 'gdpr', 'newsletter', 'subscribe')}>{pick(['', 'We use cookies. ', 'Accept ', 'Subscribe '])}{prose() if chance(0.5) else short()}{'<button>OK</button>' if chance(0.4) else ''}</{tag}>"

    def form() -> str:
        return f"<form{attr('', 'search', 'login', 'signup', 'contact')}><label>{short()}</label><input name=q>{f'<p>{short()}</p>' if chance(0.3) else ''}<select><option>{word()}<option>{word()}</select><textarea>{short()}</textarea><button>{pick(['Search', 'Send', 'Login'])}</button></form>"

    def comments() -> str:
        tag = pick(["section", "div", "ol", "ul", "aside"])
        item = pick(["div", "li", "p", "article"])
        if tag in ("ol", "ul"):
            item = "li"
        rows = "".join(f"<{item}{attr('', 'comment', 'reply')}>{f'<b>{word()}</b> ' if chance(0.3) else ''}{pick(['<p>', '']) if item != 'p' else ''}{prose()}</{item}>" for _ in range(int(rng.integers(1, 6))))
        return f"<{tag}{attr('comments', 'comment-list', 'discussion', 'responses', 'reader-comments', 'disqus')}>{f'<h3>{short()}</h3>' if chance(0.5) else ''}{rows}</{tag}>"

    def share() -> str:
        return f"<div{attr('share', 'social', 'tags', 'meta', 'byline')}>{pick(['Share: ', 'Tags: ', ''])}{' '.join(f'<a href=#>{word()}</a>' for _ in range(3))}</div>"

    def footer() -> str:
        body = pick([lambda: f"&copy; {word()}.example.com &middot; {short()}", lambda: f"<p>{short()}</p><p>{prose()}</p>", lambda: f"<ul>{links(4)}</ul><p>&copy; {int(rng.integers(1990, 2030))} {short()}</p>"])()
        tag = "footer" if chance(0.75) else "div"
        return f"<{tag}{attr('', 'footer') if tag == 'footer' else attr('footer', 'copyright', 'site-footer', 'colophon')}>{body}</{tag}>"

    def paragraph() -> str:
        return pick(
            [lambda: f"<p>{shown(prose())}</p>"] * 7
            + [
                lambda: f"<p>{shown(short())}</p>",
                lambda: f"<p>{shown(sentence(1, 2))}</p>",
                lambda: f"<p>{shown(sentence(1, 2))}</p>",
                lambda: f"<p><b>{shown(prose())}<br>",
                lambda: f"<p>{shown(prose())}",
                lambda: f"<h{int(rng.integers(2, 5))}>{shown(short())}</h2>",
                lambda: f"<ul>{''.join(f'<li>{shown(sentence())}</li>' for _ in range(3))}</ul>",
                lambda: f"<ol><li>{shown(sentence())}<li>{shown(sentence())}</ol>",
                lambda: f"<blockquote>{shown(prose())}</blockquote>",
                lambda: f"<table><tr><td>{shown(short())}</td><td>{shown(short())}</td></tr></table>",
                lambda: f"<pre>{shown(prose())}</pre>",
                lambda: f"<div>{shown(prose())}</div>",
                lambda: f"<figure><img src=x><figcaption>{shown(short())}</figcaption></figure>",
            ]
        )()

    def article() -> str:
        outer = pick(["article"] * 6 + ["main"] * 2 + ["div"] * 2 + ["section", "none"])
        a = attr("content", "post", "entry", "article", "story", "main", "entry-content", "post-body", "text") if outer in ("div", "section") or chance(0.2) else ""
        parts = [f"<h1>{shown(short() if chance(0.7) else prose())}</h1>"] if chance(0.8) else []
        for _ in range(int(rng.integers(0 if parts and chance(0.1) else 1, pick([4, 10, 25])))):
            parts.append(paragraph())
            if chance(0.06):
                parts.append(pick([advert, share, notice, form, sidebar])())
        if chance(0.08):
            parts.append(comments())
        if chance(0.1):
            parts.append(share())
        body = "".join(parts)
        if outer == "none":
            return body
        if chance(0.2) and outer == "article":
            return f"<main>{f'<{outer}{a}>{body}</{outer}>'}</main>"
        return f"<{outer}{a}>{body}</{outer}>"

    before = [f for f, c in ((header, 0.5), (nav, 0.8), (notice, 0.3), (form, 0.2), (advert, 0.5), (sidebar, 0.2)) if chance(c)]
    after = [f for f, c in ((comments, 0.35), (sidebar, 0.35), (advert, 0.2), (form, 0.15), (notice, 0.2), (footer, 0.85)) if chance(c)]
    if chance(0.25):
        rng.shuffle(before)
    source = "".join(f() for f in before) + article() + "".join(f() for f in after)
    if chance(0.3):
        source = f'<div id="{pick(["page", "wrap", "container", "root", "app"])}">{source}</div>'
    head = f"<!DOCTYPE html><html><head><meta charset=utf-8><title>{short()}</title><style>p{{margin:0}}</style><script>var t=\"</p>\";</script></head><body>"
    return head + f"<!-- ad {int(rng.integers(9))} -->" + source + ("</body></html>" if chance(0.7) else ""), main


# ---------------------------------------------------------------- pages


def main_texts(pages: list[str], model: BlockLabeller) -> list[str]:
    parsed = [blocks(p) for p in pages]
    kept = model.label(vectors(parsed))
    return ["\n\n".join(b[0] for b, ok in zip(own, good) if ok) for own, good in zip(parsed, kept)]


def extract(pages: DataFrame, model: BlockLabeller | None = None, keep: list[str] | None = None, html_col: str = "html") -> DataFrame:
    """Columns ``keep`` of pages (all by default) with text and n_chars."""
    shared = pages.sparkSession.sparkContext.broadcast(model or train_labeller())

    def run(part: pa.RecordBatch) -> dict:
        texts = main_texts(strings(part.column(html_col)), shared.value)
        return {"text": pa.array(texts, pa.string()), "n_chars": np.array([len(t) for t in texts], np.int64)}

    added = [T.StructField("text", T.StringType()), T.StructField("n_chars", T.LongType())]
    return map_rows(pages, run, added, html_col, pages.columns if keep is None else keep, slice_bytes=1 << 20)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"), keep=["page_id", "url"])
