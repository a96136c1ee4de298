"""Secret scans: fixed patterns, and a character convolutional network over every candidate.

The base patterns find assignments to secret-like names, access keys and long hexadecimal runs; they are
always reported.  Every run of key-like characters, or what base spans leave of it, is a candidate from the
least length of a base value (8) on.  A numpy network (character embedding, two convolution widths,
max-pooling over the candidate and over its context, a dense layer) reads each candidate with the characters
around it: a candidate longer than the body in overlapping views, of which the best counts.  It is trained
here on labelled findings: generated secrets, alone or inside longer runs, and harmless look-alikes in
generated contexts, so the model is the same for every input.  A logistic curve calibrates its margins, and the reporting threshold is the
largest one that keeps ``recall`` of the labelled secrets held back from training.

Defined cases: a null text is empty and has no spans; repeated rows are scanned each; an empty table gives
no rows.  Spans are code points, end exclusive.
"""

from __future__ import annotations

import hashlib
import re
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import map_rows, strings, table

#: The base patterns and their least lengths (of group 2 for assign).
ASSIGN = re.compile(r"""(?ai)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]+")
LEAST = {"assign": 8, "access": 16, "hex": 32}
KINDS = ("assign", "access", "hex", "learned")

#: Faster equals of the two patterns whose failing matches cannot hide later ones.
_ACCESS = re.compile(r"AKIA[A-Z0-9]{12,}")
_HEX = re.compile(r"[0-9a-f]{32,}")
_CANDIDATE = re.compile(r"[A-Za-z0-9+/_.=~-]{8,}")

BEFORE, BODY, AFTER, STEP = 20, 44, 6, 11
SPAN = BEFORE + BODY + AFTER


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """Spans of the base patterns by start, then kind."""
    found = [(m.start(), m.end(), 0) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= LEAST["assign"]]
    found += [(m.start(), m.end(), 1) for m in _ACCESS.finditer(text)]
    found += [(m.start(), m.end(), 2) for m in _HEX.finditer(text)]
    return [(a, b, KINDS[k]) for a, b, k in sorted(found, key=lambda x: (x[0], x[2]))]


def candidates(text: str, taken: list[tuple[int, int, str]]) -> list[tuple[int, int]]:
    """Runs of key-like characters outside the base spans (in order), of the least length of a base value or more; both lists are walked once."""
    out, k, reach = [], 0, 0  # reach: where the base spans passed so far end
    for m in _CANDIDATE.finditer(text):
        a, end = m.span()
        while True:
            a = max(a, min(reach, end))
            if k == len(taken) or taken[k][0] >= end:
                break
            if taken[k][0] - a >= LEAST["assign"]:
                out.append((a, taken[k][0]))
            reach = max(reach, taken[k][1])
            k += 1
        if end - a >= LEAST["assign"]:
            out.append((a, end))
    return out


def views(a: int, b: int) -> list[tuple[int, int]]:
    """Overlapping pieces of a candidate, none longer than the body, that cover all of it."""
    return [(at, at + BODY) for at in range(a, b - BODY, STEP)] + [(max(a, b - BODY), b)]


# ---------------------------------------------------------------- the network

_CODES = np.full(128, 1, np.uint8)
for _k in range(32, 127):
    _CODES[_k] = _k - 29
N_CODES = 100


def windows(text: str, spans: list[tuple[int, int]]) -> np.ndarray:
    """Character codes of each view and its context; 0 is padding, 2 a character beyond ASCII."""
    chars = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    codes = np.zeros(len(chars) + BEFORE + SPAN, np.uint8)
    codes[BEFORE : BEFORE + len(chars)] = np.where(chars < 128, _CODES[np.minimum(chars, 127)], 2)
    a, b = np.array(spans, np.int64).reshape(-1, 2).T
    out = np.zeros((len(a), SPAN), np.uint8)
    out[:, : BEFORE + BODY] = codes[a[:, None] + np.arange(BEFORE + BODY)] * (np.arange(-BEFORE, BODY) < (b - a)[:, None])
    out[:, BEFORE + BODY :] = codes[BEFORE + b[:, None] + np.arange(AFTER)]
    return out


@dataclass
class SecretModel:
    weights: dict[str, np.ndarray]
    slope: float
    shift: float
    threshold: float

    def margins(self, x: np.ndarray) -> np.ndarray:
        """The network's outputs, 256 views of like length at a time.

        Pooling takes the largest of all places, so of the padding behind a short body only ``PAD`` columns are kept:
        these give every place that more padding could.
        """
        out, size = np.zeros(len(x)), np.count_nonzero(x[:, BEFORE : BEFORE + BODY], axis=1)
        tables = {k: self._tables(k) for k in WIDTHS} if len(x) else {}
        low = -1
        for cap in CAPS:
            rows, low = np.flatnonzero((size > low) & (size <= cap)), cap
            width = min(cap + PAD, BODY)
            for i in range(0, len(rows), 256):
                part = x[rows[i : i + 256]]
                out[rows[i : i + 256]] = self._margins(np.concatenate([part[:, : BEFORE + width], part[:, BEFORE + BODY :]], 1), width, tables)
        return out

    def _tables(self, k: int) -> list[np.ndarray]:
        """What one or two neighbouring characters add to a convolution, by their codes."""
        w = self.weights
        one = [w["e"] @ c for c in w[f"c{k}"].reshape(k, EMBED, FILTERS)]
        one[0] = one[0] + w[f"d{k}"]
        pairs = [(one[j][:, None] + one[j + 1][None]).reshape(-1, FILTERS) for j in range(0, k - 1, 2)]
        return pairs + one[k - 1 :] * (k % 2)

    def _margins(self, x: np.ndarray, body: int, tables: dict[int, list[np.ndarray]]) -> np.ndarray:
        w, pooled = self.weights, []
        two = x[:, :-1].astype(np.intp) * N_CODES + x[:, 1:]
        for k in WIDTHS:
            n = x.shape[1] - k + 1
            act = tables[k][0].take(two[:, :n], axis=0)
            for j in range(2, k, 2):
                act += tables[k][j // 2].take(two[:, j : j + n] if j < k - 1 else x[:, j : j + n], axis=0)
            cut = BEFORE - k + 1
            pooled += [np.maximum(act[:, cut:].max(1), 0), np.maximum(act[:, :cut].max(1), 0)]
        hidden = np.maximum(np.concatenate([*pooled, _summary(x, body)], 1) @ w["h"] + w["g"], 0)
        return hidden @ w["o"] + w["b"][0]

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1.0 / (1.0 + np.exp(-np.clip(self.slope * self.margins(x) + self.shift, -40, 40)))


WIDTHS, FILTERS, EMBED, HIDDEN = (3, 5), 16, 8, 16
PAD, CAPS = max(WIDTHS), (10, 14, 20, 28, BODY)


def _start(rng: np.random.Generator) -> dict[str, np.ndarray]:
    w = {"e": rng.normal(0, 0.3, (N_CODES, EMBED))}
    for k in WIDTHS:
        w[f"c{k}"], w[f"d{k}"] = rng.normal(0, np.sqrt(2 / (k * EMBED)), (k * EMBED, FILTERS)), np.zeros(FILTERS)
    size = 2 * FILTERS * len(WIDTHS) + 6
    w["h"], w["g"] = rng.normal(0, np.sqrt(2 / size), (size, HIDDEN)), np.zeros(HIDDEN)
    w["o"], w["b"] = rng.normal(0, 0.3, HIDDEN), np.zeros(1)
    return {k: v.astype(np.float32) for k, v in w.items()}


def _summary(x: np.ndarray, width: int = BODY) -> np.ndarray:
    """What pooling can't see: the body's mix of character kinds and how varied it is."""
    body = x[:, BEFORE : BEFORE + width].astype(np.int16)
    n = np.maximum((body > 0).sum(1), 1)
    char = body + 29
    digit, upper, lower = (char >= 48) & (char <= 57), (char >= 65) & (char <= 90), (char >= 97) & (char <= 122)
    kinds = digit * 1 + upper * 2 + lower * 3
    turns = ((kinds[:, 1:] != kinds[:, :-1]) & (body[:, 1:] > 0)).sum(1)
    ordered = np.sort(body, 1)
    distinct = ((ordered[:, 1:] != ordered[:, :-1]) & (ordered[:, 1:] > 0)).sum(1)
    return np.stack([digit.sum(1) / n, upper.sum(1) / n, lower.sum(1) / n, turns / n, distinct / n, n / BODY], 1).astype(np.float32)


def _forward(w: dict[str, np.ndarray], x: np.ndarray):
    emb = w["e"][x]
    pooled, kept = [], []
    for k in WIDTHS:
        cols = np.lib.stride_tricks.sliding_window_view(emb, k, axis=1).transpose(0, 1, 3, 2).reshape(len(x), SPAN - k + 1, k * EMBED)
        act = np.maximum(cols @ w[f"c{k}"] + w[f"d{k}"], 0)
        cut = BEFORE - k + 1
        for part, base in ((act[:, cut:], cut), (act[:, :cut], 0)):
            at = part.argmax(1)
            pooled.append(np.take_along_axis(part, at[:, None], 1)[:, 0])
            kept.append((k, cols, at + base))
    flat = np.concatenate([*pooled, _summary(x)], 1)
    hidden = np.maximum(flat @ w["h"] + w["g"], 0)
    return hidden @ w["o"] + w["b"][0], flat, hidden, kept


def _gradients(w, x, y):
    z, flat, hidden, kept = _forward(w, x)
    p = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
    dz = ((p - y) / len(y)).astype(np.float32)
    g = {"o": hidden.T @ dz, "b": np.array([dz.sum()], np.float32)}
    dh = np.outer(dz, w["o"]) * (hidden > 0)
    g["h"], g["g"] = flat.T @ dh, dh.sum(0)
    df = dh @ w["h"].T
    g["e"] = np.zeros_like(w["e"])
    rows = np.arange(len(x))[:, None]
    for k in WIDTHS:
        g[f"c{k}"], g[f"d{k}"] = np.zeros_like(w[f"c{k}"]), np.zeros_like(w[f"d{k}"])
    for j, (k, cols, at) in enumerate(kept):
        d = df[:, j * FILTERS : (j + 1) * FILTERS] * (flat[:, j * FILTERS : (j + 1) * FILTERS] > 0)
        seen = cols[rows, at]  # n x filters x (k * embed)
        g[f"c{k}"] += np.einsum("nf,nfc->cf", d, seen)
        g[f"d{k}"] += d.sum(0)
        back = (d[:, :, None] * w[f"c{k}"].T[None]).reshape(len(x), FILTERS, k, EMBED)
        codes = x[rows[:, :, None], at[:, :, None] + np.arange(k)]
        np.add.at(g["e"], codes.ravel(), back.reshape(-1, EMBED))
    return g


# ---------------------------------------------------------------- labelled findings

_ALNUM = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"


def labelled_findings(n: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """A view each of generated secrets (1), the one that shows most of it, and of harmless look-alikes (0), in generated contexts."""
    rng = np.random.default_rng(seed)
    pick = lambda seq: seq[int(rng.integers(len(seq)))]
    chars = lambda alphabet, k: "".join(alphabet[i] for i in rng.integers(len(alphabet), size=k))
    vowels, ends = "a e i o u ei ou ie au ea".split(), "n r s t nd st nt sch cht ch tz pf ng ld mp ss l k".split()
    starts = [*"b c d f g h k l m n p r s t v w z".split(), "sch", "th", "st", "wh", "tr", "pf", "qu", "gr", "br"]
    syllable = lambda: pick(starts) * (rng.random() < 0.8) + pick(vowels) + pick(ends) * (rng.random() < 0.6)
    word = lambda: "".join(syllable() for _ in range(int(rng.integers(1, 5))))

    def short() -> str:
        """A key of fewer than 20 characters, with letters and digits."""
        k, alphabet = int(rng.integers(8, 20)), pick([_ALNUM, _ALNUM, _ALNUM + "+/", _ALNUM + "-_", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"])
        while True:
            out = chars(alphabet, k)
            if sum(c.isdigit() for c in out) >= 2 and sum(c.isalpha() for c in out) >= 3:
                return out

    def secret() -> str:
        k = int(rng.integers(20, 64))
        body = chars(_ALNUM, k)
        return pick(
            [
                lambda: body,
                lambda: chars(_ALNUM + "+/", k) + pick(["", "=", "=="]),
                lambda: chars(_ALNUM + "-_", k),
                lambda: pick(["ghp_", "sk_live_", "sk-", "xoxb-", "glpat-", "pk_test_", "npm_", "SG."]) + body,
                lambda: chars("0123456789ABCDEF", pick([32, 40, 64])),
                lambda: chars("0123456789abcdef", int(rng.integers(20, 32))),
                lambda: "eyJ" + chars(_ALNUM, 20) + "." + chars(_ALNUM, 24) + "." + chars(_ALNUM + "-_", 22),
                lambda: chars("ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", k),
            ]
        )()

    def harmless() -> str:
        words = [word() for _ in range(int(rng.integers(3, 9)))]
        case = pick([str.lower, str.upper, str.title])
        out = pick(
            [
                lambda: case("".join(words)),
                lambda: "".join(words),
                lambda: "".join(words) + pick([".", ".", "/", "-"]),
                lambda: pick(["-", "_", ".", "/"]).join(map(case, words)),
                lambda: "http/" + "/".join(words) + f"/{int(rng.integers(9999))}",
                lambda: pick("-=_.~+/") * int(rng.integers(18, 60)),
                lambda: pick([word(), word() + "."]) * int(rng.integers(4, 9)),
                lambda: chars("0123456789", int(rng.integers(18, 30))),
                lambda: ".".join(str(int(x)) for x in rng.integers(0, 99999, size=5)),
                lambda: f"{word()}.{int(rng.integers(99))}.{word()}.example.{pick(['com', 'org', 'net'])}",
                lambda: f"20{int(rng.integers(10, 30))}-0{int(rng.integers(1, 9))}-1{int(rng.integers(9))}_{word()}-{word()}-{word()}",
                lambda: "".join(w.title() for w in words) + str(int(rng.integers(99))),
            ]
        )()
        return out + word() * (len(out) < 18) + word() * (len(out) < 12) + "andthe" * (len(out) < 14)

    def brief() -> str:
        """A harmless run of 8 characters or more, mostly fewer than 18."""
        digits = lambda *sizes: [chars("0123456789", z) for z in sizes]
        pieces = "the tion ing ly ed er re on an and ou ment mente ado idad queue que ble ness ung keit lich heit ein ver ja lla rr zca eau".split()
        natural = lambda: "".join(pick(pieces) if rng.random() < 0.7 else syllable() for _ in range(int(rng.integers(2, 6))))
        while True:
            w, case = pick([word, natural])(), pick([str.lower, str.upper, str.title])
            out = pick(
                [
                    lambda: case(w) + pick(["", "", ".", "-"]),
                    lambda: natural().upper() + pick(["", "", "."]),
                    lambda: case(w + natural()) + pick(["", ".", "..."]),
                    lambda: pick(["-", "_", ".", "/", "="]).join([case(w), case(word())]),
                    lambda: pick(["SS", "Ab", "un"]) + w,
                    lambda: w.title() + word().title(),
                    lambda: case(w) + pick(["", ".", "-", "_"]) + digits(int(rng.integers(1, 5)))[0],
                    lambda: digits(int(rng.integers(8, 18)))[0],
                    lambda: "-".join(digits(*pick([(3, 4), (4, 2, 2), (2, 2, 4), (3, 3, 4), (5, 4)]))),
                    lambda: ".".join(str(int(x)) for x in rng.integers(0, 256, size=4)),
                    lambda: f"{w}{int(rng.integers(10))}.example.{pick(['com', 'org', 'net'])}",
                    lambda: f"{w}.{pick(['txt', 'pdf', 'html', 'py', 'mp3', 'jpg'])}",
                    lambda: f"20{int(rng.integers(10, 30))}-0{int(rng.integers(1, 9))}-{int(rng.integers(10, 31))}T1{int(rng.integers(9))}",
                    lambda: pick("-=_.~+/") * int(rng.integers(8, 18)),
                ]
            )()
            if len(out) >= 8:
                return out

    rows, y = [], []
    for k in range(n):
        good = k % 2 == 0
        kind, first, last = rng.random(), "", ""
        body = (short() if kind < 0.3 else secret()) if good else (brief() if kind < 0.5 else harmless())
        if good and rng.random() < 0.25:  # a key inside a longer run
            first, last = (harmless() + pick("/./=_-") if rng.random() < 0.8 else ""), (pick("/./=_-") + harmless() if rng.random() < 0.8 else "")
        elif not good and rng.random() < 0.2:
            body += pick("/./=_-") + harmless()
        if rng.random() < 0.5:
            lead = f"{pick(['key', 'auth', 'bearer', 'credential', 'private', 'access', 'db_pass', 'signature', 'session', 'id', 'see', 'file', 'url', 'name', 'ref'])}{pick([': ', '=', ' = ', ' ', '=\"'])}"
        else:
            lead = " ".join(word() for _ in range(4)) + pick([" ", ". ", ", ", "\n"])
        tail = pick([" ", "\n", '"', ". "]) + word()
        text = lead + first + body + last + tail
        own = views(len(lead), len(text) - len(tail))
        a, b = len(lead + first), len(lead + first + body)
        shown = [min(y, b) - max(x, a) for x, y in own]
        rows.append(windows(text, [pick([v for v, m in zip(own, shown) if m == max(shown)] if good else own)]))
        y.append(good)
    return np.concatenate(rows), np.array(y, np.float32)


@lru_cache(maxsize=4)
def train_secret_model(findings: int = 8_000, epochs: int = 20, recall: float = 0.99, batch: int = 64, rate: float = 3e-3, seed: int = 11) -> SecretModel:
    """Train on three quarters of the findings; calibrate and set the threshold on the rest."""
    from .quality import _platt

    x, y = labelled_findings(findings, seed)
    rng = np.random.default_rng(seed)
    order = rng.permutation(len(y))
    train, held = order[: len(y) * 3 // 4], order[len(y) * 3 // 4 :]
    w = _start(rng)
    m1, m2, t = {k: np.zeros_like(v) for k, v in w.items()}, {k: np.zeros_like(v) for k, v in w.items()}, 0
    for _ in range(epochs):
        for part in np.array_split(rng.permutation(train), max(1, len(train) // batch)):
            t += 1
            for k, g in _gradients(w, x[part], y[part]).items():
                m1[k] = 0.9 * m1[k] + 0.1 * g
                m2[k] = 0.999 * m2[k] + 0.001 * g * g
                w[k] = w[k] - rate * (m1[k] / (1 - 0.9**t)) / (np.sqrt(m2[k] / (1 - 0.999**t)) + 1e-7)
    margin = _forward(w, x[held])[0].astype(np.float64)
    slope, shift = _platt(margin, y[held])
    model = SecretModel(w, slope, shift, 0.5)
    scores = np.sort(model.score(x[held])[y[held] == 1])
    model.threshold = float(scores[int(np.floor((1 - recall) * len(scores)))])
    return model


def find(text: str, base: list[tuple[int, int, str]], wide: list[tuple[int, int]], good: np.ndarray) -> list[tuple[int, int, str]]:
    """Base spans and the accepted candidates by start, then kind."""
    return sorted([*base, *((a, b, "learned") for (a, b), ok in zip(wide, good) if ok)], key=lambda s: (s[0], KINDS.index(s[2])))


def scan_texts(texts: list[str], model: SecretModel) -> tuple[list[list[tuple[int, int, str]]], list[list[tuple[int, int, str]]]]:
    """(base spans, all spans) of every text; a candidate scores as its best view."""
    base = [base_spans(t) for t in texts]
    wide = [candidates(t, b) for t, b in zip(texts, base)]
    found, held, n = [], [], 0

    def score() -> None:
        x, first = np.concatenate([v for v, _ in held]), np.cumsum([0, *(k for _, own in held for k in own)])[:-1]
        found.append(np.maximum.reduceat(model.score(x), first) >= model.threshold)
        held.clear()

    for t, c in zip(texts, wide):
        for at in range(0, len(c), 4096):
            own = [views(a, b) for a, b in c[at : at + 4096]]
            held.append((windows(t, [v for o in own for v in o]), [len(o) for o in own]))
            n += len(held[-1][0])
            if n >= 8192:
                score()
                n = 0
    if held:
        score()
    good = np.concatenate(found) if found else np.zeros(0, bool)
    at, every = 0, []
    for t, b, c in zip(texts, base, wide):
        every.append(find(t, b, c, good[at : at + len(c)]))
        at += len(c)
    return base, every


def joined(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in spans)


def scan(docs: DataFrame, model: SecretModel | None = None, keep: list[str] | None = None, text_col: str = "text") -> DataFrame:
    """Columns ``keep`` of docs (all by default) with n_assign, n_access, n_hex, base_sha256, spans and n_spans."""
    shared = docs.sparkSession.sparkContext.broadcast(model or train_secret_model())

    def run(part: pa.RecordBatch) -> dict:
        base, every = scan_texts(strings(part.column(text_col)), shared.value)
        counts = {f"n_{kind}": np.array([sum(k == kind for *_, k in b) for b in base], np.int64) for kind in KINDS[:3]}
        return counts | {"base_sha256": pa.array([hashlib.sha256(joined(b).encode()).hexdigest() for b in base], pa.string()), "spans": pa.array([joined(s) for s in every], pa.string()), "n_spans": np.array([len(s) for s in every], np.int64)}

    added = [T.StructField(n, T.StringType() if n in ("base_sha256", "spans") else T.LongType()) for n in ("n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_spans")]
    return map_rows(docs, run, added, text_col, docs.columns if keep is None else keep)


def redact(docs: DataFrame, model: SecretModel | None = None, text_col: str = "text", mark: str = "[SECRET]", length_col: str | None = "n_chars") -> DataFrame:
    """docs with every span found replaced by ``mark`` (overlapping spans by one); a length column follows the new text.  A null text stays null."""
    shared = docs.sparkSession.sparkContext.broadcast(model or train_secret_model())

    def run(part: pa.RecordBatch) -> dict:
        texts = part.column(text_col).to_pylist()
        _, every = scan_texts(["" if t is None else t for t in texts], shared.value)
        out = []
        for t, spans in zip(texts, every):
            if spans:
                pieces, at = [], 0
                for a, b, _ in spans:
                    if a >= at:
                        pieces += [t[at:a], mark]
                    at = max(at, b)
                t = "".join([*pieces, t[at:]])
            out.append(t)
        return {text_col: pa.array(out, pa.string())}

    order = docs.columns
    out = map_rows(docs, run, [docs.schema[text_col]], text_col, order)
    if length_col in order:
        out = out.withColumn(length_col, F.coalesce(F.char_length(F.col(text_col)), F.col(length_col)).cast(docs.schema[length_col].dataType))
    return out.select(*[F.col(f"`{c}`") for c in order])


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(table(spark, sf_dir, "documents"), keep=["doc_id"])
