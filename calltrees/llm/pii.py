"""Personal data: base patterns, and gradient-boosted trees over candidates of high-recall generators.

The base patterns (email, ip, card, phone) are kept as they match.  Generators then propose spans that may overlap: written-out
addresses, runs of digits, long mixed tokens, account numbers, IPv6 addresses.  Boosted trees score each candidate by its format
and its context; a span is taken if its probability, calibrated on examples that the trees didn't see, reaches its generator's threshold.
Among overlapping candidates the likeliest wins, and none may overlap a base span.

The trees are trained here, on examples made by a seeded rule (``examples``), since no given table marks personal data.

Rows: a null text is empty; repeated rows come back as often as given; extra columns are ignored by ``detect`` and kept by ``redact``; offsets are code points.
"""

from __future__ import annotations

import functools
import ipaddress
import math
import random
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lean

BASE = ("email", "ip", "card", "phone")
EXTRA = ("address", "number", "secret", "account", "ipv6")

# fixed values: the patterns of the base kinds
EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")

_DIGIT = re.compile("[0-9]")
# no upper bounds: what is cut off would stay in the text; every pattern starts where its run of characters does, so none is tried inside a run
_GENERATORS = {
    "address": re.compile(r"(?i)(?<![a-z0-9._+-])[a-z0-9._+-]{2,}+\s?(?:\(at\)|\[at\]|\sat\s)\s?[a-z0-9-]{2,}+(?:\s?(?:\(dot\)|\[dot\]|\sdot\s)\s?[a-z0-9-]{2,}+|\.[a-z0-9-]{2,}+)+"),
    "number": re.compile(r"(?<![\w.+])[(]?[0-9](?:[ ().\-/]{0,2}[0-9]){5,}"),
    "secret": re.compile(r"(?<![A-Za-z0-9_+/-])(?=[A-Za-z_+/-]*[0-9])[A-Za-z0-9_+/-]{14,}"),
    "account": re.compile(r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])"),
    "ipv6": re.compile(r"(?<![\w:.])(?=[0-9A-Fa-f:]*::|(?:[0-9A-Fa-f]{1,4}:){4})[0-9A-Fa-f:]{2,}+(?:(?<=:)[0-9]{1,3}(?:\.[0-9]{1,3}){3}|(?<=:[0-9])(?:\.[0-9]{1,3}){3}|(?<=:[0-9]{2})(?:\.[0-9]{1,3}){3}|(?<=:[0-9]{3})(?:\.[0-9]{1,3}){3})?(?![\w:])"),
}
_WRITTEN = re.compile(r"(?i)\(at\)|\[at\]|\sat\s")
_HINTS = (
    re.compile(r"(?i)call|phone|tel|mobile|fax|whatsapp|number is"),
    re.compile(r"(?i)ssn|social|passport|national|tax id|birth"),
    re.compile(r"(?i)card|iban|account|acct|bank|visa"),
    re.compile(r"(?i)pass(?:word|wd)?\s*[=:]|token|secret|key|auth"),
    re.compile(r"(?i)version|isbn|order|invoice|page|http|release|commit|sha|chapter|figure|\bv\.?$"),
    re.compile(r"(?i)mail|contact|write to|reach"),
)
CONTEXT = 28


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = d * 2 - 9 if d > 4 else d * 2
        total += d
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) by kind, then start."""
    out: list[tuple[str, int, int]] = []
    if "@" in text:
        out += [("email", m.start(), m.end()) for m in EMAIL.finditer(text)]
    if not _DIGIT.search(text):
        return out
    if text.count(".") > 2:
        out += [("ip", m.start(), m.end()) for m in IP.finditer(text) if all(int(p[-4:]) <= 255 and len(p.lstrip("0")) < 4 for p in m[0].split("."))]
    for m in CARD.finditer(text):
        if m.end() - m.start() >= 13 and 13 <= len(d := _digits(m[0])) <= 19 and luhn(d):
            out.append(("card", m.start(), m.end()))
    if "+" in text:
        out += [("phone", m.start(), m.end()) for m in PHONE.finditer(text) if 9 <= len(_digits(m[0])) <= 15]
    return out


def candidates(text: str) -> list[tuple[str, int, int]]:
    """What the generators propose, overlaps included."""
    kinds = []
    if _WRITTEN.search(text):
        kinds.append("address")
    if _DIGIT.search(text):
        kinds += ["number", "secret", "account"]
    if "::" in text or text.count(":") > 3:
        kinds.append("ipv6")
    return [(k, m.start(), m.end()) for k in kinds for m in _GENERATORS[k].finditer(text)]


def _is_ipv6(s: str) -> bool:
    try:
        return ":" in s and isinstance(ipaddress.ip_address(s), ipaddress.IPv6Address)
    except ValueError:
        return False


def features(text: str, span: tuple[str, int, int]) -> list[float]:
    """Format and context of a candidate."""
    kind, a, b = span
    s, before, after = text[a:b], text[max(0, a - CONTEXT) : a], text[b : b + 8]
    digits, groups = _digits(s), re.findall("[0-9]+", s)
    letters = sum(c.isalpha() for c in s)
    sizes = [len(g) for g in groups] or [0]
    entropy = -sum(n / len(s) * math.log2(n / len(s)) for n in Counter(s).values())
    row = [float(kind == k) for k in EXTRA]
    row += [len(s), len(digits), letters, sum(c.isupper() for c in s), len(groups), max(sizes), min(sizes), sizes[0], sizes[-1]]
    row += [s.count("-"), s.count(" "), s.count("."), s.count("/"), s.count("("), float(luhn(digits)) if digits else 0.0, entropy, len(set(re.findall("[a-z]", s)) - set("abcdef"))]
    row += [float(bool(h.search(before))) for h in _HINTS]
    row += [float(_is_ipv6(s)), float("(" in s or "[" in s)]
    row += [float(before[-1:] in ("=", '"', "'", ":")), float(before[-1:].isalnum()), float(after[:1].isalnum()), float(bool(re.match(r"(?:19|20)[0-9]{2}[-/.]?[01][0-9]", s)))]
    return [float(x) for x in row]


class Boosted:
    """Logistic boosting of small trees over binned features."""

    def __init__(self, rounds: int = 40, depth: int = 3, rate: float = 0.3, ridge: float = 1.0):
        self.rounds, self.depth, self.rate, self.ridge = rounds, depth, rate, ridge
        self.trees: list[list[tuple[int, float, float]]] = []
        self.base, self.slope, self.offset = 0.0, 1.0, 0.0

    def fit(self, x: np.ndarray, y: np.ndarray) -> Boosted:
        self.base = float(np.log((y.sum() + 1) / (len(y) - y.sum() + 1)))
        f = np.full(len(y), self.base)
        cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, 17)[1:-1])) for j in range(x.shape[1])]
        for _ in range(self.rounds):
            p = 1 / (1 + np.exp(-f))
            tree: list[tuple[int, float, float]] = [(-1, 0.0, 0.0)] * (2 ** (self.depth + 1) - 1)
            self._grow(tree, 0, np.arange(len(y)), x, y - p, p * (1 - p), cuts, 0)
            self.trees.append(tree)
            f += self._walk(tree, x)
        return self

    def _grow(self, tree, at, rows, x, g, h, cuts, depth) -> None:
        gs, hs = g[rows].sum(), h[rows].sum()
        best, where = 1e-3, None
        if depth < self.depth:
            for j, cut in enumerate(cuts):
                for c in cut:
                    left = x[rows, j] <= c
                    gl, hl = g[rows][left].sum(), h[rows][left].sum()
                    gain = gl**2 / (hl + self.ridge) + (gs - gl) ** 2 / (hs - hl + self.ridge) - gs**2 / (hs + self.ridge)
                    if gain > best:
                        best, where = gain, (j, float(c), left)
        if where is None:
            tree[at] = (-1, 0.0, float(self.rate * gs / (hs + self.ridge)))
            return
        j, c, left = where
        tree[at] = (j, c, 0.0)
        self._grow(tree, 2 * at + 1, rows[left], x, g, h, cuts, depth + 1)
        self._grow(tree, 2 * at + 2, rows[~left], x, g, h, cuts, depth + 1)

    def _walk(self, tree, x: np.ndarray) -> np.ndarray:
        at = np.zeros(len(x), np.int64)
        feature = np.array([t[0] for t in tree])
        cut, leaf = np.array([t[1] for t in tree]), np.array([t[2] for t in tree])
        for _ in range(self.depth):
            inner = feature[at] >= 0
            right = x[np.arange(len(x)), np.maximum(feature[at], 0)] > cut[at]
            at = np.where(inner, 2 * at + 1 + right, at)
        return leaf[at]

    def raw(self, x: np.ndarray) -> np.ndarray:
        return self.base + sum((self._walk(t, x) for t in self.trees), np.zeros(len(x)))

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * self.raw(x) + self.offset, -40, 40)))


def made_texts(seed: int) -> Iterator[tuple[str, int, int, int]]:
    """(text, start, end, label) of values made by rule, without end: written-out addresses, national phone numbers, account and identity numbers and secrets, against
    dates, versions, amounts, order numbers and plain tokens, among words that hint at either or at nothing."""
    r = random.Random(seed)
    num = lambda k: "".join(r.choice("0123456789") for _ in range(k))
    word = lambda lo=3, hi=9: "".join(r.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(r.randint(lo, hi)))
    some = lambda k, of: "".join(r.choice(of) for _ in range(k))
    hexa, upper = "0123456789abcdef", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
    at, dot = (lambda: r.choice([" (at) ", " [at] ", " at ", "(at)"])), (lambda: r.choice([" (dot) ", " dot ", "[dot]"]))
    private = [
        (["mail ", "contact ", "", "write to "], lambda: f"{word()}.{word()}{at()}{word()}{dot()}com"),
        (["call ", "phone: ", "tel ", "", ""], lambda: f"({num(3)}) {num(3)}-{num(4)}"),
        (["call ", "mobile ", "", ""], lambda: f"{num(3)}-{num(3)}-{num(4)}"),
        (["ssn ", "social security ", ""], lambda: f"{num(3)}-{num(2)}-{num(4)}"),
        (["card ", "visa ", ""], lambda: f"4{num(3)}-{num(4)}-{num(4)}-{num(4)}"),
        (["iban ", "account ", ""], lambda: f"{some(2, upper[:26])}{num(2)} {num(4)} {num(4)} {num(4)} {num(4)}"),
        (["password=", "pass: ", "password="], lambda: some(r.randint(14, 24), hexa)),
        (['token = "', "secret ", "key: "], lambda: some(r.choice([32, 40]), hexa)),
        (["", "key ", "at "], lambda: "AKIA" + some(15, upper) + r.choice("234567")),
        (["", "host "], lambda: ":".join(some(4, hexa) for _ in range(8))),
        (["", "host ", "address ", "from "], lambda: f"{r.choice(['2001', 'fe80', 'fd' + num(2), '2a0' + num(1)])}:{some(r.randint(1, 4), hexa)}::{some(r.randint(1, 4), hexa)}"),
        (["", "from ", "peer "], lambda: f"fe80::{some(r.randint(1, 4), hexa)}:{some(4, hexa)}"),
        (["mail ", "write to ", "reach me: "], lambda: f"{word()}.{word()} at {word()}.{r.choice(['com', 'org', 'net', 'de'])}"),
    ]
    plain = [
        (["on ", "since ", ""], lambda: f"{r.randint(1900, 2099)}-{r.randint(1, 12):02d}-{r.randint(1, 28):02d}"),
        (["version ", "release ", "v"], lambda: f"{num(1)}.{num(2)}.{num(3)}.{num(3)}"),
        (["order ", "invoice ", "isbn "], lambda: f"{r.randint(1, 9)}{num(r.randint(6, 12))}"),
        (["isbn ", ""], lambda: f"978-{num(1)}-{num(4)}-{num(4)}-{num(1)}"),
        (["about ", "", "cost "], lambda: f"{r.randint(1, 9)} {num(3)} {num(3)}.{num(2)}"),
        (["page ", "", "figure "], lambda: f"{num(4)}/{num(3)}"),
        (["", "the "], lambda: f"{word(5, 9)}-{word(5, 9)}-{num(1)}"),
        (["commit ", "sha "], lambda: some(40, hexa)),
        (["http path/", ""], lambda: f"{word(6, 9)}_{word(6, 9)}{num(2)}"),
        (["", "id "], lambda: num(r.randint(6, 9))),
        (["look ", "shop ", "", "the sale "], lambda: f"{word()} at {word()}.{r.choice(['com', 'org', 'net', 'de'])}"),
        (["at ", "from ", ""], lambda: f"{num(2)}:{num(2)}:{num(2)}:{num(2)}:{num(2)}"),
        (["", "call "], lambda: f"{r.choice(['a', 'b', 'fa', 'dec'])}::{r.choice(['add', 'be', 'c'])}"),
    ]
    while True:
        label = r.randint(0, 1)
        hints, make = r.choice(private if label else plain)
        lead = " ".join(word(2, 8) for _ in range(r.randint(1, 5))) + " " + r.choice(hints)
        value = make()
        text = lead + value + r.choice([" ", ". ", ", ", '" ']) + " ".join(word(2, 8) for _ in range(3))
        yield text, len(lead), len(lead) + len(value), label


def examples(n: int = 2400, seed: int = 5) -> list[tuple[str, tuple[str, int, int], int]]:
    """(text, candidate, label) of what the generators propose for such values."""
    out: list = []
    for text, a, b, label in made_texts(seed):
        if len(out) >= n:
            break
        taken = base_spans(text)
        for c in candidates(text):
            if c[1] < b and a < c[2] and not any(s < c[2] and c[1] < e for _, s, e in taken):
                out.append((text, c, label if c[1] <= a + 1 and c[2] >= b - 1 else 0))
    return out


@functools.cache
def model() -> tuple[Boosted, dict[str, float]]:
    """The trees and each generator's threshold: the least probability above which nineteen of twenty unseen examples are private."""
    made = examples()
    x, y = np.array([features(t, c) for t, c, _ in made]), np.array([label for *_, label in made], float)
    half = np.arange(len(y)) % 3 > 0
    trees = Boosted().fit(x[half], y[half])
    from .toxicity import _logistic

    trees.slope, trees.offset = _logistic(trees.raw(x[~half]), y[~half])
    p, y_held = trees.probability(x[~half]), y[~half]
    kinds = np.array([c[0] for _, c, _ in made])[~half]
    limits = {}
    for kind in EXTRA:
        own = kinds == kind
        steps = [t for t in np.linspace(0.5, 0.99, 50) if (hit := own & (p >= t)).any() and y_held[hit].mean() >= 0.95]
        limits[kind] = float(steps[0]) if steps else 1.01
    return trees, limits


def extra_spans(text: str, taken: list[tuple[str, int, int]], fitted: tuple[Boosted, dict[str, float]]) -> list[tuple[str, int, int]]:
    found = [c for c in candidates(text) if not any(s < c[2] and c[1] < e for _, s, e in taken)]
    if not found:
        return []
    trees, limits = fitted
    p = trees.probability(np.array([features(text, c) for c in found]))
    kept: list[tuple[str, int, int]] = []
    ends: list[tuple[int, int]] = []
    for i in sorted(range(len(found)), key=lambda i: (-p[i], found[i][1], found[i][0])):
        kind, a, b = found[i]
        if p[i] >= limits[kind] and not any(s < b and a < e for s, e in ends):
            kept.append(found[i])
            ends.append((a, b))
    return sorted(kept, key=lambda c: (EXTRA.index(c[0]), c[1]))


def written(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def detect(docs: DataFrame) -> DataFrame:
    """Counts of the base kinds, the digest of the base spans, and all spans, for every row."""
    import hashlib

    fitted = model()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cols: list[list] = [[] for _ in range(6)]
            for cell in batch.column(1):
                text = cell.as_py() or ""
                base = base_spans(text)
                n = Counter(k for k, _, _ in base)
                for c, k in enumerate(BASE):
                    cols[c].append(n[k])
                cols[4].append(hashlib.sha256(written(base).encode()).hexdigest())
                cols[5].append(written(base + extra_spans(text, base, fitted)))
            kinds = [pa.int64()] * 4 + [pa.string()] * 2
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, k) for c, k in zip(cols, kinds, strict=True))], names=["doc_id", *(f"n_{k}" for k in BASE), "base_sha256", "spans"])

    kind = dict(docs.dtypes)["doc_id"]
    return docs.select("doc_id", F.col("text").cast("string")).mapInArrow(run, f"doc_id {kind}, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string")


def hide(text: str, spans: list[tuple[str, int, int]]) -> str:
    """The text with a mark in place of each span; spans that overlap get one mark, that of the first."""
    out, at = [], 0
    for kind, a, b in sorted(spans, key=lambda s: (s[1], -s[2])):
        if a >= at:
            out += [text[at:a], f"<{kind}>"]
        at = max(at, b)
    return "".join(out) + text[at:]


def redact(docs: DataFrame) -> DataFrame:
    """The same rows and columns, with personal data in ``text`` replaced by marks (and n_chars brought up to date)."""
    fitted = model()
    at = docs.columns.index("text")
    size = docs.columns.index("n_chars") if "n_chars" in docs.columns else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cols = list(batch.columns)
            texts = []
            for cell in cols[at]:
                text = cell.as_py()
                if text:
                    base = base_spans(text)
                    spans = base + extra_spans(text, base, fitted)
                    text = hide(text, spans) if spans else text
                texts.append(text)
            cols[at] = pa.array(texts, batch.schema.field(at).type)
            if size is not None:
                cols[size] = pa.array([None if t is None else len(t) for t in texts], batch.schema.field(size).type)
            yield pa.RecordBatch.from_arrays(cols, names=batch.schema.names)

    return docs.mapInArrow(lean(run), docs.schema)
