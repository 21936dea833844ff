"""Toxicity by a gap-weighted subsequence kernel, Nyström landmarks and a linear support vector machine.

Words are strings of letters between white space; other characters inside them are skipped and single letters that stand
in a row are one word, so spaced-out or decorated insults read as the plain ones.  A sentence ends at a line's end, or at a stop before white space.
The kernel compares strings of one or two words of a sentence: all subsequences of three symbols that span at most ``SPAN`` symbols, each weighted by ``DECAY`` for
every gap (word ends are symbols too), over a norm that depends on the length alone: an inserted character costs a gap, not the match.

Training is on the sentences of labelled documents: a toxic document has at least one toxic sentence, a clean one none, and a sentence is as toxic as the worst of its words and
pairs of neighbouring words, its witness.  Witnesses start as what is most particular to toxic documents and are chosen again by each fit; the clean sentences' worst
words and pairs are added to the other side.  Both are mapped to kernel values against at most ``LANDMARKS`` landmark strings, whitened (Nyström), and separated by a squared-hinge machine.
As the kernel is an inner product of subsequence counts, the machine folds into one weight for each subsequence, and scoring
all words and pairs of all texts is table lookups in NumPy, whatever the number of landmarks.  A document scores as its
highest sentence, through a logistic curve fitted on the labelled documents.

Rows: a null or empty text has no words and gets the lowest score; without labels of both kinds all scores are 0;
labels with null fields are ignored, repeated labels count once (the largest); repeated rows come back as often as given; extra columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import lean

SPAN = 5
DECAY = 0.7
LANDMARKS = 96
#: Labelled documents of either kind that a fit reads at most, those with the smallest hashes.
SAMPLE = 3000
THRESHOLD = 0.3
FOLDS, HELD = 4, 2
_BEGIN, _END, _SYMBOLS = 61, 62, 64
_PAIRS = [(a, b) for b in range(2, SPAN) for a in range(1, b)]


def _symbols() -> np.ndarray:
    """Code point -> 0 white space, 255 skipped, else a symbol of 1 to 60; beyond the table letters share symbols by remainder."""
    table = np.full(0x3000, 255, np.uint8)
    for cp in range(len(table)):
        c = chr(cp)
        if c.isspace():
            table[cp] = 0
        elif c.isalpha():
            low = c.lower()[0]
            table[cp] = 1 + ord(low) - 97 if "a" <= low <= "z" else 27 + ord(low) % 34
    for digit, letter in zip("013457@$!", "oieastasi", strict=True):  # as they are written for letters
        table[ord(digit)] = 1 + ord(letter) - 97
    return table


_TABLE = _symbols()
_STOPS = np.array([ord(c) for c in ".!?…。！？"], np.uint32)


def encode(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(symbols, word starts, text of each word, sentence of each word): every word as begin mark, symbols, end mark."""
    joined = np.frombuffer("\n\n".join(texts).encode("utf-32-le", "surrogatepass"), "<u4")
    text_len = np.fromiter(map(len, texts), np.int64, len(texts))
    text_of = np.repeat(np.arange(len(texts)), np.append(text_len[:-1] + 2, text_len[-1:]))
    sym = np.where(joined < len(_TABLE), _TABLE[np.minimum(joined, len(_TABLE) - 1)], 27 + joined % 34).astype(np.uint8)
    space = sym == 0
    stop = (joined == 10) | (np.isin(joined, _STOPS) & np.append(space[1:], True)[: len(space)])
    sentence = np.cumsum(stop) - stop
    sym[stop & ~space] = 255  # a mark that ends a sentence is no letter
    keep = sym != 255
    sym, text_of, sentence, space = sym[keep], text_of[keep], sentence[keep], space[keep]
    first = ~space & np.append(True, space[:-1])[: len(space)]
    starts = np.flatnonzero(first)
    if not len(starts):
        return np.zeros(0, np.uint8), starts, starts, starts
    ends = np.flatnonzero(~space & np.append(space[1:], True)) + 1
    letters, word_text, of = sym[~space], text_of[starts], sentence[starts]
    size = ends - starts
    # single letters that stand in a row of the same text are one word
    glue = np.zeros(len(size), bool)
    glue[1:] = (size[1:] == 1) & (size[:-1] == 1) & (word_text[1:] == word_text[:-1])
    lead = np.flatnonzero(~glue)
    size, word_text, of = np.add.reduceat(size, lead), word_text[lead], of[lead]
    out = np.empty(int(size.sum()) + 2 * len(size), np.uint8)
    end = np.cumsum(size + 2)
    at = end - size - 2
    out[at], out[end - 1] = _BEGIN, _END
    inner = np.ones(len(out), bool)
    inner[at] = inner[end - 1] = False
    out[inner] = letters
    return out, at, word_text, of


def _sums(sym: np.ndarray, starts: np.ndarray, weights: np.ndarray, row: np.ndarray | None = None, across: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """For each string the weights of its subsequences added up, and for ``across`` those that go on into the next string, for one or more columns of weights.

    row: where the weights of a subsequence are, if they aren't given for all."""
    n = len(sym)
    word = np.zeros(n, np.int32)
    word[starts[1:]] = 1
    word = np.cumsum(word, dtype=np.int32)
    shape = (n, weights.shape[1]) if weights.ndim > 1 else n
    total, over = np.zeros(shape, np.float32), np.zeros(shape if across else 0, np.float32)
    wide = sym.astype(np.int32)
    for a, b in _PAIRS:
        m = n - b
        if m <= 0:
            continue
        code = (wide[:m] << 12) | (wide[a : a + m] << 6) | wide[b : b + m]
        step = word[b:] - word[:m]
        part = weights[code if row is None else row[code]] * np.float32(DECAY ** (b - 2))
        if across:
            over[:m] += np.where(step == 1, part, np.float32(0))
        part[step != 0] = 0
        total[:m] += part
    return np.add.reduceat(total, starts, axis=0), np.add.reduceat(over, starts, axis=0) if across else over


def word_values(sym: np.ndarray, starts: np.ndarray, weights: np.ndarray, row: np.ndarray | None = None) -> np.ndarray:
    """For each string the sum of the weights of its subsequences over its norm."""
    norm = np.sqrt(_mass(np.diff(np.append(starts, len(sym)))))
    value, _ = _sums(sym, starts, weights, row)
    return value / (norm[:, None] if weights.ndim > 1 else norm)


def sentence_values(sym: np.ndarray, starts: np.ndarray, sentence: np.ndarray, weights: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(value of each word, value of each word with the next one, -inf at the end of a sentence)."""
    size = np.diff(np.append(starts, len(sym)))
    own, over = _sums(sym, starts, weights, across=True)
    pair = np.full(len(starts), -np.inf, np.float32)
    on = np.flatnonzero(sentence[1:] == sentence[:-1])
    pair[on] = (own[on] + own[on + 1] + over[on]) / np.sqrt(_mass(size[on] + size[on + 1]))
    return own / np.sqrt(_mass(size)), pair


def _mass(size: np.ndarray) -> np.ndarray:
    """The square of the norm of a string of that many symbols (marks included): that of its subsequences if they are all different."""
    out = np.zeros(len(size), np.float32)
    for _, b in _PAIRS:
        out += np.maximum(0, size - b) * np.float32(DECAY ** (2 * (b - 2)))
    return np.maximum(out, np.float32(1))


def _counts(unit: bytes) -> dict[int, float]:
    """The weighted subsequences of a string of symbols, normed."""
    found: dict[int, float] = {}
    wide = np.frombuffer(unit, np.uint8).astype(np.int64)
    for a, b in _PAIRS:
        m = len(wide) - b
        if m > 0:
            for code in ((wide[:m] << 12) | (wide[a : a + m] << 6) | wide[b : b + m]).tolist():
                found[code] = found.get(code, 0.0) + DECAY ** (b - 2)
    norm = float(np.sqrt(_mass(np.array([len(wide)])))[0])
    return {c: v / norm for c, v in found.items()}


def _values(units: list[bytes], weights: np.ndarray, row: np.ndarray | None = None) -> np.ndarray:
    """word_values of many strings of symbols, some thousands at a time."""
    out = []
    many = 20_000 if weights.ndim == 1 else 2000
    for at in range(0, len(units), many):
        some = units[at : at + many]
        size = np.fromiter(map(len, some), np.int64, len(some))
        out.append(word_values(np.frombuffer(b"".join(some), np.uint8), np.cumsum(size) - size, weights, row))
    return np.concatenate(out)


class Model:
    """weights: one for each subsequence; a word or pair of words scores as their sum over its norm plus the bias."""

    def __init__(self, weights: np.ndarray, bias: float, slope: float, offset: float, lowest: float):
        self.weights, self.bias, self.slope, self.offset, self.lowest = weights, bias, slope, offset, lowest

    def highest(self, texts: list[str]) -> np.ndarray:
        """Each text's highest sentence: its highest word or pair."""
        out = np.full(len(texts), self.lowest)
        sym, starts, text, sentence = encode(texts)
        if len(starts):
            value = np.maximum(*sentence_values(sym, starts, sentence, self.weights)) + self.bias
            lead = np.flatnonzero(np.append(True, text[1:] != text[:-1]))
            out[text[lead]] = np.maximum(np.maximum.reduceat(value, lead), self.lowest)
        return out

    def score(self, texts: list[str]) -> np.ndarray:
        if not self.slope:
            return np.zeros(len(texts))
        return 1 / (1 + np.exp(-np.clip(self.slope * self.highest(texts) + self.offset, -40, 40)))


def _inserted(unit: bytes) -> list[bytes]:
    """The word with a strange letter at each inner place, as it is written to get past filters; nothing for short words and pairs."""
    if len(unit) < 6 or unit.count(_BEGIN) > 1:
        return []
    strange = bytes(1 + ord(c) - 97 for c in "xqz")
    return [unit[:i] + strange[i % 3 : i % 3 + 1] + unit[i:] for i in range(2, len(unit) - 1)]


class _Sentences:
    """The words of many texts by number, in order, and each text's distinct words and pairs of neighbours in a sentence."""

    def __init__(self):
        self.number: dict[bytes, int] = {}
        self.words: list[bytes] = []

    def read(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        """(distinct words, distinct pairs as first << 32 | second)."""
        sym, starts, _, sentence = encode([text])
        raw, cuts = sym.tobytes(), [*starts.tolist(), len(sym)]
        ids = np.empty(len(starts), np.int64)
        for i, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False)):
            word = raw[a:b]
            at = self.number.get(word)
            if at is None:
                at = self.number[word] = len(self.words)
                self.words.append(word)
            ids[i] = at
        on = np.flatnonzero(sentence[1:] == sentence[:-1])
        return np.unique(ids), np.unique(ids[on] << 32 | ids[on + 1])

    def pair(self, code: int) -> bytes:
        return self.words[code >> 32] + self.words[code & 0xFFFFFFFF]


def _worst_pairs(texts: list[str], weights: np.ndarray) -> set[bytes]:
    """The pair of each text with the highest value."""
    out = set()
    for text in texts:
        sym, starts, _, sentence = encode([text])
        if len(starts) > 1:
            _, pair = sentence_values(sym, starts, sentence, weights)
            i = int(pair.argmax())
            if pair[i] > -np.inf:
                end = starts[i + 2] if i + 2 < len(starts) else len(sym)
                out.add(sym[starts[i] : end].tobytes())
    return out


def _machine(x: np.ndarray, y: np.ndarray, weight: np.ndarray, ridge: float) -> np.ndarray:
    """Squared-hinge machine by Newton steps; the last weight is the bias."""
    x1 = np.hstack([x, np.ones((len(x), 1))])
    w = np.zeros(x1.shape[1])
    for _ in range(30):
        active = y * (x1 @ w) < 1
        a = x1[active] * weight[active, None]
        new = np.linalg.solve(a.T @ x1[active] + ridge * np.eye(len(w)), a.T @ y[active])
        if np.abs(new - w).max() < 1e-6:
            return new
        w = new
    return w


def fit(toxic: list[str], clean: list[str], rounds: int = 3, seed: int = 11) -> Model:
    """A model of the labelled texts."""
    empty = Model(np.zeros(_SYMBOLS**3, np.float32), 0.0, 0.0, 0.0, -1.0)
    sentences = _Sentences()
    bags = [b for b in map(sentences.read, toxic) if len(b[0])]
    others = [b for b in map(sentences.read, clean) if len(b[0])]
    if not bags or not others:
        return empty
    words = sentences.words
    # pairs count as witnesses if two toxic documents have them
    pairs, many = np.unique(np.concatenate([p for _, p in bags]), return_counts=True)
    pairs, many = pairs[many > 1], many[many > 1]
    at = np.searchsorted(pairs, every := np.concatenate([p for _, p in others]))
    known = at < len(pairs)
    known[known] = pairs[at[known]] == every[known]
    t = np.concatenate([np.bincount(np.concatenate([w for w, _ in bags]), minlength=len(words)), many])
    c = np.concatenate([np.bincount(np.concatenate([w for w, _ in others]), minlength=len(words)), np.bincount(at[known], minlength=len(pairs))])
    del every, at, known
    units = [*words, *map(sentences.pair, pairs.tolist())]
    held = np.sqrt(t) * (np.log((t + 0.5) / (len(bags) + 1)) - np.log((c + 0.5) / (len(clean) + 1)))
    held[t == 0] = -np.inf
    bags = [np.append(w, len(words) + np.flatnonzero(np.isin(pairs, p, assume_unique=True))) for w, p in bags]
    witness = [int(b[held[b].argmax()]) for b in bags]
    rng = np.random.default_rng(seed)
    seen_clean = np.flatnonzero(c[: len(words)])
    common = seen_clean[np.argsort(-c[seen_clean], kind="stable")[:500]].tolist()
    rest = [i for i in seen_clean.tolist() if len(words[i]) > 4]
    negatives = [words[i] for i in dict.fromkeys(common + [rest[i] for i in rng.choice(len(rest), min(6000, len(rest)), replace=False)] if rest else common)]
    for _, p in others[:: max(1, len(others) // 2000)]:
        if len(p):
            negatives.append(sentences.pair(int(p[rng.integers(len(p))])))
    negatives = list(dict.fromkeys(negatives))
    clean_units = {words[i] for i in seen_clean.tolist()}
    del others
    for step in range(rounds):
        positive = Counter(units[i] for i in witness)
        top = [w for w, _ in sorted(positive.items(), key=lambda kv: (-kv[1], kv[0]))[: LANDMARKS * 2 // 3]]
        some = [negatives[i] for i in rng.choice(len(negatives), min(LANDMARKS - len(top), len(negatives)), replace=False)]
        marks = list(dict.fromkeys(top + some))
        columns = [_counts(w) for w in marks]
        used = np.array(sorted({code for x in columns for code in x}))
        row = np.full(_SYMBOLS**3, len(used), np.int32)  # the last row of the basis is empty
        row[used] = np.arange(len(used))
        basis = np.zeros((len(used) + 1, len(marks)), np.float32)
        for k, x in enumerate(columns):
            basis[row[list(x)], k] = list(x.values())
        gram = basis.T @ basis
        value, vector = np.linalg.eigh(gram + 1e-6 * np.eye(len(marks)))
        whiten = vector @ np.diag(1 / np.sqrt(np.maximum(value, 1e-6))) @ vector.T
        grown = {v: 6 for w in top for v in _inserted(w) if v not in positive and v not in clean_units}
        positive = positive | Counter(grown)
        strings = list(positive) + [w for w in negatives if w not in positive]
        y = np.array([1.0] * len(positive) + [-1.0] * (len(strings) - len(positive)))
        cost = np.array([min(20, positive[w]) for w in positive] + [1.0] * (len(strings) - len(positive)))
        cost[: len(positive)] *= max(1.0, (len(strings) - len(positive)) / max(1.0, cost[: len(positive)].sum()))
        w = _machine(_values(strings, basis, row) @ whiten, y, cost, 1.0)
        weights, bias = np.zeros(_SYMBOLS**3, np.float32), float(w[-1])
        weights[used] = basis[:-1] @ (whiten @ w[:-1])
        if step + 1 < rounds:
            found = _values(units, weights) + bias
            lean = found + 0.2 * np.tanh(np.maximum(held, -100) / 10)
            witness = [int(b[lean[b].argmax()]) for b in bags]
            hard = seen_clean[np.argsort(-found[seen_clean], kind="stable")[:2000]].tolist()
            negatives = list(dict.fromkeys([*negatives, *(words[i] for i in hard), *sorted(_worst_pairs(clean, weights))]))
    model = Model(weights, bias, 1.0, 0.0, -2.0)
    x = np.concatenate([model.highest([t]) for t in (*toxic, *clean)])
    y = np.array([1.0] * len(toxic) + [0.0] * len(clean))
    model.slope, model.offset = _logistic(x, y)
    return model


def _logistic(x: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and offset, with smoothed targets, so that separable labels give a finite curve."""
    n1, n0 = y.sum(), len(y) - y.sum()
    target = np.where(y > 0, (n1 + 1) / (n1 + 2), 1 / (n0 + 2))
    p = np.array([1.0, 0.0])
    design = np.stack([x, np.ones(len(x))], axis=1)
    for _ in range(100):
        mu = 1 / (1 + np.exp(-np.clip(design @ p, -30, 30)))
        hess = design.T @ (design * (mu * (1 - mu))[:, None]) + 1e-3 * np.eye(2)
        step = np.linalg.solve(hess, design.T @ (target - mu) - 1e-3 * p)
        step *= min(1.0, 3 / max(1e-9, float(np.abs(step).max())))
        p = p + step
        if np.abs(step).max() < 1e-8:
            break
    return (float(p[0]), float(p[1])) if p[0] > 0 else (1.0, 0.0)


def fold_of(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string").cast("binary")) % FOLDS


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> Model:
    """Fits on at most ``sample`` labelled documents of either kind; those of the held-out fold teach nothing."""
    known = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & (fold_of(F.col("doc_id")) != HELD))
    known = known.groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    by = F.xxhash64("doc_id")
    chosen = known.where("toxic = 1").orderBy(by).limit(sample).unionByName(known.where("toxic = 0").orderBy(by).limit(sample))
    # 2 * sample rows at most, so this side may be broadcast
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select("toxic", F.coalesce("text", F.lit("")).alias("text")).orderBy("doc_id", "text").collect()
    return fit([r.text for r in rows if r.toxic == 1], [r.text for r in rows if r.toxic == 0])


def _scores(model: Model, column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    """Scores of a column of texts, a few megabytes at a time."""
    texts = [t or "" for t in column.to_pylist()]
    out, at = np.zeros(len(texts)), 0
    while at < len(texts):
        end, size = at, 0
        while end < len(texts) and (end == at or size + len(texts[end]) < 1_000_000):
            size += len(texts[end])
            end += 1
        out[at:end] = model.score(texts[at:end])
        at = end
    return out


def score(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, held_out, score and predicted for every row."""
    model = train(docs, labels)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            s = _scores(model, batch.column(2))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(s), pa.array((s >= threshold).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    kind = dict(docs.dtypes)["doc_id"]
    held = F.coalesce(fold_of(F.col("doc_id")) == HELD, F.lit(False))
    return docs.select("doc_id", held.alias("held_out"), F.col("text").cast("string")).mapInArrow(run, f"doc_id {kind}, held_out boolean, score double, predicted int")


def clean_only(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The rows that the model does not reject, with all their columns."""
    model = train(docs, labels)
    at = docs.columns.index("text")

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(_scores(model, batch.column(at)) < threshold))

    return docs.mapInArrow(run, docs.schema)
