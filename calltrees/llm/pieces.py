"""SentencePiece encoding, decoding, and distinct sampled segmentations.

Encoding and decoding are the library's.  Sampling works on the lattice of all ways to cut a text into pieces: an edge is a
piece, its weight a power of the piece's rank (``alpha`` times the negative log of it), a character without a piece falls back to its bytes.  Sums over
all ways onward from each node turn weights into the probability of an edge at its node.

Samples without replacement come from an A* search over perturbed log probabilities.  The queue holds sets of
segmentations: a set is a path so far and the edges that may follow it.  A set's priority is the greatest Gumbel-perturbed log
probability in it, which can be drawn for the whole set from its mass alone, below the value of the set that it was split from.  Taking the
best set draws its best member from its distribution, and splits the rest of it along that member's path, one set for each edge.  So the
k-th set taken yields the k-th of all segmentations by perturbed log probability, and none twice.  The next priority in the queue is the threshold
that gives each sample its inclusion score, 1 - exp(-exp(logp - threshold)).

Where two neighbouring characters stand side by side in no piece, no piece crosses from one to the other, so texts are cut there (the start of
a word is such a place) and the lattice is a chain of small lattices, one for each distinct word of this kind, which are kept; all words of a
batch of texts are walked at once in NumPy.  Every uniform is a hash of the row key and its place, so samples don't depend on partitions.

Rows: a null or empty text has the empty segmentation alone; fewer segmentations than k give fewer samples; repeated rows come back as often as given, with equal samples;
a null key counts as a key of its own; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import KEPT, lean

ALPHA = 1.0
SAMPLES = 2
SPACE = "▁"
#: Nodes of kept word lattices in a worker, about 110 bytes each.
KEPT_NODES = 1_500_000
#: New words whose lattices are built at once; each takes about 5 kB meanwhile.
ADDED_WORDS = 4096
BATCH_CHARS = 1 << 19

_MODELS: dict[str, object] = {}
_LATTICES: dict[tuple[str, float], Lattices] = {}
KEPT["pieces"] = _LATTICES


def model_of(path: str):
    if path not in _MODELS:
        import sentencepiece

        _MODELS[path] = sentencepiece.SentencePieceProcessor(model_file=path)
    return _MODELS[path]


def lattices_of(path: str, alpha: float) -> Lattices:
    if (path, alpha) not in _LATTICES:
        _LATTICES[path, alpha] = Lattices(model_of(path), alpha)
    return _LATTICES[path, alpha]


class _Numbers(dict):
    """Words by number; a word that is asked for the first time gets the next one."""

    def __init__(self):
        self.new: list[str] = []

    def __missing__(self, word: str) -> int:
        number = self[word] = len(self)
        self.new.append(word)
        return number


class Lattices:
    """Word lattices in flat arrays.  Node v's edges are first[v] to first[v + 1], longest first; ``upto`` is the probability up to and
    with an edge, so an edge is drawn for any number of nodes in a few passes.  Nodes added together are numbered by their distance from
    the ends of their words, so that what is summed together lies together."""

    def __init__(self, model, alpha: float):
        self.model = model
        self.pieces: dict[str, tuple[int, float]] = {}
        self.bytes = [0] * 256
        for i in range(model.get_piece_size()):
            if model.is_byte(i):
                self.bytes[int(model.id_to_piece(i)[3:5], 16)] = i
            elif not (model.is_control(i) or model.is_unknown(i) or model.is_unused(i)):
                self.pieces[model.id_to_piece(i)] = (i, -alpha * math.log1p(max(0.0, -model.get_score(i))))
        self.byte_ids = np.array(self.bytes)
        # a trie over the pieces' characters: edges sorted by (node, character), and each node's piece
        node = {p[:n] for p in self.pieces for n in range(1, len(p) + 1)}
        number = {p: i for i, p in enumerate(sorted(node), 1)} | {"": 0}
        moves = sorted((number[p[:-1]] << 21 | ord(p[-1]), number[p]) for p in node)
        self.moves, self.target = (np.array(x, np.int64) for x in zip(*moves, strict=True))
        self.piece_at, self.weight_at = np.full(len(number), -1, np.int64), np.zeros(len(number))
        for p, (i, w) in self.pieces.items():
            self.piece_at[number[p]], self.weight_at[number[p]] = i, w
        self.fallback = -alpha * math.log(2 * model.get_piece_size())
        # which characters stand side by side in a piece, by small numbers of the characters that do at all
        inner = sorted({c for p in self.pieces if len(p) > 1 for c in p})
        self.class_of = np.zeros(0x110000, np.int32)
        self.class_of[[ord(c) for c in inner]] = np.arange(1, len(inner) + 1)
        self.beside = np.zeros((len(inner) + 1, len(inner) + 1), bool)
        pairs = np.array([(ord(a), ord(b)) for p in self.pieces for a, b in zip(p, p[1:], strict=False)], np.int64).reshape(-1, 2)
        self.beside[self.class_of[pairs[:, 0]], self.class_of[pairs[:, 1]]] = True
        # a character that joins nothing, and has one id behind the space that the library puts before what it encodes
        self.lead = next((c for c in "\n\t\x01\x02" if c not in inner and len(model.encode(c)) == 2 and model.decode(model.encode(c)) == c), None)
        if self.lead:
            self.lead_id = model.encode(self.lead)[1]
        else:  # then only the starts of words are places to cut
            self.beside[:] = True
            self.beside[:, self.class_of[ord(SPACE)]] = False
            self.beside[self.class_of[ord(SPACE)], self.class_of[ord(SPACE)]] = True
        self.first = np.zeros(1 << 16, np.int32)
        self.upto, self.to, self.logp, self.others, self.piece = (np.zeros(1 << 17, t) for t in (np.float64, np.int32, np.float64, np.float32, np.int32))
        self.start = np.zeros(1 << 14, np.int32)
        self.ids_end, self.own = np.zeros((1 << 14) + 1, np.int64), np.zeros(1 << 16, np.uint32)
        self.clear()

    def clear(self) -> None:
        self.number = _Numbers()
        self.nodes = self.edges = 0

    def words_of(self, texts: list[str]) -> tuple[pa.DictionaryArray, np.ndarray]:
        """(words of all texts as the library normalises them, how many each text has)."""
        whole = "".join([SPACE + t.replace(" ", SPACE) if t else "" for t in texts])
        size = np.fromiter((len(t) + 1 if t else 0 for t in texts), np.int64, len(texts))
        end = np.cumsum(size)
        chars = np.frombuffer(whole.encode("utf-32-le", "surrogatepass"), "<u4")
        kind = self.class_of[chars]
        apart = np.append(True, ~self.beside[kind[:-1], kind[1:]])[: len(kind)]
        apart[(end - size)[size > 0]] = True
        units = 1 + (chars > 0x7F).astype(np.int32) + (chars > 0x7FF) + (chars > 0xFFFF)
        at = np.append(np.flatnonzero(apart), len(whole))
        starts = np.append(0, np.cumsum(units))[at].astype(np.int64)
        words = pa.LargeStringArray.from_buffers(len(at) - 1, pa.py_buffer(starts), pa.py_buffer(whole.encode("utf-8", "surrogatepass")))
        return words.dictionary_encode(), np.diff(np.searchsorted(at, np.append(0, end)))

    def _put(self, name: str, begin: int, values: np.ndarray) -> None:
        held = getattr(self, name)
        end = begin + len(values)
        if len(held) < end:
            grown = np.zeros(end * 3 // 2, held.dtype)
            grown[:begin] = held[:begin]
            setattr(self, name, held := grown)
        held[begin:end] = values

    def numbers(self, words: pa.DictionaryArray) -> np.ndarray:
        """The words' numbers; new words get their lattices and their encoding."""
        known = self.number
        begin = len(known)
        distinct = words.dictionary.to_pylist()
        out = np.fromiter(map(known.__getitem__, distinct), np.int64, len(distinct))
        if known.new:
            new, known.new = known.new, []
            for at in range(0, len(new), ADDED_WORDS):
                self._encode(begin + at, new[at : at + ADDED_WORDS])
                self._add(begin + at, new[at : at + ADDED_WORDS])
        return out[words.indices.to_numpy()]

    def _encode(self, begin: int, words: list[str]) -> None:
        """The library's ids of each word: of all words at once, kept apart by the character that joins nothing, or one by one without such a character."""
        if self.lead:
            line = self.lead + self.lead.join([w if w != self.lead else "" for w in words])
            ids = np.array(self.model.encode(line.replace(SPACE, " "))[1:], np.uint32)
            marks = np.flatnonzero(ids == self.lead_id)
            size = np.diff(np.append(marks, len(ids))) - 1
            ids = np.delete(ids, marks)
            bare = np.flatnonzero(size == 0)  # this character itself
            ids, size[bare] = np.insert(ids, (np.cumsum(size) - size)[bare], self.lead_id), 1
        else:  # the library puts a space before what it encodes, but nothing before an empty text
            own = [i or [self.model.piece_to_id(SPACE)] for i in self.model.encode([w[1:].replace(SPACE, " ") for w in words], num_threads=1)]
            ids, size = np.fromiter(chain.from_iterable(own), np.uint32), np.fromiter(map(len, own), np.int64, len(own))
        done = int(self.ids_end[begin]) if begin else 0
        self._put("own", done, ids)
        self._put("ids_end", begin + 1, done + np.cumsum(size))

    def encoded(self, numbers: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of the words one after the other, and where each word's end.  No merge crosses the start of a word, so a text's ids are those of its words."""
        first = self.ids_end[numbers]
        many = self.ids_end[numbers + 1] - first
        ends = np.cumsum(many)
        at = np.arange(int(ends[-1]) if len(ends) else 0)
        return self.own[at + np.repeat(first - ends + many, many)], ends

    def _edges(self, chars: np.ndarray, ends: np.ndarray, node: np.ndarray) -> tuple[np.ndarray, ...]:
        """(first edge of each node, goal, piece, log weight) of all edges, by node, longest first; a character without a piece has one edge
        of its bytes, with piece -1 - code point.  ends: where each position's word ends; node: each position's node, and one for the ends."""
        n = len(chars)
        at, state = np.arange(n), np.zeros(n, np.int64)
        found = []
        for length in range(1, n + 1):
            on = at + length <= ends[at]
            at, state = at[on], state[on]
            if not len(at):
                break
            want = state << 21 | chars[at + length - 1]
            i = np.minimum(np.searchsorted(self.moves, want), len(self.moves) - 1)
            on = self.moves[i] == want
            at, state = at[on], self.target[i[on]]
            own = self.piece_at[state]
            whole = own >= 0
            p = at[whole]
            found.append((p, length, own[whole], self.weight_at[state[whole]]))
            if length == 1:
                bare = np.ones(n, bool)
                bare[p] = False
                bare = np.flatnonzero(bare)
                units = 1 + (chars[bare] > 0x7F).astype(np.int64) + (chars[bare] > 0x7FF) + (chars[bare] > 0xFFFF)
                found.append((bare, 1, -1 - chars[bare], self.fallback * units))
        many = np.zeros(n, np.int64)
        for p, *_ in found:
            many[node[p]] += 1
        first = np.append(0, np.cumsum(many))
        # every node has at most one edge of a length, so each length fills one place of its nodes, from their last places on
        place = first[1:].copy()
        goal, piece, weight = (np.empty(int(first[-1]), t) for t in (np.int64, np.int64, np.float64))
        for p, length, own, w in found:
            v = node[p]
            place[v] -= 1
            e = place[v]
            goal[e] = np.where(p + length < ends[p], node[p + length], n)
            piece[e], weight[e] = own, w
        return first, goal, piece, weight

    def _add(self, begin: int, words: list[str]) -> None:
        """Appends the words' lattices; the sums over all ways onward go from the ends back, one character of all words at a time."""
        base = self.nodes
        size = np.fromiter(map(len, words), np.int64, len(words))
        chars = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), "<u4").astype(np.int64)
        n, stop, longest = len(chars), np.cumsum(size), int(size.max())
        ends = np.repeat(stop, size)
        level = ends - np.arange(n)
        order = np.argsort(level.astype(np.int16) if longest < 1 << 15 else level, kind="stable")
        node = np.empty(n + 1, np.int64)
        node[order], node[n] = np.arange(n), n
        first, goal, piece, weight = self._edges(chars, ends, node)
        bounds = np.append(0, np.cumsum(np.bincount(level, minlength=longest + 1)[1:])).tolist()
        onward = np.zeros(n + 1)  # the last one is the end of every word
        logp, share, others, upto = (np.empty(len(goal)) for _ in range(4))
        for a, b in zip(bounds, bounds[1:], strict=False):
            lead = first[a:b] - first[a]
            many = first[a + 1 : b + 1] - first[a:b]
            e = slice(int(first[a]), int(first[b]))
            value = weight[e] + onward[goal[e]]
            top = np.maximum.reduceat(value, lead)
            part = np.exp(value - np.repeat(top, many))
            whole = np.add.reduceat(part, lead)
            onward[a:b] = top + np.log(whole)
            logp[e] = value - np.repeat(onward[a:b], many)
            part /= np.repeat(whole, many)
            share[e] = part
            # what a node's other edges have together: for an edge of more than half the sum of the others, as one minus its own share would lose them
            large = part > 0.5
            others[e] = np.where(large, np.repeat(np.add.reduceat(np.where(large, 0.0, part), lead), many), 1 - part)
        many = np.diff(first)
        nodes, passed = np.arange(n), np.zeros(n)
        for k in range(int(many.max())):
            nodes = nodes[many[nodes] > k]
            e = first[nodes] + k
            passed[nodes] += share[e]
            upto[e] = passed[nodes]
        upto[first[1:] - 1] = 1.0
        self._put("first", base + 1, first[1:] + self.edges)
        for name, values in (("upto", np.minimum(upto, 1.0)), ("to", np.where(goal < n, goal + base, -1)), ("logp", logp), ("others", others), ("piece", piece)):
            self._put(name, self.edges, values)
        self._put("start", begin, base + node[stop - size])
        self.nodes, self.edges = base + n, self.edges + len(goal)

    def views(self) -> tuple[np.ndarray, ...]:
        return self.first[: self.nodes + 1], self.upto[: self.edges], self.to[: self.edges], self.logp[: self.edges], self.others[: self.edges], self.piece[: self.edges]

    def ids(self, pieces: np.ndarray) -> np.ndarray:
        """The ids of pieces; a character without a piece has those of its bytes."""
        if not len(pieces) or pieces.min() >= -128:  # one byte for each such character
            return np.where(pieces >= 0, pieces, self.byte_ids[np.clip(-1 - pieces, 0, 127)]).astype("<u4")
        out: list[int] = []
        for p in pieces.tolist():
            out += [p] if p >= 0 else [self.bytes[b] for b in chr(-1 - p).encode("utf-8", "surrogatepass")]
        return np.array(out, "<u4")


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def uniform(seed: np.ndarray, place: np.ndarray | int) -> np.ndarray:
    """Uniforms strictly between 0 and 1 out of seeds and places."""
    x = _mix(seed.astype(np.uint64) + np.asarray(place).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    return ((x >> np.uint64(12)).astype(np.float64) + 0.5) / (1 << 52)


def _reseeded(seeds: np.ndarray, purpose: int) -> np.ndarray:
    return _mix(seeds + np.uint64((purpose + 1) * 0xD1B54A32D192ED03 % (1 << 64)))


class _Walk:
    """Draws paths through chains of words, for many texts at once."""

    def __init__(self, lattices: Lattices, starts: np.ndarray, text_of: np.ndarray, seeds: np.ndarray):
        self.first, self.upto, self.to, self.logp, self.others, self.piece = lattices.views()
        self.starts, self.text_of, self.seeds = starts, text_of, seeds

    def onward(self, words: np.ndarray, nodes: np.ndarray, draw: int, skip: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(words, edges) in order of the texts: from each given node to the end of its word; skip counts the edges before."""
        got_w, got_s, got_e = [], [], []
        step = skip.astype(np.int64)
        seed, place = _reseeded(self.seeds, draw)[self.text_of[words]], (words - self._lead(words)) << 20
        while len(words):
            e = self.first[nodes].astype(np.int64)
            u = uniform(seed, place + step)
            past = np.flatnonzero(u > self.upto[e])
            while len(past):
                e[past] += 1
                past = past[u[past] > self.upto[e[past]]]
            got_w.append(words)
            got_s.append(step)
            got_e.append(e)
            nodes = self.to[e]
            on = np.flatnonzero(nodes >= 0)
            words, nodes, seed, place, step = words[on], nodes[on], seed[on], place[on], step[on] + 1
        if not got_w:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        w, s, e = (np.concatenate(x) for x in (got_w, got_s, got_e))
        order = np.argsort((w << 21) + np.minimum(s, (1 << 21) - 1), kind="stable")
        return w[order], e[order]

    def _lead(self, words: np.ndarray) -> np.ndarray:
        """The first word of each word's text, so that places count within texts."""
        if not hasattr(self, "lead"):
            new = np.append(True, self.text_of[1:] != self.text_of[:-1])
            self.lead = np.maximum.accumulate(np.where(new, np.arange(len(self.text_of)), 0))
        return self.lead[words]


def numbered(texts: list[str], lattices: Lattices) -> tuple[np.ndarray, np.ndarray]:
    """(numbers of all words of the texts, how many words each text has)."""
    if lattices.nodes > KEPT_NODES:
        lattices.clear()
    words, count = lattices.words_of(texts)
    return lattices.numbers(words), count


def sample_batch(texts: list[str], seeds: np.ndarray, lattices: Lattices, k: int) -> list[list[tuple[np.ndarray, float, float, float]]]:
    """For each text up to k samples in falling order: (pieces, logp, perturbed logp, inclusion score)."""
    return sample_words(*numbered(texts, lattices), seeds, lattices, k)


def sample_words(numbers: np.ndarray, count: np.ndarray, seeds: np.ndarray, lattices: Lattices, k: int) -> list[list[tuple[np.ndarray, float, float, float]]]:
    """The same for texts given by the numbers of their words."""
    starts = lattices.start[numbers].astype(np.int64)
    text_of = np.repeat(np.arange(len(count)), count)
    walk = _Walk(lattices, starts, text_of, seeds)
    end = np.cumsum(count)
    w0, e0 = walk.onward(np.arange(len(starts)), starts, 0, np.zeros(len(starts), np.int64))
    cut = np.searchsorted(w0, np.append(0, end)).tolist()
    tops = -np.log(-np.log(uniform(_reseeded(seeds, 1 << 30), 0)))
    searches = [_Search(walk, t, _Path(w0[a:b], e0[a:b], 0, [], g), k) for t, (a, b, g) in enumerate(zip(cut, cut[1:], tops.tolist(), strict=False))]
    live = searches
    for draw in range(1, k + 1):
        some = [s for s in live if len(s.path.e)]
        _split([s.path for s in some], [s.t for s in some], walk, draw, k)
        live = [s for s in live if s.take(draw)]
        if not live:
            break
        gone, kept = _choose(live, walk, draw)
        asked: list[tuple[list, list, list]] = []
        for s, edge, to in zip(live, gone, kept, strict=True):
            word, inside = s.follow(edge)
            rest = np.arange(word + 1, end[s.t])
            if to >= 0:
                asked.append(([word], [to], [inside + 1]))
            asked.append((rest, starts[rest], np.zeros(len(rest), np.int64)))
        more_w, more_e = walk.onward(*(np.concatenate(x).astype(np.int64) for x in list(zip(*asked, strict=True))[:2]), draw, np.concatenate([x for *_, x in asked]))
        bounds = np.searchsorted(text_of[more_w], [[s.t, s.t + 1] for s in live]).tolist()
        for s, (a, b) in zip(live, bounds, strict=True):
            s.give(more_w[a:b], more_e[a:b])
    return [s.samples() for s in searches]


#: The logarithm of an exponential variate made of such a uniform lies between these.
_LEAST_HIT, _MOST_HIT = -37.0, 3.7
#: Places of a path that are looked at first for sets to leave it at.
_AHEAD = 512
#: Such places of all paths that are held at once.
_CELLS = 1 << 19


class _Path:
    """A drawn segmentation: words, edges, how many of them are given, the edges that its set lacks at the first free one, its value; ``open``
    are the priorities of the sets that leave it at each edge from number ``fixed`` on."""

    __slots__ = ("best", "e", "fixed", "g", "gone", "open", "top", "w")

    def __init__(self, w: np.ndarray, e: np.ndarray, fixed: int, gone: list[int], g: float):
        self.w, self.e, self.fixed, self.gone, self.g = w, e, fixed, gone, g
        self.open, self.top, self.best = np.zeros(0), -np.inf, 0

    def node(self, walk: _Walk, at: int) -> int:
        """The node that edge number ``at`` leaves."""
        return int(walk.to[self.e[at - 1]]) if at and self.w[at - 1] == self.w[at] else int(walk.starts[self.w[at]])

    def close(self) -> None:
        """Takes the best set away."""
        self.open[self.best] = -np.inf
        self.best = int(self.open.argmax())
        self.top = float(self.open[self.best])


def _left(walk: _Walk, nodes: list[int], gone: list[list[int]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(edge, its probability, number of the node) of all edges of the nodes but those that are gone."""
    nodes = np.array(nodes, np.int64)
    first = walk.first[nodes].astype(np.int64)
    many = walk.first[nodes + 1] - first
    owner = np.repeat(np.arange(len(nodes)), many)
    edge = np.arange(len(owner)) - np.repeat(np.cumsum(many) - many, many) + np.repeat(first, many)
    lost = np.array([i << 40 | x for i, g in enumerate(gone) for x in g], np.int64)
    keep = ~np.isin(owner << 40 | edge, lost)
    edge, owner = edge[keep], owner[keep]
    return edge, np.exp(walk.logp[edge]), owner


def _split(paths: list[_Path], texts: list[int], walk: _Walk, draw: int, k: int, width: int = _AHEAD) -> None:
    """Priorities of the sets that leave each path, all below the path's own value.

    The mass of a set is at most that of the path before it, so the ones far along a path can't come up among the
    next k, whatever their variates; a path is looked at so far, all paths side by side."""
    if not paths:
        return
    size = np.array([len(p.e) - p.fixed for p in paths])
    width = min(width, int(size.max()))
    if len(paths) * width > _CELLS and len(paths) > 1:  # short paths apart from long ones
        order, half = np.argsort(size, kind="stable").tolist(), len(paths) // 2
        for part in (order[:half], order[half:]):
            _split([paths[i] for i in part], [texts[i] for i in part], walk, draw, k, width)
        return
    inside = np.arange(width) < size[:, None]
    edges = np.zeros((len(paths), width), np.int64)
    for row, p in zip(edges, paths, strict=True):
        x = p.e[p.fixed : p.fixed + width]
        row[: len(x)] = x
    lp = np.where(inside, walk.logp[edges], 0.0)
    given = np.array([float(walk.logp[p.e[: p.fixed]].sum()) for p in paths])
    passed = np.cumsum(lp, axis=1)
    rest = np.where(inside, walk.others[edges].astype(np.float64), 0.0)
    marked = [i for i, p in enumerate(paths) if p.gone]
    if marked:
        _, share, owner = _left(walk, [paths[i].node(walk, paths[i].fixed) for i in marked], [[*paths[i].gone, int(paths[i].e[paths[i].fixed])] for i in marked])
        rest[marked, 0] = np.bincount(owner, share, len(marked))
    with np.errstate(divide="ignore", invalid="ignore"):
        mass = (given[:, None] + passed - lp) + np.log(rest)
    if width > k + 1:
        bound = np.partition(mass, width - k - 1, axis=1)[:, width - k - 1] + (_LEAST_HIT - _MOST_HIT)
    else:
        bound = np.full(len(paths), -np.inf)
    short = (size > width) & (given + passed[:, -1] >= bound)
    seeds = _reseeded(walk.seeds[texts], (1 << 20) + draw)
    mass[mass < bound[:, None]] = -np.inf
    row, col = np.nonzero(mass > -np.inf)
    fixed, value = np.array([p.fixed for p in paths]), np.array([p.g for p in paths])
    hit = -np.log(uniform(seeds[row], fixed[row] + col))
    found = np.full(mass.shape, -np.inf)
    found[row, col] = -np.logaddexp(-value[row], np.log(hit) - mass[row, col])
    best = found.argmax(axis=1)
    for i in np.flatnonzero(~short).tolist():
        p = paths[i]
        p.open, p.best, p.top = found[i, : size[i]], int(best[i]), float(found[i, best[i]])
    again = np.flatnonzero(short).tolist()
    _split([paths[i] for i in again], [texts[i] for i in again], walk, draw, k, 2 * width)


def _choose(live: list[_Search], walk: _Walk, draw: int) -> tuple[list[int], list[int]]:
    """The edge by which each search's best set leaves its path, drawn from those that it may take, and the node it goes to."""
    at = np.array([s.at for s in live])
    edge, share, owner = _left(walk, [s.origin.node(walk, s.at) for s in live], [s.lacks for s in live])
    u = uniform(_reseeded(walk.seeds[[s.t for s in live]], (1 << 21) + draw), at)
    out = []
    bounds = np.searchsorted(owner, np.arange(len(live) + 1)).tolist()
    for a, b, x in zip(bounds, bounds[1:], u.tolist(), strict=False):
        mass = np.cumsum(share[a:b])
        out.append(int(edge[a + min(int(np.searchsorted(mass, x * mass[-1])), b - a - 1)]))
    return out, walk.to[out].tolist()


class _Search:
    """The queue of one text."""

    def __init__(self, walk: _Walk, t: int, path: _Path, k: int):
        self.walk, self.t, self.path, self.k = walk, t, path, k
        self.queue: list[_Path] = []
        self.found: list[tuple[np.ndarray, float, float]] = []
        self.threshold = -np.inf

    def take(self, draw: int) -> bool:
        """Books the path at hand and picks the best set: the path that it leaves, where, and the edges that it lacks there; false if the search ends."""
        path = self.path
        self.found.append((path.e, float(self.walk.logp[path.e].sum()), path.g))
        if len(path.e):
            self.queue.append(path)
        best = max(self.queue, key=lambda p: p.top, default=None)
        self.threshold = -np.inf if best is None else best.top
        if draw == self.k or self.threshold == -np.inf:
            return False
        i = best.best
        self.origin, self.at, self.value = best, best.fixed + i, best.top
        self.lacks = [int(best.e[self.at])] + (best.gone if i == 0 else [])
        best.close()
        return True

    def follow(self, edge: int) -> tuple[int, int]:
        """Starts the member that leaves by ``edge``: (word, edges of the word before)."""
        w, at = self.origin.w, self.at
        word = int(w[at])
        self.path = _Path(np.append(w[:at], word), np.append(self.origin.e[:at], edge), at, self.lacks, self.value)
        return word, at - int(np.searchsorted(w, word))

    def give(self, w: np.ndarray, e: np.ndarray) -> None:
        """The rest of the member."""
        self.path.w, self.path.e = np.concatenate([self.path.w, w]), np.concatenate([self.path.e, e])

    def samples(self) -> list[tuple[np.ndarray, float, float, float]]:
        score = lambda lp: 1.0 if self.threshold == -np.inf else float(-np.expm1(-np.exp(min(lp - self.threshold, 700.0))))
        return [(self.walk.piece[e], lp, g, score(lp)) for e, lp, g in self.found]


def _seed(key: object) -> int:
    return int.from_bytes(hashlib.blake2b(repr(key).encode(), digest_size=8).digest(), "big")


def _digest(ids: np.ndarray | list[int] | bytes) -> str:
    return hashlib.sha256(ids if isinstance(ids, bytes) else np.asarray(ids).astype("<u4").tobytes()).hexdigest()


def encode(docs: DataFrame, model_path: str) -> DataFrame:
    """doc_id and the text's piece ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = model_of(model_path)
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                ids = [model.encode(t.as_py() or "") for t in part.column(1)]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(ids, pa.list_(pa.int32()))], names=["doc_id", "ids"])

    kind = dict(docs.dtypes)["doc_id"]
    return docs.select("doc_id", F.col("text").cast("string")).mapInArrow(run, f"doc_id {kind}, ids array<int>")


def decode(encoded: DataFrame, model_path: str) -> DataFrame:
    """doc_id and the text that the piece ids stand for; null ids give the empty text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = model_of(model_path)
        for batch in batches:
            texts = [model.decode(i.as_py() or []) for i in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=["doc_id", "text"])

    kind = dict(encoded.dtypes)["doc_id"]
    return encoded.select("doc_id", "ids").mapInArrow(run, f"doc_id {kind}, text string")


_SAMPLE = "struct<rank:int,n_pieces:int,logp:double,perturbed:double,inclusion:double,ids_sha256:string"


def _lists(parts: list[np.ndarray]) -> pa.ListArray:
    """A list column out of the rows' arrays."""
    offsets = np.append(0, np.cumsum(np.fromiter(map(len, parts), np.int64, len(parts)))).astype(np.int32)
    flat = np.concatenate(parts) if parts else np.zeros(0)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat.astype(np.int32)))


def sample(docs: DataFrame, model_path: str, k: int = SAMPLES, alpha: float = ALPHA, with_ids: bool = True) -> DataFrame:
    """For every row its encoding (pieces, ids and their digest, whether decoding gives the text back) and up to k distinct samples with
    their ids; without ``with_ids`` the digests stand alone."""
    one = _SAMPLE + (",ids:array<int>>" if with_ids else ">")
    kind = dict(docs.dtypes)["doc_id"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, lattices = model_of(model_path), lattices_of(model_path, alpha)
        fields = [("rank", pa.int32()), ("n_pieces", pa.int32()), ("logp", pa.float64()), ("perturbed", pa.float64()), ("inclusion", pa.float64()), ("ids_sha256", pa.string())]

        def pack(keys: list, texts: list[str], column: pa.Array) -> pa.RecordBatch:
            seeds = np.array([_seed(x) for x in keys], np.uint64)
            rows: list[list] = [[], [], []]
            cells: list[list] = [[] for _ in fields]
            mains, owns, held = [], [], [0]
            numbers, count = numbered(texts, lattices)
            every, ends = lattices.encoded(numbers)
            cuts = np.append(0, ends)[np.append(0, np.cumsum(count))].tolist()
            for text, a, b, samples in zip(texts, cuts, cuts[1:], sample_words(numbers, count, seeds, lattices, k), strict=False):
                # a text that holds the space mark itself is not what its words say
                main = (every[a:b] if SPACE not in text else np.asarray(model.encode(text))).astype("<u4")
                for rank, (pieces, logp, perturbed, inclusion) in enumerate(samples, 1):
                    own = lattices.ids(pieces)
                    owns.append(own)
                    for c, v in zip(cells, (rank, len(own), logp, perturbed, inclusion, _digest(own.tobytes())), strict=True):
                        c.append(v)
                mains.append(main)
                held.append(len(owns))
                for c, v in zip(rows, (len(main), _digest(main.tobytes()), model.decode(main.tolist()) == text), strict=True):
                    c.append(v)
            columns = {name: pa.array(c, t) for (name, t), c in zip(fields, cells, strict=True)}
            ids = {"ids": _lists(mains)} if with_ids else {}
            columns |= {"ids": _lists(owns)} if with_ids else {}
            drawn = pa.ListArray.from_arrays(pa.array(held, pa.int32()), pa.StructArray.from_arrays(list(columns.values()), names=list(columns)))
            named = {"doc_id": column, "n_pieces": pa.array(rows[0], pa.int64()), "ids_sha256": pa.array(rows[1], pa.string()), "round_trip": pa.array(rows[2], pa.bool_())} | ids | {"samples": drawn}
            return pa.RecordBatch.from_arrays(list(named.values()), names=list(named))

        for batch in batches:
            at = 0
            while at < batch.num_rows:
                end, texts, size = at, [], 0
                while end < batch.num_rows and (end == at or size < BATCH_CHARS):
                    texts.append(batch.column(1)[end].as_py() or "")
                    size += len(texts[-1])
                    end += 1
                part = batch.column(0).slice(at, end - at)
                yield pack(part.to_pylist(), texts, part)
                at = end

    schema = f"doc_id {kind}, n_pieces long, ids_sha256 string, round_trip boolean, {'ids array<int>, ' if with_ids else ''}samples array<{one}>"
    return docs.select("doc_id", F.col("text").cast("string")).mapInArrow(lean(run, "pieces"), schema)
