"""Removal of repeated byte strings by sorted suffixes.

A byte goes if a string of ``LENGTH`` bytes that covers it also starts anywhere else in the corpus.  Sorting every suffix
of 100 TB is out of reach, so suffixes are sorted only where two places may agree:

1. Each task keeps its documents' texts as one part file in the shared folder and works through them in chunks.  Of every window of LENGTH bytes the
   ``ANCHOR``-byte gram with the smallest hash is its anchor: equal windows choose equal anchors at equal offsets.  So places are the
   suffixes that start at anchors, about one for each 70 bytes, and hashes only tell which of them may agree.
   Inside a chunk, places of one anchor are sorted by the suffixes that start there, and by the reversed prefixes that end there.  Common prefixes
   of neighbours in both orders tell which windows across the anchor occur twice.  Of places with equal surroundings one goes on: a small row of the
   anchor's hash and a BLAKE2 digest of 128 bits of the surroundings.
2. These rows are written, then meet by anchor.  Places whose digests are equal repeat each other as a whole.  Where an anchor has several
   surroundings, one place of each is looked up in its part file, and they are sorted and compared in the same way.  A window across an anchor has half of the rest on one
   side of it at least, so places are compared in two smaller groups, of those that agree in the half before and in the half behind.
3. Spans return to their parts, and each part is read once more to cut and to digest.

Texts are never shuffled, only anchors, spans, and the surroundings of some anchors.  A part file belongs to one attempt of a task and is named by the rows that this
attempt returns, so what lost attempts wrote is never read.  Rows of one anchor pass through a task without being held; the places that are compared in one group are.

Sorting is deep-shallow: a multikey quicksort to ``SHALLOW`` bytes, then a blind trie for each group that still agrees, which stores
only branching positions and compares one whole suffix for each insertion.

Rows: a null text is empty; matches don't cross documents; repeated rows repeat each other; an empty table gives an
empty one; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Workspace, open_store

LENGTH = 200
ANCHOR = 64
REACH = LENGTH - ANCHOR
SHALLOW = 16
CHUNK = 4 << 20
_MULTIPLIER = 0x9E3779B97F4A7C15 | 1
_VALUES = np.random.default_rng(2718).integers(0, 1 << 63, 256, dtype=np.int64).astype(np.uint64) * np.uint64(2) + np.uint64(1)
_POWERS: list[np.ndarray] = []


# --- sorting -----------------------------------------------------------------------------------------------------


def sort_suffixes(strings: list[bytes], shallow: int = SHALLOW) -> list[int]:
    """Positions of the strings in their order (ties by position): multikey quicksort, then blind tries below ``shallow`` bytes."""
    out: list[int] = []
    work: list[tuple[list[int], int]] = [(list(range(len(strings))), 0)]
    while work:
        group, depth = work.pop()
        if len(group) < 2:
            out += group
        elif depth >= shallow:
            out += _blind_sort(strings, group)
        else:
            key = {i: strings[i][depth] if depth < len(strings[i]) else -1 for i in group}
            pivot = sorted((key[group[0]], key[group[len(group) // 2]], key[group[-1]]))[1]
            less, same, more = ([i for i in group if (key[i] > pivot) - (key[i] < pivot) == s] for s in (-1, 0, 1))
            # the stack gives back less first; strings that all end here are equal, and a blind trie keeps their order
            work += [(more, depth), (same, shallow if pivot < 0 else depth + 1), (less, depth)]
    return out


def common_prefix(a: bytes, b: bytes) -> int:
    n = min(len(a), len(b))
    if a[:n] == b[:n]:
        return n
    lo, hi = 0, n  # a[:lo] == b[:lo], a[:hi] != b[:hi]
    while hi - lo > 1:
        mid = (lo + hi) // 2
        if a[lo:mid] == b[lo:mid]:
            lo = mid
        else:
            hi = mid
    return lo


class _Branch:
    __slots__ = ("depth", "kids")

    def __init__(self, depth: int):
        self.depth, self.kids = depth, {}


def _blind_sort(strings: list[bytes], group: list[int]) -> list[int]:
    """Inserts the strings into a blind trie: a branch knows the depth at which its strings part and the byte there."""
    equal: dict[bytes, list[int]] = {}
    for i in group:
        equal.setdefault(strings[i], []).append(i)
    distinct = list(equal)
    root: _Branch | bytes = distinct[0]
    byte = lambda s, d: s[d] if d < len(s) else -1
    for s in distinct[1:]:
        node = root
        while isinstance(node, _Branch):  # blind: any leaf below will do once the byte is unknown
            node = node.kids.get(byte(s, node.depth)) or next(iter(node.kids.values()))
        at = common_prefix(s, node)
        mine, other = byte(s, at), byte(node, at)
        parent, node = None, root
        while isinstance(node, _Branch) and node.depth < at:
            parent, node = node, node.kids[byte(s, node.depth)]
        if isinstance(node, _Branch) and node.depth == at:
            node.kids[mine] = s
            continue
        branch = _Branch(at)
        branch.kids = {mine: s, other: node}
        if parent is None:
            root = branch
        else:
            parent.kids[byte(s, parent.depth)] = branch
    out: list[int] = []
    stack: list[_Branch | bytes] = [root]
    while stack:
        node = stack.pop()
        if isinstance(node, _Branch):
            stack += [node.kids[k] for k in sorted(node.kids, reverse=True)]
        else:
            out += equal[node]
    return out


def repeated_offsets(lefts: list[bytes], rights: list[bytes], reach: int = REACH) -> list[list[tuple[int, int]]]:
    """For places with one anchor, given the reversed bytes before and the bytes after it: ranges (first, last) of the number of
    bytes before the anchor at which a window across it occurs at another of the places too."""
    group: dict[tuple[bytes, bytes], list[int]] = {}
    for i, pair in enumerate(zip(lefts, rights, strict=True)):
        group.setdefault(pair, []).append(i)
    # equal places repeat each other wherever a window fits; the sorts see one of each
    found = _of_distinct([x for x, _ in group], [x for _, x in group], reach) if len(group) > 1 else [[]]
    out: list[list[tuple[int, int]]] = [[] for _ in lefts]
    for ((left, right), members), ranges in zip(group.items(), found, strict=False):
        first, last = max(0, reach - len(right)), min(reach, len(left))
        for i in members:
            out[i] = ranges if len(members) == 1 else [(first, last)] if first <= last else []
    return out


def _of_distinct(lefts: list[bytes], rights: list[bytes], reach: int) -> list[list[tuple[int, int]]]:
    n = len(lefts)
    rank, lcp = [], []
    for strings in (lefts, rights):
        order = sort_suffixes(strings)
        place = [0] * n
        for r, i in enumerate(order):
            place[i] = r
        rank.append(place)
        lcp.append([0] + [common_prefix(strings[a], strings[b]) for a, b in zip(order, order[1:], strict=False)])
    if n <= 24:
        return _by_pairs(rank, lcp, n, reach)
    found = np.zeros((n, reach + 1), bool)
    steps = [np.array(x) for x in lcp]
    at = [np.array(r) for r in rank]
    for o in range(reach + 1):
        # places that agree to this depth are runs of the sorted order
        left, right = (np.cumsum(s < d)[p] for s, p, d in zip(steps, at, (o, reach - o), strict=True))
        key = left.astype(np.int64) * (n + 2) + right
        long = (np.array([len(x) for x in lefts]) >= o) & (np.array([len(x) for x in rights]) >= reach - o)
        _, which, many = np.unique(np.where(long, key, -1 - np.arange(n)), return_inverse=True, return_counts=True)
        found[:, o] = many[which] > 1
    out = []
    for row in found:
        edge = np.flatnonzero(np.diff(np.concatenate([[0], row.astype(np.int8), [0]])))
        out.append([(int(a), int(b) - 1) for a, b in edge.reshape(-1, 2)])
    return out


def _by_pairs(rank, lcp, n: int, reach: int) -> list[list[tuple[int, int]]]:
    def agree(side: int, i: int, j: int) -> int:
        a, b = sorted((rank[side][i], rank[side][j]))
        return min(lcp[side][a + 1 : b + 1])

    out: list[list[tuple[int, int]]] = [[] for _ in range(n)]
    for i in range(n):
        for j in range(i):
            left = agree(0, i, j)
            first = reach - agree(1, i, j)
            if first <= left:
                out[i].append((max(0, first), min(left, reach)))
                out[j].append((max(0, first), min(left, reach)))
    return out


# --- chunks ------------------------------------------------------------------------------------------------------


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the multiplier and of its inverse, modulo 2**64."""
    if not _POWERS or len(_POWERS[0]) < n:
        size = max(n, CHUNK + (CHUNK >> 2))
        _POWERS.clear()
        for base in (_MULTIPLIER, pow(_MULTIPLIER, -1, 1 << 64)):
            x = np.full(size, base, np.uint64)
            x[0] = 1
            _POWERS.append(np.cumprod(x, dtype=np.uint64))
    return _POWERS[0], _POWERS[1]


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _sliding_least(x: np.ndarray, width: int) -> np.ndarray:
    n = len(x) - width + 1
    pad = -len(x) % width
    rows = np.append(x, np.full(pad, np.iinfo(np.uint64).max, np.uint64)).reshape(-1, width)
    ahead = np.minimum.accumulate(rows, axis=1).ravel()
    behind = np.minimum.accumulate(rows[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[:n], ahead[width - 1 : width - 1 + n])


def merged(spans: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """(text, start, end) in order, overlapping or touching ones as one."""
    out: list[tuple[int, int, int]] = []
    for t, a, b in sorted(spans):
        if out and out[-1][0] == t and a <= out[-1][2]:
            out[-1] = (t, out[-1][1], max(out[-1][2], b))
        else:
            out.append((t, a, b))
    return out


def scan_chunk(texts: list[bytes]) -> tuple[list[tuple[int, int, int]], dict[str, np.ndarray]]:
    """(repeats inside the chunk as (text, start, end), places that go on: text, pos, the anchor's hash and the digest of the surroundings)."""
    size = np.fromiter(map(len, texts), np.int64, len(texts))
    if not len(size) or size.max() < LENGTH:
        return [], {k: np.zeros(0, np.int64) for k in ("text", "pos", "anchor", "high", "low")}
    joined = b"".join(texts)
    data = np.frombuffer(joined, np.uint8)
    n = len(data)
    begin = np.cumsum(size) - size
    text_of = np.repeat(np.arange(len(texts), dtype=np.int32), size)
    power, inverse = _powers(n + 1)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum(_VALUES[data] * power[:n], out=total[1:])
    starts = np.flatnonzero(np.repeat(begin + size, size) - np.arange(n) >= LENGTH)
    gram = _mix((total[ANCHOR:] - total[:-ANCHOR]) * inverse[: n - ANCHOR + 1])
    del total
    packed = (gram & np.uint64(0xFFFFFFFF00000000)) | np.arange(len(gram), dtype=np.uint64)
    chosen = _sliding_least(packed, REACH + 1)[starts] & np.uint64(0xFFFFFFFF)
    pos = np.unique(chosen.astype(np.int64))
    anchor = gram[pos]
    del gram, packed, chosen, starts
    t = text_of[pos]
    low = np.maximum(begin[t], pos - REACH)
    high = np.minimum(begin[t] + size[t], pos + LENGTH)
    # places whose anchors hash alike, in order of their positions
    order = np.argsort(anchor, kind="stable")
    edges = np.flatnonzero(np.append(np.append(True, anchor[order[1:]] != anchor[order[:-1]]), True))
    alone = np.diff(edges) == 1
    repeats: list[tuple[int, int, int]] = []
    keep = np.ones(len(pos), bool)
    p, lo, hi, of, offset = (x.tolist() for x in (pos, low, high, t, begin[t]))
    for a, b in zip(edges[:-1][~alone].tolist(), edges[1:][~alone].tolist(), strict=True):
        by: dict[bytes, list[int]] = {}
        for i in order[a:b].tolist():
            by.setdefault(joined[p[i] : p[i] + ANCHOR], []).append(i)
        for members in by.values():
            if len(members) < 2:
                continue
            lefts, rights = [joined[lo[i] : p[i]][::-1] for i in members], [joined[p[i] + ANCHOR : hi[i]] for i in members]
            seen = set()
            for i, around, ranges in zip(members, zip(lefts, rights, strict=True), repeated_offsets(lefts, rights), strict=True):
                # windows that start ``last`` to ``first`` bytes before the anchor
                repeats += [(of[i], p[i] - offset[i] - last, p[i] - offset[i] - first + LENGTH) for first, last in ranges]
                keep[i] = around not in seen
                seen.add(around)
    on = np.flatnonzero(keep)
    digests = b"".join([hashlib.blake2b(joined[lo[i] : hi[i]] + bytes((p[i] - lo[i],)), digest_size=16).digest() for i in on.tolist()])
    two = np.frombuffer(digests, "<i8").reshape(-1, 2)
    return merged(repeats), {"text": t[on].astype(np.int64), "pos": (pos - begin[t])[on], "anchor": anchor[on].view(np.int64), "high": two[:, 0], "low": two[:, 1]}


# --- stages ------------------------------------------------------------------------------------------------------

_PLACES = "anchor long, high long, low long, part long, text int, pos int"
_JUDGED = "ask boolean, anchor long, part long, text int, first int, last int"
#: Of what a window has beside its anchor, half lies on one side at least.
HALF = REACH // 2


def _files(folder: str, part: int) -> tuple[str, str]:
    return f"{folder}/part-{part}.parquet", f"{folder}/repeats-{part}.parquet"


class _Writer:
    def __init__(self, path: str, schema: pa.Schema):
        store, inner = open_store(path)
        store.create_dir(inner.rpartition("/")[0], recursive=True)
        self.stream = store.open_output_stream(inner)
        self.file = pq.ParquetWriter(self.stream, schema, compression="zstd")

    def close(self) -> None:
        self.file.close()
        self.stream.close()


def _scan(docs: DataFrame, folder: str) -> DataFrame:
    """Writes the part files and returns the places, and for each part a row without an anchor; to be saved, so that one attempt of each task counts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part = TaskContext.get().taskAttemptId()
        schema = pa.schema([("text", pa.int32()), ("start", pa.int32()), ("end", pa.int32())])
        texts = spans = None
        held: list[bytes] = []
        base = weight = 0

        def flush() -> pa.RecordBatch:
            nonlocal held, base, weight
            repeats, places = scan_chunk(held)
            if repeats:
                a = np.array(repeats, np.int32)
                spans.file.write_table(pa.table([a[:, 0] + base, a[:, 1], a[:, 2]], schema=schema))
            m = len(places["pos"])
            cols = [places["anchor"], places["high"], places["low"], np.full(m, part, np.int64), (places["text"] + base).astype(np.int32), places["pos"].astype(np.int32)]
            base, held, weight = base + len(held), [], 0
            return pa.RecordBatch.from_arrays([pa.array(c) for c in cols], names=["anchor", "high", "low", "part", "text", "pos"])

        for batch in batches:
            if texts is None:
                texts, spans = (_Writer(p, s) for p, s in zip(_files(folder, part), (batch.schema, schema), strict=True))
            for at in range(0, batch.num_rows, 512):
                rows = batch.slice(at, 512)
                texts.file.write_batch(rows)
                for cell in rows.column(1):
                    held.append(cell.as_py())
                    weight += len(held[-1])
                    if weight >= CHUNK:
                        yield flush()
        if texts is not None:
            if held:
                yield flush()
            texts.close()
            spans.close()
            one = [pa.array([None], pa.int64())] * 3 + [pa.array([part], pa.int64()), pa.array([-1], pa.int32()), pa.array([0], pa.int32())]
            yield pa.RecordBatch.from_arrays(one, names=["anchor", "high", "low", "part", "text", "pos"])

    text = F.coalesce(F.col("text").cast("string"), F.lit("")).cast("binary")
    return docs.select("doc_id", text.alias("text")).mapInArrow(run, _PLACES)


def _grouped(batches: Iterator[pa.RecordBatch], key: str, rows: int) -> Iterator[pa.Table]:
    """Tables of whole groups of a sorted stream, of about ``rows`` rows or one group."""
    held: list[pa.RecordBatch] = []
    n = 0
    for batch in batches:
        held.append(batch)
        n += batch.num_rows
        if n >= rows:
            table = pa.Table.from_batches(held).combine_chunks()
            k = table.column(key).to_numpy(zero_copy_only=False)
            cut = int(np.flatnonzero(k == k[-1])[0]) if k[-1] == k[-1] else 0
            if cut:
                yield table.slice(0, cut).combine_chunks()
                table = table.slice(cut)
            held, n = table.to_batches(), table.num_rows
    if n:
        yield pa.Table.from_batches(held).combine_chunks()


def _judge(places: DataFrame) -> DataFrame:
    """Spans that are repeated as a whole, and the places to look up: one for each surrounding of an anchor with several.

    Rows come sorted by anchor and digest; what the rows ahead decide is held back: the last row, and the first place of its anchor."""
    names = ["ask", "anchor", "part", "text", "first", "last"]

    def rows(flag: bool, c: dict[str, np.ndarray], whole: np.ndarray) -> pa.RecordBatch:
        pos = c["pos"]
        first, last = (pos, whole) if flag else (np.maximum(0, pos - REACH), pos + LENGTH)
        cols = [np.full(len(pos), flag), c["anchor"], c["part"], c["text"].astype(np.int32), first.astype(np.int32), last.astype(np.int32)]
        return pa.RecordBatch.from_arrays([pa.array(x) for x in cols], names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys = ("anchor", "high", "low", "part", "text", "pos")
        held = {k: np.zeros(0, np.int64) for k in keys}  # the last row
        held_later = False  # whether it repeats the row before
        lead = {k: np.zeros(0, np.int64) for k in keys}  # the first place of the anchor before it, while that has one surrounding; then without a position
        lead_whole = False

        def judge(c: dict[str, np.ndarray], last: bool) -> Iterator[pa.RecordBatch]:
            nonlocal held, held_later, lead, lead_whole
            n = len(c["pos"])
            if not n:
                return
            same_anchor = c["anchor"][1:] == c["anchor"][:-1]
            same = same_anchor & (c["high"][1:] == c["high"][:-1]) & (c["low"][1:] == c["low"][:-1])
            later = np.append(held_later, same)
            whole = later | np.append(same, False)
            m = n if last else n - 1  # rows that are decided now
            take = lambda mask: {k: v[mask] for k, v in c.items()}
            if whole[:m].any():
                yield rows(False, take(np.flatnonzero(whole[:m])), whole[:0])
            # the first of each surrounding; it is asked about if its anchor has another
            firsts = np.flatnonzero(~later[:m])
            if len(firsts):
                anchors = c["anchor"][firsts]
                new = np.append(not (len(lead["pos"]) and lead["anchor"][0] == anchors[0]), anchors[1:] != anchors[:-1])
                if not new[0] and lead["pos"][0] >= 0:
                    yield rows(True, lead, np.array([lead_whole]))
                    lead = lead | {"pos": np.array([-1])}
                edges = np.append(np.flatnonzero(np.append(True, anchors[1:] != anchors[:-1])), len(anchors))
                many = np.repeat(np.diff(edges), np.diff(edges)) > 1
                ask = many.copy()
                if not new[0]:
                    ask[: edges[1]] = True
                # the last anchor may go on: alone so far, its place waits; asked about already, only the anchor is remembered
                tail = int(edges[-2])
                if len(anchors) - tail == 1 and not ask[tail]:
                    lead, lead_whole = take(firsts[tail:]), bool(whole[firsts[tail]])
                else:
                    lead = take(firsts[tail : tail + 1]) | {"pos": np.array([-1])}
                if ask.any():
                    yield rows(True, take(firsts[ask]), whole[firsts[ask]])
            held_later = bool(later[-1])
            held = {k: v[m:] for k, v in c.items()}

        for batch in batches:
            bare = batch.filter(pa.compute.is_null(batch.column("anchor")))
            if bare.num_rows:
                zero = pa.array(np.zeros(bare.num_rows, np.int32))
                yield pa.RecordBatch.from_arrays([pa.array([False] * bare.num_rows), pa.array([None] * bare.num_rows, pa.int64()), bare.column("part"), bare.column("text"), zero, zero], names=names)
            batch = batch.filter(pa.compute.is_valid(batch.column("anchor")))
            if batch.num_rows:
                yield from judge({k: np.concatenate([held[k], batch.column(k).to_numpy()]) for k in keys}, False)
        yield from judge(held, True)

    order = ["anchor", "high", "low"]
    return places.repartition("anchor").sortWithinPartitions(*order).mapInArrow(run, _JUDGED)


def _read_part(folder: str, part: int) -> Iterator[tuple[int, pa.RecordBatch]]:
    """(number of the first row, rows) of a part file, a row group at a time."""
    store, path = open_store(_files(folder, part)[0])
    with store.open_input_file(path) as f:
        file, base = pq.ParquetFile(f), 0
        for g in range(file.num_row_groups):
            for batch in file.read_row_group(g).to_batches():
                yield base, batch
                base += batch.num_rows


def _surroundings(asked: DataFrame, folder: str) -> DataFrame:
    """The bytes around the asked places, out of their part files: the reversed ones before the anchor, the anchor and those behind it.

    A row for each side of the anchor that has ``HALF`` bytes, with the hash of these."""
    schema = "anchor long, side int, half long, part long, text int, pos int, whole boolean, before binary, after binary"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        for table in _grouped(batches, "part", 20_000):
            c = {k: table.column(k).to_numpy() for k in ("anchor", "part", "text", "first", "last")}
            for part in np.unique(c["part"]).tolist():
                mine = np.flatnonzero(c["part"] == part)
                mine = mine[np.argsort(c["text"][mine], kind="stable")]
                texts = c["text"][mine]
                for base, rows in _read_part(folder, part):
                    a, b = np.searchsorted(texts, [base, base + rows.num_rows])
                    if a == b:
                        continue
                    at, side, half, before, after, now, text = [], [], [], [], [], -1, b""
                    for i in mine[a:b].tolist():
                        if c["text"][i] != now:
                            now = c["text"][i]
                            text = rows.column(1)[int(now) - base].as_py()
                        p = int(c["first"][i])
                        left, right = text[max(0, p - REACH) : p][::-1], text[p : p + LENGTH]
                        for k, near in enumerate((left[:HALF], right[ANCHOR : ANCHOR + HALF])):
                            if len(near) == HALF:
                                at.append(i)
                                side.append(k)
                                half.append(xxhash.xxh64_intdigest(near) - (1 << 63))
                                before.append(left)
                                after.append(right)
                    if at:
                        cols = [c["anchor"][at], np.array(side, np.int32), np.array(half, np.int64), c["part"][at], c["text"][at], c["first"][at], c["last"][at] > 0]
                        yield pa.RecordBatch.from_arrays([*map(pa.array, cols), pa.array(before, pa.binary()), pa.array(after, pa.binary())], names=["anchor", "side", "half", "part", "text", "pos", "whole", "before", "after"])

    order = ["part", "text"]
    return asked.drop("ask").repartition("part").sortWithinPartitions(*order).mapInArrow(run, schema)


def _compare(around: DataFrame) -> DataFrame:
    """Spans that windows shared by two surroundings of one anchor cover."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in _grouped(batches, "half", 20_000):
            key = [table.column(k).to_numpy() for k in ("half", "anchor", "side")]
            lefts, rights = table.column("before").to_pylist(), table.column("after").to_pylist()
            part, text, pos, whole = (table.column(k).to_pylist() for k in ("part", "text", "pos", "whole"))
            new = np.append(True, np.any([k[1:] != k[:-1] for k in key], axis=0))
            edges = np.append(np.flatnonzero(new), len(new)).tolist()
            rows = []
            for a, b in zip(edges, edges[1:], strict=False):
                by: dict[bytes, list[int]] = {}
                for i in range(a, b):
                    by.setdefault(rights[i][:ANCHOR], []).append(i)
                for members in by.values():
                    if len(members) < 2 or all(whole[i] for i in members):
                        continue
                    for i, ranges in zip(members, repeated_offsets([lefts[i] for i in members], [rights[i][ANCHOR:] for i in members]), strict=True):
                        rows += [(part[i], text[i], pos[i] - last, pos[i] - first + LENGTH) for first, last in ranges if not whole[i]]
            if rows:
                cols = zip(zip(*rows, strict=True), (pa.int64(), pa.int32(), pa.int32(), pa.int32()), strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in cols], names=["part", "text", "first", "last"])

    order = ["half", "anchor", "side"]
    return around.repartition(*order).sortWithinPartitions(*order).mapInArrow(run, "part long, text int, first int, last int")


def _cut(spans: DataFrame, folder: str, kind: str) -> DataFrame:
    """Each part's documents without the spans."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in _grouped(batches, "part", 1):
            parts = table.column("part").to_numpy()
            for part in np.unique(parts).tolist():
                mine = table.filter(pa.array(parts == part))
                store, path = open_store(_files(folder, part)[1])
                with store.open_input_file(path) as f:
                    near = pq.read_table(f)
                cols = [np.concatenate([mine.column(x).to_numpy(), near.column(y).to_numpy()]).astype(np.int64) for x, y in (("text", "text"), ("first", "start"), ("last", "end"))]
                order = np.lexsort((cols[1], cols[0]))
                text, first, last = (x[order] for x in cols)
                for base, rows in _read_part(folder, part):
                    out: list[list] = [[], [], [], []]
                    bounds = np.searchsorted(text, np.arange(base, base + rows.num_rows + 1))
                    for i, cell in enumerate(rows.column(1)):
                        data = cell.as_py()
                        a, b = int(bounds[i]), int(bounds[i + 1])
                        kept, at, runs, removed, digest = 0, 0, 0, 0, hashlib.sha256()
                        view = memoryview(data)
                        for s, e in zip(first[a:b].tolist(), last[a:b].tolist(), strict=True):
                            e = min(e, len(data))
                            if e <= at and runs:
                                continue
                            if s > at or not runs:
                                digest.update(view[at:s])
                                runs, removed = runs + 1, removed + e - s
                            else:
                                removed += e - at
                            at = e
                        digest.update(view[at:])
                        for c, v in zip(out, (len(data), removed, runs, digest.hexdigest()), strict=True):
                            c.append(v)
                    yield pa.RecordBatch.from_arrays([rows.column(0), *(pa.array(c, pa.int64()) for c in out[:3]), pa.array(out[3], pa.string())], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    schema = f"doc_id {kind}, n_bytes long, n_removed long, n_spans long, kept_sha256 string"
    return spans.repartition("part").sortWithinPartitions("part").mapInArrow(run, schema)


def remove_repeats(docs: DataFrame) -> DataFrame:
    """For every row its bytes, the bytes and maximal runs removed, and the digest of what stays."""
    work = Workspace(docs.sparkSession, "suffixes")
    folder = f"{work.path}/parts"
    judged = work.save(_judge(work.save(_scan(docs, folder), "places")), "judged")
    around = _surroundings(judged.where("ask"), folder)
    shared = work.save(_compare(around), "shared")
    spans = judged.where("not ask").select("part", "text", "first", "last").unionByName(shared)
    return _cut(spans, folder, dict(docs.dtypes)["doc_id"])
