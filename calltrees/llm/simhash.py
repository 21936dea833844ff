"""SimHash near-duplicates with bit-sliced comparison.

A fingerprint has a bit for each bit of the shingle hashes, set if over half of them have it.  It is one 64-bit word, or several, of as many hash functions.  Equal fingerprints are
merged first, so a group of copies of any size is one row from there on.  The bits are cut into ``radius + 2`` blocks; two fingerprints at most
``radius`` bits apart agree in two of them at least, so they share one of these buckets: (two blocks, their bits), about 21 bits wide at radius
four.  Buckets above ``tile`` rows are cut by hash into tiles, and each pair of tiles is a bucket of its own, so
no task holds more than two tiles.

Inside a task the rows lie sorted by bucket as bit planes (vertical storage: word w of plane b holds bit b of rows
64w to 64w+63).  For each shift s all pairs (row, row + s) are compared at once: a plane is XORed with itself shifted by
s rows, and the differing bits are added up in carry-save counters, as deep as the radius needs, with a sticky overflow.  Every few
planes the words in which all rows are over the radius are abandoned.  Of the links found a spanning forest is kept,
which has as many rows as there are fingerprints at most and the same components.

Rows: a null text is empty; a text with no word has fingerprint zero, which links like any other; rows with a null
doc_id get a fingerprint, and a component_id if a non-null doc_id is in their component; repeated rows come back as often as given;
extra columns are ignored.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Workspace, sieve, sifted
from .components import components

SEED = 42
RADIUS = 4
TILE = 4096
#: Planes between two looks for words to abandon.
STRIDE = 8
FULL = np.uint64(0xFFFFFFFFFFFFFFFF)


def fingerprint(text: str | None, width: int) -> int:
    """The text's one-word fingerprint as an unsigned integer."""
    return fingerprint_words(text, width, 1)[0]


def _rehash(x: np.ndarray, k: int) -> np.ndarray:
    """The k-th hash function out of the first one's values."""
    if not k:
        return x
    x = x + np.uint64(0x9E3779B97F4A7C15 * k % (1 << 64))
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def fingerprint_words(text: str | None, width: int, count: int) -> list[int]:
    import xxhash

    words = (text or "").encode("utf-8", "surrogatepass").lower().split()  # bytes: A-Z and ASCII white space only
    if not words:
        return [0] * count
    line = b" ".join(words)
    size = np.fromiter(map(len, words), np.int64, len(words))
    end = np.cumsum(size + 1) - 1
    start = end - size
    k = min(width, len(words))
    spans = zip(start[: len(words) - k + 1].tolist(), end[k - 1 :].tolist(), strict=True)
    digest = xxhash.xxh64_intdigest
    return majority(np.fromiter((digest(line[a:b], SEED) for a, b in spans), np.uint64), count)


def majority(hashes: np.ndarray, count: int) -> list[int]:
    """The fingerprint's words: a bit is set if over half of the hashes have it."""
    out = []
    for k in range(count):
        total = np.zeros(64, np.int64)
        for i in range(0, len(hashes), 1 << 16):  # a very long text in bounded memory
            bits = np.unpackbits(_rehash(hashes[i : i + (1 << 16)], k).astype(">u8").view(np.uint8).reshape(-1, 8), axis=1)
            total += bits.sum(axis=0, dtype=np.int64)
        out.append(int.from_bytes(np.packbits(2 * total > len(hashes)).tobytes(), "big"))
    return out


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def fingerprints(docs: DataFrame, width: int = 4, words: int = 1) -> DataFrame:
    """(doc_id, node, fp0, fp1...): the words' bit patterns as signed longs; node names the whole fingerprint."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = np.array([[signed(x) for x in fingerprint_words(t.as_py(), width, words)] for t in batch.column(1)], np.int64).reshape(-1, words)
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(rows[:, k]) for k in range(words))], names=["doc_id", *_names(words)])

    kind = dict(docs.dtypes)["doc_id"]
    found = docs.select("doc_id", F.col("text").cast("string")).mapInArrow(run, f"doc_id {kind}, " + ", ".join(f"{c} long" for c in _names(words)))
    return found.withColumn("node", F.col("fp0") if words == 1 else F.xxhash64(*_names(words)))


def _names(words: int) -> list[str]:
    return [f"fp{k}" for k in range(words)]


def planes_of(fps: np.ndarray) -> np.ndarray:
    """64 planes over the rows' 64-bit words, row r at bit r % 64 of word r // 64, and one word of padding."""
    n = -(-len(fps) // 64) * 64
    rows = np.zeros(n, "<u8")
    rows[: len(fps)] = fps
    bits = np.unpackbits(rows.view(np.uint8).reshape(n, 8), axis=1, bitorder="little")
    cols = np.packbits(np.ascontiguousarray(bits.T), axis=1, bitorder="little")
    return np.ascontiguousarray(cols).view("<u8").astype(np.uint64)


def all_planes(fps: np.ndarray) -> np.ndarray:
    """The planes of fingerprints of one word, or of several as columns."""
    return planes_of(fps) if fps.ndim == 1 else np.vstack([planes_of(np.ascontiguousarray(c)) for c in fps.T])


def _within(planes: np.ndarray, words: np.ndarray, shift: int, radius: int, others: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(words, mask): in the mask of a word, the rows that differ from the row ``shift`` further (of the other planes, if given) in ``radius`` bits at most."""
    others = planes if others is None else others
    skip, by = divmod(shift, 64)
    width = planes.shape[1]
    near, far = np.minimum(words + skip, width - 1), np.minimum(words + skip + 1, width - 1)
    counts = [np.zeros(len(words), np.uint64) for _ in range(max(1, radius.bit_length()))]
    over = np.zeros(len(words), np.uint64)
    left, right = np.uint64(64 - by), np.uint64(by)
    for k in range(len(planes)):
        other = others[k][near] >> right if by else others[k][near]
        if by:
            other |= others[k][far] << left
        carry = planes[k][words] ^ other
        for i, bit in enumerate(counts):
            counts[i], carry = bit ^ carry, bit & carry
        over |= carry
        if k % STRIDE == STRIDE - 1:
            over |= _above(counts, radius)
            alive = np.flatnonzero(over != FULL)
            if len(alive) < len(words):
                words, near, far, over = (x[alive] for x in (words, near, far, over))
                counts = [x[alive] for x in counts]
                if not len(words):
                    break
    return words, ~over


def _above(counts: list[np.ndarray], radius: int) -> np.ndarray:
    """Where the count exceeds the radius; the counts are given bit by bit, the lowest first."""
    out, equal = np.zeros_like(counts[0]), np.full_like(counts[0], FULL)
    for i in range(len(counts) - 1, -1, -1):
        if radius >> i & 1:
            equal = equal & counts[i]
        else:
            out |= equal & counts[i]
            equal = equal & ~counts[i]
    return out


class Forest:
    """Union by smaller position, with flattened labels for whole arrays."""

    def __init__(self, n: int):
        self.up = np.arange(n)

    def root(self, i: int) -> int:
        up = self.up
        while up[i] != i:
            up[i] = up[up[i]]
            i = up[i]
        return int(i)

    def flat(self) -> np.ndarray:
        while True:
            nxt = self.up[self.up]
            if (nxt == self.up).all():
                return self.up
            self.up = nxt

    def join(self, a: np.ndarray, b: np.ndarray) -> list[tuple[int, int]]:
        lab = self.flat()
        fresh = lab[a] != lab[b]
        out = []
        for i, j in zip(a[fresh].tolist(), b[fresh].tolist(), strict=True):
            ri, rj = self.root(i), self.root(j)
            if ri != rj:
                self.up[max(ri, rj)] = min(ri, rj)
                out.append((i, j))
        return out


def _rows(words: np.ndarray, mask: np.ndarray) -> np.ndarray:
    """The rows that a mask names."""
    bits = np.unpackbits(mask.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    w, lane = np.nonzero(bits)
    return words[w] * 64 + lane


def pairs_within(fps: np.ndarray, ends: np.ndarray, radius: int) -> Iterator[tuple[np.ndarray, int]]:
    """(rows, shift): the rows that are within the radius of the row ``shift`` further, for every shift; the bucket of row r ends before row ends[r]."""
    n = len(fps)
    if n < 2:
        return
    planes = all_planes(fps)
    reach = ends - np.arange(n) - 1
    padded = np.zeros(planes.shape[1] * 64, np.int64)
    padded[:n] = reach
    most = padded.reshape(-1, 64).max(axis=1)
    words = np.flatnonzero(most > 0)
    for shift in range(1, int(most.max()) + 1):
        words = words[most[words] >= shift]
        kept, mask = _within(planes, words, shift, radius)
        if len(kept):
            rows = _rows(kept, mask)
            rows = rows[rows < n]
            rows = rows[reach[rows] >= shift]
            if len(rows):
                yield rows, shift


def spanning_links(fps: np.ndarray, ends: np.ndarray, radius: int = RADIUS) -> list[tuple[int, int]]:
    """Positions of linked rows, a spanning forest for each bucket."""
    forest, links = Forest(len(fps)), []
    for rows, shift in pairs_within(fps, ends, radius):
        links += forest.join(rows, rows + shift)
    return links


def alike(a: np.ndarray, b: np.ndarray, radius: int) -> np.ndarray:
    """For fingerprints side by side, whether each pair is within the radius."""
    if not len(a):
        return np.zeros(0, bool)
    mine, others = all_planes(a), all_planes(b)
    out = np.zeros(mine.shape[1] * 64, bool)
    out[_rows(*_within(mine, np.arange(mine.shape[1]), 0, radius, others))] = True
    return out[: len(a)]


def _masks(radius: int) -> list[int]:
    """The bits of every two of the ``radius + 2`` blocks, as signed longs."""
    cuts = [64 * k // (radius + 2) for k in range(radius + 3)]
    blocks = [(1 << b) - (1 << a) for a, b in zip(cuts, cuts[1:], strict=False)]
    return [signed(x | y) for x, y in itertools.combinations(blocks, 2)]


def tiled(rows: DataFrame, keys: list[str], tile: int) -> DataFrame:
    """The rows of buckets with several, with columns lo and hi: a bucket of T tiles is a bucket for each two of them, so its rows are needed T times."""
    kept = [c for c in rows.columns if c not in keys]
    sizes = rows.groupBy(*keys).agg(F.count("*").alias("_n")).where("_n > 1")
    sized = rows.join(sizes, keys).withColumn("_tiles", F.ceil(F.col("_n") / tile).cast("int"))
    own = F.pmod(F.xxhash64("node"), F.col("_tiles").cast("long")).cast("int")
    cut = sized.select(*kept, *keys, own.alias("_own"), F.explode(F.sequence(F.lit(0), F.col("_tiles") - 1)).alias("_other"))
    return cut.select(*kept, *keys, F.least("_own", "_other").alias("lo"), F.greatest("_own", "_other").alias("hi"))


def whole_buckets(batches: Iterator[pa.RecordBatch], keys: list[str], rows: int = 50_000) -> Iterator[tuple[pa.Table, np.ndarray]]:
    """(table of whole buckets, where each row's bucket ends) of a stream sorted by the keys."""
    held: list[pa.RecordBatch] = []
    n = 0

    def changes(table: pa.Table) -> np.ndarray:
        new = np.zeros(table.num_rows, bool)
        for c in keys:
            col = table.column(c).to_numpy()
            new[1:] |= col[1:] != col[:-1]
        return np.flatnonzero(new)

    def bounded(table: pa.Table) -> tuple[pa.Table, np.ndarray]:
        starts = np.append(changes(table), table.num_rows)
        return table, starts[np.searchsorted(starts, np.arange(table.num_rows), side="right")]

    for batch in batches:
        held.append(batch)
        n += batch.num_rows
        if n >= rows:  # the last bucket may go on
            table = pa.Table.from_batches(held).combine_chunks()
            new = changes(table)
            if len(new):
                yield bounded(table.slice(0, int(new[-1])).combine_chunks())
                table = table.slice(int(new[-1])).combine_chunks()
            held, n = table.to_batches(), table.num_rows
    if n:
        yield bounded(pa.Table.from_batches(held).combine_chunks())


def stacked(table: pa.Table | pa.RecordBatch, names: list[str]) -> np.ndarray:
    return np.stack([table.column(c).to_numpy().view(np.uint64) for c in names], axis=1)


def links(prints: DataFrame, radius: int = RADIUS, tile: int = TILE) -> DataFrame:
    """(u, v): linked nodes out of distinct one-word ones, with the components of all links found."""
    keys = F.array(*[F.struct(F.lit(k).alias("slice"), F.col("fp0").bitwiseAND(F.lit(m)).alias("value")) for k, m in enumerate(_masks(radius))])
    rows = prints.select("node", "fp0", F.explode(keys).alias("key")).select("node", "fp0", "key.slice", "key.value")
    order = ["slice", "value", "lo", "hi"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, ends in whole_buckets(batches, order):
            found = np.array(spanning_links(stacked(table, ["fp0"])[:, 0], ends, radius), np.int64).reshape(-1, 2)
            got = table.column("node").to_numpy()
            yield pa.RecordBatch.from_arrays([pa.array(got[found[:, 0]]), pa.array(got[found[:, 1]])], names=["u", "v"])

    return tiled(rows, ["slice", "value"], tile).repartition(*order).sortWithinPartitions(*order).mapInArrow(run, "u long, v long")


#: Parts that the rows of one component are dealt to when they learn its id.
SALTS = 32


def components_of(nodes: DataFrame, roots: DataFrame, work: Workspace) -> DataFrame:
    """(node, component_id): the smallest doc_id of a node's component, from (node, least) of all nodes and the roots of the linked ones.

    Nodes without a link are not joined by root, and those of one root are dealt to ``SALTS`` parts, so a large component is no task of its own."""
    known = roots.withColumnRenamed("node", "_known")
    named = work.save(nodes.join(known, F.col("node") == F.col("_known"), "left").select("node", "least", "root"), "named")
    linked = named.where(F.col("root").isNotNull())
    ids = linked.groupBy("root").agg(F.min("least").alias("component_id")).select("root", "component_id", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    found = linked.withColumn("salt", F.pmod(F.xxhash64("node"), F.lit(SALTS)).cast("int")).join(ids, ["root", "salt"]).select("node", "component_id")
    return found.unionByName(named.where(F.col("root").isNull()).select("node", F.col("least").alias("component_id")))


def _classes(docs: DataFrame, width: int, radius: int) -> tuple[DataFrame, DataFrame]:
    """The fingerprints of all rows, and (node, component_id)."""
    work = Workspace(docs.sparkSession, "simhash")
    prints = work.save(fingerprints(docs, width), "prints")
    distinct = work.save(prints.groupBy("node", "fp0").agg(F.min("doc_id").alias("least")), "distinct")
    roots = work.save(components(links(distinct, radius), work), "roots")
    return prints, components_of(distinct, roots, work)


def near_duplicates(docs: DataFrame, width: int = 4, radius: int = RADIUS) -> DataFrame:
    """One row per document row: doc_id, one-word fingerprint in hexadecimal digits, and the smallest doc_id it reaches by links."""
    prints, named = _classes(docs, width, radius)
    digits = F.lower(F.lpad(F.hex("fp0"), 16, "0"))
    return prints.join(named, "node").select("doc_id", digits.alias("fingerprint"), "component_id")


#: The pipeline's stage: shingles of five words, Jaccard similarity in hundredths.
STAGE_WIDTH, STAGE_PERCENT = 5, 80


def one_of_each(docs: DataFrame) -> DataFrame:
    """The rows of the document with the smallest doc_id in each group of near-duplicates (word shingles of five, Jaccard similarity 0.8 or
    more; fingerprints of several words are compared in bit planes, see ``neardup``), all columns; of rows that repeat this doc_id one stays.

    Groups of documents without any doc_id keep one row as well.  Rows are told by their ids: only those that go, or repeat an id, are shuffled with their texts."""
    from . import neardup

    prints, named = neardup.groups(docs, STAGE_WIDTH, STAGE_PERCENT)
    stays = F.col("doc_id").eqNullSafe(F.col("component_id"))
    ids = prints.join(named, "node").groupBy("doc_id").agg(F.max(stays).alias("stays"), F.count("*").alias("n"))
    ids = Workspace(docs.sparkSession, "one-of-each").save(ids, "ids")
    marks = sieve(ids.where("not stays or n > 1"), F.col("doc_id"))
    kept = ids.where("stays").select(F.col("doc_id").alias("_kept_id"))
    rest = sifted(docs, F.col("doc_id"), marks, True)
    rest = rest.join(kept, F.col("doc_id").eqNullSafe(F.col("_kept_id")), "left_semi").dropDuplicates(["doc_id"])
    return sifted(docs, F.col("doc_id"), marks, False).unionByName(rest)
