"""Near-duplicates by the exact Jaccard similarity of word shingles, found by bit-sliced SimHash comparison.

Texts with equal shingle sets are merged first, so a group of copies of any size is one row from there on.  Bands of minima decide which texts meet: a band is the
hash of ``ROWS`` minima, and two texts of similarity J share one of the ``BANDS`` bands with probability 1 - (1 - J^ROWS)^BANDS, which misses 3 pairs in a
million at 0.8.  (Slices of SimHash bits would do for copies; at 0.8 some 39 of 256 bits differ, and slices that seldom miss such a pair are too short to part large tables.)
Texts that meet are compared by their SimHash fingerprints of ``WORDS`` words in bit planes (see ``simhash``), and pairs within ``RADIUS`` bits by their two shingle sets, so no
link is below the threshold.  Of pairs at 0.8 the radius misses fewer than one in 100,000 (4.4 standard deviations of a binomial); a pair with fewer than
``FEW`` shingles on either side is compared by its sets whatever its bits say.

Links are found in two steps, so that a large group costs no pair for each two of its members.  First every text of a bucket is compared with the bucket's hub, the text
that meets the most others (the original among its copies, as a rule), and the links found are joined to components.  Then only buckets that hold several components are left.
Their rows are compared in bit planes, tile by tile, and each bucket gives a spanning forest of its components that come within the radius: families.  In a family the texts
outside of its largest component are compared with all others, tile by tile, in bit planes and by their sets in the same task, which keeps a forest again.  So rows grow with
the number of texts, whatever the groups; only comparisons inside of tasks grow with pairs, and those of one component are never made.

Words are runs of bytes other than ASCII white space, A-Z in lower case; a text shorter than ``width`` words is one shingle.  Shingles are
compared by 64-bit hashes.  Rows: a null text is empty; texts without words form one group.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import simhash
from .common import Workspace, lean, sieve, sifted
from .components import components

SEED = 42
BANDS, ROWS = 32, 5
#: Shingles hashed at once, for very long texts in bounded memory.
CHUNK = 2048
WORDS, RADIUS = 4, 64
#: Fingerprints of fewer shingles than this are too coarse to keep two texts apart.
FEW = 32
_PRINTS = [f"fp{k}" for k in range(WORDS)]
#: Rows whose texts are worked on at once; pairs of one hub, and of a tile, that meet in one task.
SLICE, STAR, TILE = 512, 8192, 2048

_RNG = np.random.default_rng(SEED)
_FACTOR = _RNG.integers(0, 1 << 63, (BANDS * ROWS, 1), dtype=np.uint64) << np.uint64(1) | np.uint64(1)
_OFFSET = _RNG.integers(0, 1 << 63, (BANDS * ROWS, 1), dtype=np.uint64) << np.uint64(1)


def shingles(text: str | None, width: int) -> np.ndarray:
    """The sorted hashes of the distinct shingles."""
    import xxhash

    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    line = b" ".join(words)
    end = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    start = np.append(0, end[:-1] + 1)
    k = min(width, len(words))
    spans = zip(start[: len(words) - k + 1].tolist(), end[k - 1 :].tolist(), strict=True)
    digest = xxhash.xxh64_intdigest
    return np.unique(np.fromiter((digest(line[a:b], SEED) for a, b in spans), np.uint64))


def bands(found: np.ndarray) -> np.ndarray:
    """The hash of each band; shingles are given by their hashes, at least one."""
    import xxhash

    least = np.full(BANDS * ROWS, np.iinfo(np.uint64).max, np.uint64)
    for i in range(0, len(found), CHUNK):
        least = np.minimum(least, (found[i : i + CHUNK] * _FACTOR + _OFFSET).min(axis=1))
    packed, size = least.astype("<u8").tobytes(), 8 * ROWS
    return np.array([xxhash.xxh64_intdigest(packed[size * b : size * (b + 1)], b) for b in range(BANDS)], np.uint64).view(np.int64)


def alike(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Whether two sorted sets have a Jaccard similarity of so many hundredths at least."""
    if 100 * min(len(a), len(b)) < percent * max(len(a), len(b)):
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return 100 * both >= percent * (len(a) + len(b) - both)


def _nodes(sets: list[np.ndarray]) -> np.ndarray:
    import xxhash

    return np.array([xxhash.xxh64_intdigest(s.astype("<u8").tobytes(), SEED) for s in sets], np.uint64).view(np.int64)


def _sliced(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, SLICE):
            yield batch.slice(at, SLICE)


def _prints(docs: DataFrame, width: int) -> DataFrame:
    """(doc_id, node, bands): node names the shingle set; a text without words has no bands."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _sliced(batches):
            sets = [shingles(t.as_py(), width) for t in batch.column(1)]
            own = pa.array([bands(s) if len(s) else [] for s in sets], pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(_nodes(sets)), own], names=["doc_id", "node", "bands"])

    kind = dict(docs.dtypes)["doc_id"]
    return docs.select("doc_id", F.col("text").cast("string")).mapInArrow(run, f"doc_id {kind}, node long, bands array<long>")


def _sets(docs: DataFrame, width: int) -> DataFrame:
    """(node, shingles, n, fingerprint) of each row, the hashes as bytes."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _sliced(batches):
            found = [shingles(t.as_py(), width) for t in batch.column(0)]
            packed = pa.array([x.astype("<u8").tobytes() for x in found], pa.binary())
            fps = np.array([simhash.majority(x, WORDS) for x in found], np.uint64).reshape(-1, WORDS).view(np.int64)
            size = pa.array([len(x) for x in found], pa.int32())
            yield pa.RecordBatch.from_arrays([pa.array(_nodes(found)), packed, size, *(pa.array(np.ascontiguousarray(c)) for c in fps.T)], names=["node", "shingles", "n", *_PRINTS])

    return docs.select(F.col("text").cast("string")).mapInArrow(run, "node long, shingles binary, n int, " + ", ".join(f"{c} long" for c in _PRINTS))


def _near(pairs: DataFrame, prints: DataFrame) -> DataFrame:
    """The pairs (u, v) whose fingerprints are within the radius, or too coarse to tell."""
    names = [[f"{side}{c}" for c in _PRINTS] for side in "ab"]

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            on = simhash.alike(*(simhash.stacked(batch, n) for n in names), RADIUS) | batch.column("few").to_numpy(zero_copy_only=False)
            yield batch.select(["u", "v"]).filter(pa.array(on))

    one, other = (prints.toDF(key, few, *n) for key, few, n in zip("uv", ("_fu", "_fv"), names, strict=True))
    joined = pairs.join(one, "u").join(other, "v")
    return joined.select("u", "v", (F.col("_fu") | F.col("_fv")).alias("few"), *names[0], *names[1]).mapInArrow(run, "u long, v long")


def _star(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (u, v) that are alike: the set of u comes first, those of all v behind it, and none is held but that of u.

    The pairs of a u with many are dealt to several tasks."""
    parts = F.floor(F.col("n") / STAR).cast("int")
    hubs = pairs.groupBy("u").agg(F.count("*").alias("n")).withColumn("parts", parts + 1).drop("n")
    own = sets.select("node", "shingles")
    heads = hubs.select("u", F.col("u").alias("v"), F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part")).withColumn("place", F.lit(0))
    tails = pairs.join(hubs, "u").select("u", "v", F.pmod(F.xxhash64("v"), F.col("parts").cast("long")).cast("int").alias("part"), F.lit(1).alias("place"))
    rows = heads.unionByName(tails).join(own, F.col("v") == F.col("node")).select("u", "part", "place", "v", "shingles")

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        head = np.zeros(0, np.uint64)
        for batch in batches:
            u, v, place = (batch.column(k).to_numpy() for k in (0, 3, 2))
            on = np.zeros(len(u), bool)
            for i, (tail, cell) in enumerate(zip(place.tolist(), batch.column(4), strict=True)):
                own = np.frombuffer(cell.as_buffer(), "<u8")
                if tail:
                    on[i] = alike(head, own, percent)
                else:
                    head = own.copy()
            yield pa.RecordBatch.from_arrays([pa.array(u[on]), pa.array(v[on])], names=["u", "v"])

    return rows.repartition("u", "part").sortWithinPartitions("u", "part", "place").mapInArrow(run, "u long, v long")


def _kin(rows: DataFrame, tile: int, percent: int) -> DataFrame:
    """Links between the roots of rows (key, node, root, n, fingerprint) that share a key and are within the radius, or both small: a forest of each bucket."""
    order = ["key", "lo", "hi"]

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, ends in simhash.whole_buckets(batches, order, 4 * tile):
            root, size = (table.column(c).to_numpy() for c in ("root", "n"))
            forest = simhash.Forest(len(root))
            starts = np.append(0, np.flatnonzero(np.diff(ends)) + 1)
            bucket = np.searchsorted(starts, np.arange(len(root)), side="right")
            by = np.lexsort((root, bucket))
            same = (bucket[by][1:] == bucket[by][:-1]) & (root[by][1:] == root[by][:-1])
            forest.join(by[:-1][same], by[1:][same])
            links = []
            for at, shift in simhash.pairs_within(simhash.stacked(table, _PRINTS), ends, RADIUS):
                links += forest.join(at, at + shift)
            small = np.flatnonzero(size * percent < FEW * 100)
            near = bucket[small][1:] == bucket[small][:-1]
            links += forest.join(small[:-1][near], small[1:][near])
            found = np.array(links, np.int64).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([pa.array(root[found[:, 0]]), pa.array(root[found[:, 1]])], names=["u", "v"])

    return simhash.tiled(rows, ["key"], tile).repartition(*order).sortWithinPartitions(*order).mapInArrow(run, "u long, v long")


def linked(root: np.ndarray, sets: list[np.ndarray], fps: np.ndarray, percent: int, radius: int = RADIUS) -> list[tuple[int, int]]:
    """Positions of alike rows of different roots, a spanning forest: pairs within the radius, or of few shingles, decided by their sets."""
    n, size = len(root), np.fromiter(map(len, sets), np.int64, len(sets))
    forest, links = simhash.Forest(n), []
    by = np.argsort(root, kind="stable")
    same = root[by][1:] == root[by][:-1]
    forest.join(by[:-1][same], by[1:][same])
    _, flat = np.unique(np.concatenate(sets), return_inverse=True)
    end = np.cumsum(size)
    mark = np.zeros(int(flat.max()) + 1 if len(flat) else 0, np.int32)
    own = [flat[b - m : b] for b, m in zip(end.tolist(), size.tolist(), strict=True)]

    def settle(a: np.ndarray, b: np.ndarray) -> None:
        lab = forest.flat()
        on = (lab[a] != lab[b]) & (100 * np.minimum(size[a], size[b]) >= percent * np.maximum(size[a], size[b]))
        a, b = a[on], b[on]
        order = np.argsort(a, kind="stable")
        a, b = a[order], b[order]
        edges = np.append(np.flatnonzero(np.append(True, a[1:] != a[:-1])), len(a)).tolist() if len(a) else [0]
        for lo, hi in zip(edges, edges[1:], strict=False):
            i = int(a[lo])
            mark[own[i]] = 1
            for at in range(lo, hi, 64):
                some = [j for j in b[at : min(hi, at + 64)].tolist() if forest.root(i) != forest.root(j)]
                if some:
                    starts = np.append(0, np.cumsum(size[some])[:-1])
                    both = np.add.reduceat(mark[np.concatenate([own[j] for j in some])], starts)
                    good = 100 * both >= percent * (size[i] + size[some] - both)
                    links.extend(forest.join(np.full(int(good.sum()), i), np.array(some)[good]))
            mark[own[i]] = 0

    held: list[tuple[np.ndarray, np.ndarray]] = []
    weight = 0

    def hold(a: np.ndarray, b: np.ndarray) -> None:
        nonlocal weight
        lab = forest.flat()
        on = lab[a] != lab[b]
        if on.any():
            held.append((a[on], b[on]))
            weight += int(on.sum())
            if weight > 1 << 18:
                flush()

    def flush() -> None:
        nonlocal weight
        if held:
            settle(*(np.concatenate(x) for x in zip(*held, strict=True)))
        held.clear()
        weight = 0

    for rows, shift in simhash.pairs_within(fps, np.full(n, n), radius):
        hold(rows, rows + shift)
    small = np.flatnonzero(size * percent < FEW * 100)
    for k in range(1, len(small)):
        hold(np.full(k, small[k]), small[:k])
    flush()
    return links


def _families(members: DataFrame, sets: DataFrame, percent: int, tile: int) -> DataFrame:
    """Links (u, v) between members (node, root, family) of one family and different roots: those outside of the family's largest root against all."""
    counts = members.groupBy("family", "root").agg(F.count("*").alias("n"))
    main = counts.groupBy("family").agg(F.max_by("root", F.struct("n", "root")).alias("main"), F.max("n").alias("most"), F.sum("n").alias("all"))
    tiles = main.select("family", "main", F.ceil((F.col("all") - F.col("most")) / tile).cast("int").alias("outer"), F.ceil(F.col("most") / tile).cast("int").alias("inner"))
    rows = members.join(tiles, "family")
    inside, hashed = F.col("root") == F.col("main"), F.xxhash64("node")
    own = F.when(inside, F.col("outer") + F.pmod(hashed, F.col("inner").cast("long"))).otherwise(F.pmod(hashed, F.col("outer").cast("long"))).cast("int")
    others = F.sequence(F.lit(0), F.when(inside, F.col("outer")).otherwise(F.col("outer") + F.col("inner")) - 1)
    rows = rows.select("family", "node", "root", own.alias("own"), F.explode(others).alias("other"))
    rows = rows.select("family", F.least("own", "other").alias("lo"), F.greatest("own", "other").alias("hi"), "node", "root")
    order = ["family", "lo", "hi"]

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, ends in simhash.whole_buckets(batches, order, 1):
            at = 0
            while at < table.num_rows:
                part = table.slice(at, int(ends[at]) - at)
                at = int(ends[at])
                node = part.column("node").to_numpy()
                own = [np.frombuffer(x.as_buffer(), "<u8") for x in part.column("shingles")]
                found = np.array(linked(part.column("root").to_numpy(), own, simhash.stacked(part, _PRINTS), percent), np.int64).reshape(-1, 2)
                yield pa.RecordBatch.from_arrays([pa.array(node[found[:, 0]]), pa.array(node[found[:, 1]])], names=["u", "v"])

    return rows.join(sets, "node").select(*order, "node", "root", "shingles", *_PRINTS).repartition(*order).sortWithinPartitions(*order).mapInArrow(run, "u long, v long")


def groups(docs: DataFrame, width: int, percent: int, tile: int = TILE) -> tuple[DataFrame, DataFrame]:
    """(doc_id, node) of all rows, and (node, component_id): the smallest doc_id that a node reaches by links."""
    work = Workspace(docs.sparkSession, "neardup")
    prints = work.save(_prints(docs, width), "prints")
    distinct = prints.groupBy("node").agg(F.min("doc_id").alias("least"), F.first("bands").alias("bands"))
    rows = distinct.select("node", F.explode("bands").alias("key"))
    # counts are combined before they are shuffled; the joins with a crowded bucket are such that adaptive execution splits
    crowd = rows.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
    shared = work.save(rows.join(crowd, "key").select("key", "node", "n"), "shared")

    # texts are found again by a sieve of their ids, which lets some others pass, and an id may stand for several texts; so the nodes decide once more
    near = work.save(shared.groupBy("node").agg(F.sum("n").alias("weight")), "near")
    ids = prints.join(near, "node").groupBy("node").agg(F.min("doc_id").alias("_near_id")).select("_near_id")
    texts = sifted(docs, F.col("doc_id"), sieve(ids, F.col("_near_id")), True)
    sets = work.save(_sets(texts, width).join(near, "node", "left_semi").dropDuplicates(["node"]), "sets")
    bits = sets.select("node", (F.col("n") < FEW).alias("few"), *_PRINTS)

    hubs = work.save(shared.join(near, "node").groupBy("key").agg(F.max_by("node", F.struct("weight", "node")).alias("hub")), "hubs")
    pairs = shared.join(hubs, "key").where("node <> hub").select(F.col("hub").alias("u"), F.col("node").alias("v")).distinct()
    links = work.save(_star(work.save(_near(pairs, bits), "pairs"), sets, percent), "links")
    roots = work.save(components(links, work), "near_roots")
    known = roots.withColumnRenamed("node", "known")
    placed = work.save(shared.join(known, F.col("node") == F.col("known"), "left").select("key", "node", F.coalesce("root", "node").alias("root")), "placed")
    mixed = placed.groupBy("key").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo < hi").select("key")
    mixed = work.save(mixed, "mixed")
    open_rows = work.save(placed.join(mixed, "key").join(sets.drop("shingles"), "node"), "open")
    kin = work.save(_kin(open_rows, tile, percent), "kin")
    families = components(kin, work).select(F.col("node").alias("root"), F.col("root").alias("family"))
    members = work.save(open_rows.select("node", "root").distinct().join(families, "root"), "members")
    more = work.save(_families(members, sets, percent, tile), "more")
    final = roots if more.isEmpty() else work.save(components(links.unionByName(more), work), "roots")
    work.drop("shared", "near", "sets", "hubs", "pairs", "links", "placed", "mixed", "open", "kin", "members", "more")
    leasts = prints.groupBy("node").agg(F.min("doc_id").alias("least"))
    return prints.select("doc_id", "node"), simhash.components_of(leasts, final, work)
