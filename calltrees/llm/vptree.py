"""Nearest neighbours by vantage-point trees, one tree per shard.

Rows are dealt to cells by the nearest of at most ``CELLS`` pivots (the rows with the smallest hashes, a sample of fixed size), and cells by a hash of vec_id to shards of about
``shard_rows``; each shard's tree is built in one task and written as a file to the index folder in the shared store, with the shard's ball: its pivot and the
distance of its farthest row.  Queries are cut into blocks of bounded size in the same way.  A search task takes one (shard, block) pair and walks the tree with
all queries of the block at once.  First every block searches the shards of its own cell.  The distances of the k-th rows found are the queries' bounds from there on:
other shards are searched only by blocks whose ball comes within the block's largest bound, in them only by queries whose own bound reaches the shard's ball, and
the walk prunes by the bound from its first node on.  A window keeps the best k of all shards (Spark limits groups before it shuffles them).

A node holds a vantage point and the median distance mu of its rows to it.  A query at distance d from the vantage point enters
the side it lies on first, and the other one if |d - mu| <= factor * (distance of its k-th best so far).  Factor one is the triangle
inequality itself and so exact; smaller factors visit fewer nodes and may miss neighbours.

Rows: vectors that are null, empty, zero, or hold null or non-finite components take no part, as queries or as candidates, and neither
does a null vec_id; a query meets vectors of its own length only; of rows with one vec_id the one with the smallest
vector counts; equal distances go to the smaller vec_id; fewer candidates than k give fewer rows.
"""

from __future__ import annotations

import io
import math
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import Workspace, open_store

LEAF = 128
SHARD_ROWS = 8192
BLOCK_QUERIES = 1024
CELLS = 1024
K = 10


class Tree:
    """A vantage-point tree as flat arrays: node i's rows are order[lo[i]:hi[i]]; inner nodes have a point and two children."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, seed: int = 7):
        self.ids, self.vectors = ids, vectors.astype(np.float64)
        self.order = np.arange(len(ids))
        self.nodes: list[tuple[int, int, int, float, int, int]] = []  # lo, hi, point, mu, inner, outer
        rng = np.random.default_rng(seed)
        if len(ids):
            self._grow(0, len(ids), rng)

    def _grow(self, lo: int, hi: int, rng: np.random.Generator) -> int:
        at = len(self.nodes)
        self.nodes.append((lo, hi, -1, 0.0, -1, -1))
        if hi - lo <= LEAF:
            return at
        rows = self.order[lo:hi]
        point = int(rows[rng.integers(len(rows))])
        d = distances(self.vectors[rows], self.vectors[point])
        by = np.argsort(d, kind="stable")
        mid = int(np.searchsorted(d[by], np.median(d), side="right"))
        if mid >= len(rows):  # at least half of the rows lie on the median: cut just below it
            mid = int(np.searchsorted(d[by], np.median(d), side="left"))
        if not 0 < mid < len(rows):  # all equally far, as copies are: a leaf of any size
            return at
        self.order[lo:hi] = rows[by]
        mu = float((d[by[mid - 1]] + d[by[mid]]) / 2)
        inner = self._grow(lo, lo + mid, rng)
        outer = self._grow(lo + mid, hi, rng)
        self.nodes[at] = (lo, hi, point, mu, inner, outer)
        return at

    def search(self, q_ids: np.ndarray, queries: np.ndarray, k: int, factor: float, limit: np.ndarray | None = None, reach: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """(ids, distances), each len(queries) x k, by distance then id; missing ones have distance inf.

        limit: distances beyond which rows are of no use; reach: how near each query can come to any row, of which those beyond the limit are left out."""
        best_d = np.full((len(queries), k), np.inf)
        best_i = np.full((len(queries), k), np.iinfo(np.int64).max)
        limit = np.full(len(queries), np.inf) if limit is None else limit
        active = np.arange(len(queries))
        if reach is not None:
            active = active[reach <= factor * limit + 1e-9 * (1 + reach)]
        if self.nodes and len(active):
            self._visit(0, active, q_ids, queries, k, factor, best_d, best_i, limit)
        return best_i, best_d

    def _visit(self, at, active, q_ids, queries, k, factor, best_d, best_i, limit) -> None:
        lo, hi, point, mu, inner, outer = self.nodes[at]
        if point < 0:
            step = max(1, (1 << 20) // max(1, self.vectors.shape[1] * (hi - lo)))  # bounded temporary
            for a in range(0, len(active), step):
                self._leaf(self.order[lo:hi], active[a : a + step], q_ids, queries, k, best_d, best_i)
            return
        d = distances(queries[active], self.vectors[point])
        near = d <= mu
        slack = 1e-9 * (1 + mu)  # rounding must not prune
        for first, second, mine in ((inner, outer, near), (outer, inner, ~near)):
            if mine.any():
                self._visit(first, active[mine], q_ids, queries, k, factor, best_d, best_i, limit)
        for side, mine in ((outer, near), (inner, ~near)):
            cross = mine & (np.abs(d - mu) <= factor * np.minimum(best_d[active, -1], limit[active]) + slack)
            if cross.any():
                self._visit(side, active[cross], q_ids, queries, k, factor, best_d, best_i, limit)

    def _leaf(self, rows, active, q_ids, queries, k, best_d, best_i) -> None:
        d = np.stack([distances(self.vectors[rows], queries[a]) for a in active])
        ids = np.broadcast_to(self.ids[rows], d.shape)
        d = np.where(ids == q_ids[active][:, None], np.inf, d)
        ids = np.where(np.isinf(d), np.iinfo(np.int64).max, ids)
        all_d, all_i = np.concatenate([best_d[active], d], axis=1), np.concatenate([best_i[active], ids], axis=1)
        by = np.lexsort((all_i, all_d), axis=1)[:, :k]
        best_d[active], best_i[active] = np.take_along_axis(all_d, by, 1), np.take_along_axis(all_i, by, 1)

    def dump(self) -> bytes:
        out = io.BytesIO()
        np.savez(out, ids=self.ids, vectors=self.vectors.astype(np.float64), order=self.order, nodes=np.array(self.nodes, np.float64).reshape(-1, 6))
        return out.getvalue()

    @classmethod
    def load(cls, data: bytes) -> Tree:
        z = np.load(io.BytesIO(data))
        tree = cls.__new__(cls)
        tree.ids, tree.vectors, tree.order = z["ids"], z["vectors"], z["order"]
        tree.nodes = [(int(a), int(b), int(p), m, int(i), int(o)) for a, b, p, m, i, o in z["nodes"].tolist()]
        return tree


def distances(rows: np.ndarray, point: np.ndarray) -> np.ndarray:
    diff = rows - point
    return np.sqrt(np.einsum("ij,ij->i", diff, diff))


def _usable(df: DataFrame) -> DataFrame:
    v = F.col("v")
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    vectors = df.select(F.col("vec_id").cast("long"), F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    return vectors.where(F.col("vec_id").isNotNull() & v.isNotNull() & finite & F.exists(v, lambda x: x != 0)).withColumn("dim", F.size("v"))


def _write(folder: str, name: str, data: bytes) -> str:
    """The file's path; a repeated task attempt replaces it by equal content, and no reader sees half a file."""
    store, base = open_store(folder)
    store.create_dir(base, recursive=True)
    half = f"{base}/.{name}-{uuid.uuid4().hex}"
    with store.open_output_stream(half) as f:
        f.write(data)
    store.move(half, f"{base}/{name}")
    return f"{folder}/{name}"


def _read(path: str) -> bytes:
    store, inner = open_store(path)
    with store.open_input_stream(inner) as f:
        return f.read()


def _matrix(table: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """Ids and vectors; one row an id, that with the smallest vector."""
    ids = table.column("vec_id").to_numpy()
    v = table.column("v").combine_chunks()
    flat = v.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(ids), -1)
    by = np.lexsort([*flat.T[::-1], ids])
    ids, flat = ids[by], flat[by]
    first = np.append(True, ids[1:] != ids[:-1])
    return ids[first], flat[first]


def choose_pivots(rows: DataFrame, most: int) -> dict[int, np.ndarray]:
    """dim -> pivots: the vectors of the ``most`` rows with the smallest hashes."""
    by: dict[int, list] = {}
    for r in rows.select("dim", "v", F.xxhash64("vec_id", "v").alias("by")).orderBy("by").limit(most).collect():
        by.setdefault(r.dim, []).append(r.v)
    return {d: np.unique(np.array(v, np.float64), axis=0) for d, v in by.items()}


def in_cells(rows: DataFrame, pivots: dict[int, np.ndarray], size: int) -> DataFrame:
    """Adds cell, the number of the nearest pivot (0 for a length without one), and shard, one of the parts of about ``size`` rows that a cell is cut into."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            dims = batch.column("dim").to_numpy()
            cell = np.zeros(batch.num_rows, np.int32)
            for d in np.unique(dims).tolist():
                own = pivots.get(d)
                mine = np.flatnonzero(dims == d)
                if own is not None:
                    v = batch.column("v").take(pa.array(mine)).flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(mine), d)
                    for at in range(0, len(mine), 256):
                        part = v[at : at + 256]
                        cell[mine[at : at + 256]] = ((own * own).sum(axis=1) - 2 * part @ own.T).argmin(axis=1)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(cell)], names=[*batch.schema.names, "cell"])

    placed = rows.select("vec_id", "v", "dim").mapInArrow(run, "vec_id long, v array<double>, dim int, cell int")
    parts = placed.groupBy("dim", "cell").agg(F.ceil(F.count("*") / size).alias("_parts"))
    return placed.join(parts, ["dim", "cell"]).withColumn("shard", F.pmod(F.xxhash64("vec_id"), F.col("_parts")).cast("int")).drop("_parts")


def _ball(vectors: np.ndarray, pivots: np.ndarray | None, cell: int) -> tuple[list[float], float]:
    """The pivot and the distance of the farthest row; without a pivot, the first row."""
    center = vectors[0] if pivots is None else pivots[cell]
    return center.tolist(), float(distances(vectors, center).max())


def build_index(df: DataFrame, folder: str, pivots: dict[int, np.ndarray], shard_rows: int = SHARD_ROWS) -> DataFrame:
    """(dim, cell, path, center, radius): the trees' files; every usable row is in one of them."""

    def build(key: tuple, table: pa.Table) -> pa.Table:
        dim, cell, shard = (x.as_py() for x in key)
        ids, vectors = _matrix(table)
        path = _write(folder, f"tree-{dim}-{cell}-{shard}", Tree(ids, vectors).dump())
        center, radius = _ball(vectors, pivots.get(dim), cell)
        return pa.table({"dim": [dim], "cell": [cell], "path": [path], "center": [center], "radius": [radius]})

    return in_cells(_usable(df), pivots, shard_rows).groupBy("dim", "cell", "shard").applyInArrow(build, "dim long, cell long, path string, center array<double>, radius double")


def write_queries(df: DataFrame, folder: str, pivots: dict[int, np.ndarray], block: int = BLOCK_QUERIES) -> DataFrame:
    """(dim, home, queries, middle, spread): the blocks' files, cells and balls."""

    def write(key: tuple, table: pa.Table) -> pa.Table:
        dim, cell, number = (x.as_py() for x in key)
        out = io.BytesIO()
        ids, vectors = _matrix(table)
        np.savez(out, ids=ids, vectors=vectors)
        path = _write(folder, f"queries-{dim}-{cell}-{number}", out.getvalue())
        middle, spread = _ball(vectors, pivots.get(dim), cell)
        return pa.table({"dim": [dim], "home": [cell], "queries": [path], "middle": [middle], "spread": [spread]})

    return in_cells(_usable(df), pivots, block).groupBy("dim", "cell", "shard").applyInArrow(write, "dim long, home long, queries string, middle array<double>, spread double")


_FOUND = "queries string, query_id long, vec_id long, score double"


def _searched(pairs: DataFrame, k: int, factor: float) -> DataFrame:
    """The k nearest rows of each shard and query, for pairs (path, queries, center, radius, limits); limits are a file of the queries' bounds or null."""
    n = max(1, pairs.count())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, block, center, radius, limits in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                z = np.load(io.BytesIO(_read(block)))
                limit = np.load(io.BytesIO(_read(limits))) if limits else None
                reach = None if limit is None else distances(z["vectors"], np.array(center)) - radius
                ids, d = Tree.load(_read(path)).search(z["ids"], z["vectors"], k, factor, limit, reach)
                found = np.isfinite(d)
                q = np.repeat(z["ids"], found.sum(axis=1))
                yield pa.RecordBatch.from_arrays([pa.array([block] * len(q), pa.string()), pa.array(q), pa.array(ids[found]), pa.array(d[found])], names=["queries", "query_id", "vec_id", "score"])

    return pairs.select("path", "queries", "center", "radius", "limits").repartition(min(n, 4096)).mapInArrow(run, _FOUND)


def _limits(found: DataFrame, folder: str, k: int) -> DataFrame:
    """(queries, limits, most): a file of the distances of each block's k-th rows, and the largest of them."""

    def write(key: tuple, table: pa.Table) -> pa.Table:
        (block,) = (x.as_py() for x in key)
        ids = np.load(io.BytesIO(_read(block)))["ids"]
        limit = np.full(len(ids), np.inf)
        q, d = table.column("query_id").to_numpy(), table.column("score").to_numpy()
        order = np.lexsort((d, q))
        q, d = q[order], d[order]
        starts = np.flatnonzero(np.append(True, q[1:] != q[:-1]))
        enough = np.diff(np.append(starts, len(q))) >= k
        limit[np.searchsorted(ids, q[starts[enough]])] = d[starts[enough] + k - 1]
        out = io.BytesIO()
        np.save(out, limit)
        path = _write(folder, "limits-" + block.rpartition("/")[2], out.getvalue())
        return pa.table({"queries": [block], "limits": [path], "most": [float(limit.max())]})

    return found.groupBy("queries").applyInArrow(write, "queries string, limits string, most double")


def nearest(candidates: DataFrame, queries: DataFrame, k: int = K, factor: float = 1.0, shard_rows: int = SHARD_ROWS, cells: int = CELLS) -> DataFrame:
    """(query_id, rank, vec_id, score): the k nearest candidates of every query, its own id left out."""
    work = Workspace(candidates.sparkSession, "vptree")
    folder = f"{work.path}/files"
    usable = _usable(candidates)
    pivots = choose_pivots(usable, max(1, min(cells, math.ceil(usable.count() / shard_rows))))
    trees = work.save(build_index(candidates, folder, pivots, shard_rows), "trees")
    blocks = work.save(write_queries(queries, folder, pivots), "blocks")
    pairs = trees.join(blocks, "dim")  # rows are shards and blocks, not vectors
    own = pairs.where("cell = home").withColumn("limits", F.lit(None).cast("string"))
    best = Window.partitionBy("query_id").orderBy("score", "vec_id")
    first = _searched(own, k, factor).withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).drop("rank")
    first = work.save(first, "first")
    limits = work.save(_limits(first, folder, k), "limits")
    apart = F.sqrt(F.aggregate(F.zip_with("center", "middle", lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda a, x: a + x)) - F.col("radius") - F.col("spread")
    rest = pairs.where("cell <> home").join(limits, "queries", "left")
    rest = rest.where(F.col("most").isNull() | (apart <= factor * F.col("most") + 1e-9 * (1 + F.abs(apart))))
    found = first.unionByName(work.save(_searched(rest, k, factor), "second")).drop("queries")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


ORACLE = """
WITH v AS (SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings),
p AS (SELECT q.vec_id AS query_id, c.vec_id, sqrt(list_sum(list_transform(generate_series(1, len(q.v)), lambda i: (q.v[i] - c.v[i]) * (q.v[i] - c.v[i])))) AS score
      FROM v q JOIN v c ON q.vec_id <> c.vec_id AND q.vec_id % 100 = 0),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score, vec_id)::INTEGER AS rank FROM p)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 10
"""
