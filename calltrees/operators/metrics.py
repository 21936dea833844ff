"""Exclusive and inclusive metrics, thread reductions, and dense frames."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from calltrees.model import CallProfile, number_preorder

_BY = ("nid", "rank", "thread")


def inclusive_from_exclusive(p: CallProfile, strategy: str = "ancestors", metrics: Sequence[str] | None = None) -> CallProfile:
    """Subtree sums, for every node and (rank, thread) below which there is a row.

    ancestors: every row counts for its whole lineage, summed before the shuffle; the default for sparse rows and reduced threads.
    prefix: a running sum in preorder, taken at both ends of the subtree; one row per node and thread, exact types only.
    levels: sums passed to the parents, deepest level first; depth joins.
    In a graph, a node's sum is over all nodes that it reaches, each once, whatever the strategy; a cycle is an error."""
    metrics = list(metrics or p.meta.metrics)
    if p.meta.shape != "tree":
        return replace(p, measures=_over_graph(p, metrics), meta=replace(p.meta, metrics=(), inclusive=tuple(metrics)))
    rows = {"ancestors": _by_ancestors, "prefix": _by_prefix, "levels": _by_levels}[strategy](p, metrics)
    return replace(p, measures=rows, meta=replace(p.meta, metrics=(), inclusive=tuple(metrics)))


def _by_ancestors(p: CallProfile, metrics: list[str]) -> DataFrame:
    spread = p.measures.join(p.nodes.select("nid", "lineage"), "nid").select(F.explode("lineage").alias("nid"), "rank", "thread", *metrics)
    return spread.groupBy(*_BY).agg(*[F.sum(m).alias(m) for m in metrics])


def _over_graph(p: CallProfile, metrics: list[str], rounds: int = 200) -> DataFrame:
    """Reachable pairs grow by one link a round, from the newest ones only, each round written before the next."""
    from calltrees.sources.store import scratch

    spark, where = p.nodes.sparkSession, scratch(p.nodes.sparkSession, "reach")
    links = p.edges.select("src", "dst").distinct()
    schema = "top long, at long"

    def kept(df: DataFrame, k: int) -> DataFrame:
        df.write.parquet(f"{where}/round={k}")
        return spark.read.schema(schema).parquet(f"{where}/round={k}")

    newest = kept(p.nodes.select(F.col("nid").alias("top"), F.col("nid").alias("at")), 0)
    for k in range(1, rounds):
        step = newest.join(links, F.col("at") == F.col("src")).select("top", F.col("dst").alias("at")).distinct()
        if not step.where("top = at").isEmpty():
            raise ValueError("inclusive metrics don't add up in a graph with cycles")
        known = spark.read.schema(schema).parquet(*[f"{where}/round={i}" for i in range(k)])
        newest = kept(step.join(known, ["top", "at"], "left_anti"), k)
        if newest.isEmpty():
            known = spark.read.schema(schema).parquet(*[f"{where}/round={i}" for i in range(k)])
            rows = p.measures.join(known, F.col("nid") == F.col("at")).select(F.col("top").alias("nid"), "rank", "thread", *metrics)
            return rows.groupBy(*_BY).agg(*[F.sum(m).alias(m) for m in metrics])
    raise ValueError(f"paths of more than {rounds} links")


#: Nodes whose running sum is one window.
BLOCK = 4096


def _by_prefix(p: CallProfile, metrics: list[str]) -> DataFrame:
    """Running sums within blocks of the preorder, and over the blocks: no task sees a thread's whole tree."""
    nodes = number_preorder(p.nodes).select("nid", "pre", "last", F.floor(F.col("pre") / BLOCK).alias("block"))
    threads = p.measures.select("rank", "thread").distinct()
    dense = nodes.crossJoin(F.broadcast(threads)).join(p.measures.select(*_BY, *metrics), [*_BY], "left")
    dense = dense.withColumns({m: F.coalesce(m, F.lit(0)) for m in metrics})
    by = Window.partitionBy("rank", "thread", "block").orderBy("pre").rowsBetween(Window.unboundedPreceding, 0)
    run = dense.select("nid", "rank", "thread", "pre", "last", "block", *metrics, *[F.sum(m).over(by).alias(f"_in_{m}") for m in metrics])
    whole = dense.groupBy("rank", "thread", "block").agg(*[F.sum(m).alias(f"_of_{m}") for m in metrics])
    before = Window.partitionBy("rank", "thread").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)  # a row for each block
    offsets = whole.select("rank", "thread", "block", *[F.coalesce(F.sum(f"_of_{m}").over(before), F.lit(0)).alias(f"_at_{m}") for m in metrics])
    run = run.join(offsets, ["rank", "thread", "block"]).withColumns({f"_to_{m}": F.col(f"_in_{m}") + F.col(f"_at_{m}") for m in metrics})
    end = run.select(F.col("rank").alias("_r"), F.col("thread").alias("_t"), F.col("pre").alias("_pre"), *[F.col(f"_to_{m}").alias(f"_end_{m}") for m in metrics])
    both = run.join(end, (F.col("rank") == F.col("_r")) & (F.col("thread") == F.col("_t")) & (F.col("last") == F.col("_pre")))
    return both.select(*_BY, *[(F.col(f"_end_{m}") - F.col(f"_to_{m}") + F.col(m)).alias(m) for m in metrics])


def _by_levels(p: CallProfile, metrics: list[str]) -> DataFrame:
    """Each level's sums are written before the next one reads them, so no level is derived twice."""
    from calltrees.sources.store import scratch

    spark, where = p.nodes.sparkSession, scratch(p.nodes.sparkSession, "levels")
    nodes = p.nodes.select("nid", "parent", "depth")
    deepest = nodes.agg(F.max("depth")).first()[0] or 0
    sums = [F.sum(m).alias(m) for m in metrics]
    rows = p.measures.join(nodes, "nid").select(*_BY, "parent", "depth", *metrics)
    schema = rows.select(*_BY, "parent", *metrics).groupBy(*_BY, "parent").agg(*sums).schema
    level = None
    for depth in range(deepest, -1, -1):
        own = rows.where(F.col("depth") == depth).select(*_BY, "parent", *metrics)
        if level is not None:
            up = level.where(F.col("parent").isNotNull()).select(F.col("parent").alias("nid"), "rank", "thread", *metrics).groupBy(*_BY).agg(*sums)
            own = own.unionByName(up.join(nodes.select("nid", "parent"), "nid").select(*_BY, "parent", *metrics))
        own.groupBy(*_BY, "parent").agg(*sums).write.parquet(f"{where}/level={depth}")
        level = spark.read.schema(schema).parquet(f"{where}/level={depth}")
    return spark.read.schema(schema).parquet(*[f"{where}/level={k}" for k in range(deepest + 1)]).select(*_BY, *metrics)


def exclusive_from_inclusive(p: CallProfile, strategy: str = "signed", clamp: bool = False) -> CallProfile:
    """A node's own share: its inclusive value less the sum of its children's, for each rank and thread.

    signed: a row adds its value at its node and takes it off at the parent: one aggregation, combined before its shuffle.
    join: the children's sums joined to the rows.  strided: dense frames only; (rank, thread) by (rank, thread) in NumPy over the
    sorted nodes.  scan_per_node: two scans of the whole table for each node, as the method was before it was tuned; for comparison on small profiles."""
    metrics = list(p.meta.inclusive)
    rows = {"signed": _signed, "join": _joined, "strided": _strided, "scan_per_node": _scan_per_node}[strategy](p, metrics)
    if clamp:
        rows = rows.withColumns({m: F.greatest(F.col(m), F.lit(0)) for m in metrics})
    return replace(p, measures=rows, meta=replace(p.meta, metrics=tuple(metrics), inclusive=()))


def _signed(p: CallProfile, metrics: list[str]) -> DataFrame:
    rows = p.measures.join(p.nodes.select("nid", "parent"), "nid")
    own = F.struct(F.col("nid").alias("at"), F.lit(1).alias("own"), *[F.col(m) for m in metrics])
    up = F.struct(F.col("parent").alias("at"), F.lit(0).alias("own"), *[(-F.col(m)).alias(m) for m in metrics])
    parts = rows.select("rank", "thread", F.explode(F.array(own, up)).alias("x")).where("x.at is not null")
    sums = parts.groupBy(F.col("x.at").alias("nid"), "rank", "thread").agg(F.sum("x.own").alias("_own"), *[F.sum(f"x.{m}").alias(m) for m in metrics])
    # a child's row without a row of its parent must not make one
    return sums.where("_own > 0").select(*_BY, *metrics)


def _joined(p: CallProfile, metrics: list[str]) -> DataFrame:
    rows = p.measures.join(p.nodes.select("nid", "parent"), "nid")
    below = rows.where(F.col("parent").isNotNull()).groupBy(F.col("parent").alias("nid"), "rank", "thread").agg(*[F.sum(m).alias(f"_{m}") for m in metrics])
    return rows.join(below, [*_BY], "left").select(*_BY, *[(F.col(m) - F.coalesce(f"_{m}", F.lit(0))).alias(m) for m in metrics])


def _strided(p: CallProfile, metrics: list[str]) -> DataFrame:
    """Each group is one thread's frame, so its size is the number of nodes."""
    import pyarrow as pa

    n, threads = p.nodes.count(), p.measures.select("rank", "thread").distinct().count()
    if p.measures.count() != n * threads:
        raise ValueError("the strided form needs a row for every node and thread")

    def subtract(table: pa.Table) -> pa.Table:
        import numpy as np

        nid = table.column("nid").to_numpy()
        order = np.argsort(nid)
        parent = table.column("parent").to_numpy(zero_copy_only=False)
        child = np.flatnonzero(~np.isnan(parent.astype(float))) if parent.dtype != np.int64 else np.arange(len(nid))
        parents = table.column("parent").fill_null(0).to_numpy()
        at = order[np.searchsorted(nid[order], parents[child])]
        out = table.drop_columns(["parent"])
        for m in metrics:
            values = table.column(m).to_numpy().copy()
            np.subtract.at(values, at, table.column(m).to_numpy()[child])
            out = out.set_column(out.column_names.index(m), m, pa.array(values))
        return out

    rows = p.measures.select(*_BY, *metrics).join(p.nodes.select("nid", "parent"), "nid").select(*_BY, "parent", *metrics)
    return rows.groupBy("rank", "thread").applyInArrow(subtract, rows.drop("parent").schema)


def _scan_per_node(p: CallProfile, metrics: list[str], limit: int = 64) -> DataFrame:
    ids = p.nodes.select("nid").limit(limit + 1).collect()
    if len(ids) > limit:
        raise ValueError(f"the scanning form is for {limit} nodes at most")
    out = None
    children = p.nodes.select(F.col("nid").alias("child"), "parent")
    for (nid,) in ids:
        own = p.measures.where(F.col("nid") == nid).select(*_BY, *metrics)
        below = p.measures.join(children.where(F.col("parent") == nid), F.col("nid") == F.col("child")).groupBy("rank", "thread").agg(*[F.sum(m).alias(f"_{m}") for m in metrics])
        part = own.join(below, ["rank", "thread"], "left").select(*_BY, *[(F.col(m) - F.coalesce(f"_{m}", F.lit(0))).alias(m) for m in metrics])
        out = part if out is None else out.unionByName(part)
    return out


def row_visits(nodes: int, threads: int) -> dict[str, int]:
    """Rows looked at by each form, for a dense frame of that many nodes and threads."""
    rows = nodes * threads
    return {"scan_per_node": 2 * nodes * rows, "strided": nodes, "join": 2 * rows, "signed": rows}


def densify(p: CallProfile, fill: float | int = 0) -> CallProfile:
    """A row for every node and every (rank, thread) that occurs."""
    metrics = [*p.meta.metrics, *p.meta.inclusive]
    threads = p.measures.select("rank", "thread").distinct()
    every = p.nodes.select("nid").crossJoin(F.broadcast(threads))  # the result's own size
    rows = every.join(p.measures, [*_BY], "left").withColumns({m: F.coalesce(m, F.lit(fill)) for m in metrics})
    return replace(p, measures=rows)


def reduce_threads(p: CallProfile, aggs: Sequence[str] = ("sum", "avg", "max", "min"), keep: Sequence[str] = ()) -> DataFrame:
    """Statistics of each metric over the rows of a node (and of the kept part of the key), with the row count."""
    functions = {"sum": F.sum, "avg": F.avg, "max": F.max, "min": F.min, "stddev": F.stddev_samp}
    cols = [functions[a](m).alias(f"{m}_{a}") for m in (*p.meta.metrics, *p.meta.inclusive) for a in aggs]
    return p.measures.groupBy("nid", *keep).agg(F.count("*").alias("n_rows"), *cols)


def reduced(p: CallProfile, on: str = "node") -> CallProfile:
    """The profile with its threads, or threads and ranks, summed; those keys become zero."""
    if on == "thread":
        return p
    metrics = [*p.meta.metrics, *p.meta.inclusive]
    by = ["nid", "rank"] if on == "rank" else ["nid"]
    sums = p.measures.groupBy(*by).agg(*[F.sum(m).alias(m) for m in metrics])
    zero = F.lit(0)
    return replace(p, measures=sums.select("nid", (F.col("rank") if on == "rank" else zero).alias("rank"), zero.alias("thread"), *metrics))
