"""Alignment of profiles and element-wise arithmetic on them."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from calltrees.model import CallProfile, ProfileMeta
from calltrees.operators.metrics import reduced

_BY = ["nid", "rank", "thread"]


@dataclass(frozen=True)
class Aligned:
    """Two profiles over one node table; origin is L or R for nodes of one side, null for common ones."""

    left: CallProfile
    right: CallProfile
    nodes: DataFrame


def union_nodes(left: DataFrame, right: DataFrame) -> DataFrame:
    """Ids are paths' hashes, so the union of the trees is one aggregation of node rows; no traversal."""
    common = [c for c in left.columns if c in right.columns and c not in ("nid", "origin")]
    tagged = left.select("nid", *common, F.lit(1).alias("side")).unionByName(right.select("nid", *common, F.lit(2).alias("side")))
    whole = tagged.groupBy("nid").agg(F.bit_or("side").alias("sides"), *[F.min_by(c, "side").alias(c) for c in common])
    return whole.withColumn("origin", F.when(F.col("sides") == 1, "L").when(F.col("sides") == 2, "R")).drop("sides")


def same_structure(left: DataFrame, right: DataFrame) -> bool:
    a, b = left.select("nid"), right.select("nid")
    return a.join(b, "nid", "left_anti").isEmpty() and b.join(a, "nid", "left_anti").isEmpty()


def align(left: CallProfile, right: CallProfile, insert_rows: bool = False, check: bool = False) -> Aligned:
    """Both profiles over the union of their nodes; with ``insert_rows`` each side gets zero rows for the other's nodes, for each of its threads.

    check: look first whether the structures are equal, which saves the union."""
    if check and same_structure(left.nodes, right.nodes):
        nodes = left.nodes.withColumn("origin", F.lit(None).cast("string"))
    else:
        nodes = union_nodes(left.nodes, right.nodes)
    sides = []
    for p in (left, right):
        rows = p.measures
        if insert_rows:
            missing = nodes.select("nid").join(p.nodes.select("nid"), "nid", "left_anti")
            threads = p.measures.select("rank", "thread").distinct()
            blank = missing.crossJoin(F.broadcast(threads)).select(*_BY, *[F.lit(0).cast(dict(rows.dtypes)[m]).alias(m) for m in (*p.meta.metrics, *p.meta.inclusive)])
            rows = rows.unionByName(blank)
        sides.append(replace(p, nodes=nodes, measures=rows))
    return Aligned(*sides, nodes)


def align_many(profiles: Sequence[CallProfile]) -> DataFrame:
    """The union of the trees, with the numbers of the profiles that have each node."""
    parts = [p.nodes.select("nid", "trail", F.lit(k).alias("k")) for k, p in enumerate(profiles)]
    out = parts[0]
    for x in parts[1:]:
        out = out.unionByName(x)
    return out.groupBy("nid").agg(F.min_by("trail", "k").alias("trail"), F.array_sort(F.collect_set("k")).alias("runs"))


def combine(left: CallProfile, right: CallProfile, op: str, absent: str | None = None, on: str = "thread", metrics: Sequence[str] | None = None) -> CallProfile:
    """Cell by cell: add, sub, mul or div of the metrics that both have.

    absent: '0' or 'null' for cells of one side only; '0' by default for add and sub, 'null' for mul and div.  on: thread, rank or node, the finest
    key of both; coarser ones are summed first."""
    absent = absent or ("0" if op in ("add", "sub") else "null")
    left, right = reduced(left, on), reduced(right, on)
    names = [*left.meta.metrics, *left.meta.inclusive]
    metrics = list(metrics or [m for m in names if m in (*right.meta.metrics, *right.meta.inclusive)])
    nodes = union_nodes(left.nodes, right.nodes)
    if op in ("add", "sub") and absent == "0":
        sign = -1 if op == "sub" else 1
        # a computed id hides how the sides are dealt: this version of Spark takes a union of equally dealt sides for grouped already
        nid = (F.col("nid") + F.lit(0)).alias("nid")
        both = left.measures.select(nid, "rank", "thread", *metrics).unionByName(right.measures.select(nid, "rank", "thread", *[(F.col(m) * sign).alias(m) for m in metrics]))
        rows = both.groupBy(*_BY).agg(*[F.sum(m).alias(m) for m in metrics])
    else:
        other = right.measures.select(*_BY, *[F.col(m).alias(f"_{m}") for m in metrics])
        joined = left.measures.select(*_BY, *metrics).join(other, _BY, "full_outer")
        fill = (lambda c: F.coalesce(c, F.lit(0))) if absent == "0" else (lambda c: F.col(c))
        cell = {"add": lambda a, b: a + b, "sub": lambda a, b: a - b, "mul": lambda a, b: a * b, "div": lambda a, b: F.try_divide(a, b)}[op]
        rows = joined.select(*_BY, *[cell(fill(m), fill(f"_{m}")).alias(m) for m in metrics])
    # sums of subtrees stay sums of subtrees under addition and subtraction only
    linear = op in ("add", "sub")
    kept = tuple(m for m in metrics if m in left.meta.metrics or not linear)
    return CallProfile(nodes, rows, ProfileMeta(left.meta.shape, kept, tuple(m for m in metrics if m not in kept)))


def scale(p: CallProfile, factor: float) -> CallProfile:
    return replace(p, measures=p.measures.withColumns({m: F.col(m) * factor for m in (*p.meta.metrics, *p.meta.inclusive)}))


def relative_difference(left: CallProfile, right: CallProfile) -> CallProfile:
    """(left - right) / right, cell by cell; null where the right side has none or zero."""
    out = combine(combine(left, right, "sub"), right, "div")
    return replace(out, nodes=union_nodes(left.nodes, right.nodes))  # origins are those of the two sides
