"""Group-and-aggregate: nodes become supernodes by attributes; and the call graph of a tree."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from calltrees.functions.frames import node_id
from calltrees.model import CallProfile, ProfileMeta, numbered

_AGGS = {"sum": F.sum, "avg": F.avg, "min": F.min, "max": F.max, "count": F.count, "distinct": F.count_distinct}


def _agg(metric: str, how) -> Column:
    return (_AGGS[how](metric) if isinstance(how, str) else how if isinstance(how, Column) else how(metric)).alias(metric)


def regroup_rows(p: CallProfile, by: Sequence[str | Column], aggs: dict | None = None, keep: Sequence[str] = ()) -> DataFrame:
    """The group columns, the kept key columns, and each metric aggregated over the group's rows."""
    aggs = aggs or {m: "sum" for m in (*p.meta.metrics, *p.meta.inclusive)}
    return p.rows().groupBy(*by, *keep).agg(*[_agg(m, how) for m, how in aggs.items()])


def supernodes(p: CallProfile, by: str, aggs: dict | None = None) -> DataFrame:
    """(name, kind, metrics, nid): the groups, numbered in the order of their names."""
    rows = regroup_rows(p, [F.col(by).alias("name")], aggs)
    return numbered(rows.withColumn("kind", F.lit(by)), "nid", "name")


def regroup_edges(p: CallProfile, by: str, keep_self_edges: bool = False) -> DataFrame:
    """(src, dst): groups of which a node of the one calls a node of the other."""
    ends = p.nodes.select(F.col("nid").alias("_n"), F.col(by).alias("_g"))
    src = p.edges.join(ends.withColumnsRenamed({"_n": "src", "_g": "src_group"}), "src")
    both = src.join(ends.withColumnsRenamed({"_n": "dst", "_g": "dst_group"}), "dst").select(F.col("src_group").alias("src"), F.col("dst_group").alias("dst")).distinct()
    return both if keep_self_edges else both.where(~F.col("src").eqNullSafe(F.col("dst")))


def regroup(p: CallProfile, by: str, aggs: dict | None = None, keep_self_edges: bool = False) -> CallProfile:
    """A graph profile of supernodes."""
    rows = regroup_rows(p, [F.col(by).alias("name")], aggs, ("rank", "thread"))
    trail = F.array(F.col("name"))
    groups = p.nodes.select(F.col(by).alias("name")).distinct()
    nodes = groups.select(
        node_id(trail).alias("nid"), F.lit(None).cast("long").alias("parent"), F.lit(0).alias("depth"), F.lit(0).alias("ordinal"), "name", F.lit(by).alias("kind"),
        F.lit(None).cast("string").alias("module"), trail.alias("trail"), F.array(node_id(trail)).alias("lineage"),
    )
    links = regroup_edges(p, by, keep_self_edges).select(node_id(F.array("src")).alias("src"), node_id(F.array("dst")).alias("dst"), F.lit(None).cast("long").alias("weight"))
    metrics = tuple(c for c in rows.columns if c not in ("name", "rank", "thread"))
    return CallProfile(nodes, rows.withColumn("nid", node_id(trail)).select("nid", "rank", "thread", *metrics), ProfileMeta("graph", metrics), links)


def to_call_graph(p: CallProfile, agg: str = "sum") -> CallProfile:
    """A node for each function name; its metrics are summed or averaged over all nodes of that name."""
    if agg == "sum":
        return regroup(p, "name", keep_self_edges=True)
    metrics = (*p.meta.metrics, *p.meta.inclusive)
    many = p.nodes.groupBy("name").agg(F.count("*").alias("_k"))
    graph = regroup(p, "name", keep_self_edges=True)
    rows = graph.measures.join(graph.nodes.select("nid", "name"), "nid").join(many, "name").select("nid", "rank", "thread", *[(F.col(m) / F.col("_k")).alias(m) for m in metrics])
    return CallProfile(graph.nodes, rows, graph.meta, graph.links)


def inherited_attributes(p: CallProfile, frame: Column) -> DataFrame:
    """(nid, attributes): the maps of all ancestors and the node in one; the deeper value of a key wins."""
    own = p.nodes.select(F.col("nid").alias("at"), frame.alias("frame"))
    spread = p.nodes.select("nid", F.posexplode("lineage").alias("pos", "at")).join(own, "at")
    entries = spread.select("nid", "pos", F.explode("frame").alias("k", "v")).groupBy("nid", "k").agg(F.max_by("v", "pos").alias("v"))
    return entries.groupBy("nid").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("k", "v")))).alias("attributes"))
