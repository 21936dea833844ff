"""Filters: by rows, by flags, by patterns; with contraction of what goes, on trees and on graphs."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from calltrees.functions.frames import node_id
from calltrees.model import CallProfile
from calltrees.operators.metrics import inclusive_from_exclusive
from calltrees.plans.matching import match_nodes
from calltrees.plans.pattern import PathPattern


def kept_nodes(p: CallProfile, by, over: str = "sum") -> DataFrame:
    """The ids that a pattern, a table of ids, or a column of node attributes and metric sums keeps."""
    if isinstance(by, PathPattern):
        return match_nodes(p, by, over=over)
    if isinstance(by, DataFrame):
        return by.select("nid").distinct()
    return p.per_node().where(by).select("nid")


def flag(p: CallProfile, by) -> DataFrame:
    """Every node with a boolean ``flag``."""
    kept = kept_nodes(p, by).withColumn("_kept", F.lit(True))
    return p.nodes.join(kept, "nid", "left").withColumn("flag", F.coalesce("_kept", F.lit(False))).drop("_kept")


def prune_rows(p: CallProfile, test: Callable | Column) -> CallProfile:
    """Keeps the rows of the measures that pass; the tree stays."""
    return replace(p, measures=p.measures.where(test(F.col) if callable(test) and not isinstance(test, Column) else test))


def prune(p: CallProfile, by, contract: bool = True, refresh_inclusive: bool = False) -> CallProfile:
    """Keeps the nodes that ``by`` selects, and their rows.  With contraction each survivor is tied to its nearest surviving ancestor;
    without it the node table stays as it is."""
    kept = kept_nodes(p, by)
    measures = p.measures.join(kept, "nid", "left_semi")
    if not contract:
        return replace(p, measures=measures)
    out = contract_graph(p, kept) if p.meta.shape == "graph" else contracted(p, kept)
    return inclusive_from_exclusive(out) if refresh_inclusive else out


def contraction(p: CallProfile, kept: DataFrame) -> DataFrame:
    """Survivors with old_nid, old_trail and their new place: parent_old is the nearest survivor above."""
    spread = p.nodes.join(kept, "nid", "left_semi").select("nid", F.posexplode("lineage").alias("pos", "at"))
    alive = spread.join(kept.select(F.col("nid").alias("at")), "at", "left_semi").groupBy("nid").agg(F.array_sort(F.collect_list("pos")).alias("places"))
    rows = p.nodes.join(alive, "nid").withColumnsRenamed({"nid": "old_nid", "trail": "old_trail", "lineage": "old_lineage"})
    trail = F.transform("places", lambda i: F.get(F.col("old_trail"), i))
    rows = rows.withColumn("trail", trail).withColumn("parent_old", F.when(F.size("places") > 1, F.get(F.col("old_lineage"), F.get(F.col("places"), F.size("places") - 2))))
    # siblings that look alike are numbered in the old order
    like = Window.partitionBy("trail").orderBy("old_trail", "ordinal")
    rows = rows.withColumn("ordinal", F.row_number().over(like) - 1)
    return rows.withColumn("nid", node_id(F.col("trail"), F.col("ordinal")))


def contracted(p: CallProfile, kept: DataFrame) -> CallProfile:
    rows = contraction(p, kept)
    names = rows.select(F.col("old_nid").alias("_old"), F.col("nid").alias("_new"))
    spread = rows.select("nid", "old_lineage", F.posexplode("places").alias("k", "pos"))
    lines = spread.join(names, F.get(F.col("old_lineage"), F.col("pos")) == F.col("_old")).groupBy("nid").agg(F.array_sort(F.collect_list(F.struct("k", "_new"))).alias("x"))
    extra = [c for c in p.nodes.columns if c not in ("nid", "parent", "depth", "ordinal", "trail", "lineage")]
    nodes = rows.join(lines, "nid").withColumn("lineage", F.transform("x", lambda y: y["_new"]))
    nodes = nodes.withColumns({"depth": F.size("trail") - 1, "parent": F.when(F.size("lineage") > 1, F.element_at("lineage", -2))})
    measures = p.measures.join(names, F.col("nid") == F.col("_old")).withColumn("nid", F.col("_new")).drop("_old", "_new")
    return replace(p, nodes=nodes.select("nid", "parent", "depth", "ordinal", "trail", "lineage", *extra), measures=measures)


def contract_graph(p: CallProfile, kept: DataFrame) -> CallProfile:
    """Survivors are linked if a path through removed nodes only connects them; self links arise only from links, not from paths."""
    from calltrees.sources.store import Rounds

    lasting = Rounds(p.nodes.sparkSession, "contraction").keep
    edges = p.edges.select("src", "dst").distinct()
    gone = p.nodes.join(kept, "nid", "left_anti").select(F.col("nid").alias("g"))
    through = edges.join(gone, F.col("src") == F.col("g"), "left_semi")
    reach = lasting(edges)
    while True:
        grown = reach.join(gone, F.col("dst") == F.col("g"), "left_semi").select("src", F.col("dst").alias("m")).join(through.select(F.col("src").alias("m"), "dst"), "m").select("src", "dst")
        more = lasting(reach.unionByName(grown).distinct())
        if more.count() == reach.count():
            break
        reach = more
    own = kept.select(F.col("nid").alias("k"))
    links = reach.join(own, F.col("src") == F.col("k"), "left_semi").join(own, F.col("dst") == F.col("k"), "left_semi")
    direct = edges.select(F.col("src").alias("_s"), F.col("dst").alias("_d"))
    loops = links.where("src = dst").join(direct, (F.col("src") == F.col("_s")) & (F.col("dst") == F.col("_d")), "left_semi")
    links = links.where("src <> dst").unionByName(loops)
    return replace(p, nodes=p.nodes.join(kept, "nid", "left_semi"), measures=p.measures.join(kept, "nid", "left_semi"), links=links.withColumn("weight", F.lit(None).cast("long")))


def subtree(p: CallProfile, roots: DataFrame) -> CallProfile:
    """The nodes at and below the given ids, tied together as they were."""
    below = p.nodes.select("nid", F.explode("lineage").alias("at")).join(roots.select(F.col("nid").alias("at")), "at", "left_semi").select("nid").distinct()
    return prune(p, below)
