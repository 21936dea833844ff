"""Shares of time by function and callee, over runs and libraries.  Shares are basis points in whole numbers."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from calltrees.model import CallProfile
from calltrees.plans.matching import match_nodes
from calltrees.plans.pattern import PathPattern


def library_paths(p: CallProfile, test) -> DataFrame:
    """The nodes on call paths that touch the library that the test describes."""
    return match_nodes(p, PathPattern.start("*").then(".", test).then("*"))


def outermost(p: CallProfile, test: Column) -> DataFrame:
    """(nid, root): every node below a node that passes the test, with the outermost such node."""
    roots = p.nodes.where(test).select(F.col("nid").alias("at"))
    spread = p.nodes.select("nid", F.posexplode("lineage").alias("pos", "at")).join(roots, "at", "left_semi")
    return spread.groupBy("nid").agg(F.min_by("at", "pos").alias("root"))


def share_by(rows: DataFrame, run: Sequence[str], by: str, value: str) -> DataFrame:
    """Each group's part of its run's total, in basis points: one aggregation, and a window over its few rows."""
    sums = rows.groupBy(*run, by).agg(F.sum(value).alias("value"))
    total = F.sum("value").over(Window.partitionBy(*run))
    return sums.withColumn("total", total).select(*run, F.col(by).alias("name"), F.expr("(value * 10000) div total").alias("bp"))


def share_of_children(p: CallProfile, test: Column, value: str, scope: str = "direct") -> DataFrame:
    """(name, bp): parts of the time under the functions that pass the test, by the callees right below them or by all nodes below."""
    below = outermost(p, test).join(p.nodes.select("nid", "name", "lineage"), "nid")
    place = F.array_position("lineage", F.col("root")).cast("int")
    if scope == "direct":
        child = F.get(F.col("lineage"), place)
        named = below.select("nid", F.coalesce(child, F.col("root")).alias("at")).join(p.nodes.select(F.col("nid").alias("at"), F.col("name").alias("callee")), "at").select("nid", "callee")
    else:
        named = below.select("nid", F.col("name").alias("callee"))
    return share_by(p.measures.join(named, "nid"), [], "callee", value)


def fold_small(shares: DataFrame, run: Sequence[str], least: int, rest: str = "remaining") -> DataFrame:
    """Groups under the limit become one; shares keep their sum."""
    name = F.when(F.col("bp") >= least, F.col("name")).otherwise(F.lit(rest))
    return shares.withColumn("name", name).groupBy(*run, "name").agg(F.sum("bp").alias("bp"))


def consistent(shares: DataFrame, least: int) -> DataFrame:
    """(name, runs_over, always): in how many runs a group reaches the limit, and whether in all it occurs in."""
    return shares.groupBy("name").agg(F.count_if(F.col("bp") >= least).alias("runs_over"), F.bool_and(F.col("bp") >= least).alias("always"))


def gap(shares: DataFrame, library: str, libraries: Sequence[str], by: Sequence[str]) -> DataFrame:
    """The absolute difference of a group's shares under two libraries."""
    a, b = libraries
    wide = shares.groupBy(*by).pivot(library, [a, b]).agg(F.sum("bp"))
    return wide.select(*by, F.abs(F.coalesce(a, F.lit(0)) - F.coalesce(b, F.lit(0))).alias("gap_bp"))


def callee_by_root(p: CallProfile, root_kind: str, callee_kind: str, value: str) -> DataFrame:
    """(root, callee, value): how much of each callee's time is under which root."""
    spread = p.nodes.select("nid", F.explode("lineage").alias("at"))
    kinds = p.nodes.select(F.col("nid").alias("at"), F.col("name").alias("n"), F.col("kind").alias("k"))
    named = spread.join(kinds, "at").groupBy("nid").agg(F.max(F.when(F.col("k") == root_kind, F.col("n"))).alias("root"), F.max(F.when(F.col("k") == callee_kind, F.col("n"))).alias("callee"))
    return p.measures.join(named.where("root is not null and callee is not null"), "nid").groupBy("root", "callee").agg(F.sum(value).alias(value))


def correlation(rows: DataFrame, run: Sequence[str], a: str, b: str, value: str) -> DataFrame:
    """(a, b, runs, correlation): Pearson's, over the runs, of the time of each group of one column with that of each group of the other; null where one doesn't vary."""
    one = rows.groupBy(*run, a).agg(F.sum(value).cast("double").alias("_x"))
    other = rows.groupBy(*run, b).agg(F.sum(value).cast("double").alias("_y"))
    return one.join(other, list(run)).groupBy(a, b).agg(F.count("*").alias("runs"), F.corr("_x", "_y").alias("correlation"))
