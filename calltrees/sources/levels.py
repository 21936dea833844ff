"""Profiles out of fact tables (a path column by column) and out of event sequences."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from calltrees.functions.frames import node_id
from calltrees.model import CallProfile, ProfileMeta, tree_nodes


def from_paths(facts: DataFrame, metrics: dict[str, Column], rank: Column, thread: Column, kinds: Sequence[str] | None = None, runs: Sequence[str] = ()) -> CallProfile:
    """A profile of rows that carry a path in ``trail``: exclusive metrics are summed where the paths end.

    runs: columns that tell several runs apart; they stay with the measures."""
    rows = facts.select("trail", *runs, rank.cast("int").alias("rank"), thread.cast("int").alias("thread"), *[c.alias(m) for m, c in metrics.items()])
    sums = rows.groupBy("trail", *runs, "rank", "thread").agg(*[F.sum(m).alias(m) for m in metrics])
    nodes = tree_nodes(sums.select("trail").distinct(), kinds)
    return CallProfile(nodes, sums.withColumn("nid", node_id(F.col("trail"))).select(*runs, "nid", "rank", "thread", *metrics), ProfileMeta(metrics=tuple(metrics)))


def read_levels(facts: DataFrame, levels: Sequence[str | Column], metrics: dict[str, Column], rank: Column, thread: Column, kinds: Sequence[str] | None = None, runs: Sequence[str] = ()) -> CallProfile:
    """A profile whose paths are the values of the levels, outermost first; a null level ends the path."""
    cols = [F.col(x) if isinstance(x, str) else x for x in levels]
    trail = F.array(*[c.cast("string") for c in cols])
    if len(cols) > 1:
        first_null = F.array_position(F.transform(trail, lambda x: x.isNull().cast("int")), 1)
        trail = F.when(first_null > 0, F.slice(trail, 1, (first_null - 1).cast("int"))).otherwise(trail)
    return from_paths(facts.withColumn("trail", trail), metrics, rank, thread, kinds, runs)


def sessions(events: DataFrame, key: str, order: Sequence[str], label: str, time: str, gap: str) -> DataFrame:
    """Adds session (a number within the key) and place; a session ends where the time to the next event exceeds the gap."""
    by = Window.partitionBy(key).orderBy(*order)
    started = (F.lag(time).over(by).isNull() | (F.col(time) - F.lag(time).over(by) > F.expr(f"interval {gap}"))).cast("int")
    marked = events.withColumn("_new", started)
    numbered = marked.withColumn("session", F.sum("_new").over(by.rowsBetween(Window.unboundedPreceding, 0))).drop("_new")
    return numbered.withColumn("place", F.row_number().over(Window.partitionBy(key, "session").orderBy(*order)))


def read_sequences(events: DataFrame, key: Sequence[str], order: Sequence[str], label: str, root: str, metrics: dict[str, Column], rank: Column, thread: Column) -> CallProfile:
    """A node for each distinct prefix of the sequences; an event's metrics belong to the prefix that it ends."""
    so_far = Window.partitionBy(*key).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    trail = F.concat(F.array(F.lit(root)), F.collect_list(F.col(label)).over(so_far))
    return from_paths(events.withColumn("trail", trail), metrics, rank, thread, (root, label))


def sequence_graph(events: DataFrame, key: Sequence[str], order: Sequence[str], label: str, value: Column) -> CallProfile:
    """A call graph: a node for each label, a link for each transition seen, with sums, counts and averages over all occurrences."""
    by = Window.partitionBy(*key).orderBy(*order)
    steps = events.withColumn("_next", F.lead(label).over(by))
    links = steps.where(F.col("_next").isNotNull()).groupBy(label, "_next").agg(F.count("*").alias("weight"))
    id_of = lambda c: node_id(F.array(F.col(c)))
    trail = F.array(F.col(label))
    nodes = events.select(label).distinct().select(
        id_of(label).alias("nid"), F.lit(None).cast("long").alias("parent"), F.lit(0).alias("depth"), F.lit(0).alias("ordinal"), F.col(label).alias("name"),
        F.lit(label).alias("kind"), F.lit(None).cast("string").alias("module"), trail.alias("trail"), F.array(id_of(label)).alias("lineage"),
    )
    sums = events.groupBy(label).agg(F.sum(value).alias("total"), F.count("*").alias("samples"))
    rows = sums.select(id_of(label).alias("nid"), F.lit(0).alias("rank"), F.lit(0).alias("thread"), "total", "samples")
    return CallProfile(nodes, rows, ProfileMeta(shape="graph", metrics=("total", "samples")), links.select(id_of(label).alias("src"), id_of("_next").alias("dst"), "weight"))
