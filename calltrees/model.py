"""The canonical profile: a node dimension, a table of measures, and what is known of both."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from calltrees.functions.frames import lineage_of, node_id, prefixes

#: Columns of the node table; further ones are attributes.
NODE = ("nid", "parent", "depth", "ordinal", "name", "kind", "module", "trail", "lineage")
KEY = ("nid", "rank", "thread")


@dataclass(frozen=True)
class ProfileMeta:
    """shape: tree or graph; metrics: exclusive columns of the measures; inclusive: those that hold subtree sums; both additive."""

    shape: str = "tree"
    metrics: tuple[str, ...] = ()
    inclusive: tuple[str, ...] = ()
    keys: tuple[str, ...] = KEY

    @property
    def default(self) -> str:
        return (self.metrics or self.inclusive)[0]


@dataclass(frozen=True)
class CallProfile:
    """Three plans and a description; every method returns a new profile.

    nodes: see NODE; measures: nid, rank, thread and metric columns, sparse; links: (src, dst) of a graph, derived for a tree."""

    nodes: DataFrame
    measures: DataFrame
    meta: ProfileMeta = field(default_factory=ProfileMeta)
    links: DataFrame | None = None

    @property
    def edges(self) -> DataFrame:
        if self.links is not None:
            return self.links
        return self.nodes.where(F.col("parent").isNotNull()).select(F.col("parent").alias("src"), F.col("nid").alias("dst"))

    # --- columns
    def with_metric(self, name: str, value: Column) -> CallProfile:
        kept = tuple(m for m in self.meta.metrics if m != name)
        return replace(self, measures=self.measures.withColumn(name, value), meta=replace(self.meta, metrics=(*kept, name)))

    def with_attr(self, name: str, value: Column) -> CallProfile:
        return replace(self, nodes=self.nodes.withColumn(name, value))

    def drop(self, *names: str) -> CallProfile:
        meta = replace(self.meta, metrics=tuple(m for m in self.meta.metrics if m not in names), inclusive=tuple(m for m in self.meta.inclusive if m not in names))
        return replace(self, measures=self.measures.drop(*names), meta=meta)

    def select(self, *metrics: str) -> CallProfile:
        return self.drop(*[m for m in (*self.meta.metrics, *self.meta.inclusive) if m not in metrics])

    def pipe(self, step: Callable[..., CallProfile], *args, **kwargs) -> CallProfile:
        return step(self, *args, **kwargs)

    # --- views of the whole
    def rows(self) -> DataFrame:
        """Measures with their nodes' columns; the node side is the dimension, which Spark broadcasts while it is small."""
        return self.measures.join(self.nodes, "nid")

    def per_node(self, *metrics: str) -> DataFrame:
        """Metric sums by node; nodes without rows have zeros."""
        metrics = metrics or (*self.meta.metrics, *self.meta.inclusive)
        sums = self.measures.groupBy("nid").agg(*[F.sum(m).alias(m) for m in metrics])
        return self.nodes.join(sums, "nid", "left").withColumns({m: F.coalesce(m, F.lit(0)) for m in metrics})

    def size(self) -> DataFrame:
        """Rows, nodes and threads."""
        rows = self.measures.agg(F.count("*").alias("n_rows"))
        nodes = self.nodes.agg(F.count("*").alias("n_nodes"))
        threads = self.measures.select("rank", "thread").distinct().agg(F.count("*").alias("n_threads"))
        return rows.crossJoin(nodes).crossJoin(threads)  # one row each

    def validate(self) -> DataFrame:
        """(violation, nid): nodes given twice, parents that are missing, rows of unknown nodes."""
        twice = self.nodes.groupBy("nid").count().where("count > 1").select(F.lit("duplicate node").alias("violation"), "nid")
        ids = self.nodes.select(F.col("nid").alias("known"))
        orphan = self.nodes.where(F.col("parent").isNotNull()).join(ids, F.col("parent") == F.col("known"), "left_anti").select(F.lit("missing parent").alias("violation"), "nid")
        stray = self.measures.select("nid").distinct().join(ids, F.col("nid") == F.col("known"), "left_anti").select(F.lit("unknown node").alias("violation"), "nid")
        return twice.unionByName(orphan).unionByName(stray)

    # --- arithmetic
    def __add__(self, other: CallProfile) -> CallProfile:
        return self._with("add", other)

    def __sub__(self, other: CallProfile) -> CallProfile:
        return self._with("sub", other)

    def __mul__(self, other: CallProfile) -> CallProfile:
        return self._with("mul", other)

    def __truediv__(self, other: CallProfile) -> CallProfile:
        return self._with("div", other)

    def _with(self, op: str, other: CallProfile) -> CallProfile:
        from calltrees.operators.combine import combine

        return combine(self, other, op)


def tree_nodes(trails: DataFrame, kinds: Sequence[str] | None = None, attrs: Sequence[str] = ()) -> DataFrame:
    """The node table of all prefixes of the given paths (column ``trail``).

    kinds: the kind of each depth, the last one for all deeper ones.  attrs: columns that belong to the paths' own nodes."""
    every = trails.select(F.explode(prefixes(F.col("trail"))).alias("trail")).distinct()
    depth = F.size("trail") - 1
    names = F.array(*[F.lit(k) for k in kinds]) if kinds else F.array(F.lit("function"))
    nodes = every.select(
        node_id(F.col("trail")).alias("nid"),
        F.when(depth > 0, node_id(F.slice("trail", F.lit(1), depth))).alias("parent"),
        depth.alias("depth"),
        F.lit(0).alias("ordinal"),
        F.element_at("trail", -1).alias("name"),
        F.element_at(names, F.least(depth + 1, F.size(names))).alias("kind"),
        F.lit(None).cast("string").alias("module"),
        "trail",
        lineage_of(F.col("trail")).alias("lineage"),
    )
    if attrs:
        nodes = nodes.drop(*attrs).join(trails.select(node_id(F.col("trail")).alias("nid"), *attrs).distinct(), "nid", "left")
    return nodes


def numbered(rows: DataFrame, name: str, *order: str) -> DataFrame:
    """Adds each row's place in the order, from zero.  Ranges of rows are numbered within their partitions, and a partition's offset is the number of rows before
    it, so no task sees all rows."""
    ranged = rows.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_part", F.spark_partition_id())
    counts = ranged.groupBy("_part").agg(F.count("*").alias("_n"))
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each partition
    offsets = counts.select("_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_offset"))
    within = Window.partitionBy("_part").orderBy(*order)
    placed = ranged.withColumn("_row", F.row_number().over(within)).join(F.broadcast(offsets), "_part")
    return placed.withColumn(name, F.col("_row") - 1 + F.col("_offset")).drop("_part", "_row", "_offset")


def number_preorder(nodes: DataFrame) -> DataFrame:
    """Adds pre and last: the subtree of a node is the nodes with pre between its pre and last.  Paths sort in preorder."""
    sized = nodes.select(F.explode("lineage").alias("nid")).groupBy("nid").agg(F.count("*").alias("subtree"))
    return numbered(nodes, "pre", "trail", "ordinal").join(sized, "nid").withColumn("last", F.col("pre") + F.col("subtree") - 1).drop("subtree")
