"""Small profiles from nested dicts, and flat (id, parent) tables resolved into trees."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from calltrees.functions.frames import node_id, path_text
from calltrees.model import CallProfile, ProfileMeta, tree_nodes


def read_literal(spark: SparkSession, roots: list[dict], metrics: list[str], siblings: str = "merge") -> CallProfile:
    """``{"name": .., "kind": .., "module": .., "metrics": {..} or [{"rank", "thread", ..}], "children": [..]}`` per node.

    siblings: 'merge' makes equal siblings one node with summed rows, 'keep' tells them apart by their order."""
    nodes, rows = [], []
    stack = [(root, [], []) for root in reversed(roots)]
    seen: dict[tuple, int] = {}
    while stack:
        node, above, tokens = stack.pop()
        name = node["name"]
        place = (*tokens, name)
        count = seen[place] = seen.get(place, -1) + 1
        token = name if siblings == "merge" or not count else f"{name}#{count}"
        trail, own = [*above, name], [*tokens, token]
        nodes.append((own, name, node.get("kind", "function"), node.get("module")))
        given = node.get("metrics") or []
        for r in [given] if isinstance(given, dict) else given:
            rows.append((own, int(r.get("rank", 0)), int(r.get("thread", 0)), *[None if r.get(m) is None else float(r[m]) for m in metrics]))
        stack += [(kid, trail, own) for kid in reversed(node.get("children", []))]
    table = spark.createDataFrame(nodes, "trail array<string>, name string, kind string, module string").dropDuplicates(["trail"])
    facts = spark.createDataFrame(rows, "trail array<string>, rank int, thread int" + "".join(f", {m} double" for m in metrics))
    plain = tree_nodes(table.select("trail")).drop("name", "kind", "module")
    whole = plain.join(table, "trail").select("nid", "parent", "depth", "ordinal", "name", "kind", "module", "trail", "lineage")
    sums = facts.groupBy(node_id(F.col("trail")).alias("nid"), "rank", "thread").agg(*[F.sum(m).alias(m) for m in metrics])
    return CallProfile(whole, sums, ProfileMeta(metrics=tuple(metrics)))


def resolve_tree(nodes: DataFrame, rounds: int = 40) -> DataFrame:
    """(id, trail) of an (id, parent, name) table, by pointer doubling: each round joins every node to the node at the end of its known path,
    so depth D takes log2 D rounds.  A cycle never ends and is an error."""
    from calltrees.sources.store import Rounds

    lasting = Rounds(nodes.sparkSession, "paths").keep
    state = lasting(nodes.select("id", F.col("parent").alias("up"), F.array("name").alias("trail")))
    for _ in range(rounds):
        if state.where(F.col("up").isNotNull()).isEmpty():
            return state.select("id", "trail")
        other = state.select(F.col("id").alias("_id"), F.col("up").alias("_up"), F.col("trail").alias("_trail"))
        joined = state.join(other, F.col("up") == F.col("_id"), "left")
        if not joined.where(F.col("up").isNotNull() & F.col("_id").isNull()).isEmpty():
            raise ValueError("a parent is missing")
        # a node that has reached its root keeps its path
        state = lasting(joined.select("id", F.col("_up").alias("up"), F.when(F.col("_id").isNull(), F.col("trail")).otherwise(F.concat("_trail", "trail")).alias("trail")))
    raise ValueError("the parents form a cycle")


#: What tells siblings of one name apart, beside the name.
FRAME = ("kind", "module", "file", "line")


def sibling_token(columns: list[str]) -> Column:
    """The name alone for a plain function, else the name and the rest of the frame."""
    parts = [F.concat(F.lit(f"{k}="), F.col(k).cast("string")) for k in FRAME if k in columns and k != "kind"]
    kind = [F.when(F.col("kind") != "function", F.concat(F.lit("kind="), F.col("kind")))] if "kind" in columns else []
    return F.concat_ws("|", "name", *kind, *parts)


def from_pointers(nodes: DataFrame, rows: DataFrame, metrics: list[str], siblings: str = "merge") -> CallProfile:
    """nodes: id, parent, name, any of FRAME, and further columns, which become attributes; rows: id, rank, thread and metrics.

    A path is made of frames, so functions of one name in different files, modules or lines are nodes of their own.  Equal frames below one parent are
    one node with summed rows, or are told apart by the order of their ids ('keep').  A null name is the empty name."""
    given = nodes.withColumn("name", F.coalesce(F.col("name"), F.lit("")))
    if "kind" in nodes.columns:
        given = given.withColumn("kind", F.coalesce(F.col("kind"), F.lit("function")))
    given = given.withColumn("_token", sibling_token(nodes.columns))
    if siblings == "keep":
        order = Window.partitionBy("parent", "_token").orderBy("id")
        given = given.withColumn("_nth", F.row_number().over(order) - 1)
        given = given.withColumn("_token", F.when(F.col("_nth") == 0, F.col("_token")).otherwise(F.concat_ws("#", "_token", "_nth"))).drop("_nth")
    trails = resolve_tree(given.select("id", "parent", F.col("_token").alias("name")))
    sums = rows.join(trails, "id").groupBy(node_id(F.col("trail")).alias("nid"), "rank", "thread").agg(*[F.sum(m).alias(m) for m in metrics])
    more = [c for c in given.columns if c not in ("id", "parent", "name", "kind", "module", "_token")]
    # equal frames of one path are equal in name, kind and module; of other attributes the first by id stays
    first = lambda c: F.min_by(c, "id").alias(c)
    frames = given.join(trails, "id").groupBy(node_id(F.col("trail")).alias("nid")).agg(*[first(c) for c in ("name", "kind", "module", *more) if c in given.columns])
    plain = tree_nodes(trails.select("trail").distinct())
    whole = plain.drop(*[c for c in frames.columns if c != "nid"]).join(frames, "nid")
    order = ["nid", "parent", "depth", "ordinal", "name", "kind", "module", "trail", "lineage"]
    missing = {c: plain_value for c, plain_value in (("kind", F.lit("function")), ("module", F.lit(None).cast("string"))) if c not in whole.columns}
    return CallProfile(whole.withColumns(missing).select(*order, *more), sums, ProfileMeta(metrics=tuple(metrics)))


def to_literal_rows(p: CallProfile) -> DataFrame:
    return p.rows().select(path_text(F.col("trail")).alias("path"), "rank", "thread", *p.meta.metrics, *p.meta.inclusive)
