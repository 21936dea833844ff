"""The untuned forms that the tuned ones are compared with, and counters of their work."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from calltrees.model import CallProfile

STRATEGIES = ("row_sort", "sorted_ids", "node_once")


def members(left: CallProfile, right: CallProfile, strategy: str) -> DataFrame:
    """The left rows whose nodes the right profile has.

    row_sort: every row's whole path against the sorted distinct paths; sorted_ids: every row's id; node_once: every node's id once,
    and the rows by the answer."""
    if strategy == "row_sort":
        paths = right.measures.join(right.nodes.select("nid", "trail"), "nid").select("trail").distinct()
        return left.measures.join(left.nodes.select("nid", "trail"), "nid").join(paths.hint("merge"), "trail", "left_semi").drop("trail")
    ids = right.measures.select("nid").distinct()
    if strategy == "sorted_ids":
        return left.measures.join(ids.hint("merge"), "nid", "left_semi")
    answers = left.measures.select("nid").distinct().join(ids, "nid", "left_semi")
    return left.measures.join(answers, "nid", "left_semi")


#: Ids of the right side that are sent to every task for the searching forms.
MOST_IDS = 1_000_000


def membership(left: CallProfile, right: CallProfile, strategy: str) -> DataFrame:
    """(strategy, members, probes): the rows found, and the searches that the strategy makes, counted where they are made.

    row_sort searches every row's whole path in the sorted distinct paths, sorted_ids every row's id in the sorted distinct ids; node_once searches an id once,
    and stops for its further rows, which come behind it.  The sorted sides are sent to all tasks, behind a check of their size; ``members`` are the forms without a bound."""
    import numpy as np
    import pyarrow as pa

    if strategy == "row_sort":
        paths = right.measures.join(right.nodes.select("nid", "trail"), "nid").select(F.concat_ws("\x1f", "trail").alias("key")).distinct()
        rows = left.measures.join(left.nodes.select("nid", "trail"), "nid").select(F.concat_ws("\x1f", "trail").alias("key"))
    else:
        paths = right.measures.select(F.col("nid").alias("key")).distinct()
        rows = left.measures.select(F.col("nid").alias("key"))
    if strategy == "node_once":
        rows = rows.repartition("key").sortWithinPartitions("key")
    known = [r[0] for r in paths.limit(MOST_IDS + 1).collect()]
    if len(known) > MOST_IDS:
        raise ValueError(f"more than {MOST_IDS} ids on the right side; count with members()")
    ids = np.array(sorted(known), dtype=object if strategy == "row_sort" else np.int64)

    def run(batches):
        found = probes = 0
        last = None
        for batch in batches:
            keys = batch.column(0).to_numpy(zero_copy_only=False)
            if not len(keys):
                continue
            asked, many = keys, np.ones(len(keys), np.int64)
            if strategy == "node_once":
                first = np.append(keys[0] != last, keys[1:] != keys[:-1])
                last = keys[-1]
                probes += int(first.sum())
                first[0] = True  # the rows of an id that goes on over batches keep its answer
                starts = np.flatnonzero(first)
                asked, many = keys[starts], np.diff(np.append(starts, len(keys)))
            else:
                probes += len(asked)
            at = np.minimum(np.searchsorted(ids, asked), max(0, len(ids) - 1))
            found += int(many[ids[at] == asked].sum()) if len(ids) else 0
        yield pa.RecordBatch.from_arrays([pa.array([found]), pa.array([probes])], names=["members", "probes"])

    counts = rows.mapInArrow(run, "members long, probes long").agg(F.sum("members").alias("members"), F.sum("probes").alias("probes"))
    return counts.select(F.lit(strategy).alias("strategy"), "members", "probes")


def flat_and_nested_key(p: CallProfile) -> tuple[DataFrame, DataFrame]:
    """The same node sums over flat key columns and over one struct key."""
    metric = p.meta.default
    flat = p.measures.groupBy("nid", "rank", "thread").agg(F.sum(metric).alias(metric))
    nested = p.measures.groupBy(F.struct("nid", "rank", "thread").alias("key")).agg(F.sum(metric).alias(metric))
    return flat, nested


def naive_align(left: CallProfile, right: CallProfile, limit: int = 2000) -> dict[int, str | None]:
    """Node by node on the driver, for comparison on small profiles: id -> origin."""
    a, b = ([r.nid for r in p.nodes.select("nid").limit(limit + 1).collect()] for p in (left, right))
    if max(len(a), len(b)) > limit:
        raise ValueError(f"the untuned form is for {limit} nodes at most")
    out: dict[int, str | None] = {}
    for n in a:
        out[n] = None if n in b else "L"
    for n in b:
        if n not in a:
            out[n] = "R"
    return out
