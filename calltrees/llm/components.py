"""Connected components over an edge table, by alternating neighbourhood minima, without collecting anything.

Each round keeps a table of (node, parent) links written to the shared folder.  A round moves every link's larger end
to the smallest neighbour of its smaller end (large star), then of its own side (small star); links only shrink, and
the rounds end when the table's checksum stands still.  Only minima are grouped, so a hub of any degree is one running
minimum per task; the joins on hubs are ordinary joins that adaptive execution splits.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Workspace


def _large_star(links: DataFrame) -> DataFrame:
    both = links.select("u", "v").unionByName(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
    return both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v")


def _small_star(links: DataFrame) -> DataFrame:
    # every link has u > v here
    least = links.groupBy("u").agg(F.min("v").alias("m"))
    moved = links.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.unionByName(least.select("u", F.col("m").alias("v"))).distinct()


def components(edges: DataFrame, work: Workspace, rounds: int = 60) -> DataFrame:
    """(node, root) for every node of an edge (u, v): root is the smallest node that it reaches.

    Both columns have one orderable type; loops and repeated edges are allowed; an empty table gives an empty one."""
    run = uuid.uuid4().hex[:8]  # a workspace may see several runs, and an earlier result is read until it is saved
    links = work.save(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), f"links-{run}-0")
    seen = None
    for k in range(1, rounds + 1):
        new = work.save(_small_star(_large_star(links).distinct()), f"links-{run}-{k}")
        work.drop(f"links-{run}-{k - 1}")
        links = new
        state = links.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if state == seen:
            break
        seen = state
    else:
        raise RuntimeError("components did not settle")
    roots = links.select(F.col("v").alias("node")).distinct().select("node", F.col("node").alias("root"))
    return links.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(roots)
