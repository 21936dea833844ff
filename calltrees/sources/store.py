"""Saving and loading profiles: Parquet in one directory, bucketed tables, and databases."""

from __future__ import annotations

import atexit
import json
import shutil
import tempfile
import uuid
from dataclasses import asdict

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from calltrees.model import CallProfile, ProfileMeta

_LOCAL: list[str] = []


def scratch(spark: SparkSession, name: str) -> str:
    """A new folder name under the shared checkpoint folder; where none is set and all run on one machine, under a folder of our own."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        if not _LOCAL:
            _LOCAL.append(tempfile.mkdtemp(prefix="calltrees-profiles-"))
            atexit.register(shutil.rmtree, _LOCAL[0], ignore_errors=True)
        root = f"file://{_LOCAL[0]}"
    return f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex}"


class Rounds:
    """Tables of a loop, each written under the shared folder, so that a round's plan starts at a table and a lost executor costs no earlier round."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.where, self.n = spark, scratch(spark, name), 0

    def keep(self, df: DataFrame) -> DataFrame:
        path, schema = f"{self.where}/{self.n}", df.schema
        self.n += 1
        df.write.parquet(path)
        return self.spark.read.schema(schema).parquet(path)


def save(p: CallProfile, path: str) -> str:
    """Writes nodes, measures (sorted by node within files, so that scans of few nodes skip most of them), links and the description.

    The description is written last: a directory without it is not a profile."""
    spark = p.nodes.sparkSession
    p.nodes.write.mode("overwrite").parquet(f"{path}/nodes")
    p.measures.sortWithinPartitions("nid").write.mode("overwrite").parquet(f"{path}/measures")
    if p.links is not None:
        p.links.write.mode("overwrite").parquet(f"{path}/links")
    meta = asdict(p.meta) | {"links": p.links is not None}
    spark.createDataFrame([(json.dumps(meta),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/meta")
    return path


def load(spark: SparkSession, path: str) -> CallProfile:
    meta = json.loads(spark.read.text(f"{path}/meta").first()[0])
    links = spark.read.parquet(f"{path}/links") if meta.pop("links") else None
    meta = {k: tuple(v) if isinstance(v, list) else v for k, v in meta.items()}
    return CallProfile(spark.read.parquet(f"{path}/nodes"), spark.read.parquet(f"{path}/measures"), ProfileMeta(**meta), links)


def save_tables(p: CallProfile, name: str, buckets: int = 8) -> None:
    """Two catalog tables; measures are bucketed and sorted by node, so that profiles of equal bucket counts join without a shuffle."""
    p.nodes.write.mode("overwrite").saveAsTable(f"{name}_nodes")
    p.measures.write.mode("overwrite").bucketBy(buckets, "nid").sortBy("nid").saveAsTable(f"{name}_measures")


def load_tables(spark: SparkSession, name: str, meta: ProfileMeta) -> CallProfile:
    """Joins of profiles of equal bucket counts need no shuffle if spark.sql.requireAllClusterKeysForCoPartition is false."""
    return CallProfile(spark.table(f"{name}_nodes"), spark.table(f"{name}_measures"), meta)


def to_jdbc(p: CallProfile, url: str, prefix: str, properties: dict | None = None) -> None:
    """Nodes and measures as tables of a database; arrays become text."""
    flat = p.nodes.withColumns({"trail": F.concat_ws("/", "trail"), "lineage": F.concat_ws("/", "lineage")})
    for name, df in (("nodes", flat), ("measures", p.measures)):
        df.write.mode("overwrite").jdbc(url, f"{prefix}_{name}", properties=properties or {})


