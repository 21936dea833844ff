"""Frames, tokens and node ids: what identifies a place in a program."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def frame_of(cols: Sequence[str]) -> Column:
    """A key -> value map of the given columns, without null values."""
    pairs = F.create_map(*[x for c in cols for x in (F.lit(c), F.col(c).cast("string"))])
    return F.map_filter(pairs, lambda k, v: v.isNotNull())


def frame_token(frame: Column, keys: Sequence[str]) -> Column:
    """The frame as one string, its keys in the given order; maps themselves can't be compared."""
    return F.concat_ws("|", *[F.concat(F.lit(k + "="), frame[k]) for k in keys])


def node_id(trail: Column, ordinal: Column | None = None) -> Column:
    """A content-addressed id: equal paths have equal ids in every profile, without a traversal.

    ``ordinal`` separates siblings of equal frames; number zero adds nothing."""
    plain = F.xxhash64(trail)
    return plain if ordinal is None else F.when(ordinal == 0, plain).otherwise(F.xxhash64(trail, ordinal))


def prefixes(trail: Column) -> Column:
    """All paths from the root to an ancestor or the node itself."""
    return F.transform(F.sequence(F.lit(1), F.size(trail)), lambda n: F.slice(trail, F.lit(1), n))


def lineage_of(trail: Column) -> Column:
    return F.transform(prefixes(trail), lambda t: node_id(t))


def path_text(trail: Column) -> Column:
    return F.concat_ws("/", trail)


def collisions(nodes: DataFrame) -> int:
    """How many distinct paths share an id; zero unless two paths hash alike."""
    row = nodes.agg(F.countDistinct("trail", "ordinal").alias("t"), F.countDistinct("nid").alias("n")).first()
    return row.t - row.n
