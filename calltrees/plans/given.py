"""The profiles of the given tables, and the SQL that builds the same rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from calltrees.model import CallProfile
from calltrees.sources.levels import read_levels, read_sequences, sequence_graph, sessions

TRADE_KINDS = ("trade", "region", "nation", "priority", "type", "brand")
LEVELS = ("root", "r_name", "n_name", "o_orderpriority", "p_type", "p_brand")
RANKS = 4
#: Ship years that stand for process counts.
PROCS = {1997: 64, 1998: 128, 1999: 256, 2000: 512}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cents_of(c: str) -> Column:
    return F.round(F.col(c) * 100).cast("long")


def trade_facts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items with the levels of their trade; the small sides join by broadcast as Catalyst sees fit."""
    t = lambda n: table(spark, sf_dir, n)
    nation = t("nation").join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", "r_name")
    customer = t("customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name", "r_name")
    orders = t("orders").join(customer, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "o_orderpriority", "n_name", "r_name")
    lines = t("lineitem").join(t("part").select("p_partkey", "p_type", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    facts = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).withColumn("root", F.lit("trade"))
    procs = F.create_map(*[F.lit(x) for kv in PROCS.items() for x in kv])
    return facts.withColumnsRenamed({"l_linestatus": "library"}).withColumn("procs", F.try_element_at(procs, F.year("l_shipdate")))


_METRICS = {"cents": "cents", "qty": "qty", "samples": "samples"}


def trade(spark: SparkSession, sf_dir: str, where: str | None = None, depth: int = 6, runs: tuple[str, ...] = (), ranks: int = RANKS) -> CallProfile:
    """T1: the trade tree, six levels deep, exclusive metrics at the leaves."""
    facts = trade_facts(spark, sf_dir)
    facts = facts.where(where) if where else facts
    metrics = {"cents": cents_of("l_extendedprice"), "qty": F.col("l_quantity").cast("long"), "samples": F.lit(1).cast("long")}
    return read_levels(facts, list(LEVELS[:depth]), metrics, F.pmod("l_orderkey", F.lit(ranks)), F.pmod("l_linenumber", F.lit(3)), TRADE_KINDS[:depth], runs)


def session_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = table(spark, sf_dir, "events").withColumn("k", F.get_json_object("props", "$.k").cast("int"))
    return sessions(events, "user_id", ["ts", "event_id"], "event_type", "ts", "6 hours")


def session_tree(spark: SparkSession, sf_dir: str) -> CallProfile:
    """T2: prefixes of the event sequences of sessions."""
    metrics = {"cents": cents_of("value"), "samples": F.lit(1).cast("long")}
    return read_sequences(session_events(spark, sf_dir), ["user_id", "session"], ["ts", "event_id"], "event_type", "session", metrics, F.pmod("user_id", F.lit(RANKS)), F.pmod("k", F.lit(3)))


def event_graph(spark: SparkSession, sf_dir: str) -> CallProfile:
    """T3: event types and the transitions between them."""
    return sequence_graph(session_events(spark, sf_dir), ["user_id", "session"], ["ts", "event_id"], "event_type", cents_of("value"))


def corpus_tree(spark: SparkSession, sf_dir: str) -> CallProfile:
    """T4: corpus, source, language, document."""
    docs = table(spark, sf_dir, "documents").withColumn("root", F.lit("corpus"))
    return read_levels(docs, ["root", "source", "lang", "doc_id"], {"chars": F.col("n_chars"), "n": F.lit(1).cast("long")}, F.pmod("doc_id", F.lit(RANKS)), F.lit(0), ("corpus", "source", "lang", "document"))


def dialogue_tree(spark: SparkSession, sf_dir: str) -> CallProfile:
    """T5: prefixes of the role sequences of conversations."""
    turns = table(spark, sf_dir, "conversations")
    return read_sequences(turns, ["conv_id"], ["turn"], "role", "dialogue", {"chars": F.length("text").cast("long"), "n": F.lit(1).cast("long")}, F.pmod("conv_id", F.lit(RANKS)), F.lit(0))


# --- the same in SQL

FACT = """fact AS (SELECT ['trade', r_name, n_name, o_orderpriority, p_type, p_brand] AS p, CAST(round(l_extendedprice * 100) AS BIGINT) AS cents,
 CAST(l_quantity AS BIGINT) AS qty, CAST(l_orderkey % 4 AS INTEGER) AS rank, CAST(l_linenumber % 3 AS INTEGER) AS thread, l_returnflag AS flag, l_linestatus AS library,
 CASE year(l_shipdate) WHEN 1997 THEN 64 WHEN 1998 THEN 128 WHEN 1999 THEN 256 WHEN 2000 THEN 512 END AS procs, l_shipdate, l_suppkey
 FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey
 JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey)"""
#: A row for each fact and each of the six nodes on its path.
UP = FACT + """, up AS (SELECT p[1:d] AS p, array_to_string(p[1:d], '/') AS path, CAST(d - 1 AS INTEGER) AS depth, p[d] AS name, cents, qty, rank, thread, flag, library, procs, d = 6 AS leaf
 FROM fact, (SELECT unnest([1, 2, 3, 4, 5, 6]) AS d))"""
SESSION = """ev AS (SELECT *, CAST(round(value * 100) AS BIGINT) AS cents, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS pts FROM events),
 sx AS (SELECT *, CAST(sum(CASE WHEN pts IS NULL OR ts - pts > INTERVAL 6 HOUR THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS session FROM ev),
 sp AS (SELECT list_concat(['session'], list(event_type) OVER (PARTITION BY user_id, session ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)) AS p, cents, user_id, session, event_type, ts, event_id FROM sx),
 tn AS (SELECT p, array_to_string(p, '/') AS path, p[len(p)] AS name, len(p) AS n, p[1:len(p) - 1] AS up, cents, samples FROM
 (SELECT p, CAST(sum(cents) AS BIGINT) AS cents, count(*) AS samples FROM sp GROUP BY p UNION ALL SELECT ['session'], 0, 0))"""
