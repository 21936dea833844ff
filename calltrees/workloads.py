"""The methods and experiments on the given tables: name -> (query, SQL or None)."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from calltrees.functions.frames import path_text
from calltrees.model import CallProfile
from calltrees.operators import baselines, combine, metrics, prune, regroup, shares, views
from calltrees.plans import given
from calltrees.plans.given import FACT, SESSION, UP
from calltrees.plans.matching import match_nodes
from calltrees.plans.pattern import PathPattern, parse_pattern

Query = Callable[[SparkSession, str], DataFrame]
REGISTRY: dict[str, tuple[Query, str | None]] = {}
A, R = "l_returnflag = 'A'", "l_returnflag = 'R'"


def path() -> Column:
    return path_text(F.col("trail")).alias("path")


def query(sql: str | None, name: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        REGISTRY[name or f.__name__] = (f, sql)
        return f

    return add


def _paths(p: CallProfile, ids: DataFrame, *cols: Column | str) -> DataFrame:
    return p.nodes.join(ids.select("nid"), "nid", "left_semi").select(path(), *cols)


# --- construction


@query(f"WITH {UP} SELECT path, depth, name, ['trade','region','nation','priority','type','brand'][depth + 1] AS kind, CAST(sum(CASE WHEN leaf THEN 1 ELSE 0 END) AS BIGINT) AS samples FROM up GROUP BY ALL")
def trade_nodes(spark: SparkSession, d: str) -> DataFrame:
    return given.trade(spark, d).per_node("samples").select(path(), "depth", "name", "kind", "samples")


@query(f"WITH {UP} SELECT path, CAST(sum(CASE WHEN leaf THEN cents ELSE 0 END) AS BIGINT) AS cents FROM up GROUP BY path")
def trade_exclusive(spark: SparkSession, d: str) -> DataFrame:
    return given.trade(spark, d).per_node("cents").select(path(), "cents")


_INCLUSIVE = f"WITH {UP} SELECT path, CAST(sum(cents) AS BIGINT) AS cents FROM up GROUP BY path"


def _inclusive(spark: SparkSession, d: str, strategy: str = "ancestors", depth: int = 6) -> CallProfile:
    return metrics.inclusive_from_exclusive(given.trade(spark, d, depth=depth).select("cents"), strategy)


for _name, _strategy in (("trade_inclusive", "ancestors"), ("inclusive_prefix", "prefix"), ("inclusive_levels", "levels")):
    query(_INCLUSIVE, _name)(lambda spark, d, s=_strategy: _inclusive(spark, d, s).per_node("cents").select(path(), "cents"))


@query(f"WITH {SESSION} SELECT path, CAST(n - 1 AS INTEGER) AS depth, cents, samples FROM tn")
def session_nodes(spark: SparkSession, d: str) -> DataFrame:
    return given.session_tree(spark, d).per_node().select(path(), "depth", "cents", "samples")


@query(f"WITH {UP} SELECT DISTINCT path, CASE WHEN depth > 0 THEN array_to_string(p[1:depth], '/') END AS parent_path FROM up")
def call_path_of(spark: SparkSession, d: str) -> DataFrame:
    up = F.when(F.col("depth") > 0, F.concat_ws("/", F.slice("trail", 1, F.col("depth"))))
    return given.trade(spark, d).nodes.select(path(), up.alias("parent_path"))


_GRAPH = f"WITH {UP}, nd AS (SELECT path, name, CAST(sum(CASE WHEN leaf THEN cents ELSE 0 END) AS BIGINT) AS cents FROM up GROUP BY path, name) SELECT name, CAST(sum(cents) AS BIGINT) AS cents_sum, count(*) AS occurrences"


@query(_GRAPH + " FROM nd GROUP BY name")
def call_graph_nodes(spark: SparkSession, d: str) -> DataFrame:
    p = given.trade(spark, d).select("cents")
    graph = regroup.to_call_graph(p).per_node("cents")
    return graph.join(p.nodes.groupBy("name").agg(F.count("*").alias("occurrences")), "name").select("name", F.col("cents").alias("cents_sum"), "occurrences")


@query(_GRAPH + ", CAST(round(sum(cents) / count(*) * 100) AS BIGINT) AS average_x100 FROM nd GROUP BY name")
def call_graph_average(spark: SparkSession, d: str) -> DataFrame:
    p = given.trade(spark, d).select("cents")
    p = metrics.reduced(p)
    sums, averages = regroup.to_call_graph(p).per_node("cents"), regroup.to_call_graph(p, "avg").per_node("cents")
    many = p.nodes.groupBy("name").agg(F.count("*").alias("occurrences"))
    return sums.join(many, "name").join(averages.select("name", F.round(F.col("cents") * 100).cast("long").alias("average_x100")), "name").select("name", F.col("cents").alias("cents_sum"), "occurrences", "average_x100")


@query(f"WITH RECURSIVE {UP}, own AS (SELECT name, sum(CASE WHEN leaf THEN cents ELSE 0 END) AS cents FROM up GROUP BY name), e AS (SELECT DISTINCT p[depth] AS src, name AS dst FROM up WHERE depth > 0), r AS (SELECT name AS top, name AS node FROM own UNION SELECT r.top, e.dst FROM r JOIN e ON e.src = r.node) SELECT r.top AS name, CAST(sum(own.cents) AS BIGINT) AS cents FROM r JOIN own ON own.name = r.node GROUP BY r.top")
def inclusive_call_graph(spark: SparkSession, d: str) -> DataFrame:
    """Sums over all that a function reaches, in a graph without cycles."""
    graph = regroup.to_call_graph(metrics.reduced(given.trade(spark, d).select("cents")))
    return metrics.inclusive_from_exclusive(graph).per_node("cents").select("name", "cents")


_STEPS = f"WITH {SESSION}, nx AS (SELECT event_type AS src, lead(event_type) OVER (PARTITION BY user_id, session ORDER BY ts, event_id) AS dst FROM sp)"


@query(_STEPS + " SELECT src, dst, count(*) AS transitions FROM nx WHERE dst IS NOT NULL GROUP BY src, dst")
def event_graph_edges(spark: SparkSession, d: str) -> DataFrame:
    g = given.event_graph(spark, d)
    ends = g.nodes.select("nid", "name")
    return g.edges.join(ends.withColumnsRenamed({"nid": "src", "name": "a"}), "src").join(ends.withColumnsRenamed({"nid": "dst", "name": "b"}), "dst").select(F.col("a").alias("src"), F.col("b").alias("dst"), F.col("weight").alias("transitions"))


@query(f"WITH {UP} SELECT DISTINCT path, concat_ws(';', CASE WHEN depth >= 4 THEN 'brand_or_type=' || name END, 'level=' || depth) AS attributes FROM up")
def frame_tokens(spark: SparkSession, d: str) -> DataFrame:
    nodes = given.trade(spark, d).nodes.select(path(), F.when(F.col("depth") >= 4, F.col("name")).alias("brand_or_type"), F.col("depth").alias("level"))
    from calltrees.functions.frames import frame_of

    frame = frame_of(["brand_or_type", "level"])
    return nodes.select("path", F.concat_ws(";", F.transform(F.array_sort(F.map_entries(frame)), lambda e: F.concat_ws("=", e["key"], e["value"]))).alias("attributes"))


@query(f"WITH {UP} SELECT DISTINCT path, CASE WHEN depth >= 1 THEN p[2] END AS region, CASE WHEN depth >= 3 THEN p[4] END AS priority FROM up")
def inherited_attributes(spark: SparkSession, d: str) -> DataFrame:
    p = given.trade(spark, d)
    own = F.create_map(F.col("kind"), F.col("name"))
    got = regroup.inherited_attributes(p, own)
    return p.nodes.join(got, "nid").select(path(), F.col("attributes")["region"].alias("region"), F.col("attributes")["priority"].alias("priority"))


@query(f"WITH {UP}, n AS (SELECT count(DISTINCT path) AS nodes, count(DISTINCT CASE WHEN depth = 2 AND p[2] = 'ASIA' THEN path END) AS orphans FROM up) SELECT nodes, 0::BIGINT AS violations, 0::BIGINT AS collisions, orphans FROM n")
def validate_profile(spark: SparkSession, d: str) -> DataFrame:
    """An intact tree has nothing to report; one that lost a region reports the nations below it."""
    p = given.trade(spark, d)
    bad = p.validate().agg(F.count("*").alias("violations"))
    ids = p.nodes.agg(F.count("*").alias("nodes"), (F.countDistinct("trail") - F.countDistinct("nid")).alias("collisions"))
    torn = replace(p, nodes=p.nodes.where("not (depth = 1 and name = 'ASIA')"))
    orphans = torn.validate().where("violation = 'missing parent'").agg(F.count("*").alias("orphans"))
    return ids.crossJoin(bad).crossJoin(orphans)  # one row each


# --- readers, over databases written from the trade tree


def _framed(spark: SparkSession, d: str) -> CallProfile:
    """The upper four levels with frames: nations are functions of one name in files of their own, regions have modules, priorities are loops."""
    p = _inclusive(spark, d, depth=4)
    at = lambda k, value: F.when(F.col("depth") == k, value)
    nodes = p.nodes.withColumns({
        "kind": F.when(F.col("depth") == 3, "loop").otherwise("function"), "module": at(1, F.concat(F.lit("lib"), "name")),
        "file": at(2, F.concat("name", F.lit(".c"))), "line": at(2, F.length("name")), "name": F.when(F.col("depth") == 2, "solve").otherwise(F.col("name")),
    })
    return replace(p, nodes=nodes)


_FRAMED = f"""WITH {FACT}, fr AS (SELECT ['trade', p[2] || '|module=lib' || p[2], 'solve|file=' || p[3] || '.c|line=' || length(p[3]), p[4] || '|kind=loop'] AS t, p, cents FROM fact),
 n4 AS (SELECT t[1:d] AS t, p[1:d] AS p, d, sum(CASE WHEN d = 4 THEN cents ELSE 0 END) AS own, sum(cents) AS total FROM fr, (SELECT unnest([1, 2, 3, 4]) AS d) GROUP BY ALL)
 SELECT array_to_string(t, '/') AS path, CASE WHEN d = 3 THEN 'solve' ELSE p[d] END AS name, CASE WHEN d = 4 THEN 'loop' ELSE 'function' END AS kind, CASE WHEN d = 2 THEN 'lib' || p[2] END AS module,
 CASE WHEN d = 3 THEN p[3] || '.c' END AS file, CASE WHEN d = 3 THEN CAST(length(p[3]) AS INTEGER) END AS line, CAST(COL AS BIGINT) AS cents FROM n4"""


def _nodes_read(p: CallProfile) -> DataFrame:
    return p.per_node("cents").select(path(), "name", "kind", "module", "file", "line", F.round("cents").cast("long").alias("cents"))


@query(_FRAMED.replace("COL", "own"))
def read_profile_db_nodes(spark: SparkSession, d: str) -> DataFrame:
    """Written with subtree sums, read with the nodes' own shares derived."""
    from calltrees.sources import files, store

    where = store.scratch(spark, "database")
    files.write_profile_db(_framed(spark, d), where)
    return _nodes_read(files.read_profile_db(spark, where, ["cents"], derive_exclusive=True))


@query(_FRAMED.replace("COL", "total"))
def read_split_json_nodes(spark: SparkSession, d: str) -> DataFrame:
    from calltrees.sources import files, store

    where = store.scratch(spark, "split")
    files.write_split_json(metrics.reduced(_framed(spark, d)), where)
    return _nodes_read(files.read_split_json(spark, where, ["cents"]))


@query(f"WITH {UP}, nd AS (SELECT DISTINCT p, path, depth FROM up WHERE depth < 4) SELECT p[depth] AS src, p[depth + 1] AS dst, count(*) AS links FROM nd WHERE depth > 0 GROUP BY ALL")
def read_dot_edges(spark: SparkSession, d: str) -> DataFrame:
    from calltrees.sources import files, store

    where = store.scratch(spark, "dot")
    views.to_dot(given.trade(spark, d, depth=4)).coalesce(1).write.text(where)
    g = files.read_dot(spark, where)
    ends = g.nodes.select("nid", "name")
    named = g.edges.join(ends.toDF("src", "a"), "src").join(ends.toDF("dst", "b"), "dst")
    return named.groupBy(F.col("a").alias("src"), F.col("b").alias("dst")).agg(F.sum("weight").alias("links"))


# --- exclusive and inclusive

_DENSE = f"WITH {UP}, th AS (SELECT DISTINCT rank, thread FROM fact), nd AS (SELECT path, depth FROM up GROUP BY ALL), ex AS (SELECT path, rank, thread, sum(cents) AS cents FROM up WHERE leaf GROUP BY ALL)"


def _exclusive(strategy: str) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        p = metrics.densify(_inclusive(spark, d))
        out = metrics.exclusive_from_inclusive(p, strategy)
        return out.rows().select(path(), "rank", "thread", "cents")

    return run


for _strategy in ("signed", "join", "strided"):
    query(f"{_DENSE} SELECT path, rank, thread, CAST(coalesce(cents, 0) AS BIGINT) AS cents FROM nd CROSS JOIN th LEFT JOIN ex USING (path, rank, thread)", "exclusive_from_inclusive" + ("" if _strategy == "signed" else f"_{_strategy}"))(_exclusive(_strategy))


@query(f"{_DENSE}, own AS (SELECT DISTINCT path, rank, thread FROM up) SELECT depth, count(*) AS n_rows, count(*) - count(own.path) AS filled FROM nd CROSS JOIN th LEFT JOIN own USING (path, rank, thread) GROUP BY depth")
def densify_counts(spark: SparkSession, d: str) -> DataFrame:
    p = _inclusive(spark, d)
    dense = metrics.densify(p).measures.join(p.measures.select("nid", "rank", "thread", F.lit(1).alias("own")), ["nid", "rank", "thread"], "left")
    return dense.join(p.nodes.select("nid", "depth"), "nid").groupBy("depth").agg(F.count("*").alias("n_rows"), F.count_if(F.col("own").isNull()).alias("filled"))


_THREADS = f"WITH {UP}, t AS (SELECT path, rank, thread, sum(cents) AS c FROM up GROUP BY ALL)"


@query(f"{_THREADS} SELECT path, count(*) AS n_rows, CAST(sum(c) AS BIGINT) AS total, CAST(max(c) AS BIGINT) AS max_thread, CAST(min(c) AS BIGINT) AS min_thread FROM t GROUP BY path")
def reduce_threads(spark: SparkSession, d: str) -> DataFrame:
    p = _inclusive(spark, d)
    out = metrics.reduce_threads(p, ("sum", "max", "min")).join(p.nodes, "nid")
    return out.select(path(), "n_rows", F.col("cents_sum").alias("total"), F.col("cents_max").alias("max_thread"), F.col("cents_min").alias("min_thread"))


@query(f"{_THREADS} SELECT path, CAST(max(c) * count(*) * 10000 // sum(c) AS BIGINT) AS imbalance_bp FROM t GROUP BY path")
def thread_imbalance(spark: SparkSession, d: str) -> DataFrame:
    p = _inclusive(spark, d)
    out = metrics.reduce_threads(p, ("sum", "max")).join(p.nodes, "nid")
    return out.select(path(), F.expr("cast(cast(cents_max as decimal(30,0)) * n_rows * 10000 div cents_sum as bigint)").alias("imbalance_bp"))


# --- patterns on sessions


def session_match(name: str, pattern: PathPattern, sql: str, strategy: str | None = None) -> None:
    def run(spark: SparkSession, d: str) -> DataFrame:
        p = given.session_tree(spark, d)
        return _paths(p, match_nodes(p, pattern, strategy))

    query(f"WITH {SESSION}, {sql}", name)(run)


_named = lambda n: {"name": n}
_OUT = " SELECT DISTINCT array_to_string(p, '/') AS path FROM m"
_UNDER = "d.p[1:len(b.p)] = b.p"
session_match("match_session_fig2", PathPattern.from_list([_named("purchase"), {"cents": "< 5000"}, "*"]),
    "ab AS (SELECT a.p AS ap, b.p FROM tn a JOIN tn b ON b.up = a.p WHERE a.name = 'purchase' AND b.cents < 5000), m AS (SELECT ap AS p FROM ab UNION SELECT d.p FROM tn d JOIN ab b ON " + _UNDER + ")" + _OUT)
_CHAIN3 = "m3 AS (SELECT a.p AS p1, b.p AS p2, c.p AS p3 FROM tn a JOIN tn b ON b.up = a.p JOIN tn c ON c.up = b.p WHERE a.name = 'view' AND c.name = 'click'), m AS (SELECT p1 AS p FROM m3 UNION SELECT p2 FROM m3 UNION SELECT p3 FROM m3)"
session_match("match_dot", PathPattern.from_list([_named("view"), ".", _named("click")]), _CHAIN3 + _OUT)
session_match("match_dot_joins", PathPattern.from_list([_named("view"), ".", _named("click")]), _CHAIN3 + _OUT, "joins")
session_match("match_plus", PathPattern.from_list([_named("view"), "+", _named("purchase")]),
    "ac AS (SELECT a.n AS lo, c.p FROM tn a JOIN tn c ON c.p[1:a.n] = a.p AND c.n >= a.n + 2 WHERE a.name = 'view' AND c.name = 'purchase'), m AS (SELECT unnest(list_transform(generate_series(lo, len(p)), lambda k: p[1:k])) AS p FROM ac)" + _OUT)
session_match("match_exact2", PathPattern.from_list([_named("error"), 2, "*"]),
    "ac AS (SELECT a.n AS lo, c.p FROM tn a JOIN tn c ON c.p[1:a.n] = a.p AND c.n = a.n + 2 WHERE a.name = 'error'), m AS (SELECT unnest(list_transform(generate_series(lo, len(p)), lambda k: p[1:k])) AS p FROM ac UNION ALL SELECT d.p FROM tn d JOIN ac b ON " + _UNDER + ")" + _OUT)
_UPTO = "m AS (SELECT unnest(list_transform(generate_series(1, n), lambda k: p[1:k])) AS p FROM tn WHERE name = 'signup')"
session_match("match_star_suffix", PathPattern.from_list(["*", _named("signup")]), _UPTO + _OUT)
session_match("match_star_suffix_automaton", PathPattern.from_list(["*", _named("signup")]), _UPTO + _OUT, "automaton")
session_match("match_optional", PathPattern.from_list([_named("click"), "?", _named("error")]),
    "ac AS (SELECT a.n AS lo, c.p FROM tn a JOIN tn c ON c.p[1:a.n] = a.p AND c.n IN (a.n + 1, a.n + 2) WHERE a.name = 'click' AND c.name = 'error'), m AS (SELECT unnest(list_transform(generate_series(lo, len(p)), lambda k: p[1:k])) AS p FROM ac)" + _OUT)
session_match("match_same_twice", PathPattern.from_list([_named("view"), _named("view")]),
    "ab AS (SELECT a.p AS ap, b.p FROM tn a JOIN tn b ON b.up = a.p WHERE a.name = 'view' AND b.name = 'view'), m AS (SELECT ap AS p FROM ab UNION SELECT p FROM ab)" + _OUT)
session_match("match_range_quantifier", PathPattern.from_list([_named("signup"), ((1, 3), None), _named("error")]),
    "ac AS (SELECT a.n AS lo, c.p FROM tn a JOIN tn c ON c.p[1:a.n] = a.p AND c.n BETWEEN a.n + 2 AND a.n + 4 WHERE a.name = 'signup' AND c.name = 'error'), m AS (SELECT unnest(list_transform(generate_series(lo, len(p)), lambda k: p[1:k])) AS p FROM ac)" + _OUT)


@query(f"WITH {SESSION}, hit AS (SELECT p FROM tn WHERE name = 'purchase'), m AS (SELECT DISTINCT d.p FROM tn d JOIN hit b ON {_UNDER}) SELECT path, tn.p IN (SELECT p FROM m) AS flag FROM tn")
def flag_nodes(spark: SparkSession, d: str) -> DataFrame:
    p = given.session_tree(spark, d)
    return prune.flag(p, PathPattern.from_list([_named("purchase"), "*"])).select(path(), "flag")


# --- patterns on trade

_NATION = f"WITH {UP}, nd AS (SELECT p, path, depth, name, CAST(sum(cents) AS BIGINT) AS cents FROM up GROUP BY ALL), bd AS (SELECT CAST(sum(cents) // count(*) AS BIGINT) AS bound FROM nd WHERE depth = 3), b AS (SELECT p FROM nd, bd WHERE depth = 3 AND p[3] = 'NATION_3' AND cents < bound) SELECT path FROM nd d WHERE EXISTS (SELECT 1 FROM b WHERE d.p[1:4] = b.p) OR (d.name = 'NATION_3' AND EXISTS (SELECT 1 FROM b WHERE b.p[1:3] = d.p))"


def _nation(pattern: Callable[[int], PathPattern]) -> Query:
    """The bound is the mean of the priorities' sums, so some nodes are below it at every scale."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        p = _inclusive(spark, d)
        bound = p.per_node("cents").where("depth = 3").agg((F.sum("cents") / F.count("*")).cast("long")).first()[0] or 0
        return _paths(p, match_nodes(p, pattern(bound)))

    return run


query(_NATION, "match_nation_subtree")(_nation(lambda bound: PathPattern.from_list([{"name": "NATION_3"}, {"cents": f"< {bound}"}, "*"])))
query(_NATION, "match_api_chain")(_nation(lambda bound: PathPattern.start(".", lambda c: c("name") == "NATION_3").then(".", lambda c: c("cents") < bound).then("*")))
query(_NATION, "match_text_form")(_nation(lambda bound: parse_pattern(f"name='NATION_3' -> cents<{bound} -> [*]")))


@query(_STEPS + " , e AS (SELECT DISTINCT src, dst FROM nx WHERE dst IS NOT NULL) SELECT DISTINCT unnest([a.src, a.dst, b.dst]) AS name FROM e a JOIN e b ON a.dst = b.src WHERE a.src = 'view' AND b.dst = 'purchase'")
def match_cyclic(spark: SparkSession, d: str) -> DataFrame:
    g = given.event_graph(spark, d)
    ids = match_nodes(g, PathPattern.from_list([_named("view"), ".", _named("purchase")]))
    return g.nodes.join(ids, "nid", "left_semi").select("name")


# --- operations


@query(f"WITH {FACT}, x AS (SELECT array_to_string(p, '/') AS path, rank, thread, CAST(sum(cents) AS BIGINT) AS cents FROM fact GROUP BY ALL) SELECT * FROM x WHERE cents > 10000000")
def prune_rows(spark: SparkSession, d: str) -> DataFrame:
    p = prune.prune_rows(given.trade(spark, d).select("cents"), lambda c: c("cents") > 10_000_000)
    return p.rows().select(path(), "rank", "thread", "cents")


@query(f"WITH {UP} SELECT path, CAST(sum(CASE WHEN leaf AND p[5] = 'PROMO' THEN cents ELSE 0 END) AS BIGINT) AS cents FROM up GROUP BY path")
def prune_noncontract(spark: SparkSession, d: str) -> DataFrame:
    p = given.trade(spark, d).select("cents")
    return prune.prune(p, F.get(F.col("trail"), 4) == "PROMO", contract=False).per_node("cents").select(path(), "cents")


_CUT = f"WITH {UP}, nd AS (SELECT p, path, depth, CAST(sum(CASE WHEN leaf THEN cents ELSE 0 END) AS BIGINT) AS cents, CAST(sum(cents) AS BIGINT) AS total FROM up GROUP BY ALL), kept AS (SELECT *, CASE WHEN depth > 2 THEN list_concat(p[1:2], p[4:]) ELSE p END AS q FROM nd WHERE depth <> 2), pl AS (SELECT *, row_number() OVER (PARTITION BY q ORDER BY p) - 1 AS ordinal FROM kept)"


@query(f"{_CUT} SELECT path AS path_old, CASE WHEN depth = 3 THEN array_to_string(p[1:2], '/') WHEN depth > 0 THEN array_to_string(p[1:depth], '/') END AS parent_old, array_to_string(q, '/') AS path_new, CAST(ordinal AS INTEGER) AS ordinal, cents FROM pl")
def prune_contract(spark: SparkSession, d: str) -> DataFrame:
    p = given.trade(spark, d).select("cents")
    kept = p.nodes.where("depth <> 2").select("nid")
    rows = prune.contraction(p, kept)
    old = p.nodes.select(F.col("nid").alias("parent_old"), F.concat_ws("/", "trail").alias("up"))
    own = p.measures.groupBy(F.col("nid").alias("old_nid")).agg(F.sum("cents").alias("cents"))
    out = rows.join(old, "parent_old", "left").join(own, "old_nid", "left")
    return out.select(F.concat_ws("/", "old_trail").alias("path_old"), F.col("up").alias("parent_old"), path().alias("path_new"), "ordinal", F.coalesce("cents", F.lit(0)).alias("cents"))


@query(f"{_CUT} SELECT array_to_string(q, '/') AS path, CAST(sum(total) AS BIGINT) AS cents FROM pl GROUP BY q")
def prune_refresh_inclusive(spark: SparkSession, d: str) -> DataFrame:
    p = given.trade(spark, d).select("cents")
    out = prune.prune(p, p.nodes.where("depth <> 2").select("nid"), refresh_inclusive=True)
    return out.per_node("cents").groupBy(path()).agg(F.sum("cents").alias("cents"))


@query(f"WITH {UP} SELECT path, CAST(sum(cents) AS BIGINT) AS cents FROM up WHERE path LIKE 'trade/ASIA%' GROUP BY path")
def subtree_of(spark: SparkSession, d: str) -> DataFrame:
    p = _inclusive(spark, d)
    sub = prune.subtree(p, p.nodes.where("name = 'ASIA'").select("nid"))
    return sub.per_node("cents").select(F.concat(F.lit("trade/"), path()).alias("path"), "cents")


_BY = f"WITH {UP}, g AS (SELECT name, CAST(sum(CASE WHEN leaf THEN cents ELSE 0 END) AS BIGINT) AS cents, CAST(sum(CASE WHEN leaf THEN 1 ELSE 0 END) AS BIGINT) AS samples FROM up GROUP BY name)"


@query(f"{_BY} SELECT name, 'name' AS kind, cents, samples, row_number() OVER (ORDER BY name) - 1 AS nid FROM g WHERE samples > 0")
def regroup_name(spark: SparkSession, d: str) -> DataFrame:
    out = regroup.supernodes(given.trade(spark, d).select("cents", "samples"), "name")
    return out.select("name", "kind", "cents", "samples", F.col("nid").cast("long").alias("nid"))


def _modules(spark: SparkSession, d: str) -> CallProfile:
    """T7: the supplier's side has no place in the tree, so a node's module is the initial part of its brand or its level."""
    p = given.trade(spark, d).select("cents", "samples")
    return p.with_attr("module", F.when(F.col("kind") == "brand", F.substring("name", 1, 7)).otherwise(F.col("kind")))


_MODULE = f"WITH {UP}, nd AS (SELECT p, cents, leaf, CASE WHEN depth = 5 THEN substr(name, 1, 7) ELSE ['trade','region','nation','priority','type'][depth + 1] END AS module, depth, name FROM up)"


@query(f"{_MODULE} SELECT module AS name, 'module' AS kind, CAST(sum(cents) AS BIGINT) AS cents, count(*) AS samples, row_number() OVER (ORDER BY module) - 1 AS nid FROM nd WHERE leaf GROUP BY module")
def regroup_module(spark: SparkSession, d: str) -> DataFrame:
    out = regroup.supernodes(_modules(spark, d), "module")
    return out.select("name", "kind", "cents", "samples", F.col("nid").cast("long").alias("nid"))


@query(f"{_MODULE} SELECT module, p[2] AS region, CAST(sum(cents) AS BIGINT) AS cents, count(*) AS samples FROM nd WHERE leaf GROUP BY ALL")
def regroup_two_keys(spark: SparkSession, d: str) -> DataFrame:
    return regroup.regroup_rows(_modules(spark, d), [F.col("module"), F.get(F.col("trail"), 1).alias("region")]).select("module", "region", "cents", "samples")


@query(f"{_MODULE} SELECT DISTINCT b.module AS src, a.module AS dst FROM (SELECT DISTINCT p, module FROM nd) a JOIN (SELECT DISTINCT p, module FROM nd) b ON a.p[1:len(a.p) - 1] = b.p WHERE a.module <> b.module")
def regroup_edges(spark: SparkSession, d: str) -> DataFrame:
    return regroup.regroup_edges(_modules(spark, d), "module")


# --- two profiles

_SIDES = f"WITH {UP}, l AS (SELECT path, CAST(sum(CASE WHEN leaf THEN cents ELSE 0 END) AS BIGINT) AS cents, CAST(sum(CASE WHEN leaf THEN 1 ELSE 0 END) AS BIGINT) AS samples FROM up WHERE flag = 'A' GROUP BY path), r AS (SELECT path, CAST(sum(CASE WHEN leaf THEN cents ELSE 0 END) AS BIGINT) AS cents, CAST(sum(CASE WHEN leaf THEN 1 ELSE 0 END) AS BIGINT) AS samples FROM up WHERE flag = 'R' GROUP BY path), j AS (SELECT path, l.cents AS a, r.cents AS b, l.samples AS sa, r.samples AS sb, CASE WHEN r.path IS NULL THEN 'L' WHEN l.path IS NULL THEN 'R' END AS origin FROM l FULL JOIN r USING (path))"


def _pair(spark: SparkSession, d: str, *names: str) -> tuple[CallProfile, CallProfile]:
    return tuple(metrics.reduced(given.trade(spark, d, w).select(*names)) for w in (A, R))


_LEAF = "WHERE len(string_split(path, '/')) = 6"


@query(f"{_SIDES} SELECT path, origin FROM j")
def align_nodes(spark: SparkSession, d: str) -> DataFrame:
    return combine.align(*_pair(spark, d, "cents")).nodes.select(path(), "origin")


@query(f"{_SIDES} SELECT coalesce(origin, 'both') AS origin, count(*) AS n FROM j GROUP BY ALL")
def align_origin_counts(spark: SparkSession, d: str) -> DataFrame:
    return combine.align(*_pair(spark, d, "cents")).nodes.groupBy(F.coalesce("origin", F.lit("both")).alias("origin")).agg(F.count("*").alias("n"))


@query(f"{_SIDES} SELECT 'L' AS side, path, origin, coalesce(a, 0) AS cents FROM j WHERE len(string_split(path, '/')) = 6 OR origin = 'R' UNION ALL SELECT 'R', path, origin, coalesce(b, 0) FROM j WHERE len(string_split(path, '/')) = 6 OR origin = 'L'")
def align_insert_rows(spark: SparkSession, d: str) -> DataFrame:
    both = combine.align(*_pair(spark, d, "cents"), insert_rows=True)
    parts = [p.rows().select(F.lit(s).alias("side"), path(), "origin", "cents") for s, p in (("L", both.left), ("R", both.right))]
    return parts[0].unionByName(parts[1])


def _arithmetic(op: str, metric: str) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, d: str) -> DataFrame:
        out = combine.combine(*_pair(spark, d, metric), op)
        return out.rows().select(path(), "origin", F.col(metric).alias("value"))

    return run


query(f"{_SIDES} SELECT path, origin, coalesce(a, 0) - coalesce(b, 0) AS cents FROM j {_LEAF}", "diff_returnflags")(lambda s, d: _arithmetic("sub", "cents")(s, d).withColumnRenamed("value", "cents"))
query(f"{_SIDES} SELECT path, origin, coalesce(a, 0) + coalesce(b, 0) AS cents FROM j {_LEAF}", "add_returnflags")(lambda s, d: _arithmetic("add", "cents")(s, d).withColumnRenamed("value", "cents"))
query(f"{_SIDES} SELECT path, origin, sa * sb AS samples FROM j {_LEAF}", "mul_returnflags")(lambda s, d: _arithmetic("mul", "samples")(s, d).withColumnRenamed("value", "samples"))
query(f"{_SIDES} SELECT path, origin, CAST(round(a / b * 10000) AS BIGINT) AS ratio_bp FROM j {_LEAF}", "div_returnflags")(lambda s, d: _arithmetic("div", "cents")(s, d).select("path", "origin", F.round(F.col("value") * 10000).cast("long").alias("ratio_bp")))


@query(f"{_SIDES} SELECT path, origin, CAST(round((coalesce(a, 0) - coalesce(b, 0)) / b * 10000) AS BIGINT) AS relative_bp FROM j {_LEAF}")
def relative_difference(spark: SparkSession, d: str) -> DataFrame:
    out = combine.relative_difference(*_pair(spark, d, "cents"))
    return out.rows().select(path(), "origin", F.round(F.col("cents") * 10000).cast("long").alias("relative_bp"))


@query(f"WITH {UP}, s AS (SELECT path, array_to_string(list_sort(list(DISTINCT CASE flag WHEN 'A' THEN 0 WHEN 'N' THEN 1 ELSE 2 END)), ',') AS runs FROM up GROUP BY path) SELECT runs, count(*) AS nodes FROM s GROUP BY runs")
def align_many_counts(spark: SparkSession, d: str) -> DataFrame:
    """In which of three profiles the nodes of their union are."""
    union = combine.align_many([given.trade(spark, d, f"l_returnflag = '{x}'").select("cents") for x in "ANR"])
    return union.groupBy(F.concat_ws(",", F.transform("runs", lambda k: k.cast("string"))).alias("runs")).agg(F.count("*").alias("nodes"))


@query(f"WITH {FACT}, x AS (SELECT p, rank, thread, sum(cents) AS c FROM fact GROUP BY ALL) SELECT unnest(['flat', 'nested']) AS form, n, total FROM (SELECT count(*) AS n, CAST(sum(c) AS BIGINT) AS total FROM x)")
def flat_index(spark: SparkSession, d: str) -> DataFrame:
    """The same sums over flat key columns and over one nested key; bench.py --scaling times both."""
    parts = zip(("flat", "nested"), baselines.flat_and_nested_key(given.trade(spark, d).select("cents")), strict=True)
    rows = [x.agg(F.count("*").alias("n"), F.sum("cents").alias("total")).select(F.lit(n).alias("form"), "n", "total") for n, x in parts]
    return rows[0].unionByName(rows[1])


_IN_PLACE = {"add": "coalesce(sa, 0) + coalesce(sb, 0)", "sub": "coalesce(sa, 0) - coalesce(sb, 0)", "mul": "sa * sb", "div": "sa / sb * 10000"}


@query(f"{_SIDES} " + " UNION ALL ".join(f"SELECT '{op}' AS op, count(*) AS cells, count({cell}) AS filled, CAST(sum(CAST(round({cell}) AS BIGINT)) AS BIGINT) AS total, 0::BIGINT AS mismatches FROM j {{LEAF}}" for op, cell in _IN_PLACE.items()).replace("{LEAF}", "WHERE len(string_split(path, '/')) = 6"))
def inplace_equals_new(spark: SparkSession, d: str) -> DataFrame:
    """Each operation in place, seen through a second reference, against the new profile that its operator gives."""
    from calltrees.operators.inplace import LiveProfile

    out = None
    for op in _IN_PLACE:
        a, b = _pair(spark, d, "samples")
        new = {"add": lambda x, y: x + y, "sub": lambda x, y: x - y, "mul": lambda x, y: x * y, "div": lambda x, y: x / y}[op](a, b)
        live = LiveProfile(a)
        seen = live
        if op == "add":
            live += b
        elif op == "sub":
            live -= b
        elif op == "mul":
            live *= b
        else:
            live /= b
        value = F.col("s") * 10000 if op == "div" else F.col("s")
        other = seen.profile.measures.select("nid", "rank", "thread", F.col("samples").alias("s"), F.lit(1).alias("own"))
        both = new.measures.join(other, ["nid", "rank", "thread"], "full_outer")
        row = both.agg(F.count("own").alias("cells"), F.count("s").alias("filled"), F.sum(F.round(value).cast("long")).alias("total"), F.count_if(F.col("own").isNull() | ~F.col("samples").eqNullSafe(F.col("s"))).alias("mismatches"))
        row = row.select(F.lit(op).alias("op"), "cells", "filled", "total", "mismatches")
        out = row if out is None else out.unionByName(row)
    return out


_MEMBER = f"WITH {FACT}, a AS (SELECT p, rank, thread FROM fact WHERE flag = 'A' GROUP BY ALL), r AS (SELECT DISTINCT p FROM fact WHERE flag = 'R'), c AS (SELECT count(*) AS n, count(DISTINCT a.p) AS k FROM a), m AS (SELECT count(*) AS members FROM a WHERE p IN (SELECT p FROM r)) SELECT unnest(['row_sort', 'sorted_ids', 'node_once']) AS strategy, members, unnest([n, n, k]) AS probes FROM c, m"


@query(_MEMBER)
def membership_counts(spark: SparkSession, d: str) -> DataFrame:
    left, right = (given.trade(spark, d, w).select("cents") for w in (A, R))
    parts = [baselines.membership(left, right, s) for s in ("row_sort", "sorted_ids", "node_once")]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


# --- case study

_RUNS = f"WITH {FACT}, f AS (SELECT * FROM fact WHERE procs IS NOT NULL)"


def _runs(spark: SparkSession, d: str) -> CallProfile:
    return given.trade(spark, d, "procs is not null", runs=("library", "procs"))


def _shares(spark: SparkSession, d: str, level: int, where: Column | None = None) -> DataFrame:
    rows = _runs(spark, d).rows()
    rows = rows.where(where) if where is not None else rows
    return shares.share_by(rows.withColumn("at", F.get(F.col("trail"), level)), ["library", "procs"], "at", "cents")


def _share_sql(level: int, where: str = "true") -> str:
    return f"{_RUNS}, g AS (SELECT library, procs, p[{level + 1}] AS name, sum(cents) AS c FROM f WHERE {where} GROUP BY ALL), s AS (SELECT library, procs, name, CAST(c * 10000 // sum(c) OVER (PARTITION BY library, procs) AS BIGINT) AS bp FROM g)"


@query(f"{_RUNS} SELECT library, procs, count(DISTINCT p) AS leaves, count(*) AS samples, CAST(sum(cents) AS BIGINT) AS cents FROM f GROUP BY ALL")
def runs_overview(spark: SparkSession, d: str) -> DataFrame:
    return _runs(spark, d).measures.groupBy("library", "procs").agg(F.countDistinct("nid").alias("leaves"), F.sum("samples").alias("samples"), F.sum("cents").alias("cents"))


@query(f"WITH {UP}, nd AS (SELECT DISTINCT p, path FROM up) SELECT path FROM nd WHERE 'PROMO' IN (SELECT unnest(p)) OR EXISTS (SELECT 1 FROM nd x WHERE x.p[len(x.p)] = 'PROMO' AND x.p[1:len(nd.p)] = nd.p)")
def library_paths(spark: SparkSession, d: str) -> DataFrame:
    p = given.trade(spark, d)
    return _paths(p, shares.library_paths(p, {"name": "PROMO"}))


for _name, _level in (("share_priority_by_run", 3), ("share_type_by_run", 4)):
    query(_share_sql(_level) + " SELECT * FROM s", _name)(lambda s, d, k=_level: _shares(s, d, k))
query(_share_sql(4, "p[4] = '1-URGENT'") + " SELECT * FROM s", "share_type_in_urgent")(lambda s, d: _shares(s, d, 4, F.get(F.col("trail"), 3) == "1-URGENT"))
query(_share_sql(5) + " SELECT library, procs, CASE WHEN bp >= 400 THEN name ELSE 'remaining' END AS name, CAST(sum(bp) AS BIGINT) AS bp FROM s GROUP BY ALL", "share_brand_folded")(lambda s, d: shares.fold_small(_shares(s, d, 5), ["library", "procs"], 400))


@query(_share_sql(4) + " SELECT name, CAST(count(*) FILTER (bp >= 1000) AS BIGINT) AS runs_over, bool_and(bp >= 1000) AS always FROM s GROUP BY name")
def consistent_types(spark: SparkSession, d: str) -> DataFrame:
    return shares.consistent(_shares(spark, d, 4), 1000)


@query(_share_sql(4) + " SELECT name, procs, CAST(abs(coalesce(max(bp) FILTER (library = 'F'), 0) - coalesce(max(bp) FILTER (library = 'O'), 0)) AS BIGINT) AS gap_bp FROM s GROUP BY ALL")
def library_gap(spark: SparkSession, d: str) -> DataFrame:
    return shares.gap(_shares(spark, d, 4), "library", ("F", "O"), ["name", "procs"])


@query(f"WITH {FACT} SELECT p[4] AS root, p[5] AS callee, CAST(sum(cents) AS BIGINT) AS cents FROM fact GROUP BY ALL")
def callee_by_root(spark: SparkSession, d: str) -> DataFrame:
    return shares.callee_by_root(given.trade(spark, d), "priority", "type", "cents")


@query(f"{_RUNS}, a AS (SELECT library, procs, p[4] AS name, CAST(sum(cents) AS DOUBLE) AS c FROM f GROUP BY ALL), b AS (SELECT library, procs, p[5] AS name, CAST(sum(cents) AS DOUBLE) AS c FROM f GROUP BY ALL) SELECT a.name AS root, b.name AS callee, count(*) AS runs, CAST(round(corr(a.c, b.c) * 1000) AS BIGINT) AS correlation FROM a JOIN b USING (library, procs) GROUP BY ALL")
def callee_correlation(spark: SparkSession, d: str) -> DataFrame:
    """How the times of callees move with those of the functions above, over the runs."""
    rows = _runs(spark, d).rows().withColumns({"root": F.get(F.col("trail"), 3), "callee": F.get(F.col("trail"), 4)})
    out = shares.correlation(rows, ["library", "procs"], "root", "callee", "cents")
    return out.select("root", "callee", "runs", F.round(F.col("correlation") * 1000).cast("long").alias("correlation"))


_CHILD = f"WITH {FACT}, g AS (SELECT NAME AS name, sum(cents) AS c FROM fact GROUP BY 1) SELECT name, CAST(c * 10000 // sum(c) OVER () AS BIGINT) AS bp FROM g"
query(_CHILD.replace("NAME", "p[5]"), "share_of_children_direct")(lambda s, d: shares.share_of_children(given.trade(s, d), F.col("kind") == "priority", "cents"))
query(_CHILD.replace("NAME", "p[6]"), "share_of_children_below")(lambda s, d: shares.share_of_children(given.trade(s, d), F.col("kind") == "priority", "cents", "below"))


# --- views


@query(f"WITH {UP} SELECT path, CAST(sum(cents) AS BIGINT) AS cents FROM up WHERE p[3] = 'NATION_3' AND len(p) >= 3 GROUP BY path")
def selection_table(spark: SparkSession, d: str) -> DataFrame:
    p = _inclusive(spark, d)
    return views.selection_table(p, F.get(F.col("trail"), 2) == "NATION_3").select("path", "cents")


@query(f"WITH {UP}, n AS (SELECT count(DISTINCT path) AS chosen FROM up WHERE depth >= 2 AND p[3] = 'NATION_3') SELECT chosen, chosen AS found, 0::BIGINT AS missing, 0::BIGINT AS extra FROM n")
def selection_identity(spark: SparkSession, d: str) -> DataFrame:
    """A subtree of all levels, selected, made a pattern and matched again."""
    p = given.trade(spark, d)
    chosen = p.nodes.where(F.get(F.col("trail"), 2) == "NATION_3").select("nid")
    found = None
    for pattern in views.pattern_from_selection(p, chosen):
        ids = match_nodes(p, pattern)
        found = ids if found is None else found.unionByName(ids)
    found = found.distinct()
    counts = [x.agg(F.count("*").alias(n)) for n, x in (("chosen", chosen), ("found", found), ("missing", chosen.join(found, "nid", "left_anti")), ("extra", found.join(chosen, "nid", "left_anti")))]
    return counts[0].crossJoin(counts[1]).crossJoin(counts[2]).crossJoin(counts[3])  # one row each


@query(f"WITH {UP} SELECT path, repeat('  ', depth) || CAST(sum(cents) AS BIGINT) || ' ' || name AS text FROM up WHERE depth <= 3 GROUP BY path, depth, name")
def render_rows_depth3(spark: SparkSession, d: str) -> DataFrame:
    return views.render_rows(_inclusive(spark, d), "cents", 3).select("path", "text")


@query(f"{_SIDES} SELECT path, repeat('  ', len(string_split(path, '/')) - 1) || CASE origin WHEN 'L' THEN '<' WHEN 'R' THEN '>' ELSE '' END || (coalesce(a, 0) - coalesce(b, 0)) || ' ' || string_split(path, '/')[-1] AS text FROM j")
def render_diff_rows(spark: SparkSession, d: str) -> DataFrame:
    a, b = _pair(spark, d, "cents")
    return views.render_rows(a - b, "cents").select("path", "text")


@query(f"WITH {UP}, v AS (SELECT path, CAST(sum(cents) AS BIGINT) AS c FROM up WHERE depth BETWEEN 1 AND 2 GROUP BY path), e AS (SELECT min(c) AS lo, max(c) AS hi FROM v) SELECT path, CAST(least(5, floor((c - lo) * 5 / (hi - lo)) + 1) AS INTEGER) AS band FROM v, e")
def color_bands(spark: SparkSession, d: str) -> DataFrame:
    values = _inclusive(spark, d).per_node("cents").where("depth between 1 and 2")
    return views.band(values, "cents").select(path(), "band")


@query(f"WITH {UP}, c AS (SELECT (SELECT count(*) FROM (SELECT DISTINCT p, rank, thread FROM fact)) AS n_rows, (SELECT count(DISTINCT path) FROM up) AS n_nodes, (SELECT count(*) FROM (SELECT DISTINCT rank, thread FROM fact)) AS n_threads) SELECT * FROM c")
def size_profile(spark: SparkSession, d: str) -> DataFrame:
    return given.trade(spark, d).size()


@query(f"WITH {UP}, c AS (SELECT count(*) AS n FROM (SELECT DISTINCT p, rank, thread FROM fact)) SELECT n AS rows_before, n AS rows_after, 0::BIGINT AS differing FROM c")
def save_load_identity(spark: SparkSession, d: str) -> DataFrame:
    from calltrees.sources import store

    p = given.trade(spark, d)
    back = store.load(spark, store.save(p, store.scratch(spark, "saved")))
    a, b = (x.measures.select("nid", "rank", "thread", "cents") for x in (p, back))
    counts = [x.agg(F.count("*").alias(n)) for x, n in ((a, "rows_before"), (b, "rows_after"))]
    return counts[0].crossJoin(counts[1]).crossJoin(a.exceptAll(b).unionAll(b.exceptAll(a)).agg(F.count("*").alias("differing")))


# --- other trees


@query("WITH f AS (SELECT ['corpus', source, lang, CAST(doc_id AS VARCHAR)] AS p, n_chars FROM documents) SELECT array_to_string(p[1:d], '/') AS path, CAST(sum(n_chars) AS BIGINT) AS chars, count(*) AS n FROM f, (SELECT unnest([1, 2, 3, 4]) AS d) GROUP BY ALL")
def corpus_tree(spark: SparkSession, d: str) -> DataFrame:
    return metrics.inclusive_from_exclusive(given.corpus_tree(spark, d)).per_node().select(path(), "chars", "n")


@query("WITH s AS (SELECT list_concat(['dialogue'], list(role) OVER (PARTITION BY conv_id ORDER BY turn ROWS UNBOUNDED PRECEDING)) AS p, length(text) AS c FROM conversations) SELECT array_to_string(p, '/') AS path, CAST(sum(c) AS BIGINT) AS chars, count(*) AS n FROM s GROUP BY p UNION ALL SELECT 'dialogue', 0, 0")
def dialogue_tree(spark: SparkSession, d: str) -> DataFrame:
    return given.dialogue_tree(spark, d).per_node().select(path(), "chars", "n")


@query("WITH e AS (SELECT label, vec_id % 2 AS half, unnest(embedding) AS x, unnest(generate_series(0, len(embedding) - 1)) AS slot FROM embeddings), s AS (SELECT label, slot, CAST(sum(CASE WHEN half = 0 THEN CAST(round(CAST(x AS DOUBLE) * 1000000) AS BIGINT) ELSE 0 END) AS BIGINT) AS a, CAST(sum(CASE WHEN half = 1 THEN CAST(round(CAST(x AS DOUBLE) * 1000000) AS BIGINT) ELSE 0 END) AS BIGINT) AS b FROM e GROUP BY ALL) SELECT label, CAST(slot AS INTEGER) AS slot, a * b AS value FROM s")
def vector_slots_product(spark: SparkSession, d: str) -> DataFrame:
    rows = given.table(spark, d, "embeddings").select("label", (F.col("vec_id") % 2).alias("half"), F.posexplode("embedding").alias("slot", "x"))
    micro = F.round(F.col("x").cast("double") * 1_000_000).cast("long")
    halves = rows.groupBy("label", "slot").agg(*[F.sum(F.when(F.col("half") == h, micro).otherwise(0)).alias(n) for h, n in ((0, "a"), (1, "b"))])
    return halves.select("label", "slot", (F.col("a") * F.col("b")).alias("value"))


@query(None)
def markup_nodes(spark: SparkSession, d: str) -> DataFrame:
    from calltrees.sources.markup import read_markup

    p = read_markup(given.table(spark, d, "pages"), "page_id", "html")
    return p.per_node("n").select(path(), "n")


@query(None)
def udf_predicate(spark: SparkSession, d: str) -> DataFrame:
    @F.pandas_udf("boolean")
    def short(name: pd.Series) -> pd.Series:
        return name.str.len() < 7

    p = given.trade(spark, d)
    ids = match_nodes(p, PathPattern.from_list([lambda c: short(c("name")), "*"]))
    return _paths(p, ids).join(p.nodes.select(path(), "depth"), "path").groupBy("depth").agg(F.count("*").alias("n"))


@query(f"WITH {UP}, nd AS (SELECT p, path, depth, CAST(sum(cents) AS BIGINT) AS total FROM up GROUP BY ALL), kept AS (SELECT *, list_concat(p[1:1], p[3:]) AS q FROM nd WHERE depth <> 1 AND p[3] = 'NATION_3') SELECT array_to_string(p[3:], '/') AS path, total AS cents FROM kept WHERE len(p) >= 3")
def flagship(spark: SparkSession, d: str) -> DataFrame:
    """The nodes on paths through one nation, contracted to a tree of their own, with subtree sums."""
    p = given.trade(spark, d).select("cents")
    out = prune.prune(p, PathPattern.from_list([{"name": "NATION_3"}, "*"]), refresh_inclusive=True)
    return out.per_node("cents").select(path(), "cents")


@query(f"{_SIDES} SELECT path, coalesce(a, 0) - coalesce(b, 0) AS cents FROM j {_LEAF}")
def diff_workflow(spark: SparkSession, d: str) -> DataFrame:
    """Two profiles are saved, read again, and subtracted."""
    from calltrees.sources import store

    sides = []
    for p in _pair(spark, d, "cents"):
        sides.append(store.load(spark, store.save(p, store.scratch(spark, "workflow"))))
    return (sides[0] - sides[1]).rows().select(path(), "cents")


@query(f"WITH {FACT}, x AS (SELECT array_to_string(p, '/') AS path, rank, thread, CAST(sum(cents) AS BIGINT) AS cents FROM fact GROUP BY ALL) SELECT path, CAST(sum(cents) * 2 AS BIGINT) AS doubled, CAST(sum(cents) AS BIGINT) AS same FROM x GROUP BY path")
def scaled_columns(spark: SparkSession, d: str) -> DataFrame:
    p = given.trade(spark, d).select("cents")
    p = p.with_metric("same", F.col("cents"))
    p = replace(combine.scale(p.drop("same"), 2), measures=p.measures.withColumn("cents", F.col("cents") * 2))
    return p.rows().groupBy(path()).agg(F.sum("cents").alias("doubled"), F.sum("same").alias("same"))
