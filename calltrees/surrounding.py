"""The relational operators around the methods, on the same profiles: name -> (query, SQL or None)."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from calltrees.functions.frames import path_text, prefixes
from calltrees.model import number_preorder
from calltrees.operators import metrics
from calltrees.plans import given
from calltrees.plans.given import FACT, SESSION, UP
from calltrees.workloads import path, query

_LEAVES = f"WITH {FACT}, x AS (SELECT p, array_to_string(p, '/') AS path, CAST(sum(cents) AS BIGINT) AS cents, count(*) AS samples FROM fact GROUP BY p)"


def _leaves(spark: SparkSession, d: str) -> DataFrame:
    p = metrics.reduced(given.trade(spark, d).select("cents", "samples"))
    return p.rows().select("nid", "trail", path(), "name", "cents", "samples")


def _totals(spark: SparkSession, d: str, depth: int) -> DataFrame:
    p = metrics.inclusive_from_exclusive(metrics.reduced(given.trade(spark, d).select("cents")))
    return p.rows().where(F.col("depth") <= depth).select("nid", "parent", "depth", "trail", "lineage", "ordinal", path(), "name", "cents")


_TOTALS = f"WITH {UP}, t AS (SELECT p, path, depth, name, CAST(sum(cents) AS BIGINT) AS cents FROM up GROUP BY ALL)"
_EVENTS = "WITH e AS (SELECT *, CAST(round(value * 100) AS BIGINT) AS cents FROM events)"


@query(f"{_LEAVES} SELECT path, cents FROM x WHERE cents > 20000000")
def filter_threshold(spark: SparkSession, d: str) -> DataFrame:
    return _leaves(spark, d).where("cents > 20000000").select("path", "cents")


@query(f"{_LEAVES} SELECT path, samples FROM x WHERE p[6] LIKE 'Brand#1%' AND regexp_matches(p[5], '^(PROMO|SMALL)$')")
def filter_name_like(spark: SparkSession, d: str) -> DataFrame:
    return _leaves(spark, d).where(F.col("name").like("Brand#1%") & F.get(F.col("trail"), F.lit(4)).rlike("^(PROMO|SMALL)$")).select("path", "samples")


@query("SELECT l_returnflag, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM lineitem WHERE l_quantity < 10 GROUP BY ALL")
def scan_measures(spark: SparkSession, d: str) -> DataFrame:
    return given.table(spark, d, "lineitem").where("l_quantity < 10").groupBy("l_returnflag").agg(F.sum(given.cents_of("l_extendedprice")).alias("cents"))


@query("SELECT n_name, r_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL")
def join_inner_levels(spark: SparkSession, d: str) -> DataFrame:
    t = lambda n: given.table(spark, d, n)
    joined = t("customer").join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.groupBy("n_name", "r_name").agg(F.count("*").alias("customers"))


@query("SELECT doc_id, n_chars FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
def semi_labelled_docs(spark: SparkSession, d: str) -> DataFrame:
    return given.table(spark, d, "documents").join(given.table(spark, d, "labels"), "doc_id", "left_semi").select("doc_id", "n_chars")


@query(f"WITH {UP} SELECT DISTINCT path FROM up a WHERE flag = 'A' AND path NOT IN (SELECT path FROM up WHERE flag = 'R')")
def anti_absent_nodes(spark: SparkSession, d: str) -> DataFrame:
    a, r = (given.trade(spark, d, f"l_returnflag = '{x}'").nodes for x in "AR")
    return a.join(r.select("nid"), "nid", "left_anti").select(path())


@query(f"{_TOTALS} SELECT b.path AS root, count(*) AS below FROM t a JOIN t b ON a.p[1:len(b.p)] = b.p WHERE b.depth = 2 GROUP BY b.path")
def range_join_subtree(spark: SparkSession, d: str) -> DataFrame:
    """Nodes between the first and last number of a subtree; numbers are binned so that the join has an equal key."""
    nodes = number_preorder(given.trade(spark, d).nodes)
    width = 256
    roots = nodes.where("depth = 2").select(path().alias("root"), F.col("pre").alias("lo"), F.col("last").alias("hi"))
    bins = roots.withColumn("bin", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor(F.col("hi") / width))))
    inner = nodes.select("pre", F.floor(F.col("pre") / width).alias("bin"))
    return inner.join(bins, "bin").where("pre between lo and hi").groupBy("root").agg(F.count("*").alias("below"))


@query(f"{_TOTALS} SELECT a.path AS cooler, b.path AS hotter FROM t a JOIN t b ON a.cents < b.cents WHERE a.depth = 1 AND b.depth = 1")
def theta_join_hotter(spark: SparkSession, d: str) -> DataFrame:
    t = _totals(spark, d, 1).where("depth = 1")
    a, b = t.select(F.col("path").alias("cooler"), F.col("cents").alias("x")), t.select(F.col("path").alias("hotter"), F.col("cents").alias("y"))
    return a.join(b, F.col("x") < F.col("y")).select("cooler", "hotter")


@query("WITH p AS (SELECT event_id, user_id, ts FROM events WHERE event_type = 'purchase') SELECT p.event_id, max_by(e.event_id, struct_pack(a := e.ts, b := e.event_id)) AS last_error FROM p LEFT JOIN events e ON e.user_id = p.user_id AND e.event_type = 'error' AND e.ts < p.ts GROUP BY p.event_id")
def asof_last_error(spark: SparkSession, d: str) -> DataFrame:
    """One pass over each user's events in order instead of a join of pairs; events of the same instant don't see each other, and of two last errors the larger id counts."""
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    by = Window.partitionBy("user_id").orderBy(micros).rangeBetween(Window.unboundedPreceding, -1)
    last = F.max(F.when(F.col("event_type") == "error", F.struct("ts", "event_id"))).over(by)["event_id"]
    return given.table(spark, d, "events").select("event_id", "event_type", last.alias("last_error")).where("event_type = 'purchase'").select("event_id", "last_error")


@query("SELECT c.event_id AS click, p.event_id AS purchase FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts BETWEEN c.ts AND c.ts + INTERVAL 6 HOUR")
def interval_join_click_purchase(spark: SparkSession, d: str) -> DataFrame:
    """Time is cut into bins as wide as the interval, so a click meets the purchases of two bins, not all of its user's."""
    e = given.table(spark, d, "events").withColumn("bin", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / F.lit(6 * 3600 * 1_000_000)))
    c = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), F.col("ts").alias("t0"), F.explode(F.array("bin", F.col("bin") + 1)).alias("bin"))
    p = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase"), F.col("ts").alias("t1"), "bin")
    return c.join(p, ["user_id", "bin"]).where("t1 between t0 and t0 + interval 6 hours").select("click", "purchase")


@query(f"{_LEAVES} SELECT p[5] AS kind, count(*) AS n, CAST(min(cents) AS BIGINT) AS low, CAST(max(cents) AS BIGINT) AS high, CAST(round(avg(cents)) AS BIGINT) AS mean, count(*) FILTER (samples > 1) AS repeated, max_by(path, struct_pack(c := cents, q := path)) AS hottest FROM x GROUP BY p[5]")
def agg_node_stats(spark: SparkSession, d: str) -> DataFrame:
    x = _leaves(spark, d)
    return x.groupBy(F.get(F.col("trail"), F.lit(4)).alias("kind")).agg(
        F.count("*").alias("n"), F.min("cents").alias("low"), F.max("cents").alias("high"), F.round(F.avg("cents")).cast("long").alias("mean"), F.count_if(F.col("samples") > 1).alias("repeated"), F.max_by("path", F.struct("cents", "path")).alias("hottest"),
    )


@query(f"WITH {FACT} SELECT array_to_string(p, '/') AS path, count(DISTINCT rank) AS ranks, count(DISTINCT thread) AS threads FROM fact GROUP BY p")
def agg_distinct_ranks(spark: SparkSession, d: str) -> DataFrame:
    return given.trade(spark, d).rows().groupBy(path()).agg(F.countDistinct("rank").alias("ranks"), F.countDistinct("thread").alias("threads"))


@query(f"WITH {FACT} SELECT p[3] AS nation, CAST(sum(cents) AS BIGINT) AS cents FROM fact GROUP BY p[3] HAVING sum(cents) * 25 > (SELECT sum(cents) FROM fact)")
def hot_nodes_having(spark: SparkSession, d: str) -> DataFrame:
    g = _leaves(spark, d).groupBy(F.get(F.col("trail"), F.lit(2)).alias("nation")).agg(F.sum("cents").alias("cents"))
    return g.crossJoin(F.broadcast(g.agg(F.sum("cents").alias("total")))).where("cents * 25 > total").drop("total")


@query(f"{_TOTALS} SELECT p[2] AS region, p[3] AS nation, p[4] AS priority, cents FROM t WHERE depth <= 3")
def rollup_levels(spark: SparkSession, d: str) -> DataFrame:
    """A rollup over the level columns gives the subtree sums of the tree."""
    f = given.trade_facts(spark, d).select(F.col("r_name").alias("region"), F.col("n_name").alias("nation"), F.col("o_orderpriority").alias("priority"), given.cents_of("l_extendedprice").alias("cents"))
    return f.rollup("region", "nation", "priority").agg(F.sum("cents").alias("cents"))


@query(f"WITH {FACT} SELECT p[2] AS region, flag, CAST(sum(cents) AS BIGINT) AS cents, CAST(grouping_id(p[2], flag) AS BIGINT) AS g FROM fact GROUP BY CUBE (p[2], flag)")
def cube_region_flag(spark: SparkSession, d: str) -> DataFrame:
    f = given.trade_facts(spark, d).select(F.col("r_name").alias("region"), F.col("l_returnflag").alias("flag"), given.cents_of("l_extendedprice").alias("cents"))
    return f.cube("region", "flag").agg(F.sum("cents").alias("cents"), F.grouping_id().cast("long").alias("g"))


@query(f"WITH {FACT} SELECT p[2] AS region, p[5] AS kind, CAST(sum(cents) AS BIGINT) AS cents FROM fact GROUP BY GROUPING SETS ((p[2]), (p[5]), ())")
def gsets_levels(spark: SparkSession, d: str) -> DataFrame:
    f = given.trade_facts(spark, d).select(F.col("r_name").alias("region"), F.col("p_type").alias("kind"), given.cents_of("l_extendedprice").alias("cents"))
    return f.groupingSets([["region"], ["kind"], []], "region", "kind").agg(F.sum("cents").alias("cents"))


@query(f"WITH {FACT} SELECT p[5] AS kind, CAST(sum(cents) FILTER (library = 'F') AS BIGINT) AS F, CAST(sum(cents) FILTER (library = 'O') AS BIGINT) AS O FROM fact GROUP BY p[5]")
def pivot_library(spark: SparkSession, d: str) -> DataFrame:
    f = given.trade_facts(spark, d)
    return f.groupBy(F.col("p_type").alias("kind")).pivot("library", ["F", "O"]).agg(F.sum(given.cents_of("l_extendedprice")))


@query(f"{_LEAVES} SELECT path, 'cents' AS metric, cents AS value FROM x UNION ALL SELECT path, 'samples', samples FROM x")
def unpivot_metrics(spark: SparkSession, d: str) -> DataFrame:
    return _leaves(spark, d).unpivot("path", ["cents", "samples"], "metric", "value")


@query(f"{_TOTALS} SELECT path, row_number() OVER w AS r, rank() OVER v AS k, dense_rank() OVER v AS dr, ntile(3) OVER w AS third, CAST(cents * 10000 // sum(cents) OVER (PARTITION BY p[1:depth]) AS BIGINT) AS bp FROM t WHERE depth BETWEEN 1 AND 3 WINDOW w AS (PARTITION BY p[1:depth] ORDER BY cents DESC, path), v AS (PARTITION BY p[1:depth] ORDER BY cents DESC)")
def rank_siblings(spark: SparkSession, d: str) -> DataFrame:
    t = _totals(spark, d, 3).where("depth >= 1")
    w, v = Window.partitionBy("parent").orderBy(F.desc("cents"), "path"), Window.partitionBy("parent").orderBy(F.desc("cents"))
    t = t.withColumn("total", F.sum("cents").over(Window.partitionBy("parent")))
    return t.select("path", F.row_number().over(w).cast("long").alias("r"), F.rank().over(v).cast("long").alias("k"), F.dense_rank().over(v).cast("long").alias("dr"), F.ntile(3).over(w).cast("long").alias("third"), F.expr("(cents * 10000) div total").alias("bp"))


@query(f"{_TOTALS} SELECT path, CAST(row_number() OVER (ORDER BY p) - 1 AS BIGINT) AS pre, CAST(row_number() OVER (ORDER BY p) - 1 + (SELECT count(*) FROM t b WHERE b.p[1:len(t.p)] = t.p) - 1 AS BIGINT) AS last FROM t")
def running_preorder(spark: SparkSession, d: str) -> DataFrame:
    return number_preorder(given.trade(spark, d).nodes).select(path(), "pre", "last")


@query(f"{_EVENTS} SELECT event_id, lag(event_type) OVER w AS before, lead(event_type, 2) OVER w AS after2, first_value(event_type) OVER w AS opening, sum(cents) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)::BIGINT AS last3 FROM e WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def lag_events(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = given.table(spark, d, "events").withColumn("cents", given.cents_of("value"))
    return e.select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_type", 2).over(w).alias("after2"), F.first("event_type").over(w).alias("opening"), F.sum("cents").over(w.rowsBetween(-2, 0)).alias("last3"))


@query(f"{_EVENTS} SELECT event_id, CAST(sum(cents) OVER (PARTITION BY user_id ORDER BY epoch(ts) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS BIGINT) AS day_cents FROM e")
def range_frame_sum(spark: SparkSession, d: str) -> DataFrame:
    e = given.table(spark, d, "events").withColumns({"cents": given.cents_of("value"), "at": F.unix_micros(F.col("ts").cast("timestamp")) / 1e6})
    w = Window.partitionBy("user_id").orderBy("at").rangeBetween(-86400, 0)
    return e.select("event_id", F.sum("cents").over(w).alias("day_cents"))


@query(f"{_LEAVES} SELECT path, cents FROM x ORDER BY cents DESC, path LIMIT 10")
def top10_nodes(spark: SparkSession, d: str) -> DataFrame:
    return _leaves(spark, d).orderBy(F.desc("cents"), "path").limit(10).select("path", "cents")


@query(f"{_TOTALS}, r AS (SELECT *, row_number() OVER (PARTITION BY p[1:depth] ORDER BY cents DESC, path) AS k FROM t WHERE depth = 2) SELECT path, cents, k FROM r WHERE k <= 3")
def top3_children(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("parent").orderBy(F.desc("cents"), "path")
    return _totals(spark, d, 2).where("depth = 2").withColumn("k", F.row_number().over(w).cast("long")).where("k <= 3").select("path", "cents", "k")


_SETS = f"WITH {UP}, a AS (SELECT DISTINCT path FROM up WHERE flag = 'A'), r AS (SELECT DISTINCT path FROM up WHERE flag = 'R')"


def _two(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    return tuple(given.trade(spark, d, f"l_returnflag = '{x}'").nodes.select(path()) for x in "AR")


for _name, _op, _sql in (("nodes_union", lambda a, r: a.union(r).distinct(), "UNION"), ("nodes_intersect", lambda a, r: a.intersect(r), "INTERSECT"), ("nodes_except", lambda a, r: a.subtract(r), "EXCEPT")):
    query(f"{_SETS} SELECT path FROM a {_sql} SELECT path FROM r", _name)(lambda s, d, op=_op: op(*_two(s, d)))


@query(f"WITH {FACT} SELECT p[5] AS kind FROM fact WHERE flag = 'A' EXCEPT ALL SELECT p[5] FROM fact WHERE flag = 'R'")
def nodes_exceptall(spark: SparkSession, d: str) -> DataFrame:
    f = given.trade_facts(spark, d)
    a, r = (f.where(f"l_returnflag = '{x}'").select(F.col("p_type").alias("kind")) for x in "AR")
    return a.exceptAll(r)


@query(f"{_TOTALS} SELECT path, upper(name) AS up, length(path) AS n, md5(path) AS digest, lpad(CAST(depth AS VARCHAR), 3, '0') AS padded, string_split(path, '/')[-1] AS tail, regexp_extract(path, '([0-9]+)$', 1) AS number FROM t")
def string_path_functions(spark: SparkSession, d: str) -> DataFrame:
    n = given.trade(spark, d).nodes.select(path(), "name", "depth")
    return n.select("path", F.upper("name").alias("up"), F.length("path").cast("long").alias("n"), F.md5("path").alias("digest"), F.lpad(F.col("depth").cast("string"), 3, "0").alias("padded"), F.substring_index("path", "/", -1).alias("tail"), F.regexp_extract("path", "([0-9]+)$", 1).alias("number"))


@query(f"{_EVENTS} SELECT CAST(date_trunc('day', ts) AS DATE) AS day, year(ts) AS y, count(*) AS n, CAST(sum(cents) AS BIGINT) AS cents FROM e GROUP BY ALL")
def date_buckets(spark: SparkSession, d: str) -> DataFrame:
    e = given.table(spark, d, "events").withColumn("cents", given.cents_of("value"))
    return e.groupBy(F.to_date("ts").alias("day"), F.year("ts").cast("long").alias("y")).agg(F.count("*").alias("n"), F.sum("cents").alias("cents"))


@query(f"{_LEAVES} SELECT path, cents % 7 AS rest, cents // 1000 AS thousands, CAST(floor(log10(cents)) AS BIGINT) AS magnitude, cents // nullif(samples - 1, 0) AS per_repeat FROM x")
def math_scalars(spark: SparkSession, d: str) -> DataFrame:
    per = F.expr("if(samples = 1, null, cents div (samples - 1))")
    return _leaves(spark, d).select("path", F.pmod("cents", F.lit(7)).cast("long").alias("rest"), F.expr("cents div 1000").alias("thousands"), F.floor(F.log10("cents")).alias("magnitude"), per.alias("per_repeat"))


@query(f"{_LEAVES} SELECT path, array_to_string(unnest(list_transform(generate_series(1, 6), lambda k: p[1:k])), '/') AS prefix FROM x")
def array_prefixes(spark: SparkSession, d: str) -> DataFrame:
    return _leaves(spark, d).select("path", F.explode(prefixes(F.col("trail"))).alias("prefix")).withColumn("prefix", path_text(F.col("prefix")))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, CAST(json_extract_string(props, '$.k') AS BIGINT) % 3 AS thread FROM events")
def json_props(spark: SparkSession, d: str) -> DataFrame:
    e = given.table(spark, d, "events").select("event_id", F.from_json("props", "k long").alias("j"))
    return e.select("event_id", F.col("j.k").alias("k"), F.pmod("j.k", F.lit(3)).alias("thread"))


@query(f"{_TOTALS} SELECT path, depth, ['trade','region','nation','priority','type','brand'][depth + 1] AS kind, name FROM t")
def map_frame_keys(spark: SparkSession, d: str) -> DataFrame:
    from calltrees.functions.frames import frame_of

    n = given.trade(spark, d).nodes.withColumn("frame", frame_of(["kind", "name", "module"]))
    return n.where(F.size(F.map_keys("frame")) == 2).select(path(), "depth", F.col("frame")["kind"].alias("kind"), F.col("frame")["name"].alias("name"))


@query(f"WITH {SESSION} SELECT up.path AS parent, count(*) AS children FROM tn JOIN tn up ON tn.up = up.p GROUP BY up.path")
def session_fanout(spark: SparkSession, d: str) -> DataFrame:
    n = given.session_tree(spark, d).nodes
    up = n.select(F.col("nid").alias("parent"), path().alias("up"))
    return n.join(up, "parent").groupBy(F.col("up").alias("parent")).agg(F.count("*").alias("children"))


@query(None)
def udaf_imbalance(spark: SparkSession, d: str) -> DataFrame:
    """A grouped aggregate in pandas: the greatest over the mean of a level's rows."""

    @F.pandas_udf("double")
    def imbalance(x: pd.Series) -> float:
        return float(x.max() / x.mean())

    return given.trade(spark, d).rows().groupBy("depth").agg(imbalance("cents").alias("imbalance"))


@query(f"{_LEAVES} SELECT path, unnest(p) AS part FROM x")
def udtf_prefixes(spark: SparkSession, d: str) -> DataFrame:
    """A table function over paths: a row for each part."""

    @F.udtf(returnType="part string")
    class Parts:
        def eval(self, path: str):
            for part in path.split("/"):
                yield (part,)

    return _leaves(spark, d).lateralJoin(Parts(F.col("path").outer())).select("path", "part")


@query(None)
def approximate_counts(spark: SparkSession, d: str) -> DataFrame:
    return given.trade(spark, d).measures.agg(F.approx_count_distinct("nid").alias("nodes"), F.percentile_approx("cents", 0.5).alias("median"))
