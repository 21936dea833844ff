"""Hand fixtures: grouping, exclusive shares, patterns, contraction, two profiles, cycles, rows and nulls, selections, files."""

import json
import random

import pytest
from pyspark.sql import functions as F

from calltrees.operators import baselines, combine, metrics, prune, regroup, shares, views
from calltrees.plans.matching import enumerate_matches, match_nodes
from calltrees.plans.pattern import PathPattern, attr_test, both, either, negated, parse_pattern
from calltrees.sources import files, store
from calltrees.sources.literal import read_literal, resolve_tree


def node(name, time=None, kids=(), **more):
    return {"name": name, "metrics": {} if time is None else {"time": time}, "children": list(kids)} | more


def solvers():
    return [node("main", 5, [node("solvers", 70, [node("mgrid", 40, [node("smooth", 90)]), node("pcg", 70, [node("dot", 10)])]), node("io", 3)])]


@pytest.fixture(scope="module")
def f3(spark):
    p = read_literal(spark, solvers(), ["time"])
    p.nodes.cache(), p.measures.cache()
    return p


def names(p, ids):
    return sorted(r.name for r in p.nodes.join(ids, "nid", "left_semi").select("name").collect())


@pytest.mark.parametrize(
    ("pattern", "kept"),
    [
        ([{"name": "solvers"}, {"time": "< 50"}, "*"], ["mgrid", "smooth", "solvers"]),
        ([{"name": "solvers"}, "+"], ["dot", "mgrid", "pcg", "smooth", "solvers"]),
        ([2, {"name": "dot"}], ["dot", "pcg", "solvers"]),
        ([{"time": "< 50"}, {"time": "< 50"}], ["io", "main"]),
        (["*", {"name": "dot"}], ["dot", "main", "pcg", "solvers"]),
        ([{"name": "solvers"}, "?", {"name": "dot"}], ["dot", "pcg", "solvers"]),
        (["*"], ["dot", "io", "main", "mgrid", "pcg", "smooth", "solvers"]),
        ([{"name": "solvers"}, {"time": "> 1000"}], []),
    ],
)
def test_patterns(f3, pattern, kept):
    pattern = PathPattern.from_list(pattern)
    assert names(f3, match_nodes(f3, pattern)) == kept
    assert names(f3, match_nodes(f3, pattern, "automaton")) == kept
    assert names(f3, match_nodes(f3, pattern, "enumerate")) == kept


def test_pattern_forms_agree(f3):
    forms = [
        PathPattern.from_list([{"name": "solvers"}, {"time": "< 50"}, "*"]),
        PathPattern.start(".", lambda c: c("name") == "solvers").then(".", lambda c: c("time") < 50).then("*"),
        parse_pattern("name='solvers' -> time<50 -> [*]"),
    ]
    assert {tuple(names(f3, match_nodes(f3, x))) for x in forms} == {("mgrid", "smooth", "solvers")}
    either_test = either({"name": "io"}, both({"name": "dot"}, negated(attr_test("time", "> 50"))))
    assert names(f3, match_nodes(f3, PathPattern.start(".", either_test))) == ["dot", "io"]
    assert names(f3, match_nodes(f3, PathPattern.from_list(["*", {"name": "pcg"}]), anchored="root")) == ["main", "pcg", "solvers"]
    assert names(f3, match_nodes(f3, PathPattern.from_list([{"name": "pcg"}, "*"]), anchored="leaf")) == ["dot", "pcg"]


def test_bad_patterns():
    for bad in ([], [(0, {"a": 1})], [62]):
        with pytest.raises(ValueError):
            PathPattern.from_list(bad).layout()
    with pytest.raises(ValueError):
        parse_pattern("name='x' -> ")


def test_automaton_equals_enumeration_on_random_trees():
    """The bit formulas, in plain Python, against all paths."""
    r = random.Random(4)
    for _ in range(400):
        n = r.randint(1, 9)
        parents = {i: (r.randrange(i) if i and r.random() < 0.85 else None) for i in range(n)}
        steps = [r.choice([".", "?", "*", "+", 2, (1, 3), (0, 2)]) for _ in range(r.randint(1, 4))]
        pattern = PathPattern.from_list([(q, {"x": k}) for k, q in enumerate(steps)])
        layout = pattern.layout()
        by_step = {i: r.randrange(1 << len(steps)) for i in range(n)}
        masks = {i: sum(1 << q for q, k in enumerate(layout.slots) if by_step[i] >> k & 1) for i in range(n)}
        want = {x for path in enumerate_matches(masks, parents, pattern) for x in path}
        start, got = layout.closed(1), set()
        for leaf in range(n):
            line = []
            at = leaf
            while at is not None:
                line.append(at)
                at = parents[at]
            line.reverse()
            states, taken, after = start, [], 0
            for x in line:
                c = states & masks[x]
                taken.append(c)
                after = layout.closed((c & layout.loop) | ((c & ~layout.loop) << 1))
                states = start | after
            if after & layout.accept:
                need = layout.accept
                for x, c in zip(reversed(line), reversed(taken), strict=True):
                    for _ in range(layout.longest):
                        need |= (need >> 1) & layout.optional
                    need = c & ((need & layout.loop) | ((need >> 1) & ~layout.loop))
                    if need:
                        got.add(x)
        assert got == want


def test_contraction(spark, f3):
    def parents(p):
        rows = p.nodes.select("nid", "parent", "name").collect()
        by = {r.nid: r.name for r in rows}
        return sorted((r.name, by.get(r.parent, "")) for r in rows)

    kept = f3.nodes.where(~F.col("name").isin("solvers", "mgrid")).select("nid")
    assert parents(prune.prune(f3, kept)) == [("dot", "pcg"), ("io", "main"), ("main", ""), ("pcg", "main"), ("smooth", "main")]
    kept = f3.nodes.where(~F.col("name").isin("main", "solvers")).select("nid")
    assert parents(prune.prune(f3, kept)) == [("dot", "pcg"), ("io", ""), ("mgrid", ""), ("pcg", ""), ("smooth", "mgrid")]
    twins = read_literal(spark, [node("r", 1, [node("x", 1, [node("k", 2)]), node("y", 1, [node("k", 3)])])], ["time"])
    out = prune.prune(twins, twins.nodes.where(~F.col("name").isin("x", "y")).select("nid"))
    assert sorted(r.ordinal for r in out.nodes.where("name = 'k'").collect()) == [0, 1]
    assert out.measures.agg(F.sum("time")).first()[0] == 6.0
    # a filter on the contracted tree is not the same filter on the old one
    p = read_literal(spark, [node("r", 1, [node("x", 1, [node("k", 2)])])], ["time"])
    out = prune.prune(p, p.nodes.where("name <> 'x'").select("nid"))
    pattern = PathPattern.from_list([{"name": "r"}, {"name": "k"}])
    assert names(out, match_nodes(out, pattern)) == ["k", "r"] and names(p, match_nodes(p, pattern)) == []


def test_grouping_to_modules(spark):
    tree = [node("foo", 0, [node("bar", 5, [node("baz", 5, module="libpthread"), node("grault", 1, module="libpthread")], module="libpsm"), node("qux", 10, [node("quux", 1, module="libpsm")], module="libstdc++")], module="libmpi")]
    values = {"foo": 130.0, "bar": 20.0, "baz": 5.0, "grault": 8.0, "qux": 55.0, "quux": 1.0}
    p = read_literal(spark, tree, ["time"])
    p = p.__class__(p.nodes, p.measures.join(p.nodes.select("nid", "name"), "nid").withColumn("whole", F.element_at(F.create_map(*[F.lit(x) for kv in values.items() for x in kv]), F.col("name"))).drop("name"), p.meta.__class__(metrics=("time", "whole")))
    got = {r["name"]: (r.whole, r.time, r.nid) for r in regroup.supernodes(p, "module").collect()}
    assert got == {"libmpi": (130.0, 0.0, 0), "libpsm": (21.0, 6.0, 1), "libpthread": (13.0, 6.0, 2), "libstdc++": (55.0, 10.0, 3)}
    edges = sorted(tuple(r) for r in regroup.regroup_edges(p, "module").collect())
    assert edges == [("libmpi", "libpsm"), ("libmpi", "libstdc++"), ("libpsm", "libpthread"), ("libstdc++", "libpsm")]


def two_threads(spark):
    both = lambda name, a, b, kids=(): {"name": name, "metrics": [{"thread": 0, "time": a}, {"thread": 1, "time": b}], "children": list(kids)}
    return read_literal(spark, [both("root", 100, 80, [both("a", 60, 50, [both("a1", 25, 20), both("a2", 15, 10)]), both("b", 30, 20)])], ["time"])


def test_exclusive_forms_agree(spark):
    raw = two_threads(spark)
    p = raw.__class__(raw.nodes, raw.measures, raw.meta.__class__(inclusive=("time",)))
    want = {("a", 0): 20.0, ("a", 1): 20.0, ("a1", 0): 25.0, ("a1", 1): 20.0, ("a2", 0): 15.0, ("a2", 1): 10.0, ("b", 0): 30.0, ("b", 1): 20.0, ("root", 0): 10.0, ("root", 1): 10.0}
    for strategy in ("signed", "join", "strided", "scan_per_node"):
        out = metrics.exclusive_from_inclusive(p, strategy)
        assert {(r.name, r.thread): r.time for r in out.rows().collect()} == want, strategy
        back = metrics.inclusive_from_exclusive(out)
        assert sorted(map(tuple, back.measures.select("nid", "rank", "thread", "time").collect())) == sorted(map(tuple, p.measures.select("nid", "rank", "thread", "time").collect()))


def test_row_without_its_parents_row_makes_none(spark):
    p = read_literal(spark, [node("r", None, [node("k", 4)])], ["time"])
    p = p.__class__(p.nodes, p.measures, p.meta.__class__(inclusive=("time",)))
    assert [(r.name, r.time) for r in metrics.exclusive_from_inclusive(p).rows().collect()] == [("k", 4.0)]


@pytest.fixture(scope="module")
def f5(spark):
    left = read_literal(spark, [node("r", 0, [node("p", 4, [node("s", 6)]), node("only_l", 2)])], ["time"])
    right = read_literal(spark, [node("r", 0, [node("p", 1, [node("s", 2), node("new", 3)]), node("q", 5, [node("new", 7)])])], ["time"])
    return left, right


@pytest.mark.parametrize(
    ("op", "want"),
    [
        ("sub", [0, 3, 4, 2, -3, -5, -7]),
        ("add", [0, 5, 8, 2, 3, 5, 7]),
        ("mul", [0, 4, 12, None, None, None, None]),
        ("div", [None, 4, 3, None, None, None, None]),
    ],
)
def test_two_profiles(f5, op, want):
    paths = ["r", "r/p", "r/p/s", "r/only_l", "r/p/new", "r/q", "r/q/new"]
    out = combine.combine(*f5, op)
    got = {r.path: r.time for r in out.rows().select(F.concat_ws("/", "trail").alias("path"), "time").collect()}
    assert [got[p] for p in paths] == want
    origin = {r.path: r.origin for r in out.nodes.select(F.concat_ws("/", "trail").alias("path"), "origin").collect()}
    assert [origin[p] for p in paths] == [None, None, None, "L", "R", "R", "R"]


def test_alignment_invariants(f5):
    left, right = f5
    same = combine.align(left, left, check=True)
    assert same.nodes.where("origin is not null").isEmpty()
    both = combine.align(left, right, insert_rows=True)
    assert both.left.measures.count() == both.right.measures.count() == 7
    assert baselines.naive_align(left, right) == {r.nid: r.origin for r in both.nodes.select("nid", "origin").collect()}
    assert (left - left).measures.where("time <> 0").isEmpty()
    counts = {s: tuple(baselines.membership(left, right, s).first())[1:] for s in baselines.STRATEGIES}
    assert counts == {"row_sort": (3, 4), "sorted_ids": (3, 4), "node_once": (3, 4)}
    # grouping first is right for sums only
    a = (left * right).measures.agg(F.sum("time")).first()[0]
    assert a == 16.0 != left.measures.agg(F.sum("time")).first()[0] * right.measures.agg(F.sum("time")).first()[0]


def test_cycles(spark):
    from calltrees.functions.frames import node_id

    p = read_literal(spark, [node(x, 1) for x in "abcd"], ["time"])
    links = spark.createDataFrame([("a", "b"), ("b", "c"), ("c", "b"), ("c", "d"), ("a", "a")], "s string, d string")
    links = links.select(node_id(F.array("s")).alias("src"), node_id(F.array("d")).alias("dst"), F.lit(1).alias("weight"))
    g = p.__class__(p.nodes, p.measures, p.meta.__class__("graph", ("time",)), links)
    for steps, kept in (([{"name": "a"}, "+", {"name": "d"}], "abcd"), ([{"name": "b"}, {"name": "c"}, {"name": "b"}], "bc"), ([{"name": "a"}, {"name": "a"}], "a"), ([{"name": "d"}, "."], "")):
        assert "".join(names(g, match_nodes(g, PathPattern.from_list(steps)))) == kept
    out = prune.prune(g, g.nodes.where("name <> 'c'").select("nid"))
    by = {r.nid: r.name for r in out.nodes.collect()}
    assert sorted(by[r.src] + by[r.dst] for r in out.edges.collect()) == ["aa", "ab", "bd"]
    with pytest.raises(ValueError):
        metrics.inclusive_from_exclusive(g)
    # without cycles a node has what it reaches, each node once
    diamond = spark.createDataFrame([("a", "b"), ("a", "c"), ("b", "d"), ("c", "d")], "s string, d string")
    diamond = diamond.select(node_id(F.array("s")).alias("src"), node_id(F.array("d")).alias("dst"), F.lit(1).alias("weight"))
    whole = metrics.inclusive_from_exclusive(p.__class__(p.nodes, p.measures, g.meta, diamond))
    assert {r.name: r.time for r in whole.rows().collect()} == {"a": 4.0, "b": 2.0, "c": 2.0, "d": 1.0}


def test_rows_and_nulls(spark):
    p = read_literal(spark, [{"name": "x", "metrics": [{"time": 10}, {"thread": 1, "time": None}, {"rank": 1, "time": 40}]}, {"name": "y", "metrics": {"time": 5}}], ["time"])
    got = {r.name: (r.n_rows, r.time_sum, r.time_avg) for r in metrics.reduce_threads(p, ("sum", "avg")).join(p.nodes, "nid").collect()}
    assert got == {"x": (3, 50.0, 25.0), "y": (1, 5.0, 5.0)}
    assert metrics.densify(p).measures.count() == 6
    hot = PathPattern.from_list([{"time": "> 20"}])
    assert [names(p, match_nodes(p, hot, over=o)) for o in ("any", "all", "sum")] == [["x"], [], ["x"]]


def test_selection_becomes_patterns(f3):
    for chosen, count in ((["solvers", "mgrid", "smooth", "pcg", "dot"], 1), (["solvers", "mgrid", "smooth"], 2)):
        patterns = views.pattern_from_selection(f3, f3.nodes.where(F.col("name").isin(chosen)).select("nid"))
        assert len(patterns) == count
        assert sorted({n for x in patterns for n in names(f3, match_nodes(f3, x))}) == sorted(chosen)


def test_operations_in_place(f5):
    from calltrees.operators.inplace import LiveProfile

    live = LiveProfile(f5[0])
    other = live
    live -= LiveProfile(f5[1])
    rows = lambda p: sorted((r.nid, r.time) for r in p.measures.collect())
    assert other is live and rows(other) == rows(f5[0] - f5[1]) and live.meta.metrics == ("time",)
    live.apply(prune.prune, PathPattern.from_list([{"name": "q"}, "*"]))
    assert sorted(r.name for r in other.nodes.collect()) == ["new", "q"]


def test_footprints_count_copies(spark, f3):
    from calltrees.functions.clock import footprint

    a = store.load(spark, store.save(f3, store.scratch(spark, "foot")))
    got = footprint((a - a).measures)
    assert got["shuffles"] == 1 and got["python"] == got["broadcasts"] == 0 and got["scan_bytes"] > 0


def test_views(f3, f5):
    assert views.render_tree(f3, precision=1, depth=1).splitlines() == ["5.0 main", "  3.0 io", "  70.0 solvers"]
    assert views.render_tree(f5[0] - f5[1], precision=0).splitlines()[1] == "  <2.0 only_l"
    assert "\033[31m" in views.render_tree(f3, color=True)
    assert views.export_tree(f3)[0]["children"][0]["name"] == "io"
    page = views.export_html({"one": f3, "two": f3})
    assert "<script>" in page and page.count('"name": "solvers"') == 2 and "inverted" in page and "DATA" not in page
    cut = views.render_tree(f3, limit=2).splitlines()
    assert len(cut) == 3 and cut[-1] == "... 5 more"
    assert any("->" in r.value for r in views.to_dot(f3).collect())


def test_files_round_trip(spark, f3, tmp_path):
    rows = lambda p: sorted((r.path, r.time) for r in p.rows().select(F.concat_ws("/", "trail").alias("path"), "time").collect())
    want = rows(f3)
    assert rows(store.load(spark, store.save(f3, f"file://{tmp_path}/saved"))) == want
    files.write_split_json(f3, f"{tmp_path}/p.json")
    assert rows(files.read_split_json(spark, f"{tmp_path}/p.json", ["time"])) == want
    files.register_source(spark)
    flat = spark.read.format("split_json_nodes").load(f"{tmp_path}/p.json")
    assert flat.count() == 7 and resolve_tree(flat).count() == 7
    views.to_dot(f3).coalesce(1).write.text(f"{tmp_path}/dot")
    g = files.read_dot(spark, f"{tmp_path}/dot")
    assert g.nodes.count() == 7 and g.edges.count() == 6
    db = tmp_path / "db"
    db.mkdir()
    (db / "experiment.xml").write_text("<S><P i='0' n='main'><PF i='1' n='solve'><L i='2' f='a.c' l='7'/><S i='3' l='0'/></PF></P></S>")
    for rank in range(2):
        for thread in range(2):
            (db / f"metrics-{rank}-{thread}.json").write_text(json.dumps({"time": [10 + rank, 6, 2, 1 + thread]}))
    p = files.read_profile_db(spark, str(db), ["time"], derive_exclusive=True)
    got = {(r.name, r.rank, r.thread): r.time for r in p.rows().select("name", "rank", "thread", "time").collect()}
    assert got["main", 1, 0] == 5.0 and got["solve", 0, 1] == 2.0 and got["a.c:7", 0, 0] == 2.0 and got["<unknown file>:0", 0, 1] == 2.0
    assert {(r.name, r.kind, r.file, r.line) for r in p.nodes.collect()} == {("main", "function", None, None), ("solve", "function", None, None), ("a.c:7", "loop", "a.c", 7), ("<unknown file>:0", "statement", None, 0)}


def test_dot_statements(spark, tmp_path):
    (tmp_path / "g.dot").write_text(
        'strict digraph "G" { rankdir=LR; node [shape=box, label="a -> z"]; // x -> nowhere\n'
        '"a" -> "b" -> "c"; x -> y\ny -> z; /* p -> q */ "odd -> \\"name\\"" [label="l; m -> n" time=2.5]\n'
        'subgraph cluster0 { s:port:n -> {u v; w} [weight=2] }\nlone;\nx -> y\n}\n'
    )
    g = files.read_dot(spark, str(tmp_path / "g.dot"))
    key = {r.nid: r.trail[0] for r in g.nodes.collect()}
    assert sorted((key[r.src], key[r.dst], r.weight) for r in g.edges.collect()) == [("a", "b", 1), ("b", "c", 1), ("s", "u", 1), ("s", "v", 1), ("s", "w", 1), ("x", "y", 2), ("y", "z", 1)]
    assert set(key.values()) == {"a", "b", "c", "x", "y", "z", "s", "u", "v", "w", "lone", 'odd -> "name"'}
    assert {r.name for r in g.nodes.collect()} >= {"l; m -> n", "lone"}
    assert [r.time for r in g.measures.collect()] == [2.5]


def test_frames_keep_siblings_apart(spark, tmp_path):
    xml = "<T><ProcedureTable><Procedure i='4' n='f'/></ProcedureTable><FileTable><File i='1' n='a.c'/><File i='2' n='b.c'/></FileTable><LoadModuleTable><LoadModule i='9' n='libm'/></LoadModuleTable>"
    xml += "<PF i='0' n='main'><PF i='1' n='4' f='1' lm='9'/><PF i='2' n='4' f='2' lm='9'/><PF i='3' n='4' f='2' lm='9'/></PF></T>"
    (tmp_path / "experiment.xml").write_text(xml)
    (tmp_path / "metrics-0-0.json").write_text(json.dumps({"time": [1, 2, 4, 8]}))
    for siblings, want in (("merge", [("f", "a.c", 2.0), ("f", "b.c", 12.0)]), ("keep", [("f", "a.c", 2.0), ("f", "b.c", 4.0), ("f", "b.c", 8.0)])):
        p = files.read_profile_db(spark, str(tmp_path), ["time"], siblings=siblings)
        assert sorted((r.name, r.file, r.time) for r in p.rows().where("module = 'libm'").collect()) == want
    merged = files.read_profile_db(spark, str(tmp_path), ["time"])
    files.write_profile_db(merged, f"{tmp_path}/again")
    again = files.read_profile_db(spark, f"{tmp_path}/again", ["time"])
    rows = lambda p: sorted((r.nid, r.name, r.module or "", r.file or "", r.time) for r in p.rows().collect())
    assert rows(again) == rows(merged)
    files.write_split_json(merged, f"{tmp_path}/split")
    assert rows(files.read_split_json(spark, f"{tmp_path}/split", ["time"])) == rows(merged)
    (tmp_path / "two").mkdir()
    for k, extra in ((1, {"color": "red"}), (2, {})):
        (tmp_path / "two" / f"{k}.json").write_text(json.dumps({"columns": ["path", "time"], "data": [[0, k], [1, None]], "nodes": [{"label": f"r{k}", **extra}, {"label": "k", "parent": 0}]}))
    p = files.read_split_json(spark, f"{tmp_path}/two", ["time"])
    assert {(r.name, r.attributes.get("color")) for r in p.nodes.where("depth = 0").collect()} == {("r1", "red"), ("r2", None)}
    assert p.nodes.count() == 4 and p.validate().isEmpty()


def test_grouping_from_a_read_database(spark, tmp_path):
    """The six-node example, from files to supernodes."""
    tree = [("PF", 0, "foo", "libmpi", [("PF", 1, "bar", "libpsm", [("PF", 2, "baz", "libpthread", []), ("PF", 3, "grault", "libpthread", [])]), ("PF", 4, "qux", "libstdc++", [("PF", 5, "quux", "libpsm", [])])])]
    text = lambda kids: "".join(f"<{t} i='{i}' n='{n}' lm='{m}'>{text(k)}</{t}>" for t, i, n, m, k in kids)
    (tmp_path / "experiment.xml").write_text(f"<T>{text(tree)}</T>")
    (tmp_path / "metrics-0-0.json").write_text(json.dumps({"time": [0, 5, 5, 1, 10, 1]}))
    p = files.read_profile_db(spark, str(tmp_path), ["time"])
    assert {r["name"]: r.time for r in regroup.supernodes(p, "module").collect()} == {"libmpi": 0.0, "libpsm": 6.0, "libpthread": 6.0, "libstdc++": 10.0}


def test_pointers_must_end(spark):
    loop = spark.createDataFrame([(1, 2, "a"), (2, 1, "b")], "id long, parent long, name string")
    with pytest.raises(ValueError):
        resolve_tree(loop, rounds=4)


def test_empty_and_invalid(spark, f3):
    nothing = prune.prune(f3, PathPattern.from_list([{"name": "absent"}]))
    assert nothing.nodes.isEmpty() and nothing.measures.isEmpty()
    assert f3.validate().isEmpty()
    broken = f3.__class__(f3.nodes.where("name <> 'solvers'"), f3.measures, f3.meta)
    assert {r.violation for r in broken.validate().collect()} == {"missing parent", "unknown node"}


def test_shares(spark, f3):
    got = {r.name: r.bp for r in shares.share_of_children(f3.with_metric("t", F.col("time").cast("long")), F.col("name") == "solvers", "t").collect()}
    assert got == {"solvers": 2500, "mgrid": 4642, "pcg": 2857}


def test_bucketed_tables_group_rightly(spark, f3):
    store.save_tables(f3, "saved_profile", 4)
    try:
        a = store.load_tables(spark, "saved_profile", f3.meta)
        out = (a + a).measures
        assert out.count() == 7 and len(out.collect()) == 7
    finally:
        for t in ("nodes", "measures"):
            spark.sql(f"DROP TABLE IF EXISTS saved_profile_{t}")


def test_plans_touch_measures_once(spark, f3):
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    a, b = (store.load(spark, store.save(f3, store.scratch(spark, "plan"))) for _ in range(2))
    text = plan((a - b).measures)
    assert "Join" not in text and text.count("Exchange") == 1 and "Python" not in text
    pattern = PathPattern.from_list([{"name": "solvers"}, "+"])
    text = plan(prune.prune_rows(a, lambda c: c("time") > 1).measures)
    assert "PushedFilters: [IsNotNull(time), GreaterThan(time,1.0)]" in text
    text = plan(match_nodes(a, pattern))
    assert "measures" not in text and "CartesianProduct" not in text
