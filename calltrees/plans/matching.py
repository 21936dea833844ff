"""Ways to match a path pattern; each gives the ids of the nodes on full matches.

automaton: trees, any pattern.  The slots that a node's tests allow are a bit mask; along each node's lineage all slots advance at once by
bit operations, and the endpoints that accept are walked back to mark the nodes of their matches.  Only the node dimension is touched.
joins: trees, patterns of fixed length, one join on the parent for each step.
interval: trees, [test][*] and [*][test]: descendants and ancestors by lineage.
fixpoint: graphs with cycles: forward and backward state sets of the nodes until they stand still.
enumerate: every match as a path, the definition itself; for small trees, as the check of the others.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from calltrees.model import CallProfile
from calltrees.plans.pattern import MANY, PathPattern


def pick(p: CallProfile, pattern: PathPattern) -> str:
    if p.meta.shape == "graph":
        return "fixpoint"
    if len(pattern.steps) == 2:
        a, b = pattern.steps
        if (a.lo, a.hi) == (1, 1) and b.plain and (b.lo, b.hi) == (0, MANY) or (b.lo, b.hi) == (1, 1) and a.plain and (a.lo, a.hi) == (0, MANY):
            return "interval"
    return "automaton"


def match_nodes(p: CallProfile, pattern: PathPattern, strategy: str | None = None, over: str = "sum", anchored: str | None = None) -> DataFrame:
    """The column nid of all nodes on matches.

    over: how a metric of many rows is tested: on their sum (the default), or whether any or all rows pass.
    anchored: 'root' for matches that start at a root, 'leaf' for those that end at one."""
    pattern = pattern.simplified()
    strategy = strategy or ("automaton" if anchored and p.meta.shape == "tree" else pick(p, pattern))
    ways = {"automaton": _automaton, "joins": _joins, "interval": _interval, "fixpoint": _fixpoint, "enumerate": _enumerate}
    if anchored and strategy not in ("automaton", "enumerate"):
        raise ValueError(f"{strategy} doesn't take anchors")
    masks = step_mask(p, pattern, over)
    return ways[strategy](p, pattern, masks, anchored) if strategy in ("automaton", "enumerate") else ways[strategy](p, pattern, masks)


def step_mask(p: CallProfile, pattern: PathPattern, over: str = "sum") -> DataFrame:
    """(nid, mask): which slots each node may fill.  Measures are read only if a test asks for a metric."""
    metrics = {*p.meta.metrics, *p.meta.inclusive}
    asked: set[str] = set()

    def spy(name: str) -> Column:
        asked.add(name)
        return F.col(name)

    expression = pattern.mask(spy)
    if not asked & metrics:
        return p.nodes.select("nid", expression.alias("mask"))
    used = sorted(asked & metrics)
    if over == "sum":
        sums = p.measures.groupBy("nid").agg(*[F.sum(m).alias(m) for m in used])
        rows = p.nodes.join(sums, "nid", "left").withColumns({m: F.coalesce(m, F.lit(0)) for m in used})
        return rows.select("nid", expression.alias("mask"))
    rows = p.measures.join(p.nodes, "nid").select("nid", expression.alias("mask"))
    return rows.groupBy("nid").agg((F.bit_or if over == "any" else F.bit_and)("mask").alias("mask"))


def _bits(x: int) -> Column:
    return F.lit(x).cast("long")


def _lineage_masks(p: CallProfile, masks: DataFrame) -> DataFrame:
    spread = p.nodes.select("nid", F.posexplode("lineage").alias("pos", "at"))
    joined = spread.join(masks.select(F.col("nid").alias("at"), "mask"), "at", "left")
    lists = joined.groupBy("nid").agg(F.array_sort(F.collect_list(F.struct("pos", F.coalesce("mask", F.lit(0).cast("long")).alias("mask")))).alias("m"))
    return lists.select("nid", F.transform("m", lambda x: x["mask"]).alias("masks"))


def _advance(states: Column, mask: Column, layout) -> Column:
    taken = states.bitwiseAND(mask)
    out = taken.bitwiseAND(_bits(layout.loop)).bitwiseOR(F.shiftleft(taken.bitwiseAND(_bits(~layout.loop)), 1))
    for _ in range(layout.longest):
        out = out.bitwiseOR(F.shiftleft(out.bitwiseAND(_bits(layout.optional)), 1))
    return out


def _automaton(p: CallProfile, pattern: PathPattern, masks: DataFrame, anchored: str | None) -> DataFrame:
    layout = pattern.layout()
    start = layout.closed(1)
    fresh = 0 if anchored == "root" else start

    def ahead(acc: Column, mask: Column) -> Column:
        after = _advance(acc["states"], mask, layout)
        return F.struct(after.bitwiseOR(_bits(fresh)).alias("states"), after.alias("after"), F.concat(acc["taken"], F.array(acc["states"].bitwiseAND(mask))).alias("taken"))

    zero = F.struct(_bits(start).alias("states"), _bits(0).alias("after"), F.array().cast("array<bigint>").alias("taken"))
    ran = _lineage_masks(p, masks).select("nid", F.aggregate("masks", zero, ahead).alias("run"))
    ends = ran.where(F.col("run.after").bitwiseAND(_bits(layout.accept)) != 0).select("nid", "run.taken")
    if anchored == "leaf":
        inner = p.nodes.where(F.col("parent").isNotNull()).select(F.col("parent").alias("nid")).distinct()
        ends = ends.join(inner, "nid", "left_anti")

    def back(acc: Column, taken: Column) -> Column:
        reach = acc["need"]
        for _ in range(layout.longest):
            reach = reach.bitwiseOR(F.shiftright(reach, 1).bitwiseAND(_bits(layout.optional)))
        step = reach.bitwiseAND(_bits(layout.loop)).bitwiseOR(F.shiftright(reach, 1).bitwiseAND(_bits(~layout.loop)))
        keep = taken.bitwiseAND(step)
        return F.struct(keep.alias("need"), F.concat(acc["marks"], F.array(keep != 0)).alias("marks"))

    first = F.struct(_bits(layout.accept).alias("need"), F.array().cast("array<boolean>").alias("marks"))
    marked = ends.select("nid", F.aggregate(F.reverse("taken"), first, back, lambda acc: F.reverse(acc["marks"])).alias("marks"))
    lines = marked.join(p.nodes.select("nid", "lineage"), "nid")
    on = F.filter(F.arrays_zip("lineage", "marks"), lambda x: x["marks"])
    return lines.select(F.explode(F.transform(on, lambda x: x["lineage"])).alias("nid")).distinct()


def _joins(p: CallProfile, pattern: PathPattern, masks: DataFrame) -> DataFrame:
    if any(s.lo != s.hi for s in pattern.steps):
        raise ValueError("the joins form needs steps of fixed length")
    slots = pattern.layout().slots
    known = p.nodes.select("nid", "parent").join(masks, "nid")
    # chains grow from their deepest node upwards
    chains = None
    for q in range(len(slots) - 1, -1, -1):
        fit = known.where(F.col("mask").bitwiseAND(_bits(1 << q)) != 0).select(F.col("nid").alias(f"n{q}"), F.col("parent").alias(f"p{q}"))
        chains = fit if chains is None else chains.join(fit, F.col(f"p{q + 1}") == F.col(f"n{q}"))
    return chains.select(F.explode(F.array(*[f"n{q}" for q in range(len(slots))])).alias("nid")).distinct()


def _interval(p: CallProfile, pattern: PathPattern, masks: DataFrame) -> DataFrame:
    down = pattern.steps[1].plain and pattern.steps[1].hi == MANY
    slot = 0 if down else 1
    roots = masks.where(F.col("mask").bitwiseAND(_bits(1 << slot)) != 0).select(F.col("nid").alias("hit"))
    spread = p.nodes.select("nid", F.explode("lineage").alias("at"))
    if down:
        return spread.join(roots, F.col("at") == F.col("hit"), "left_semi").select("nid").distinct()
    return spread.join(roots, F.col("nid") == F.col("hit"), "left_semi").select(F.col("at").alias("nid")).distinct()


def _fixpoint(p: CallProfile, pattern: PathPattern, masks: DataFrame) -> DataFrame:
    """State sets only grow, so there are at most nodes times slots rounds; each is a small table in the shared folder."""
    from calltrees.sources.store import Rounds

    layout = pattern.layout()
    start = layout.closed(1)
    edges = p.edges.select("src", "dst").distinct()
    lasting = Rounds(p.nodes.sparkSession, "fixpoint").keep
    state = lasting(masks.select("nid", "mask", _bits(start).alias("s")))
    total = None
    while True:
        sent = state.select("nid", _advance(F.col("s"), F.col("mask"), layout).alias("after")).where("after <> 0")
        got = sent.join(edges, F.col("nid") == F.col("src")).groupBy("dst").agg(F.bit_or("after").alias("more"))
        state = lasting(state.join(got, F.col("nid") == F.col("dst"), "left").select("nid", "mask", F.col("s").bitwiseOR(F.coalesce("more", _bits(0))).alias("s")))
        now = state.agg(F.sum(F.bit_count("s"))).first()[0]
        if now == total:
            break
        total = now
    ahead = state.select("nid", F.col("s").bitwiseAND(F.col("mask")).alias("taken"))

    def before(reach: Column) -> Column:
        for _ in range(layout.longest):
            reach = reach.bitwiseOR(F.shiftright(reach, 1).bitwiseAND(_bits(layout.optional)))
        return reach.bitwiseAND(_bits(layout.loop)).bitwiseOR(F.shiftright(reach, 1).bitwiseAND(_bits(~layout.loop)))

    kept = lasting(ahead.select("nid", "taken", F.col("taken").bitwiseAND(before(_bits(layout.accept))).alias("k")))
    total = None
    while True:
        got = kept.where("k <> 0").join(edges, F.col("nid") == F.col("dst")).groupBy("src").agg(F.bit_or("k").alias("need"))
        kept = lasting(kept.join(got, F.col("nid") == F.col("src"), "left").select("nid", "taken", F.col("k").bitwiseOR(F.col("taken").bitwiseAND(before(F.coalesce("need", _bits(0))))).alias("k")))
        now = kept.agg(F.sum(F.bit_count("k"))).first()[0]
        if now == total:
            break
        total = now
    return kept.where("k <> 0").select("nid")


def enumerate_matches(masks: dict[int, int], parents: dict[int, int | None], pattern: PathPattern, anchored: str | None = None) -> list[tuple[int, ...]]:
    """Every matched path of a small tree, as tuples of ids from the caller down."""
    layout = pattern.layout()
    kids: dict[int | None, list[int]] = {}
    for n, up in parents.items():
        kids.setdefault(up, []).append(n)
    found = []

    def walk(node: int, states: int, path: tuple[int, ...]) -> None:
        taken = states & masks.get(node, 0)
        after = layout.closed((taken & layout.loop) | ((taken & ~layout.loop) << 1))
        path = (*path, node)
        if after & layout.accept and (anchored != "leaf" or node not in kids):
            found.append(path)
        if after:
            for kid in kids.get(node, []):
                walk(kid, after, path)

    for n, up in parents.items():
        if anchored != "root" or up is None:
            walk(n, layout.closed(1), ())
    return found


def _enumerate(p: CallProfile, pattern: PathPattern, masks: DataFrame, anchored: str | None, limit: int = 5000) -> DataFrame:
    rows = p.nodes.select("nid", "parent").join(masks, "nid").limit(limit + 1).collect()
    if len(rows) > limit:
        raise ValueError(f"enumeration is for {limit} nodes at most")
    paths = enumerate_matches({r.nid: r.mask for r in rows}, {r.nid: r.parent for r in rows}, pattern, anchored)
    ids = sorted({n for path in paths for n in path})
    return p.nodes.sparkSession.createDataFrame([(n,) for n in ids], "nid long")
