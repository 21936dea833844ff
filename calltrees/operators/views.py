"""Trees as text and as exports, colour bands, and selections that become patterns."""

from __future__ import annotations

import json
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from calltrees.model import CallProfile
from calltrees.plans.pattern import PathPattern

#: A view of more nodes than this needs a depth or a limit.
MOST_NODES = 100_000


def band(values: DataFrame, value: str, bands: int = 5, invert: bool = False, per: Sequence[str] = ()) -> DataFrame:
    """Adds ``band``, 1 (low) to ``bands`` (high), over one scale, or one for each group of ``per``."""
    low, high = F.min(value).alias("_low"), F.max(value).alias("_high")
    ends = values.groupBy(*per).agg(low, high) if per else values.agg(low, high)
    joined = values.join(ends, list(per)) if per else values.crossJoin(F.broadcast(ends))  # one row
    span = F.col("_high") - F.col("_low")
    place = F.when(span == 0, F.lit(1)).otherwise(F.least(F.lit(bands), F.floor((F.col(value) - F.col("_low")) * bands / span) + 1))
    return joined.withColumn("band", (F.lit(bands + 1) - place if invert else place).cast("int")).drop("_low", "_high")


def render_rows(p: CallProfile, metric: str | None = None, depth: int | None = None, precision: int = 0) -> DataFrame:
    """(path, trail, ordinal, text, value): a line for each node: indent, mark of one-sided nodes, value, name; sorted by trail and ordinal they are the tree, but no order is returned."""
    metric = metric or p.meta.default
    rows = p.per_node(metric)
    if depth is not None:
        rows = rows.where(F.col("depth") <= depth)
    mark = F.when(F.col("origin") == "L", "<").when(F.col("origin") == "R", ">").otherwise("") if "origin" in rows.columns else F.lit("")
    value = F.format_number(F.col(metric).cast("double"), precision) if precision else F.col(metric).cast("string")
    return rows.select(F.concat_ws("/", "trail").alias("path"), "trail", "ordinal", F.concat(F.repeat(F.lit("  "), F.col("depth")), mark, value, F.lit(" "), "name").alias("text"), F.col(metric).alias("value"))


def render_tree(p: CallProfile, metric: str | None = None, depth: int | None = None, precision: int = 3, color: bool = False, invert: bool = False, limit: int = 1000) -> str:
    """The terminal view: at most ``limit`` lines, in preorder, and a last one that tells how many more there are; the marks are arrows, and high values red, low ones green if coloured."""
    rows = render_rows(p, metric, depth, precision)
    rows = band(rows, "value", 5, invert) if color else rows.withColumn("band", F.lit(0))
    codes = {0: "", 1: "\033[32m", 2: "\033[36m", 3: "\033[34m", 4: "\033[33m", 5: "\033[31m"}
    lines = rows.orderBy("trail", "ordinal").limit(limit + 1).collect()
    text = [f"{codes[r.band]}{r.text}\033[0m" if r.band else r.text for r in lines[:limit]]
    return "\n".join(text + ([f"... {rows.count() - limit} more"] if len(lines) > limit else []))


def _bounded(p: CallProfile) -> None:
    if p.nodes.limit(MOST_NODES + 1).count() > MOST_NODES:
        raise ValueError(f"more than {MOST_NODES} nodes; cut the depth or prune first")


def export_tree(p: CallProfile, metrics: Sequence[str] | None = None) -> list[dict]:
    """Nested dicts of name, id, metrics and children, one for each root."""
    _bounded(p)
    metrics = list(metrics or (*p.meta.metrics, *p.meta.inclusive))
    rows = p.per_node(*metrics).select("nid", "parent", "name", "trail", "ordinal", *metrics).orderBy("trail", "ordinal").collect()
    # ids are written as text, as a page's numbers don't hold 64 bits
    made = {r.nid: {"name": r.name, "nid": str(r.nid), "metrics": {m: r[m] for m in metrics}, "children": []} for r in rows}
    roots = []
    for r in rows:
        (made[r.parent]["children"] if r.parent in made else roots).append(made[r.nid])
    return roots


_PAGE = """<!DOCTYPE html><meta charset='utf-8'><style>summary.on{background:#ffd}table{border-collapse:collapse}td,th{border:1px solid #999;padding:2px 6px}section{display:inline-block;vertical-align:top;margin-right:2em}</style>
<select id='by'></select> <label><input type='checkbox' id='turn'> inverted colours</label> <label><input type='checkbox' id='shared' checked> one scale for all trees</label> <button id='none'>clear</button>
<div id='trees'></div><table id='chosen'></table><pre id='pattern'></pre><script>
const trees=DATA;const get=id=>document.getElementById(id);const by=get('by');const chosen=new Set();let brushing=null;
const metrics=[...new Set(trees.flatMap(t=>t.roots).flatMap(r=>Object.keys(r.metrics)))];metrics.forEach(m=>by.add(new Option(m)));
let count=0;const label=(n,above,tree)=>{n.key=count++;n.path=[...above,n.name];n.tree=tree;n.children.forEach(c=>label(c,n.path,tree))};trees.forEach(t=>t.roots.forEach(r=>label(r,[],t.name)));
const below=n=>[n,...n.children.flatMap(below)];const all=trees.map(t=>t.roots.flatMap(below));const every=all.flat();
const ends=ns=>{const v=ns.map(n=>n.metrics[by.value]||0);return [Math.min(...v),Math.max(...v)]};
const hue=(n,[lo,hi])=>{const x=hi>lo?((n.metrics[by.value]||0)-lo)/(hi-lo):0;return 120-120*(get('turn').checked?1-x:x)};
const mark=(n,on)=>{on?chosen.add(n.key):chosen.delete(n.key);n.head.classList.toggle('on',on)};
const table=()=>{const rows=every.filter(n=>chosen.has(n.key));const t=get('chosen');t.replaceChildren();
 const line=(cells,tag)=>{const r=t.insertRow();cells.forEach(c=>{const d=document.createElement(tag);d.textContent=c;r.append(d)})};
 if(rows.length){line(['tree','path',...metrics],'th');rows.forEach(n=>line([n.tree,n.path.join('/'),...metrics.map(m=>n.metrics[m])],'td'))}
 const whole=n=>below(n).every(x=>chosen.has(x.key));const inside=new Set();
 get('pattern').textContent=rows.filter(n=>!inside.has(n.key)).map(n=>{const w=whole(n)&&n.children.length;if(w)below(n).forEach(x=>inside.add(x.key));return JSON.stringify(w?[{nid:n.nid},'*']:[{nid:n.nid}])}).join('\\n')};
const draw=(n,scale)=>{const d=document.createElement('details');d.open=true;const s=document.createElement('summary');n.head=s;s.style.color=`hsl(${hue(n,scale)},80%,35%)`;
 s.textContent=`${n.metrics[by.value]} ${n.name}`;s.classList.toggle('on',chosen.has(n.key));
 s.onmousedown=e=>{if(e.altKey||e.shiftKey){e.preventDefault();brushing=!chosen.has(n.key);(e.shiftKey?below(n):[n]).forEach(x=>mark(x,brushing));table()}};
 s.onmouseenter=()=>{if(brushing!==null){mark(n,brushing);table()}};s.onclick=e=>{if(e.altKey||e.shiftKey)e.preventDefault()};
 d.append(s);d.style.marginLeft='1em';n.children.forEach(c=>d.append(draw(c,scale)));return d};
const show=()=>{const one=ends(every);get('trees').replaceChildren(...trees.map((t,i)=>{const s=document.createElement('section');const h=document.createElement('b');h.textContent=t.name;s.append(h,...t.roots.map(r=>draw(r,get('shared').checked?one:ends(all[i]))));return s}));table()};
document.onmouseup=()=>{brushing=null};by.onchange=get('turn').onchange=get('shared').onchange=show;get('none').onclick=()=>{chosen.clear();show()};show();</script>"""


def export_html(p: CallProfile | dict[str, CallProfile], metrics: Sequence[str] | None = None) -> str:
    """A page of nested, foldable nodes, of one profile or of several named ones side by side; needs no network.

    The metric that colours them, the direction of the colours and whether the trees share a scale are chosen on the page.  Alt and click, or alt and drag over nodes, selects;
    shift and click selects a subtree.  The selected nodes are listed in a table with their values, and as patterns on ids that match them."""
    named = p if isinstance(p, dict) else {"": p}
    data = json.dumps([{"name": n, "roots": export_tree(x, metrics)} for n, x in named.items()], default=float).replace("</", "<\\/")
    return _PAGE.replace("DATA", data, 1)


def to_dot(p: CallProfile) -> DataFrame:
    """Lines of a DOT file: nodes and links, named by their ids."""
    quoted = lambda c: F.concat(F.lit('"'), F.regexp_replace(c, r'(["\\])', r"\\$1"), F.lit('"'))
    nodes = p.nodes.select(F.lit(1).alias("part"), F.concat(F.lit('"'), F.col("nid"), F.lit('" [label='), quoted(F.col("name")), F.lit("];")).alias("value"))
    links = p.edges.select(F.lit(2).alias("part"), F.concat(F.lit('"'), F.col("src"), F.lit('" -> "'), F.col("dst"), F.lit('";')).alias("value"))
    spark = p.nodes.sparkSession
    frame = spark.createDataFrame([(0, "digraph {"), (3, "}")], "part int, value string")
    return frame.unionByName(nodes).unionByName(links).orderBy("part", "value").select("value")


def selection_table(p: CallProfile, chosen: Column | DataFrame, metrics: Sequence[str] | None = None) -> DataFrame:
    """The chosen nodes with their values."""
    rows = p.per_node(*(metrics or ()))
    picked = rows.join(chosen.select("nid"), "nid", "left_semi") if isinstance(chosen, DataFrame) else rows.where(chosen)
    return picked.withColumn("path", F.concat_ws("/", "trail"))


def pattern_from_selection(p: CallProfile, chosen: DataFrame) -> list[PathPattern]:
    """Patterns that together match exactly the chosen nodes.

    A selection is drawn by hand, so its ids are collected, up to the bound of a view.  A whole subtree is its root and anything below; other nodes are one pattern each."""
    _bounded(p)
    ids = {r.nid for r in chosen.select("nid").distinct().limit(MOST_NODES + 1).collect()}
    rows = p.nodes.join(chosen.select("nid").distinct(), "nid", "left_semi").select("nid", "parent", "depth").collect()
    below = p.nodes.select(F.explode("lineage").alias("at")).join(chosen.select(F.col("nid").alias("at")).distinct(), "at", "left_semi").groupBy("at").count().collect()
    whole = {r.at: r["count"] for r in below}
    inside: dict[int, int] = {}
    up = {r.nid: r.parent for r in rows}
    for nid in up:
        at = nid
        while at in ids:
            inside[at] = inside.get(at, 0) + 1
            at = up[at]
    full = {n for n in ids if inside[n] == whole[n]}
    patterns = []
    for nid in sorted(ids, key=lambda n: n):
        if nid in full and up[nid] in full:
            continue
        one = PathPattern.start(".", {"nid": nid})
        patterns.append(one.then("*") if nid in full else one)
    return patterns
