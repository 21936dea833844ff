"""Profiles in files: split JSON, DOT graphs, and databases of one XML tree with a metric file for each process."""

from __future__ import annotations

import json
from collections.abc import Iterator
from dataclasses import replace
from itertools import islice

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from calltrees.functions.frames import node_id
from calltrees.model import CallProfile, ProfileMeta
from calltrees.sources.literal import from_pointers


#: Rows that a one-object export holds at most.
MOST_ROWS = 1_000_000
_ATTRIBUTES = ("kind", "module", "file", "line")


def read_split_json(spark: SparkSession, path: str, metrics: list[str]) -> CallProfile:
    """Objects with ``columns``, ``data`` (rows of values; ``path`` holds a node's number) and ``nodes`` (label, parent's number, any attributes).

    kind, module, file and line of a node are part of its frame, all other attributes are kept as the map ``attributes``.  A directory or glob reads a
    profile of many objects: node numbers count within their file, and equal paths meet.  One object is read by one task."""
    schema = "columns array<string>, data array<array<string>>, nodes array<map<string,string>>"
    raw = spark.read.schema(schema).option("multiLine", True).json(path).withColumn("_of", F.col("_metadata.file_path"))
    number = lambda c: F.when(c.isNotNull(), F.struct(F.col("_of").alias("of"), c.cast("bigint").alias("n")))
    node = raw.select("_of", F.posexplode("nodes").alias("_n", "a"))
    of = lambda k: F.try_element_at(F.col("a"), F.lit(k))
    rest = F.map_filter("a", lambda k, v: ~k.isin("label", "parent", *_ATTRIBUTES))
    nodes = node.select(number(F.col("_n")).alias("id"), number(of("parent")).alias("parent"), of("label").alias("name"), *[of(k).alias(k) for k in _ATTRIBUTES], rest.alias("attributes"))
    nodes = nodes.withColumn("line", F.col("line").cast("int"))
    rows = raw.select("_of", "columns", F.explode("data").alias("row"))
    cell = lambda name: F.try_element_at(F.map_from_arrays("columns", "row"), F.lit(name))
    facts = rows.select(number(cell("path").try_cast("int")).alias("id"), F.coalesce(cell("rank").try_cast("int"), F.lit(0)).alias("rank"), F.coalesce(cell("thread").try_cast("int"), F.lit(0)).alias("thread"), *[cell(m).try_cast("double").alias(m) for m in metrics])
    return from_pointers(nodes, facts.where("id is not null"), metrics)


def write_split_json(p: CallProfile, path: str) -> None:
    """One object in the directory ``path``, so the profile passes through the driver: for profiles that other tools are to read, of ``MOST_ROWS`` rows at most."""
    metrics = [*p.meta.metrics, *p.meta.inclusive]
    own = [c for c in _ATTRIBUTES if c in p.nodes.columns]
    nodes = p.nodes.select("nid", "parent", "name", "trail", "ordinal", *own).orderBy("trail", "ordinal").limit(MOST_ROWS + 1).collect()
    rows = p.measures.select("nid", "rank", "thread", *metrics).limit(MOST_ROWS + 1).collect()
    if max(len(nodes), len(rows)) > MOST_ROWS:
        raise ValueError(f"more than {MOST_ROWS} rows; save the profile instead")
    number = {r.nid: i for i, r in enumerate(nodes)}
    out = {"columns": ["path", "rank", "thread", *metrics], "data": [[number[r.nid], r.rank, r.thread, *[r[m] for m in metrics]] for r in rows]}
    extra = lambda r: {k: r[k] for k in own if r[k] is not None}
    out["nodes"] = [{"label": r.name, **({"parent": number[r.parent]} if r.parent is not None else {}), **extra(r)} for r in nodes]
    spark = p.nodes.sparkSession
    spark.createDataFrame([(json.dumps(out, default=float),)], "value string").coalesce(1).write.mode("overwrite").text(path)


# the parts of a DOT file: names, attribute lists, and the statements made of them
_NAME = r'(?:"[^"\\]*+(?:\\.[^"\\]*+)*+"|[\w.]++)'
_PORT = rf"(?:\s*:\s*{_NAME})*+"
_LIST = r'(?:\s*\[(?:"[^"\\]*+(?:\\.[^"\\]*+)*+"|[^\]"])*+\])'
_SET = rf"\{{(?:\s*{_NAME}\s*[;,]?)*+\s*\}}"
_END = rf"(?:{_NAME}{_PORT}|{_SET})"
_HEAD = rf"(?i:(?:strict\s+)?(?:di)?graph\b\s*{_NAME}?\s*(?=\{{)|subgraph\b\s*{_NAME}?\s*(?=\{{)|(?:node|edge|graph)(?={_LIST}){_LIST})"
_SETTING = rf"{_NAME}\s*=\s*{_NAME}"
_STATEMENT = rf"{_END}(?:\s*-[->]\s*{_END})*+{_LIST}*+"
_COMMENT = r'("[^"\\]*+(?:\\.[^"\\]*+)*+")|/\*(?s:.*?)\*/|//[^\n]*|(?m:^\s*#[^\n]*)'


def read_dot(spark: SparkSession, path: str) -> CallProfile:
    """A graph: statements of nodes (quoted or bare names with optional label and numeric ``time``) and chains of arrows between names or sets of them.

    Several statements on a line, statements over several lines, comments, defaults, ports and subgraph headers are read as the language has them;
    strings that hold arrows or brackets are names.  A file is one row; HTML-like labels are not read."""
    files = spark.read.option("wholetext", True).text(path)
    bare = F.regexp_replace("value", _COMMENT, "$1")
    found = F.regexp_extract_all(bare, F.lit(rf"({_HEAD})|({_SETTING})|({_STATEMENT})"), F.lit(3))
    statements = files.select(F.explode(found).alias("statement")).where("statement <> ''")
    plain = lambda c: F.when(c.startswith('"'), F.regexp_replace(F.regexp_replace(c, r'^"|"$', ""), r"\\(.)", "$1")).otherwise(c)
    ends = F.regexp_extract_all(F.regexp_replace("statement", rf"{_LIST}++$", ""), F.lit(rf"({_END})"), F.lit(1))
    names = lambda c: F.transform(F.regexp_extract_all(F.regexp_replace(c, rf"^({_NAME}){_PORT}$", "$1"), F.lit(rf"({_NAME})"), F.lit(1)), plain)
    tail = F.regexp_extract("statement", rf"^{_END}(?:\s*-[->]\s*{_END})*+({_LIST}*+)$", 1)
    attribute = lambda k: F.nullif(plain(F.regexp_extract("tail", rf'(?:^|[\[,;\s]){k}\s*=\s*({_NAME})', 1)), F.lit(""))
    parts = statements.select(F.transform(ends, names).alias("ends"), tail.alias("tail"))
    steps = F.transform(F.sequence(F.lit(0), F.size("ends") - 2), lambda i: F.struct(F.get("ends", i).alias("a"), F.get("ends", i + 1).alias("b")))
    arrows = parts.where(F.size("ends") > 1).select(F.explode(steps).alias("step")).select(F.explode("step.a").alias("a"), F.col("step.b").alias("bs")).select("a", F.explode("bs").alias("b"))
    boxes = parts.where(F.size("ends") == 1).select(F.explode(F.get("ends", 0)).alias("key"), attribute("label").alias("label"), attribute("time").try_cast("double").alias("time"))
    own = boxes.groupBy("key").agg(F.max("label").alias("label"), F.max("time").alias("time"))  # a node may be named in several statements
    keys = own.select("key").unionByName(arrows.select(F.col("a").alias("key"))).unionByName(arrows.select(F.col("b").alias("key"))).distinct()
    nodes = keys.join(own, "key", "left")
    trail = F.array("key")
    table = nodes.select(
        node_id(trail).alias("nid"), F.lit(None).cast("long").alias("parent"), F.lit(0).alias("depth"), F.lit(0).alias("ordinal"), F.coalesce("label", "key").alias("name"),
        F.lit("function").alias("kind"), F.lit(None).cast("string").alias("module"), trail.alias("trail"), F.array(node_id(trail)).alias("lineage"),
    )
    measures = nodes.where("time is not null").select(node_id(trail).alias("nid"), F.lit(0).alias("rank"), F.lit(0).alias("thread"), "time")
    weights = arrows.groupBy(node_id(F.array("a")).alias("src"), node_id(F.array("b")).alias("dst")).agg(F.count("*").alias("weight"))
    return CallProfile(table, measures, ProfileMeta("graph", ("time",)), weights)


_TREE = "id bigint, parent bigint, name string, kind string, module string, file string, line int"
_KINDS = {"PF": "function", "P": "function", "Pr": "function", "L": "loop", "S": "statement", "C": "callsite"}
_TAGS = {"function": "PF", "loop": "L", "statement": "S", "callsite": "C"}
_TABLES = {"Procedure": "n", "File": "f", "LoadModule": "lm"}


def _tree_rows(content: bytes) -> Iterator[tuple]:
    """(number, parent's number, name, kind, module, file, line) of each numbered element, in document order; names may stand in tables before the tree."""
    import io
    import xml.etree.ElementTree as ET

    tables: dict[str, dict[str, str]] = {k: {} for k in _TABLES.values()}
    above: list[int | None] = [None]
    for event, e in ET.iterparse(io.BytesIO(content), events=("start", "end")):
        number = e.get("i")
        if e.tag in _TABLES:
            if event == "start" and number is not None:
                tables[_TABLES[e.tag]][number] = e.get("n") or ""
            continue
        if number is None or e.tag not in _KINDS:
            continue
        if event == "end":
            above.pop()
            e.clear()
            continue
        named = {k: t.get(e.get(k), e.get(k)) if e.get(k) is not None else None for k, t in tables.items()}
        line = e.get("l")
        name = named["n"] or f"{named['f'] or '<unknown file>'}:{line or 0}"
        yield int(number), above[-1], name, _KINDS[e.tag], named["lm"], named["f"], int(line) if line else None
        above.append(int(number))


def read_profile_db(spark: SparkSession, directory: str, metrics: list[str], derive_exclusive: bool = False, siblings: str = "merge") -> CallProfile:
    """``experiment.xml`` (a file, or a directory of one): nested elements with attributes i (a node's number), n (name), lm (load module), f (file) and l (line),
    the three names as they are or as numbers of Procedure, LoadModule and File tables; and for each process and thread an object of lists, a value per node number,
    in ``metrics-RANK-THREAD.json`` or ``metrics/rank=RANK/thread=THREAD/``.

    Kind, module, file and line are part of a node's frame, so siblings of one name that differ in them stay apart (and equal ones too if ``siblings`` is 'keep').
    The tree is one file of at most 2 GB and so one task; its rows leave in small batches.  Metric files are read in parallel.
    derive_exclusive: the values are sums of subtrees, from which the nodes' own shares are derived."""

    def parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.string(), pa.int32())
        for batch in batches:
            for cell in batch.column(0):
                rows = _tree_rows(cell.as_py())
                while some := list(islice(rows, 8192)):
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*some, strict=True), kinds, strict=True)], names=["id", "parent", "name", "kind", "module", "file", "line"])

    tree = spark.read.format("binaryFile").load(f"{directory}/experiment.xml").select("content").mapInArrow(parse, _TREE)
    files = spark.read.option("wholetext", True).option("recursiveFileLookup", True).text(f"{directory}/metrics*").select("value", F.col("_metadata.file_path").alias("file"))
    values = F.from_json("value", ", ".join(f"{m} array<double>" for m in metrics))
    place = lambda k: F.regexp_extract("file", r"metrics(?:-|/rank=)(\d+)(?:-|/thread=)(\d+)", k).cast("int")
    rows = files.select(place(1).alias("rank"), place(2).alias("thread"), F.posexplode(F.arrays_zip(*[values[m].alias(m) for m in metrics])).alias("id", "v"))
    facts = rows.select(F.col("id").cast("long").alias("id"), "rank", "thread", *[F.col(f"v.{m}").alias(m) for m in metrics])
    p = from_pointers(tree, facts, metrics, siblings)
    if not derive_exclusive:
        return p
    from calltrees.operators.metrics import exclusive_from_inclusive

    return exclusive_from_inclusive(replace(p, meta=replace(p.meta, metrics=(), inclusive=tuple(metrics))))


def write_profile_db(p: CallProfile, directory: str) -> None:
    """Such a database: the tree through the driver (``MOST_ROWS`` nodes at most), the metrics by a task for each thread, as dense lists with zeros."""
    from xml.sax.saxutils import quoteattr

    spark, metrics = p.nodes.sparkSession, [*p.meta.metrics, *p.meta.inclusive]
    own = {"lm": "module", "f": "file", "l": "line"}
    cols = [c for c in own.values() if c in p.nodes.columns]
    nodes = p.nodes.select("nid", "parent", "name", "kind", "trail", "ordinal", *cols).orderBy("trail", "ordinal").limit(MOST_ROWS + 1).collect()
    if len(nodes) > MOST_ROWS:
        raise ValueError(f"more than {MOST_ROWS} nodes")
    number = {r.nid: i for i, r in enumerate(nodes)}
    kids: dict[int | None, list] = {}
    for r in nodes:
        kids.setdefault(r.parent if r.parent in number else None, []).append(r)
    out, stack = ["<Tree>"], [(None, r) for r in reversed(kids.get(None, []))]
    while stack:
        close, r = stack.pop()
        if close:
            out.append(close)
            continue
        tag = _TAGS.get(r.kind, "PF")
        attrs = {"i": number[r.nid], "n": r.name} | {k: r[c] for k, c in own.items() if c in cols and r[c] is not None}
        out.append(f"<{tag} " + " ".join(f"{k}={quoteattr(str(v))}" for k, v in attrs.items()) + ">")
        stack.append((f"</{tag}>", None))
        stack += [(None, kid) for kid in reversed(kids.get(r.nid, []))]
    spark.createDataFrame([("\n".join([*out, "</Tree>"]),)], "value string").coalesce(1).write.mode("overwrite").text(f"{directory}/experiment.xml")
    ids = spark.createDataFrame(list(number.items()), "nid long, id int")
    last = len(nodes) - 1
    held = p.measures.join(ids, "nid").groupBy("rank", "thread").agg(F.map_from_entries(F.collect_list(F.struct("id", F.struct(*[F.col(m).cast("double").alias(m) for m in metrics])))).alias("held"))
    dense = lambda m: F.transform(F.sequence(F.lit(0), F.lit(last)), lambda i: F.coalesce(F.try_element_at(F.col("held"), i)[m], F.lit(0.0))).alias(m)
    held.select("rank", "thread", F.to_json(F.struct(*[dense(m) for m in metrics])).alias("value")).write.mode("overwrite").partitionBy("rank", "thread").text(f"{directory}/metrics")


def _store(path: str):
    """(file system, path inside it): any store that Arrow knows, so executors needn't share the driver's folders."""
    import pyarrow.fs  # noqa: F401

    if "://" in path and not path.startswith("file:"):
        return pa.fs.FileSystem.from_uri(path)
    return pa.fs.LocalFileSystem(), "/" + path.removeprefix("file:").lstrip("/")


def register_source(spark: SparkSession) -> None:
    """Makes ``spark.read.format("split_json_nodes").load(path)`` give (id, parent, name) rows of split JSON files, a partition for each."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Reader(DataSourceReader):
        def __init__(self, path: str):
            self.path = path

        def partitions(self):
            """One partition a file."""
            store, inner = _store(self.path)
            info = store.get_file_info(inner)
            if info.is_file:
                return [InputPartition(inner)]
            found = store.get_file_info(pa.fs.FileSelector(inner, recursive=True))
            return [InputPartition(f.path) for f in found if f.is_file and not f.base_name.startswith(("_", "."))]

        def read(self, partition):
            store, _ = _store(self.path)
            with store.open_input_stream(partition.value) as f:
                for i, n in enumerate(json.loads(f.read())["nodes"]):
                    parent = n.get("parent")
                    yield i, None if parent is None else int(parent), n["label"]

    class Source(DataSource):
        @classmethod
        def name(cls):
            return "split_json_nodes"

        def schema(self):
            return "id long, parent long, name string"

        def reader(self, schema):
            return Reader(self.options["path"])

    spark.dataSource.register(Source)


def export_rows(p: CallProfile) -> DataFrame:
    """Flat rows for csv, json or orc writers."""
    return p.rows().select(F.concat_ws("/", "trail").alias("path"), "kind", "rank", "thread", *p.meta.metrics, *p.meta.inclusive)
