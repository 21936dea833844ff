"""Trees of markup: the element structure of HTML pages, read with tolerance for tags that are left open."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from html.parser import HTMLParser

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from calltrees.model import CallProfile
from calltrees.sources.levels import from_paths

# fixed values: elements without content, and elements that a sibling of the same kind ends
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"}
ENDED_BY_SELF = {"p", "li", "td", "tr", "option", "dt", "dd"}


class _Paths(HTMLParser):
    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.open: list[str] = ["page"]
        self.found: Counter = Counter()
        self.text: Counter = Counter()
        self.found[("page",)] = 1

    def handle_starttag(self, tag, attrs):
        if tag in ENDED_BY_SELF and self.open[-1] == tag:
            self.open.pop()
        self.found[(*self.open, tag)] += 1
        if tag not in VOID:
            self.open.append(tag)

    def handle_startendtag(self, tag, attrs):
        self.found[(*self.open, tag)] += 1

    def handle_endtag(self, tag):
        if tag in self.open[1:]:
            while self.open.pop() != tag:
                pass

    def handle_data(self, data):
        self.text[tuple(self.open)] += len(data)


def read_markup(pages: DataFrame, key: str, html: str, ranks: int = 4) -> CallProfile:
    """A node for each distinct path of elements; metrics are elements (n) and characters of text (chars)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows: list[tuple] = []
            for k, page in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                parser = _Paths()
                parser.feed(page or "")
                parser.close()
                rows += [(k, list(path), n, parser.text[path]) for path, n in parser.found.items()]
            cols = list(zip(*rows, strict=True)) if rows else [[]] * 4
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.list_(pa.string()), pa.int64(), pa.int64()), strict=True)], names=["k", "trail", "n", "chars"])

    facts = pages.select(F.col(key).cast("long"), F.col(html).cast("string")).mapInArrow(run, "k long, trail array<string>, n long, chars long")
    return from_paths(facts, {"n": F.col("n"), "chars": F.col("chars")}, F.pmod("k", F.lit(ranks)), F.lit(0), ("page", "element"))
