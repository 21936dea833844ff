"""URL filter: host and path rules first, then naive Bayes over segmented host names and path tokens.

Host names are split at dots and hyphens, and each part into words by a unigram Viterbi search.  The word counts come from the
visible text of all pages, words of any length; they are joined only to the substrings of the distinct host parts, so nothing that grows is
broadcast.  Substrings up to ``LABEL`` letters, the most that a part of a host name can have, are joined as they are; longer words, which only
other strings in that place can hold, by their first ``LABEL`` letters, and then compared in full.  Naive Bayes learns from pages that rules decide, and from the seed names below; it is fitted on
``SAMPLE`` such pages at most (those with the smallest hashes), which bounds its vocabulary and makes it a constant of the scoring task.

Rows: a null url, or one without ``://``, has an empty host and path, which no rule fits; the model then decides by its prior;
repeated rows come back as often as given; extra columns are ignored; without rule-decided pages the seeds alone teach.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Workspace, ascii_lower

#: (verdict, host, path prefix)
RULES = (("allow", "org", "/"), ("block", "example.org", "/es/"), ("block", "example.org", "/en/1"), ("allow", "com", "/fr/"), ("block", "com", "/de/"))
#: Names that teach the model what no rule shows it.
SEEDS = (("block", "cheap pills"), ("block", "free casino"), ("block", "adult porn"), ("block", "online poker"), ("allow", "news"), ("allow", "university library"))
SAMPLE = 20_000
LABEL = 63


def host_of(url: Column) -> Column:
    return ascii_lower(F.coalesce(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), F.lit("")))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_of(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """(rule, verdict) of the longest rule that fits, or nulls."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for what, domain, prefix in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((host == domain) | host.endswith("." + domain)) & path.startswith(prefix)
        rule, verdict = F.when(fits, domain + prefix).otherwise(rule), F.when(fits, what).otherwise(verdict)
    return rule, verdict


def word_counts(pages: DataFrame) -> DataFrame:
    """(word, n) over the visible text of every page."""
    text = F.regexp_replace(F.lower(F.coalesce(F.col("html").cast("string"), F.lit(""))), r"(?s)<(script|style)\b.*?</\1\s*>|<[^>]*>|&[a-z0-9#]+;", " ")
    return pages.select(F.explode(F.split(text, r"[^\p{L}]+")).alias("word")).where(F.length("word") > 0).groupBy("word").agg(F.count("*").alias("n"))


def viterbi(part: str, counts: dict[str, int], total: int) -> list[str]:
    """The likeliest words, the longest last one of equals; an unknown stretch of m letters costs as much as m + 1 factors of ten below one count in all."""
    best, back = [0.0], [0]
    floor, ten = math.log(1 / (total + 1)), math.log(10)
    lengths = sorted({len(w) for w in counts}, reverse=True)
    lead, at = -math.inf, 0  # where an unknown stretch had best begin
    for end in range(1, len(part) + 1):
        if best[end - 1] + (end - 1) * ten > lead:
            lead, at = best[end - 1] + (end - 1) * ten, end - 1
        top, start = lead + floor - (end + 1) * ten, at
        for m in lengths:
            n = counts.get(part[end - m : end]) if m <= end else None
            if n and best[end - m] + math.log(n / total) > top:
                top, start = best[end - m] + math.log(n / total), end - m
        best.append(top)
        back.append(start)
    words, at = [], len(part)
    while at:
        words.append(part[back[at] : at])
        at = back[at]
    return words[::-1]


def segments(hosts: DataFrame, counts: DataFrame) -> DataFrame:
    """(host, words) for distinct hosts."""
    parts = hosts.select("host", F.posexplode(F.split("host", r"[.\-_:]")).alias("at", "part"))
    parts = parts.where(F.col("part") != "")
    distinct = parts.select("part").distinct()
    spans = distinct.select("part", F.explode(F.sequence(F.lit(1), F.length("part"))).alias("i"))
    words = F.transform(F.sequence(F.lit(1), F.least(F.lit(LABEL), F.length("part") - F.col("i") + 1)), lambda n: F.substring(F.col("part"), F.col("i"), n))
    short = spans.select("part", F.explode(words).alias("word")).distinct().join(counts, "word").select("part", "word", "n")
    heads = spans.where(F.length("part") - F.col("i") >= LABEL).select("part", "i", F.substring("part", F.col("i"), F.lit(LABEL)).alias("head"))
    tails = counts.where(F.length("word") > LABEL).select("word", "n", F.substring("word", 1, LABEL).alias("head"))
    long = heads.join(tails, "head").where(F.substring("part", F.col("i"), F.length("word")) == F.col("word")).select("part", "word", "n").distinct()
    total = counts.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("total"))
    known = short.unionByName(long).groupBy("part").agg(F.map_from_entries(F.collect_list(F.struct("word", "n"))).alias("known"))
    rows = distinct.join(known, "part", "left").crossJoin(F.broadcast(total))  # one row

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            part, known, total = (batch.column(c).to_pylist() for c in range(3))
            words = [viterbi(p, dict(k or ()), max(1, t)) for p, k, t in zip(part, known, total, strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.string()), pa.array(words, pa.list_(pa.string()))], names=["part", "words"])

    cut = rows.select("part", "known", "total").mapInArrow(run, "part string, words array<string>")
    by_host = parts.join(cut, "part").groupBy("host").agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("at", "words"))), lambda x: x["words"])).alias("words"))
    return hosts.join(by_host, "host", "left").select("host", F.coalesce("words", F.array().cast("array<string>")).alias("words"))


def tokens_of(words: list[str], path: str) -> list[str]:
    parts = [p for p in re.split(r"[^0-9a-z]+", path.lower()) if p]
    return ["h:" + w for w in words] + ["p:" + (f"#{len(p)}" if p.isdigit() else p) for p in parts]


class NaiveBayes:
    """Multinomial naive Bayes of two classes with add-one smoothing: the log odds of a block."""

    def __init__(self, rows: list[tuple[str, list[str]]]):
        self.weights: dict[str, float] = {}
        seen = {"allow": Counter(), "block": Counter()}
        rows_of = Counter(v for v, _ in rows)
        for verdict, tokens in rows:
            seen[verdict].update(tokens)
        vocabulary = set(seen["allow"]) | set(seen["block"])
        size = {v: sum(c.values()) + len(vocabulary) + 1 for v, c in seen.items()}
        for t in vocabulary:
            self.weights[t] = math.log((seen["block"][t] + 1) / size["block"]) - math.log((seen["allow"][t] + 1) / size["allow"])
        self.unseen = math.log(size["allow"] / size["block"])
        self.prior = math.log((rows_of["block"] + 1) / (rows_of["allow"] + 1))

    def score(self, tokens: list[str]) -> float:
        return self.prior + sum(self.weights.get(t, self.unseen) for t in tokens)


def fit(judged: DataFrame, sample: int = SAMPLE, seeds=SEEDS) -> NaiveBayes:
    """The model of ``sample`` rule-decided pages at most, those with the smallest hashes: all that the driver collects, whatever the number of pages."""
    taught = judged.where(F.col("ruled").isNotNull()).select("ruled", "words", "path", F.xxhash64("page_id", "host", "path").alias("by"))
    rows = taught.orderBy("by", "path").limit(sample).collect()
    named = [(v, tokens_of(name.split(), "")) for v, name in seeds]
    return NaiveBayes(named + [(r.ruled, tokens_of(r.words, r.path)) for r in rows])


def segmented(pages: DataFrame, work: Workspace, rules=RULES) -> DataFrame:
    """page_id, host, path, the rule that fits and its verdict (``ruled``), and the words of the host, for every row."""
    counts = work.save(word_counts(pages), "words")
    urls = pages.select("page_id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    rule, ruled = rule_of(F.col("host"), F.col("path"), rules)
    urls = urls.select("page_id", "host", "path", rule.alias("rule"), ruled.alias("ruled"))
    hosts = work.save(segments(urls.select("host").distinct(), counts), "hosts")
    return work.save(urls.join(hosts, "host").select("page_id", "host", "path", "rule", "ruled", "words"), "judged")


def judge(pages: DataFrame, rules=RULES, seeds=SEEDS, sample: int = SAMPLE) -> DataFrame:
    """page_id, host, path, rule, verdict and the model's log odds of a block, for every row."""
    judged = segmented(pages, Workspace(pages.sparkSession, "urls"), rules)
    model = fit(judged, sample, seeds)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cols = {n: batch.column(i) for i, n in enumerate(batch.schema.names)}
            odds = [model.score(tokens_of(w or [], p)) for w, p in zip(cols["words"].to_pylist(), cols["path"].to_pylist(), strict=True)]
            verdict = [r or ("block" if o > 0 else "allow") for r, o in zip(cols["ruled"].to_pylist(), odds, strict=True)]
            yield pa.RecordBatch.from_arrays([cols["page_id"], cols["host"], cols["path"], cols["rule"], pa.array(verdict, pa.string()), pa.array(odds, pa.float64())], names=["page_id", "host", "path", "rule", "verdict", "block_odds"])

    kind = dict(judged.dtypes)["page_id"]
    return judged.mapInArrow(run, f"page_id {kind}, host string, path string, rule string, verdict string, block_odds double")
